"""Best-first similarity search inside tasks, against an index that every executor holds.

The smaller column becomes an inverted index in arrays, sent out once after a
check of its size. The texts of the other column are dealt by id; a task takes
them in blocks and opens their probes in the order of falling bounds. Partial
sums raise the task's r-th score as postings are read, pairs that can no longer
reach it go, and the few left are completed. A task returns r pairs at most.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from textrel.operators.text_tasks import TextVectors

#: Scores this close to the threshold are kept, so that ties reach the tie rule.
SLACK = 1e-8
#: Rows of a block, unless one text has more, and postings expanded at once.
BLOCK_ROWS, EXPAND = 1 << 17, 1 << 19
#: Postings of a bound column that may lie in fewer files than there are tasks for its search, so that its texts are dealt anew.
DEALT_POSTINGS = 8_000_000
#: Pairs that a block of texts weighed in the task can have at most, unless it is one text.
BLOCK_PAIRS = 1 << 21


def spread(starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Return the members of ranges one after another, and for each the number of its range."""
    owner = np.repeat(np.arange(len(sizes)), sizes)
    return np.arange(int(sizes.sum())) - np.repeat(np.cumsum(sizes) - sizes, sizes) + starts[owner], owner


class ArrayIndex:
    """Inverted index of a column: postings by term, and weights by (text, term)."""

    def __init__(self, ids: np.ndarray, codes: np.ndarray, weights: np.ndarray, n_terms: int):
        self.names, text = np.unique(ids, return_inverse=True)
        order = np.lexsort((text, codes))
        self.text, self.weight = text[order], weights[order]
        self.df = np.bincount(codes, minlength=n_terms)
        self.first = np.concatenate(([0], np.cumsum(self.df)))
        self.top = np.zeros(n_terms)
        np.maximum.at(self.top, codes, weights)
        self.n_terms = max(n_terms, 1)
        place = text.astype(np.int64) * self.n_terms + codes
        by_place = np.argsort(place, kind="stable")
        self.place, self.by_place = place[by_place], weights[by_place]

    def lookup(self, text: np.ndarray, codes: np.ndarray) -> np.ndarray:
        """Return each text's weight of a term, 0 if it lacks it."""
        asked = text * self.n_terms + codes
        at = np.minimum(np.searchsorted(self.place, asked), len(self.place) - 1)
        return np.where(self.place[at] == asked, self.by_place[at], 0.0)


@dataclass
class Best:
    """The r best pairs so far, with the work done for them."""

    r: int
    swapped: bool
    bound: np.ndarray = None  # texts of the bound column
    found: np.ndarray = None  # texts of the index
    score: np.ndarray = None
    probes: int = 0
    postings: int = 0

    def __post_init__(self):
        self.bound = self.found = np.zeros(0, np.int64)
        self.score = np.zeros(0)

    @property
    def threshold(self) -> float:
        return float(self.score[-1]) if len(self.score) == self.r else 0.0

    def take(self, bound: np.ndarray, found: np.ndarray, score: np.ndarray) -> None:
        bound, found, score = (np.concatenate(x) for x in ((self.bound, bound), (self.found, found), (self.score, np.minimum(score, 1.0))))
        ties = (bound, found) if self.swapped else (found, bound)  # by left id, then right id
        keep = np.lexsort((*ties, -np.round(score, 9)))[: self.r]
        self.bound, self.found, self.score = bound[keep], found[keep], score[keep]

    def batch(self) -> pa.RecordBatch:
        a, b = (self.found, self.bound) if self.swapped else (self.bound, self.found)
        return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(self.score, pa.float64())], ["l", "r", "score"])


class Search:
    """Searches blocks of bound texts; ``slack`` lets it stop at a bound so much above the threshold."""

    def __init__(self, index: ArrayIndex, best: Best, slack: float = 0.0, cap: bool = True):
        self.index, self.best, self.slack, self.cap = index, best, slack, cap

    def block(self, ids: np.ndarray, codes: np.ndarray, weights: np.ndarray) -> None:
        """Search with whole texts, whose rows stand together."""
        ix, best = self.index, self.best
        if not len(ids) or not len(ix.place):
            return
        text = np.concatenate(([0], np.cumsum(np.diff(ids) != 0)))
        impact = weights * ix.top[codes]
        order = np.lexsort((codes, -impact, text))
        text, codes, weights, impact = text[order], codes[order], weights[order], impact[order]
        names = ids[order][np.concatenate(([0], np.flatnonzero(np.diff(text)) + 1))]
        start = np.searchsorted(text, np.arange(len(names) + 1))
        rest, square = self._suffix(impact, text, start), self._suffix(weights * weights, text, start)
        norm = np.sqrt(np.maximum(square, 0.0))
        bound = np.minimum(np.minimum(rest, 1.0) if self.cap else rest, norm) + 1e-12
        bound = np.append(bound, 0.0)
        floor = lambda: best_score * (1 + self.slack) - SLACK
        best_score = best.threshold
        live = np.flatnonzero(bound[:-1] >= floor())
        live = live[np.argsort(-bound[live], kind="stable")]
        read = np.cumsum(ix.df[codes[live]])
        opened, at, step = np.zeros(len(names), np.int64), 0, 1 << 14
        pairs, part, seen = np.zeros(0, np.int64), np.zeros(0), np.zeros(0)
        width = len(ix.names)
        while at < len(live) and bound[live[at]] >= floor():
            stop = max(at + 1, int(np.searchsorted(read, (read[at - 1] if at else 0) + step, "right")))
            probes = live[at:stop]
            probes = probes[bound[probes] >= floor()]
            at, step = stop, min(step * 2, EXPAND)
            opened += np.bincount(text[probes], minlength=len(names))
            where, owner = spread(ix.first[codes[probes]], ix.df[codes[probes]])
            best.probes, best.postings = best.probes + len(probes), best.postings + len(where)
            pairs, into = np.unique(np.concatenate((pairs, text[probes][owner] * width + ix.text[where])), return_inverse=True)
            w = ix.weight[where]
            part = np.bincount(into, np.concatenate((part, weights[probes][owner] * w)), len(pairs))
            seen = np.bincount(into, np.concatenate((seen, w * w)), len(pairs))
            known = np.concatenate((best.score, part))
            if len(known) >= best.r:
                best_score = max(best_score, min(1.0, float(np.partition(known, len(known) - best.r)[len(known) - best.r])))
            pairs, part, seen, _ = self._alive(pairs, part, seen, start, opened, bound, norm, width, best_score)
        for only in (best.r, None):  # the best partial sums first: they raise the threshold for the others
            pairs, part, seen, later = self._alive(pairs, part, seen, start, opened, bound, norm, width, max(best_score, best.threshold))
            some = np.argsort(-part, kind="stable")[:only]
            whole = part[some] + self._later(pairs[some], start, opened, codes, weights, width)
            best.take(names[pairs[some] // width], ix.names[pairs[some] % width], whole)
            rest_of = np.ones(len(pairs), bool)
            rest_of[some] = False
            pairs, part, seen = pairs[rest_of], part[rest_of], seen[rest_of]

    @staticmethod
    def _suffix(values: np.ndarray, text: np.ndarray, start: np.ndarray) -> np.ndarray:
        """Sum each text's values from a place to the text's end."""
        total = np.concatenate(([0.0], np.cumsum(values)))
        return total[start[text + 1]] - total[:-1]

    @staticmethod
    def _alive(pairs, part, seen, start, opened, bound, norm, width, threshold):
        """Drop the pairs whose unopened probes cannot carry them to the threshold."""
        t = pairs // width
        first = start[t] + opened[t]
        more = first < start[t + 1]
        first = np.minimum(first, len(norm) - 1)
        later = np.where(more, np.minimum(bound[first], norm[first] * np.sqrt(np.maximum(0.0, 1 - seen))), 0.0)
        alive = part + later >= threshold - SLACK
        return pairs[alive], part[alive], seen[alive], later[alive]

    def _later(self, pairs, start, opened, codes, weights, width) -> np.ndarray:
        """Return what the unopened probes of each pair's text add."""
        t, found = pairs // width, pairs % width
        first = start[t] + opened[t]
        sizes, out = start[t + 1] - first, np.zeros(len(pairs))
        cuts = np.searchsorted(np.cumsum(sizes), np.arange(EXPAND, int(sizes.sum()) + EXPAND, EXPAND))
        for some in np.split(np.arange(len(pairs)), np.unique(cuts)):
            if len(some):
                where, owner = spread(first[some], sizes[some])
                out[some] = np.bincount(owner, weights[where] * self.index.lookup(found[some][owner], codes[where]), len(some))
        return out


def _indexed(small: DataFrame) -> tuple[ArrayIndex, pa.Array]:
    """Return the index of a column's vectors, and its terms by code."""
    held = small.select("id", "term", "w").toArrow()
    words = held.column("term").combine_chunks().dictionary_encode() if held.num_rows else pa.array([], pa.string()).dictionary_encode()
    codes = words.indices.to_numpy(zero_copy_only=False).astype(np.int64)
    return ArrayIndex(held.column("id").to_numpy(), codes, held.column("w").to_numpy(), len(words.dictionary)), words.dictionary


def search(large: DataFrame, small: DataFrame, r: int, swapped: bool, slack: float = 0.0, cap: bool = True):
    """Return (l, r, score), r rows a task at most, and accumulators of the probes opened and postings read.

    ``large`` is bound and ``small`` indexed: l is a text of ``large`` unless ``swapped``.
    """
    spark = large.sparkSession
    index, vocabulary = _indexed(small)
    shared = spark.sparkContext.broadcast(index)
    probes, postings = spark.sparkContext.accumulator(0), spark.sparkContext.accumulator(0)
    coded = spark.createDataFrame(pa.table({"term": vocabulary.cast(pa.string()), "code": pa.array(np.arange(len(vocabulary)))}))
    met = large.join(F.broadcast(coded), "term").select("id", "code", "w").repartition("id").sortWithinPartitions("id")

    def tasks(batches):
        best = Best(r, swapped)
        run = Search(shared.value, best, slack, cap)
        kept, rows = [], 0
        for batch in batches:
            kept.append([batch.column(c).to_numpy() for c in range(3)])
            rows += batch.num_rows
            if rows >= BLOCK_ROWS:
                ids, codes, weights = (np.concatenate(x) for x in zip(*kept))
                cut = int(np.searchsorted(ids, ids[-1]))  # the last text may go on
                run.block(ids[:cut], codes[:cut], weights[:cut])
                kept, rows = [[ids[cut:], codes[cut:], weights[cut:]]], len(ids) - cut
        if kept:
            run.block(*(np.concatenate(x) for x in zip(*kept)))
        probes.add(best.probes)
        postings.add(best.postings)
        yield best.batch()

    return met.mapInArrow(tasks, "l long, r long, score double"), (probes, postings)


def search_texts(large: TextVectors, small: DataFrame, r: int, swapped: bool):
    """Search as ``search`` does with texts that are weighed where they are read: its vectors are neither stored nor shuffled, and its texts only if they are few."""
    context = large.told.sparkSession.sparkContext
    index, vocabulary = _indexed(small)
    shared, weigh = context.broadcast((index, vocabulary.cast(pa.string()))), large.weigh()
    probes, postings = context.accumulator(0), context.accumulator(0)

    def tasks(batches):
        index, vocabulary = shared.value
        best = Best(r, swapped)
        run = Search(index, best)
        for ids, own, text, codes, w in weigh(batches):
            at = pc.fill_null(pc.index_in(own, value_set=vocabulary), -1).to_numpy(zero_copy_only=False)[codes]
            text, at, w, ids = text[at >= 0], at[at >= 0].astype(np.int64), w[at >= 0], ids.to_numpy().astype(np.int64)
            starts = np.append(np.flatnonzero(np.diff(text, prepend=-1)), len(text))
            step = max(1, BLOCK_PAIRS // max(len(index.names), 1))
            for k in range(0, len(starts) - 1, step):
                some = slice(starts[k], starts[min(k + step, len(starts) - 1)])
                run.block(ids[text[some]], at[some], w[some])
        probes.add(best.probes)
        postings.add(best.postings)
        yield best.batch()

    told = large.told.repartition(context.defaultParallelism) if large.postings <= DEALT_POSTINGS else large.told
    return told.mapInArrow(tasks, "l long, r long, score double"), (probes, postings)
