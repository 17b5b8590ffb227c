"""Every pair of two columns with a shared term, found inside tasks against an index that every executor holds.

The right column becomes inverted indices in arrays, of some ``INDEX_ROWS``
postings each, by a hash of its ids; each is sent out once. The left texts are
dealt by id, and a task adds up one text at a time against the index. So no
posting and no pair is shuffled, and what is asked of a text's pairs (their
number, their best, their noisy-or) is folded where they are found. Memory of a
task: one index, one text, and a block of answers. A left column of texts
(``TextVectors``) is weighed in the tasks that read it, so that its vectors are
not stored or dealt either.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from itertools import islice

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from textrel.functions.weights import unit_vectors
from textrel.operators.text_tasks import TextVectors, counted
from textrel.scratch import Scratch

#: Postings of an index that every executor holds at once (some 30 MB).
INDEX_ROWS = 1_000_000
#: Rows of a batch that a task hands over, and of left postings that make a task worth dealing.
BATCH_ROWS, DEALT_ROWS = 1 << 17, 1 << 16


@dataclass
class Postings:
    """Inverted index of a column; ``sizes`` are the texts' values of ``n`` if the column has one."""

    ids: np.ndarray
    text: np.ndarray
    weight: np.ndarray
    first: np.ndarray
    sizes: np.ndarray


@dataclass
class Met:
    """A left text, its own ``n``, and the right texts that share a term with it, by rising id."""

    l: int
    n: int
    found: np.ndarray
    score: np.ndarray
    index: Postings

    @property
    def r(self) -> np.ndarray:
        return self.index.ids[self.found]

    @property
    def sizes(self) -> np.ndarray:
        return self.index.sizes[self.found]


Fold = Callable[[Iterator[Met]], Iterator[pa.RecordBatch]]


def _texts(batches) -> Iterator[list[np.ndarray]]:
    """Yield the columns of each text, whose rows stand together."""
    rest = None
    for batch in batches:
        now = [batch.column(c).to_numpy() for c in range(batch.num_columns)]
        if not len(now[0]):
            continue
        if rest is not None:
            now = [np.concatenate(x) for x in zip(rest, now)]
        cuts = [0, *(np.flatnonzero(np.diff(now[0])) + 1).tolist()]
        for a, b in zip(cuts, cuts[1:]):
            yield [x[a:b] for x in now]
        rest = [x[cuts[-1] :] for x in now]
    if rest is not None:
        yield rest


def _met(index: Postings, batches) -> Iterator[Met]:
    sums = np.zeros(len(index.ids))
    for ids, codes, weights, *n in _texts(batches):
        lists = [slice(index.first[c], index.first[c + 1]) for c in codes.tolist()]
        for at, w in zip(lists, weights.tolist()):
            sums[index.text[at]] += w * index.weight[at]  # a text stands once in a list
        if sum(at.stop - at.start for at in lists) * 16 < len(sums):
            found = np.unique(np.concatenate([index.text[at] for at in lists]))
        else:
            found = np.flatnonzero(sums)
        score = np.minimum(sums[found], 1.0) if not n else sums[found]
        sums[found] = 0.0
        yield Met(int(ids[0]), int(n[0][0]) if n else 0, found, score, index)


def _coded(weigh, vocabulary: pa.Array, batches) -> Iterator[pa.RecordBatch]:
    """Weigh batches of texts and hand over (id, code, w) of the terms that the index has."""
    for ids, own, text, codes, w in weigh(batches):
        at = pc.fill_null(pc.index_in(own, value_set=vocabulary), -1).to_numpy(zero_copy_only=False).astype(np.int64)[codes]
        keep = at >= 0
        yield pa.RecordBatch.from_arrays([ids.take(pa.array(text[keep])), pa.array(at[keep]), pa.array(w[keep])], ["id", "code", "w"])


def over_pairs(left: DataFrame | TextVectors, right: DataFrame, fold: Fold, schema: str, index_rows: int = INDEX_ROWS) -> DataFrame:
    """Return what ``fold`` makes of each task's pairs; a left text comes once for each index of the right column.

    Columns are (id, term, w) with an id's terms told apart, or (id, term, w, n)
    with a whole number per text; weights are positive. With ``n`` a sum is not
    cut to 1. The n of a right column beside ``TextVectors`` are only handed on.
    """
    scratch = Scratch(right.sparkSession, "pairs")
    right = scratch.kept(right, "right")
    left = left if isinstance(left, TextVectors) else scratch.kept(left, "left")
    rows = right.count()
    blocks = max(1, -(-rows // index_rows))
    if isinstance(left, TextVectors):
        # a long column is in many files; one that is short beside the other has more pairs than its files have tasks for
        tasks = -(-left.postings // DEALT_ROWS) if rows * 8 >= left.postings else 0
    else:
        tasks = -(-left.count() // DEALT_ROWS)
    out = None
    for k in range(blocks):
        part = right.where(F.pmod(F.xxhash64("id"), F.lit(blocks)) == k) if blocks > 1 else right
        one = _against(left, part, fold, schema, tasks)
        out = one if out is None else out.unionByName(one)
    return out


def _against(left: DataFrame | TextVectors, right: DataFrame, fold: Fold, schema: str, tasks: int) -> DataFrame:
    spark, more = right.sparkSession, ["n"] if "n" in right.columns else []
    held = right.select("id", "term", "w", *more).toArrow()
    words = held.column("term").combine_chunks().dictionary_encode() if held.num_rows else pa.array([], pa.string()).dictionary_encode()
    vocabulary, codes = words.dictionary, words.indices.to_numpy(zero_copy_only=False).astype(np.int64)
    ids, text = np.unique(held.column("id").to_numpy(), return_inverse=True)
    sizes = np.zeros(len(ids), np.int64)
    if more:
        sizes[text] = held.column("n").to_numpy()
    order = np.lexsort((text, codes))
    first = np.concatenate(([0], np.cumsum(np.bincount(codes, minlength=len(vocabulary)))))
    shared = spark.sparkContext.broadcast((Postings(ids, text[order], held.column("w").to_numpy()[order], first, sizes), vocabulary.cast(pa.string())))
    dealt = max(tasks, 4 * spark.sparkContext.defaultParallelism)
    if isinstance(left, TextVectors):
        weigh = left.weigh()

        def weighed(batches):
            index, vocabulary = shared.value
            yield from fold(_met(index, _coded(weigh, vocabulary, batches)))

        return (left.told.repartition(dealt) if tasks else left.told).mapInArrow(weighed, schema)
    coded = spark.createDataFrame(pa.table({"term": vocabulary.cast(pa.string()), "code": pa.array(np.arange(len(vocabulary)))}))
    met = left.join(F.broadcast(coded), "term").select("id", "code", "w", *more).repartition(dealt, "id").sortWithinPartitions("id")

    def run(batches):
        yield from fold(_met(shared.value[0], batches))

    return met.mapInArrow(run, schema)


def _batch(columns: dict) -> pa.RecordBatch:
    return pa.RecordBatch.from_pydict({k: pa.array(v) for k, v in columns.items()})


def _listed(min_score: float, swapped: bool) -> Fold:
    def fold(pairs):
        held, rows = [], 0
        for m in pairs:
            r, score = (m.r, m.score) if min_score <= 0 else (m.r[keep := m.score >= min_score], m.score[keep])
            held.append((np.full(len(r), m.l), r, score))
            rows += len(r)
            if rows >= BATCH_ROWS:
                yield batch(held)
                held, rows = [], 0
        if held:
            yield batch(held)

    def batch(held):
        l, r, score = (np.concatenate(x) for x in zip(*held))
        return _batch({"l": r, "r": l, "score": score} if swapped else {"l": l, "r": r, "score": score})

    return fold


def all_pairs(left: DataFrame, right: DataFrame, min_score: float = 0.0, index_rows: int = INDEX_ROWS) -> DataFrame:
    """Return (l, r, score) of every pair with a shared term, or of those of at least ``min_score``."""
    scratch = Scratch(left.sparkSession, "pairs")
    left, right = scratch.kept(left, "left"), scratch.kept(right, "right")
    swapped = left.count() < right.count()
    return over_pairs(*((right, left) if swapped else (left, right)), _listed(min_score, swapped), "l long, r long, score double", index_rows)


def all_pairs_of_texts(left: DataFrame, right: DataFrame) -> DataFrame:
    """Return what ``all_pairs`` returns for the unit vectors of two (id, text) columns; those of the longer one are neither stored nor shuffled."""
    a, b = counted(left), counted(right)
    if not (a and b and a.whole and b.whole):
        return all_pairs(*(unit_vectors(x) if v is None else v.frame() for x, v in ((left, a), (right, b))))
    swapped = a.postings < b.postings
    large, small = (b, a) if swapped else (a, b)
    return over_pairs(large, small.frame(), _listed(0.0, swapped), "l long, r long, score double", INDEX_ROWS)


def _summed(pairs):
    held = []
    for m in pairs:
        if len(m.score):
            held.append((m.l, len(m.score), float(m.score.max()), float(np.prod(1 - m.score))))
        if len(held) >= BATCH_ROWS:
            yield _batch(dict(zip(("l", "matches", "best", "miss"), zip(*held))))
            held = []
    if held:
        yield _batch(dict(zip(("l", "matches", "best", "miss"), zip(*held))))


def _summed_copies(pairs):
    """Sum as ``_summed`` does where a right text stands for n."""

    def each():
        for m in pairs:
            n = m.sizes
            twice = np.flatnonzero(n > 1)
            miss = np.prod(1 - m.score) * np.prod((1 - m.score[twice]) ** (n[twice] - 1))
            if len(n):
                yield m.l, int(n.sum()), float(m.score.max()), float(miss)

    rows = each()
    while held := list(islice(rows, BATCH_ROWS)):
        yield _batch(dict(zip(("l", "matches", "best", "miss"), zip(*held))))


def totals(left: DataFrame | TextVectors, right: DataFrame, index_rows: int = INDEX_ROWS) -> DataFrame:
    """Return (l, matches, best, miss) of each left text with pairs: their number, their best score, and the product of the scores' complements.

    With ``TextVectors`` on the left, a right column's n says how many texts a row's text stands for.
    """
    fold = _summed_copies if "n" in right.columns else _summed
    found = over_pairs(left, right, fold, "l long, matches long, best double, miss double", index_rows)
    return found.groupBy("l").agg(F.sum("matches").alias("matches"), F.max("best").alias("best"), F.product("miss").alias("miss"))


def _counted(pairs):
    yield _batch({"pairs": [sum(len(m.r) for m in pairs)]})


def count(left: DataFrame, right: DataFrame, index_rows: int = INDEX_ROWS) -> DataFrame:
    """Return the number of pairs with a shared term, as one row (pairs)."""
    return over_pairs(left, right, _counted, "pairs long", index_rows).agg(F.coalesce(F.sum("pairs"), F.lit(0)).alias("pairs"))


def _best(r: int, each: bool, score: Callable[[Met], np.ndarray]) -> Fold:
    def fold(pairs):
        top, rows = [], 0
        for m in pairs:
            s = score(m)
            if each and len(s) > r:  # this text's own r best
                near = np.flatnonzero(s >= np.partition(s, len(s) - r)[len(s) - r] - 1e-8)
                near = near[np.lexsort((m.r[near], -np.round(s[near], 9)))[:r]]
                top.append((np.full(r, m.l), m.r[near], s[near]))
            else:
                top.append((np.full(len(s), m.l), m.r, s))
            rows += len(top[-1][0])
            if rows >= BATCH_ROWS + r:
                top = [cut(top)]
                rows = len(top[0][0])
        if top:
            yield _batch(dict(zip(("l", "r", "score"), cut(top))))

    def cut(top):
        l, found, s = (np.concatenate(x) for x in zip(*top))
        keep = np.lexsort((found, l, -np.round(s, 9)))[:r]
        return l[keep], found[keep], s[keep]

    return fold


def best_of_each(left: DataFrame, right: DataFrame, r: int, index_rows: int = INDEX_ROWS) -> DataFrame:
    """Return (l, r, score) that hold the r best pairs, from each left text's r best; r rows a task at most."""
    return over_pairs(left, right, _best(r, True, lambda m: m.score), "l long, r long, score double", index_rows)


def best_jaccard(left: DataFrame, right: DataFrame, r: int, index_rows: int = INDEX_ROWS) -> DataFrame:
    """Return (l, r, score) that hold the r best pairs of (id, term, n) columns by the Jaccard similarity of their n terms each."""
    a, b = (x.select("id", "term", F.lit(1.0).alias("w"), F.col("n").cast("long").alias("n")) for x in (left, right))
    return over_pairs(a, b, _best(r, False, lambda m: m.score / (m.n + m.sizes - m.score)), "l long, r long, score double", index_rows)
