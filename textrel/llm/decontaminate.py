"""Benchmark decontamination by an FM-index over each shard of documents (operator 9).

A worker cuts its input into shards of a bounded number of words. Only runs of
words that occur in the benchmark and are as long as the shortest phrase can
hold an occurrence, so only these are indexed; nothing else is lost. Phrases
are searched backwards through wavelet-tree ranks, located by sampled suffix
positions, and overlapping occurrences merge into spans of words.

Words: A-Z lower-cased, then runs of digits, a-z and non-ASCII characters. A
phrase is ``size`` consecutive words of an item; a shorter item is one phrase.
Null and empty texts have no words. Repeated documents and keys are rows like
any other; very long texts are searched whole, as a shard of their own. Items
with a null id mark words but are not listed; repeated items are one. An empty
benchmark hits nothing, an empty table gives no row. Columns of the documents
stay, except those named as the results.

The benchmark is dealt by hash into blocks of about ``block_bytes``. The driver
and the workers hold one block at a time: with more than one, each is a pass of
its own over the documents, written to the shared folder.
"""

from __future__ import annotations

import re
from itertools import chain, repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from textrel.llm.encoding import release
from textrel.llm.fm_index import FMIndex
from textrel.scratch import Scratch

#: Bytes of benchmark text that one pass carries.
BLOCK_BYTES = 16 << 20
#: Words scanned for one shard's index.
SHARD_WORDS = 1 << 20
#: ASCII bytes as words see them: letters in lower case, digits, all else a blank.
FOLD = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))
WORD = re.compile("[0-9A-Za-z\u0080-\U0010ffff]+")
SPANS = "array<struct<start:int,stop:int>>"


def words_of(text: bytes | None) -> list[bytes]:
    return text.translate(FOLD).split() if text else []


class Phrases:
    """The benchmark's distinct phrases as symbol rows, with the items that hold each."""

    def __init__(self, items: list[tuple], size: int):
        found: dict[tuple, set] = {}
        for item, text in items:
            words = words_of(text)
            for at in range(max(len(words) - size + 1, min(len(words), 1))):
                found.setdefault(tuple(words[at : at + size]), set()).add(item)
        self.vocabulary = {w: i for i, w in enumerate(sorted(set(chain.from_iterable(found))), 1)}
        self.lengths = np.array([len(p) for p in found], np.int64)
        self.shortest = int(self.lengths.min(initial=size))
        self.rows = np.zeros((len(found), size), np.int64)
        for row, phrase in zip(self.rows, found):
            row[size - len(phrase) :] = [self.vocabulary[w] for w in phrase]
        self.names = sorted({i for held in found.values() for i in held if i is not None})
        place = {name: k for k, name in enumerate(self.names)}
        held = [[place[i] for i in found[p] if i is not None] for p in found]
        self.item_at = np.cumsum([0, *map(len, held)])
        self.item = np.array(list(chain.from_iterable(held)), np.int64)

    def hits(self, docs: list[bytes | None]):
        """Return word counts, merged spans and items of each document of a shard."""
        words = [words_of(d) for d in docs]
        counts = np.array([len(w) for w in words], np.int64)
        spans, items = [[] for _ in docs], [[] for _ in docs]
        total = int(counts.sum()) + len(docs)
        stop = (None,)
        flat = chain.from_iterable(chain(w, stop) for w in words)
        ids = np.fromiter(map(self.vocabulary.get, flat, repeat(0)), np.int32, total)
        del words
        first_word = np.concatenate(([0], np.cumsum(counts + 1)))
        edges = np.flatnonzero(np.diff(np.concatenate(([0], (ids > 0).view(np.int8), [0]))))
        starts, stops = edges[::2], edges[1::2]
        long = stops - starts >= self.shortest
        starts, stops = starts[long], stops[long]
        if not len(starts) or not len(self.rows):
            return counts, spans, items
        sizes = stops - starts + 1
        run_at = np.concatenate(([0], np.cumsum(sizes)[:-1]))
        index = FMIndex(ids[np.arange(int(sizes.sum())) - np.repeat(run_at - starts, sizes)] * (np.arange(int(sizes.sum())) != np.repeat(run_at + sizes - 1, sizes)))
        low, high = index.search(self.rows, self.lengths)
        times = high - low
        phrase = np.repeat(np.arange(len(times)), times)
        if not len(phrase):
            return counts, spans, items
        place = index.locate(np.arange(int(times.sum())) - np.repeat(np.cumsum(times) - times, times) + np.repeat(low, times))
        run = np.searchsorted(run_at, place, "right") - 1
        word = starts[run] + place - run_at[run]
        cover = np.zeros(total + 1, np.int32)
        np.add.at(cover, word, 1)
        np.add.at(cover, word + self.lengths[phrase], -1)
        edges = np.flatnonzero(np.diff(np.concatenate(([0], (np.cumsum(cover) > 0).view(np.int8), [0]))))
        in_doc = np.searchsorted(first_word, edges[::2], "right") - 1
        for d, a, b in zip(in_doc.tolist(), (edges[::2] - first_word[in_doc]).tolist(), (edges[1::2] - first_word[in_doc]).tolist()):
            spans[d].append((a, b))
        doc = np.searchsorted(first_word, word, "right") - 1
        held = self.item_at[phrase + 1] - self.item_at[phrase]
        item = self.item[np.arange(int(held.sum())) - np.repeat(np.cumsum(held) - held, held) + np.repeat(self.item_at[phrase], held)]
        for pair in np.unique(np.repeat(doc, held) * max(len(self.names), 1) + item).tolist():
            items[pair // len(self.names)].append(self.names[pair % len(self.names)])
        return counts, spans, items


    def clean(self, texts: list[str | None], spans: list[list[tuple[int, int]]]) -> list[str | None]:
        """Cut the spans found out of the texts, and again what the cuts have brought together, until none is left."""
        texts, todo = list(texts), [d for d, s in enumerate(spans) if s]
        while todo:
            for d in todo:
                texts[d] = without(texts[d], spans[d])
            again = self.hits([texts[d].encode() for d in todo])[1]
            spans = dict(zip(todo, again))
            todo = [d for d in todo if spans[d]]
        return texts


def merge(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Join spans that overlap or touch."""
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def without(text: str, spans: list[tuple[int, int]]) -> str:
    """Cut spans of words, from the first word's start to the last one's end, out of a text."""
    if not spans:
        return text
    ends = [m.span() for m in WORD.finditer(text)]
    kept, at = [], 0
    for a, b in spans:
        kept.append(text[at : ends[a][0]])
        at = ends[b - 1][1]
    return "".join(kept) + text[at:]


def _block(benchmark: DataFrame, item: str, text: str, n: int, of: int) -> list[tuple]:
    """Bring one of ``of`` blocks of the benchmark to the driver."""
    some = benchmark.where(F.col(text).isNotNull()).select(F.col(item).alias("i"), F.col(text).cast("binary").alias("t"))
    return [(r["i"], bytes(r["t"])) for r in some.where(F.pmod(F.xxhash64("i", "t"), F.lit(of)) == n).collect()]


def find_benchmark(docs: DataFrame, benchmark: DataFrame, size: int = 10, key: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text", block_bytes: int = BLOCK_BYTES, shard_words: int = SHARD_WORDS, cut: bool = False) -> DataFrame:
    """Return ``docs``' columns and n_words, spans (of words) and items (ids found), one row per document.

    Columns of ``docs`` with those three names are dropped first. With ``cut``
    the spans are taken out of the text, and so is what the words on both sides
    of a cut then spell, until the text holds no phrase; ``spans`` and ``items``
    tell what the text held at first.
    """
    spark, docs = docs.sparkSession, docs.drop("n_words", "spans", "items")
    item_type = benchmark.schema[item].dataType.simpleString()
    hidden = docs.withColumns({"__n": F.lit(0).cast("long"), "__spans": F.lit(None).cast(SPANS), "__items": F.lit(None).cast(f"array<{item_type}>")})
    at = docs.columns.index(text)

    def one_pass(block, cutting, finding):
        shared = spark.sparkContext.broadcast(Phrases(block, size))

        def rows(batches):
            phrases = shared.value
            for batch in batches:
                sizes = np.cumsum(np.diff(np.frombuffer(batch.column(at).cast(pa.binary()).buffers()[1], np.int32)[: batch.num_rows + 1])) if batch.num_rows else np.zeros(0)
                cuts = np.unique(np.searchsorted(sizes, np.arange(1, (int(sizes[-1]) if len(sizes) else 0) // (6 * shard_words) + 1) * 6 * shard_words))
                for lo, hi in zip([0, *cuts.tolist()], [*cuts.tolist(), batch.num_rows]):
                    if lo == hi:
                        continue
                    part = batch.slice(lo, hi - lo)
                    counts, spans, items = phrases.hits(part.column(at).cast(pa.binary()).to_pylist())
                    columns = part.columns[:-3]
                    if cutting and any(spans):
                        columns[at] = pa.array(phrases.clean(columns[at].to_pylist(), spans), columns[at].type)
                    old_spans, old_items = part.column(batch.num_columns - 2), part.column(batch.num_columns - 1)
                    if not finding:
                        yield pa.RecordBatch.from_arrays([*columns, *part.columns[-3:]], schema=part.schema)
                        continue
                    if old_spans.null_count < len(part):
                        spans = [merge(s + [(x["start"], x["stop"]) for x in o or []]) for s, o in zip(spans, old_spans.to_pylist())]
                        items = [sorted({*i, *(o or [])}) for i, o in zip(items, old_items.to_pylist())]
                    listed = pa.array([[{"start": a, "stop": b} for a, b in s] for s in spans], old_spans.type)
                    yield pa.RecordBatch.from_arrays([*columns, pa.array(counts), listed, pa.array(items, old_items.type)], schema=part.schema)
            release()

        return rows

    held = benchmark.agg(F.sum(F.octet_length(F.col(item_text).cast("binary")))).first()[0] or 0
    blocks, scratch = -(-held // block_bytes) or 1, Scratch(spark, "benchmark")
    block = lambda n: _block(benchmark, item, item_text, n, blocks)
    if blocks == 1:
        hidden = hidden.mapInArrow(one_pass(block(0), cut, True), hidden.schema)
    else:
        for n in range(blocks):
            hidden = scratch.table(hidden.mapInArrow(one_pass(block(n), False, True), hidden.schema), f"found-{n}")
            scratch.drop(f"found-{n - 1}")
        turn, last = 0, None
        while cut and last != (mark := _lengths(hidden, text)):  # a cut by one block may spell a phrase of another
            last = mark
            for n in range(blocks):
                hidden = scratch.table(hidden.mapInArrow(one_pass(block(n), True, False), hidden.schema), f"cut-{turn}")
                if turn:
                    scratch.drop(f"cut-{turn - 1}")
                turn += 1
    return hidden.withColumnsRenamed({"__n": "n_words", "__spans": "spans", "__items": "items"})


def _lengths(docs: DataFrame, text: str) -> int:
    return docs.agg(F.sum(F.length(text))).first()[0] or 0


def contamination(docs: DataFrame, benchmark: DataFrame, size: int = 10) -> DataFrame:
    """Report each document's words, hit words and items."""
    found = find_benchmark(docs.select("doc_id", "text"), benchmark.select("item_id", "text"), size)
    n_hit = F.aggregate("spans", F.lit(0).cast("long"), lambda n, s: n + s["stop"] - s["start"])
    named = F.concat_ws(",", F.array_sort(F.transform("items", lambda i: i.cast("string"))))
    return found.select("doc_id", "n_words", n_hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(named.cast("binary"), 256).alias("items_sha256"), (n_hit > 0).alias("contaminated"))
