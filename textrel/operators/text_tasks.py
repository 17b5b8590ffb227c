"""Unit vectors made where texts are read: two passes over a column, and no shuffle of its terms.

The first pass counts in how many texts each term is; only those counts and the
ids are shuffled. The second has the counts of terms that two texts or more
hold on every executor (any other term is in one text) and weighs a text's
terms in the task that reads it. Memory of a task: the counts, and the words of
one batch of texts.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, LongType, StringType, StructField, StructType

from textrel.functions.tokens import words
from textrel.functions.weights import unit_vectors
from textrel.scratch import Scratch

#: Terms of two texts or more that every task may hold with their counts (some 60 bytes each).
TERMS = 3_000_000
#: Rows of a batch that a task hands over, and words that it counts at once.
BATCH_ROWS, SLICE_WORDS = 1 << 17, 1 << 19


def _slices(batch: pa.RecordBatch) -> Iterator[tuple[pa.Array, pa.Array, np.ndarray]]:
    """Cut a batch (id, words[, n]) into runs of texts of some ``SLICE_WORDS`` words, or one text; n is 1 if it is not there."""
    ids, lists = batch.column(0), batch.column(1)
    sizes = np.cumsum(pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False))
    n = batch.column(2).to_numpy() if batch.num_columns > 2 else np.ones(len(ids), np.int64)
    at = 0
    while at < len(ids):
        stop = max(at + 1, int(np.searchsorted(sizes, (sizes[at - 1] if at else 0) + SLICE_WORDS, "right")))
        yield ids.slice(at, stop - at), lists.slice(at, stop - at), n[at:stop]
        at = stop


def _frequencies(lists: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, pa.Array]:
    """Return text, term code and frequency of each different term of each text, by text, and the terms."""
    coded = lists.flatten().dictionary_encode()
    text = pc.list_parent_indices(lists).to_numpy(zero_copy_only=False).astype(np.int64)
    width = max(len(coded.dictionary), 1)
    places, tf = np.unique(text * width + coded.indices.to_numpy(zero_copy_only=False), return_counts=True)
    return places // width, places % width, tf, coded.dictionary


def _counted(batches):
    for batch in batches:
        for ids, lists, n in _slices(batch):
            text, codes, _, terms = _frequencies(lists)
            df = np.bincount(codes, n[text], len(terms)).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.nulls(len(terms), ids.type), terms.cast(pa.string()), pa.array(df)], ["id", "term", "n"])
            yield pa.RecordBatch.from_arrays([ids, pa.nulls(len(ids), pa.string()), pa.array(np.ones(len(ids), np.int64))], ["id", "term", "n"])


@dataclass
class TextVectors:
    """A column's texts as words, and what weighs them: terms of two texts or more with their counts, and the number of texts.

    ``known`` has all terms, ``postings`` counts the vectors' rows. Ids differ, and ``whole`` says that they are whole numbers without a null.
    """

    told: DataFrame
    shared: Broadcast
    total: int
    postings: int
    whole: bool
    known: DataFrame

    def weigh(self) -> Callable[[Iterator[pa.RecordBatch]], Iterator[tuple]]:
        """Return what makes of batches (id, words) the ids, terms and (text, term, weight) of runs of texts, as places in both."""
        shared, total = self.shared, self.total

        def run(batches):
            found, df = shared.value
            for batch in batches:
                for ids, lists, _ in _slices(batch):
                    text, codes, tf, own = _frequencies(lists)
                    own = own.cast(pa.string())
                    at = pc.fill_null(pc.index_in(own, value_set=found), -1).to_numpy(zero_copy_only=False)
                    inverse = np.log(total / (np.where(at >= 0, df[at], 1) if len(df) else np.ones(len(at))))
                    w = (1 + np.log(tf)) * inverse[codes]
                    text, codes, w = text[w > 0], codes[w > 0], w[w > 0]
                    yield ids, own, text, codes, w / np.sqrt(np.bincount(text, w * w))[text] if len(w) else w

        return run

    def frame(self) -> DataFrame:
        """Return the vectors (id, term, w), each text's rows together."""
        weigh = self.weigh()

        def rows(batches):
            for ids, own, text, codes, w in weigh(batches):
                for a in range(0, len(w), BATCH_ROWS):
                    cut = slice(a, a + BATCH_ROWS)
                    yield pa.RecordBatch.from_arrays([ids.take(pa.array(text[cut])), own.take(pa.array(codes[cut])), pa.array(w[cut])], ["id", "term", "w"])

        return self.told.mapInArrow(rows, StructType([StructField("id", self.told.schema["id"].dataType), StructField("term", StringType()), StructField("w", DoubleType())]))

    def stats(self) -> DataFrame:
        """Return (term, df, maxw) of the vectors, summed where texts are read; a text counts once, whatever its n."""
        weigh = self.weigh()

        def rows(batches):
            for _, own, _, codes, w in weigh(batches):
                top = np.zeros(len(own))
                np.maximum.at(top, codes, w)
                df = np.bincount(codes, minlength=len(own))
                keep = df > 0
                yield pa.RecordBatch.from_arrays([own.filter(pa.array(keep)), pa.array(df[keep]), pa.array(top[keep])], ["term", "df", "maxw"])

        found = self.told.mapInArrow(rows, "term string, df long, maxw double")
        return found.groupBy("term").agg(F.sum("df").alias("df"), F.max("maxw").alias("maxw"))

    def probes(self, stats: DataFrame, terms: int | None = None) -> DataFrame | None:
        """Return the probes that ``staged_probes`` makes against a column's (term, df, maxw), ordered where texts are read; None if more than ``terms`` terms are shared.

        ``rest`` and ``length`` are the bound and the norm of a text's next probe, 0 at its last.
        """
        spark = self.told.sparkSession
        shared = Scratch(spark, "probes").table(stats.join(self.known, "term", "left_semi").select("term", "df", "maxw"), "shared")
        if shared.count() > (TERMS if terms is None else terms):
            return None
        held = shared.toArrow()
        found = held.column("term").combine_chunks().cast(pa.string()) if held.num_rows else pa.array([], pa.string())
        sent, weigh = spark.sparkContext.broadcast((found, held.column("df").to_numpy(), held.column("maxw").to_numpy())), self.weigh()
        names = ["id", "j", "term", "w", "df", "impact", "bound", "norm", "rest", "length"]

        def rows(batches):
            found, df, top = sent.value
            for ids, own, text, codes, w in weigh(batches):
                at = pc.fill_null(pc.index_in(own, value_set=found), -1).to_numpy(zero_copy_only=False)[codes]
                text, codes, w, at = (x[at >= 0] for x in (text, codes, w, at))
                if not len(w):
                    continue
                impact = w * top[at]
                order = np.lexsort((codes, -impact, text))
                text, codes, w, at, impact = (x[order] for x in (text, codes, w, at, impact))
                start = np.flatnonzero(np.diff(text, prepend=-1))
                sizes = np.diff(np.append(start, len(text)))
                end = np.repeat(start + sizes, sizes)
                rest, square = (t[end] - t[:-1] for t in (np.concatenate(([0.0], np.cumsum(x))) for x in (impact, w * w)))
                norm = np.sqrt(np.maximum(square, 0.0) + 1e-12)  # never below the length, whatever was rounded
                bound, j = np.minimum(np.minimum(rest + 1e-12, 1.0), norm), np.arange(len(text)) - np.repeat(start, sizes) + 1
                more = np.append(text[1:] == text[:-1], False)
                after = (np.where(more, np.append(x[1:], 0.0), 0.0) for x in (bound, norm))
                numbers = [impact, bound, norm, *after]
                for a in range(0, len(w), BATCH_ROWS):
                    cut = slice(a, a + BATCH_ROWS)
                    yield pa.RecordBatch.from_arrays([ids.take(pa.array(text[cut])), pa.array(j[cut]), own.take(pa.array(codes[cut])), pa.array(w[cut]), pa.array(df[at[cut]]), *(pa.array(x[cut]) for x in numbers)], names)

        numbers = [StructField(n, DoubleType()) for n in names[5:]]
        key = StructField("id", self.told.schema["id"].dataType)
        return self.told.mapInArrow(rows, StructType([key, StructField("j", LongType()), StructField("term", StringType()), StructField("w", DoubleType()), StructField("df", LongType()), *numbers]))


def counted(column: DataFrame, terms: int | None = None) -> TextVectors | None:
    """Read an (id, text) column once and return its vectors' makings; None if ids repeat or more than ``terms`` terms are in two texts or more.

    With a whole number n a row stands for n texts; ``postings`` then counts the rows of all of them.
    """
    spark, scratch = column.sparkSession, Scratch(column.sparkSession, "texts")
    more = ["n"] if "n" in column.columns else []
    told = column.select("id", words("text").alias("words"), *more)
    key = StructField("id", column.schema["id"].dataType)
    counts = told.mapInArrow(_counted, StructType([key, StructField("term", StringType()), StructField("n", LongType())]))
    counts = scratch.table(counts.groupBy("id", "term").agg(F.sum("n").alias("n")), "counts")
    size = counts.where("term IS NULL").agg(F.sum("n").alias("n"), F.max("n").alias("most"), F.count_if(F.col("id").isNull()).alias("nulls")).first()
    total = (column.agg(F.sum("n")).first()[0] if more else size["n"]) or 0
    known = counts.where("term IS NOT NULL")
    row = known.selectExpr("count_if(n > 1) AS often", f"coalesce(sum(n) FILTER (WHERE n < {total}), 0) AS postings").first()
    if (size["most"] or 0) > 1 or row["often"] > (TERMS if terms is None else terms):
        return None
    held = known.where("n > 1").select("term", "n").toArrow()
    found = held.column("term").combine_chunks().cast(pa.string()) if held.num_rows else pa.array([], pa.string())
    whole = isinstance(key.dataType, (LongType, IntegerType)) and not size["nulls"]
    return TextVectors(told, spark.sparkContext.broadcast((found, held.column("n").to_numpy())), total, row["postings"], whole, known.select("term"))


def vectors_in_tasks(column: DataFrame, terms: int | None = None) -> DataFrame:
    """Return the unit vectors (id, term, w) of an (id, text) column, by joins if ``counted`` says None.

    The column is read when this is called and again for the result.
    """
    made = counted(column, terms)
    return unit_vectors(column) if made is None else made.frame()
