"""String-distance joins to set beside the cosine: edit distance, sound codes, MinHash candidates."""

from __future__ import annotations

from pyspark.ml.feature import HashingTF, MinHashLSH
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from textrel.functions.tokens import words
from textrel.operators.rank import top_r


def edit_join(texts: DataFrame, most: int) -> DataFrame:
    """Return (a, b, distance) of distinct texts at most ``most`` edits apart, a before b.

    A text cut into ``most + 1`` parts keeps one of them whole under ``most``
    edits, and it moves by ``most`` places at most: texts meet on such a part,
    its place and their length, never all with all.
    """
    parts = most + 1
    size = F.length("text")
    cut = lambda k: F.floor(size * k / parts).cast("int")
    own = F.transform(F.sequence(F.lit(0), F.lit(most)), lambda k: F.struct(k.alias("k"), size.alias("n"), F.substring("text", cut(k) + 1, cut(k + 1) - cut(k)).alias("part")))
    left = texts.select(F.col("text").alias("a"), F.explode(own).alias("e")).select("a", "e.*")
    # the other text offers, for each length it may meet, the pieces that stand near the same place
    lengths = F.sequence(F.greatest(size - most, F.lit(0)), size + most)
    offers = F.flatten(F.transform(lengths, lambda n: F.flatten(F.transform(F.sequence(F.lit(0), F.lit(most)), lambda k: _near(n, k, parts, most)))))
    right = texts.select(F.col("text").alias("b"), F.explode(F.array_distinct(offers)).alias("e")).select("b", "e.*")
    met = left.join(right, ["k", "n", "part"]).where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    return met.select("a", "b", F.levenshtein("a", "b").cast("long").alias("distance")).where(F.col("distance") <= most)


def _near(n, k, parts: int, most: int):
    start, stop = F.floor(n * k / parts).cast("int"), F.floor(n * (k + 1) / parts).cast("int")
    places = F.sequence(F.greatest(start - most, F.lit(0)), start + most)
    return F.transform(places, lambda p: F.struct(k.alias("k"), n.alias("n"), F.substring(F.col("text"), p + 1, stop - start).alias("part")))


def sound_groups(found: DataFrame) -> DataFrame:
    """Return (code, words, first, last): how many words share a sound code."""
    coded = found.select("w", F.soundex("w").alias("code"))
    return coded.groupBy("code").agg(F.count("*").alias("words"), F.min("w").alias("first"), F.max("w").alias("last"))


def minhash_join(left: DataFrame, right: DataFrame, similarity: float, r: int, tables: int = 8, seed: int = 7) -> DataFrame:
    """Return the r best (l, r, score) by Jaccard similarity of word sets among MinHash candidates.

    Candidates below ``similarity`` go; a pair at the threshold is missed with
    probability ``(1 - similarity) ** tables``.
    """
    hashing = HashingTF(inputCol="w", outputCol="v", numFeatures=1 << 20, binary=True)
    a, b = (hashing.transform(x.select("id", F.array_distinct(words("text")).alias("w")).where(F.size("w") > 0)) for x in (left, right))
    model = MinHashLSH(inputCol="v", outputCol="hashes", numHashTables=tables, seed=seed).fit(a)
    met = model.approxSimilarityJoin(a, b, 1 - similarity + 1e-9, distCol="apart")
    both, either = F.size(F.array_intersect("datasetA.w", "datasetB.w")), F.size(F.array_union("datasetA.w", "datasetB.w"))
    return top_r(met.select(F.col("datasetA.id").alias("l"), F.col("datasetB.id").alias("r"), (both / either).alias("score")), r, ["l", "r"])
