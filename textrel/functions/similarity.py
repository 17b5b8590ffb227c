"""Cosine similarity of unit vectors, by pair and for whole columns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from textrel.functions.scores import clamp
from textrel.operators import pair_tasks


def dot(a: Column | str, b: Column | str) -> Column:
    """Return the cosine of two unit vectors held as map<term, weight>."""
    a, b = (F.col(x) if isinstance(x, str) else x for x in (a, b))
    return clamp(F.aggregate(F.map_keys(a), F.lit(0.0), lambda s, t: s + F.coalesce(F.try_element_at(b, t) * F.try_element_at(a, t), F.lit(0.0))))


def as_maps(vectors: DataFrame) -> DataFrame:
    """Return (id, vector) with each vector as a map; meant for short texts."""
    return vectors.groupBy("id").agg(F.map_from_entries(F.collect_list(F.struct("term", "w"))).alias("vector"))


def all_pairs(left: DataFrame, right: DataFrame) -> DataFrame:
    """Return (l, r, score) of every pair with a shared term: the full answer of one similarity literal."""
    met = left.select(F.col("id").alias("l"), "term", F.col("w").alias("wl")).join(right.select(F.col("id").alias("r"), "term", F.col("w").alias("wr")), "term")
    return met.groupBy("l", "r").agg(clamp(F.sum(F.col("wl") * F.col("wr"))).alias("score"))


def verify(pairs: DataFrame, left: DataFrame, right: DataFrame) -> DataFrame:
    """Score distinct pairs (l, r) exactly; pairs are joined to one vector at a time, long form."""
    own = pairs.join(left.select(F.col("id").alias("l"), "term", F.col("w").alias("wl")), "l")
    met = own.join(right.select(F.col("id").alias("r"), "term", F.col("w").alias("wr")), ["r", "term"])
    return met.groupBy("l", "r").agg(clamp(F.sum(F.col("wl") * F.col("wr"))).alias("score"))


def materialise(left: DataFrame, right: DataFrame, path: str, min_score: float = 0.0) -> DataFrame:
    """Store the pairs of at least ``min_score`` as a relation with scores, and read it back."""
    pairs = pair_tasks.all_pairs(left, right, min_score)
    pairs.write.mode("overwrite").parquet(path)
    return left.sparkSession.read.schema(pairs.schema).parquet(path)
