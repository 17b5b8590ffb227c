"""Columns with many equal texts: the different texts are compared, and what is found holds for their copies."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from textrel.functions.weights import unit_vectors
from textrel.operators.rank import top_r
from textrel.operators.search_batch import sim_join
from textrel.scratch import Scratch, bounded


def _first(column: DataFrame, r: int) -> DataFrame:
    """Return (id, text, nth) of the r least ids of each text; a text that is null has no vector and goes."""
    place = F.row_number().over(Window.partitionBy("text").orderBy("id"))
    return column.where("text IS NOT NULL").select("id", "text", place.alias("nth")).where(F.col("nth") <= r)


def told_apart(text: Column | str) -> Column:
    """Return what stands for a text where texts are grouped: its SHA-256."""
    return F.sha2(text, 256)


def different(column: DataFrame, name: str) -> tuple[DataFrame, DataFrame]:
    """Return (key, id, n) of each different text of an (id, text) column of distinct ids: its least id and its number of copies; and (id, text, n) of these ids."""
    firsts = column.groupBy(told_apart("text").alias("key")).agg(F.min("id").alias("id"), F.count("*").alias("n"))
    firsts = Scratch(column.sparkSession, "different").table(firsts, name)
    return firsts, column.join(bounded(firsts.select("id", "n")), "id").select("id", "text", "n")


def best_of_copies(left: DataFrame, right: DataFrame, r: int) -> DataFrame:
    """Return the r most similar pairs (l, r, score, rank) of two (id, text) columns.

    All rows count in the weights, but the least id of each text stands for it in
    the search. That is exact: pairs of equal score go by l, then r, so if r pairs
    of representatives come before a pair of them, they come before any pair of
    its copies. For the same reason a text's r least ids are enough of it.
    """
    scratch = Scratch(left.sparkSession, "copies")
    members = scratch.table(_first(left, r), "left"), scratch.table(_first(right, r), "right")
    own = [unit_vectors(x.select("id", "text")).join(m.where("nth = 1").select("id"), "id", "left_semi") for x, m in zip((left, right), members)]
    best = scratch.table(sim_join(*own, r)[0].drop("rank"), "best")
    for end, m in zip("lr", members):
        asked = m.where("nth = 1").select(F.col("id").alias(end), "text").join(F.broadcast(best.select(end).distinct()), end)
        copies = m.select(F.col("id").alias(f"{end}_copy"), "text").join(F.broadcast(asked), "text").drop("text")
        best = best.join(copies, end).drop(end).withColumnRenamed(f"{end}_copy", end)
    return top_r(best.select("l", "r", "score"), r, ["l", "r"])
