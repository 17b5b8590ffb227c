"""Measures of accuracy and work."""

from __future__ import annotations

import contextlib
import os
import time
from collections.abc import Callable
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from textrel.functions.tokens import drop_terms, frequent_terms
from textrel.functions.weights import terms_of
from textrel.operators import pair_tasks
from textrel.operators.text_tasks import vectors_in_tasks
from textrel.scratch import Scratch


def judge(ranked: DataFrame, truth: DataFrame) -> DataFrame:
    """Mark each ranked pair (l, r, score, rank) as correct if ``truth`` holds (l, r)."""
    marked = truth.select("l", "r").distinct().withColumn("correct", F.lit(1))
    return ranked.join(marked, ["l", "r"], "left").withColumn("correct", F.coalesce("correct", F.lit(0)))


def of_ranked(ranked: DataFrame, left: DataFrame, right: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Return the rows of two columns whose ids are in ranked pairs, all that a truth needs to judge them."""
    return tuple(x.join(F.broadcast(ranked.select(F.col(end).alias("id")).distinct()), "id", "left_semi") for end, x in (("l", left), ("r", right)))


def curve(judged: DataFrame, relevant: int | None = None) -> DataFrame:
    """Return (rank, correct, found, precision[, recall]) at every rank of a top-r list."""
    so_far = F.sum("correct").over(Window.orderBy("rank"))  # r rows
    out = judged.select("rank", "correct", so_far.alias("found")).withColumn("precision", F.col("found") / F.col("rank"))
    return out if relevant is None else out.withColumn("recall", F.col("found") / F.lit(relevant))


def precision_at(judged: DataFrame, k: int) -> DataFrame:
    return judged.where(F.col("rank") <= k).agg((F.sum("correct") / F.lit(k)).alias("precision"))


def recall_at(judged: DataFrame, k: int, relevant: int) -> DataFrame:
    return judged.where(F.col("rank") <= k).agg((F.sum("correct") / F.lit(relevant)).alias("recall"))


def average_precision(judged: DataFrame, norm: str = "retrieved", relevant: int | None = None) -> DataFrame:
    """Average the precision at correct ranks over the correct pairs found, all relevant ones, or not at all."""
    found = curve(judged).where("correct = 1").agg(F.coalesce(F.sum("precision"), F.lit(0.0)).alias("total"), F.count("*").alias("hits"))
    by = {"retrieved": F.greatest("hits", F.lit(1)), "relevant": F.lit(relevant), "none": F.lit(1)}[norm]
    return found.select((F.col("total") / by).alias("average_precision"), "hits")


def audit(judged: DataFrame, first: int = 100) -> DataFrame:
    """List the pairs among the first ranks that the secondary key calls wrong."""
    return judged.where((F.col("rank") <= first) & (F.col("correct") == 0))


def probe_work(probes: DataFrame) -> DataFrame:
    """Count index accesses: probes and the postings they read."""
    return probes.agg(F.count("*").alias("probes"), F.coalesce(F.sum("df"), F.lit(0)).alias("postings"))


def answer_growth(left: DataFrame, right: DataFrame, correct: int, dropped: tuple[int, ...]) -> DataFrame:
    """Return (dropped, pairs, correct, ratio): the pairs of two (id, text) columns with a shared term, and their ratio to the correct ones.

    There is a row for each number of terms that are removed before, the most frequent ones of the left column.
    """
    scratch, out = Scratch(left.sparkSession, "growth"), None
    a, b = scratch.table(vectors_in_tasks(left), "left"), scratch.table(vectors_in_tasks(right), "right")
    for m in dropped:
        gone = F.broadcast(frequent_terms(terms_of(left), m)) if m else None  # m rows
        pairs = pair_tasks.count(drop_terms(a, gone), drop_terms(b, gone))
        one = pairs.select(F.lit(m).cast("long").alias("dropped"), "pairs", F.lit(correct).cast("long").alias("correct"))
        out = one if out is None else out.unionByName(one)
    return out.withColumn("ratio", F.col("pairs") / F.col("correct"))


def cpu_seconds(spark: SparkSession) -> float:
    """Return the CPU seconds of this driver, its JVM and their Python workers so far; in local mode that is all there is."""
    tick, found = os.sysconf("SC_CLK_TCK"), 0
    mine, jvm = os.getpid(), spark._jvm.java.lang.ProcessHandle.current().pid()
    children: dict[int, list[int]] = {}
    spent: dict[int, int] = {}
    for name in os.listdir("/proc"):
        if name.isdigit():
            with contextlib.suppress(OSError):  # ended meanwhile
                fields = Path(f"/proc/{name}/stat").read_text().rpartition(")")[2].split()
                children.setdefault(int(fields[1]), []).append(int(name))
                spent[int(name)] = sum(map(int, fields[11:15]))  # its own and its ended children's
    todo, seen = [mine, jvm], set()
    while todo:
        if (pid := todo.pop()) not in seen:
            seen.add(pid)
            found += spent.get(pid, 0)
            todo += children.get(pid, [])
    return found / tick


class Clock:
    """Adds up wall and CPU seconds of named steps."""

    def __init__(self):
        self.wall: dict[str, float] = {}
        self.cpu: dict[str, float] = {}

    def run(self, name: str, step: Callable):
        spark = SparkSession.getActiveSession()
        before, began = cpu_seconds(spark), time.perf_counter()
        out = step()
        self.wall[name] = round(self.wall.get(name, 0.0) + time.perf_counter() - began, 3)
        self.cpu[name] = round(self.cpu.get(name, 0.0) + cpu_seconds(spark) - before, 2)
        return out


def speedup(other: float, ours: float) -> float:
    return other / ours
