"""What the best-first join is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from textrel.functions.scores import clamp
from textrel.functions.similarity import as_maps
from textrel.functions.tokens import words
from textrel.operators.index import column_stats, impact_order
from textrel.operators.pair_tasks import best_of_each, totals
from textrel.operators.rank import top_r
from textrel.operators.search_batch import meet, reached
from textrel.scratch import Scratch

#: Probes of a text that give its first threshold.
FIRST = 3
#: Texts of a side that every task of a cross product may hold at once.
CROSS_ROWS = 20_000


def _best_per_left(scored: DataFrame, r: int) -> DataFrame:
    order = Window.partitionBy("l").orderBy(F.desc(F.round("score", 9)), "r")
    return scored.withColumn("nth", F.row_number().over(order)).where(F.col("nth") <= r).drop("nth")


def naive(left: DataFrame, right: DataFrame, r: int) -> DataFrame:
    """Rank the right column for every left text through the index, unpruned, and merge the lists."""
    return top_r(best_of_each(left, right, r), r, ["l", "r"])


def _floors(left: DataFrame, right: DataFrame, r: int) -> DataFrame:
    """Return all probes with ``floor``, the r-th best sum that their text's first probes alone find."""
    probes = impact_order(left, column_stats(right)).drop("norm")
    first = meet(probes.where(F.col("j") <= FIRST), right).withColumnRenamed("part", "score")
    own = _best_per_left(first, r).groupBy("l").agg(F.count("*").alias("n"), F.min("score").alias("s"))
    floor = own.select(F.col("l").alias("id"), F.when(F.col("n") >= r, F.col("s")).otherwise(0.0).alias("floor"))
    return probes.join(floor, "id")


_OPENS = "bound >= floor - 1e-8"


def maxscore_probes(left: DataFrame, right: DataFrame, r: int) -> DataFrame:
    """Return the probes that per-text pruning opens: those whose bound reaches the text's own r-th score."""
    return _floors(left, right, r).where(_OPENS).drop("floor")


def maxscore(left: DataFrame, right: DataFrame, r: int) -> DataFrame:
    """Rank the right column for every left text, opening no term that cannot change its list, and merge."""
    probes = Scratch(left.sparkSession, "maxscore").table(_floors(left, right, r), "probes")
    scored = reached(probes, F.expr(_OPENS), right, lambda most: most >= F.col("floor") - 1e-8)
    return top_r(_best_per_left(scored, r), r, ["l", "r"])


def cross(left: DataFrame, right: DataFrame, r: int) -> DataFrame:
    """Score every pair of rows, whatever their number.

    Both columns are staged as maps; the rows of the larger one are dealt evenly,
    and the smaller one goes to every task if it has at most ``CROSS_ROWS`` texts.
    """
    scratch = Scratch(left.sparkSession, "cross")
    made = lambda v: as_maps(v).select("id", "vector", F.map_entries("vector").alias("terms"))
    a, b = scratch.table(made(left), "left"), scratch.table(made(right), "right")
    dealt = 4 * left.sparkSession.sparkContext.defaultParallelism
    swapped, small = a.count() > b.count(), min(a.count(), b.count())
    a = a.select(F.col("id").alias("l"), F.col("vector").alias("a"), F.col("terms").alias("ta")).repartition(dealt)
    b = b.select(F.col("id").alias("r"), F.col("vector").alias("b"), F.col("terms").alias("tb")).repartition(dealt)
    if small <= CROSS_ROWS:
        a, b = (a, F.broadcast(b)) if swapped else (F.broadcast(a), b)
    add = lambda other: lambda s, x: s + F.coalesce(F.try_element_at(F.col(other), x["key"]) * x["value"], F.lit(0.0))
    short = F.size("ta") <= F.size("tb")  # a look-up walks a map, so the longer one is walked fewer times
    score = clamp(F.when(short, F.aggregate("ta", F.lit(0.0), add("b"))).otherwise(F.aggregate("tb", F.lit(0.0), add("a"))))
    return top_r(a.crossJoin(b).select("l", "r", score.alias("score")).where("score > 0"), r, ["l", "r"])


def static_plan(left: DataFrame, right: DataFrame) -> DataFrame:
    """Bind each left text and fetch all similar right ones: (l, matches, best)."""
    return totals(left, right).select("l", "matches", "best")


def exact_join(left: DataFrame, right: DataFrame) -> DataFrame:
    """Join (id, text) columns on equal strings."""
    return left.select(F.col("id").alias("l"), "text").join(right.select(F.col("id").alias("r"), "text"), "text").select("l", "r")


def normal_form(text):
    """Reduce a name by hand-made rules: lower case, no leading article, no legal suffix, sorted words."""
    bare = F.regexp_replace(F.regexp_replace(F.lower(text), r"^the ", ""), r" (inc|ltd)$", "")
    return F.array_join(F.array_sort(words(bare)), " ")


def normalised_join(left: DataFrame, right: DataFrame) -> DataFrame:
    """Join (id, text) columns on their normal forms."""
    return exact_join(left.select("id", normal_form("text").alias("text")), right.select("id", normal_form("text").alias("text")))


def global_key_join(left: DataFrame, right: DataFrame) -> DataFrame:
    """Join (id, key) frames on a secondary key."""
    return left.select(F.col("id").alias("l"), "key").join(right.select(F.col("id").alias("r"), "key"), "key").select("l", "r")


def containment_join(left: DataFrame, right: DataFrame) -> DataFrame:
    """Join (id, text) columns where the right text contains the left one.

    The longest word that stands whole inside the left text must be a word of
    the right one, so texts meet on it; one without such a word is tried against all.
    """
    inner = words("text")
    inner = F.slice(inner, 2, F.greatest(F.size(inner) - 2, F.lit(0)))
    longest = F.array_max(F.transform(inner, lambda w: F.struct(F.length(w).alias("n"), w.alias("w"))))["w"]
    asked = left.select(F.col("id").alias("l"), F.col("text").alias("part"), longest.alias("word"))
    texts = right.select(F.col("id").alias("r"), "text")
    held = texts.select("r", F.explode(F.array_distinct(words("text"))).alias("word"))
    met = asked.where("word IS NOT NULL").join(held, "word").select("l", "part", "r").join(texts, "r")
    short = asked.where("word IS NULL").select("l", "part").crossJoin(texts).select("r", "l", "part", "text")
    return met.unionByName(short).where(F.col("text").contains(F.col("part"))).select("l", "r")


def key_chain(*columns: DataFrame) -> DataFrame:
    """Join k (id, text) columns on equal keys, as a conventional database would."""
    out = columns[0].select(F.col("id").alias("p1"), "text")
    for k, column in enumerate(columns[1:], 2):
        out = out.join(column.select(F.col("id").alias(f"p{k}"), "text"), "text")
    return out.drop("text")
