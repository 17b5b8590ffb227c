"""Soft views: unions of soft queries under one head, scored by noisy-or."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from textrel.functions.scores import noisy_or
from textrel.plans.planner import Planner, answer
from textrel.plans.query import SoftQuery, TextRelation, owner
from textrel.scratch import Scratch


@dataclass
class Clause:
    """A head of variables (alias.column) over a body."""

    head: list[str]
    body: SoftQuery

    def validate(self) -> "Clause":
        self.body.validate()
        for end in self.head:
            alias, _, column = end.partition(".")
            if alias not in self.body.relations or column not in self.body.relations[alias].frame.columns:
                raise ValueError(f"head variable {end} is not in the body")
        return self


@dataclass
class SoftView:
    """Clauses of one arity; ``names`` name the head's columns."""

    names: list[str]
    clauses: list[Clause]

    def validate(self) -> "SoftView":
        if not self.clauses:
            raise ValueError("a view needs a clause")
        for clause in self.clauses:
            if len(clause.validate().head) != len(self.names):
                raise ValueError("the clauses' heads differ in arity")
        return self


def project_head(clause: Clause, bindings: DataFrame, names: list[str], by: str = "text") -> DataFrame:
    """Return head columns and score of bindings; heads are texts, or row ids with ``by='row'``."""
    out = bindings
    for k, (end, name) in enumerate(zip(clause.head, names)):
        alias, _, column = end.partition(".")
        if by == "row":
            out = out.withColumn(f"__h{k}", F.col(alias))
        else:
            texts = clause.body.relations[alias].column(column).select(F.col("id").alias(f"__i{k}"), F.col("text").alias(f"__h{k}"))
            out = out.join(texts, out[alias] == texts[f"__i{k}"]).drop(f"__i{k}")
    kept = [x for x in bindings.columns if x not in clause.body.relations]
    return out.select(*[F.col(f"__h{k}").alias(name) for k, name in enumerate(names)], *kept)


def support(view: SoftView, r: int | None = None, by: str = "text") -> DataFrame:
    """Return (clause, head, score) of every answer, or of each clause's r best with their rank."""
    parts = [project_head(c, answer(c.body, r), view.names, by).withColumn("clause", F.lit(n)) for n, c in enumerate(view.validate().clauses)]
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out.where("score > 0")


def totals(view: SoftView, by: str = "text") -> DataFrame:
    """Return (clause, head, answers, best, miss) of every support: its size, its best score, and the product of its scores' complements.

    A clause of one similarity literal whose head stands on one relation is
    summed by that relation where its pairs are found; others list their answers.
    """
    sums = [F.sum("matches").alias("answers"), F.max("best").alias("best"), F.product("miss").alias("miss")]
    out = None
    for n, clause in enumerate(view.validate().clauses):
        alias = owner(clause.head[0])
        found = None
        if {owner(end) for end in clause.head} == {alias}:
            key = clause.body.relations[alias].key
            found = Planner(clause.body).totals(alias, {name: key if by == "row" else end.partition(".")[2] for end, name in zip(clause.head, view.names)})
        if found is None:
            each = project_head(clause, answer(clause.body), view.names, by).where("score > 0")
            found = each.select(*view.names, F.lit(1).cast("long").alias("matches"), F.col("score").alias("best"), (1 - F.col("score")).alias("miss"))
        one = found.groupBy(*view.names).agg(*sums).withColumn("clause", F.lit(n))
        out = one if out is None else out.unionByName(one)
    return out


def _scored(supports: DataFrame, view: SoftView) -> DataFrame:
    return supports.groupBy(*view.names).agg(noisy_or("score").alias("score"))


def materialise(view: SoftView, r: int | None = None, by: str = "text") -> DataFrame:
    """Return the view's tuples with noisy-or scores, exact without ``r``, else from each clause's r best."""
    if r is None:
        return totals(view, by).groupBy(*view.names).agg((1 - F.product("miss")).alias("score"))
    return _scored(support(view, r, by), view)


def convergence(view: SoftView, rs: list[int]) -> DataFrame:
    """Compare top-r materialisations with the exact one: tuples, largest and mean shortfall for each r."""
    some = next(iter(view.clauses[0].body.relations.values()))
    scratch = Scratch(some.frame.sparkSession, "convergence")
    exact = scratch.table(materialise(view).withColumnRenamed("score", "exact"), "exact")
    most = scratch.table(support(view, max(rs)), "most")  # the r best of a clause are the first r of these
    out = None
    for r in rs:
        gap = exact.join(_scored(most.where(F.col("rank") <= r), view), view.names, "left").select((F.col("exact") - F.coalesce("score", F.lit(0.0))).alias("gap"), F.col("score").isNotNull().cast("long").alias("held"))
        one = gap.agg(F.sum("held").alias("tuples"), F.max("gap").alias("max_gap"), F.avg("gap").alias("mean_gap")).withColumn("r", F.lit(r).cast("long"))
        out = one if out is None else out.unionByName(one)
    return out


def store(view: SoftView, path: str, r: int | None = None) -> TextRelation:
    """Write a view as parquet and return it as a base relation with scores, with a key of its own."""
    made = materialise(view, r)
    key = F.monotonically_increasing_id().alias("id")  # unique, fixed once written, and rising with the names
    made.orderBy(*view.names).select(key, *view.names, "score").write.mode("overwrite").parquet(path)
    return TextRelation(made.sparkSession.read.parquet(path), score="score")
