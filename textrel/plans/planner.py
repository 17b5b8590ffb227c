"""Answers soft queries: literal order on the driver, bindings as rows of frames, or of arrays if all relations are small."""

from __future__ import annotations

import contextlib
import time
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from textrel.functions.similarity import verify
from textrel.functions.tokens import words
from textrel.functions.weights import borrowed, unit_vectors
from textrel.operators import pair_tasks, text_tasks
from textrel.operators.copies import different, told_apart
from textrel.operators.index import column_stats
from textrel.operators.rank import top_r
from textrel.operators.search_batch import SLACK, held, sim_join, similar, staged_probes, text_join
from textrel.plans import local
from textrel.plans.local import LocalPlan
from textrel.plans.query import SoftQuery, owner
from textrel.scratch import Scratch, bounded

#: Partial answers kept at each step of the greedy pass that finds a first threshold.
BEAM = 200
#: Rows and bytes of text of two relations with one literal between them that are searched in arrays on the driver; of more, texts are searched in tasks.
ALONE_ROWS, ALONE_BYTES = 20_000, 4 << 20


@dataclass
class PlanLog:
    """The start of each component, the literals in their order, each component's threshold, and what each pass did.

    ``passes`` has a row for each literal of each pass: the threshold, the
    literal's ends, and the partial answers left; ``opened`` the probes and
    postings of each similarity literal that bound a column, if asked for.
    ``search_seconds`` is what a search in arrays took once the vectors were there.
    """

    starts: list[str] = field(default_factory=list)
    steps: list[tuple[str, str]] = field(default_factory=list)
    thresholds: list[float] = field(default_factory=list)
    borrowed: dict[str, str] = field(default_factory=dict)
    passes: list[tuple[float, str, str, int]] = field(default_factory=list)
    opened: list[tuple[float, str, str, int, int]] = field(default_factory=list)
    search_seconds: float | None = None


class Planner:
    """Runs one query; vectors, statistics and probes are staged once and used by every threshold.

    With ``small``, relations that counts show to be small are searched in arrays on the driver.
    """

    def __init__(self, query: SoftQuery, unseen: str = "drop", slack: float = 0.0, explain: bool = False, small: bool = True):
        self.query, self.unseen, self.log = query.validate(), unseen, PlanLog()
        self.slack, self.explain, self.small = slack, explain, small
        some = next(iter(query.relations.values()))
        self.scratch = Scratch(some.frame.sparkSession, "query")
        self.bytes = 0
        self.plain: set[str] = set()  # relations without tuple scores whose keys differ
        self.sizes = self._measured()
        self._vectors: dict = {}
        self._probes: dict = {}
        self.runs = 0

    def _measured(self) -> dict[str, int]:
        """Count each relation's rows and the bytes of the columns that literals use, a relation at a time."""
        ends, sizes = {e for x in self.query.sims + self.query.eqs for e in x}, {}
        frames: dict[tuple, tuple[int, bool, int]] = {}
        for alias, rel in self.query.relations.items():
            used = sorted({e.partition(".")[2] for e in ends if owner(e) == alias})
            key = (id(rel.frame), *used)
            if key not in frames:
                texts = [F.coalesce(F.sum(F.octet_length(F.col(c).cast("string"))), F.lit(0)) for c in used]
                row = rel.frame.agg(F.count("*"), F.count_distinct(rel.key), *texts).first()
                frames[key] = row[0], row[0] == row[1], sum(row[2:])
            sizes[alias], keyed, held = frames[key]
            if keyed and not rel.score:
                self.plain.add(alias)
            self.bytes += held
        return sizes

    def _local(self) -> LocalPlan | None:
        """Bring small relations to the driver, after the counts have shown them to be small."""
        if not self.small or sum(self.sizes.values()) > local.MOST_ROWS or self.bytes > local.MOST_BYTES:
            return None
        ends = dict.fromkeys(e for x in self.query.sims for e in x)
        compared = {e for x in self.query.eqs for e in x}
        relations, positions = {}, {}
        same = self._same()
        for alias, rel in self.query.relations.items():
            used = sorted(e.partition(".")[2] for e in compared if owner(e) == alias)
            score = F.coalesce(F.col(rel.score).cast("double"), F.lit(0.0)) if rel.score else F.lit(1.0)
            table = rel.frame.select(F.col(rel.key).alias("id"), score.alias("s"), *[same(c).cast("string").alias(f"t{k}") for k, c in enumerate(used)]).toArrow()
            ids = table.column("id").to_pylist()
            if len(set(ids)) < len(ids) or None in ids or not all(isinstance(i, int) for i in ids):
                return None  # rows that share a key are told apart by the distributed plan alone
            relations[alias] = local.Relation(np.array(ids, np.int64), table.column("s").to_numpy(), {c: table.column(f"t{k}").to_pylist() for k, c in enumerate(used)})
            positions |= {e: {i: k for k, i in enumerate(ids)} for e in ends if owner(e) == alias}
        for e in ends:
            if e.startswith("$"):
                relations[e], positions[e] = local.Relation(np.zeros(1, np.int64), np.ones(1), {}), {0: 0}
        vectors = {e: self.vectors(e, staged=False).select("id", "term", "w").toArrow() for e in ends}
        return local.LocalPlan(relations, local.columns_of(vectors, positions))

    def vectors(self, end: str, staged: bool = True) -> DataFrame:
        """Return a variable's column vectors, or a constant's with weights borrowed from the first column it meets."""
        if end.startswith("$"):
            key = end
        else:
            alias, _, column = end.partition(".")
            if stored := self.query.relations[alias].stored.get(column):
                return stored.vectors
            key = (id(self.query.relations[alias].frame), column)
        if key not in self._vectors:
            if end.startswith("$"):
                target = next(b if a == end else a for a, b in self.query.sims if end in (a, b))
                alias, _, column = target.partition(".")
                self.log.borrowed[end] = target
                one = self.scratch.spark.createDataFrame([(0, self.query.constants[end[1:]])], "id long, text string")
                made = borrowed(one, self.query.relations[alias].column(column), self.unseen)
            else:
                made = unit_vectors(self.query.relations[alias].column(column))
            if not staged:
                return made
            self._vectors[key] = self.scratch.table(made, f"vectors-{len(self._vectors)}")
        return self._vectors[key]

    def probes(self, a: str, b: str) -> DataFrame:
        if (a, b) not in self._probes:
            alias, _, column = b.partition(".")
            stored = None if b.startswith("$") else self.query.relations[alias].stored.get(column)
            made = staged_probes(self.vectors(a), stored.stats if stored else column_stats(self.vectors(b)))
            self._probes[a, b] = self.scratch.table(made, f"probes-{len(self._probes)}")
        return self._probes[a, b]

    def order(self, part: set[str]) -> tuple[str, list[tuple[str, str, str]]]:
        """Choose where a component starts, constants first, else the smallest relation, and the literals' order."""
        size = lambda name: (not name.startswith("$"), self.sizes.get(name, 1), name)
        start = min(part, key=size)
        bound, steps = {start}, []
        left = [("sim", a, b) for a, b in self.query.sims if owner(a) in part] + [("eq", a, b) for a, b in self.query.eqs if owner(a) in part]
        while left:
            ready = [x for x in left if owner(x[1]) in bound or owner(x[2]) in bound]
            closed = [x for x in ready if owner(x[1]) in bound and owner(x[2]) in bound]
            kind, a, b = step = closed[0] if closed else min(ready, key=lambda x: (x[0] == "sim", size(owner(x[2] if owner(x[1]) in bound else x[1]))))
            left.remove(step)
            if owner(a) not in bound:
                a, b = b, a
            bound |= {owner(a), owner(b)}
            steps.append((kind, a, b))
        self.log.starts.append(start)
        self.log.steps += [(a, b) for _, a, b in steps]
        return start, steps

    def bind(self, frontier: DataFrame, alias: str) -> DataFrame:
        """Multiply in the tuple score of a newly bound alias."""
        rows = self.query.relations[alias].rows()
        return frontier.join(rows, frontier[alias] == rows["id"]).withColumn("score", F.col("score") * F.col("s")).drop("id", "s")

    def run(self, start: str, steps: list[tuple[str, str, str]], tau: float, beam: int | None = None) -> DataFrame:
        """Return a component's bindings of at least ``tau`` (all of positive score at 0).

        With ``beam`` only so many best partial answers go on from each step.
        """
        self.runs += 1
        spark = self.scratch.spark
        if start.startswith("$"):
            now = spark.createDataFrame([(0, 1.0)], f"`{start}` long, score double")
        else:
            now = self.query.relations[start].rows().select(F.col("id").alias(start), F.col("s").alias("score"))
        bound = {start}
        for kind, a, b in steps:
            u, v = owner(a), owner(b)
            keep = F.col("score") >= tau - SLACK if tau > 0 else F.col("score") > 0
            if kind == "eq":
                now = self._equal(now, a, b, bound)
            elif v in bound:
                pairs = now.select(F.col(f"`{u}`").alias("l"), F.col(f"`{v}`").alias("r")).distinct()
                scored = verify(pairs, self.vectors(a), self.vectors(b)).withColumnRenamed("score", "sim")
                now = now.join(scored, (now[f"`{u}`"] == scored["l"]) & (now[f"`{v}`"] == scored["r"]))
                now = now.withColumn("score", F.col("score") * F.col("sim")).drop("sim", "l", "r")
            else:
                best = now.groupBy(F.col(f"`{u}`").alias("l")).agg(F.max("score").alias("s"))
                if self.explain:
                    self._count_opened(best, a, b, tau)
                scored = similar(best, self.probes(a, b), self.vectors(b), tau).withColumnRenamed("score", "sim")
                now = now.join(scored, now[f"`{u}`"] == scored["l"]).withColumn("score", F.col("score") * F.col("sim")).drop("sim", "l")
                now = now.withColumnRenamed("r", v)
            if v not in bound and not v.startswith("$"):
                now = self.bind(now, v)
            bound |= {u, v}
            now = now.where(keep)
            if beam:
                now = held(now.orderBy(F.desc("score"), *[F.col(f"`{x}`") for x in sorted(bound)]), beam)
            else:
                now = self.scratch.table(now, f"run-{self.runs}-{len(bound)}-{kind}-{a}-{b}".replace("$", "_"))
            if self.explain:
                self.log.passes.append((tau, a, b, now.count()))
        return now

    def _count_opened(self, best: DataFrame, a: str, b: str, tau: float) -> None:
        opened = self.probes(a, b).join(best.withColumnRenamed("l", "id"), "id").where(F.col("s") * F.col("bound") >= tau - SLACK)
        row = opened.agg(F.count("*").alias("probes"), F.coalesce(F.sum("df"), F.lit(0)).alias("postings")).first()
        self.log.opened.append((tau, a, b, row["probes"], row["postings"]))

    def _same(self):
        """Return what texts must have in common to be equal."""
        return (lambda t: F.array_join(F.array_sort(words(t)), " ")) if self.query.eq_by == "vector" else F.col

    def _equal(self, now: DataFrame, a: str, b: str, bound: set[str]) -> DataFrame:
        (u, _, ca), (v, _, cb) = a.partition("."), b.partition(".")
        same = self._same()
        left = self.query.relations[u].column(ca).select(F.col("id").alias("l"), same("text").alias("tl"))
        right = self.query.relations[v].column(cb).select(F.col("id").alias("r"), same("text").alias("tr"))
        met = now.join(left, now[u] == left["l"]).drop("l")
        if v in bound:
            met = met.join(right, (met[v] == right["r"]) & (met["tl"] == right["tr"])).drop("r")
        else:
            met = met.join(right, met["tl"] == right["tr"]).withColumnRenamed("r", v)
        return met.drop("tl", "tr")

    def _alone(self, own: list[str], steps: list[tuple[str, str, str]]) -> tuple[str, str] | None:
        """Return the ends of a component's only literal, in the order of its aliases, if it compares two plain relations."""
        if self.explain or len(steps) != 1 or steps[0][0] != "sim" or len(own) != 2 or not self.plain.issuperset(own):
            return None
        return steps[0][1:] if owner(steps[0][1]) == own[0] else steps[0][:0:-1]

    def _searched_in_tasks(self) -> bool:
        """Tell whether the query is one literal between two plain relations of more than ``ALONE_ROWS`` rows or ``ALONE_BYTES``."""
        if self.explain or len(self.query.sims) != 1 or self.query.eqs or len(self.query.relations) != 2:
            return False
        ends = {owner(e) for e in self.query.sims[0]}
        return ends == self.plain and (sum(self.sizes.values()) > ALONE_ROWS or self.bytes > ALONE_BYTES)

    def _columns(self, ends: tuple[str, str], r: int | None) -> DataFrame:
        """Answer one literal between two columns: its r best pairs by a search, or all pairs where tasks find them."""
        named = [(self.query.relations[alias], column) for alias, _, column in (e.partition(".") for e in ends)]
        if not self.slack and not any(column in rel.stored for rel, column in named):
            texts = [rel.column(column) for rel, column in named]
            return pair_tasks.all_pairs_of_texts(*texts) if r is None else text_join(*texts, r)[0]
        a, b = (self.vectors(e) for e in ends)
        return pair_tasks.all_pairs(a, b) if r is None else sim_join(a, b, r, slack=self.slack)[0]

    def totals(self, alias: str, heads: dict[str, str]) -> DataFrame | None:
        """Return (*heads, matches, best, miss) of a query's whole answer, summed by columns of one of its relations where pairs are found; None unless it is one literal between two plain relations.

        ``heads`` names the columns. Different texts are compared once, whatever their copies.
        """
        parts = [self.order(p) for p in self.query.components()]
        other = [x for x in self.query.relations if x != alias]
        ends = self._alone([alias, *other], parts[0][1]) if len(parts) == 1 else None
        if not ends:
            return None
        rel, column = self.query.relations[alias], ends[0].partition(".")[2]
        named = {name: F.col(c) for name, c in heads.items()}
        if (found := self._of_different(ends)) is not None:
            firsts, found = found
            own = rel.frame.groupBy(told_apart(column).alias("__key"), *[c.alias(name) for name, c in named.items()]).agg(F.count("*").alias("__m"))
            own = own.join(firsts.select(F.col("key").alias("__key"), F.col("id").alias("l")), "__key")
        else:
            found = pair_tasks.totals(*(self.vectors(e) for e in ends))
            own = rel.frame.select(F.col(rel.key).alias("l"), *[c.alias(name) for name, c in named.items()], F.lit(1).alias("__m"))
        sums = [F.sum(F.col("matches") * F.col("__m")).alias("matches"), F.max("best").alias("best"), F.product(F.pow("miss", "__m")).alias("miss")]
        return own.join(found, "l").groupBy(*named).agg(*sums)

    def _of_different(self, ends: tuple[str, str]) -> tuple[DataFrame, DataFrame] | None:
        """Return the left column's different texts (key, id, n) and the totals of these ids; None if a column is stored or can't be weighed in tasks."""
        texts, firsts = [], None
        for e in ends:
            alias, _, column = e.partition(".")
            rel = self.query.relations[alias]
            if column in rel.stored:
                return None
            known, apart = different(rel.column(column), "firsts")
            firsts = known if firsts is None else firsts
            made = text_tasks.counted(apart)
            if made is None or not made.whole:
                return None
            texts.append((made, known))
        (left, _), (right, copies) = texts
        vectors = right.frame().join(bounded(copies.select("id", "n")), "id")
        return firsts, pair_tasks.totals(left, vectors)

    def answer(self, r: int | None = None, min_score: float | None = None) -> DataFrame:
        """Return the r best bindings, or all of at least ``min_score``, or all of positive score."""
        aliases = list(self.query.relations)
        if r is not None and not self._searched_in_tasks():
            with contextlib.suppress(local.TooLarge):
                if (plan := self._local()) is not None:
                    return self._answer_local(plan, r)
            self.log.starts, self.log.steps, self.log.thresholds, self.log.passes, self.log.opened = [], [], [], [], []
        parts = [self.order(p) for p in sorted(self.query.components(), key=min)]
        tops = []
        for n, (start, steps) in enumerate(parts):
            own = [a for a in aliases if a == start or a in {owner(e) for _, x, y in steps for e in (x, y)}]
            tau = min_score if r is None and min_score is not None and len(parts) == 1 else 0.0
            greedy = None
            if tau <= 0 and (ends := self._alone(own, steps)):
                self.log.thresholds.append(0.0)
                found = self._columns(ends, r).select(F.col("l").alias(own[0]), F.col("r").alias(own[1]), "score")
                tops.append(found if r is None and len(parts) == 1 else self.scratch.table(found, f"answers-{n}"))
                continue
            if r is not None and steps:
                greedy = self.run(start, steps, 0.0, max(BEAM, 2 * r))
                row = greedy.orderBy(F.desc("score")).limit(r).agg(F.count("*").alias("n"), F.min("score").alias("s")).first()
                tau = row["s"] if row["n"] == r else 0.0  # any r answers bound the r-th score from below
            self.log.thresholds.append(tau)
            found = self.run(start, steps, tau * (1 + self.slack)).select(*own, "score")
            if self.slack and greedy is not None:  # what the pass may have left out is within the factor of these
                found = found.unionByName(greedy.select(*own, "score")).groupBy(*own).agg(F.max("score").alias("score"))
            if r is not None:
                found = found.orderBy(F.desc(F.round("score", 9)), *own).limit(r)
            found = self.scratch.table(found, f"answers-{n}")
            tops.append(found)
        out = tops[0]
        for other in tops[1:]:  # r rows by r rows, or the caller asked for the whole product
            out = out.withColumnRenamed("score", "s1").crossJoin(other.withColumnRenamed("score", "s2")).withColumn("score", F.col("s1") * F.col("s2")).drop("s1", "s2")
        out = out.select(*aliases, "score")
        if r is not None:
            return top_r(out, r, aliases)
        return out if min_score is None else out.where(F.col("score") >= min_score)


    def _answer_local(self, plan: LocalPlan, r: int) -> DataFrame:
        """Answer from arrays: each component's r best, then the r best of their product."""
        began = time.perf_counter()
        aliases, rows = list(self.query.relations), [((), 1.0)]
        order: list[str] = []
        told = self.log if self.explain else None
        for part in sorted(self.query.components(), key=min):
            start, steps = self.order(part)
            own = [a for a in aliases if a in part]
            held, score = plan.run(start, steps, 0.0, max(BEAM, 2 * r), told)
            tau = float(np.sort(score)[-r]) if len(score) >= r and steps else 0.0
            self.log.thresholds.append(tau)
            some = dict(zip(zip(*(plan.relations[a].ids[held[a]].tolist() for a in own)), score.tolist())) if self.slack else {}
            held, score = plan.run(start, steps, tau * (1 + self.slack), None, told)
            some |= dict(zip(zip(*(plan.relations[a].ids[held[a]].tolist() for a in own)), score.tolist()))
            best = sorted(some.items(), key=lambda x: (-round(x[1], 9), x[0]))[:r]
            local.checked(len(rows) * len(best))
            rows, order = [(i + j, s * t) for i, s in rows for j, t in best], order + own
            place = [order.index(a) for a in aliases if a in order]
            rows = sorted(rows, key=lambda x: (-round(x[1], 9), [x[0][p] for p in place]))[:r]
        self.log.search_seconds = time.perf_counter() - began
        place = [order.index(a) for a in aliases]
        schema = ", ".join(f"`{a}` long" for a in aliases) + ", score double"
        found = self.scratch.spark.createDataFrame([(*(i[p] for p in place), s) for i, s in rows], schema)
        return top_r(found, r, aliases)


def answer(query: SoftQuery, r: int | None = None, min_score: float | None = None, unseen: str = "drop", slack: float = 0.0) -> DataFrame:
    """Answer a soft query: ids by alias and score, with the rank if ``r`` is given.

    With ``slack`` e the r scores are each within a factor 1 + e of the exact ones.
    """
    return explained(query, r, min_score, unseen, slack, explain=False)[0]


def explained(query: SoftQuery, r: int | None = None, min_score: float | None = None, unseen: str = "drop", slack: float = 0.0, explain: bool = True) -> tuple[DataFrame, PlanLog]:
    """Answer a soft query, and tell how: start, order, thresholds, passes, probes and postings."""
    if r is not None and r < 1:
        raise ValueError("r must be at least 1")
    planner = Planner(query, unseen, slack, explain)
    return planner.answer(r, min_score), planner.log
