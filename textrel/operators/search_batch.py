"""Best-first similarity search as a few rounds of joins.

For a bound text, the terms not yet used are always a suffix of its impact
order, so a search state is a probe (text, j) and its bound is a suffix sum. A
best-first search opens exactly the probes whose bound reaches the final r-th
score; any r verified answers give a score below which no probe matters.

The search seeds such a score from the probes with the shortest postings, then
opens probes by bands of falling bound. Every posting is read once: a band adds
to the partial sums that the bands before have left, the r-th best partial sum
raises the threshold, and a pair goes as soon as its sum and what its text's
unopened probes can still add stay below it. Only the pairs left at the end are
completed, by the unopened probes alone.

That is the plan for two large columns. If one column is small, the same search
runs inside tasks (``search_tasks``), as one join.

Two bounds hold for what probes from j on can add: the sum of their impacts,
and, by the inequality of Cauchy and Schwarz, the length of the text's vector
from j on times the length of what the other text has left. The lesser counts.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from textrel.functions.scores import clamp
from textrel.functions.weights import unit_vectors
from textrel.operators import search_large, search_tasks, text_tasks
from textrel.operators.index import column_stats, impact_order
from textrel.operators.rank import top_r
from textrel.operators.search_tasks import SLACK
from textrel.scratch import Scratch

#: Postings that the seed reads at most or so, and that one band reads before the threshold is looked at again.
SEED_POSTINGS, BAND_POSTINGS = 300_000, 4_000_000
#: Pairs that may be broadcast, after a count.
FEW = 500_000
#: Postings of a column that every executor may hold as an index (some 30 MB).
INDEX_ROWS = 1_000_000
#: Postings of a column, in indices, up to which its different texts are counted to see if one index can hold them.
MOST_DISTINCT = 64
#: Bins of bounds in the table of costs that the driver sees.
BINS = 200


@dataclass
class SearchLog:
    """What a search did: thresholds, and each band's bound with the probes it opened and the postings they read."""

    seeded: float = 0.0
    threshold: float = 0.0
    rounds: list[tuple[float, int, int]] = field(default_factory=list)
    completed: int = 0

    @property
    def probes(self) -> int:
        """Probes opened by all bands; no band opens one twice."""
        return sum(n for _, n, _ in self.rounds)

    @property
    def postings(self) -> int:
        """Postings read by all bands."""
        return sum(n for _, _, n in self.rounds)


class Costs:
    """Probes and postings by bin of bound and by length of postings list: a few thousand rows on the driver."""

    def __init__(self, probes: DataFrame):
        bins = F.least(F.lit(BINS), F.floor(F.col("bound") * BINS)).cast("int")
        size = F.floor(F.log2(F.greatest("df", F.lit(1)))).cast("int")
        counted = probes.groupBy(bins.alias("bin"), size.alias("size")).agg(F.count("*").alias("n"), F.sum("df").alias("postings"))
        self.cells = sorted((r["bin"], r["size"], r["n"], r["postings"]) for r in counted.collect())

    def work(self, low: float, high: float) -> tuple[int, int]:
        """Count, from above, the probes and postings of a band."""
        cells = [c for c in self.cells if int(low * BINS) <= c[0] < high * BINS]
        return sum(c[2] for c in cells), sum(c[3] for c in cells)

    def seeds(self, most: int) -> Column:
        """Choose probes with the shortest postings lists that read at most ``most`` postings; of one length, the best bounds."""
        left, whole = most, -1
        by_size: dict[int, list] = {}
        for b, size, _, p in self.cells:
            by_size.setdefault(size, []).append((b, p))
        for size in sorted(by_size):
            if sum(p for _, p in by_size[size]) > left:
                floor = BINS + 1
                for b, p in sorted(by_size[size], reverse=True):
                    if p > left:
                        break
                    left, floor = left - p, b
                some = (F.col("df") >= 2**size) & (F.col("df") < 2 ** (size + 1)) & (F.col("bound") * BINS >= floor)
                return (F.col("df") < 2 ** (whole + 1)) | some
            left, whole = left - sum(p for _, p in by_size[size]), size
        return F.lit(True)

    def next_low(self, tau: float, high: float, most: int) -> float:
        """Return the lower edge of a band below ``high`` that reads about ``most`` postings, not below ``tau``."""
        read = 0
        for b in sorted({c[0] for c in self.cells if c[0] < high * BINS}, reverse=True):
            read += sum(p for k, _, _, p in self.cells if k == b)
            if read >= most:
                return max(tau, min(b / BINS, high - 1 / BINS))
        return tau


def staged_probes(left: DataFrame, stats: DataFrame, cap: bool = True) -> DataFrame:
    """Return the probes of a column, with the lesser of both bounds."""
    probes = impact_order(left, stats, cap)
    return probes.withColumn("bound", F.least("bound", "norm"))


def meet(probes: DataFrame, right: DataFrame, keep=None, more: tuple[str, ...] = (), few: bool = False) -> DataFrame:
    """Return (l, r, part, seen): what probes of l add up to against r, and the squared length of r that they met.

    ``few`` says that the probes are ``FEW`` at most; they then go to where the right column is stored.
    """
    opened = probes.select(F.col("id").alias("l"), "term", F.col("w").alias("wl"), *more)
    opened = F.broadcast(opened) if few else opened
    met = opened.join(right.select(F.col("id").alias("r"), "term", F.col("w").alias("wr")), "term")
    met = met if keep is None else met.where(keep)
    return met.groupBy("l", "r", *more).agg(F.sum(F.col("wl") * F.col("wr")).alias("part"), F.sum(F.col("wr") * F.col("wr")).alias("seen"))


def with_rest(parts: DataFrame, shut: DataFrame) -> DataFrame:
    """Add ``most``, the best score that a pair can still reach when ``shut`` are its text's unopened probes, null if it has none."""
    rest = shut.groupBy(F.col("id").alias("l")).agg(F.max("bound").alias("rest"), *([F.max("norm").alias("length")] if "norm" in shut.columns else []))
    left = F.col("rest")
    if "norm" in shut.columns:
        left = F.least(left, F.col("length") * F.sqrt(F.greatest(F.lit(0.0), 1 - F.col("seen"))))
    return parts.join(rest, "l", "left").withColumn("most", F.col("part") + left).drop("rest", "length")


def complete(pairs: DataFrame, shut: DataFrame, right: DataFrame, few: bool = False) -> DataFrame:
    """Return (l, r, score) of pairs (l, r, part): their partial sums and what the unopened probes add.

    ``few`` says that a count has shown the pairs to be ``FEW`` at most; both
    columns are then met where they are stored.
    """
    asked = pairs.select("l", "r")
    if few:
        right = right.join(F.broadcast(asked.select(F.col("r").alias("id")).distinct()), "id", "left_semi")
        asked = F.broadcast(asked)
    later = asked.join(shut.select(F.col("id").alias("l"), "term", F.col("w").alias("wl")), "l")
    met = later.join(right.select(F.col("id").alias("r"), "term", F.col("w").alias("wr")), ["r", "term"])
    added = met.select("l", "r", (F.col("wl") * F.col("wr")).alias("part"))
    return pairs.select("l", "r", "part").unionByName(added).groupBy("l", "r").agg(clamp(F.sum("part")).alias("score"))


def reached(probes: DataFrame, opens: Column, right: DataFrame, reaches, keep=None) -> DataFrame:
    """Return (l, r, score) of the pairs that opened probes find and that can reach their threshold.

    ``opens`` is a condition on probes; ``reaches`` one on l's row of other
    ``probes`` columns, given the best score a pair can still have.
    """
    more = tuple(c for c in probes.columns if c not in ("id", "j", "term", "w", "df", "impact", "bound", "norm"))
    shut = probes.where(~opens)
    found = with_rest(meet(probes.where(opens), right, keep, more), shut).where(reaches(F.coalesce("most", "part")))
    return complete(found, shut, right)


def _rth(scored: DataFrame, r: int, by: str = "score") -> float:
    """Return the r-th best score, or 0 if there are fewer; r doubles at most reach the driver's one row."""
    row = scored.orderBy(F.desc(by)).limit(r).agg(F.count("*").alias("n"), F.min(by).alias("s")).first()
    return min(1.0, row["s"]) if row["n"] == r else 0.0


def held(df: DataFrame, rows: int) -> DataFrame:
    """Bring at most ``rows`` rows to the driver and hand them out again, so that later joins know how few they are."""
    return df.sparkSession.createDataFrame(df.limit(rows).collect(), df.schema)


def seeds(probes: DataFrame, right: DataFrame, r: int, costs: Costs, keep=None) -> DataFrame:
    """Return a few good pairs (l, r, score): the best partial sums over rare terms, completed."""
    opens = costs.seeds(max(SEED_POSTINGS, 50 * r))
    most = max(2 * r, 200)
    best = held(meet(probes.where(opens), right, keep, few=max(SEED_POSTINGS, 50 * r) <= FEW).orderBy(F.desc("part")).select("l", "r", "part"), most)
    return held(complete(F.broadcast(best), probes.where(~opens), right, few=True).orderBy(F.desc("score")), most)


def sim_join(
    left: DataFrame, right: DataFrame, r: int, keep=None, slack: float = 0.0, cap: bool = True, stats: DataFrame | None = None, index_rows: int = INDEX_ROWS, band: int = BAND_POSTINGS
) -> tuple[DataFrame, SearchLog]:
    """Return the r most similar pairs (l, r, score, rank) of two columns' unit vectors, and the log.

    If a count shows one column to have ``index_rows`` postings at most, it is
    indexed on every executor and the search runs inside tasks; else by bands.
    ``keep`` is a condition on l and r (for a self-join, by bands). With ``slack`` e the
    search may stop early: every score is within a factor 1 + e of the exact one.
    ``stats`` are the right column's statistics, if they are kept with its index.
    """
    scratch = Scratch(left.sparkSession, "sim-join")
    left, right = scratch.kept(left, "left"), scratch.kept(right, "right")
    sizes = left.count(), right.count()
    if keep is None and min(sizes) <= index_rows and r <= FEW:
        swapped = sizes[0] < sizes[1]
        return _merged(*search_tasks.search(*((right, left) if swapped else (left, right)), r, swapped, slack, cap), r)
    return _by_bands(left, right, r, keep, slack, cap, stats, band, scratch)


def _merged(found: DataFrame, work, r: int) -> tuple[DataFrame, SearchLog]:
    """Merge the tasks' best pairs."""
    best = held(found.orderBy(F.desc(F.round("score", 9)), "l", "r"), r)
    rows = best.collect()
    threshold = min(x["score"] for x in rows) if len(rows) == r else 0.0
    return top_r(best, r, ["l", "r"]), SearchLog(0.0, threshold, [(threshold, *(x.value for x in work))])


def text_join(left: DataFrame, right: DataFrame, r: int, index_rows: int = INDEX_ROWS) -> tuple[DataFrame, SearchLog]:
    """Return what ``sim_join`` returns for the unit vectors of two (id, text) columns.

    If one column is small, the other's texts are searched with where they are
    read, and its vectors are never stored; of two large ones neither's are.
    """
    a, b = text_tasks.counted(left), text_tasks.counted(right)
    if a and b and a.whole and b.whole and min(a.postings, b.postings) <= index_rows and r <= FEW:
        swapped = a.postings < b.postings
        large, small = (b, a) if swapped else (a, b)
        return _merged(*search_tasks.search_texts(large, small.frame(), r, swapped), r)
    if a and b and a.whole and b.whole and min(a.postings, b.postings) > index_rows and r <= FEW:
        if (found := _of_large(left, right, a, b, r, index_rows)) is not None:
            return found
    if a and b and min(a.postings, b.postings) > index_rows:
        scratch = Scratch(left.sparkSession, "text-join")
        kept = scratch.table(b.frame(), "right")
        if (probes := a.probes(column_stats(kept))) is not None:
            return _by_bands(None, kept, r, None, 0.0, True, None, BAND_POSTINGS, scratch, probes)
    return sim_join(*(unit_vectors(x) if v is None else v.frame() for x, v in ((left, a), (right, b))), r, index_rows=index_rows)


def _of_large(left: DataFrame, right: DataFrame, a, b, r: int, index_rows: int) -> tuple[DataFrame, SearchLog] | None:
    """Search the different texts of two large columns, and hand out what is found to their copies; None if too many terms are shared."""
    from textrel.operators.copies import different, told_apart

    scratch = Scratch(left.sparkSession, "large")
    (known_a, apart_a), (known_b, apart_b) = different(left, "left"), different(right, "right")
    a, b = search_large.told_once(a, apart_a), search_large.told_once(b, apart_b)
    swapped = b.postings < a.postings
    few, many = (b, a) if swapped else (a, b)
    if few.postings <= MOST_DISTINCT * index_rows and few.frame().count() <= index_rows:
        best, log = _merged(*search_tasks.search_texts(many, few.frame(), r, not swapped), r)
        best = best.drop("rank")
    else:
        stats = scratch.table(many.stats(), "stats")
        found, did = search_large.search(few, many, stats, r, swapped, Costs, max(SEED_POSTINGS, 50 * r), scratch)
        if found is None:
            return None
        l, m = (found.m, found.f) if swapped else (found.f, found.m)
        best = left.sparkSession.createDataFrame(list(zip(l.tolist(), m.tolist(), found.score.tolist())), "l long, r long, score double")
        log = SearchLog(did["seeded"], found.threshold, [(did["seeded"], did["probes"], did["postings"])], did["completed"])
    best = search_large.with_copies(best, (left, right), (known_a, known_b), told_apart, r)
    return top_r(held(best.orderBy(F.desc(F.round("score", 9)), "l", "r"), r), r, ["l", "r"]), log


def _by_bands(left, right, r, keep, slack, cap, stats, band, scratch, probes=None) -> tuple[DataFrame, SearchLog]:
    log = SearchLog()
    probes = (staged_probes(left, column_stats(right) if stats is None else stats, cap) if probes is None else probes).persist()
    costs = Costs(probes)
    seeded = seeds(probes, right, r, costs, keep)
    tau = log.seeded = _rth(seeded, r)  # a score that r pairs reach for certain
    sums, low = None, 2.0
    while low > tau * (1 + slack) and (low > 0 or sums is None):
        high, low = low, costs.next_low(tau * (1 + slack), low, band)
        inside = (F.col("bound") >= low - SLACK) & (F.col("bound") < high - SLACK if log.rounds else F.lit(True))
        log.rounds.append((low, *costs.work(low, high)))
        new = meet(probes.where(inside), right, keep, few=log.rounds[-1][1] <= FEW)
        if sums is not None:
            new = sums.unionByName(new).groupBy("l", "r").agg(F.sum("part").alias("part"), F.sum("seen").alias("seen"))
        shut = probes.where(F.col("bound") < low - SLACK)
        sums = with_rest(new, shut).where(F.coalesce("most", "part") >= tau - SLACK)
        sums = scratch.table(sums.drop("most"), f"sums-{len(log.rounds)}") if low > tau * (1 + slack) else sums.persist()
        tau = max(tau, _rth(sums, r, "part"))
    best = sums
    if "most" in sums.columns:
        best = sums.where(F.coalesce("most", "part") >= tau - SLACK)
    log.completed = best.count()
    best = complete(best, shut, right, log.completed <= FEW)
    if slack:  # what has not been opened is within the factor of the seeds
        best = best.unionByName(seeded).groupBy("l", "r").agg(F.max("score").alias("score"))
    ranked = best.orderBy(F.desc(F.round("score", 9)), "l", "r").limit(r)
    ranked = held(ranked, r) if r <= FEW else scratch.table(ranked, "best")
    log.threshold = max(tau, _rth(ranked, r))
    probes.unpersist()
    sums.unpersist()
    return top_r(ranked, r, ["l", "r"]), log


def similar(bounds: DataFrame, probes: DataFrame, right: DataFrame, tau: float) -> DataFrame:
    """Return (l, r, score) of the pairs that can still reach ``tau``.

    ``bounds`` gives each bound text l the best score ``s`` of a partial answer
    that holds it; a probe is opened if that score times its bound is enough.
    """
    own = probes.join(bounds.withColumnRenamed("l", "id"), "id")
    return reached(own, F.col("s") * F.col("bound") >= tau - SLACK, right, lambda most: F.col("s") * most >= tau - SLACK)
