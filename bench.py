"""Times the join workloads with every method and prints one JSON line.

Vectors and statistics are staged first and timed apart (``*_vectors``): the
published figures are for joins over indices in memory. Wall seconds stand in
``queries``, CPU seconds of the JVM and its Python workers in ``cpu``. ``work``
counts probes and the postings they read, ``average_precision`` judges the
answers, ``speedup`` compares with the baselines. Every method's answer is
checked against the naive join's.
"""

from __future__ import annotations

import json
import os
import sys
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"

#: Shares of the left column, for growth with n, and the r of each join's sweep.
SHARES = (25, 50, 100)
SWEEPS = {"w1_names": (100, 1000, 5000), "w1_titles": (100,), "w2_mentions": (100, 1000), "w4_passages": (100,)}


def session(cpus: str):
    from pyspark.sql import SparkSession

    settings = {
        "spark.sql.shuffle.partitions": cpus,
        "spark.driver.memory": "8g",
        "spark.ui.enabled": "false",
        "spark.ui.showConsoleProgress": "false",
        "spark.sql.session.timeZone": "UTC",
    }
    spark = SparkSession.builder.master(f"local[{cpus}]").config(map=settings).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


class Bench:
    """Runs the workloads of one data folder and gathers what they took."""

    def __init__(self, spark, sf: str):
        from textrel.operators.metrics import Clock
        from textrel.scratch import Scratch

        self.spark, self.sf, self.scratch, self.clock = spark, sf, Scratch(spark, "bench"), Clock()
        self.work: dict[str, dict] = {}
        self.precision: dict[str, float] = {}

    def warm_up(self) -> None:
        from textrel import registry

        for name in ("sim_join", "maxscore_join"):
            self.clock.run("warm_up", lambda name=name: registry.QUERIES[name](self.spark, "/root/testdata/sf0.001").collect())

    def staged(self, name: str, left, right):
        """Stage both columns' vectors and the right one's statistics."""
        from textrel.functions.weights import unit_vectors
        from textrel.operators.index import column_stats

        def vectors():
            return [self.scratch.table(unit_vectors(x(self.spark, self.sf)), f"{name}-{k}") for k, x in enumerate((left, right))]

        a, b = self.clock.run(f"{name}_vectors", vectors)
        stats = self.clock.run(f"{name}_stats", lambda: self.scratch.table(column_stats(b), f"{name}-stats"))
        return a, b, stats

    def methods(self, tag: str, a, b, stats) -> None:
        """Run all three methods for the ten best pairs; they must agree."""
        from textrel.operators import baselines, index, metrics
        from textrel.operators.search_batch import sim_join

        def best_first():
            found, log = sim_join(a, b, 10, stats=stats)
            return found.collect(), log

        answers = {}
        answers["best_first"], log = self.clock.run(f"{tag}_best_first", best_first)
        answers["maxscore"] = self.clock.run(f"{tag}_maxscore", lambda: baselines.maxscore(a, b, 10).collect())
        answers["naive"] = self.clock.run(f"{tag}_naive", lambda: baselines.naive(a, b, 10).collect())
        pairs = {m: [(x.l, x.r) for x in sorted(rows, key=lambda x: x.rank)] for m, rows in answers.items()}
        if pairs["best_first"] != pairs["naive"] or pairs["maxscore"] != pairs["naive"]:
            raise AssertionError(f"{tag}: the methods disagree")
        probes = self.scratch.table(index.impact_order(a, stats), f"{tag}-probes")
        count = lambda df: [int(v) for v in metrics.probe_work(df).first()]
        self.work[tag] = {"best_first": [log.probes, int(log.postings)], "maxscore": count(baselines.maxscore_probes(a, b, 10)), "naive": count(probes)}

    def join(self, name: str, left, right, sweep_n: bool, same_id: bool) -> None:
        from pyspark.sql import functions as F

        from textrel.operators import metrics
        from textrel.operators.search_batch import sim_join

        a, b, stats = self.staged(name, left, right)
        for share in SHARES if sweep_n else (100,):
            part = a if share == 100 else self.scratch.table(a.where(F.pmod(F.xxhash64("id"), F.lit(100)) < share), f"{name}-{share}")
            self.methods(f"{name}_{share}", part, b, stats)
        for r in SWEEPS[name]:
            found = self.clock.run(f"{name}_r{r}", lambda r=r: sim_join(a, b, r, stats=stats)[0].collect())
            if same_id and r == 1000:
                judged = self.spark.createDataFrame([(x.rank, int(x.l == x.r)) for x in found], "rank long, correct int")
                self.precision[name] = round(metrics.average_precision(judged).first()[0], 4)

    def queries(self) -> None:
        """Time whole queries, with vectors and all, and the search of four- and five-way ones alone."""
        from textrel import registry
        from textrel.plans.planner import Planner
        from textrel.queries import soft

        for name in ("key_chain", "w6_schema_variants"):
            rows = self.clock.run(name, lambda name=name: registry.QUERIES[name](self.spark, self.sf).collect())
            if name == "w6_schema_variants":
                self.precision |= {f"{r.left_schema} x {r.right_schema}": r.average_precision for r in rows}
        for name in ("four_way", "five_way"):
            planner = Planner(getattr(soft, name)(self.spark, "/root/testdata/sf0.01"))  # hundreds to a thousand rows, as published
            self.clock.run(name, lambda planner=planner: planner.answer(10).collect())
            self.clock.wall[f"{name}_search"] = round(planner.log.search_seconds, 4)


def main() -> None:
    from textrel.operators.metrics import speedup
    from textrel.session import ship
    from textrel.sources import relations as R

    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = session(os.environ.get("BENCH_CPUS", "8"))
    ship(spark)
    bench = Bench(spark, sf)
    bench.warm_up()
    bench.join("w1_names", R.names, R.variants, sweep_n=True, same_id=True)
    bench.join("w1_titles", R.titles, R.first_sentences, sweep_n=False, same_id=False)
    bench.join("w2_mentions", R.titles, R.stories, sweep_n=True, same_id=False)
    bench.join("w4_passages", R.passages, R.stories, sweep_n=False, same_id=False)
    bench.queries()
    wall = bench.clock.wall
    faster = {tag: {m: round(speedup(wall[f"{tag}_{m}"], wall[f"{tag}_best_first"]), 2) for m in ("maxscore", "naive")} for tag in bench.work}
    headline = round(sum(v for k, v in wall.items() if k.endswith("_100_best_first")), 3)
    out = {"metric": "best_first_top10_joins_total", "value": headline, "unit": "sec", "queries": wall, "sf": Path(sf).name}
    print(json.dumps(out | {"cpu": bench.clock.cpu, "speedup": faster, "work": bench.work, "average_precision": bench.precision}))


if __name__ == "__main__":
    main()
