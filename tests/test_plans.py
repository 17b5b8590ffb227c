"""Physical plans that the library counts on."""

from pathlib import Path

from pyspark.sql import functions as F

from textrel import registry, scratch
from textrel.functions import weights
from textrel.operators.index import write_index
from textrel.scratch import Scratch
from textrel.sources import relations as R


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_pushdown_and_pruning(spark, sf):
    text = plan(registry.QUERIES["src_pruned"](spark, sf))
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThanOrEqual(l_quantity,49.0)]" in text
    assert "l_extendedprice" not in text.split("ReadSchema")[1]


def test_vectors_read_two_columns_and_run_no_python(spark, sf):
    text = plan(weights.unit_vectors(R.stories(spark, sf)))
    assert "ReadSchema: struct<doc_id:bigint,text:string>" in text
    assert not any(x in text for x in ("Python", "Pandas", "Arrow", "CartesianProduct"))


def test_bucketed_index_joins_without_its_exchange(spark, sf):
    scratch = Scratch(spark, "plan")
    stored = write_index(weights.unit_vectors(R.passages(spark, sf)), "plan_postings", scratch.path("p"), 4)
    try:
        other = weights.terms_of(R.titles(spark, sf)).select("term").distinct().hint("merge")
        text = plan(stored.hint("merge").join(other, "term"))
        assert text.count("Exchange hashpartitioning(term") <= 2  # both are of the titles' side
        assert "Bucketed: true" in text
    finally:
        spark.sql("DROP TABLE plan_postings")


def test_join_strategies(spark, sf):
    for name, node in (("join_broadcast", "BroadcastHashJoin"), ("join_sort_merge", "SortMergeJoin"), ("join_shuffle_hash", "ShuffledHashJoin")):
        assert node in plan(registry.QUERIES[name](spark, sf))


def test_stream_pieces(spark, tmp_path):
    from textrel.streaming import streams as S

    rows = [(1, "2024-01-01 00:00:00"), (2, "2024-01-01 01:00:00"), (3, "2024-01-10 00:00:00")]
    late = [(4, "2024-01-01 00:30:00"), (5, "2024-01-20 00:00:00"), (6, "2024-01-21 00:00:00")]
    for n, part in enumerate((rows, [(7, "2024-01-11 00:00:00")], late)):
        spark.createDataFrame(part, "event_id long, at string").select("event_id", F.col("at").cast("timestamp").alias("ts")).coalesce(1).write.parquet(f"{tmp_path}/in/{n}")
    stream = S.file_stream(spark, f"{tmp_path}/in/*", "event_id long, ts timestamp", per_batch=1)
    seen = S.drain(S.late_counts(stream, "1 day", "1 day"))
    assert sorted((r.start.day, r.n) for r in seen.collect()) == [(1, 2), (10, 1), (11, 1)]  # row 4 came too late, the last days are still open


def test_running_best(spark, tmp_path):
    from textrel.streaming import streams as S

    for n, part in enumerate(([(1, 10, 0.5), (1, 11, 0.9)], [(1, 12, 0.7), (2, 13, 0.1)])):
        spark.createDataFrame(part, "query long, id long, score double").coalesce(1).write.parquet(f"{tmp_path}/in/{n}")
    out = []
    stream = S.running_best(S.file_stream(spark, f"{tmp_path}/in/*", "query long, id long, score double", per_batch=1), 2)
    put = lambda df, n: out.append(sorted(map(tuple, df.collect())))
    stream.writeStream.outputMode("update").foreachBatch(put).option("checkpointLocation", f"{tmp_path}/log").trigger(availableNow=True).start().awaitTermination()
    assert out[-1] == [(1, 11, 0.9), (1, 12, 0.7), (2, 13, 0.1)]


def test_staged_tables_are_cleared(spark, monkeypatch):
    monkeypatch.setattr(scratch, "_ROOTS", [])
    some = Scratch(spark, "test")
    some.table(spark.range(3), "some")
    folder = Path(some.root.removeprefix("file:"))
    assert folder.exists()
    scratch.clear(spark)
    assert not folder.exists()
