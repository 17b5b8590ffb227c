"""Streams around the methods: windows, frozen-weight soft selection, running statistics."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from textrel.functions.tokens import words
from textrel.functions.weights import term_freq, unit
from textrel.operators.search_batch import sim_join
from textrel.scratch import Scratch

#: Fixed schema of the events table as a stream source.
EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def file_stream(spark: SparkSession, folder: str, schema: str, glob: str = "*", per_batch: int | None = None) -> DataFrame:
    """Read parquet files of a folder as a stream."""
    reader = spark.readStream.schema(schema).option("pathGlobFilter", glob)
    return (reader.option("maxFilesPerTrigger", per_batch) if per_batch else reader).parquet(folder)


def table_stream(spark: SparkSession, sf_dir: str, table: str, schema: str, per_batch: int | None = None) -> DataFrame:
    """Read a given table as a stream, be it one parquet file or a folder of them."""
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/{table}.parquet")
    if path.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(path).isDirectory():
        return file_stream(spark, path.toString(), schema, "*.parquet", per_batch)
    return file_stream(spark, sf_dir, schema, f"{table}.parquet", per_batch)


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    raw = table_stream(spark, sf_dir, "events", EVENTS)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there into parquet and read the result."""
    scratch = Scratch(stream.sparkSession, "stream")
    if mode == "append":
        stream.writeStream.format("parquet").option("path", scratch.path("out")).option("checkpointLocation", scratch.path("log")).trigger(availableNow=True).start().awaitTermination()
    else:
        put = lambda batch, _: batch.write.mode("overwrite").parquet(scratch.path("out"))
        stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", scratch.path("log")).trigger(availableNow=True).start().awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(scratch.path("out"))


def count_by(stream: DataFrame, *keys: str | Column) -> DataFrame:
    return stream.groupBy(*keys).agg(F.count("*").alias("n"))


def windowed(stream: DataFrame, size: str, slide: str | None = None) -> DataFrame:
    """Count events by tumbling or sliding window and type."""
    return count_by(stream, F.window("ts", size, slide or size), "event_type").select(F.col("window.start").alias("start"), "event_type", "n")


def sessions(stream: DataFrame, gap: str) -> DataFrame:
    """Count events by user and session."""
    return count_by(stream, F.session_window("ts", gap), "user_id").select(F.col("session_window.start").alias("start"), "user_id", "n")


def late_counts(stream: DataFrame, delay: str, size: str) -> DataFrame:
    """Count by window under a watermark; rows later than ``delay`` are dropped."""
    return count_by(stream.withWatermark("ts", delay), F.window("ts", size)).select(F.col("window.start").alias("start"), "n")


def deduplicated(stream: DataFrame, delay: str, *keys: str) -> DataFrame:
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark(list(keys))


def interval_join(left: DataFrame, right: DataFrame, delay: str, span: str) -> DataFrame:
    """Join two streams (id, user_id, ts) on user within a time span."""
    a = left.select(F.col("event_id").alias("a"), F.col("user_id").alias("user_a"), F.col("ts").alias("ts_a")).withWatermark("ts_a", delay)
    b = right.select(F.col("event_id").alias("b"), F.col("user_id").alias("user_b"), F.col("ts").alias("ts_b")).withWatermark("ts_b", delay)
    near = F.expr(f"user_a = user_b AND ts_b >= ts_a AND ts_b <= ts_a + INTERVAL {span}")
    return a.join(b, near).select("a", "b")


def frozen_vectors(texts: DataFrame, snapshot: DataFrame) -> DataFrame:
    """Vectors of new texts (id, text) under a frozen table (term, inverse); unseen terms weigh nothing."""
    known = term_freq(texts).join(snapshot, "term")
    return unit(known.select("id", "term", ((1 + F.log("tf")) * F.log("inverse")).alias("w")).where("w > 0"))


def running_doc_freq(texts: DataFrame) -> DataFrame:
    """Count the texts that hold each term over a stream of (id, text); each text comes once."""
    held = texts.select(F.explode(F.array_distinct(words("text"))).alias("term"))
    return held.groupBy("term").agg(F.count("*").alias("df"))


def soft_select(stream: DataFrame, queries: DataFrame, snapshot: DataFrame, r: int, put: Callable[[DataFrame, int], None], log: str):
    """Score each batch of (id, text) against query vectors; ``put`` gets the batch's r best (l, r, score)."""

    def batch(df: DataFrame, number: int) -> None:
        put(sim_join(queries, frozen_vectors(df, snapshot), r)[0].drop("rank"), number)

    return stream.writeStream.foreachBatch(batch).option("checkpointLocation", log).trigger(availableNow=True).start()


def running_best(scored: DataFrame, r: int) -> DataFrame:
    """Keep each query's r best (query, id, score) over the whole stream, in state."""

    def step(key, parts, state):
        held = list(zip(*state.get)) if state.exists else []
        for part in parts:
            held += list(zip(part["id"].tolist(), part["score"].tolist()))
        held = sorted(held, key=lambda x: (-x[1], x[0]))[:r]
        state.update(tuple(map(list, zip(*held))))
        yield pd.DataFrame({"query": [key[0]] * len(held), "id": [i for i, _ in held], "score": [s for _, s in held]})

    return scored.groupBy("query").applyInPandasWithState(step, "query long, id long, score double", "ids array<long>, scores array<double>", "update", GroupStateTimeout.NoTimeout)
