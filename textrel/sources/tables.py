"""Round trips through file formats, each with an explicit schema."""

from __future__ import annotations

from pyspark.sql import DataFrame

from textrel.scratch import Scratch


def round_trip(df: DataFrame, kind: str, by: str | None = None) -> DataFrame:
    """Write ``df`` in a format and read it back with its own schema; ``by`` partitions the files."""
    spark, path = df.sparkSession, Scratch(df.sparkSession, "round").path(kind)
    writer = df.write.partitionBy(by) if by else df.write
    writer.format(kind).save(path)
    return spark.read.format(kind).schema(df.schema).load(path)
