"""Staged tables in the folder that the whole cluster shares.

Iterative methods cut lineage by writing a frame and reading it back. The
folder is the session's ``spark.checkpoint.dir``; only a session within one
machine (tests, notebooks) may leave it unset and gets a local one. Frames that
an operator returns may read staged tables, so these stay until ``clear``.
"""

from __future__ import annotations

import os
import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows of a key and a few flags that every executor may hold at once (some tens of MB).
BROADCAST_ROWS = 1_000_000


def shared_root(spark: SparkSession) -> str:
    """Return the folder that driver and executors share."""
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not root:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        if found.isDefined():
            root = found.get()
    if not root:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        root = os.path.join(tempfile.gettempdir(), "checkpoints")
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def bounded(small: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """Mark a narrow stored frame for broadcast if a count shows it to be within bounds; else a shuffled join is left."""
    return F.broadcast(small) if small.count() <= rows else small


#: Folders of staged tables that this process has named.
_ROOTS: list[str] = []


def _delete(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def clear(spark: SparkSession) -> None:
    """Delete all staged tables of this process; results that have not been written elsewhere are lost."""
    while _ROOTS:
        _delete(spark, _ROOTS.pop())


class Scratch:
    """A folder of staged tables for one run of one operator."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.root = f"{shared_root(spark)}/{name}-{uuid.uuid4().hex}"
        _ROOTS.append(self.root)

    def path(self, name: str) -> str:
        return f"{self.root}/{name}"

    def table(self, df: DataFrame, name: str) -> DataFrame:
        """Write ``df`` as parquet under ``name`` and return it reread."""
        df.write.mode("overwrite").parquet(self.path(name))
        return self.spark.read.schema(df.schema).parquet(self.path(name))

    def kept(self, df: DataFrame, name: str) -> DataFrame:
        """Stage ``df`` unless it is nothing but a stored table already."""
        stored = df._jdf.queryExecution().analyzed().getClass().getSimpleName() == "LogicalRelation"
        return df if stored else self.table(df, name)

    def drop(self, name: str) -> None:
        """Delete a staged table that no later frame reads."""
        _delete(self.spark, self.path(name))
