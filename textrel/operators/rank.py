"""The r best answers, in a fixed order."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def top_r(answers: DataFrame, r: int, keys: list[str]) -> DataFrame:
    """Return the r best rows with their rank; scores equal to nine places go by ``keys``."""
    if r < 1:
        raise ValueError("r must be at least 1")
    order = [F.desc(F.round("score", 9)), *keys]
    best = answers.orderBy(*order).limit(r)  # per-task heaps, then r rows in one task
    return best.withColumn("rank", F.row_number().over(Window.orderBy(*order)).cast("long"))
