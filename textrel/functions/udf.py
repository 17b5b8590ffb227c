"""Functions for SQL text and for Python pipelines, beside the native expressions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructType

from textrel.functions.tokens import WORD
from textrel.operators.index import column_stats, postings


@F.pandas_udf(DoubleType())
def noisy_or_grouped(scores: pd.Series) -> float:
    """Noisy-or as a grouped aggregate over Arrow batches; equal to the native product."""
    return float(1 - np.prod(1 - scores.to_numpy()))


@F.udtf(returnType=StructType().add("pos", "integer").add("term", "string"))
class Tokenize:
    """Table function: the words of a text with their places."""

    def eval(self, text: str):
        import regex

        for pos, term in enumerate(regex.findall(WORD, (text or "").lower())):
            yield pos, term


def register(spark: SparkSession) -> None:
    """Create the temporary functions words, noisy_or_of, cosine and tokenize for SQL text."""
    spark.sql(rf"CREATE OR REPLACE TEMPORARY FUNCTION words(t STRING) RETURNS ARRAY<STRING> RETURN regexp_extract_all(lower(t), r'{WORD}', 0)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION noisy_or_of(s ARRAY<DOUBLE>) RETURNS DOUBLE RETURN 1 - aggregate(s, 1D, (p, x) -> p * (1 - x))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cosine(a MAP<STRING, DOUBLE>, b MAP<STRING, DOUBLE>) RETURNS DOUBLE RETURN least(1D, aggregate(map_keys(a), 0D, (s, t) -> s + coalesce(try_element_at(b, t), 0D) * try_element_at(a, t)))")
    spark.udtf.register("tokenize", Tokenize)


def register_index(vectors: DataFrame, name: str) -> None:
    """Create the temporary views <name>_postings (term, id, w) and <name>_stats (term, df, maxw) of a column's vectors."""
    postings(vectors).createOrReplaceTempView(f"{name}_postings")
    column_stats(vectors).createOrReplaceTempView(f"{name}_stats")
