"""Texts to terms: words, word n-grams, stems, and removal of frequent terms."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

from textrel.functions.porter import stem

#: A word is a run of letters and digits of a lower-cased text.
WORD = r"[\p{L}\p{N}]+"


def words(text: Column | str) -> Column:
    """Return the array of words of a text; null gives null."""
    return F.regexp_extract_all(F.lower(text), F.lit(WORD), F.lit(0))


def phrases(terms: Column | str, n: int) -> Column:
    """Return the runs of ``n`` terms, joined by blanks; none if there are fewer."""
    terms = F.col(terms) if isinstance(terms, str) else terms
    last = F.size(terms) - n + 1
    starts = F.when(last > 0, F.sequence(F.lit(1), F.greatest(last, F.lit(1)))).otherwise(F.array().cast("array<int>"))
    return F.transform(starts, lambda i: F.array_join(F.slice(terms, i, n), " "))


@F.pandas_udf(StringType())
def _stems(terms: pd.Series) -> pd.Series:
    return terms.map(stem)


def stem_dictionary(terms: DataFrame) -> DataFrame:
    """Map each distinct term of a (…, term) frame to its stem, once."""
    return terms.select("term").distinct().select("term", _stems("term").alias("stem"))


def stems(terms: DataFrame) -> DataFrame:
    """Replace the terms of a (…, term) frame by their stems through the dictionary."""
    return terms.join(stem_dictionary(terms), "term").withColumn("term", F.col("stem")).select(*terms.columns)


def frequent_terms(terms: DataFrame, top_m: int) -> DataFrame:
    """Return the ``top_m`` terms in most texts of an (id, term, …) frame; ties by term."""
    return terms.groupBy("term").agg(F.countDistinct("id").alias("df")).orderBy(F.desc("df"), "term").limit(top_m)


def drop_terms(vectors: DataFrame, listed: DataFrame | None = None, max_df_frac: float | None = None, top_m: int | None = None, n: int | None = None) -> DataFrame:
    """Remove listed terms, terms in more than a share of ``n`` texts, and the ``top_m`` most frequent ones; any may be given."""
    gone = [] if listed is None else [listed.select("term")]
    if max_df_frac is not None:
        gone.append(vectors.groupBy("term").count().where(F.col("count") > max_df_frac * n).select("term"))
    if top_m is not None:
        gone.append(F.broadcast(frequent_terms(vectors, top_m).select("term")))  # top_m rows
    out = vectors
    for terms in gone:
        out = out.join(terms, "term", "left_anti")
    return out.select(*vectors.columns)
