"""TF-IDF unit vectors of one text column.

A column is a frame (id, text); vectors are long frames (id, term, w). All of a
column's texts count in N, empty ones too. Natural logarithms throughout.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from textrel.functions.tokens import phrases, stems, words


def terms_of(column: DataFrame, kind: str = "words", n: int = 2) -> DataFrame:
    """Return (id, term), one row per occurrence, as words, stems or n-word phrases."""
    terms = words("text")
    if kind == "phrases":
        terms = phrases(terms, n)
    found = column.select("id", F.explode(terms).alias("term"))
    return stems(found) if kind == "stems" else found


def term_freq(column: DataFrame, kind: str = "words", n: int = 2) -> DataFrame:
    """Return (id, term, tf)."""
    return terms_of(column, kind, n).groupBy("id", "term").agg(F.count("*").alias("tf"))


def doc_freq(tf: DataFrame, column: DataFrame) -> DataFrame:
    """Return (term, df, n, inverse) with n the number of the column's texts."""
    size = column.agg(F.count("*").alias("n"))
    return tf.groupBy("term").agg(F.count("*").alias("df")).crossJoin(F.broadcast(size)).withColumn("inverse", F.col("n") / F.col("df"))


def raw_weight(tf: DataFrame, df: DataFrame, binary: bool = False) -> DataFrame:
    """Return (id, term, w), not yet of unit length; terms in every text have weight 0 and go."""
    often = F.lit(1.0) if binary else 1 + F.log("tf")
    return tf.join(df, "term").select("id", "term", (often * F.log("inverse")).alias("w")).where("w > 0")


def unit(raw: DataFrame) -> DataFrame:
    """Scale each text's weights to length 1."""
    length = F.sqrt(F.sum(F.col("w") * F.col("w")).over(Window.partitionBy("id")))
    return raw.select("id", "term", (F.col("w") / length).alias("w"))


def unit_vectors(column: DataFrame, kind: str = "words", n: int = 2, binary: bool = False) -> DataFrame:
    """Return the unit vectors (id, term, w) of a column of texts."""
    tf = term_freq(column, kind, n)
    return unit(raw_weight(tf, doc_freq(tf, column), binary))


def borrowed(constants: DataFrame, column: DataFrame, unseen: str = "drop", kind: str = "words", n: int = 2) -> DataFrame:
    """Return unit vectors of ``constants`` (id, text) with the weights of another column.

    A term that the column lacks has weight 0 under ``drop``; under ``member``
    each constant counts as one more text that holds its own terms.
    """
    known = doc_freq(term_freq(column, kind, n), column).select("term", "df")
    size = column.agg(F.count("*").alias("n"))
    own = term_freq(constants, kind, n).join(known, "term", "left").crossJoin(F.broadcast(size))
    if unseen == "member":
        inverse = (F.col("n") + 1) / (F.coalesce("df", F.lit(0)) + 1)
    elif unseen == "drop":
        inverse = F.col("n") / F.col("df")
    else:
        raise ValueError(f"unseen must be 'drop' or 'member', not {unseen!r}")
    return unit(own.select("id", "term", ((1 + F.log("tf")) * F.log(inverse)).alias("w")).where("w > 0"))
