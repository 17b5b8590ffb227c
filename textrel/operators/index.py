"""Inverted indices of text columns and what their statistics tell."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from textrel.functions.weights import unit_vectors


def postings(vectors: DataFrame) -> DataFrame:
    """Return the inverted index (term, id, w)."""
    return vectors.select("term", "id", "w")


def lookup(index: DataFrame, *terms: str) -> DataFrame:
    """Return the postings of some terms."""
    return index.where(F.col("term").isin(*terms))


def write_index(vectors: DataFrame, table: str, path: str, buckets: int) -> DataFrame:
    """Store postings bucketed and sorted by term, so that a join on term shuffles only the other side."""
    vectors.select("term", "id", "w").write.mode("overwrite").bucketBy(buckets, "term").sortBy("term").option("path", path).saveAsTable(table)
    return vectors.sparkSession.table(table)


@dataclass(frozen=True)
class StoredColumn:
    """A column's unit vectors and term statistics, written once and used by every search over it."""

    vectors: DataFrame
    stats: DataFrame

    @classmethod
    def write(cls, column: DataFrame, path: str) -> StoredColumn:
        """Compute and store vectors and statistics of an (id, text) column, the vectors clustered by text."""
        spark = column.sparkSession
        unit_vectors(column).write.mode("overwrite").parquet(f"{path}/vectors")
        column_stats(spark.read.parquet(f"{path}/vectors")).write.mode("overwrite").parquet(f"{path}/stats")
        return cls.read(spark, path)

    @classmethod
    def read(cls, spark: SparkSession, path: str) -> StoredColumn:
        return cls(spark.read.parquet(f"{path}/vectors"), spark.read.parquet(f"{path}/stats"))


def column_stats(vectors: DataFrame) -> DataFrame:
    """Return (term, df, maxw): postings length and greatest weight of each term."""
    return vectors.groupBy("term").agg(F.count("*").alias("df"), F.max("w").alias("maxw"))


def column_size(vectors: DataFrame) -> DataFrame:
    """Return the number of terms and of non-zero components."""
    return vectors.agg(F.countDistinct("term").alias("terms"), F.count("*").alias("components"))


def sparsity(vectors: DataFrame) -> DataFrame:
    """Return (components, texts): how many texts have how many non-zero components."""
    return vectors.groupBy("id").agg(F.count("*").alias("components")).groupBy("components").agg(F.count("*").alias("texts"))


def term_report(stats: DataFrame, n: int) -> DataFrame:
    """Return terms by falling frequency with the inverse that sets their weight."""
    return stats.select("term", "df", "maxw", F.log(F.lit(n) / F.col("df")).alias("inverse_log"))


def answer_size(left: DataFrame, right: DataFrame) -> DataFrame:
    """Return the summed products of postings lengths: an upper estimate of the pairs with a shared term."""
    both = left.select("term", F.col("df").alias("a")).join(right.select("term", F.col("df").alias("b")), "term")
    return both.agg(F.coalesce(F.sum(F.col("a") * F.col("b")), F.lit(0)).alias("estimate"), F.count("*").alias("shared_terms"))


def impact_order(left: DataFrame, stats: DataFrame, cap: bool = True) -> DataFrame:
    """Return probes (id, j, term, w, df, impact, bound, norm) of each left text against a column.

    Probes of a text go by falling impact, the term's weight times its greatest
    weight in the column; ``bound`` is what the probe and all later ones can
    add, at most 1, and ``norm`` the length of the vector that they make up.
    Terms the column lacks have no probe.
    """
    order = Window.partitionBy("id").orderBy(F.desc("impact"), "term")
    later = order.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    rest, norm = F.sum("impact").over(later), F.sqrt(F.sum(F.col("w") * F.col("w")).over(later))
    met = left.join(stats, "term").select("id", "term", "w", "df", (F.col("w") * F.col("maxw")).alias("impact"))
    place = F.row_number().over(order).cast("long")
    return met.select("id", place.alias("j"), "term", "w", "df", "impact", (F.least(F.lit(1.0), rest) if cap else rest).alias("bound"), norm.alias("norm"))
