"""Text relations that the experiments derive from the given tables.

Every function takes (spark, sf_dir) and returns (id, text[, more]).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from textrel.functions.tokens import words


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


#: The start of a text up to its fifth or twelfth word's end; possessive, so that no word is cut to make up five.
FIVE_WORDS, TWELVE_WORDS = (r"^(?:[^\p{L}\p{N}]*+[\p{L}\p{N}]++){%d}" % n for n in (5, 12))


def names(spark: SparkSession, sf_dir: str) -> DataFrame:
    """First five words of each document that has them; of equal names the least id stays."""
    head = F.regexp_extract(F.lower("text"), FIVE_WORDS, 0)  # empty if there are fewer
    found = read(spark, sf_dir, "documents").select("doc_id", words(head).alias("w")).where(F.size("w") == 5)
    return found.select("doc_id", F.array_join("w", " ").alias("text")).groupBy("text").agg(F.min("doc_id").alias("id")).select("id", "text")


def variants(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two thirds of the names, distorted."""
    return distorted(names(spark, sf_dir))


def distorted(names: DataFrame) -> DataFrame:
    """Two thirds of some names, distorted by id: same, suffix, article, last word replaced, reversed."""
    w = F.split("text", " ")
    kind = F.pmod("id", F.lit(5))
    text = (
        F.when(kind == 0, F.col("text"))
        .when(kind == 1, F.concat("text", F.lit(" inc")))
        .when(kind == 2, F.concat(F.lit("the "), "text"))
        .when(kind == 3, F.concat(F.array_join(F.slice(w, 1, 4), " "), F.lit(" ltd")))
        .otherwise(F.array_join(F.reverse(w), " "))
    )
    return names.where(F.pmod("id", F.lit(3)) != 0).select("id", text.alias("text"))


def html_title(html):
    return F.regexp_extract(html, r"(?s)<title>(.*?)</title>", 1)


def html_body(html):
    """Flatten a page to its text: scripts and styles go, tags become blanks."""
    bare = F.regexp_replace(html, r"(?s)<(script|style)[^>]*>.*?</(script|style)>", " ")
    return F.trim(F.regexp_replace(F.regexp_replace(bare, r"(?s)<[^>]*>", " "), r"\s+", " "))


def url_host(url):
    return F.regexp_extract(url, r"^[a-z]+://([^/]*)", 1)


def url_path(url):
    return F.regexp_extract(url, r"^[a-z]+://[^/]*(/.*)?$", 1)


def titles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "pages").select(F.col("page_id").alias("id"), html_title("html").alias("text"))


def bodies(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "pages").select(F.col("page_id").alias("id"), html_body("html").alias("text"))


def listings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Title, host and path of a page as one text."""
    return read(spark, sf_dir, "pages").select(F.col("page_id").alias("id"), F.concat_ws(" ", html_title("html"), url_host("url"), url_path("url")).alias("text"))


def sites(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "pages").select(F.col("page_id").alias("id"), url_host("url").alias("key"))


def first_sentences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "documents").select(F.col("doc_id").alias("id"), F.regexp_extract("text", r"^([^.\n]*)", 1).alias("text"))


def stories(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "documents").select(F.col("doc_id").alias("id"), "text")


def passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "benchmark").select(F.col("item_id").alias("id"), "text")


def tailed(spark: SparkSession, sf_dir: str, odd: int) -> DataFrame:
    """Documents of at least twelve words with even or odd id, and their last forty characters as a noisy key."""
    found = read(spark, sf_dir, "documents").where((F.pmod("doc_id", F.lit(2)) == odd) & F.lower("text").rlike(TWELVE_WORDS))
    return found.select(F.col("doc_id").alias("id"), "text", F.substring(F.array_join(words("text"), " "), -40, 40).alias("key"))


def turns(spark: SparkSession, sf_dir: str, role: str) -> DataFrame:
    """Turns of one role, keyed by conversation and turn."""
    rows = read(spark, sf_dir, "conversations").where(F.col("role") == role)
    return rows.select((F.col("conv_id") * 1000 + F.col("turn")).alias("id"), "text", F.col("conv_id").cast("string").alias("key"))


def keys(spark: SparkSession, sf_dir: str, table: str, column: str) -> DataFrame:
    """A key column as texts of one term."""
    return read(spark, sf_dir, table).select(F.col(column).cast("long").alias("id"), F.col(column).cast("string").alias("text"))


def part_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "part").select(F.col("p_partkey").alias("id"), F.concat_ws(" ", "p_name", "p_brand", "p_type").alias("text"))


def part_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "part").select(F.col("p_partkey").alias("id"), F.col("p_name").alias("text"))


def scored_stories(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Labelled documents with tuple score 1 if of quality, else one half."""
    labels = read(spark, sf_dir, "labels").select("doc_id", F.when(F.col("quality") == 1, 1.0).otherwise(0.5).alias("score"))
    return read(spark, sf_dir, "documents").join(labels, "doc_id").select(F.col("doc_id").alias("id"), "text", "score")
