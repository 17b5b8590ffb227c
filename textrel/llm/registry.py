"""The queries of this subpackage, with production parameters, and their oracles."""

from __future__ import annotations

from textrel import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from textrel.llm import chat, decontaminate, packing, repeats, secret_scan, separators, simhash, sql, token_files, toxicity, vectors
from textrel.session import ship

#: Vocabulary files; any file that ``tokenizers`` reads will do.
BYTE_BPE = _tokenizer_assets.path("byte_bpe_50k.json")
WORD_BPE = _tokenizer_assets.path("word_bpe_49k.json")


def _read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return ship(spark).read.parquet(f"{sf_dir}/{table}.parquet")


def op1_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_files.token_offsets(spark, _read(spark, sf_dir, "documents"), BYTE_BPE, end_id=0)


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return separators.document_token_counts(_read(spark, sf_dir, "documents"), BYTE_BPE, end_id=50256)


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(_read(spark, sf_dir, "documents"), WORD_BPE, end_id=1, window=2048)


def op2_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vectors.near_vectors(_read(spark, sf_dir, "embeddings"), threshold=0.95)


def op3_chat_snapshots(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.format_conversations(_read(spark, sf_dir, "conversations"))


def op4_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.report(_read(spark, sf_dir, "documents"))


def op5_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.repeated_windows(_read(spark, sf_dir, "documents"), size=13)


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.components_report(_read(spark, sf_dir, "documents"), size=4, budget=4)


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contamination(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "benchmark"), size=10)


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "labels"))


QUERIES = {
    "op1_token_files": op1_token_files,
    "op2_embedding_dedup": op2_embedding_dedup,
    "op3_chat_snapshots": op3_chat_snapshots,
    "op4_secret_scan": op4_secret_scan,
    "op5_substring_dedup": op5_substring_dedup,
    "op6_simhash": op6_simhash,
    "op7_token_counts": op7_token_counts,
    "op8_packing": op8_packing,
    "op9_decontamination": op9_decontamination,
    "op10_toxicity": op10_toxicity,
}

ORACLES: dict[str, str] = {
    "op2_embedding_dedup": sql.NEAR_VECTORS,
    "op3_chat_snapshots": sql.CONVERSATIONS,
    "op4_secret_scan": sql.SECRETS,
    "op5_substring_dedup": sql.REPEATS,
    "op9_decontamination": sql.BENCHMARK,
}
