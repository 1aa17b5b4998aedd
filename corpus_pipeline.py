"""A corpus pipeline of five stages: language, shared lines, near copies, benchmark passages, tokens.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; :func:`run`
writes each one's rows as Parquet in the shared checkpoint folder and reads
them back for the next, so that a lost executor never reaches behind a stage.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spillway.llm import bpe, decontaminate, langid, line_dedup, near_dup
from spillway.llm.queries import vocabulary_path
from spillway.llm.shared import stored

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def with_length(docs: DataFrame) -> DataFrame:
    return docs.withColumn("n_chars", F.coalesce(F.length("text"), F.lit(0)).cast("bigint")).select(COLUMNS)


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Learns from the documents' own labels; documents whose language is rejected go."""
    return langid.keep_identified(docs, langid.train(docs)).select(COLUMNS)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that three or more documents share stay only in the one with the largest id."""
    return with_length(line_dedup.drop_shared_lines(docs))


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked by five-word shingles at 0.8 or more the one with the smallest id stays."""
    return near_dup.drop_near_copies(docs).select(COLUMNS)


def benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold ten consecutive words of a benchmark item go."""
    return decontaminate.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet")).select(COLUMNS)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document's token ids (as SHA-256 of little-endian 32-bit integers), their number, and whether they decode to the text."""
    path = vocabulary_path()
    coded = docs.select("doc_id", "text", "lang", "source", "n_chars", bpe.encoder(path)(F.col("text")).alias("ids"))
    same = bpe.decoder(path)(F.col("ids")) == F.coalesce("text", F.lit(""))
    return coded.select("doc_id", "lang", "source", "n_chars", (F.octet_length("ids") / 4).cast("bigint").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), same.alias("exact"))


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language", language),
    ("line_dedup", lines),
    ("near_dedup", near_copies),
    ("decontaminate", benchmark),
    ("tokens", tokens),
]

#: Language by compression and byte-level tokens have no SQL; the tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), "stage")
    return STAGES[-1][1](spark, docs, sf_dir)
