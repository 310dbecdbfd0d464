"""The queries of this subpackage, by name; each takes (spark, sf_dir)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import chat, counting, decontam, embeddings, html_extract, langid, neardup, packing, quality, sharding
from .scratch import table


def op1_html_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.extract(table(spark, sf_dir, "pages"))


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return langid.predict(docs, langid.fit(docs))


def op3_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.hits(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"), short=True)


def op4_quality_resampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.resample(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))[0]


def op5_binary_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.digests(packing.pieces(table(spark, sf_dir, "documents")))


def op6_chat_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    conversations = table(spark, sf_dir, "conversations")
    return chat.format_turns(conversations, chat.fit(conversations))


def op7_ring_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.assign(table(spark, sf_dir, "documents"))


def op8_dart_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.classes(table(spark, sf_dir, "documents")).drop("c1", "c2")


def op9_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return counting.count(table(spark, sf_dir, "documents"))


def op10_vector_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embeddings.links(table(spark, sf_dir, "embeddings"))


QUERIES = {f.__name__: f for f in (op1_html_main_text, op2_language_id, op3_benchmark_decontamination, op4_quality_resampling, op5_binary_packing, op6_chat_turns, op7_ring_sharding, op8_dart_near_duplicates, op9_token_counts, op10_vector_near_duplicates)}
ORACLE_SQL: dict[str, str] = {}
