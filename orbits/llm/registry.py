"""The subpackage's queries by name and their SQL; thin wrappers that run each operator over its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from orbits.llm import decontaminate, htmlcrf, licences, linedup, mixing, preference, quality, ring, simhash, winnow


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_licence_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licences.scan(table(spark, sf_dir, "documents"))


def op2_quality_ranking(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = quality.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return rows.select("doc_id", "held_out", "score", "predicted")


def op3_simhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.classes(table(spark, sf_dir, "documents")).select("doc_id", "fingerprint", "component_id", "print_docs")


def op4_winnowing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return winnow.fingerprints(table(spark, sf_dir, "documents"))


def op5_ring_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ring.shard(table(spark, sf_dir, "documents"))


def op6_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("text_key")


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linedup.summary(table(spark, sf_dir, "documents"))


def op8_preference_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    return preference.summary(table(spark, sf_dir, "conversations"))


def op9_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return htmlcrf.main_texts(table(spark, sf_dir, "pages"))


def op10_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


QUERIES = (
    op1_licence_scan,
    op2_quality_ranking,
    op3_simhash_dedup,
    op4_winnowing,
    op5_ring_sharding,
    op6_decontamination,
    op7_line_dedup,
    op8_preference_format,
    op9_main_text,
    op10_source_mixing,
)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in QUERIES}


def oracle_sql() -> dict[str, str]:
    """SQL where it can express an operator; the others are tested against brute force."""
    return {
        "op1_licence_scan": licences.sql(),
        "op6_decontamination": decontaminate.SQL,
        "op7_line_dedup": linedup.SQL,
        "op8_preference_format": preference.SQL,
        "op10_source_mixing": mixing.SQL,
    }
