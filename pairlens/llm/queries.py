"""The subpackage's queries, each over its whole table, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import decontam, exact_dedup, langid, license_scan, mixing, ngram_join, resharding, token_counts, token_store, warc_store

Query = Callable[[SparkSession, str], DataFrame]


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _over(name: str, f: Callable[[DataFrame], DataFrame]) -> Query:
    return lambda spark, sf_dir: f(_table(spark, sf_dir, name))


def queries() -> dict[str, Query]:
    return {
        "op1_ngram_jaccard_join": _over("documents", ngram_join.classes),
        "op2_decontamination": lambda spark, sf_dir: decontam.decontamination_report(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark")),
        "op3_license_scan": _over("documents", license_scan.scan),
        "op4_language_id": _over("documents", langid.language_report),
        "op5_source_mixing": _over("documents", mixing.mixed_documents),
        "source_mixing_by_words": _over("documents", lambda docs: mixing.mixed_documents(docs, "words")),
        "op6_token_ids": _over("documents", token_store.token_ids),
        "op7_token_counts": _over("documents", token_counts.section_counts),
        "op8_exact_dedup": _over("documents", exact_dedup.survivors),
        "op9_resharding": _over("documents", resharding.resharded_documents),
        "op10_warc_archive": _over("pages", warc_store.archived_pages),
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_ngram_jaccard_join": ngram_join.SQL,
        "op2_decontamination": decontam.SQL,
        "op3_license_scan": license_scan.sql(),
        "source_mixing_by_words": mixing.SQL,
        "op8_exact_dedup": exact_dedup.SQL,
        "op10_warc_archive": warc_store.SQL,
    }
