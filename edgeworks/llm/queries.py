"""The operators bound to the given tables, with production parameters, and their SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from edgeworks.llm import jaccard, knn, language, mixing, packing, quality, secrets, substrings, suffixes, warc
from edgeworks.plans.session import table


def op1_warc_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(spark, table(spark, sf_dir, "pages"))


def op2_secret_ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan(table(spark, sf_dir, "documents"))


def op3_fm_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substrings.digest(table(spark, sf_dir, "documents"))


def op4_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"))


def op5_temperature_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.schedule(table(spark, sf_dir, "documents"))


def op6_language_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.identify(table(spark, sf_dir, "documents"))


def op7_voronoi_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return knn.top_k_of_every(table(spark, sf_dir, "embeddings"))


def op8_prefix_doubling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixes.digest(table(spark, sf_dir, "documents"))


def op9_line_first_cleaning(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.digest(table(spark, sf_dir, "documents"))


def op10_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.near_duplicates(table(spark, sf_dir, "documents")).drop("n_links")


QUERIES = (
    op1_warc_round_trip,
    op2_secret_ledger,
    op3_fm_substrings,
    op4_best_fit_packing,
    op5_temperature_mixing,
    op6_language_profiles,
    op7_voronoi_top_k,
    op8_prefix_doubling,
    op9_line_first_cleaning,
    op10_ngram_jaccard_join,
)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in QUERIES}


def oracle_sql() -> dict[str, str]:
    return {
        "op1_warc_round_trip": warc.ORACLE,
        "op2_secret_ledger": secrets.oracle(),
        "op3_fm_substrings": substrings.ORACLE,
        "op7_voronoi_top_k": knn.ORACLE,
        "op9_line_first_cleaning": quality.oracle(),
        "op10_ngram_jaccard_join": jaccard.ORACLE,
    }
