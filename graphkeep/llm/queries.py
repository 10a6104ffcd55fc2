"""Driver queries of the corpus operators and, where SQL can express them, the same in DuckDB."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from graphkeep.llm import decontamination, html_main, mixing, mtree, pii, quality, secret_scan, simhash, toxicity, url_lists
from graphkeep.llm.common import table


def op3_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def op6_html_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_main.report(table(spark, sf_dir, "pages"))


def op7_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.report(table(spark, sf_dir, "documents"))


def op8_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_lists.query(spark, sf_dir)


def op9_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.report(table(spark, sf_dir, "documents"))


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.report(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_quality": quality.query,
        "op2_toxicity": toxicity.query,
        "op3_simhash": op3_simhash,
        "op4_decontamination": decontamination.query,
        "op5_top_k": mtree.query,
        "op6_html_main_text": op6_html_main_text,
        "op7_secrets": op7_secrets,
        "op8_url_filter": op8_url_filter,
        "op9_pii": op9_pii,
        "op10_mixing": op10_mixing,
    }


def oracle_sql() -> dict[str, str]:
    return {"op5_top_k": mtree.SQL, "op8_url_filter": url_lists.SQL, "op10_mixing": mixing.SQL}
