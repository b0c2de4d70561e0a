"""Registered queries of this subpackage and, where SQL can express them, their DuckDB statements."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import decontaminate, embedding_dedup, html_extract, minhash_dedup, mixing, quality, token_orc, toxicity, url_filter, warc


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_toxicity": toxicity.query,
        "op2_token_orc": token_orc.query,
        "op3_embedding_dedup": embedding_dedup.query,
        "op4_quality": quality.query,
        "op5_html_extract": html_extract.query,
        "op6_minhash_dedup": minhash_dedup.query,
        "op7_decontaminate": decontaminate.query,
        "op8_url_filter": url_filter.query,
        "op9_warc": warc.query,
        "op10_mixing": mixing.query,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op8_url_filter": url_filter.SQL,
        "op9_warc": warc.SQL,
        "op10_mixing": mixing.SQL,
    }
