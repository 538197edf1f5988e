"""The queries of the corpus operators and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import chat, decontam, html_extract, langid, media, packing, pii, secret_scan, simhash, toxicity


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_secret_scan": secret_scan.query,
        "op2_media_columns": media.query,
        "op3_html_extraction": html_extract.query,
        "op4_benchmark_decontamination": decontam.query,
        "op5_simhash_near_dedup": simhash.query,
        "op6_pii": pii.query,
        "op7_chat_formatting": chat.query,
        "op8_toxicity": toxicity.query,
        "op9_language_id": langid.query,
        "op10_packing": packing.query,
    }


def oracle_sql() -> dict[str, str]:
    return {"op4_benchmark_decontamination": decontam.SQL, "op7_chat_formatting": chat.SQL}
