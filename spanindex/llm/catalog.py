"""Registrations of the training-data operators: one production query each."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import decontaminate, licenses, linededup, nearjoin, packing, pii, quality, repeats, tokencounts, topk
from .store import shipped


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = {
        "op1_line_dedup": linededup.query,
        "op2_maximal_repeats": repeats.query,
        "op3_decontaminate": decontaminate.query,
        "op4_token_rollups": tokencounts.query,
        "op5_ngram_jaccard": nearjoin.query,
        "op6_quality_filter": quality.query,
        "op7_personal_data": pii.query,
        "op8_license_scan": licenses.query,
        "op9_topk_search": topk.query,
        "op10_packing": packing.query,
    }
    return {name: shipped(f) for name, f in found.items()}


def oracle_sql() -> dict[str, str]:
    return {
        "op1_line_dedup": linededup.oracle(),
        "op3_decontaminate": decontaminate.oracle(),
        "op5_ngram_jaccard": nearjoin.oracle(),
        "op8_license_scan": licenses.oracle(),
        "op9_topk_search": topk.oracle(),
    }
