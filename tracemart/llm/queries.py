"""The operators' queries with production parameters, and the SQL of those that have one."""

from __future__ import annotations

import importlib
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

#: Query name -> module that has query(spark, sf_dir), and SQL where the operator has one.
MODULES = {
    "op1_secret_scan": "secrets",
    "op2_substring_dedup": "substring",
    "op3_simhash_near_dedup": "simhash",
    "op4_mixture": "mixture",
    "op5_embedding_near_dedup": "embedding",
    "op6_decontaminate": "decontaminate",
    "op7_chat_format": "chat",
    "op8_wavelet_shards": "wavelet",
    "op9_quality": "quality",
    "op10_language_id": "language",
}


def _module(name: str):
    return importlib.import_module(f"{__package__}.{MODULES[name]}")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: _module(name).query for name in MODULES}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name in MODULES if (sql := getattr(_module(name), "SQL", None))}
