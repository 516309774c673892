"""Queries of the corpus operators and the SQL of those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable
from importlib import import_module

from pyspark.sql import DataFrame, SparkSession

#: Query name -> module of this subpackage that holds it.
HOME = {
    "op1_ordinal_quality": "ordinal",
    "op2_line_dedup": "linededup",
    "op3_sentencepiece": "sentencepiece_codec",
    "op4_media_columns": "media",
    "op5_personal_data": "pii",
    "op6_language_id": "langid",
    "op7_embedding_neardup": "pq",
    "op8_jaccard_join": "jaccard",
    "op9_source_mix": "mixing",
    "op10_toxicity": "toxicity",
}


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: getattr(import_module(f"{__package__}.{home}"), name) for name, home in HOME.items()}


def oracle_sql() -> dict[str, str]:
    found = {name: getattr(import_module(f"{__package__}.{home}"), "ORACLE_SQL", None) for name, home in HOME.items()}
    return {name: sql for name, sql in found.items() if sql}
