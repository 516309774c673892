"""Registered queries and their SQL twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..plans.network import infer_network
from . import experiments, methods, relational, streams

_PARTS = [methods, experiments, streams, relational]


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ranked network of the document sources at ten words."""
    return infer_network(methods.corpus(spark, sf_dir), min_words=10)


def queries() -> dict:
    return {name: q for part in _PARTS for name, q in part.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {name: q for part in _PARTS for name, q in part.SQL.items()}
