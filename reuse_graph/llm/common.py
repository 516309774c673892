"""Shared helpers of the corpus operators: shared folder, stage tables, text features."""

from __future__ import annotations

import tempfile
import uuid
import zlib

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

ASCII_SPACE = "\\x20\\x09-\\x0D"


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors both reach: spark.checkpoint.dir of the session.

    Only a plain local session (one machine) may fall back to a temporary folder.
    """
    conf = spark.sparkContext.getConf()
    root = conf.get("spark.checkpoint.dir") or spark.sparkContext.getCheckpointDir()
    if not root:
        master = spark.sparkContext.master
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="reuse_graph_shared_")
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def new_folder(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/reuse_graph/{label}-{uuid.uuid4().hex}"


def stage_table(df: DataFrame, label: str) -> DataFrame:
    """Write df to the shared folder and read it back: lineage ends at files all executors can read."""
    spark = df.sparkSession
    path = new_folder(spark, label)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def free_name(taken: list[str], base: str) -> str:
    """A column name that none of the names taken clashes with (Spark ignores case)."""
    held = {c.lower() for c in taken}
    while base.lower() in held:
        base = f"_{base}"
    return base


def row_key(*cols: Column) -> tuple[Column, Column]:
    """128-bit key of a row by the values of cols, nulls told apart: rows with equal ids but other texts differ."""
    parts = [x for c in cols for x in (c.isNull(), c)]
    return F.xxhash64(F.lit(1), *parts), F.xxhash64(F.lit(2), *parts)


def quoted(names: list[str]) -> list[Column]:
    """Columns by their exact names, dots and blanks included."""
    return [F.col("`" + n.replace("`", "``") + "`") for n in names]


def crc_of_id(col: str = "doc_id") -> Column:
    return F.crc32(F.col(col).cast("string").cast("binary"))


def id_draw(col: str, seed: int) -> Column:
    """Uniform draw in [0, 1) fixed by the value of col and a seed."""
    return (F.xxhash64(F.lit(seed), F.col(col)).bitwiseAND(F.lit((1 << 52) - 1)) / F.lit(float(1 << 52))).cast("double")


def bounded_sample(df: DataFrame, id_col: str, bound: int, seed: int) -> DataFrame:
    """Rows whose seeded draw falls under bound/rows: all rows when they are at most bound, else about bound."""
    total = df.count()
    if total <= bound:
        return df
    return df.filter(id_draw(id_col, seed) < F.lit(bound / total))


_MIX = np.uint64(0x9E3779B97F4A7C15)


def gram_buckets(text: str | None, orders: tuple[int, ...], bits: int) -> np.ndarray:
    """Bucket of every UTF-8 byte n-gram of a text, for each order; rolling products, no Python loop per byte."""
    raw = np.frombuffer((" " + (text or "") + " ").encode("utf-8", "replace"), dtype=np.uint8).astype(np.uint64)
    out = []
    for n in orders:
        if len(raw) < n:
            continue
        h = np.full(len(raw) - n + 1, np.uint64(n), dtype=np.uint64)
        for j in range(n):
            h = (h + raw[j : len(raw) - n + 1 + j]) * _MIX
            h ^= h >> np.uint64(29)
        out.append((h >> np.uint64(64 - bits)).astype(np.int64))
    return np.concatenate(out) if out else np.zeros(0, dtype=np.int64)


def distinct_buckets(buckets: np.ndarray, scratch: np.ndarray) -> np.ndarray:
    """Sorted distinct values by marking a scratch array of flags (left clean again)."""
    scratch[buckets] = True
    out = np.flatnonzero(scratch)
    scratch[out] = False
    return out


def crc(value) -> int:
    return zlib.crc32(str(value).encode())
