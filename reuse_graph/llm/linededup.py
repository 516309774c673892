"""Line dedup by content-defined chunks: every run of two or more lines that was seen before, anywhere, is removed.

A rolling hash runs over the line hashes of each text, WINDOW lines wide. A boundary stands wherever the rolling hash
turns from one that the corpus repeats to one that it does not, or back: it depends on the lines around it and on
nothing before them, so chunks do not shift with what precedes them, and a chunk reaches exactly as far as its lines are
shared. Boundaries at a fixed class of hash values, the usual choice, cut a shared passage where its neighbours differ
and leave those parts (README has the figures).

Of the occurrences of one window the first (least document id, then position) stays; every other takes its lines away,
also within one document, after its bytes were compared. A line that only repeats alone, without a neighbour, is never
touched, and the first occurrence of every line stays.

Three narrow scans of the texts, which are shuffled once; otherwise only (hash, document, position) rows and, for
repeated windows, their bytes are shuffled. Equal bytes collapse map-side, and the repeated windows are a table of their
own before they meet their occurrences, so that Spark may split a window that a third of all rows hold.

Defined results: null texts stay null, empty texts stay empty, a text that loses everything becomes empty; an empty line
is a line; rows with equal ids but different texts are documents of their own, ordered by a hash of id and text; rows
with equal ids and equal texts are one document, kept as often as given; a null id is an id, ordered as 0; an empty
table gives an empty table; all input columns are kept, whatever their names, and n_removed gets a free name.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from .common import free_name, quoted, read_table, row_key, stage_table

WINDOW = 2
_BASES = np.array([0x100000001B3, 0x9E3779B97F4A7C15], dtype=np.uint64)
KEY = ["_id", "_tag"]
SEEN = "_id long, _tag long, line int, h1 long, h2 long"


def rolling_hashes(lines: list[bytes]) -> np.ndarray:
    """Two 64-bit polynomials over the hashes of each WINDOW neighbouring lines, by the position of the first."""
    n = len(lines) - WINDOW + 1
    if n < 1:
        return np.zeros((0, 2), np.int64)
    h = np.frombuffer(b"".join(hashlib.blake2b(x, digest_size=16).digest() for x in lines), "<u8").reshape(-1, 2)
    out = np.zeros((n, 2), np.uint64)
    for j in range(WINDOW):
        out = out * _BASES + h[j : j + n]
    return out.view(np.int64)


def lines_of(text: str) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").split(b"\n")


def _windows(hashes):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            at = [i for i, t in enumerate(pdf["text"]) if t and "\n" in t]
            keys = [hashes(lines_of(t)) for t in pdf["text"].iloc[at]]
            sizes = [len(k) for k in keys]
            held = pdf.iloc[np.repeat(at, sizes)] if at else pdf.iloc[:0]
            line = np.concatenate([np.arange(k, dtype=np.int32) for k in sizes]) if at else np.zeros(0, np.int32)
            both = np.concatenate(keys) if at else np.zeros((0, 2), np.int64)
            yield pd.DataFrame({"_id": held["_id"].to_numpy(), "_tag": held["_tag"].to_numpy(), "line": line, "h1": both[:, 0], "h2": both[:, 1]})

    return run


def _bodies(text_at: int, marked_at: int, hashes):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found: dict[tuple[int, int, bytes], None] = {}
            for text, marked in zip(batch.column(text_at).to_pylist(), batch.column(marked_at).to_pylist(), strict=True):
                if text and marked:
                    lines = lines_of(text)
                    keys = hashes(lines)
                    for i in marked:
                        found[int(keys[i, 0]), int(keys[i, 1]), b"\n".join(lines[i : i + WINDOW])] = None
            yield pa.RecordBatch.from_arrays([pa.array([f[j] for f in found], t) for j, t in enumerate((pa.int64(), pa.int64(), pa.binary()))], names=["h1", "h2", "body"])

    return run


def _rebuilt(n_columns: int, text_at: int, names: list[str]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, removed = batch.column(text_at).to_pylist(), []
            for k, (text, gone) in enumerate(zip(texts, batch.column(n_columns).to_pylist(), strict=True)):
                if text is None or not gone:
                    removed.append(0)
                    continue
                lines = text.split("\n")
                out = {i + j for i in gone for j in range(WINDOW)}
                texts[k] = "\n".join(x for i, x in enumerate(lines) if i not in out)
                removed.append(len(out))
            columns = [pa.array(texts, batch.schema.field(text_at).type) if i == text_at else batch.column(i) for i in range(n_columns)]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(removed, pa.int64())], names=names)

    return run


def dedup_passages(docs: DataFrame, hashes=rolling_hashes) -> DataFrame:
    """All columns of docs, text without repeated runs of two or more lines, plus n_removed (lines)."""
    names = docs.columns
    inner = [f"c{i}" for i in range(len(names))]
    doc_id, text = inner[names.index("doc_id")], inner[names.index("text")]
    tag = row_key(F.col(doc_id), F.col(text))[0]
    held = docs.select(*[c.alias(n) for c, n in zip(quoted(names), inner, strict=True)])
    # Key columns are made from id and text alone, so that every use of the texts shares one shuffle.
    held = held.withColumn("_id", F.coalesce(F.col(doc_id), F.lit(0)).cast("long")).withColumn("_tag", tag)
    seen = stage_table(held.select(*KEY, F.col(text).alias("text")).mapInPandas(_windows(hashes), SEEN), "line-windows")
    first = F.min(F.struct(*KEY, "line")).alias("first")
    repeats = seen.groupBy("h1", "h2").agg(F.count(F.lit(1)).alias("n"), first).filter("n > 1").drop("n")
    repeats = stage_table(repeats, "line-repeats")
    marked = stage_table(seen.join(repeats.hint("merge"), ["h1", "h2"]), "line-marked")
    per_doc = marked.groupBy(*KEY).agg(F.collect_set("line").alias("_marked"))
    text_at = inner.index(text)
    bodies = held.join(per_doc.hint("merge"), KEY, "left").select(*inner, "_marked").mapInArrow(_bodies(text_at, len(inner), hashes), "h1 long, h2 long, body binary")
    # Byte comparison: where a hash stands for several byte strings nothing is removed under it.
    clashes = bodies.distinct().groupBy("h1", "h2").agg(F.count(F.lit(1)).alias("classes")).filter("classes > 1").select("h1", "h2")
    later = ~((F.col("_id") == F.col("first._id")) & (F.col("_tag") == F.col("first._tag")) & (F.col("line") == F.col("first.line")))
    # Clashes of 128-bit hashes are next to none; sent to all tasks, they spare a shuffle by window with its common ones.
    gone = marked.filter(later).join(F.broadcast(clashes), ["h1", "h2"], "left_anti").groupBy(*KEY).agg(F.collect_set("line").alias("_gone"))
    joined = held.join(gone.hint("merge"), KEY, "left").select(*inner, "_gone")
    out = [*names, free_name(names, "n_removed")]
    schema = StructType([*docs.schema.fields, StructField(out[-1], LongType())])
    return joined.mapInArrow(_rebuilt(len(inner), text_at, out), schema)


def op2_line_dedup(spark, sf_dir: str) -> DataFrame:
    cleaned = dedup_passages(read_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return cleaned.select("doc_id", "n_removed", F.length("text").cast("long").alias("n_chars_left"), F.sha2(F.col("text").cast("binary"), 256).alias("text_sha256"))


ORACLE_SQL = """WITH l AS (SELECT doc_id, string_split(text, chr(10)) AS ls FROM documents),
p AS (SELECT doc_id, i, ls[i + 1] || chr(10) || ls[i + 2] AS body FROM (SELECT doc_id, ls, unnest(range(0, len(ls) - 1)) AS i FROM l)),
r AS (SELECT doc_id, list(i) AS gone FROM (SELECT doc_id, i, row_number() OVER (PARTITION BY body ORDER BY doc_id, i) AS k FROM p) WHERE k > 1 GROUP BY doc_id),
c AS (SELECT doc_id, len(ls) AS n, ls, CASE WHEN gone IS NULL THEN ls ELSE list_filter(ls, lambda x, k: NOT (list_contains(gone, k - 1) OR list_contains(gone, k - 2))) END AS kept FROM l LEFT JOIN r USING (doc_id))
SELECT doc_id, (n - len(kept))::BIGINT AS n_removed, length(array_to_string(kept, chr(10)))::BIGINT AS n_chars_left, sha256(array_to_string(kept, chr(10))) AS text_sha256 FROM c"""
