"""Continuous collection: windows, dedup, first sightings and joins over streams of documents or events."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.words import tokenize, windows
from ..stages import shared_dir


def stream_table(spark: SparkSession, sf_dir: str, name: str, per_batch: int = 1) -> DataFrame:
    """A table's Parquet file (or folder of files) as a file stream."""
    schema = spark.read.parquet(f"{sf_dir}/{name}.parquet").schema
    source = spark.readStream.schema(schema).option("maxFilesPerTrigger", per_batch).option("recursiveFileLookup", "true")
    return source.option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/{name}.parquet*")


def run_to_end(stream: DataFrame, mode: str, label: str) -> DataFrame:
    """Run over all that is there and return the last state (complete) or all rows sent (append)."""
    spark = stream.sparkSession
    folder = f"{shared_dir(spark)}/streams/{label}-{uuid.uuid4().hex}"

    def sink(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/out" if mode == "complete" else f"{folder}/out/epoch={epoch}")

    q = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/checkpoint").foreachBatch(sink).trigger(availableNow=True).start()
    q.awaitTermination()
    out = spark.read.schema(stream.schema).option("recursiveFileLookup", "true").parquet(f"{folder}/out")
    return out.select(*stream.columns)


def run_for(stream: DataFrame, seconds: int, label: str) -> DataFrame:
    """Rows that a stream without an end has sent after some seconds."""
    spark = stream.sparkSession
    folder = f"{shared_dir(spark)}/streams/{label}-{uuid.uuid4().hex}"
    q = stream.writeStream.format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/checkpoint").trigger(processingTime="1 second").start()
    q.awaitTermination(seconds)
    q.stop()
    return spark.read.schema(stream.schema).parquet(f"{folder}/out")


def marker_sightings(documents: DataFrame, known: DataFrame, n: int) -> DataFrame:
    """(marker_id, doc_id) of streamed documents (doc_id, text) that hold the first n words of a known marker
    (marker_id, words): windows meet heads by hash, then the words decide."""
    heads = known.filter(F.size("words") >= n).select("marker_id", F.slice("words", 1, n).alias("head"))
    heads = heads.withColumn("h", F.xxhash64("head"))
    at = documents.repartition("doc_id").select("doc_id", F.explode(windows(tokenize(F.col("text")), n)).alias("w")).select("doc_id", "w.gram", F.xxhash64("w.gram").alias("h"))
    return at.join(heads, "h").filter(F.col("gram") == F.col("head")).select("marker_id", "doc_id")


def window_counts(events: DataFrame, size: str, slide: str | None = None, late: str = "1 day") -> DataFrame:
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    timed = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    return timed.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


def session_counts(events: DataFrame, gap: str, late: str = "1 day") -> DataFrame:
    timed = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    return timed.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "user_id", "n")


def deduplicated(events: DataFrame, keys: list[str], late: str = "60 days") -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).dropDuplicatesWithinWatermark(keys)


def first_sightings(rows: DataFrame, key: str, outlet: str, rank: str) -> DataFrame:
    """(key, outlet, seen) updates: the least rank so far of each key at each outlet. Late, earlier rows lower it."""

    def update(k: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        least = min(int(b[rank].min()) for b in batches)
        if not state.exists or least < state.get[0]:
            state.update((least,))
            yield pd.DataFrame({key: [k[0]], outlet: [k[1]], "seen": [least]})

    return rows.groupBy(key, outlet).applyInPandasWithState(update, f"{key} string, {outlet} long, seen long", "seen long", "update", GroupStateTimeout.NoTimeout)


def with_static(stream: DataFrame, known: DataFrame, on: str) -> DataFrame:
    return stream.join(known, on)


def later_sightings(a: DataFrame, b: DataFrame, key: str, horizon: str) -> DataFrame:
    """Pairs of an earlier and a later row of one key within a horizon: a stream-stream interval join."""
    x = a.select(F.col(key), F.col("event_id").alias("first_id"), F.col("ts").cast("timestamp").alias("t1")).withWatermark("t1", "1 day")
    y = b.select(F.col(key).alias("k2"), F.col("event_id").alias("next_id"), F.col("ts").cast("timestamp").alias("t2")).withWatermark("t2", "1 day")
    hit = (F.col(key) == F.col("k2")) & (F.col("t2") > F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"INTERVAL {horizon}"))
    return x.join(y, hit).select(key, "first_id", "next_id")
