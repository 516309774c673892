"""Toxicity: a linear classifier over character n-grams that are scaled by naive Bayes log-count ratios.

Which n-grams a text holds (not how often) are its features, hashed to 2**BITS buckets. p and q being how many toxic
and clean training texts hold a bucket, it is scaled by log((p + a)/|p|) - log((q + a)/|q|); buckets whose shares do
not differ by ``least_z`` standard errors, that fewer than ``least_rows`` rows hold, or beyond the ``most_features``
clearest (None: no such end) are left out: parameters of training, which read no row the less; README has what they
cost. A logistic model is fitted on the scaled features. Training reads all labelled rows of the split or, where a class
has more than ``bound`` rows, a seeded sample of about that many; the intercept is then shifted back to the classes'
shares. Buckets are counted and chosen on the executors; the driver gets the chosen ones and, for each training row,
which of them it holds.

Defined results: null counts as empty and scores by the intercept and the padding alone; without training rows of both
classes every score is 0 with prediction 0; repeated rows are scored each; rows whose label is null are no training
rows; extra columns are dropped.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import crc_of_id, gram_buckets, id_draw, read_table, stage_table

ORDERS, BITS = (4, 5, 6), 22
BLOCK = 1 << 16


def buckets_of(text: str | None) -> np.ndarray:
    return gram_buckets((text or "").lower(), ORDERS, BITS)


def featurise(rows: DataFrame, label: str) -> DataFrame:
    """(text, label) -> (label, features): distinct bucket ids as bytes."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            found = [np.unique(buckets_of(t)).astype(np.int32).tobytes() for t in pdf["text"]]
            yield pd.DataFrame({"label": pdf["label"].to_numpy(), "features": found})

    return rows.select(F.col("text"), F.col(label).cast("int").alias("label")).mapInPandas(run, "label int, features binary")


class LogCountModel:
    """Bucket weights (classifier weight times log-count ratio) in one table, zero for buckets left out."""

    def __init__(self, buckets: np.ndarray, weights: np.ndarray, bias: float):
        self.buckets, self.weights, self.bias = buckets, weights.astype(np.float64), float(bias)

    def scorer(self):
        table = np.zeros(1 << BITS, dtype=np.float32)
        table[self.buckets] = self.weights

        def score(text: str | None) -> float:
            found = buckets_of(text)
            held = table[found]
            held = np.unique(found[held != 0])
            z = float(table[held].sum(dtype=np.float64)) + self.bias
            return float(1 / (1 + np.exp(-np.clip(z, -40, 40))))

        return score


def fit_columns(columns: list[np.ndarray], y: np.ndarray, picked: np.ndarray, ratio: np.ndarray, share: float | None = None, l2: float = 1e-3, rounds: int = 300) -> LogCountModel:
    """Logistic fit on rows that hold the given columns of the picked buckets, each scaled by its ratio.

    share: share of label 1 among all labelled rows, if the rows given are a sample by class."""
    if len(y) == 0 or y.min() == y.max():
        return LogCountModel(np.zeros(0, np.int64), np.zeros(0), -40.0)
    n1, n0, k = y.sum(), (1 - y).sum(), max(1, len(picked))
    flat, row = np.concatenate(columns).astype(np.int64), np.repeat(np.arange(len(columns)), [len(c) for c in columns])
    x = ratio[flat]
    w, b = np.zeros(k), float(np.log(n1 / n0))
    m, v, mb, vb = np.zeros(k), np.zeros(k), 0.0, 0.0
    for t in range(1, rounds + 1):
        margin = np.bincount(row, weights=x * w[flat], minlength=len(y)) + b
        err = (1 / (1 + np.exp(-np.clip(margin, -40, 40))) - y) / len(y)
        g, gb = np.bincount(flat, weights=x * err[row], minlength=k) + l2 * w, err.sum()
        m, v, mb, vb = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g, 0.9 * mb + 0.1 * gb, 0.99 * vb + 0.01 * gb * gb
        step = 0.05 / (1 + t / 60)
        w -= step * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.99**t)) + 1e-8)
        b -= step * (mb / (1 - 0.9**t)) / (np.sqrt(vb / (1 - 0.99**t)) + 1e-8)
    if share is not None and 0 < share < 1:
        b += np.log(share / (1 - share)) - np.log(n1 / n0)
    return LogCountModel(picked, w[: len(picked)] * ratio, b)


def _class_counts(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """How many rows of either class hold each bucket, for one task, in blocks of buckets."""
    held = np.zeros((2, 1 << BITS), dtype=np.int32)
    for pdf in batches:
        for label, raw in zip(pdf["label"], pdf["features"], strict=True):
            held[int(label)][np.frombuffer(raw, np.int32)] += 1
    blocks = held.reshape(2, -1, BLOCK)
    yield pd.DataFrame({"block": np.arange(blocks.shape[1]), "counts": [zlib.compress(blocks[:, i].tobytes(), 1) for i in range(blocks.shape[1])]})


def clear_buckets(features: DataFrame, n1: int, n0: int, least_z: float, least_rows: int) -> DataFrame:
    """(label, features) -> (bucket, pos, neg, z) of the buckets whose shares by class differ clearly."""

    def pick(pdf: pd.DataFrame) -> pd.DataFrame:
        total = np.zeros((2, BLOCK), dtype=np.int64)
        for c in pdf["counts"]:
            total += np.frombuffer(zlib.decompress(c), np.int32).reshape(2, -1)
        neg, pos = total
        both = (pos + neg) / (n1 + n0)
        z = np.abs(pos / n1 - neg / n0) / np.sqrt(np.maximum(both * (1 - both), 1e-9) * (1 / n1 + 1 / n0))
        at = np.flatnonzero((z >= least_z) & (pos + neg >= least_rows))
        return pd.DataFrame({"bucket": int(pdf["block"].iat[0]) * BLOCK + at, "pos": pos[at], "neg": neg[at], "z": z[at]})

    return features.mapInPandas(_class_counts, "block int, counts binary").groupBy("block").applyInPandas(pick, "bucket long, pos long, neg long, z double")


def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", bound: int = 2_000, seed: int = 11, least_z: float = 4.5, least_rows: int = 4, most_features: int | None = None, smooth: float = 1.0) -> LogCountModel:
    """docs (doc_id, text), labels (doc_id, label in 0/1): rows paired by doc_id are the training rows."""
    known = labels.filter(F.col(label).isin(0, 1)).select("doc_id", label)
    n = {r[label]: r["n"] for r in known.groupBy(label).agg(F.count(F.lit(1)).alias("n")).collect()}
    part = F.when(F.col(label) == 1, bound / max(bound, n.get(1, 0))).otherwise(bound / max(bound, n.get(0, 0)))
    picked = known.filter(id_draw("doc_id", seed) < part)  # about 2 * bound rows at most, whatever the input
    rows = docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id")
    features = stage_table(featurise(rows, label), "toxicity-features")
    held = {r["label"]: r["n"] for r in features.groupBy("label").agg(F.count(F.lit(1)).alias("n")).collect()}
    n1, n0 = held.get(1, 0), held.get(0, 0)
    if not n1 or not n0:
        return fit_columns([], np.zeros(0), np.zeros(0, np.int64), np.zeros(0))
    clear = clear_buckets(features, n1, n0, least_z, least_rows)
    if most_features is not None:
        clear = clear.orderBy(F.desc("z"), "bucket").limit(most_features)
    table = clear.toPandas().sort_values("bucket")  # at most 2**BITS rows
    buckets = table["bucket"].to_numpy(dtype=np.int64)
    ratio = np.log((table["pos"].to_numpy() + smooth) / (n1 + 2 * smooth)) - np.log((table["neg"].to_numpy() + smooth) / (n0 + 2 * smooth))
    shared = docs.sparkSession.sparkContext.broadcast(buckets)

    def restrict(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        column = np.full(1 << BITS, -1, dtype=np.int32)
        column[shared.value] = np.arange(len(shared.value))
        for pdf in batches:
            own = [column[np.frombuffer(raw, np.int32)] for raw in pdf["features"]]
            yield pd.DataFrame({"label": pdf["label"], "features": [c[c >= 0].tobytes() for c in own]})

    got = features.mapInPandas(restrict, "label int, features binary").collect()
    y = np.array([r["label"] for r in got], dtype=np.float64)
    return fit_columns([np.frombuffer(r["features"], dtype=np.int32) for r in got], y, buckets, ratio, n.get(1, 0) / max(1, sum(n.values())))


def score(docs: DataFrame, model: LogCountModel) -> DataFrame:
    """(doc_id, text) -> (doc_id, score, predicted)."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        score_of = shared.value.scorer()
        for pdf in batches:
            s = [score_of(t) for t in pdf["text"]]
            yield pd.DataFrame({"doc_id": pdf["doc_id"].to_numpy(), "score": s, "predicted": [int(v >= 0.5) for v in s]})

    return docs.select("doc_id", "text").mapInPandas(run, "doc_id long, score double, predicted int")


def op10_toxicity(spark, sf_dir: str) -> DataFrame:
    docs, labels = read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels")
    split = labels.filter(F.pmod(crc_of_id(), F.lit(5)) != 0)
    model = train(docs, split)
    return score(docs, model).select("doc_id", (F.pmod(crc_of_id(), F.lit(5)) == 0).alias("held_out"), "score", "predicted")
