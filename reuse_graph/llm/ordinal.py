"""Quality by ordinal cumulative-link regression on graded ratings.

One weight vector over hashed text features is shared by all grades; ordered thresholds split its scale:
P(grade > k) = sigmoid(w.x - theta_k). Thresholds are kept in order by fitting the gaps between them on a log scale.
A document gets its expected grade and, for selection, the tail probability of reaching a chosen grade.

Features are hashed character n-grams (square roots of counts, scaled to length one), so length alone says nothing.
Training reads all rated rows or, above ``bound``, a seeded sample of about that many; every document is scored.

Defined results: null or empty text has no features and gets the thresholds' prior; with no rated row, or one grade
only, the expected grade is that grade (0 without rows); repeated rows are scored each; extra columns are dropped.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bounded_sample, crc_of_id, gram_buckets, read_table

ORDERS, BITS = (1, 2, 3), 16


def features_of(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    found = gram_buckets(text, ORDERS, BITS) if text else np.zeros(0, np.int64)
    if not len(found):
        return found, np.zeros(0)
    count = np.bincount(found, minlength=1 << BITS)
    at = np.flatnonzero(count)
    x = np.sqrt(count[at])
    return at, x / np.sqrt((x * x).sum())


class CumulativeLink:
    def __init__(self, weight: np.ndarray, thresholds: np.ndarray):
        self.weight, self.thresholds = weight, thresholds

    def tails(self, text: str | None) -> np.ndarray:
        """P(grade > k) for each threshold k."""
        at, x = features_of(text)
        return 1 / (1 + np.exp(-np.clip(float(self.weight[at] @ x) - self.thresholds, -40, 40)))


def fit(features: list[tuple[np.ndarray, np.ndarray]], grades: np.ndarray, l2: float = 1e-4, rounds: int = 150) -> CumulativeLink:
    top = int(grades.max()) if len(grades) else 0
    size = 1 << BITS
    if len(grades) == 0 or grades.min() == grades.max():
        return CumulativeLink(np.zeros(size), np.full(top, -40.0))
    flat = np.concatenate([a for a, _ in features])
    x = np.concatenate([v for _, v in features])
    row = np.repeat(np.arange(len(features)), [len(a) for a, _ in features])
    above = (grades[:, None] > np.arange(top)[None, :]).astype(float)
    share = np.clip(above.mean(axis=0), 1e-3, 1 - 1e-3)
    start = np.maximum.accumulate(-np.log(share / (1 - share)) + 1e-2 * np.arange(top))
    # theta_0 and the logs of the gaps are free; the gaps stay positive.
    free = np.concatenate([start[:1], np.log(np.maximum(np.diff(start), 1e-2))])
    p = np.concatenate([np.zeros(size), free])
    m, v = np.zeros_like(p), np.zeros_like(p)
    cut = np.arange(top)
    for t in range(1, rounds + 1):
        w, gaps = p[:size], np.exp(p[size + 1 :])
        theta = p[size] + np.concatenate([[0.0], np.cumsum(gaps)])
        z = np.bincount(row, weights=x * w[flat], minlength=len(grades))
        reach = 1 / (1 + np.exp(-np.clip(z[:, None] - theta[None, :], -40, 40)))
        tail = np.concatenate([np.ones((len(grades), 1)), reach, np.zeros((len(grades), 1))], axis=1)
        prob = np.maximum(tail[np.arange(len(grades)), grades] - tail[np.arange(len(grades)), grades + 1], 1e-9)
        slope = reach * (1 - reach)
        # d(-log prob): lower edge of the grade pulls up, upper edge pushes down.
        low, high = (grades[:, None] - 1) == cut[None, :], grades[:, None] == cut[None, :]
        d = (-slope * low + slope * high) / prob[:, None] / len(grades)
        gz, gt = d.sum(axis=1), -d.sum(axis=0)
        g = np.concatenate([np.bincount(flat, weights=x * gz[row], minlength=size) + l2 * w, [gt.sum()], np.cumsum(gt[::-1])[::-1][1:] * gaps])
        m, v = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g
        p = p - 0.3 / (1 + t / 50) * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.99**t)) + 1e-8)
    return CumulativeLink(p[:size], p[size] + np.concatenate([[0.0], np.cumsum(np.exp(p[size + 1 :]))]))


def train(docs: DataFrame, ratings: DataFrame, bound: int = 3_000, seed: int = 3) -> CumulativeLink:
    """docs (doc_id, text), ratings (doc_id, grade): grades are integers from 0."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            got = [features_of(t) for t in pdf["text"]]
            yield pd.DataFrame({"grade": pdf["grade"].to_numpy(), "at": [a.astype(np.int32).tobytes() for a, _ in got], "x": [x.astype(np.float32).tobytes() for _, x in got]})

    # About bound rows at most, whatever the input.
    rated = bounded_sample(ratings.filter("grade is not null").select("doc_id", F.col("grade").cast("int").alias("grade")), "doc_id", bound, seed)
    rows = docs.select("doc_id", "text").join(F.broadcast(rated), "doc_id").select("text", "grade").mapInPandas(run, "grade int, at binary, x binary").collect()
    features = [(np.frombuffer(r["at"], np.int32), np.frombuffer(r["x"], np.float32).astype(float)) for r in rows]
    return fit(features, np.array([r["grade"] for r in rows], dtype=np.int64))


def grade(docs: DataFrame, model: CumulativeLink) -> DataFrame:
    """(doc_id, text) -> (doc_id, expected_grade, tails): tails[k] = P(grade > k)."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            tails = [shared.value.tails(t) for t in pdf["text"]]
            yield pd.DataFrame({"doc_id": pdf["doc_id"].to_numpy(), "expected_grade": [float(t.sum()) for t in tails], "tails": tails})

    return docs.select("doc_id", "text").mapInPandas(run, "doc_id long, expected_grade double, tails array<double>")


def select_by_tail(graded: DataFrame, least_grade: int, least_probability: float = 0.5) -> Column:
    return F.coalesce(F.try_element_at("tails", F.lit(least_grade)), F.lit(0.0)) >= least_probability


def op1_ordinal_quality(spark, sf_dir: str) -> DataFrame:
    """Grades from the labels: 0 low quality, 1 good but toxic, 2 good. Rows of one fold are held out of training."""
    docs, labels = read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels")
    rated = labels.filter(F.pmod(crc_of_id(), F.lit(5)) != 0).select("doc_id", F.when(F.col("quality") == 0, 0).when(F.col("toxic") == 1, 1).when(F.col("toxic") == 0, 2).alias("grade"))
    graded = grade(docs, train(docs, rated))
    tail = lambda k: F.coalesce(F.try_element_at("tails", F.lit(k)), F.lit(0.0)).alias(f"p_grade_{k}_up")
    return graded.select("doc_id", (F.pmod(crc_of_id(), F.lit(5)) == 0).alias("held_out"), "expected_grade", tail(1), tail(2), select_by_tail(graded, 1).alias("kept"))
