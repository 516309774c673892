"""Accuracy, stability and size measures."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.corpus import slice_of


def pr_curve(net: DataFrame, truth: DataFrame) -> DataFrame:
    """(rank, hit, precision, recall) after each edge of a ranked network."""
    known = truth.select("src", "dst").distinct().withColumn("_t", F.lit(1))
    n = known.agg(F.count(F.lit(1)).alias("_n"))
    run = Window.orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    hits = net.join(known, ["src", "dst"], "left").withColumn("hit", F.coalesce("_t", F.lit(0))).withColumn("_h", F.sum("hit").over(run))
    return hits.join(F.broadcast(n)).select("rank", "hit", (F.col("_h") / F.col("rank")).alias("precision"), (F.col("_h") / F.col("_n")).alias("recall"))


def pr_summary(curve: DataFrame, n_true: int) -> DataFrame:
    """Average precision, greatest F1, break-even precision."""
    f1 = F.when(F.col("precision") + F.col("recall") > 0, 2 * F.col("precision") * F.col("recall") / (F.col("precision") + F.col("recall"))).otherwise(0.0)
    return curve.agg((F.sum(F.col("precision") * F.col("hit")) / F.lit(float(n_true))).alias("average_precision"), F.max(f1).alias("max_f1"), F.max(F.when(F.col("rank") == n_true, F.col("precision"))).alias("break_even"), F.max(F.when(F.col("rank") <= n_true, F.col("recall"))).alias("recall_at_n"))


def jaccard_distance(a: DataFrame, b: DataFrame) -> DataFrame:
    """(n_both, n_any, distance) of two edge sets."""
    x, y = a.select("src", "dst").distinct().withColumn("_a", F.lit(1)), b.select("src", "dst").distinct().withColumn("_b", F.lit(1))
    both = x.join(y, ["src", "dst"], "full").agg(F.count(F.when(F.col("_a").isNotNull() & F.col("_b").isNotNull(), 1)).alias("n_both"), F.count(F.lit(1)).alias("n_any"))
    return both.withColumn("distance", F.when(F.col("n_any") > 0, 1 - F.col("n_both") / F.col("n_any")).otherwise(0.0))


def slice_distances(nets: DataFrame, n_slices: int) -> DataFrame:
    """(slice, n_both, n_any, distance) between each slice's network and the next one's. nets: (slice, src, dst).
    Slices without any edge count: two empty networks are at distance 0, an empty and a filled one at 1."""
    e = nets.select("slice", "src", "dst").distinct()
    pairs = nets.sparkSession.range(n_slices - 1).select(F.col("id").cast("int").alias("slice"))
    a, b = e.withColumn("_a", F.lit(1)), e.select((F.col("slice") - 1).alias("slice"), "src", "dst", F.lit(1).alias("_b"))
    met = a.join(b, ["slice", "src", "dst"], "full").groupBy("slice").agg(F.sum(F.when(F.col("_a").isNotNull() & F.col("_b").isNotNull(), 1).otherwise(0)).alias("n_both"), F.count(F.lit(1)).alias("n_any"))
    out = pairs.join(met, "slice", "left").na.fill(0)
    return out.select("slice", F.col("n_both").cast("long").alias("n_both"), F.col("n_any").cast("long").alias("n_any"), F.when(F.col("n_any") > 0, 1 - F.col("n_both") / F.col("n_any")).otherwise(0.0).alias("distance"))


#: Outlets of a network whose null models are drawn on the workers: the edge list travels with the plan.
MOST_NULL_EDGES = 1_000_000


def _md5_draws(*keys) -> float:
    return int(hashlib.md5("|".join(map(str, keys)).encode()).hexdigest()[:8], 16) / 4294967296.0


def _moved(nodes: int, n_edges: int, replicate: int, seed: int, hashed: bool) -> np.ndarray:
    """Edges by random: as many, between the same nodes, no loops, none twice."""
    if hashed:  # the pairs with the least draws, which SQL can repeat
        pairs = [(_md5_draws(seed, "move", replicate, s, d), s, d) for s in range(nodes) for d in range(nodes) if s != d]
        return np.array([p[1:] for p in sorted(pairs)[:n_edges]], dtype=np.int64).reshape(-1, 2)
    picks = np.random.default_rng([seed, replicate]).choice(nodes * (nodes - 1), size=n_edges, replace=False)
    s, d = picks // (nodes - 1), picks % (nodes - 1)
    return np.stack([s, d + (d >= s)], axis=1)


def _switched(edges: np.ndarray, nodes: int, replicates: list[int], steps: int, seed: int, hashed: bool) -> tuple[np.ndarray, np.ndarray]:
    """Ends swapped step by step, for many replicates at once: (replicate, edge) -> dst, and swaps accepted.

    A step draws two edges; they swap their heads unless that makes a loop or an edge that is there already.
    """
    k, m = len(replicates), len(edges)
    src, dst, row = edges[:, 0], np.tile(edges[:, 1], (k, 1)), np.arange(k)
    there = np.zeros((k, nodes, nodes), dtype=bool)
    there[row[:, None], src[None, :], dst] = True
    done, rng = np.zeros(k, np.int64), np.random.default_rng([seed, *replicates[:1], 1])
    for lo in range(0, steps, 4096):
        n = min(4096, steps - lo)
        if hashed:
            draws = np.array([[[int(_md5_draws(seed, "swap", r, t, side) * m) for side in "ij"] for r in replicates] for t in range(lo, lo + n)])
        else:
            draws = rng.integers(0, m, size=(n, k, 2))
        for i, j in zip(draws[:, :, 0], draws[:, :, 1], strict=True):
            a, c, b, d = src[i], src[j], dst[row, i], dst[row, j]
            ok = np.flatnonzero((i != j) & (a != d) & (c != b) & ~there[row, a, d] & ~there[row, c, b])
            if len(ok):
                i, j, a, b, c, d = i[ok], j[ok], a[ok], b[ok], c[ok], d[ok]
                there[ok, a, b] = there[ok, c, d] = False
                there[ok, a, d] = there[ok, c, b] = True
                dst[ok, i], dst[ok, j] = d, b
                done[ok] += 1
    return dst, done


def null_models(nets: DataFrame, replicates: int, model: str, seed: int = 1, factor: int = 100, hashed: bool = False, together: int = 125) -> DataFrame:
    """(slice, replicate, src, dst, accepted): for the network of each slice, random ones over the same nodes with as
    many edges (move), or with every in- and out-degree kept by factor * edges attempted swaps of ends (switch).

    A task row is a slice and ``together`` replicates. The edge lists, at most MOST_NULL_EDGES edges in all (checked),
    travel with the plan. hashed: md5-seeded draws that SQL can repeat, for small inputs.
    """
    rows = nets.select("slice", "src", "dst").distinct().limit(MOST_NULL_EDGES + 1).collect()
    if len(rows) > MOST_NULL_EDGES:
        raise ValueError(f"null models are for networks of at most {MOST_NULL_EDGES} edges")
    base = {}
    for s in sorted({r["slice"] for r in rows}):
        held = sorted((r["src"], r["dst"]) for r in rows if r["slice"] == s)
        names = sorted({x for r in held for x in r})
        at = {x: i for i, x in enumerate(names)}
        base[s] = names, np.array([(at[a], at[b]) for a, b in held], dtype=np.int64).reshape(-1, 2)
    work = [(int(s), lo, min(lo + together, replicates)) for s in base for lo in range(0, replicates, together)]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for s, lo, hi in pdf[["slice", "lo", "hi"]].itertuples(index=False):
                names, edges = base[s]
                label, ids = np.array(names, dtype=object), list(range(lo, hi))
                if model == "move":
                    ends = [_moved(len(names), len(edges), r, seed, hashed) for r in ids]
                    done = np.full(len(ids), len(edges))
                else:
                    heads, done = _switched(edges, len(names), ids, factor * len(edges), seed, hashed)
                    ends = [np.stack([edges[:, 0], h], axis=1) for h in heads]
                for r, e, ok in zip(ids, ends, done, strict=True):
                    yield pd.DataFrame({"slice": s, "replicate": r, "src": label[e[:, 0]], "dst": label[e[:, 1]], "accepted": int(ok)})

    spark = nets.sparkSession
    dealt = spark.createDataFrame(work, "slice int, lo int, hi int").repartition(max(1, len(work)))
    return dealt.mapInPandas(run, "slice int, replicate long, src string, dst string, accepted long")


def null_distances(nets: DataFrame, nulls: DataFrame) -> DataFrame:
    """(slice, replicate, distance) of each slice's network to the random forms of the next slice's."""
    n = nets.select("slice", "src", "dst").distinct()
    sizes = n.groupBy("slice").agg(F.count(F.lit(1)).alias("_n"))
    shifted = nulls.select((F.col("slice") - 1).alias("slice"), "replicate", "src", "dst")
    both = shifted.join(n.withColumn("_h", F.lit(1)), ["slice", "src", "dst"], "left").groupBy("slice", "replicate").agg(F.count(F.lit(1)).alias("m"), F.count("_h").alias("both"))
    return both.join(sizes, "slice").select("slice", "replicate", (1 - F.col("both") / (F.col("m") + F.col("_n") - F.col("both"))).alias("distance"))


def null_summary(distances: DataFrame, observed: DataFrame) -> DataFrame:
    """By slice: mean, spread, quantiles and how often chance is at least as close as observed (slice, distance)."""
    d = F.col("distance")
    seen = distances.join(observed.select("slice", F.col("distance").alias("observed")), "slice")
    return seen.groupBy("slice", "observed").agg(F.avg(d).alias("mean"), F.stddev(d).alias("sd"), F.min(d).alias("least"), F.percentile(d, 0.05).alias("q05"), F.percentile(d, 0.95).alias("q95"), ((F.sum(F.when(d <= F.col("observed"), 1).otherwise(0)) + 1) / (F.count(F.lit(1)) + 1)).alias("p_value"))


def size_counters(corpus: DataFrame, markers: DataFrame, rep: DataFrame, kept: DataFrame) -> DataFrame:
    """One row: documents, words, markers, documents with reports, reports before and after reduction."""
    one = lambda df, col: df.agg(col)
    parts = [
        one(corpus, F.struct(F.count(F.lit(1)).alias("articles"), F.coalesce(F.sum(F.size("words")), F.lit(0)).cast("long").alias("total_words")).alias("x")).select("x.*"),
        one(markers, F.count(F.lit(1)).alias("markers")),
        one(rep, F.count_distinct("doc_id").alias("articles_with_reports")),
        one(rep, F.count(F.lit(1)).alias("reports")),
        one(kept, F.count(F.lit(1)).alias("reports_kept")),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.join(F.broadcast(p))  # one row each
    return out


def counters_by_slice(docs: DataFrame, markers: DataFrame, rep: DataFrame, kept: DataFrame, n_slices: int) -> DataFrame:
    """The same by slice. docs (doc_id, words, slice); the words of markers carry their slice."""
    at = markers.select("marker_id", slice_of(F.col("words")).alias("slice"))
    n = lambda name: F.count(F.lit(1)).alias(name)
    parts = [
        docs.groupBy("slice").agg(n("articles"), F.sum(F.size("words")).alias("total_words")),
        at.groupBy("slice").agg(n("markers")),
        rep.join(at, "marker_id").groupBy("slice").agg(F.count_distinct("doc_id").alias("articles_with_reports"), n("reports")),
        kept.join(at, "marker_id").groupBy("slice").agg(n("reports_kept")),
    ]
    out = docs.sparkSession.range(n_slices).select(F.col("id").cast("int").alias("slice"))
    for p in parts:
        out = out.join(p, "slice", "left")
    return out.na.fill(0)


def gain_violations(net: DataFrame) -> DataFrame:
    """Ranks at which the gain exceeds the one before (must be empty)."""
    return net.withColumn("before", F.lag("gain").over(Window.orderBy("rank"))).filter("gain > before").select("rank")


def intra_group_share(net: DataFrame, groups: DataFrame) -> DataFrame:
    """Share of edges that stay inside a known grouping (outlet, grp)."""
    a, b = groups.select(F.col("outlet").alias("src"), F.col("grp").alias("g1")), groups.select(F.col("outlet").alias("dst"), F.col("grp").alias("g2"))
    return net.join(a, "src").join(b, "dst").agg(F.count(F.lit(1)).alias("edges"), F.avg(F.when(F.col("g1") == F.col("g2"), 1.0).otherwise(0.0)).alias("intra_share"))
