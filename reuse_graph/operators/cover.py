"""Network reconstruction: few edges that explain all explainable reports, by greedy set cover.

An edge u->v only covers reports of v, so targets are independent covers; gains within a target never grow, hence the
global greedy ranking is the merge of the targets' own sequences by (gain desc, target, source).
"""

from __future__ import annotations

import heapq
from collections import defaultdict
from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..stages import staged

PICK = "dst string, src string, step int, gain long"


def collapsed(expl: DataFrame) -> DataFrame:
    """(dst, sources, n): reports with the same set of possible sources are one weighted item. expl holds a row for each
    source (src), or one for each report with all of them in order (sources)."""
    if "n" in expl.columns:
        return expl
    sets = expl if "sources" in expl.columns else expl.groupBy("marker_id", "doc_id", "dst").agg(F.array_sort(F.collect_set("src")).alias("sources"))
    return sets.groupBy("dst", "sources").agg(F.count(F.lit(1)).alias("n"))


def _lazy_picks(items: list[tuple[tuple[str, ...], int]], top_k: int | None = None) -> list[tuple[str, int]]:
    """Sources in greedy order with their gains. Stale gains sit in a heap; the best is brought up to date and taken
    once it is still the best, which is right because gains never grow."""
    by_source = defaultdict(list)
    for i, (sources, _) in enumerate(items):
        for s in sources:
            by_source[s].append(i)
    open_n = [n for _, n in items]
    heap = [(-sum(open_n[i] for i in held), s) for s, held in by_source.items()]
    heapq.heapify(heap)
    picks: list[tuple[str, int]] = []
    while heap and (top_k is None or len(picks) < top_k):
        stale, s = heapq.heappop(heap)
        gain = sum(open_n[i] for i in by_source[s])
        if gain == 0:
            continue
        if heap and (-gain, s) > heap[0]:
            heapq.heappush(heap, (-gain, s))
            continue
        picks.append((s, gain))
        for i in by_source[s]:
            open_n[i] = 0
    return picks


def greedy_per_target(expl: DataFrame, top_k: int | None = None) -> DataFrame:
    """(dst, src, step, gain): each target's greedy cover in its own task."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        picks = _lazy_picks([(tuple(s), int(n)) for s, n in zip(pdf["sources"], pdf["n"], strict=True)], top_k)
        return pd.DataFrame({"dst": pdf["dst"].iat[0], "src": [p[0] for p in picks], "step": range(1, len(picks) + 1), "gain": [p[1] for p in picks]})

    return collapsed(expl).groupBy("dst").applyInPandas(run, PICK)


#: Items whose targets one task covers.
ITEMS_A_TASK = 200_000


class Sightings:
    """First sightings of many markers, each marker's in the order of time: the sources of an item are the beginning of
    its marker's list, so no item carries a list of its own. Sources are numbered in the order of their names."""

    def __init__(self, first: pa.Table):
        self.names = np.array(sorted(pc.unique(first["src"]).to_pylist()), dtype=object)
        self.markers = pc.unique(first["marker_id"])
        marker = pc.index_in(first["marker_id"], self.markers).to_numpy().astype(np.int64)
        src = pc.index_in(first["src"], pa.array(self.names, pa.string())).to_numpy().astype(np.int64)
        seen = first["seen"].to_numpy()
        by = np.lexsort((src, seen, marker))
        self.seen, self.src = seen[by], src[by]
        self.low = np.searchsorted(marker[by], np.arange(len(self.markers) + 1))
        key = marker[by] * len(self.names) + self.src
        self.by_key = np.argsort(key, kind="stable")
        self.key = key[self.by_key]

    def before(self, marker: np.ndarray, at: np.ndarray) -> np.ndarray:
        """How many of each marker's sightings are earlier than a time."""
        size, by = np.zeros(len(marker), np.int64), np.argsort(marker, kind="stable")
        for g in np.split(by, np.flatnonzero(np.diff(marker[by])) + 1):
            if len(g):
                low, high = self.low[marker[g[0]]], self.low[marker[g[0]] + 1]
                size[g] = np.searchsorted(self.seen[low:high], at[g], "left")
        return size

    def gains(self, marker: np.ndarray, size: np.ndarray, n: np.ndarray) -> np.ndarray:
        """Items by source, those before in their lists."""
        out = np.zeros(len(self.names), np.int64)
        for lo, k, w in zip(self.low[marker], size, n, strict=True):
            out[self.src[lo : lo + k]] += w  # a source stands once in a list
        return out

    def covered(self, source: int, marker: np.ndarray, size: np.ndarray) -> np.ndarray:
        wanted = marker * len(self.names) + source
        at = np.minimum(np.searchsorted(self.key, wanted), len(self.key) - 1)
        return (self.key[at] == wanted) & (self.by_key[at] - self.low[marker] < size)

    def picks(self, own: int, marker: np.ndarray, size: np.ndarray, n: np.ndarray, top_k: int | None) -> list[tuple[str, int]]:
        found, gains = [], self.gains(marker, size, n)
        while top_k is None or len(found) < top_k:
            if own >= 0:
                gains[own] = 0
            best = int(gains.argmax())  # the first of equals
            if gains[best] == 0:
                break
            found.append((self.names[best], int(gains[best])))
            gone = self.covered(best, marker, size)
            gains -= self.gains(marker[gone], size[gone], n[gone])
            marker, size, n = marker[~gone], size[~gone], n[~gone]
        return found


def greedy_by_sightings(items: DataFrame, first: DataFrame, top_k: int | None = None) -> DataFrame:
    """(dst, src, step, gain): the covers of greedy_per_target from items (marker_id, doc_id, outlet, pub_rank) and first
    sightings (marker_id, src, seen), for many outlets: who may explain an item is never listed. A task has some targets
    and the sightings of their markers."""
    once = staged(items.filter("outlet is not null").groupBy("marker_id", "doc_id", F.col("outlet").alias("dst")).agg(F.max("pub_rank").alias("at")), "cover-items")
    n_tasks = once.count() // ITEMS_A_TASK + 8
    once = once.select("marker_id", "dst", "at", F.pmod(F.xxhash64("dst"), F.lit(n_tasks)).alias("task"))
    seen = first.filter("src is not null and seen is not null").join(once.select("marker_id", F.col("task").alias("of")).distinct(), "marker_id").select("marker_id", "src", "seen", "of")

    def run(held: pa.Table, known: pa.Table) -> pa.Table:
        rows: list[tuple] = []
        if held.num_rows and known.num_rows:
            s = Sightings(known)
            held = held.filter(pc.and_(pc.is_valid(held["at"]), pc.is_in(held["marker_id"], s.markers)))
            dsts = pc.unique(held["dst"])
            dst, marker = (pc.index_in(held[c], v).to_numpy().astype(np.int64) for c, v in (("dst", dsts), ("marker_id", s.markers)))
            size = s.before(marker, held["at"].to_numpy())
            own = pc.fill_null(pc.index_in(dsts, pa.array(s.names, pa.string())), -1).to_numpy(zero_copy_only=False)
            by = np.argsort(dst, kind="stable")
            for g in np.split(by, np.flatnonzero(np.diff(dst[by])) + 1):
                if len(g):
                    alike, n = np.unique(np.stack([marker[g], size[g]]), axis=1, return_counts=True)
                    name = dsts[int(dst[g[0]])].as_py()
                    rows += [(name, src, i + 1, gain) for i, (src, gain) in enumerate(s.picks(int(own[dst[g[0]]]), alike[0], alike[1], n, top_k))]
        dst, src, step, gain = zip(*rows, strict=True) if rows else ((), (), (), ())
        return pa.table({"dst": pa.array(dst, pa.string()), "src": pa.array(src, pa.string()), "step": pa.array(step, pa.int32()), "gain": pa.array(gain, pa.int64())})

    return once.groupBy("task").cogroup(seen.groupBy("of")).applyInArrow(run, PICK)


#: Sources of one target up to which the smallest cover is searched for.
MOST_EXACT = 22


def smallest_cover(expl: DataFrame) -> DataFrame:
    """(dst, explainable, n_sources, smallest): the least number of edges that explain all of a target's reports, by
    trying sets of sources of growing size. For small targets: more than MOST_EXACT sources raise an error."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        names = sorted({s for held in pdf["sources"] for s in held})
        if len(names) > MOST_EXACT:
            raise ValueError(f"{len(names)} sources are too many for the smallest cover")
        bit = {s: 1 << i for i, s in enumerate(names)}
        masks = {sum(bit[s] for s in held) for held in pdf["sources"]}
        masks = np.array([m for m in masks if not any(o != m and o & m == o for o in masks)], dtype=np.int64)
        for k in range(1, len(names) + 1):
            tried = np.array([sum(c) for c in combinations(bit.values(), k)], dtype=np.int64)
            if ((tried[:, None] & masks[None, :]) != 0).all(axis=1).any():
                return pd.DataFrame({"dst": [pdf["dst"].iat[0]], "explainable": [int(pdf["n"].sum())], "n_sources": [len(names)], "smallest": [k]})
        return pd.DataFrame({"dst": [], "explainable": [], "n_sources": [], "smallest": []})

    return collapsed(expl).groupBy("dst").applyInPandas(run, "dst string, explainable long, n_sources int, smallest int")


def ranked(picks: DataFrame, top_k: int | None = None) -> DataFrame:
    """(src, dst, rank, gain): at most one row per pair of outlets, ranked over all."""
    order = Window.orderBy(F.desc("gain"), "dst", "step")
    net = picks.withColumn("rank", F.row_number().over(order)).select("src", "dst", F.col("rank").cast("long").alias("rank"), F.col("gain").cast("long").alias("gain"))
    return net if top_k is None else net.filter(F.col("rank") <= top_k)


def greedy_cover(expl: DataFrame, top_k: int | None = None, strategy: str = "per_target") -> DataFrame:
    """Ranked edges. rounds: all gains taken anew for one more edge of every target, in DataFrame steps, for targets
    beyond a task. driver_lazy: small inputs."""
    if strategy == "per_target":
        return ranked(greedy_per_target(expl, top_k), top_k)
    spark = expl.sparkSession
    if strategy == "driver_lazy":
        items = [(tuple((s, r["dst"]) for s in r["sources"]), r["n"]) for r in collapsed(expl).collect()]
        flat = [(tuple(f"{d}\x00{s}" for s, d in key), n) for key, n in items]
        rows = [(*reversed(edge.split("\x00")), i + 1, gain) for i, (edge, gain) in enumerate(_lazy_picks(flat, top_k))]
        return spark.createDataFrame(rows, "src string, dst string, rank long, gain long")
    if strategy != "rounds":
        raise ValueError(strategy)
    left, picks, step = staged(collapsed(expl), "cover-open"), None, 0
    while not left.isEmpty() and (top_k is None or step < top_k):
        step += 1
        gains = left.select("dst", F.explode("sources").alias("src"), "n").groupBy("dst", "src").agg(F.sum("n").alias("gain"))
        best = gains.groupBy("dst").agg(F.min(F.struct((-F.col("gain")).alias("loss"), "src")).alias("b"))
        best = staged(best.select("dst", "b.src", F.lit(step).alias("step"), (-F.col("b.loss")).alias("gain")), "cover-best")
        picks = best if picks is None else picks.unionByName(best)
        left = left.join(best.select("dst", "src"), "dst").filter(~F.array_contains("sources", F.col("src"))).select("dst", "sources", "n")
        left = staged(left, "cover-open")
    return ranked(picks, top_k) if picks is not None else spark.createDataFrame([], "src string, dst string, rank long, gain long")


def random_ranking(expl: DataFrame, seed: int) -> DataFrame:
    """Chance level: the candidate edges in seeded random order."""
    edges = expl.select("src", "dst").distinct()
    key = F.md5(F.concat_ws("|", F.lit(str(seed)), "src", "dst").cast("binary"))
    return edges.withColumn("rank", F.row_number().over(Window.orderBy(key)).cast("long"))


def largest_component(net: DataFrame, rounds: int = 60) -> DataFrame:
    """Edges of the weakly connected component with most outlets (least name on ties)."""
    from .order import memes

    nodes = net.select(F.col("src").alias("marker_id")).unionByName(net.select(F.col("dst").alias("marker_id"))).distinct()
    label = memes(net.select(F.col("src").alias("upper"), F.col("dst").alias("lower")), nodes, rounds)
    best = label.groupBy("meme_id").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "meme_id").limit(1)
    held = label.join(best.select("meme_id"), "meme_id").select(F.col("marker_id").alias("src"))
    return net.join(held, "src", "left_semi")
