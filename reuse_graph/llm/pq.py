"""Embedding near-dedup by product quantisation: inverted lists, residual codes, table-lookup distances, exact rerank.

Vectors are scaled to length one, so cosine >= t means distance <= r = sqrt(2 - 2t). A coarse quantiser, with lists in
proportion to the rows, puts every vector in the list of its nearest centroid; the residual is coded by subspace.

Probes. Of two linked vectors in different lists, the distances of both to the border between these lists add up to
their difference along the border's normal. So one of them lies within half of that difference of the border, and it
suffices that each vector is copied, as a code, into the lists whose border is that near. ``sigmas=None`` uses the
bound r / 2, which no pair escapes. By default the difference along one direction is taken to spread like
r / sqrt(d), where d is the effective dimension of the sample (the bound is never passed, so it is exact where d is
small), and borders within ``sigmas`` of these, halved, are probed: on directions without structure a pair is missed
with a chance of about 6e-7 at 5 sigmas. README has recall as measured against brute force.

Look-up. In a list, the members' full vectors ask and the codes of members and of copies answer: distances by table
look-up, less the coding error, rule out what cannot be within r (a triangle inequality, exact). Only rows with a
candidate left are fetched again with their vectors and compared exactly in double precision. Codes, not vectors,
are what the probes copy. Members and copies of a list are cut into blocks, and each two blocks are a group, so a list
with a third of all rows is many tasks. A pair that meets in two lists counts in the lesser one.

Groups give link counts per vector and a spanning forest, never pairs. Equal vectors are joined to one representative
first, by a 128-bit key, and weigh in its counts. The quantisers are fitted on a bounded seeded sample (``sample_rows``)
and have at most ``max_lists`` lists; beyond max_lists * list_rows vectors lists grow with the table.

Defined results: a vector that is null, zero, or holds null or non-finite components links with nothing and is its own
component; vectors of different lengths never link (lengths other than the most frequent one are compared in full, in
lists of their own); repeated rows are vectors of their own and link with each other, also under one id; an empty table
gives an empty table; extra columns are dropped.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_sample, read_table, row_key, stage_table
from .components import UnionFind, components

SLACK = 1e-9
CODED = "list int, rep long, node long, weight long, x binary, codes binary, err float, norm float, probes array<int>"
LOOKED = "list int, mine int, other int, node long"
FOUND = "node long, links long, root long"


def _kmeans(x: np.ndarray, k: int, rng: np.random.Generator, rounds: int = 8) -> np.ndarray:
    k = min(k, len(x))
    c = x[rng.choice(len(x), k, replace=False)].copy()
    for _ in range(rounds):
        near = _nearest(x, c)
        n = np.bincount(near, minlength=k)
        order = np.argsort(near, kind="stable")
        total = np.zeros_like(c)
        held = np.flatnonzero(n)
        total[held] = np.add.reduceat(x[order], (np.cumsum(n) - n)[held], axis=0)
        c = np.where(n[:, None] > 0, total / np.maximum(n, 1)[:, None], c)
    return c


def _nearest(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    half = (c * c).sum(1) / 2
    return np.concatenate([np.argmin(half[None, :] - x[i : i + 4096] @ c.T, axis=1) for i in range(0, len(x), 4096)] or [np.zeros(0, np.int64)])


class Quantiser:
    """Coarse centroids and, for each subspace of the residual, a code book."""

    def __init__(self, sample: np.ndarray, lists: int, parts: int, codes: int, radius: float, sigmas: float | None, seed: int):
        rng = np.random.default_rng(seed)
        self.dim = sample.shape[1]
        self.coarse = _kmeans(sample, lists, rng)
        self.size = (self.coarse**2).sum(1)
        residual = sample - self.coarse[_nearest(sample, self.coarse)]
        self.cuts = np.array_split(np.arange(self.dim), min(parts, self.dim))
        self.books = [_kmeans(residual[:, cut], codes, rng) for cut in self.cuts]
        spread = np.linalg.eigvalsh(np.cov(sample.T).reshape(self.dim, self.dim)) if len(sample) > 1 else np.ones(1)
        effective = max(1.0, float(spread.sum() ** 2 / max((spread**2).sum(), 1e-300)))
        self.margin = radius / 2 if sigmas is None else min(radius / 2, sigmas * radius / np.sqrt(effective) / 2)

    def encode(self, x: np.ndarray):
        """own list, codes, coding error, squared length of what the code stands for, and lists to be copied into."""
        near = x @ self.coarse.T
        d = self.size[None, :] - 2 * near
        own = d.argmin(axis=1)
        apart = np.sqrt(np.maximum(self.size[own][:, None] - 2 * self.coarse[own] @ self.coarse.T + self.size[None, :], 0))
        border = (d - d[np.arange(len(x)), own][:, None]) / (2 * np.maximum(apart, 1e-12))
        probe = border <= self.margin + SLACK
        probe[np.arange(len(x)), own] = False
        residual = x - self.coarse[own]
        codes = np.stack([_nearest(residual[:, cut], b) for cut, b in zip(self.cuts, self.books, strict=True)], axis=1).astype(np.uint8)
        rest = np.concatenate([b[codes[:, j]] for j, b in enumerate(self.books)], axis=1)
        err = np.sqrt(((residual - rest) ** 2).sum(axis=1))
        return own, codes, err, ((self.coarse[own] + rest) ** 2).sum(axis=1), probe

    def lookup(self, query: np.ndarray, codes: np.ndarray, home: np.ndarray, norm: np.ndarray) -> np.ndarray:
        """Distances of unit vectors to coded rows of any lists: one table of inner products per subspace, summed by code."""
        held, at = np.unique(home, return_inverse=True)
        inner = (query @ self.coarse[held].T)[:, at]
        for j, (cut, b) in enumerate(zip(self.cuts, self.books, strict=True)):
            inner += (query[:, cut] @ b.T)[:, codes[:, j]]
        return np.sqrt(np.maximum(1 + norm[None, :] - 2 * inner, 0))


def _unit(raw) -> np.ndarray | None:
    a = np.asarray(raw, dtype=np.float64)
    top = np.abs(a).max() if len(a) else 0.0
    if not (top > 0 and np.isfinite(top)):
        return None
    a = a / top
    return a / np.sqrt((a * a).sum())


def _usable(col: str):
    bad = F.exists(col, lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf")))
    return F.coalesce(F.col(col).isNotNull() & (F.size(col) > 0) & ~F.coalesce(bad, F.lit(False)) & F.exists(col, lambda v: v != 0), F.lit(False))


def _blocks(rows: DataFrame, at: str, block: int, name: str) -> DataFrame:
    return rows.groupBy(at).agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias(name)).withColumnRenamed(at, "at")


def _pieces(pdf: pd.DataFrame) -> tuple[pd.DataFrame, pd.DataFrame]:
    return pdf[pdf["asks"]], pdf[pdf["answers"]]


def near_duplicates(vectors: DataFrame, threshold: float = 0.95, sigmas: float | None = 5.0, list_rows: int = 100, max_lists: int = 16_384, sample_rows: int = 65_536, block: int = 2_000, parts: int = 8, codes: int = 256, seed: int = 7) -> DataFrame:
    """(vec_id, embedding) -> (vec_id, n_links, component_id, kept). sigmas=None: no link is missed, at more probes."""
    radius = float(np.sqrt(max(0.0, 2 - 2 * threshold)))
    rows = vectors.select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    # -0.0 and 0.0 are equal components, so they get one key.
    k1, k2 = row_key(F.transform("x", lambda v: v + F.lit(0.0)))
    good = rows.filter(_usable("x")).withColumn("k1", k1).withColumn("k2", k2)
    alone = rows.filter(~_usable("x")).select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    reps = good.groupBy("k1", "k2").agg(F.min("vec_id").alias("rep"), F.count(F.lit(1)).alias("weight"), F.first("x").alias("x"))
    # Ids of their own: two different vectors under one vec_id are two nodes.
    reps = stage_table(reps.withColumn("node", F.monotonically_increasing_id()), "pq-reps")
    lengths = reps.groupBy(F.size("x").alias("d")).agg(F.count(F.lit(1)).alias("n"))
    usual = lengths.orderBy(F.desc("n"), "d").first()
    if usual is None:
        return alone
    dim, n = usual["d"], usual["n"]
    lists = int(np.clip(n // list_rows, 4, max_lists))
    sample = bounded_sample(reps.filter(F.size("x") == dim), "node", min(sample_rows, 16 * lists + 1_000), seed).select("x").collect()
    fitted = np.stack([_unit(r["x"]) for r in sample]) if sample else np.eye(1, dim)
    quantiser = vectors.sparkSession.sparkContext.broadcast(Quantiser(fitted, lists, parts, codes, radius, sigmas, seed))

    def code(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        q = quantiser.value
        for pdf in batches:
            units = [_unit(v) for v in pdf["x"]]
            out = pdf[["rep", "node", "weight"]].assign(list=[-len(u) for u in units], x=[u.tobytes() for u in units], codes=b"", err=0.0, norm=0.0, probes=[[]] * len(pdf))
            usual = np.array([len(u) == q.dim for u in units], dtype=bool)
            other = out[~usual]
            if usual.any():
                out = out[usual].copy()
                own, codes, err, norm, probe = q.encode(np.stack([u for u in units if len(u) == q.dim]))
                out["list"], out["codes"], out["probes"] = own, [c.tobytes() for c in codes], [np.flatnonzero(p).tolist() for p in probe]
                out["err"], out["norm"] = err + 1e-5, norm  # stored in single precision
                other = pd.concat([out, other])
            yield other[[c.split()[0] for c in CODED.split(", ")]]

    coded = stage_table(reps.select("rep", "node", "weight", "x").mapInPandas(code, CODED), "pq-coded")
    copies = coded.select(F.explode("probes").alias("at"), F.col("list").alias("home"), "node", "codes", "err", "norm")
    # Block counts by list: at most max_lists rows and one for each other length, whatever the input.
    sizes = _blocks(coded, "list", block, "inner").join(_blocks(copies, "at", block, "outer"), "at", "left").na.fill(0)
    sizes = stage_table(sizes, "pq-blocks")
    mine = F.pmod(F.xxhash64("node"), F.col("inner")).cast("int")
    members = coded.join(F.broadcast(sizes), F.col("list") == F.col("at")).withColumn("blk", mine)
    # Group (list, mine, other): block mine asks; block other answers, a later block of members or one of copies (from inner on).
    others = F.explode(F.sequence(F.col("blk"), F.col("inner") + F.col("outer") - 1)).alias("other")
    earlier = F.explode(F.sequence(F.lit(0), F.col("blk"))).alias("mine")
    shape = ["at", "mine", "other", "asks", "answers", "home", "node", "x", "codes", "err", "norm", "probes"]
    flag = lambda v, name: F.lit(v).alias(name)
    both = F.col("mine") == F.col("other")
    asking = members.select("at", F.col("blk").alias("mine"), others, flag(True, "asks"), "list", "node", "x", "codes", "err", "norm", "probes").withColumn("answers", both).withColumnRenamed("list", "home")
    inside = members.select("at", earlier, F.col("blk").alias("other"), flag(False, "asks"), flag(True, "answers"), F.col("list").alias("home"), "node", F.when(F.col("list") < 0, F.col("x")).alias("x"), "codes", "err", "norm", F.lit(None).cast("array<int>").alias("probes")).filter(~both)
    outside = copies.join(F.broadcast(sizes), "at").withColumn("other", (F.col("inner") + F.pmod(F.xxhash64("node"), F.col("outer"))).cast("int"))
    outside = outside.select("at", F.explode(F.sequence(F.lit(0), F.col("inner") - 1)).alias("mine"), "other", flag(False, "asks"), flag(True, "answers"), "home", "node", F.lit(None).cast("binary").alias("x"), "codes", "err", "norm", F.lit(None).cast("array<int>").alias("probes"))

    def look(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        """Members of both blocks that table look-up cannot rule out."""
        q, at = quantiser.value, int(key[0])
        ask, answer = _pieces(pdf)
        if not len(ask) or not len(answer):
            return pd.DataFrame({"list": [], "mine": [], "other": [], "node": []}).astype("int64")
        a_node, b_node = ask["node"].to_numpy(), answer["node"].to_numpy()
        if at < 0:  # another length than the usual one: all are compared in full
            kept = np.concatenate([a_node, b_node])
        else:
            x = np.frombuffer(b"".join(ask["x"]), np.float64).reshape(len(ask), -1)
            codes = np.frombuffer(b"".join(answer["codes"]), np.uint8).reshape(len(answer), -1)
            home, err, norm = answer["home"].to_numpy(), answer["err"].to_numpy(), answer["norm"].to_numpy()
            found = []
            for i in range(0, len(ask), 128):
                near = (q.lookup(x[i : i + 128], codes, home, norm) - err[None, :] <= radius + SLACK) & (a_node[i : i + 128][:, None] != b_node[None, :])
                s, t = np.nonzero(near)
                found += [a_node[i + np.unique(s)], b_node[np.unique(t)]]
            kept = np.concatenate(found)
        kept = np.unique(kept)
        return pd.DataFrame({"list": at, "mine": int(key[1]), "other": int(key[2]), "node": kept})

    looked = asking.select(*shape).unionByName(inside.select(*shape)).unionByName(outside.select(*shape)).groupBy("at", "mine", "other").applyInPandas(look, LOOKED)
    looked = stage_table(looked, "pq-looked")
    exact = looked.withColumnRenamed("list", "at").join(coded.select("node", "list", "weight", "x", "probes"), "node").join(F.broadcast(sizes), "at").withColumn("blk", mine)

    def rerank(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        """Exact cosines of the members and copies that are left."""
        at, mine, other = (int(k) for k in key)
        home, inner = pdf["list"].to_numpy(), int(pdf["inner"].iat[0])
        blk = pdf["blk"].to_numpy()
        asks = (home == at) & (blk == mine)
        answers = (home != at) if other >= inner else (home == at) & (blk == other)
        x = np.frombuffer(b"".join(pdf["x"]), np.float64).reshape(len(pdf), -1)
        node, weight, probes = pdf["node"].to_numpy(), pdf["weight"].to_numpy(), pdf["probes"].tolist()
        links, forest = np.zeros(len(pdf), np.int64), UnionFind()
        b = np.flatnonzero(answers)
        for i in np.flatnonzero(asks):
            t = b[x[b] @ x[i] >= threshold]
            if mine == other:
                t = t[node[t] > node[i]]
            elif other >= inner:  # met in the other's list too, if copied there: the lesser list counts
                t = t[[h > at or h not in probes[i] for h in home[t].tolist()]] if len(t) else t
            if len(t):
                links[i] += weight[t].sum()
                links[t] += weight[i]
                for j in t.tolist():
                    forest.union(int(node[i]), int(node[j]))
        held = np.flatnonzero(links)
        return pd.DataFrame({"node": node[held], "links": links[held], "root": [forest.find(int(k)) for k in node[held]]}, dtype="int64")

    found = stage_table(exact.groupBy("at", "mine", "other").applyInPandas(rerank, FOUND), "pq-found")
    counts = found.groupBy("node").agg(F.sum("links").alias("links"))
    roots = components(found.filter("node <> root").select(F.col("node").alias("u"), F.col("root").alias("v")))
    named = reps.select("k1", "k2", "node", "rep", "weight").join(counts, "node", "left").join(roots, "node", "left").withColumn("component", F.coalesce("component", "node"))
    least = named.groupBy("component").agg(F.min("rep").alias("component_id"))
    named = named.join(least, "component").select("k1", "k2", (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).cast("long").alias("n_links"), "component_id")
    named = stage_table(named, "pq-named")
    linked = good.select("vec_id", "k1", "k2").join(named, ["k1", "k2"]).select("vec_id", "n_links", "component_id", F.col("vec_id").eqNullSafe(F.col("component_id")).alias("kept"))
    return linked.unionByName(alone)


def op7_embedding_neardup(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(read_table(spark, sf_dir, "embeddings"))


ORACLE_SQL = """WITH RECURSIVE v AS (SELECT vec_id, embedding::DOUBLE[] AS x FROM embeddings WHERE embedding IS NOT NULL AND len(embedding) > 0
 AND len(list_filter(embedding, lambda y: y IS NULL OR isnan(y) OR isinf(y))) = 0 AND len(list_filter(embedding, lambda y: y <> 0)) > 0),
l AS (SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.vec_id <> b.vec_id AND len(a.x) = len(b.x) WHERE list_cosine_similarity(a.x, b.x) >= 0.95),
r AS (SELECT a, b FROM l UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a),
c AS (SELECT a AS vec_id, min(b) AS least FROM r GROUP BY a),
n AS (SELECT a AS vec_id, count(*) AS n FROM l GROUP BY a)
SELECT e.vec_id, coalesce(n.n, 0)::BIGINT AS n_links, least(e.vec_id, coalesce(c.least, e.vec_id)) AS component_id, e.vec_id = least(e.vec_id, coalesce(c.least, e.vec_id)) AS kept
FROM embeddings e LEFT JOIN n USING (vec_id) LEFT JOIN c USING (vec_id)"""
