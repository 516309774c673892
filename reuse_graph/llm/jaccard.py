"""Exact Jaccard join of word-shingle sets in the metric space of the Jaccard distance.

Let r = 1 - threshold. Pivots split the sets into Voronoi regions; a set near a border (within 2r of it) is copied
into the regions it borders on; a region that is still large is split again by pivots of its own. By the triangle
inequality two linked sets always meet in some region, where what no window rules out is compared exactly.

Sets that share nothing have distance 1, and no window narrower than that can be drawn around a pivot they share
nothing with. Which pivots a set can be near is therefore told by a filter, anchors: in one global order of shingles
(rare ones first, by a fixed-size count sketch, then by hash) the first n - ceil(threshold n) + 1 shingles of a set of
n; linked sets share at least one. The pivot of an anchor is the least set that has it; a set enters the regions of
its anchors' pivots, and most sets, having no anchor in common with any, enter none.

A region of more than REGION_LIMIT sets is split on the cluster: its members' distances to PIVOTS pivots of its own are
taken row by row, wherever the rows are; the nearest pivot names the region, windows of 2r copy border sets, and regions
still too large are split again. Members within r of a pivot are linked by that alone. Where windows leave all members
in a region (they lie within 2r of one another) no pivot can part them: such a region is cut into chunks of half the
limit, and every two chunks are a group. Regions up to the limit recurse in the same way inside their task. The limits
decide the plan only; the links are the same on both sides of each.

Equal sets are one node. A region yields a spanning forest of its links, never pairs; within a region sets already
connected are not compared again, so a large group of near copies costs about one pass around its centre. Sets first meet in one
home region each; regions of which all sets are connected by then need no second look, the others are joined with all
their sets.

Narrow scans of the texts give sketch and signatures, anchors, and the sets of the regions of either round; no text is
shuffled.

Defined results: a set is the distinct shingles of ``width`` words, with fewer words the whole sequence as one; a text
that is null or has no words has the empty set, size 0, and is linked with nothing; equal non-empty sets are linked;
repeated rows are rows of their own, and rows with equal ids but different texts are different sets; a null id counts
last; an empty table gives an empty table; extra columns are dropped.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import quoted, read_table, row_key, stage_table
from .components import UnionFind, components

SKETCH_BITS, SKETCH_BLOCK, FAN_IN = 22, 1 << 16, 64
REGION_LIMIT, LEAF, PIVOTS, MOST_DEPTH = 1_000, 64, 6, 12
#: Rounds of splitting on the cluster; what is still too large then is cut into chunks.
MOST_ROUNDS = 4
_M = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0x85EBCA77C2B2AE63, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB)]
EMBED_BITS = 8
SIGNED = "doc_id long, key long, n long, a long, b long, embedded binary, part int, block int, counts binary"
SIGNED_ARROW = pa.schema([("doc_id", pa.int64()), ("key", pa.int64()), ("n", pa.int64()), ("a", pa.int64()), ("b", pa.int64()), ("embedded", pa.binary()), ("part", pa.int32()), ("block", pa.int32()), ("counts", pa.binary())])
#: Bits for each wanted set, and the most bits of the bitmap (128 MB); beyond that more sets than needed are moved.
WANTED_EACH, WANTED_BITS = 8, 30
PAIRS_AT_ONCE, COUNT_AT_ONCE = 4_096, 1 << 20


class WordHash(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) > 200_000:
            self.clear()
        self[word] = h = xxhash.xxh64_intdigest(word)
        return h


def shingle_set(text: str | None, hashes: WordHash, width: int) -> np.ndarray:
    """Sorted distinct shingle hashes. bytes.lower and bytes.split know ASCII letters and white space alone."""
    words = text.encode("utf-8", "surrogatepass").lower().split() if text else []
    if not words:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(hashes.__getitem__, words), np.uint64, len(words))
    span = min(width, len(h))
    total = np.full(len(h) - span + 1, span, dtype=np.uint64) * _M[7]
    for j in range(span):
        total = (total ^ (total >> np.uint64(31))) * _M[5] + h[j : len(h) - span + 1 + j] * _M[j % 5]
    return np.unique(total ^ (total >> np.uint64(29)))


def signature(members: np.ndarray) -> tuple[int, int]:
    d = hashlib.blake2b(members.tobytes(), digest_size=16).digest()
    return int.from_bytes(d[:8], "little", signed=True), int.from_bytes(d[8:], "little", signed=True)


def _bucket(members: np.ndarray) -> np.ndarray:
    return (members >> np.uint64(64 - SKETCH_BITS)).astype(np.int64)


def embedded(members: np.ndarray) -> bytes | None:
    """Counts by hash class. Least counts add up to at least the intersection, so distances here never exceed the
    Jaccard distance. None where a count leaves its byte: such a set is near everything."""
    count = np.bincount((members >> np.uint64(64 - EMBED_BITS)).astype(np.int64), minlength=1 << EMBED_BITS)
    return count.astype(np.uint8).tobytes() if count.max() < 256 else None


def _sign(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, counts = WordHash(), np.zeros(1 << SKETCH_BITS, dtype=np.int32)
        waiting, size = [], 0
        for batch in batches:
            sets = [shingle_set(t, hashes, width) for t in batch.column(2).to_pylist()]
            waiting += [_bucket(s).astype(np.int32) for s in sets]
            size += sum(map(len, sets))
            if size > COUNT_AT_ONCE:
                counts += np.bincount(np.concatenate(waiting), minlength=1 << SKETCH_BITS).astype(np.int32)
                waiting, size = [], 0
            sig = [signature(s) for s in sets]
            none = [None] * len(sets)
            cells = [[len(s) for s in sets], [s[0] for s in sig], [s[1] for s in sig], [embedded(s) for s in sets], [-1] * len(sets), [-1] * len(sets), none]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *[pa.array(c, f.type) for c, f in zip(cells, list(SIGNED_ARROW)[2:], strict=True)]], schema=SIGNED_ARROW)
        if size:
            counts += np.bincount(np.concatenate(waiting), minlength=1 << SKETCH_BITS).astype(np.int32)
        blocks = counts.reshape(-1, SKETCH_BLOCK)
        zero, part = [0] * len(blocks), [TaskContext.get().partitionId() % FAN_IN] * len(blocks)
        cells = [zero, zero, zero, zero, zero, [None] * len(blocks), part, list(range(len(blocks))), [_packed(x) for x in blocks]]
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cells, SIGNED_ARROW, strict=True)], schema=SIGNED_ARROW)

    return run


def _packed(counts: np.ndarray) -> bytes:
    return zlib.compress(counts.astype(np.int64).tobytes(), 1)


def _unpacked(packed: bytes) -> np.ndarray:
    return np.frombuffer(zlib.decompress(packed), np.int64)


def _sum_blocks(pdf: pd.DataFrame) -> pd.DataFrame:
    total = np.zeros(SKETCH_BLOCK, dtype=np.int64)
    for c in pdf["counts"]:
        total += _unpacked(c)
    return pd.DataFrame({"part": [0], "block": [int(pdf["block"].iat[0])], "counts": [_packed(total)]})


def shingle_sketch(signed: DataFrame) -> np.ndarray:
    """Counts of all shingles by hash class, summed in two levels: an array of fixed size (2**SKETCH_BITS)."""
    rows = signed.filter("block >= 0").select("part", "block", "counts")
    for keys in (["part", "block"], ["block"]):
        rows = rows.groupBy(*keys).applyInPandas(_sum_blocks, "part int, block int, counts binary")
    total = np.zeros((1 << SKETCH_BITS) // SKETCH_BLOCK * SKETCH_BLOCK, dtype=np.int32).reshape(-1, SKETCH_BLOCK)
    for r in rows.collect():  # 64 rows, at most 512 kB each
        total[r["block"]] = np.minimum(_unpacked(r["counts"]), np.iinfo(np.int32).max)
    return total.ravel()


def anchors_of(members: np.ndarray, counts: np.ndarray, percent: int) -> np.ndarray:
    n = len(members)
    if n == 0:
        return members
    k = n - (percent * n + 99) // 100 + 1
    return members[np.argsort(counts[_bucket(members)], kind="stable")[:k]]  # members come sorted by hash


class Region:
    """Links among the sets of one region, as a forest over node ids."""

    def __init__(self, nodes: list[int], sets: list[np.ndarray], percent: int):
        self.nodes, self.percent, self.radius = nodes, percent, float(1 - Fraction(percent, 100)) + 1e-9
        self.size = np.array([len(s) for s in sets], dtype=np.int64)
        vocabulary, flat = np.unique(np.concatenate(sets), return_inverse=True)
        held = np.bincount(flat, minlength=len(vocabulary))
        row = np.repeat(np.arange(len(sets)), self.size)
        self.centrality = np.bincount(row, weights=held[flat], minlength=len(sets)) / np.maximum(self.size, 1)
        # Shingles that only one member has cannot be shared: they count in sizes alone.
        shared = held[flat] > 1
        self.flat, self.row = flat[shared], row[shared]
        n = np.bincount(self.row, minlength=len(sets))
        self.start = np.concatenate([[0], np.cumsum(n)])
        self.mark = np.zeros(len(vocabulary), dtype=np.int64)
        self.forest = UnionFind()

    def overlap(self, x: int, others: np.ndarray) -> np.ndarray:
        """Intersection sizes of one set with others."""
        own = self.flat[self.start[x] : self.start[x + 1]]
        self.mark[own] = 1
        n = self.start[others + 1] - self.start[others]
        at = np.repeat(self.start[others] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
        got = np.bincount(np.repeat(np.arange(len(others)), n), weights=self.mark[self.flat[at]], minlength=len(others)).astype(np.int64)
        self.mark[own] = 0
        return got

    def distance(self, x: int, others: np.ndarray) -> np.ndarray:
        """Distances to one set; those close enough are linked on the way."""
        inter = self.overlap(x, others)
        union = self.size[x] + self.size[others] - inter
        for j in others[100 * inter >= self.percent * union].tolist():
            self.forest.union(self.nodes[x], self.nodes[j])
        return 1 - inter / np.maximum(union, 1)

    def settle(self, members: np.ndarray) -> None:
        """Exact join of few sets, or of sets that no pivot can part: central ones first, connected ones skipped."""
        order = members[np.argsort(-self.centrality[members], kind="stable")]
        known: list[np.ndarray] = []
        for i, x in enumerate(order.tolist()):
            rest = order[i + 1 :]
            fits = (100 * np.minimum(self.size[rest], self.size[x]) >= self.percent * np.maximum(self.size[rest], self.size[x]))
            for d in known:  # triangle windows around the first centres
                fits &= np.abs(d[i + 1 :] - d[i]) <= self.radius
            mine = self.forest.find(self.nodes[x])
            at = np.flatnonzero(fits)
            at = at[[self.forest.find(self.nodes[j]) != mine for j in rest[at].tolist()]] if len(at) else at
            if len(known) < 4 and len(rest) > LEAF:
                d = np.full(len(order), 0.0)
                d[i + 1 :] = self.distance(x, rest)
                known.append(d)
            elif len(at):
                self.distance(x, rest[at])

    def join(self, members: np.ndarray, depth: int = 0) -> None:
        if len(members) <= LEAF or depth >= MOST_DEPTH:
            return self.settle(members)
        pivots, d = [], []
        nearest = np.full(len(members), np.inf)
        x = int(np.argmax(self.centrality[members]))
        while len(pivots) < PIVOTS:
            pivots.append(x)
            d.append(self.distance(int(members[x]), members))
            nearest = np.minimum(nearest, d[-1])
            x = int(np.argmax(nearest))
            if nearest[x] <= self.radius:
                break
        d = np.stack(d)
        home = d.argmin(axis=0)
        parts = [np.flatnonzero((home == p) | ((d[p] <= nearest + 2 * self.radius) & (d[p] < 1))) for p in range(len(pivots))]
        if any(len(p) == len(members) for p in parts) or sum(map(len, parts)) > 2 * len(members):
            return self.settle(members)  # the windows cover everything: pivots cannot part these sets
        # A set at distance 1 from every pivot borders on all regions' outer shells; these meet in one region of their own.
        outer = np.flatnonzero(nearest >= 1 - self.radius)
        for p in [*parts, outer]:
            if len(p) == len(members):
                return self.settle(members)
        for p in [*parts, outer]:
            if len(p) > 1:
                self.join(members[p], depth + 1)


def _region_links(percent: int):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.drop_duplicates("node")
        nodes = pdf["node"].tolist()
        region = Region(nodes, [np.frombuffer(m, np.uint64) for m in pdf["members"]], percent)
        for node, known in zip(nodes, pdf["known"].tolist(), strict=True):
            region.forest.union(node, known)
        region.join(np.arange(len(pdf)))
        edges = region.forest.edges()
        return pd.DataFrame({"u": [e[0] for e in edges], "v": [e[1] for e in edges]}, dtype="int64")

    return run


def _near_rows(group: np.ndarray, node: np.ndarray, n: np.ndarray, found: list, percent: int) -> np.ndarray:
    """Rows that may have a partner in their group. Rows come by group and size, so row i is compared with i + 1,
    i + 2 and so on for all i at once, until i leaves its group or the sizes differ too much for a link."""
    free = np.array([e is None for e in found], dtype=bool)
    x = np.zeros((len(found), 1 << EMBED_BITS), np.uint8)
    held = np.flatnonzero(~free)
    if len(held):
        x[held] = np.frombuffer(b"".join(found[i] for i in held), np.uint8).reshape(len(held), -1)
    near, active, step = np.zeros(len(found), dtype=bool), np.arange(len(found)), 1
    while True:
        active = active[active + step < len(found)]
        j = active + step
        active = active[(group[active] == group[j]) & (percent * n[j] <= 100 * n[active])]
        if not len(active):
            return near
        for i in np.array_split(active, len(active) // PAIRS_AT_ONCE + 1):
            j = i + step
            most = np.minimum(x[i], x[j]).sum(axis=1, dtype=np.int64)
            hit = ((100 * most >= percent * (n[i] + n[j] - most)) | free[i] | free[j]) & (node[i] != node[j])
            near[i[hit]] = near[j[hit]] = True
        step += 1


def _region_survivors(percent: int):
    """Over rows sorted by (pivot, i, j, n): many small groups are looked at in one go; a group that a batch cuts off
    waits for the next one. Groups are bounded (placed_in_chunks), so is what waits."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        def survivors(rows: pd.DataFrame) -> pd.DataFrame:
            near = _near_rows(numbered(rows), rows["node"].to_numpy(), rows["n"].to_numpy(), rows["embedded"].tolist(), percent)
            return rows.loc[near, ["pivot", "node"]]

        def numbered(rows: pd.DataFrame) -> np.ndarray:
            keys = rows[["pivot", "i", "j"]].to_numpy()
            return np.concatenate([[0], np.cumsum((keys[1:] != keys[:-1]).any(axis=1))])

        waits = None
        for pdf in batches:
            rows = pdf if waits is None else pd.concat([waits, pdf], ignore_index=True)
            if not len(rows):
                continue
            group = numbered(rows)
            cut = int(np.searchsorted(group, group[-1]))
            waits = rows.iloc[cut:].reset_index(drop=True)
            if cut:
                yield survivors(rows.iloc[:cut])
        if waits is not None and len(waits):
            yield survivors(waits)

    return run


def placed_in_chunks(members: DataFrame, limit: int) -> DataFrame:
    """A region up to the limit is one group (i, j); of a larger one, every two chunks of half the limit are a group."""
    sizes = members.groupBy("pivot").agg(F.count(F.lit(1)).alias("_n"))
    sizes = sizes.select("pivot", F.when(F.col("_n") <= limit, 1).otherwise(F.ceil(2 * F.col("_n") / limit)).cast("int").alias("chunks"))
    placed = members.join(sizes, "pivot").withColumn("mine", F.pmod(F.xxhash64("node"), F.col("chunks")).cast("int"))
    placed = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
    return placed.select("pivot", F.least("mine", "other").alias("i"), F.greatest("mine", "other").alias("j"), *[c for c in members.columns if c != "pivot"])


def _pivot_distances(percent: int):
    """Rows (pivot, node, known, members, pivots) -> distances of each set to its region's pivots."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            out = []
            for own, pivots in zip(pdf["members"], pdf["pivots"], strict=True):
                x = np.frombuffer(own, np.uint64)
                row = []
                for p in pivots:
                    y = np.frombuffer(p["members"], np.uint64)
                    inter = len(np.intersect1d(x, y, assume_unique=True))
                    union = len(x) + len(y) - inter
                    row.append((int(p["node"]), 1 - inter / union, bool(100 * inter >= percent * union)))
                out.append(row)
            yield pd.DataFrame({"pivot": pdf["pivot"], "node": pdf["node"], "known": pdf["known"], "d": [[{"p": p, "far": far, "linked": linked} for p, far, linked in row] for row in out]})

    return run


def split_regions(members: DataFrame, content: DataFrame, percent: int, limit: int) -> tuple[DataFrame, DataFrame | None]:
    """Voronoi regions with windows for all regions above the limit, round by round: (members, links to pivots)."""
    radius, links, done, work = float(1 - Fraction(percent, 100)) + 1e-9, None, None, members
    add = lambda all_, more: more if all_ is None else all_.unionByName(more)  # noqa: E731
    for _ in range(MOST_ROUNDS):
        sizes = work.groupBy("pivot").agg(F.count(F.lit(1)).alias("was")).filter(F.col("was") > limit)
        sizes = stage_table(sizes, "jaccard-large")
        if sizes.isEmpty():
            break
        done = add(done, work.join(sizes, "pivot", "left_anti"))
        large = stage_table(work.join(sizes, "pivot").join(content, "node").dropDuplicates(["pivot", "node"]), "jaccard-split")
        picks = [F.min(F.struct(F.xxhash64(F.lit(k), F.col("node")), "node")).getField("node") for k in range(PIVOTS)]
        picked = large.groupBy("pivot").agg(F.array_distinct(F.array(*picks)).alias("node")).select("pivot", F.explode("node").alias("node"))
        pivots = picked.join(large.select("pivot", "node", "members"), ["pivot", "node"]).groupBy("pivot").agg(F.collect_list(F.struct("node", "members")).alias("pivots"))
        pivots = stage_table(pivots, "jaccard-pivots")  # at most PIVOTS sets for each region
        told = large.select("pivot", "node", "known", "members").join(pivots.hint("merge"), "pivot").mapInPandas(_pivot_distances(percent), "pivot long, node long, known long, d array<struct<p:long,far:double,linked:boolean>>")
        told = stage_table(told, "jaccard-distances")
        near = F.transform(F.filter("d", lambda x: x["linked"]), lambda x: x["p"])
        links = add(links, told.select(F.col("node").alias("u"), F.explode(near).alias("v")).filter("u <> v"))
        least = F.array_min(F.transform("d", lambda x: x["far"]))
        told = told.withColumn("known", F.coalesce(F.array_min(near), "known")).withColumn("least", least)
        regions = told.select("pivot", "node", "known", F.explode(F.filter("d", lambda x: x["far"] <= F.col("least") + 2 * radius)).alias("x"))
        regions = regions.select(F.xxhash64("pivot", "x.p").alias("region"), F.col("pivot").alias("parent"), "node", "known")
        count = regions.groupBy("region", "parent").agg(F.count(F.lit(1)).alias("n")).join(sizes.withColumnRenamed("pivot", "parent"), "parent")
        # Where one region keeps all of its parent, pivots cannot part it: the parent stays whole, for chunks.
        whole = stage_table(count.groupBy("parent").agg((F.max("n") >= F.max("was")).alias("whole")), "jaccard-whole")
        hard = told.select("pivot", "node", "known").join(whole.filter("whole").select(F.col("parent").alias("pivot")), "pivot", "left_semi")
        done = add(done, hard)
        work = regions.join(whole.filter("not whole").select("parent"), "parent", "left_semi").select(F.col("region").alias("pivot"), "node", "known")
        work = stage_table(work.distinct(), "jaccard-parts")
    return (work if done is None else done.unionByName(work)), links


def join_regions(members: DataFrame, content: DataFrame, percent: int, limit: int) -> DataFrame:
    """members (pivot, node, known), content (node, members) -> forest edges (u, v). known: a node it is connected to."""
    parts, links = split_regions(members, content, percent, limit)
    edges = placed_in_chunks(parts, limit).join(content, "node").groupBy("pivot", "i", "j").applyInPandas(_region_links(percent), "u long, v long")
    return edges if links is None else edges.unionByName(links)


def _wanted(pdf: pd.DataFrame) -> pd.DataFrame:
    bits = np.zeros(1 << 16, dtype=bool)
    bits[pdf["low"].to_numpy()] = True
    return pd.DataFrame({"high": [int(pdf["high"].iat[0])], "bits": [np.packbits(bits).tobytes()]})


def wanted_bits(keys: DataFrame) -> np.ndarray:
    """Bitmap that holds row keys, sized by their number up to a fixed most: it only spares work, an exact join follows."""
    bits = int(np.clip(np.ceil(np.log2(max(1, keys.count()) * WANTED_EACH)), 16, WANTED_BITS))
    at = F.shiftrightunsigned(F.col("key"), 64 - bits)
    rows = keys.select(F.floor(at / (1 << 16)).cast("int").alias("high"), F.pmod(at, F.lit(1 << 16)).cast("int").alias("low")).distinct().groupBy("high").applyInPandas(_wanted, "high int, bits binary")
    out = np.zeros((max(1, (1 << bits) >> 16), 1 << 13), dtype=np.uint8)
    for r in rows.collect():  # 8 kB each, 2**bits bits in all
        out[r["high"]] = np.frombuffer(r["bits"], np.uint8)
    return out.ravel()


def is_wanted(bitmap: np.ndarray, keys: np.ndarray) -> np.ndarray:
    at = keys.view(np.uint64) >> np.uint64(64 - int(np.log2(len(bitmap) * 8)))
    return (bitmap[(at >> np.uint64(3)).astype(np.int64)] >> (np.uint8(7) - (at & np.uint64(7)).astype(np.uint8))) & np.uint8(1) > 0


def joined_rows(docs: DataFrame, percent: int = 85, width: int = 4, region_limit: int = REGION_LIMIT) -> DataFrame:
    """(doc_id, text) -> (doc_id, key, n_shingles, component_id, kept). key: 64-bit hash of id and text; kept: the row
    that names its component, of which equal rows may be several."""
    spark = docs.sparkSession
    texts = docs.select("doc_id", row_key(F.col("doc_id"), F.col("text"))[0].alias("key"), "text")
    signed = stage_table(texts.mapInArrow(_sign(width), SIGNED), "jaccard-signed")
    counts = spark.sparkContext.broadcast(shingle_sketch(signed))
    rows = signed.filter("block < 0").select("doc_id", "key", "n", "a", "b")
    # One node for each distinct set; rep is the key of a row that holds it.
    nodes = rows.filter("n > 0").groupBy("a", "b").agg(F.min("doc_id").alias("first_doc"), F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "key")).getField("key").alias("rep"))
    nodes = stage_table(nodes.withColumn("node", F.monotonically_increasing_id()), "jaccard-nodes")

    def anchors(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        hashes, seen = WordHash(), set()
        for pdf in batches:
            s, a, n = [], [], []
            for text in pdf["text"]:
                members = shingle_set(text, hashes, width)
                key = signature(members)
                if len(members) and key not in seen:
                    seen.add(key)
                    s.append(anchors_of(members, counts.value, percent).view(np.int64))
                    a.append(key[0])
                    n.append(len(s[-1]))
            if len(seen) > 200_000:
                seen.clear()
            if s:
                yield pd.DataFrame({"s": np.concatenate(s), "a": np.repeat(np.array(a), n)})

    anchor = stage_table(texts.select("text").mapInPandas(anchors, "s long, a long"), "jaccard-anchors")
    cells = anchor.groupBy("s").agg(F.min("a").alias("pivot"), F.max("a").alias("last")).filter("pivot < last").drop("last")
    entered = anchor.join(cells, "s").select("pivot", "a").distinct()  # a pivot is a member of its own region
    # a is the first half of a set's signature: should two sets share it, they meet in a region of their own.
    twins = nodes.groupBy("a").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select(F.col("a").alias("pivot"), "a")
    members = stage_table(entered.unionByName(twins).join(nodes.select("a", "node", "rep"), "a").select("pivot", "node", "rep").distinct(), "jaccard-members")
    # Windows in the embedding: members without a possible partner in a region leave it before any set is moved.
    small = signed.filter("block < 0").select(F.col("key").alias("rep"), "n", "embedded").join(members.select("node", "rep").distinct(), "rep")
    small = small.groupBy("node").agg(F.first("n").alias("n"), F.first("embedded").alias("embedded"))  # repeated rows
    looked = placed_in_chunks(members.select("pivot", "node"), region_limit).join(small, "node")
    looked = looked.repartition("pivot", "i", "j").sortWithinPartitions("pivot", "i", "j", "n")
    members = looked.mapInPandas(_region_survivors(percent), "pivot long, node long").distinct()
    members = stage_table(members, "jaccard-survivors")
    home = stage_table(members.groupBy("node").agg(F.min("pivot").alias("pivot")), "jaccard-home")

    def content_of(held: DataFrame) -> DataFrame:
        """(node, members): the sets of some nodes, made anew from their texts."""
        keys = held.select("node").distinct().join(nodes.select("node", F.col("rep").alias("key")), "node")
        keys = stage_table(keys, "jaccard-wanted")
        wanted = spark.sparkContext.broadcast(wanted_bits(keys))

        def contents(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            hashes, seen = WordHash(), set()
            for pdf in batches:
                pdf = pdf[is_wanted(wanted.value, pdf["key"].to_numpy())].drop_duplicates("key")
                pdf = pdf[np.array([k not in seen for k in pdf["key"].tolist()], dtype=bool)]
                seen.update(pdf["key"].tolist())
                yield pd.DataFrame({"key": pdf["key"].to_numpy(), "members": [shingle_set(t, hashes, width).tobytes() for t in pdf["text"]]})

        made = texts.select("key", "text").mapInPandas(contents, "key long, members binary").join(keys, "key").select("node", "members")
        return stage_table(made, "jaccard-content")

    first = components(join_regions(home.withColumn("known", F.col("node")), content_of(home), percent, region_limit))
    first = stage_table(first, "jaccard-first")
    labelled = members.join(first, "node", "left").select("pivot", "node", F.coalesce("component", "node").alias("known"))
    apart = labelled.groupBy("pivot").agg(F.min("known").alias("lo"), F.max("known").alias("hi")).filter("lo < hi").select("pivot")
    open_regions = stage_table(labelled.join(apart, "pivot", "left_semi"), "jaccard-open")
    edges = join_regions(open_regions, content_of(open_regions), percent, region_limit)
    linked = components(edges.unionByName(first.select(F.col("node").alias("u"), F.col("component").alias("v")))).withColumnRenamed("component", "root")
    named = nodes.join(linked, "node", "left").withColumn("root", F.coalesce("root", "node"))
    best = named.groupBy("root").agg(F.min(F.struct(F.col("first_doc").isNull(), "first_doc", "rep")).alias("x"))
    named = named.join(best, "root").select("a", "b", F.col("x.first_doc").alias("component_id"), F.col("x.rep").alias("keeper"))
    named = stage_table(named, "jaccard-named")
    full = rows.filter("n > 0").join(named, ["a", "b"]).select("doc_id", "key", F.col("n").alias("n_shingles"), "component_id", (F.col("key") == F.col("keeper")).alias("kept"))
    return full.unionByName(rows.filter("n = 0").select("doc_id", "key", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"), F.lit(True).alias("kept")))


def jaccard_join(docs: DataFrame, percent: int = 85, width: int = 4, region_limit: int = REGION_LIMIT) -> DataFrame:
    """(doc_id, text) -> (doc_id, n_shingles, component_id): documents link when 100 |A and B| >= percent |A or B|."""
    return joined_rows(docs, percent, width, region_limit).select("doc_id", "n_shingles", "component_id")


def one_of_each(docs: DataFrame, percent: int = 80, width: int = 5) -> DataFrame:
    """docs with one row for each component, in all its columns; rows that repeat an id and its text are one."""
    names = docs.columns
    inner = [f"c{i}" for i in range(len(names))]
    doc_id, text = inner[names.index("doc_id")], inner[names.index("text")]
    kept = joined_rows(docs.select("doc_id", "text"), percent, width).filter("kept").select(F.col("key").alias("_key")).distinct()
    held = docs.select(*[c.alias(n) for c, n in zip(quoted(names), inner, strict=True)]).withColumn("_key", row_key(F.col(doc_id), F.col(text))[0])
    held = held.join(kept.hint("merge"), "_key", "left_semi").dropDuplicates(["_key"])
    return held.select(*[F.col(i).alias(n) for i, n in zip(inner, names, strict=True)])


def op8_jaccard_join(spark, sf_dir: str) -> DataFrame:
    return jaccard_join(read_table(spark, sf_dir, "documents"))


ORACLE_SQL = r"""WITH RECURSIVE w AS (SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[ 	

]+'), lambda x: x <> '') AS ws FROM documents),
s AS (SELECT DISTINCT doc_id, CASE WHEN len(ws) < 4 THEN array_to_string(ws, ' ') ELSE array_to_string(ws[i:i + 3], ' ') END AS g FROM (SELECT doc_id, ws, unnest(range(1, greatest(1, len(ws) - 3) + 1)) AS i FROM w WHERE len(ws) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS k FROM s x JOIN s y ON x.g = y.g AND x.doc_id <> y.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM p JOIN n u ON u.doc_id = a JOIN n v ON v.doc_id = b WHERE 100 * k >= 85 * (u.n + v.n - k)),
r AS (SELECT a, b FROM l UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a),
c AS (SELECT a AS doc_id, min(b) AS least FROM r GROUP BY a)
SELECT w.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, least(w.doc_id, coalesce(c.least, w.doc_id)) AS component_id FROM w LEFT JOIN n USING (doc_id) LEFT JOIN c USING (doc_id)"""
