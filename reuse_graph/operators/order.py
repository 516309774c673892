"""Containment order over markers, its covers, and extremal elements of any finite order."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.words import is_subarray, joined
from ..stages import staged
from . import seeds as S

#: Fingerprints of the stretches of min_words * 2^level words of a marker, one row for each place and level.
PLACES = "marker_id string, n_words long, at long, level long, fp1 long, fp2 long"


def places(markers: DataFrame, min_words: int) -> DataFrame:
    """PLACES of all markers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in S.slices(whole, 1):
                w = S.Words(batch.column(1))
                level, n = 0, min_words
                while len(at := w.windows(n)):
                    doc = w.doc[at]
                    fp1, fp2 = S.rolling_fingerprints(w.flat, n)
                    columns = [batch.column(0).take(pa.array(doc)), pa.array(w.length[doc]), pa.array(w.pos[at]), pa.array(np.full(len(at), level)), pa.array(fp1[at]), pa.array(fp2[at])]
                    yield pa.RecordBatch.from_arrays(columns, names=[c.split()[0] for c in PLACES.split(", ")])
                    level, n = level + 1, 2 * n

    return markers.select("marker_id", F.transform("words", lambda w: F.xxhash64(w)).alias("codes")).mapInArrow(run, PLACES)


def _span(min_words: int) -> Column:
    return (F.lit(min_words) * F.pow(F.lit(2), "level")).cast("long")


def ends(at: DataFrame, min_words: int) -> DataFrame:
    """(lower, n_lower, level, a1, a2, z1, z2): the first and the last stretch of the highest level of each marker."""
    top, last = F.col("n_words") < 2 * _span(min_words), F.col("n_words") - _span(min_words)
    side = lambda k, where: [F.max(F.when(F.col("at") == where, F.col(f"fp{i}"))).alias(f"{k}{i}") for i in (1, 2)]
    held = at.filter(top & ((F.col("at") == 0) | (F.col("at") == last)))
    return held.groupBy(F.col("marker_id").alias("lower"), F.col("n_words").alias("n_lower"), "level").agg(*side("a", F.lit(0)), *side("z", last))


def _by_fingerprints(markers: DataFrame, min_words: int) -> DataFrame:
    """A marker is covered by its first and its last stretch of the highest level that fits, which overlap: a longer one
    contains it where it has both as far apart. No words travel, however long and alike the markers are."""
    at = staged(places(markers, min_words), "order-places")
    span = _span(min_words)
    upper = at.select(F.col("marker_id").alias("upper"), F.col("n_words").alias("n_upper"), "at", "level", "fp1", "fp2")
    met = upper.withColumnsRenamed({"fp1": "a1", "fp2": "a2"}).join(ends(at, min_words), ["level", "a1", "a2"])
    met = met.filter((F.col("n_upper") > F.col("n_lower")) & (F.col("at") + F.col("n_lower") <= F.col("n_upper")))
    met = met.select("upper", "lower", "level", (F.col("at") + F.col("n_lower") - span).alias("at"), "z1", "z2")
    last = upper.select("upper", "level", "at", F.col("fp1").alias("z1"), F.col("fp2").alias("z2"))
    return met.join(last, ["upper", "level", "at", "z1", "z2"], "left_semi").select("upper", "lower").distinct()


def codes_differ(markers: DataFrame) -> bool:
    """Whether all different words have different 64-bit codes."""
    words = markers.select(F.explode("words").alias("word")).distinct()
    return words.groupBy(F.xxhash64("word").alias("code")).agg(F.count(F.lit(1)).alias("n")).filter("n > 1").isEmpty()


def marker_order(markers: DataFrame, min_words: int, strategy: str = "seed_index", homes: DataFrame | None = None, outlined: bool = False) -> DataFrame:
    """(upper, lower): upper properly contains lower.

    seed_index: stretches of the longer marker meet the first and the last stretch of the shorter, by fingerprints of
    word codes; should two words ever share a code, its windows meet the shorter's first words and the words decide.
    all_pairs: each marker against each, for small sets and as a baseline. transitive: pairs proved along a chain of
    two known pairs are not compared again. homes: each longer marker is laid out in one document that holds it, with the
    markers that stand there (homes, of reports.held_by_document); outlined adds what reports.inside says.
    """
    if strategy == "homes":
        from .reports import inside

        return inside(homes, min_words, outlined)
    m = markers.select("marker_id", "n_words", "words")
    if strategy == "all_pairs":
        a, b = m.alias("a"), m.alias("b")
        hit = a.join(b, (F.col("a.n_words") > F.col("b.n_words")) & is_subarray(F.col("b.words"), F.col("a.words")))
        return hit.select(F.col("a.marker_id").alias("upper"), F.col("b.marker_id").alias("lower"))
    if strategy == "seed_index" and codes_differ(m):
        return _by_fingerprints(m, min_words)
    windows = m.withColumn("at", F.explode(F.sequence(F.lit(0), (F.col("n_words") - min_words).cast("int"))))
    windows = windows.select(F.col("marker_id").alias("upper"), F.col("n_words").alias("n_upper"), "at", F.xxhash64(F.slice("words", F.col("at") + 1, min_words)).alias("fp"))
    heads = m.select(F.col("marker_id").alias("lower"), F.col("n_words").alias("n_lower"), F.xxhash64(F.slice("words", 1, min_words)).alias("fp"), F.col("words").alias("w"))
    fits = (F.col("n_upper") > F.col("n_lower")) & (F.col("at") + F.col("n_lower") <= F.col("n_upper"))
    # Windows travel as fingerprints; the longer marker's words join the few pairs that meet.
    candidates = windows.join(heads, "fp").filter(fits).join(m.select(F.col("marker_id").alias("upper"), "words"), "upper")
    same = F.slice("words", (F.col("at") + 1).cast("int"), F.col("n_lower").cast("int")) == F.col("w")
    if strategy == "seed_index":
        return candidates.filter(same).select("upper", "lower").distinct()
    if strategy != "transitive":
        raise ValueError(strategy)
    # Short lengths apart first: what two proved pairs imply is taken over, the rest is compared.
    near = staged(candidates.filter(F.col("n_upper") <= 2 * F.col("n_lower")).filter(same).select("upper", "lower").distinct(), "order-near")
    implied = closure(near)
    open_pairs = candidates.filter(F.col("n_upper") > 2 * F.col("n_lower")).join(implied, ["upper", "lower"], "left_anti")
    return implied.unionByName(open_pairs.filter(same).select("upper", "lower")).distinct()


def closure(order: DataFrame, rounds: int = 20) -> DataFrame:
    """All pairs that chains of pairs imply."""
    known, n = staged(order.select("upper", "lower").distinct(), "closure"), -1
    for _ in range(rounds):
        now = known.count()
        if now == n:
            return known
        n = now
        a, b = known.alias("a"), known.alias("b")
        longer = a.join(b, F.col("a.lower") == F.col("b.upper")).select("a.upper", "b.lower")
        known = staged(known.unionByName(longer).distinct(), "closure")
    raise RuntimeError("closure did not settle")


def hasse(order: DataFrame) -> DataFrame:
    """Pairs with nothing between them."""
    a, b = order.alias("a"), order.alias("b")
    between = a.join(b, F.col("a.lower") == F.col("b.upper")).select("a.upper", "b.lower").distinct()
    return order.join(between, ["upper", "lower"], "left_anti")


def maximal_above(order: DataFrame, elements: DataFrame, subset: DataFrame) -> DataFrame:
    """(element, top): maximal members of subset comparable to element from above, itself included when maximal."""
    e, s = elements.select("element"), subset.select(F.col("element").alias("top"))
    above = e.join(order.select(F.col("lower").alias("element"), F.col("upper").alias("top")), "element").unionByName(e.select("element", F.col("element").alias("top")))
    above = above.join(s, "top", "left_semi")
    inner = order.join(s, order["upper"] == s["top"], "left_semi").select(F.col("lower").alias("top")).distinct()
    return above.join(inner, "top", "left_anti").select("element", "top").distinct()


def least_greater(order: DataFrame, elements: DataFrame, subset: DataFrame) -> DataFrame:
    """(element, next): least members of subset strictly above element."""
    s = subset.select(F.col("element").alias("next"))
    above = elements.select("element").join(order.select(F.col("lower").alias("element"), F.col("upper").alias("next")), "element").join(s, "next", "left_semi")
    a, b = above.alias("a"), above.alias("b")
    pairs = a.join(b, "element").join(order.alias("o"), (F.col("a.next") == F.col("o.upper")) & (F.col("b.next") == F.col("o.lower")), "left_semi")
    return above.join(pairs.select("element", F.col("a.next").alias("next")).distinct(), ["element", "next"], "left_anti")


#: Edges that a task contracts at a time.
EDGES_TOGETHER = 1 << 20


def _stars(edges: pa.Table) -> pa.Table:
    """The same components with each node tied to the least one of its component."""
    names = pc.unique(pa.chunked_array([*edges["a"].chunks, *edges["b"].chunks], edges["a"].type))
    names = names.take(pc.sort_indices(names))
    a, b = (pc.index_in(edges[c], names).to_numpy().astype(np.int64) for c in ("a", "b"))
    least = np.arange(len(names))
    while (apart := least[a] != least[b]).any():
        a, b = a[apart], b[apart]
        x, y = least[a], least[b]
        np.minimum.at(least, np.maximum(x, y), np.minimum(x, y))
        while (least[least] != least).any():
            least = least[least]
    tied = np.flatnonzero(least != np.arange(len(names)))
    return pa.table({"a": names.take(pa.array(least[tied])), "b": names.take(pa.array(tied))})


def contracted(edges: DataFrame) -> DataFrame:
    """(a, b): edges with the components of the given ones, at most one for each node that a task meets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, fresh = [], 0
        for batch in batches:
            held.append(batch)
            fresh += batch.num_rows
            if fresh >= EDGES_TOGETHER:
                held, fresh = _stars(pa.Table.from_batches(held)).to_batches(), 0
        if held:
            yield from _stars(pa.Table.from_batches(held)).to_batches()

    return edges.mapInArrow(run, edges.schema)


def memes(order: DataFrame, markers: DataFrame, rounds: int = 60) -> DataFrame:
    """(marker_id, meme_id): connected components of the undirected order, named by their least marker. Tasks contract
    the edges they meet first, so that few rounds are left between them."""
    edges = order.select(F.col("upper").alias("a"), F.col("lower").alias("b")).filter("a is not null and b is not null")
    edges = contracted(contracted(edges).repartition("a"))
    edges = staged(edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "meme-edges")
    label = staged(markers.select("marker_id", F.col("marker_id").alias("meme_id")), "meme-labels")
    for _ in range(rounds):
        heard = edges.join(label, edges["b"] == label["marker_id"]).groupBy("a").agg(F.min("meme_id").alias("heard"))
        step = label.join(heard, label["marker_id"] == heard["a"], "left").select("marker_id", F.least("meme_id", F.coalesce("heard", "meme_id")).alias("m"))
        jump = step.select(F.col("marker_id").alias("m"), F.col("m").alias("mm"))  # pointer jumping halves the distance
        new = staged(step.join(jump, "m", "left").select("marker_id", F.coalesce("mm", "m").alias("meme_id")), "meme-labels")
        if new.join(label, ["marker_id", "meme_id"], "left_anti").isEmpty():
            return new
        label = new
    raise RuntimeError("components did not settle")


def joined_order(order: DataFrame, markers: DataFrame) -> DataFrame:
    """The order with the markers' texts, for reading."""
    t = markers.select("marker_id", joined(F.col("words")).alias("text"))
    return order.join(t.withColumnRenamed("marker_id", "upper").withColumnRenamed("text", "upper_text"), "upper").join(t.withColumnRenamed("marker_id", "lower").withColumnRenamed("text", "lower_text"), "lower")
