"""Markers: word n-grams of a least length that enough outlets use and that no longer n-gram covers as well.

Default path: anchors, supported seeds, runs, then one group per left-diverse seed in which the tails are parted by
their next word. A branching n-gram is a marker when no one-word extension, left or right, keeps its document set.
Positions travel as 64-bit codes and (document, offset) references; words are cut from their documents last, as far as a
marker may reach. Tails that overlap in a document travel as one segment and are told apart by their places in it, so a
run of one repeated word costs its length, not the square of it. Seeds whose segments hold more than HOT_WORDS words never
meet in one task: aggregates over the cluster part them by their next words until what is left under one word is small
enough for a group.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.words import common_prefix_length, joined, marker_id
from ..stages import staged
from . import seeds as S

#: n_docs is null on rows that only carry more documents of a repeat.
REPEAT = "words array<string>, n_words long, n_docs long, docs array<long>, n_outlets long, right_open boolean, left_open boolean, outlet_open boolean"
#: Words in the segments of one seed above which its tails are parted on the cluster, and documents that one row carries then.
HOT_WORDS, DOCS_A_ROW = 1_000_000, 10_000
#: Words in the segments of the seeds that a task takes together, and words and documents that it gives back at a time.
WORDS_TOGETHER, WORDS_A_TABLE = 1 << 17, 1 << 20
OPEN = {"document": "right_open and left_open", "outlet": "outlet_open"}


class Suffixes:
    """The words of some segments one after another, and ranks of all their stretches of 1, 2, 4.. words, up to the
    longest that is asked for or until all differ: where two places part is found in as many steps."""

    def __init__(self, words: np.ndarray, longest: int):
        ranks = pd.factorize(words)[0].astype(np.int64) + 1
        self.levels, span = [ranks], 1
        while span < longest and ranks.max() < len(ranks):
            ahead = np.concatenate([ranks[span:], np.zeros(min(span, len(ranks)), np.int64)])
            ranks = np.unique(ranks * (len(ranks) + 2) + ahead, return_inverse=True)[1].astype(np.int64) + 1
            self.levels.append(ranks)
            span *= 2

    def shared(self, p: np.ndarray, q: np.ndarray) -> np.ndarray:
        """Words that the stretches from places have in common two by two, not less than both need."""
        n, last = np.zeros(len(p), np.int64), len(self.levels[0]) - 1
        for k in range(len(self.levels) - 1, -1, -1):
            a, b = p + n, q + n
            same = self.levels[k][np.minimum(a, last)] == self.levels[k][np.minimum(b, last)]
            n += (same & (np.maximum(a, b) <= last)).astype(np.int64) << k
        return n


def _counts(node: np.ndarray, held: np.ndarray, k: int) -> np.ndarray:
    """Different values of held by node, below k."""
    return np.bincount(np.unique(node * np.int64(held.max(initial=0) + 1) + held) // np.int64(held.max(initial=0) + 1), minlength=k)


def _most(node: np.ndarray, sides: np.ndarray, held: np.ndarray, k: int) -> np.ndarray:
    """The most different values of held that one side of each node, below k, has; 0 without sides."""
    out = np.zeros(k, np.int64)
    if len(node):
        each, side = np.unique(node * np.int64(sides.max() + 1) + sides, return_inverse=True)
        np.maximum.at(out, each // np.int64(sides.max() + 1), _counts(side, held, len(each)))
    return out


def _starts(*keys: np.ndarray) -> np.ndarray:
    """Where, in arrays of one length, any key differs from the one before."""
    new = np.ones(len(keys[0]), dtype=bool)
    new[1:] = False
    for k in keys:
        new[1:] |= k[1:] != k[:-1]
    return np.flatnonzero(new)


def _ranges(begin: np.ndarray, size: np.ndarray) -> np.ndarray:
    return np.arange(size.sum()) - np.repeat(np.cumsum(size) - size - begin, size)


def _repeats_of_groups(min_outlets: int, only: str | None):
    """The groups of a task at once: a round takes all n-grams of one depth in the trees of their tails."""
    names = [c.split()[0] for c in REPEAT.split(", ")]

    def run(table: pa.Table) -> pa.Table:
        column = lambda c: pa.concat_arrays(table[c].chunks)
        segment, at = column("segment"), column("at")
        row = np.repeat(np.arange(table.num_rows), at.value_lengths().to_numpy())
        off, size = (at.flatten().field(i).to_numpy().astype(np.int64) for i in range(2))
        left = pc.fill_null(at.flatten().field(2).dictionary_encode().indices, -1).to_numpy().astype(np.int64)  # -1: a document starts
        words = segment.flatten()
        ends = np.cumsum(segment.value_lengths().to_numpy().astype(np.int64))
        place = np.concatenate([[0], ends])[row] + off
        ids, of = np.unique(column("doc_id").to_numpy(), return_inverse=True)
        doc, outlet = of[row].astype(np.int64), column("outlet").dictionary_encode(null_encoding="encode").indices.to_numpy().astype(np.int64)[row]
        code = pc.fill_null(words.dictionary_encode().indices, -1).to_numpy().astype(np.int64)
        text, depth = Suffixes(code, int(size.max())), column("depth").to_numpy()[row].astype(np.int64)
        fp1, fp2 = (column(c).to_numpy()[row] for c in ("fp1", "fp2"))
        # In this order occurrences of one group with the same next word stand together, at any depth. Fingerprints may
        # collide: the words decide, for only what agrees in depth words is one group.
        held = np.lexsort((text.levels[-1][place], fp2, fp1))
        apart = np.concatenate([[1], text.shared(place[held[:-1]], place[held[1:]]) < depth[held[1:]]])
        node = np.zeros(len(held), np.int64)
        node[_starts(fp1[held], fp2[held], np.cumsum(apart))] = 1
        node = np.cumsum(node) - 1
        found = []
        while len(held):
            k = int(node[-1]) + 1
            n_outlets = _counts(node, outlet[held], k)
            enough = (n_outlets >= min_outlets)[node]  # else no part of it has enough
            held, node = held[enough], node[enough]
            if not len(held):
                break
            first = _starts(node)
            n_outlets, k = n_outlets[node[first]], len(first)
            node = np.repeat(np.arange(k), np.diff(np.append(first, len(node))))
            last = np.append(first[1:], len(held)) - 1
            alike = text.shared(place[held[first]], place[held[last]])
            n = np.minimum(np.minimum.reduceat(size[held], first), np.where(last > first, alike, size[held[first]]))
            ahead = size[held] > n[node]
            on, at_node = held[ahead], node[ahead]
            after = code[place[on] + n[at_node]] + 1
            led = left[held] >= 0
            before, led_node, led = left[held[led]], node[led], held[led]
            pairs = np.unique(node * np.int64(len(ids)) + doc[held])
            docs, n_docs = ids[pairs % len(ids)], np.bincount(pairs // len(ids), minlength=k)
            right_open = _most(at_node, after, doc[on], k) < n_docs
            left_open = _most(led_node, before, doc[led], k) < n_docs
            outlet_open = (_most(at_node, after, outlet[on], k) < n_outlets) & (_most(led_node, before, outlet[led], k) < n_outlets)
            kept = np.flatnonzero({None: np.ones(k, dtype=bool), "document": right_open & left_open, "outlet": outlet_open}[only])
            docs_from = np.cumsum(n_docs) - n_docs
            for r in np.split(kept, np.flatnonzero(np.diff(np.cumsum(n[kept] + n_docs[kept]) // WORDS_A_TABLE)) + 1):
                if len(r):
                    listed = lambda values, size: pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(size)]).astype(np.int32)), values)
                    grams = listed(words.take(pa.array(_ranges(place[held[first[r]]], n[r]))), n[r])
                    found.append(pa.table([grams, n[r], n_docs[r], listed(pa.array(docs[_ranges(docs_from[r], n_docs[r])]), n_docs[r]), n_outlets[r], right_open[r], left_open[r], outlet_open[r]], names=names))
            begins = _starts(at_node, after)
            many = np.diff(np.append(begins, len(on)))
            child = np.repeat(np.arange(len(begins)), many)
            more = (many > 1)[child]
            held, child = on[more], child[more]
            node = np.zeros(len(held), np.int64)
            node[_starts(child)] = 1
            node = np.cumsum(node) - 1
        return pa.concat_tables(found) if found else pa.table([pa.array([], t) for t in (pa.list_(pa.string()), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.int64(), *[pa.bool_()] * 3)], names=names)

    return run


def _sides(at: DataFrame, side: str) -> DataFrame:
    """(node, docs and outlets of the most common word on one side): combined before the shuffle, word by word."""
    each = at.filter(F.col(side).isNotNull()).groupBy("node", side).agg(F.count_distinct("doc_id").alias("d"), F.count_distinct("outlet").alias("o"))
    return each.groupBy("node").agg(F.max("d").alias(f"{side}_docs"), F.max("o").alias(f"{side}_outlets"))


def _isles(refs: DataFrame, *by: str) -> DataFrame:
    """Adds isle: occurrences of one group whose tails overlap in a document share one, and its words count once."""
    each = Window.partitionBy(*by, "doc_id").orderBy("pos", "tail_words")
    before = each.rowsBetween(Window.unboundedPreceding, -1)
    begins = F.coalesce(F.col("pos") > F.max(F.col("pos") + F.col("tail_words")).over(before), F.lit(True))
    return refs.withColumn("_new", begins.cast("int")).withColumn("isle", F.sum("_new").over(each.rowsBetween(Window.unboundedPreceding, 0))).drop("_new")


def _weights(refs: DataFrame, *by: str) -> DataFrame:
    """(by, weight): words that all tails of a group hold, those of overlapping tails counted once."""
    isles = refs.groupBy(*by, "doc_id", "isle").agg((F.max(F.col("pos") + F.col("tail_words")) - F.min("pos")).alias("_w"))
    return isles.groupBy(*by).agg(F.sum("_w").alias("weight"))


def _parted(tails: DataFrame, min_words: int, min_outlets: int, hot_words: int) -> tuple[list[DataFrame], list[DataFrame]]:
    """Repeats of hot seeds, and the groups left over that are small, as occurrences with their isle.

    A round takes every hot node (an n-gram that all its tails begin with) at once: the least and the greatest tail tell
    how far all agree, distinct counts tell which sides are open, and the tails go on to the node of their next word.
    All of it is aggregates that combine before the shuffle; no task holds a node. A round ends with a written table.
    """
    done, rest = [], []
    held = staged(tails.select("doc_id", "outlet", "pos", "left_code", "tail", marker_id(F.slice("tail", 1, min_words)).alias("node")), "hot")
    while not held.isEmpty():
        ends = held.groupBy("node").agg(F.min("tail").alias("a"), F.max("tail").alias("b"))
        ends = ends.select("node", common_prefix_length(F.col("a"), F.col("b")).cast("int").alias("n"), "a")
        ends = staged(ends.select("node", "n", F.slice("a", F.lit(1), F.col("n")).alias("words")), "hot-nodes")
        at = staged(held.join(ends.select("node", "n"), "node").withColumn("next", F.get("tail", F.col("n"))), "hot-tails")
        sizes = at.groupBy("node").agg(F.count_distinct("doc_id").alias("n_docs"), F.count_distinct("outlet").alias("n_outlets"))
        rows = ends.join(sizes.filter(F.col("n_outlets") >= min_outlets), "node").join(_sides(at, "next"), "node", "left").join(_sides(at, "left_code"), "node", "left")
        less = lambda side, of: F.coalesce(F.col(f"{side}_{of}") < F.col(f"n_{of}"), F.lit(True))
        opens = [less("next", "docs").alias("right_open"), less("left_code", "docs").alias("left_open"), (less("next", "outlets") & less("left_code", "outlets")).alias("outlet_open")]
        rows = staged(rows.select("node", "words", F.col("n").cast("long").alias("n_words"), "n_docs", "n_outlets", *opens), "hot-repeats")
        part = F.pmod(F.xxhash64("doc_id"), F.ceil(F.col("n_docs") / DOCS_A_ROW))
        docs = at.select("node", "doc_id").distinct().join(rows.select("node", "n_docs"), "node").groupBy("node", part.alias("part")).agg(F.array_sort(F.collect_list("doc_id")).alias("docs"))
        more = rows.withColumn("n_docs", F.lit(None).cast("long")).join(docs, "node")
        whole = rows.withColumn("docs", F.array().cast("array<bigint>"))
        done += [x.select(*[c.split()[0] for c in REPEAT.split(", ")]) for x in (whole, more)]
        child = at.filter("next is not null").select("doc_id", "outlet", "pos", "left_code", "tail", F.size("tail").alias("tail_words"), (F.col("n") + 1).alias("depth"), F.md5(F.concat_ws(" ", "node", "next").cast("binary")).alias("node"))
        child = staged(_isles(child, "node"), "hot-isles")
        ok = child.groupBy("node").agg(F.count(F.lit(1)).alias("k"), S.enough_outlets(min_outlets).alias("ok")).filter("k > 1 and ok").select("node")
        child = staged(child.join(ok.join(_weights(child, "node").select("node", (F.col("weight") > hot_words).alias("hot")), "node"), "node"), "hot-next")
        rest.append(child.filter("not hot").select(F.xxhash64("node").alias("fp1"), F.xxhash64(F.lit(1), "node").alias("fp2"), *OCCURRENCE))
        held = child.filter("hot").select("doc_id", "outlet", "pos", "left_code", "tail", "node")
    return done, rest


def supported_hits(corpus: DataFrame, min_words: int, min_outlets: int = 2) -> DataFrame:
    """(doc_id, pos, fp1, fp2, left_diverse) of all windows that enough outlets use."""
    positions = staged(S.anchored_positions(corpus, min_words, min_outlets), "positions")
    seeds = staged(S.supported_seeds(positions, min_outlets).select("fp1", "fp2", "left_diverse"), "seeds")
    return positions.join(seeds, ["fp1", "fp2"]).select("doc_id", "pos", "fp1", "fp2", "left_diverse")


#: One occurrence of a group, besides its fingerprints: where, what stands before, how far its tail goes, how far all agree.
OCCURRENCE = ["doc_id", "pos", "left_code", "tail_words", "isle", "depth"]


def repeats(corpus: DataFrame, min_words: int, min_outlets: int = 2, every_start: bool = False, hits: DataFrame | None = None, hot_words: int = HOT_WORDS, only: str | None = None) -> DataFrame:
    """Branching n-grams that start at left-diverse seeds, with their documents and whether each side is open: REPEAT.

    A marker starts nowhere else. every_start: all branching n-grams in full, as a tree over all documents has them.
    hits: the supported windows, where they are known. hot_words changes the plan only, never the rows. only: rows that
    stay open by "document" or "outlet", the others are never made.
    """
    hits = supported_hits(corpus, min_words, min_outlets) if hits is None else hits
    begun = staged(S.starts(corpus, hits, min_words, every_start), "starts")
    if every_start:
        begun = begun.withColumn("tail_words", F.col("run_end") - F.col("pos") + min_words)
    else:
        begun = S.tail_lengths(begun, min_words)
    begun = staged(_isles(begun.withColumn("depth", F.lit(min_words)), "fp1", "fp2").select("fp1", "fp2", *OCCURRENCE), "tails")
    weights = staged(_weights(begun, "fp1", "fp2"), "seed-weights")
    together = (weights.agg(F.sum("weight")).first()[0] or 0) // WORDS_TOGETHER + 1
    hot = weights.filter(F.col("weight") > hot_words).select("fp1", "fp2")
    if hot.isEmpty():
        return _grouped(_segments(corpus, begun), min_outlets, only, together)
    done, rest = _parted(_cut(corpus, begun.join(hot, ["fp1", "fp2"], "left_semi")), min_words, min_outlets, hot_words)
    small = reduce(DataFrame.unionByName, rest, begun.join(hot, ["fp1", "fp2"], "left_anti"))
    found = reduce(DataFrame.unionByName, done, _grouped(_segments(corpus, small), min_outlets, only, together))
    return found if only is None else found.filter(OPEN[only])


def _cut(corpus: DataFrame, begun: DataFrame) -> DataFrame:
    """The tails themselves, each cut from its document: (doc_id, outlet, pos, left_code, tail)."""
    at = begun.groupBy("doc_id").agg(F.collect_list(F.struct("pos", "left_code", "tail_words")).alias("at"))
    tails = corpus.select("doc_id", "outlet", "words").join(at, "doc_id").select("doc_id", "outlet", "words", F.explode("at").alias("a"))
    return tails.select("doc_id", "outlet", "a.pos", "a.left_code", F.slice("words", F.col("a.pos") + 1, F.col("a.tail_words")).alias("tail"))


def _segments(corpus: DataFrame, refs: DataFrame) -> DataFrame:
    """(fp1, fp2, depth, doc_id, outlet, segment, at): the words of each isle once, and where in it tails begin."""
    isles = refs.groupBy("fp1", "fp2", "doc_id", "isle").agg(F.min("depth").alias("depth"), F.min("pos").alias("low"), F.max(F.col("pos") + F.col("tail_words")).alias("high"), F.collect_list(F.struct("pos", "tail_words", "left_code")).alias("at"))
    per_doc = isles.groupBy("doc_id").agg(F.collect_list(F.struct("fp1", "fp2", "depth", "low", "high", "at")).alias("isles"))
    each = corpus.select("doc_id", "outlet", "words").join(per_doc, "doc_id").select("doc_id", "outlet", "words", F.explode("isles").alias("i"))
    inside = F.transform("i.at", lambda x: F.struct((x["pos"] - F.col("i.low")).alias("at"), x["tail_words"].alias("n"), x["left_code"].alias("left")))
    return each.select("i.fp1", "i.fp2", "i.depth", "doc_id", "outlet", F.slice("words", F.col("i.low") + 1, F.col("i.high") - F.col("i.low")).alias("segment"), inside.alias("at"))


def _grouped(segments: DataFrame, min_outlets: int, only: str | None, parts: int) -> DataFrame:
    """Repeats of all seeds: those of one part in one call, for most seeds are small."""
    return segments.groupBy(F.pmod(F.xxhash64("fp1", "fp2"), F.lit(parts)).alias("part")).applyInArrow(_repeats_of_groups(min_outlets, only), REPEAT)


def pair_matches(corpus: DataFrame, min_words: int, min_outlets: int = 2) -> DataFrame:
    """Maximal matches between documents by joins alone: equal seeds on one diagonal form islands; distinct n-grams."""
    p = S.seed_positions(corpus, min_words)
    p = S.prune_positions(p, S.supported_seeds(p, min_outlets)).select("fp1", "fp2", "doc_id", "pos")
    a, b = p.alias("a"), p.alias("b")
    hit = a.join(b, (F.col("a.fp1") == F.col("b.fp1")) & (F.col("a.fp2") == F.col("b.fp2")) & (F.col("a.doc_id") < F.col("b.doc_id")))
    hit = hit.select(F.col("a.doc_id").alias("d1"), F.col("b.doc_id").alias("d2"), F.col("a.pos").alias("p1"), (F.col("a.pos") - F.col("b.pos")).alias("diagonal"))
    isle = hit.withColumn("isle", F.col("p1") - F.row_number().over(Window.partitionBy("d1", "d2", "diagonal").orderBy("p1")))
    span = isle.groupBy("d1", "d2", "diagonal", "isle").agg(F.min("p1").alias("at"), (F.max("p1") - F.min("p1") + min_words).alias("n")).select("d1", "at", "n").distinct()
    return span.join(corpus.select(F.col("doc_id").alias("d1"), "words"), "d1").select(F.slice("words", F.col("at") + 1, F.col("n")).alias("words")).distinct()


def doubled_matches(corpus: DataFrame, min_words: int, min_outlets: int = 2) -> DataFrame:
    """Maximal matches by prefix doubling: classes of length n, 2n, 4n.. found by joining ranks n apart, then the
    longest common stretch of two occurrences of a seed by greedy descent over the classes."""
    level = S.seed_positions(corpus, min_words).select("doc_id", "outlet", "pos", F.struct("fp1", "fp2").alias("c"), "left_code")
    levels, span = [], min_words
    while True:
        ok = level.groupBy("c").agg(S.enough_outlets(min_outlets).alias("_ok")).filter("_ok").select("c")
        level = staged(level.join(ok, "c", "left_semi"), "doubling")
        if level.isEmpty():
            break
        levels.append((span, level))
        right = level.select("doc_id", (F.col("pos") - span).alias("pos"), F.col("c").alias("c2"))
        level = level.join(right, ["doc_id", "pos"]).select("doc_id", "outlet", "pos", F.struct(F.xxhash64("c", "c2").alias("fp1"), F.xxhash64(F.lit(7), "c2", "c").alias("fp2")).alias("c"), "left_code")
        span *= 2
    if not levels:
        return corpus.select("words").limit(0)
    base = levels[0][1]
    a, b = base.alias("a"), base.alias("b")
    lefts = F.col("a.left_code").isNull() | F.col("b.left_code").isNull() | (F.col("a.left_code") != F.col("b.left_code"))
    pairs = a.join(b, F.col("a.c") == F.col("b.c")).filter((F.col("a.doc_id") < F.col("b.doc_id")) & lefts)
    pairs = pairs.select(F.col("a.doc_id").alias("d1"), F.col("a.pos").alias("p1"), F.col("b.doc_id").alias("d2"), F.col("b.pos").alias("p2"), F.lit(0).alias("n"))
    for length, lv in reversed(levels):  # windows of one length may overlap the stretch found: steps of one cover the rest
        x, y = lv.select(F.col("doc_id").alias("d1"), F.col("pos").alias("q1"), F.col("c").alias("c1")), lv.select(F.col("doc_id").alias("d2"), F.col("pos").alias("q2"), F.col("c").alias("c2"))
        step = pairs.withColumn("q1", F.col("p1") + F.col("n")).withColumn("q2", F.col("p2") + F.col("n")).join(x, ["d1", "q1"], "left").join(y, ["d2", "q2"], "left")
        pairs = staged(step.select("d1", "p1", "d2", "p2", (F.col("n") + F.when(F.col("c1") == F.col("c2"), length).otherwise(0)).alias("n")), "doubling-pairs")
    # What is left over is shorter than min_words: compare words directly.
    texts = corpus.select("doc_id", "words")
    w = pairs.join(texts.select(F.col("doc_id").alias("d1"), F.col("words").alias("w1")), "d1").join(texts.select(F.col("doc_id").alias("d2"), F.col("words").alias("w2")), "d2")
    rest = F.zip_with(F.slice("w1", F.col("p1") + F.col("n") + 1, min_words), F.slice("w2", F.col("p2") + F.col("n") + 1, min_words), lambda s, t: F.coalesce(s == t, F.lit(False)))
    more = F.when(F.array_position(rest, False) == 0, F.size(rest)).otherwise(F.array_position(rest, False) - 1)
    return w.select(F.slice("w1", F.col("p1") + 1, (F.col("n") + more).cast("int")).alias("words")).distinct()


def coverage_of(candidates: DataFrame, corpus: DataFrame, min_words: int) -> DataFrame:
    """(marker_id, doc_id): documents that hold each candidate; seeds propose, the words themselves decide."""
    head = candidates.select(marker_id(F.col("words")).alias("marker_id"), F.col("words").alias("marker"))
    first = S.seed_positions(head.select(F.col("marker_id").alias("doc_id"), F.lit("").alias("outlet"), F.slice("marker", 1, min_words).alias("words")).withColumn("doc_id", F.xxhash64("doc_id")), min_words)
    head = head.withColumn("k", F.xxhash64("marker_id")).join(first.select(F.col("doc_id").alias("k"), "fp1", "fp2"), "k")
    at = S.seed_positions(corpus, min_words).select("fp1", "fp2", "doc_id", "pos").join(head, ["fp1", "fp2"])
    found = at.join(corpus.select("doc_id", "words"), "doc_id").filter(F.slice("words", F.col("pos") + 1, F.size("marker")) == F.col("marker"))
    return found.select("marker_id", "doc_id").distinct()


def _closed_by_coverage(candidates: DataFrame, corpus: DataFrame, min_words: int, min_outlets: int) -> tuple[DataFrame, DataFrame]:
    """Marker set from candidates that hold all markers: no candidate that contains another may have as many documents."""
    cover = staged(coverage_of(candidates, corpus, min_words), "coverage")
    size = cover.join(corpus.select("doc_id", "outlet"), "doc_id").groupBy("marker_id").agg(F.count(F.lit(1)).alias("n_docs"), F.count_distinct("outlet").alias("n_outlets"))
    sized = staged(candidates.select(marker_id(F.col("words")).alias("marker_id"), F.size("words").cast("long").alias("n_words"), "words").join(size, "marker_id").filter(F.col("n_outlets") >= min_outlets), "candidates")
    from .order import marker_order

    pairs = marker_order(sized, min_words)
    n = sized.select("marker_id", "n_docs")
    beaten = pairs.join(n.withColumnRenamed("marker_id", "lower").withColumnRenamed("n_docs", "k"), "lower").join(n.withColumnRenamed("marker_id", "upper"), "upper").filter("n_docs = k").select(F.col("lower").alias("marker_id"))
    kept = sized.join(beaten.distinct(), "marker_id", "left_anti")
    return kept.select("marker_id", "n_words", "words", "n_docs", "n_outlets"), cover


def markers_of_hits(corpus: DataFrame, hits: DataFrame | None, min_words: int, min_outlets: int = 2, closed_by: str = "document") -> tuple[DataFrame, DataFrame]:
    closed = staged(repeats(corpus, min_words, min_outlets, hits=hits, only=closed_by), "closed")
    found = closed.filter("n_docs is not null").select(marker_id(F.col("words")).alias("marker_id"), "n_words", "words", "n_docs", "n_outlets")
    return found, closed.select(marker_id(F.col("words")).alias("marker_id"), F.explode("docs").alias("doc_id"))


def markers(corpus: DataFrame, min_words: int, min_outlets: int = 2, strategy: str = "seed_bucket", closed_by: str = "document") -> tuple[DataFrame, DataFrame]:
    """(markers, coverage): (marker_id, n_words, words, n_docs, n_outlets) and (marker_id, doc_id).

    closed_by: an n-gram is redundant when an extension has the same documents, or (outlet) the same outlets.
    """
    if closed_by != "document" and strategy != "seed_bucket":
        raise ValueError("only seed_bucket closes by outlet")
    if strategy == "seed_bucket":
        return markers_of_hits(corpus, None, min_words, min_outlets, closed_by)
    matches = {"pair_match": pair_matches, "doubling": doubled_matches}[strategy](corpus, min_words, min_outlets)
    kept, cover = _closed_by_coverage(staged(matches, strategy), corpus, min_words, min_outlets)
    return kept, cover.join(kept.select("marker_id"), "marker_id", "left_semi")


def redundancy_shares(found: DataFrame) -> DataFrame:
    """How many repeats each test removes: right (a longer n-gram ahead), then left (one that starts earlier)."""
    one = lambda c: F.sum(F.when(c, 1).otherwise(0)).cast("long")
    return found.filter("n_docs is not null").agg(F.count(F.lit(1)).cast("long").alias("repeats"), one(~F.col("right_open")).alias("right_removed"), one(F.col("right_open") & ~F.col("left_open")).alias("left_removed"), one(F.col("right_open") & F.col("left_open")).alias("markers"))


def text_of(found: DataFrame) -> DataFrame:
    return found.select("marker_id", "n_words", joined(F.col("words")).alias("marker"), "n_docs", "n_outlets")


def all_ngrams(corpus: DataFrame, most_words: int) -> DataFrame:
    """(n, words) of every distinct n-gram: quadratic in the length of documents for large n, for tests and as what the
    seeds replace."""
    out = None
    for n in range(1, most_words + 1):
        one = corpus.filter(F.size("words") >= n).select(F.lit(n).alias("n"), F.explode(F.transform(F.sequence(F.lit(1), F.size("words") - n + 1), lambda i: F.slice("words", i, n))).alias("words"))  # noqa: B023
        out = one if out is None else out.unionByName(one)
    return out.distinct()
