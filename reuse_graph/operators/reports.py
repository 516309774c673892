"""Reports (marker sightings), their order, and the removal of redundant ones."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..stages import staged
from . import order as O
from . import seeds as S

KEY = ["marker_id", "doc_id"]
#: Occurrences that a kernel lays out at a time.
MOST_OCCURRENCES = 1 << 22


def reports(coverage: DataFrame, corpus: DataFrame) -> DataFrame:
    """(marker_id, doc_id, outlet, pub_rank): one row per marker and document that holds it."""
    return coverage.select(*KEY).join(corpus.select("doc_id", "outlet", "pub_rank"), "doc_id").select(*KEY, "outlet", "pub_rank")


def flagged(rep: DataFrame, order: DataFrame) -> DataFrame:
    """Adds is_maximal (no containing marker in the same document) and is_source (earliest sighting of its marker)."""
    covered = order.join(rep.select(F.col("marker_id").alias("upper"), "doc_id"), "upper").select(F.col("lower").alias("marker_id"), "doc_id").distinct().withColumn("_below", F.lit(True))
    first = rep.groupBy("marker_id").agg(F.min("pub_rank").alias("_first"))
    out = rep.join(covered, KEY, "left").join(first, "marker_id")
    return out.select(*rep.columns, F.col("_below").isNull().alias("is_maximal"), (F.col("pub_rank") == F.col("_first")).alias("is_source"))


def held_by_document(coverage: DataFrame, markers: DataFrame, corpus: DataFrame, min_words: int, homes: bool = False) -> DataFrame:
    """(doc_id, outlet, pub_rank, codes, held): the markers of each document with their lengths and the fingerprints of
    their first and last stretch, by which the document's own words tell where they stand. homes: only documents that are
    the home of a marker, one by chance of those that hold it, so that markers of one family have many homes; own tells
    which markers are at home."""
    ends = O.ends(O.places(markers, min_words), min_words).select(F.col("lower").alias("marker_id"), F.col("n_lower").alias("n"), "a1", "z1")
    fields = ["marker_id", "n", "a1", "z1"]
    if homes:
        ends = ends.join(coverage.groupBy("marker_id").agg(F.min_by("doc_id", F.xxhash64("marker_id", "doc_id")).alias("_home")), "marker_id")
        fields.append((F.col("doc_id") == F.col("_home")).alias("own"))
    held = coverage.select(*KEY).join(ends, "marker_id").groupBy("doc_id").agg(F.collect_list(F.struct(*fields)).alias("held"))
    if homes:
        held = held.filter(F.exists("held", lambda x: x["own"]))
    return corpus.select("doc_id", "outlet", "pub_rank", F.transform("words", lambda w: F.xxhash64(w)).alias("codes")).join(held, "doc_id")


def _occurrences(w: S.Words, doc: np.ndarray, n: np.ndarray, first: np.ndarray, last: np.ndarray, min_words: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(row, place) of all places at which markers stand in the documents that hold them, level by level."""
    level = np.zeros(len(n), np.int64)
    while (more := min_words << (level + 1) <= n).any():
        level += more
    for k in np.unique(level):
        span = min_words << int(k)
        at, prints = w.windows(span), S.rolling_fingerprints(w.flat, span)[0]
        key = lambda doc, fp: fp.view(np.uint64) + doc.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        found = key(w.doc[at], prints[at])
        by = np.argsort(found, kind="stable")
        at, found = at[by], found[by]
        row = np.flatnonzero(level == k)
        mine = key(doc[row], first[row])
        low, size = np.searchsorted(found, mine, "left"), np.searchsorted(found, mine, "right")
        size -= low
        for lo in _cuts(size):
            r, m = row[lo], size[lo]
            place = at[np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m) + np.repeat(low[lo], m)]
            r = np.repeat(r, m)
            fits = np.flatnonzero((w.doc[place] == doc[r]) & (w.pos[place] + n[r] <= w.length[doc[r]]))
            r, place = r[fits], place[fits]
            same = (prints[place] == first[r]) & (prints[place + n[r] - span] == last[r])
            yield r[same], place[same]


def _cuts(size: np.ndarray) -> list[np.ndarray]:
    """Stretches of rows that stand for about MOST_OCCURRENCES places each."""
    return np.split(np.arange(len(size)), np.flatnonzero(np.diff(np.cumsum(size) // MOST_OCCURRENCES)) + 1)


def _laid_out(held: DataFrame, min_words: int, rows: Callable, schema: str) -> DataFrame:
    """rows(batch, doc, row, place, end, covered, names) of each stretch of documents: occurrences in the order of their
    starts, longer ones first, and whether one before, which then contains it, reaches as far."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in S.slices(whole, 3):
                w, found = S.Words(batch.column(3)), batch.column(4)
                fields = found.flatten()
                n, first, last = (fields.field(i).to_numpy(zero_copy_only=False) for i in (1, 2, 3))
                doc = np.repeat(np.arange(batch.num_rows), found.value_lengths().to_numpy())
                met = list(_occurrences(w, doc, n, first, last, min_words))
                row, place = (np.concatenate([x[i] for x in met]) for i in (0, 1))
                # Places of one document follow those of the one before, and no marker reaches over its document's end.
                end = place + n[row]
                by = np.lexsort((-end, place))
                row, place, end = row[by], place[by], end[by]
                furthest = np.concatenate([[0], np.maximum.accumulate(end)[:-1]])
                yield rows(batch, doc, row, end, furthest >= end, fields.field(0))

    return held.mapInArrow(run, schema)


def marked(held: DataFrame, min_words: int) -> DataFrame:
    """(marker_id, doc_id, outlet, pub_rank, is_maximal) of held_by_document. A report is not maximal where its marker
    stands inside a longer one of the same document, so each document decides alone and no pair of markers is joined."""

    def rows(batch, doc, row, end, covered, names):
        if len(np.unique(row)) < len(doc):
            raise RuntimeError("a document does not hold a marker that it is said to hold")
        below = np.zeros(len(doc), dtype=bool)
        below[row[covered]] = True
        at = pa.array(doc)
        return pa.RecordBatch.from_arrays([names, *[batch.column(i).take(at) for i in (0, 1, 2)], pa.array(~below)], names=["marker_id", "doc_id", "outlet", "pub_rank", "is_maximal"])

    kinds = dict(held.dtypes)
    return _laid_out(held, min_words, rows, f"marker_id string, doc_id {kinds['doc_id']}, outlet {kinds['outlet']}, pub_rank {kinds['pub_rank']}, is_maximal boolean")


def nested(held: DataFrame, min_words: int) -> DataFrame:
    """(upper, lower): few pairs of markers that connect just what the order over markers connects.

    Every pair of the order stands in a document. There an occurrence is linked with the furthest reaching one before it,
    when that contains it. What else contains it lies in one of those that reached furthest before; of these, the ones
    that contain a common occurrence are linked one with the next.
    """

    def rows(batch, doc, row, end, covered, names):
        furthest = np.concatenate([[0], np.maximum.accumulate(end)[:-1]]) if len(end) else end
        record = np.flatnonzero(end > furthest)
        inside = np.flatnonzero(covered)
        now = np.searchsorted(record, inside, "left") - 1
        since = np.searchsorted(end[record], end[inside], "left")
        gaps = np.cumsum(np.bincount(since, minlength=len(record) + 1) - np.bincount(now, minlength=len(record) + 1))
        tied = np.flatnonzero(gaps[: max(0, len(record) - 1)] > 0)
        a = np.concatenate([row[record[now]], row[record[tied]]])
        b = np.concatenate([row[inside], row[record[tied + 1]]])
        pairs = pa.table([names.take(pa.array(a)), names.take(pa.array(b))], names=["upper", "lower"]).group_by(["upper", "lower"]).aggregate([]).combine_chunks()
        return pa.RecordBatch.from_arrays([c.combine_chunks() for c in pairs.columns], names=["upper", "lower"])

    return _laid_out(held, min_words, rows, "upper string, lower string").distinct()


#: Pairs that a kernel gives back at a time.
PAIRS_A_BATCH = 1 << 18


def inside(held: DataFrame, min_words: int, outlined: bool = False) -> DataFrame:
    """(upper, lower) of held_by_document with homes: all pairs of the order, each once, told by the home of the longer
    marker, where all that it contains stands in it. No place and no pair is shuffled.

    outlined: with l and u, the fingerprints of the first and the last stretch of the shorter marker, which overlap, and
    of the same two stretches of as many words from the start of the longer one, then of as many at its end.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in S.slices(whole, 3):
                w, found = S.Words(batch.column(3)), batch.column(4)
                names, *fields = found.flatten().flatten()
                n, first, last, own = (x.to_numpy(zero_copy_only=False) for x in fields)
                doc = np.repeat(np.arange(batch.num_rows), found.value_lengths().to_numpy())
                met = list(_occurrences(w, doc, n, first, last, min_words))
                row, place = (np.concatenate([x[i] for x in met]) for i in (0, 1))
                by = np.argsort(place, kind="stable")
                row, place = row[by], place[by]
                end = place + n[row]
                here = np.flatnonzero(own[row])
                here = here[np.unique(row[here], return_index=True)[1]]  # the first place of each
                if len(here) < own.sum():
                    raise RuntimeError("a document does not hold a marker that it is said to hold")
                low, high = np.searchsorted(place, place[here], "left"), np.searchsorted(place, end[here] - min_words, "right")
                prints: dict[int, tuple[np.ndarray, np.ndarray]] = {}
                for cut in _cuts(high - low):
                    size = (high - low)[cut]
                    outer = np.repeat(here[cut], size)
                    inner = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size) + np.repeat(low[cut], size)
                    fits = np.flatnonzero((end[inner] <= end[outer]) & (n[row[inner]] < n[row[outer]]))
                    fits = fits[np.unique(row[outer[fits]] * len(n) + row[inner[fits]], return_index=True)[1]]
                    for part in np.split(fits, range(PAIRS_A_BATCH, len(fits), PAIRS_A_BATCH)):
                        up, lo = row[outer[part]], row[inner[part]]
                        columns = {"upper": names.take(pa.array(up)), "lower": names.take(pa.array(lo))}
                        if outlined:
                            columns |= outlines(w, prints, place[outer[part]], end[outer[part]], n[lo], place[inner[part]])
                        yield pa.RecordBatch.from_pydict(columns)

    def outlines(w: S.Words, prints: dict, start: np.ndarray, end: np.ndarray, n: np.ndarray, at: np.ndarray) -> dict:
        level, short, long = np.zeros(len(n), np.int64), np.empty((len(n), 2, 2), np.int64), np.empty((len(n), 4, 2), np.int64)
        while (more := min_words << (level + 1) <= n).any():
            level += more
        for k in np.unique(level).tolist():
            span, of = min_words << k, level == k
            if k not in prints:
                prints[k] = S.rolling_fingerprints(w.flat, span)
            spots = lambda x: (x[of], x[of] + n[of] - span)
            for j, fp in enumerate(prints[k]):
                for i, x in enumerate(spots(at)):
                    short[of, i, j] = fp[x]
                for i, x in enumerate([*spots(start), *spots(end - n)]):
                    long[of, i, j] = fp[x]
        rows = lambda x, size: pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * size), pa.array(x.ravel()))
        return {"l": rows(short, 4), "u": rows(long, 8)}

    return held.mapInArrow(run, "upper string, lower string" + ", l array<long>, u array<long>" * outlined)


def report_order(rep: DataFrame, order: DataFrame, strict: bool = True) -> DataFrame:
    """Pairs (marker_up, doc_up) > (marker_down, doc_down): earlier (strict) or not later, and containing or equal."""
    markers = rep.select("marker_id").distinct()
    above = order.select("upper", "lower").unionByName(markers.select(F.col("marker_id").alias("upper"), F.col("marker_id").alias("lower")))
    u = rep.select(F.col("marker_id").alias("upper"), F.col("doc_id").alias("doc_up"), F.col("pub_rank").alias("r_up"))
    d = rep.select(F.col("marker_id").alias("lower"), F.col("doc_id").alias("doc_down"), F.col("pub_rank").alias("r_down"))
    when = F.col("r_up") < F.col("r_down") if strict else (F.col("r_up") <= F.col("r_down"))
    return above.join(u, "upper").join(d, "lower").filter(when).select(F.col("upper").alias("marker_up"), "doc_up", F.col("lower").alias("marker_down"), "doc_down")


def heuristic(marks: DataFrame) -> DataFrame:
    """Reports with is_maximal (and is_source, or it is found here) without earliest sightings that are not maximal."""
    columns = [c for c in marks.columns if c not in ("is_maximal", "is_source")]
    if "is_source" not in marks.columns:
        first = marks.groupBy("marker_id").agg(F.min("pub_rank").alias("_first"))
        marks = marks.join(first, "marker_id").withColumn("is_source", F.col("pub_rank") == F.col("_first"))
    return marks.filter("not is_source or is_maximal").select(*columns)


def minimise(rep: DataFrame, order: DataFrame, method: str = "heuristic", same_outlet_pairs: bool = True) -> DataFrame:
    """Reports that are enough to find the same edges.

    none: all. heuristic: a report is dropped when it is an earliest sighting and not maximal. exact: a non-maximal
    report is dropped when, for every maximal marker seen earlier that contains its marker, its own document holds a
    marker strictly above it within that maximal one. All reports are judged at once against the full set.
    """
    if method == "none":
        return rep
    marks = staged(flagged(rep, order), "flags")
    if method == "heuristic":
        return heuristic(marks)
    if method != "exact":
        raise ValueError(method)
    # Only the earliest sightings of a maximal marker matter, so the two earliest outlets' minima stand for its documents.
    tops = marks.filter("is_maximal")
    if same_outlet_pairs:
        tops = tops.groupBy(F.col("marker_id").alias("top")).agg(F.min("pub_rank").alias("seen"))
        later = F.col("seen") < F.col("pub_rank")
    else:
        tops = tops.groupBy(F.col("marker_id").alias("top"), F.col("outlet").alias("top_outlet")).agg(F.min("pub_rank").alias("seen"))
        later = (F.col("seen") < F.col("pub_rank")) & (F.col("top_outlet") != F.col("outlet"))
    above = order.select(F.col("lower").alias("marker_id"), F.col("upper").alias("top"))
    weak = marks.filter("not is_maximal")
    reflexive = above.unionByName(rep.select("marker_id", F.col("marker_id").alias("top")).distinct())
    demands = weak.join(reflexive, "marker_id").join(tops, "top").filter(later).select(*KEY, "top").distinct()
    # Met when the document holds some marker between: above the report's marker and at most the top.
    between = weak.select(*KEY).join(order.select(F.col("lower").alias("marker_id"), F.col("upper").alias("mid")), "marker_id")
    held = rep.select(F.col("marker_id").alias("mid"), "doc_id")
    within = order.select(F.col("lower").alias("mid"), F.col("upper").alias("top")).unionByName(rep.select(F.col("marker_id").alias("mid"), F.col("marker_id").alias("top")).distinct())
    met = between.join(held, ["mid", "doc_id"]).join(within, "mid").select(*KEY, "top").distinct()
    needed = demands.join(met, [*KEY, "top"], "left_anti").select(*KEY).distinct()
    dropped = weak.select(*KEY).join(needed, KEY, "left_anti")
    return rep.join(dropped, KEY, "left_anti").select(*rep.columns)


def unrecorded(kept: DataFrame, rep: DataFrame, order: DataFrame) -> DataFrame:
    """Reports of the full set that no kept report of the same document equals or contains (must be empty)."""
    below = kept.select(F.col("marker_id").alias("upper"), "doc_id").join(order, "upper").select(F.col("lower").alias("marker_id"), "doc_id")
    return rep.select(*KEY).join(kept.select(*KEY).unionByName(below).distinct(), KEY, "left_anti")


def lost_edges(kept: DataFrame, rep: DataFrame, order: DataFrame) -> DataFrame:
    """Ordered document pairs that the full set of reports relates and the kept set does not (must be empty)."""
    pairs = lambda r: report_order(r, order).select("doc_up", "doc_down").distinct()
    return pairs(rep).join(pairs(kept), ["doc_up", "doc_down"], "left_anti")


def lost_relations(kept: DataFrame, rep: DataFrame, order: DataFrame, same_outlet_pairs: bool = True) -> DataFrame:
    """Pairs of related reports (of an earlier and a later document) of the full set for which no kept pair of the same
    documents stands at least as high, the first above the second, the second not below the lower one (must be empty)."""
    key = ["marker_up", "doc_up", "marker_down", "doc_down"]
    related = report_order(rep, order)
    if not same_outlet_pairs:
        where = rep.select("doc_id", "outlet").distinct()
        up, down = where.select(F.col("doc_id").alias("doc_up"), F.col("outlet").alias("_u")), where.select(F.col("doc_id").alias("doc_down"), F.col("outlet").alias("_d"))
        related = related.join(up, "doc_up").join(down, "doc_down").filter("_u <> _d").select(*key)
    related = staged(related, "related")
    markers = rep.select("marker_id").distinct()
    above = staged(order.select("upper", "lower").unionByName(markers.select(F.col("marker_id").alias("upper"), F.col("marker_id").alias("lower"))), "above")
    at = lambda lo, hi: above.select(F.col("lower").alias(lo), F.col("upper").alias(hi))
    held = lambda doc, m: kept.select(F.col("doc_id").alias(doc), F.col("marker_id").alias(m))
    met = related.join(at("marker_down", "m2"), "marker_down").join(held("doc_down", "m2"), ["doc_down", "m2"])
    met = met.join(at("marker_up", "m1"), "marker_up").join(held("doc_up", "m1"), ["doc_up", "m1"])
    met = met.join(at("m2", "m1"), ["m2", "m1"], "left_semi").select(*key).distinct()
    return related.join(met, key, "left_anti")
