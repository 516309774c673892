"""End-to-end plans: corpus to ranked network, with the pieces that both evidence kinds share."""

from __future__ import annotations

import time
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import candidates as C
from ..operators import cover, markers, order, reports
from ..sources.corpus import slice_of
from ..stages import staged


@dataclass
class Evidence:
    """Stage tables of one corpus under one setting; those after coverage are written when they are first asked for."""

    corpus: DataFrame
    markers: DataFrame
    coverage: DataFrame
    min_words: int
    reduce: str = "heuristic"

    @cached_property
    def order(self) -> DataFrame:
        if not self.told_apart:
            return staged(order.marker_order(self.markers, self.min_words), "order")
        return staged(order.marker_order(self.markers, self.min_words, "homes", self.homes), "order")

    @cached_property
    def compared(self) -> DataFrame:
        """(upper, lower, l, u): the order with what tells the shorter marker, and the longer one's start and end of that
        length: fingerprints of stretches that cover them, or all words should two words share a code."""
        if self.told_apart:
            return order.marker_order(self.markers, self.min_words, "homes", self.homes, outlined=True)
        w = lambda side, name: self.markers.select(F.col("marker_id").alias(side), F.col("words").alias(name))
        return self.order.join(w("upper", "u"), "upper").join(w("lower", "l"), "lower").select("upper", "lower", "l", "u")

    @cached_property
    def told_apart(self) -> bool:
        """Whether no two words share a code and no two documents an id."""
        twice = self.corpus.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")
        return order.codes_differ(self.markers) and twice.isEmpty()

    @cached_property
    def homes(self) -> DataFrame:
        return reports.held_by_document(self.coverage, self.markers, self.corpus, self.min_words, homes=True)

    @cached_property
    def held(self) -> DataFrame | None:
        """Markers by document, from which each document tells what lies in what; None should two words share a code or
        two documents an id."""
        return reports.held_by_document(self.coverage, self.markers, self.corpus, self.min_words) if self.told_apart else None

    @cached_property
    def marks(self) -> DataFrame | None:
        return None if self.held is None else staged(reports.marked(self.held, self.min_words), "marks")

    @cached_property
    def memes(self) -> DataFrame:
        return order.memes(self.order if self.held is None else reports.nested(self.held, self.min_words), self.markers)

    @cached_property
    def reports(self) -> DataFrame:
        return staged(reports.reports(self.coverage, self.corpus), "reports") if self.marks is None else self.marks.drop("is_maximal")

    @cached_property
    def kept(self) -> DataFrame:
        if self.reduce == "heuristic" and self.marks is not None:
            return staged(reports.heuristic(self.marks), "kept")
        return staged(reports.minimise(self.reports, self.order, self.reduce), "kept")


def gather(corpus: DataFrame, min_words: int = 20, min_outlets: int = 2, reduce: str = "heuristic", strategy: str = "seed_bucket") -> Evidence:
    corpus = staged(corpus, "corpus")
    found, cover_rows = markers.markers(corpus, min_words, min_outlets, strategy)
    found, cover_rows = staged(found, "markers"), staged(cover_rows, "coverage")
    return Evidence(corpus, found, cover_rows, min_words, reduce)


def explain(e: Evidence, evidence: str = "substring", unit: str = "meme", items: str = "report") -> DataFrame:
    """substring: time and containment agree. time: any earlier sighting of the meme (or marker) will do."""
    return C.one_by_one(explain_sets(e, evidence, unit, items))


def explain_sets(e: Evidence, evidence: str = "substring", unit: str = "meme", items: str = "report") -> DataFrame:
    """The same with all sources of a report in one row, as the cover takes them: (marker_id, doc_id, dst, sources)."""
    todo = e.kept if items == "report" else C.first_per_outlet(e.kept, e.memes)
    if evidence == "substring" or unit == "marker":
        return C.source_sets(todo, C.earliest(e.reports), "marker_id")
    return C.time_only_sets(todo, e.reports, e.memes)


def infer_network(corpus: DataFrame, min_words: int = 20, min_outlets: int = 2, reduce: str = "heuristic", evidence: str = "substring", unit: str = "meme", items: str = "report", top_k: int | None = None) -> DataFrame:
    """(src, dst, rank, gain): which outlet copies from which, best explained first."""
    return cover.greedy_cover(explain_sets(gather(corpus, min_words, min_outlets, reduce), evidence, unit, items), top_k)


def infer_from_reports(rep: DataFrame, pairs: DataFrame, reduce: str = "heuristic", top_k: int | None = None) -> DataFrame:
    """The same for any reports (marker_id, doc_id, outlet, pub_rank) and any partial order over markers."""
    kept = staged(reports.minimise(rep, pairs, reduce), "kept")
    return cover.ranked(cover.greedy_by_sightings(kept, C.lifted(rep, pairs), top_k), top_k)


def sliced_networks(e: Evidence, evidence: str = "substring", top_k: int | None = None) -> DataFrame:
    """(slice, src, dst, step, gain): the network of every slice of a corpus whose slices are kept apart."""
    # A meme has the name of one of its markers, and all of them are of one slice.
    if evidence == "substring":
        on, sets = "marker_id", C.weighted_sets(e.kept, C.earliest(e.reports), "marker_id")
    else:
        first = C.earliest(e.reports.join(e.memes, "marker_id"), "meme_id")
        on, sets = "meme_id", C.weighted_sets(e.kept.join(e.memes, "marker_id"), first, "meme_id")
    at = e.markers.select(F.col("marker_id").alias(on), slice_of(F.col("words")).cast("string").alias("_slice"))
    expl = sets.join(at, on).groupBy(F.concat_ws("|", "_slice", "dst").alias("dst"), "sources").agg(F.sum("n").alias("n"))
    parts = F.split("dst", "\\|", 2)
    return cover.greedy_per_target(expl, top_k).select(parts[0].cast("int").alias("slice"), "src", parts[1].alias("dst"), "step", "gain")


def timed_stages(corpus: DataFrame, min_words: int, min_outlets: int = 2) -> tuple[dict[str, float], Evidence]:
    """Seconds of each stage, each run to its end with its result written, from words to network."""
    seconds: dict[str, float] = {}

    def clock(name: str, run):
        began = time.perf_counter()
        out = run()
        seconds[name] = time.perf_counter() - began
        return out

    corpus = staged(corpus, "corpus")
    hits = clock("seeds and support", lambda: staged(markers.supported_hits(corpus, min_words, min_outlets), "hits"))
    found, rows = clock("repeats and redundancy", lambda: [staged(x, "found") for x in markers.markers_of_hits(corpus, hits, min_words, min_outlets)])
    pairs = clock("order over markers", lambda: staged(order.marker_order(found, min_words), "order"))
    rep = clock("reports", lambda: staged(reports.reports(rows, corpus), "reports"))
    kept = clock("heuristic reduction", lambda: staged(reports.minimise(rep, pairs), "kept"))
    e = Evidence(corpus, found, rows, min_words)
    e.order, e.reports, e.kept = pairs, rep, kept
    expl = clock("order over reports", lambda: staged(explain(e), "explanations"))
    clock("cover", lambda: staged(cover.greedy_cover(expl), "network"))
    clock("exact reduction", lambda: staged(reports.minimise(rep, pairs, "exact"), "exact"))
    e.memes = clock("memes", lambda: order.memes(pairs, found))
    return seconds, e
