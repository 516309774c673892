"""Who may have copied whom: explanations of reports by earlier outlets."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..stages import staged


def source_sets(items: DataFrame, first: DataFrame, on: str) -> DataFrame:
    """(marker_id, doc_id, dst, sources): for each item the outlets, in order, that have a strictly earlier first sighting
    (on, src, seen) and are not its own. The sightings of a marker or meme travel as one row, and no pair is made."""
    return _met(items, _listed(first, on), on)


def _listed(first: DataFrame, on: str) -> DataFrame:
    """(on, _src, _seen): the outlets in order, and when each had its first sighting."""
    both = first.groupBy(on).agg(F.sort_array(F.collect_list(F.struct("src", "seen"))).alias("_both"))
    return both.select(on, F.col("_both.src").alias("_src"), F.col("_both.seen").alias("_seen"))


def _met(items: DataFrame, seen: DataFrame, on: str) -> DataFrame:
    once = items.groupBy(*{on: 0, "marker_id": 0}, "doc_id", "outlet").agg(F.max("pub_rank").alias("_at"))
    earlier = F.filter("_src", lambda x, i: (F.get("_seen", i) < F.col("_at")) & (x != F.col("outlet")))
    hit = once.join(seen, on).select("marker_id", "doc_id", F.col("outlet").alias("dst"), earlier.alias("sources"))
    return hit.filter(F.size("sources") > 0)


def weighted_sets(items: DataFrame, first: DataFrame, on: str) -> DataFrame:
    """(on, dst, sources, n): the sets of source_sets with how many items have each; their numbers are to be summed up.
    Sources are told by how many sightings are earlier, so items are counted by that number and few rows carry names."""
    seen = first.filter("seen is not null").groupBy(on).agg(F.sort_array(F.collect_list(F.struct("seen", "src"))).alias("_seen"))
    once = items.repartition("marker_id").groupBy(*{on: 0, "marker_id": 0}, "doc_id", "outlet").agg(F.max("pub_rank").alias("_at"))
    earlier = F.size(F.filter("_seen", lambda x: x["seen"] < F.col("_at")))
    counted = once.join(seen, on).groupBy(on, "outlet", earlier.alias("_k")).agg(F.count(F.lit(1)).alias("n"))
    names = F.transform(F.slice("_seen", F.lit(1), F.col("_k")), lambda x: x["src"])
    sets = counted.join(seen, on).select(on, F.col("outlet").alias("dst"), F.sort_array(F.filter(names, lambda x: x != F.col("outlet"))).alias("sources"), "n")
    return sets.filter(F.size("sources") > 0)


def one_by_one(sets: DataFrame) -> DataFrame:
    return sets.select("marker_id", "doc_id", F.explode("sources").alias("src"), "dst")


def _explain(items: DataFrame, first: DataFrame, on: str) -> DataFrame:
    """items ⋈ earliest sightings (on, src, seen), strictly earlier and from another outlet."""
    return one_by_one(source_sets(items, first, on))


def earliest(rep: DataFrame, by: str = "marker_id") -> DataFrame:
    """(by, src, seen): first sighting of each marker (or meme) at each outlet. Replaces all pairs of reports."""
    return rep.groupBy(by, F.col("outlet").alias("src")).agg(F.min("pub_rank").alias("seen"))


#: Outlets whose first sightings of a marker travel in one row along an order.
WIDTH = 32


def lifted(all_reports: DataFrame, order: DataFrame) -> DataFrame:
    """(marker_id, src, seen): first sighting at each outlet of each marker or of one above it."""
    direct = _directly(all_reports)
    own = direct.select(F.col("marker_id").alias("upper"), F.col("marker_id").alias("lower")).distinct()
    return _along(direct, order.select("upper", "lower").unionByName(own))


def _directly(all_reports: DataFrame) -> DataFrame:
    return staged(earliest(all_reports).filter("src is not null and seen is not null"), "first-sightings")


def hashes_differ(names: DataFrame, column: str) -> bool:
    """Whether all different names have different 64-bit hashes."""
    return names.groupBy(F.xxhash64(column)).agg(F.min(column).alias("a"), F.max(column).alias("z")).filter("a < z").isEmpty()


def _along(direct: DataFrame, pairs: DataFrame) -> DataFrame:
    """(marker_id, src, seen): the least of the uppers' first sightings for each lower marker. Outlets are numbered, and a
    pair carries a row for each WIDTH of them, whose minima are taken before anything is shuffled by the lower marker; no
    row is made for a pair and an outlet. Pairs travel as hashes of their markers; should two markers share one, by name."""
    number = direct.select("src").distinct().withColumn("_no", F.row_number().over(Window.orderBy("src")) - 1)
    number = number.select("src", F.floor(F.col("_no") / WIDTH).alias("_block"), (F.col("_no") % WIDTH).alias("_place"))
    lowers = staged(pairs.select(F.col("lower").alias("marker_id")).distinct(), "order-lowers")
    key = F.xxhash64 if hashes_differ(lowers.unionByName(direct.select("marker_id")).filter("marker_id is not null"), "marker_id") else F.col
    places = [f"_{i}" for i in range(WIDTH)]
    wide = direct.join(F.broadcast(number), "src").groupBy(key("marker_id").alias("upper"), "_block").agg(*[F.min(F.when(F.col("_place") == i, F.col("seen"))).alias(c) for i, c in enumerate(places)])
    pairs = pairs.filter("upper is not null").select(key("upper").alias("upper"), key("lower").alias("lower"))
    least = wide.hint("shuffle_hash").join(pairs, "upper").groupBy("lower", "_block").agg(*[F.min(c).alias(c) for c in places])
    named = least.join(lowers.select(key("marker_id").alias("lower"), "marker_id"), "lower")
    flat = named.select("marker_id", "_block", F.posexplode(F.array(*places)).alias("_place", "seen")).filter("seen is not null")
    return flat.join(F.broadcast(number), ["_block", "_place"]).select("marker_id", "src", "seen")


def explanations(items: DataFrame, all_reports: DataFrame, order: DataFrame | None = None, via: str = "coverage") -> DataFrame:
    """(marker_id, doc_id, src, dst): src had the marker, or one that contains it, before this document of dst.

    coverage: a document that holds a longer marker is itself a sighting of the shorter one, so the first sightings per
    marker suffice. order: first sightings lifted through a supplied order, for orders that coverage does not follow.
    all_pairs: every pair of related markers, each with itself too. The reports of one marker and outlet go as a class: a
    later report has a source in it just when the class's first one is earlier, so no pair of single reports is made.
    """
    if via == "coverage":
        return _explain(items, earliest(all_reports), "marker_id")
    if order is None:
        raise ValueError("an order over markers is needed")
    if via == "order":
        return _explain(items, lifted(all_reports, order), "marker_id")
    if via == "all_pairs":
        own = items.select(F.col("marker_id").alias("upper"), F.col("marker_id").alias("lower")).distinct()
        return _explain(items, _along(_directly(all_reports), order.select("upper", "lower").unionByName(own)), "marker_id")
    raise ValueError(via)


def time_only(items: DataFrame, all_reports: DataFrame, memes: DataFrame, unit: str = "meme") -> DataFrame:
    """Baseline: any earlier sighting of the same meme (or of the very same marker) explains a report."""
    if unit == "marker":
        return _explain(items, earliest(all_reports), "marker_id")
    return one_by_one(time_only_sets(items, all_reports, memes))


def time_only_sets(items: DataFrame, all_reports: DataFrame, memes: DataFrame) -> DataFrame:
    """Each marker takes over the sightings of its meme, so reports meet them by marker: a meme may hold most of all
    reports, and no task takes a whole one."""
    by_marker = earliest(all_reports).join(memes, "marker_id")
    first = by_marker.groupBy("meme_id", "src").agg(F.min("seen").alias("seen"))
    return _met(items, memes.join(_listed(first, "meme_id"), "meme_id").select("marker_id", "_src", "_seen"), "marker_id")


def first_per_outlet(rep: DataFrame, memes: DataFrame) -> DataFrame:
    """Coarser items: the first report of each meme at each outlet."""
    best = rep.join(memes, "marker_id").groupBy("meme_id", "outlet").agg(F.min(F.struct("pub_rank", "marker_id", "doc_id")).alias("f"))
    return best.select("f.marker_id", "f.doc_id", "outlet", "f.pub_rank")


def universe(expl: DataFrame) -> DataFrame:
    return expl.select("marker_id", "doc_id").distinct()


def self_only(items: DataFrame, all_reports: DataFrame, expl: DataFrame) -> DataFrame:
    """Items that only their own outlet's earlier documents explain; no edge can cover them."""
    own = earliest(all_reports).withColumnRenamed("src", "outlet")
    hit = items.join(own, ["marker_id", "outlet"]).filter("seen < pub_rank").select("marker_id", "doc_id")
    return hit.join(universe(expl), ["marker_id", "doc_id"], "left_anti")
