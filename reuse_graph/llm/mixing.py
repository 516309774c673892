"""Mixing sources to target weights: Sainte-Lague quotas of equal-token blocks, DataFrame functions only.

Sources share a token budget by weight. No target exceeds ``max_repeats`` times its source; what is cut off goes to
the others by weight again. Quotas are integers: ``n_blocks`` equal blocks go to the sources with the highest
quotients target/(2k-1). Every source is dealt into SHARDS shards by a seeded hash; its blocks go to its shards by
highest quotients of the shards' sizes, so each shard of each source has an integer quota of its own. A shard's
documents form a stream in seeded order, cut into blocks; the quota is met by whole passes over the shard and then by
consecutive blocks from a seeded first one, wrapping round. The same seed gives the same mix on any partitioning.

Sums and ranks over all sources come from range-partitioned tables, so sources may be as many as URL hosts. A document
knows from its lane (a hash range of the shard's stream) whether the chosen blocks hold it; only the two lanes in which
they begin and end, 1 in 128, are sorted. Plan rows (source, shard) are broadcast while they are at most
BROADCAST_PLAN, else joined by a shuffle that Spark may split: the rows that come out are the same.

Defined results: null text has size 0; a null source is a source of its own, last in order; a null id is an id; an empty
table gives an empty mix; a document of size 0 is never taken; repeated rows each count; rows with equal ids but other
texts are documents of their own. Columns of any names pass by in ``take`` and are dropped in ``mix``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import quoted, read_table, stage_table

WORD = r"[^\x20\x09-\x0D]+"
#: LANES is the range of three hex digits of a digest.
SHARDS, LANES = 16, 4096
#: Plan rows that may be broadcast; beyond it the join is a shuffle that Spark may split.
BROADCAST_PLAN = 400_000


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def first_words(text: Column, n: Column) -> Column:
    """The text up to the end of its n-th word (n > 0)."""
    pieces = F.split(text, r"(?<=[^\x20\x09-\x0D])(?=[\x20\x09-\x0D])")  # each piece ends with one word
    return F.array_join(F.slice(pieces, F.lit(1), n.cast("int")), "")


def in_order(df: DataFrame, keys: list[Column], sums: dict[str, str]) -> DataFrame:
    """Adds rank (from 0) and, for name -> column in sums, the column's sum over the rows before, in the order of unique
    keys. Ranges of keys are ranked apart and put together by their totals: one row a range."""
    parted = stage_table(df.repartitionByRange(*keys).withColumn("_range", F.spark_partition_id()), "mix-ranges")
    totals = parted.groupBy("_range").agg(F.count(F.lit(1)).alias("_n"), *[F.sum(c).alias(f"_{name}") for name, c in sums.items()])
    upto = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)  # one row a range
    before = lambda c, w: F.coalesce(F.sum(c).over(w), F.lit(0))
    totals = totals.select("_range", before("_n", upto).alias("_rank"), *[before(f"_{name}", upto).alias(f"_{name}") for name in sums])
    inside = Window.partitionBy("_range").orderBy(*keys).rowsBetween(Window.unboundedPreceding, -1)
    own = parted.withColumn("rank", F.row_number().over(Window.partitionBy("_range").orderBy(*keys)) - 1)
    for name, c in sums.items():
        own = own.withColumn(name, before(c, inside))
    own = own.join(F.broadcast(totals), "_range")
    return own.select(*df.columns, (F.col("rank") + F.col("_rank")).cast("long").alias("rank"), *[(F.col(name) + F.col(f"_{name}")).alias(name) for name in sums])


def source_weights(sizes: DataFrame, weights: tuple[int, ...]) -> DataFrame:
    """Weights repeat over the sources in order of code points, null last."""
    turn = (F.col("rank") % len(weights)).cast("int") + 1
    return in_order(sizes, [F.col("source").asc_nulls_last()], {}).withColumn("weight", F.element_at(F.array(*[F.lit(w) for w in weights]), turn)).drop("rank")


def capped_targets(sources: DataFrame, max_repeats: int) -> DataFrame:
    """(source, source_size, weight) -> plus target. Closed form of repeated re-sharing: sources are capped in order
    of size/weight; with the first j capped, the rest share what is left in proportion to weight."""
    live = sources.withColumn("capacity", (F.lit(max_repeats) * F.col("source_size")).cast("long"))
    keys = [(F.col("capacity") / F.col("weight")).asc(), F.col("source").asc_nulls_last()]
    live = stage_table(in_order(live, keys, {"cap_before": "capacity", "weight_before": "weight"}), "mix-capped")
    both = live.agg(F.sum("source_size").alias("size"), F.sum("weight").alias("weight")).first()
    total, weight = both["size"] or 0, both["weight"] or 0
    level = (F.lit(float(total)) - F.col("cap_before")) / (F.lit(float(weight)) - F.col("weight_before"))
    # The first source in this order whose capacity holds its share ends the capping; all before it are capped.
    open_at = live.withColumn("level", level).filter(F.col("capacity") >= F.col("level") * F.col("weight")).agg(F.min(F.struct("rank", "level")).alias("x")).first()["x"]
    shared = F.lit(False) if open_at is None else F.col("rank") >= open_at["rank"]
    target = F.when(shared, F.lit(None if open_at is None else open_at["level"]).cast("double") * F.col("weight")).otherwise(F.col("capacity").cast("double"))
    return live.select("source", "source_size", "weight", target.alias("target"))


def _seat_bounds(weight: Column, total: Column, n: Column, k: Column) -> tuple[Column, Column]:
    """Seats that are sure and seats that are possible: all quotients above one divisor win, none below another."""
    seats = lambda divisor: F.greatest(F.lit(0), F.floor((weight / divisor + 1) / 2)).cast("long")
    sure = F.when((total > 0) & (n > k / 2 + 1), seats(total / (2 * (n - k / 2)))).otherwise(F.lit(0))
    most = F.when((total > 0) & (weight > 0), seats(total / (2 * (n + k / 2 + 1))) + 1).otherwise(F.lit(0))
    return sure.cast("long"), most.cast("long")


def sainte_lague(targets: DataFrame, n_blocks: int) -> DataFrame:
    """Integer quotas (source, .., target, quota) that add up to n_blocks: the n_blocks highest quotients target/(2k-1).

    Only the few seats between the two bounds compete by rank.
    """
    one = targets.agg(F.sum("target").alias("total"), F.count(F.lit(1)).alias("k")).first()
    sure, most = _seat_bounds(F.col("target"), F.lit(float(one["total"] or 0)), F.lit(float(n_blocks)), F.lit(float(one["k"])))
    t = stage_table(targets.withColumn("_sure", sure).withColumn("_most", most), "mix-seats")
    open_seats = n_blocks - (t.agg(F.sum("_sure")).first()[0] or 0)
    seat = t.filter("_most > _sure").withColumn("_seat", F.explode(F.sequence(F.col("_sure") + 1, F.col("_most"))))
    seat = seat.select("source", "_seat", (F.col("target") / (2 * F.col("_seat") - 1)).alias("_quotient"))
    keys = [F.col("_quotient").desc(), F.col("source").asc_nulls_last(), F.col("_seat").asc()]
    won = in_order(seat, keys, {}).filter(F.col("rank") < open_seats).groupBy("source").agg(F.count(F.lit(1)).alias("_won"))
    joined = t.alias("t").join(won.alias("w"), F.col("t.source").eqNullSafe(F.col("w.source")), "left")
    kept = [F.col(f"t.{c}").alias(c) for c in targets.columns]
    return joined.select(*kept, (F.col("t._sure") + F.coalesce(F.col("w._won"), F.lit(0))).alias("quota"))


def shard_quotas(shards: DataFrame) -> DataFrame:
    """(source, shard, shard_size, quota, ..) -> plus blocks: the source's quota over its shards by highest quotients
    shard_size/(2k-1). A source has at most SHARDS rows here, so its windows are small."""
    own = Window.partitionBy("source")
    t = shards.withColumn("_total", F.sum("shard_size").over(own).cast("double")).withColumn("_k", F.sum(F.when(F.col("shard_size") > 0, 1).otherwise(0)).over(own).cast("double"))
    sure, most = _seat_bounds(F.col("shard_size").cast("double"), F.col("_total"), F.col("quota").cast("double"), F.col("_k"))
    t = t.withColumn("_sure", sure).withColumn("_most", most).withColumn("_open", F.col("quota") - F.sum("_sure").over(own))
    t = t.withColumn("_more", F.when(F.col("_most") > F.col("_sure"), F.sequence(F.col("_sure") + 1, F.col("_most"))))
    seat = t.withColumn("_seat", F.explode_outer("_more"))
    quotient = F.when(F.col("_seat").isNotNull(), F.col("shard_size") / (2 * F.col("_seat") - 1)).otherwise(F.lit(-1.0))
    ranked = seat.withColumn("_rank", F.row_number().over(own.orderBy(quotient.desc(), "shard", "_seat")))
    won = F.sum(F.when(F.col("_seat").isNotNull() & (F.col("_rank") <= F.col("_open")), 1).otherwise(0))
    blocks = (F.first("_sure") + won).cast("long").alias("blocks")
    rest = [F.first(c).alias(c) for c in shards.columns if c not in ("source", "shard")]
    return ranked.groupBy("source", "shard").agg(*rest, blocks)


def _drawn(seed: int, *values: Column) -> Column:
    """Hex digest of the seed and values, nulls told apart; SQL engines repeat it."""
    parts = [F.coalesce(F.concat(F.lit("="), v.cast("string")), F.lit("-")) for v in values]
    return F.md5(F.concat_ws("|", F.lit(str(seed)), *parts).cast("binary"))


def _number(digest: Column, start: int, n: int) -> Column:
    return F.conv(F.substring(digest, start, n), 16, 10).cast("long")


def _placed(docs: DataFrame, seed: int) -> DataFrame:
    """Adds _order (seeded, by id and text), _lane and _shard, from hex digits that do not overlap."""
    digest = _drawn(seed, F.col("doc_id"), F.col("text"))
    docs = docs.withColumn("_order", _number(digest, 1, 15)).withColumn("_lane", _number(digest, 16, 3).cast("int"))
    return docs.withColumn("_shard", F.floor(F.col("_lane") / (LANES // SHARDS)).cast("int"))


def _overlap(at: Column, size: Column, low: Column, high: Column) -> Column:
    return F.greatest(F.lit(0), F.least(at + size, high) - F.greatest(at, low))


def planned(slim: DataFrame, weights: tuple[int, ...] = (1, 2, 3), max_repeats: int = 3, seed: int = 17, finest: int = 2000) -> DataFrame:
    """slim (source, size, _lane, _shard) -> one row for each source and shard: what is taken of its stream.

    ``finest``: the smallest positive target is cut into about this many blocks, which bounds the rounding error.
    passes: whole takes of the shard. first, end: the chosen words begin at first and run to end, which may exceed
    shard_size and then goes on from 0. lane_in, lane_out (at_in, at_out): lanes in which they begin and end, and where
    these lanes begin.
    """
    lanes = slim.groupBy("source", "_shard", "_lane").agg(F.sum("size").alias("lane_size"))
    lanes = stage_table(lanes.withColumnRenamed("_shard", "shard"), "mix-lanes")
    shards = lanes.groupBy("source", "shard").agg(F.sum("lane_size").alias("shard_size"))
    sizes = stage_table(shards.groupBy("source").agg(F.sum("shard_size").alias("source_size")), "mix-sources")
    targets = stage_table(capped_targets(source_weights(sizes, weights), max_repeats), "mix-targets")
    both = targets.agg(F.min(F.when(F.col("target") > 0, F.col("target"))).alias("least"), F.sum("target").alias("total")).first()
    block = max(1, int((both["least"] or 0) // finest))
    quotas = sainte_lague(targets, int((both["total"] or 0) / block + 0.5)).withColumn("block", F.lit(block).cast("long"))
    q, h = quotas.alias("q"), shards.alias("h")
    per_shard = q.join(h, F.col("q.source").eqNullSafe(F.col("h.source"))).select("q.*", "h.shard", "h.shard_size")
    plan = shard_quotas(per_shard)
    words = F.least(F.col("blocks") * F.col("block"), F.col("shard_size") * max_repeats)
    plan = plan.withColumn("passes", F.when(F.col("shard_size") > 0, F.floor(words / F.col("shard_size"))).otherwise(F.lit(0)).cast("long"))
    n_blocks = F.greatest(F.lit(1), F.ceil(F.col("shard_size") / F.col("block")))
    plan = plan.withColumn("first", F.pmod(_number(_drawn(seed, F.col("source"), F.col("shard")), 1, 15), n_blocks) * F.col("block"))
    plan = plan.withColumn("end", (F.col("first") + words - F.col("passes") * F.col("shard_size")).cast("long"))
    plan = plan.withColumn("last", F.when(F.col("end") > F.col("shard_size"), F.col("end") - F.col("shard_size")).otherwise(F.col("end")))
    run = Window.partitionBy("source", "shard").orderBy("_lane").rowsBetween(Window.unboundedPreceding, -1)  # at most LANES / SHARDS rows
    lanes = lanes.withColumn("before", F.coalesce(F.sum("lane_size").over(run), F.lit(0)))
    p, e = plan.alias("p"), lanes.alias("e")
    met = p.join(e, F.col("p.source").eqNullSafe(F.col("e.source")) & (F.col("p.shard") == F.col("e.shard"))).select("p.*", "e._lane", "e.before", (F.col("e.before") + F.col("e.lane_size")).alias("after"))
    begins = (F.col("before") <= F.col("first")) & (F.col("first") < F.col("after"))
    ends = (F.col("before") < F.col("last")) & (F.col("last") <= F.col("after"))
    pick = lambda test, col, name: F.coalesce(F.min(F.when(test, F.col(col))), F.lit(-1)).alias(name)
    rest = [F.first(c).alias(c) for c in plan.columns if c not in ("source", "shard")]
    plan = met.groupBy("source", "shard").agg(*rest, pick(begins, "_lane", "lane_in"), pick(begins, "before", "at_in"), pick(ends, "_lane", "lane_out"), pick(ends, "before", "at_out"))
    return stage_table(plan, "mix-plan")


def _taken(rows: DataFrame, plan: DataFrame, source: str, size: Column) -> DataFrame:
    """Adds size, the plan's columns and taken to rows that carry _order, _lane and _shard."""
    if plan.count() <= BROADCAST_PLAN:
        plan = F.broadcast(plan)
    d, p = rows.alias("d"), plan.alias("p")
    met = d.join(p, F.col(f"d.{source}").eqNullSafe(F.col("p.source")) & (F.col("d._shard") == F.col("p.shard")))
    carried = ["source_size", "target", "quota", "block", "blocks", "passes", "first", "end", "last", "shard_size", "lane_in", "at_in", "lane_out", "at_out"]
    met = met.select("d.*", *[F.col(f"p.{c}").alias(f"_{c}") for c in carried])
    none, wraps = F.col("_first") == F.col("_end"), F.col("_end") > F.col("_shard_size")
    edge = ~none & ((F.col("_lane") == F.col("_lane_in")) | (F.col("_lane") == F.col("_lane_out")))
    between = F.when(wraps, (F.col("_lane") > F.col("_lane_in")) | (F.col("_lane") < F.col("_lane_out"))).otherwise((F.col("_lane") > F.col("_lane_in")) & (F.col("_lane") < F.col("_lane_out")))
    whole = met.filter(~edge).withColumn("_size", size).withColumn("_extra", F.when(~none & between, F.col("_size")).otherwise(F.lit(0)))
    cut = met.filter(edge).withColumn("_size", size)
    stream = Window.partitionBy(source, "_lane").orderBy("_order").rowsBetween(Window.unboundedPreceding, -1)
    lane_at = F.when(F.col("_lane") == F.col("_lane_in"), F.col("_at_in")).otherwise(F.col("_at_out"))
    cut = cut.withColumn("_at", lane_at + F.coalesce(F.sum("_size").over(stream), F.lit(0)))
    straight = _overlap(F.col("_at"), F.col("_size"), F.col("_first"), F.least(F.col("_end"), F.col("_shard_size")))
    round_again = _overlap(F.col("_at"), F.col("_size"), F.lit(0), F.when(wraps, F.col("_last")).otherwise(F.lit(0)))
    cut = cut.withColumn("_extra", straight + round_again).drop("_at")
    return whole.unionByName(cut).withColumn("_taken", (F.col("_passes") * F.col("_size") + F.col("_extra")).cast("long"))


def mix(docs: DataFrame, **settings) -> DataFrame:
    """(doc_id, text, source, ..) -> (doc_id, size, source, source_size, target, quota, block, taken)."""
    slim = _placed(docs.select("doc_id", "text", "source"), settings.get("seed", 17)).select("doc_id", "source", word_count(F.col("text")).alias("size"), "_order", "_lane", "_shard")
    slim = stage_table(slim, "mix-sizes")
    out = _taken(slim, planned(slim, **settings), "source", F.col("size"))
    return out.select("doc_id", "size", "source", *[F.col(f"_{c}").cast(t).alias(c) for c, t in (("source_size", "long"), ("target", "double"), ("quota", "long"), ("block", "long"), ("taken", "long"))])


def take(docs: DataFrame, **settings) -> DataFrame:
    """The mix itself, in the columns of docs: a document comes as often as whole takes ask and once more cut to the
    words of a last, partial take. Rows carry their texts through the scan, so no join leads back to them."""
    names = docs.columns
    slim = _placed(docs.select("doc_id", "text", "source"), settings.get("seed", 17)).select("source", word_count(F.col("text")).alias("size"), "_order", "_lane", "_shard")
    plan = planned(stage_table(slim, "mix-sizes"), **settings)
    inner = [f"c{i}" for i in range(len(names))]
    source, text = inner[names.index("source")], inner[names.index("text")]
    held = docs.select(*[c.alias(n) for c, n in zip(quoted(names), inner, strict=True)], *[F.col(c) for c in ("doc_id", "text")])
    held = _placed(held, settings.get("seed", 17)).drop("doc_id", "text")
    rows = _taken(held, plan, source, word_count(F.col(text))).filter("_taken > 0")
    rows = rows.withColumn("_copy", F.explode(F.sequence(F.lit(1).cast("long"), F.ceil(F.col("_taken") / F.col("_size")))))
    rows = rows.withColumn("_words", F.least(F.col("_size"), F.col("_taken") - (F.col("_copy") - 1) * F.col("_size")))
    rows = rows.withColumn(text, F.when(F.col("_words") < F.col("_size"), first_words(F.col(text), F.col("_words"))).otherwise(F.col(text)))
    return rows.select(*[F.col(i).alias(n) for i, n in zip(inner, names, strict=True)])


def op9_source_mix(spark, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    return mix(docs).select("doc_id", "size", "source_size", "target", "taken")


#: Quotas from all quotients in one ranking and positions from one running sum a shard: no bounds, ranges or lanes.
ORACLE_SQL = r"""WITH d AS (SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
    md5('17|' || coalesce('=' || doc_id, '-') || '|' || coalesce('=' || text, '-')) AS h FROM documents),
p AS (SELECT doc_id, source, size, ('0x' || substr(h, 16, 3))::BIGINT AS lane, ('0x' || substr(h, 1, 15))::BIGINT AS ord FROM d),
s AS (SELECT source, sum(size)::BIGINT AS n, 3 * sum(size)::BIGINT AS cap, (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS w FROM p GROUP BY source),
c AS (SELECT *, row_number() OVER o AS rank, ((sum(n) OVER ())::DOUBLE - coalesce(sum(cap) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::DOUBLE)
    / ((sum(w) OVER ())::DOUBLE - coalesce(sum(w) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::DOUBLE) AS level FROM s WINDOW o AS (ORDER BY cap / w, source NULLS LAST)),
f AS (SELECT min(rank) AS first_open, arg_min(level, rank) AS level FROM c WHERE cap >= level * w),
t AS (SELECT c.source, n, CASE WHEN rank >= f.first_open THEN f.level * w ELSE cap::DOUBLE END AS target FROM c, f),
b AS (SELECT sum(target) AS total, count(*) AS k, greatest(1, floor(coalesce(min(target) FILTER (target > 0), 0) / 2000))::BIGINT AS block FROM t),
q AS (SELECT source, count(*) AS quota FROM (SELECT source, row_number() OVER (ORDER BY target / (2 * seat - 1) DESC, source NULLS LAST, seat) AS r
    FROM (SELECT source, target, unnest(range(1, (total / block * target / total)::BIGINT + k + 3)) AS seat FROM t, b WHERE target > 0)), b WHERE r <= floor(total / block + 0.5) GROUP BY source),
h AS (SELECT source, lane // 256 AS shard, sum(size)::BIGINT AS n FROM p GROUP BY ALL),
j AS (SELECT h.source, shard, h.n, q.quota, sum(h.n) OVER (PARTITION BY h.source) AS total FROM h JOIN q ON h.source IS NOT DISTINCT FROM q.source WHERE h.n > 0),
k AS (SELECT source, shard, count(*) AS blocks FROM (SELECT source, shard, quota, row_number() OVER (PARTITION BY source ORDER BY n / (2 * seat - 1) DESC, shard, seat) AS r
    FROM (SELECT *, unnest(range(1, (quota * n / total)::BIGINT + 20)) AS seat FROM j)) WHERE r <= quota GROUP BY ALL),
g AS (SELECT j.source, j.shard, j.n, least(coalesce(k.blocks, 0) * block, 3 * j.n) AS words,
    ('0x' || substr(md5('17|' || coalesce('=' || j.source, '-') || '|=' || j.shard), 1, 15))::BIGINT % ceil(j.n / block)::BIGINT * block AS start
    FROM j LEFT JOIN k ON j.source IS NOT DISTINCT FROM k.source AND j.shard = k.shard, b),
e AS (SELECT *, coalesce(sum(size) OVER (PARTITION BY source, lane // 256 ORDER BY lane, ord ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS pos FROM p),
x AS (SELECT e.*, g.n, words // n AS passes, start, start + words % n AS stop FROM e LEFT JOIN g ON e.source IS NOT DISTINCT FROM g.source AND e.lane // 256 = g.shard)
SELECT doc_id, size, t.n AS source_size, target, coalesce(passes * size + greatest(0, least(pos + size, stop, x.n) - greatest(pos, start)) + greatest(0, least(pos + size, stop - x.n) - pos), 0)::BIGINT AS taken
FROM x JOIN t ON x.source IS NOT DISTINCT FROM t.source"""
