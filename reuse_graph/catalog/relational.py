"""Surrounding operators: joins, aggregates, windows, sets, strings, dates, arrays, JSON, user functions, sampling."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import words as W
from ..sources import files
from ..sources.corpus import table

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return keep


def both(name: str, sql: str, duck: str | None = None) -> None:
    """A query whose SQL both engines run, over temporary views of the tables it names."""

    def run(spark, sf):
        for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "labels", "conversations"):
            if t in sql:
                table(spark, sf, t).createOrReplaceTempView(t)
        return spark.sql(sql)

    run.__name__ = name
    QUERIES[name], SQL[name] = run, duck or sql


both("filter_predicates", "SELECT o_orderkey FROM orders WHERE o_totalprice BETWEEN 1000 AND 200000 AND o_orderpriority LIKE '1%' AND o_orderstatus IN ('F', 'O')")
both("join_semi_anti", "SELECT c_custkey, 'active' AS kind FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey) UNION ALL SELECT c_custkey, 'idle' FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
both("join_outer", "SELECT n_name, count(s_suppkey) AS suppliers FROM nation LEFT JOIN supplier ON n_nationkey = s_nationkey GROUP BY n_name")
both("join_full", "SELECT coalesce(a.k, b.k) AS k, coalesce(a.n, 0) AS customers, coalesce(b.n, 0) AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY c_nationkey) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY s_nationkey) b ON a.k = b.k")
both("aggregate_filtered", "SELECT o_orderstatus, count(*) FILTER (WHERE o_totalprice > 100000) AS large, count(DISTINCT o_custkey) AS customers, min(o_orderdate) AS first_day, round(avg(o_totalprice), 2) AS mean_price FROM orders GROUP BY o_orderstatus HAVING count(*) > 1")
both("grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
both("rollup_groups", "SELECT lang, source, count(*) AS n FROM documents GROUP BY ROLLUP (lang, source)")
both("cube_groups", "SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)")
both("window_ranks", "SELECT o_orderkey, rank() OVER w AS r, dense_rank() OVER w AS dr, ntile(4) OVER w AS q, coalesce(lag(o_orderkey) OVER w, 0) AS before FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)", "SELECT o_orderkey, rank() OVER w AS r, dense_rank() OVER w AS dr, ntile(4) OVER w AS q, coalesce(lag(o_orderkey) OVER w, 0) AS before FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
both("window_running", "SELECT doc_id, sum(n_chars) OVER (PARTITION BY source ORDER BY doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS chars FROM documents", "SELECT doc_id, (sum(n_chars) OVER (PARTITION BY source ORDER BY doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW))::BIGINT AS chars FROM documents")
both("top_k_per_group", "SELECT source, doc_id FROM (SELECT source, doc_id, row_number() OVER (PARTITION BY source ORDER BY n_chars DESC, doc_id) AS r FROM documents) t WHERE r <= 3")
both("set_operations", "(SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier) UNION ALL (SELECT n_nationkey FROM nation EXCEPT SELECT s_nationkey FROM supplier)")
both("string_functions", "SELECT doc_id, lower(substr(text, 1, 5)) AS head, length(trim(text)) AS n, md5(text) AS digest, levenshtein(source, 'src10') AS dist FROM documents")
both("date_functions", "SELECT date_trunc('month', o_orderdate) AS month, count(*) AS n, max(year(o_orderdate)) AS y FROM orders GROUP BY 1", "SELECT date_trunc('month', o_orderdate)::TIMESTAMP AS month, count(*) AS n, max(year(o_orderdate))::INT AS y FROM orders GROUP BY 1")
both("math_functions", "SELECT p_partkey, floor(p_retailprice) AS lo, ceil(p_retailprice) AS hi, round(sqrt(p_size), 6) AS s, greatest(p_size, 10) AS g FROM part", "SELECT p_partkey, floor(p_retailprice)::BIGINT AS lo, ceil(p_retailprice)::BIGINT AS hi, round(sqrt(p_size), 6) AS s, greatest(p_size, 10) AS g FROM part")
both("recursive_sequence", "WITH RECURSIVE t(flag, n, most) AS (SELECT l_returnflag, 1, CAST(floor(max(l_quantity)) AS INT) FROM lineitem GROUP BY l_returnflag UNION ALL SELECT flag, n + 1, most FROM t WHERE n < most) SELECT flag, n FROM t")


both("window_shares", "SELECT o_orderkey, percent_rank() OVER w AS pr, cume_dist() OVER w AS cd, coalesce(nth_value(o_orderkey, 2) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING), 0) AS second FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
both("window_time_range", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY datediff(o_orderdate, DATE '1970-01-01') RANGE BETWEEN 90 PRECEDING AND CURRENT ROW) AS recent FROM orders", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY datediff('day', DATE '1970-01-01', o_orderdate::DATE) RANGE BETWEEN 90 PRECEDING AND CURRENT ROW) AS recent FROM orders")
both("aggregate_spread", "SELECT l_returnflag, percentile(l_quantity, 0.5) AS median, round(stddev(l_quantity), 9) AS sd, min_by(l_orderkey, struct(l_extendedprice, l_orderkey)) AS cheapest, max_by(l_orderkey, struct(l_extendedprice, l_orderkey)) AS dearest, bool_or(l_tax > 0.07) AS any_taxed, bool_and(l_quantity > 0) AS all_positive, bit_or(l_linenumber) AS lines FROM lineitem GROUP BY l_returnflag", "SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS median, round(stddev(l_quantity), 9) AS sd, arg_min(l_orderkey, {'a': l_extendedprice, 'b': l_orderkey}) AS cheapest, arg_max(l_orderkey, {'a': l_extendedprice, 'b': l_orderkey}) AS dearest, bool_or(l_tax > 0.07) AS any_taxed, bool_and(l_quantity > 0) AS all_positive, bit_or(l_linenumber) AS lines FROM lineitem GROUP BY l_returnflag")
both("histogram_buckets", "SELECT width_bucket(o_totalprice, 0, 500000, 20) AS bucket, count(*) AS n FROM orders GROUP BY 1", "SELECT CASE WHEN o_totalprice < 0 THEN 0 WHEN o_totalprice >= 500000 THEN 21 ELSE floor(o_totalprice / 25000)::BIGINT + 1 END AS bucket, count(*) AS n FROM orders GROUP BY 1")
both("unpivot_columns", "SELECT s_suppkey, what, v FROM supplier UNPIVOT (v FOR what IN (s_acctbal AS balance, rate AS rate))".replace("FROM supplier", "FROM (SELECT s_suppkey, s_acctbal, CAST(s_nationkey AS DOUBLE) AS rate FROM supplier)"), "SELECT s_suppkey, 'balance' AS what, s_acctbal AS v FROM supplier UNION ALL SELECT s_suppkey, 'rate', s_nationkey::DOUBLE FROM supplier")
both("lateral_join", "SELECT n_name, t.c_custkey, t.c_acctbal FROM nation, LATERAL (SELECT c_custkey, c_acctbal FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2) t")
both("null_safe_join", "SELECT a.k AS k, count(*) AS n FROM (SELECT nullif(c_nationkey, 3) AS k FROM customer) a JOIN (SELECT DISTINCT nullif(s_nationkey, 3) AS k FROM supplier) b ON a.k <=> b.k GROUP BY a.k".replace("SELECT a.k AS k,", "SELECT coalesce(a.k, -1) AS k,"), "SELECT coalesce(a.k, -1) AS k, count(*) AS n FROM (SELECT nullif(c_nationkey, 3) AS k FROM customer) a JOIN (SELECT DISTINCT nullif(s_nationkey, 3) AS k FROM supplier) b ON a.k IS NOT DISTINCT FROM b.k GROUP BY a.k")
both("cross_join_small", "SELECT r_name, n_name FROM region CROSS JOIN nation WHERE n_regionkey <> r_regionkey")
both("bag_operations", "(SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier) UNION ALL (SELECT c_nationkey FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier)")
both("date_parts", "SELECT o_orderkey, dayofweek(o_orderdate) AS dow, quarter(o_orderdate) AS q, datediff(o_orderdate, DATE '1992-01-01') AS days, o_orderdate + INTERVAL 1 MONTH AS next_month, date_format(o_orderdate, 'yyyy-MM') AS ym FROM orders", "SELECT o_orderkey, (dayofweek(o_orderdate) + 1)::INT AS dow, quarter(o_orderdate)::INT AS q, datediff('day', DATE '1992-01-01', o_orderdate::DATE)::INT AS days, o_orderdate + INTERVAL 1 MONTH AS next_month, strftime(o_orderdate, '%Y-%m') AS ym FROM orders")
both("string_patterns", "SELECT doc_id, regexp_count(text, '[0-9]+') AS numbers, instr(text, 'the') AS at_the, translate(lang, 'en', 'EN') AS up, concat_ws('-', lang, source) AS tag, substring_index(source, 'c', -1) AS number FROM documents", "SELECT doc_id, len(regexp_extract_all(text, '[0-9]+'))::INT AS numbers, instr(text, 'the')::INT AS at_the, translate(lang, 'en', 'EN') AS up, concat_ws('-', lang, source) AS tag, split_part(source, 'c', -1) AS number FROM documents")


@query("SELECT user_id, event_type, n, share FROM (SELECT user_id, event_type, count(*) AS n, round(count(*) * 1.0 / sum(count(*)) OVER (PARTITION BY user_id), 9) AS share FROM events GROUP BY user_id, event_type)")
def map_functions(spark, sf):
    """Counts by type as one map a user, its values turned into shares, and the map taken apart again."""
    counts = table(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    held = counts.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    total = F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, b: a + b)
    shares = held.withColumn("t", total).withColumn("s", F.transform_values("m", lambda k, v: F.round(v / F.col("t"), 9)))
    rows = shares.select("user_id", "m", "s", F.explode(F.map_keys(F.map_filter("m", lambda k, v: v > 0))).alias("event_type"))
    return rows.select("user_id", "event_type", F.col("m")[F.col("event_type")].alias("n"), F.col("s")[F.col("event_type")].alias("share"))


@query("SELECT a.user_id, a.event_id AS error_id, (SELECT count(*) FROM events b WHERE b.user_id = a.user_id AND b.event_type = 'click' AND b.ts < a.ts) AS clicks_before FROM events a WHERE a.event_type = 'error'")
def cogrouped_map(spark, sf):
    """Errors and clicks of one user meet in one function call: both sides sorted once, no pairs."""
    ev = table(spark, sf, "events").select("user_id", "event_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))

    def count(errors: pd.DataFrame, clicks: pd.DataFrame) -> pd.DataFrame:
        before = np.searchsorted(np.sort(clicks["t"].to_numpy()), errors["t"].to_numpy(), side="left")
        return pd.DataFrame({"user_id": errors["user_id"], "error_id": errors["event_id"], "clicks_before": before})

    kind = lambda k: ev.filter(F.col("event_type") == k).groupBy("user_id")
    return kind("error").cogroup(kind("click")).applyInPandas(count, "user_id long, error_id long, clicks_before long")


@query("SELECT lang, true AS near FROM (SELECT DISTINCT lang FROM documents)")
def approximate_counts(spark, sf):
    """Distinct sources by language from a sketch, held against the exact number: within five standard errors."""
    seen = table(spark, sf, "documents").groupBy("lang").agg(F.approx_count_distinct("text", 0.02).alias("a"), F.count_distinct("text").alias("n"))
    return seen.select("lang", (F.abs(F.col("a") - F.col("n")) <= F.greatest(F.lit(1.0), 0.1 * F.col("n"))).alias("near"))


@query("SELECT 'sample' AS kind, true AS within UNION ALL SELECT 'sampleBy', true")
def random_samples(spark, sf):
    """Seeded samples: every row at most once, and as many as asked for within six standard deviations."""
    li = table(spark, sf, "lineitem")
    n = li.count()
    flags = {r["l_returnflag"]: r["count"] for r in li.groupBy("l_returnflag").count().collect()}
    keep = {k: 0.1 * (i + 1) for i, k in enumerate(sorted(flags))}
    near = lambda got, p, m: (F.abs(got - p * m) <= 6 * (m * p * (1 - p)) ** 0.5).alias("within")
    one = li.sample(0.2, seed=5).agg(F.count(F.lit(1)).alias("k")).select(F.lit("sample").alias("kind"), near(F.col("k"), 0.2, n))
    two = li.sampleBy("l_returnflag", keep, seed=5).groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("k"))
    ok = two.withColumn("p", F.element_at(F.create_map(*[F.lit(x) for kv in keep.items() for x in kv]), F.col("l_returnflag"))).withColumn("m", F.element_at(F.create_map(*[F.lit(x) for kv in flags.items() for x in kv]), F.col("l_returnflag")))
    ok = ok.agg(F.bool_and(F.abs(F.col("k") - F.col("p") * F.col("m")) <= 6 * F.sqrt(F.col("m") * F.col("p") * (1 - F.col("p")))).alias("within"))
    return one.unionByName(ok.select(F.lit("sampleBy").alias("kind"), "within"))


_DOCS = "SELECT doc_id, lang, source, md5(text) AS digest FROM documents"


def _digests(df):
    return df.select(F.col("doc_id").cast("long").alias("doc_id"), "lang", "source", F.md5("text").alias("digest"))


@query(_DOCS)
def sink_json(spark, sf):
    return _digests(files.through(table(spark, sf, "documents"), "json"))


@query(_DOCS)
def sink_csv(spark, sf):
    return _digests(files.through(table(spark, sf, "documents"), "csv"))


@query("SELECT doc_id, text FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS text FROM documents WHERE lang = 'en') WHERE text <> ''")
def sink_text(spark, sf):
    """One line of text a row, the id in the folder's name."""
    docs = table(spark, sf, "documents").filter("lang = 'en'").select((F.col("doc_id") % 4).alias("part"), F.explode(F.split("text", "\n")).alias("line"), "doc_id").filter("line <> ''")
    back = files.through(docs.select(F.concat_ws("\t", F.col("doc_id").cast("string"), "line").alias("value"), "part"), "text", by=["part"])
    return back.select(F.substring_index("value", "\t", 1).cast("long").alias("doc_id"), F.expr("substring(value, instr(value, '\t') + 1)").alias("text"))


@query("SELECT doc_id, lang, source, md5(text) AS digest FROM documents WHERE lang = 'de' AND source = 'src3'")
def sink_partitioned(spark, sf):
    """Parquet in folders by language and source; a filter on both reads one folder."""
    back = files.through(table(spark, sf, "documents"), "parquet", by=["lang", "source"])
    return _digests(back.filter("lang = 'de' and source = 'src3'"))


@query("SELECT o_orderkey, count(*) AS lines FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")
def sink_bucketed(spark, sf):
    """Two tables bucketed and sorted by their join key: the join needs no shuffle."""
    a = files.bucketed(table(spark, sf, "orders").select("o_orderkey"), "orders", "o_orderkey", 8)
    b = files.bucketed(table(spark, sf, "lineitem").select("l_orderkey"), "lines", "l_orderkey", 8)
    return a.join(b.hint("merge"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("lines"))


@query("SELECT doc_id, 'n' || (doc_id % 5) AS outlet, 12 AS n_words, lang FROM documents")
def source_generator(spark, sf):
    """For every document a made one from a data source written in Python, which goes as far as the ids do."""
    files.register(spark)
    real = table(spark, sf, "documents").select("doc_id", "lang")
    rows = real.agg(F.coalesce(F.max("doc_id") + 1, F.lit(0))).first()[0]
    docs = spark.read.format("made_corpus").option("rows", rows).option("outlets", 5).option("words", 12).option("partitions", rows // 10_000 + 4).load()
    return docs.join(real, "doc_id").select("doc_id", "outlet", F.size("words").alias("n_words"), "lang")


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def json_fields(spark, sf):
    return table(spark, sf, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@query("PIVOT (SELECT source, lang FROM documents) ON lang IN ('de', 'en', 'es', 'fr') USING count(*) GROUP BY source")
def pivot_matrix(spark, sf):
    return table(spark, sf, "documents").groupBy("source").pivot("lang", ["de", "en", "es", "fr"]).agg(F.count(F.lit(1))).na.fill(0)


@query("SELECT a.event_id, b.event_id AS prior FROM events a ASOF JOIN events b ON a.user_id = b.user_id AND a.ts > b.ts")
def as_of_join(spark, sf):
    """Latest earlier row of the same user: one sort per user, no range join."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return table(spark, sf, "events").select("event_id", F.last("event_id", ignorenulls=True).over(w).alias("prior")).filter("prior is not null")


@query("SELECT a.event_id AS first_id, count(*) AS later FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR GROUP BY 1")
def interval_join(spark, sf):
    """Range join by time cells: a row meets its own and the next cell only."""
    e = table(spark, sf, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    hour = 3_600_000_000
    a = e.select(F.col("event_id").alias("first_id"), "user_id", F.col("t").alias("t1"), F.explode(F.array(F.floor(F.col("t") / hour), F.floor(F.col("t") / hour) + 1)).alias("cell"))
    b = e.select("user_id", F.col("t").alias("t2"), F.floor(F.col("t") / hour).alias("cell"))
    return a.join(b, ["user_id", "cell"]).filter((F.col("t2") > F.col("t1")) & (F.col("t2") <= F.col("t1") + hour)).groupBy("first_id").agg(F.count(F.lit(1)).alias("later"))


_T = "list_filter(regexp_split_to_array(text, '[ \t\r\n]+'), lambda w: w <> '')"


@query(f"WITH t AS (SELECT doc_id, {_T} AS w FROM documents) SELECT doc_id, len(list_distinct(w)) AS distinct_words, w[1] AS first_word, list_contains(w, 'the') AS has_the FROM t")
def array_functions(spark, sf):
    w = W.tokenize(F.col("text"))
    return table(spark, sf, "documents").select("doc_id", F.size(F.array_distinct(w)).cast("long").alias("distinct_words"), F.try_element_at(w, F.lit(1)).alias("first_word"), F.array_contains(w, "the").alias("has_the"))


@query(f"WITH t AS (SELECT doc_id, {_T} AS w FROM documents) SELECT a.doc_id, (SELECT count(*) FROM range(1, least(len(a.w), len(b.w)) + 1) r(i) WHERE a.w[1:i] = b.w[1:i]) AS shared FROM t a JOIN t b ON b.doc_id = a.doc_id + 1")
def common_prefixes(spark, sf):
    t = table(spark, sf, "documents").select("doc_id", W.tokenize(F.col("text")).alias("w"))
    nxt = t.select((F.col("doc_id") - 1).alias("doc_id"), F.col("w").alias("v"))
    return t.join(nxt, "doc_id").select("doc_id", W.common_prefix_length(F.col("w"), F.col("v")).alias("shared"))


@query(f"WITH t AS (SELECT source, unnest({_T}) AS w FROM documents), c AS (SELECT source, w, count(*) AS n FROM t GROUP BY ALL), p AS (SELECT source, n * 1.0 / sum(n) OVER (PARTITION BY source) AS p FROM c) SELECT source, round(-sum(p * ln(p)), 6) AS entropy FROM p GROUP BY source")
def python_aggregate(spark, sf):
    """Entropy of the words of each outlet: a grouped-aggregate function over counts of counts, so that no group is
    larger than the number of different frequencies."""

    @F.pandas_udf("double")
    def entropy(n: pd.Series, times: pd.Series) -> float:
        p = n / float((n * times).sum())
        return round(float(-(times * p * np.log(p)).sum()), 6)

    words = table(spark, sf, "documents").select("source", F.explode(W.tokenize(F.col("text"))).alias("w"))
    counts = words.groupBy("source", "w").agg(F.count(F.lit(1)).alias("n")).groupBy("source", "n").agg(F.count(F.lit(1)).alias("times"))
    return counts.groupBy("source").agg(entropy("n", "times").alias("entropy"))


@query(f"WITH t AS (SELECT doc_id, {_T} AS w FROM documents) SELECT doc_id, coalesce(list_max(list_transform(w, lambda x: len(x))), 0)::INT AS longest FROM t")
def arrow_scalar_function(spark, sf):
    """A scalar function over Arrow arrays, without rows in Python."""

    @F.arrow_udf("int")
    def longest(words: pa.Array) -> pa.Array:
        parent = pc.list_parent_indices(words)
        flat = pa.table({"at": parent, "n": pc.utf8_length(pc.list_flatten(words))}).group_by("at").aggregate([("n", "max")])
        out = np.zeros(len(words), dtype=np.int32)
        out[flat["at"].to_numpy()] = flat["n_max"].to_numpy()
        return pa.array(out)

    return table(spark, sf, "documents").select("doc_id", longest(W.tokenize(F.col("text"))).alias("longest"))


@query(f"WITH t AS (SELECT item_id, {_T} AS w FROM benchmark) SELECT item_id, count(*) AS grams FROM (SELECT item_id, unnest(range(1, len(w) - 1)) AS i FROM t WHERE len(w) >= 3) GROUP BY item_id")
def python_table_function(spark, sf):
    @F.udtf(returnType="gram string")
    class Grams:
        def eval(self, words: list, n: int):
            for i in range(len(words or []) - n + 1):
                yield (" ".join(words[i : i + n]),)

    spark.udtf.register("word_grams", Grams)
    table(spark, sf, "benchmark").select("item_id", W.tokenize(F.col("text")).alias("w")).createOrReplaceTempView("passages")
    return spark.sql("SELECT item_id, count(*) AS grams FROM passages, LATERAL word_grams(w, 3) GROUP BY item_id")


@query("SELECT doc_id FROM documents WHERE ('0x' || substr(md5('3|keep|' || doc_id), 1, 8))::BIGINT / 4294967296.0 < 0.25")
def seeded_sample(spark, sf):
    return table(spark, sf, "documents").filter(W.draw(3, "keep", F.col("doc_id")) < 0.25).select("doc_id")
