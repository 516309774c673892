"""Experiments: synthetic networks with known truth, stability against chance, other sources and other infections."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import candidates as C
from ..operators import cover as V
from ..operators import metrics as Q
from ..operators import synth as Y
from ..plans import network as N
from ..sources import corpus as K
from ..stages import staged
from . import sql as X
from .methods import PAGE_HOST, PAGE_TEXT

QUERIES: dict = {}
SQL: dict[str, str] = {}
#: Nodes and infections of the synth_* tables, which their SQL repeats; least marker length of all synthetic runs.
NODES, INFECTIONS, SYNTH_WORDS = 40, 25, 10
#: Nodes of the experiments' networks, infections by graph kind, random networks by model, node counts of the timings.
FULL_NODES, FULL_INFECTIONS, REPEATS, TIMED_NODES = 500, {"er": 300, "scale_free": 1200}, 1000, (100, 300, 1000, 3000)
BATCHES = 4
_HELD: dict[tuple, tuple] = {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return keep


def made(spark, kind: str, n: int, m: int, seed: int = 1) -> tuple[DataFrame, DataFrame]:
    """(true edges, documents) of a synthetic run."""
    edges = staged(Y.er_edges(spark, n, 1.0, seed) if kind == "er" else Y.scale_free_edges(spark, n, seed=seed), "truth")
    return edges, staged(Y.documents(Y.infections(edges, n, m, seed=seed), seed=seed), "synthetic")


def synthetic(spark, kind: str = "er", n: int = FULL_NODES, m: int | None = None, seed: int = 1, min_words: int = SYNTH_WORDS) -> tuple[DataFrame, N.Evidence]:
    """True edges and stage tables of one synthetic run, which is the same for every input folder."""
    m = FULL_INFECTIONS[kind] if m is None else m
    key = (spark.sparkContext.applicationId, kind, n, m, seed, min_words)
    if key not in _HELD:
        edges, docs = made(spark, kind, n, m, seed)
        _HELD[key] = Y.truth(edges), N.gather(docs.select("doc_id", "outlet", "pub_rank", "words"), min_words)
    return _HELD[key]


def accuracy(spark, kind: str, evidence: str, items: str = "report", **more) -> DataFrame:
    true, e = synthetic(spark, kind, **more)
    net = staged(V.greedy_cover(N.explain_sets(e, evidence, items=items)), "net")
    return Q.pr_curve(net, true)


SMALL = {"n": NODES, "m": INFECTIONS}
_ER, _SCALE_FREE = [X.er_edges(NODES)], X.scale_free_edges(NODES)
_SPREAD = X.infections(NODES, INFECTIONS)


_KEYS = "nodes AS (SELECT DISTINCT json_extract_string(props, '$.k')::BIGINT AS i FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL)"


@query(X.query([_KEYS], f"SELECT a.i AS src, b.i AS dst FROM nodes a, nodes b WHERE a.i <> b.i AND {X.draw(1, 'edge', 'a.i', 'b.i')} < 1.0 / ((SELECT count(*) FROM nodes) - 1)"))
def synth_er_edges(spark, sf):
    """A random graph over the event properties in use."""
    keys = K.table(spark, sf, "events").select(F.get_json_object("props", "$.k").cast("long").alias("id")).filter("id is not null")
    nodes = staged(keys.distinct(), "nodes")
    return Y.er_edges_over(nodes, nodes.count(), 1.0, 1)


@query(X.query(_SCALE_FREE, "SELECT src, dst FROM edges"))
def synth_scale_free_edges(spark, sf):
    return Y.scale_free_edges(spark, NODES, seed=1)


@query(X.query(X.scale_free_edges(3000), "SELECT src, dst FROM edges"))
def synth_scale_free_3000(spark, sf):
    return Y.scale_free_edges(spark, 3000, seed=1)


@query(X.query([*_ER, *_SPREAD], "SELECT infection, outlet FROM spread WHERE step = 0"))
def synth_infection_starts(spark, sf):
    return Y.infections(Y.er_edges(spark, NODES, 1.0, 1), NODES, INFECTIONS).filter("step = 0").select("infection", "outlet")


@query(X.query([*_ER, *_SPREAD], "SELECT infection, outlet, step, coalesce(parent, -1) AS parent FROM spread"))
def synth_infections(spark, sf):
    return Y.infections(Y.er_edges(spark, NODES, 1.0, 1), NODES, INFECTIONS).na.fill(-1, ["parent"])


_MADE = [*_ER, *_SPREAD, *X.documents()]


@query(X.query(_MADE, "SELECT doc_id, infection, outlet, step, pub_rank, md5(array_to_string(words, ' ')) AS words_md5 FROM toks"))
def synth_documents(spark, sf):
    docs = Y.documents(Y.infections(Y.er_edges(spark, NODES, 1.0, 1), NODES, INFECTIONS))
    return docs.select("doc_id", "infection", "outlet", "step", "pub_rank", F.md5(F.array_join("words", " ").cast("binary")).alias("words_md5"))


def _run_sql(kind: str, evidence: str, items: str = "kept") -> list[str]:
    """One small synthetic run in SQL: network, spread, documents, markers, network found, curve."""
    edges = _ER if kind == "er" else _SCALE_FREE
    toks, rest = X.documents()[-1], [*edges, *_SPREAD, *X.documents()[:-1]]
    expl = [X.EXPL] if evidence == "substring" else [X.REACH, X.MEMES, X.FIRST, X.EXPL_TIME.format(items=items)]
    return [*rest, *X.markers(SYNTH_WORDS, 2, toks), *expl, *X.GREEDY, *X.precision_recall()]


_CURVE = "SELECT rank, hit, precision, recall FROM curve"


@query(X.query(_run_sql("er", "substring"), _CURVE))
def pr_curve_substring_small(spark, sf):
    """The curve of the run that the synth_* tables hold."""
    return accuracy(spark, "er", "substring", **SMALL)


@query(X.query(_run_sql("er", "time"), _CURVE))
def pr_curve_time_small(spark, sf):
    return accuracy(spark, "er", "time", **SMALL)


@query()
def pr_curve_substring(spark, sf):
    """Random graph of 500 nodes, 300 infections."""
    return accuracy(spark, "er", "substring")


@query()
def pr_curve_time(spark, sf):
    return accuracy(spark, "er", "time")


@query()
def pr_curve_substring_scale_free(spark, sf):
    """Scale-free graph of 500 nodes, 1200 infections."""
    return accuracy(spark, "scale_free", "substring")


@query()
def pr_curve_time_scale_free(spark, sf):
    return accuracy(spark, "scale_free", "time")


KINDS = (("substring", "report"), ("time", "report"), ("time", "first"))


def summaries(spark, **more) -> DataFrame:
    out = None
    for kind in ("er", "scale_free"):
        for evidence, items in KINDS:
            n = synthetic(spark, kind, **more)[0].count()
            one = Q.pr_summary(accuracy(spark, kind, evidence, items, **more), n).select(F.lit(kind).alias("graph"), F.lit(evidence).alias("evidence"), F.lit(items).alias("items"), "average_precision", "max_f1", "break_even", "recall_at_n")
            out = one if out is None else out.unionByName(one)
    return out


def _summary_sql(kind: str, evidence: str, items: str) -> str:
    n = "(SELECT count(*) FROM truth)"
    f1 = "CASE WHEN precision + recall > 0 THEN 2 * precision * recall / (precision + recall) ELSE 0 END"
    ctes = _run_sql(kind, evidence, "firsts" if items == "first" else "kept")
    return X.query(ctes, f"SELECT '{kind}' AS graph, '{evidence}' AS evidence, '{items}' AS items, sum(precision * hit) / {n} AS average_precision, max({f1}) AS max_f1, max(CASE WHEN rank = {n} THEN precision END) AS break_even, max(CASE WHEN rank <= {n} THEN recall END) AS recall_at_n FROM curve")


@query(" UNION ALL ".join(f"SELECT * FROM ({_summary_sql(kind, *k)})" for kind in ("er", "scale_free") for k in KINDS))
def ap_summary_small(spark, sf):
    return summaries(spark, **SMALL)


@query()
def ap_summary(spark, sf):
    """Average precision, greatest F1, break-even and recall by graph kind and evidence, at 500 nodes."""
    return summaries(spark)


def _observed(spark) -> DataFrame:
    _, e = synthetic(spark)
    return staged(V.greedy_cover(N.explain_sets(e)), "net").select(F.lit(0).alias("slice"), "src", "dst")


@query()
def null_move(spark, sf):
    """Edges, loops and outlets of each of 1000 moved networks: as many edges as the observed one."""
    nulls = Q.null_models(_observed(spark), REPEATS, "move")
    return nulls.groupBy("replicate").agg(F.count_distinct("src", "dst").alias("edges"), F.count(F.when(F.col("src") == F.col("dst"), 1)).alias("loops"))


@query()
def null_switch(spark, sf):
    """Of each of 1000 networks with swapped ends: edges, swaps accepted, and outlets whose degree is off (none)."""
    net = _observed(spark)
    nulls = staged(Q.null_models(net, REPEATS, "switch"), "nulls")
    off = None
    for c in ("src", "dst"):
        base = net.groupBy(F.col(c).alias("outlet")).agg(F.count(F.lit(1)).alias("k0"))
        one = nulls.groupBy("replicate", F.col(c).alias("outlet")).agg(F.count(F.lit(1)).alias("k")).join(base, "outlet").filter("k <> k0").select("replicate")
        off = one if off is None else off.unionByName(one)
    edges = nulls.groupBy("replicate").agg(F.count_distinct("src", "dst").alias("edges"), F.max("accepted").alias("accepted"))
    return edges.join(off.groupBy("replicate").agg(F.count(F.lit(1)).alias("off")), "replicate", "left").na.fill(0)


def _nets(spark, sf: str, n_slices: int = BATCHES, min_words: int = 20, lang: str | None = None, only: int | None = None) -> N.Evidence:
    """Stage tables of all publication slices of documents at once, held as long as the input's files stay the same.
    only: a slice that is asked for by itself. All documents tell where it begins and ends, and no word of another slice
    has a part in its markers, so the others' are not sought unless all are at hand."""
    key = (spark.sparkContext.applicationId, K.state(spark, sf, "documents"), n_slices, min_words, lang)
    if only is not None and key not in _HELD:
        key = (*key, only)
    if key not in _HELD:
        docs = K.sliced(K.documents_as_corpus(K.table(spark, sf, "documents"), lang=lang), n_slices)
        if only is not None:
            docs = docs.filter(F.col("slice") == only)
        _HELD[key] = (N.gather(K.kept_apart(docs), min_words),)
    return _HELD[key][0]


def _nets_sql(evidence: str, min_words: int) -> list[str]:
    raw = [X.EXPL.replace("expl AS", "raw AS", 1)] if evidence == "substring" else [X.REACH, X.MEMES, X.EXPL_TIME.format(items="kept").replace("expl AS", "raw AS", 1)]
    return [*X.markers(min_words, 2, X.slices(BATCHES)), *raw, "expl " + X.BY_SLICE.format("raw"), *X.GREEDY[:2], X.NETS]


#: Nodes and draws of the null models that SQL repeats: small enough for a recursion by swap.
SMALL_REPEATS, SMALL_FACTOR = 10, 2
_FIRST = "one AS (SELECT src, dst, row_number() OVER (ORDER BY src, dst) - 1 AS i FROM nets WHERE slice = 1)"
_NAMES = "names AS (SELECT o, row_number() OVER (ORDER BY o) - 1 AS i FROM (SELECT src AS o FROM one UNION SELECT dst FROM one))"
_MOVED = f"""moved AS (SELECT replicate, src, dst FROM (SELECT r AS replicate, a.o AS src, b.o AS dst, row_number() OVER (PARTITION BY r ORDER BY {X.draw(1, 'move', 'r', 'a.i', 'b.i')}, a.i, b.i) AS k
 FROM range({SMALL_REPEATS}) t(r), names a, names b WHERE a.i <> b.i) WHERE k <= (SELECT count(*) FROM one))"""
_SWAP = [
    f"""swap AS (SELECT r, 0 AS t, (SELECT list(src ORDER BY i) FROM one) AS s, (SELECT list(dst ORDER BY i) FROM one) AS d, 0 AS accepted FROM range({SMALL_REPEATS}) x(r) UNION ALL
 SELECT r, t + 1, s, CASE WHEN ok THEN list_transform(d, lambda v, k: CASE WHEN k = i THEN d[j] WHEN k = j THEN d[i] ELSE v END) ELSE d END, accepted + CASE WHEN ok THEN 1 ELSE 0 END FROM
 (SELECT *, i <> j AND s[i] <> d[j] AND s[j] <> d[i] AND NOT list_contains(list_transform(range(1, len(s) + 1), lambda q: s[q] || '>' || d[q]), s[i] || '>' || d[j]) AND NOT list_contains(list_transform(range(1, len(s) + 1), lambda q: s[q] || '>' || d[q]), s[j] || '>' || d[i]) AS ok FROM
 (SELECT *, 1 + floor({X.draw(1, 'swap', 'r', 't', chr(39) + 'i' + chr(39))} * len(s))::INT AS i, 1 + floor({X.draw(1, 'swap', 'r', 't', chr(39) + 'j' + chr(39))} * len(s))::INT AS j FROM swap WHERE t < {SMALL_FACTOR} * len(s))))""",
    f"switched AS (SELECT r AS replicate, s[q] AS src, d[q] AS dst, accepted FROM (SELECT r, s, d, accepted, unnest(range(1, len(s) + 1)) AS q FROM swap WHERE t = {SMALL_FACTOR} * len(s)))",
]


def _second(spark, sf) -> DataFrame:
    """Network of the second slice of documents."""
    return staged(N.sliced_networks(_nets(spark, sf, only=1)), "nets").filter("slice = 1").select("slice", "src", "dst")


@query(X.query([*_nets_sql("substring", 20), _FIRST, _NAMES, _MOVED], "SELECT replicate, src, dst FROM moved"))
def null_move_small(spark, sf):
    return Q.null_models(_second(spark, sf), SMALL_REPEATS, "move", hashed=True).select("replicate", "src", "dst")


@query(X.query([*_nets_sql("substring", 20), _FIRST, *_SWAP], "SELECT replicate, src, dst, accepted FROM switched"))
def null_switch_small(spark, sf):
    return Q.null_models(_second(spark, sf), SMALL_REPEATS, "switch", factor=SMALL_FACTOR, hashed=True).select("replicate", "src", "dst", "accepted")


_AWAY = """away AS (SELECT replicate, 1 - n / ((SELECT count(*) FROM nets WHERE slice = 0) + (SELECT count(*) FROM one) - n) AS distance FROM
 (SELECT replicate, sum(CASE WHEN EXISTS (SELECT 1 FROM nets a WHERE a.slice = 0 AND a.src = m.src AND a.dst = m.dst) THEN 1 ELSE 0 END) AS n FROM moved m GROUP BY replicate))"""


@query(X.query([*_nets_sql("substring", 20), _FIRST, _NAMES, _MOVED, X.distances(BATCHES), _AWAY], "SELECT 0::INT AS slice, o AS observed, avg(distance) AS mean, stddev(distance) AS sd, min(distance) AS least, quantile_cont(distance, 0.05) AS q05, quantile_cont(distance, 0.95) AS q95, (sum(CASE WHEN distance <= o THEN 1 ELSE 0 END) + 1) / (count(*) + 1) AS p_value FROM away, (SELECT 1 - n_both / n_any AS o FROM dist WHERE slice = 0) GROUP BY o"))
def stability_small(spark, sf):
    """The first two slices of documents against moved networks."""
    nets = staged(N.sliced_networks(_nets(spark, sf)).filter("slice < 2").select("slice", "src", "dst"), "nets")
    nulls = Q.null_models(nets.filter("slice = 1"), SMALL_REPEATS, "move", hashed=True)
    return Q.null_summary(Q.null_distances(nets.filter("slice = 0"), nulls), Q.slice_distances(nets, 2))


def stability(nets: DataFrame, n_slices: int, repeats: int = REPEATS, factor: int = 100) -> DataFrame:
    """Distance of each two consecutive slices' networks, and of the first to random forms of the second."""
    out, seen = None, staged(Q.slice_distances(nets, n_slices), "distances")
    later = nets.filter("slice > 0")
    for model in ("move", "switch"):
        row = Q.null_summary(Q.null_distances(nets, Q.null_models(later, repeats, model, factor=factor)), seen)
        row = row.select("slice", F.lit(model).alias("model"), "observed", "mean", "sd", "least", "q05", "q95", "p_value")
        out = row if out is None else out.unionByName(row)
    return out


def batch_networks(spark, evidence: str, n: int = FULL_NODES, m: int = FULL_INFECTIONS["er"]) -> DataFrame:
    """(slice, src, dst): networks of four independent batches of infections over one fixed random graph."""
    key = (spark.sparkContext.applicationId, "batches", n, m)
    if key not in _HELD:
        edges = staged(Y.er_edges(spark, n, 1.0, 1), "truth")
        docs = Y.documents(Y.infections(edges, n, BATCHES * m, seed=100), seed=100)
        docs = staged(docs.withColumn("slice", F.floor(F.col("infection") / m).cast("int")), "batches")
        _HELD[key] = (N.gather(K.kept_apart(docs.select("doc_id", "outlet", "pub_rank", "words", "slice")), SYNTH_WORDS),)
    return staged(N.sliced_networks(_HELD[key][0], evidence).select("slice", "src", "dst"), "nets")


@query()
def stability_summary(spark, sf):
    """Four batches of 300 infections over one graph of 500 nodes: distances of consecutive networks against 1000 random
    ones of each model with 100 swaps an edge, for both kinds of evidence. slice names the first of two."""
    out = None
    for evidence in ("substring", "time"):
        one = stability(batch_networks(spark, evidence), BATCHES).withColumn("evidence", F.lit(evidence))
        out = one if out is None else out.unionByName(one)
    return out


@query()
def documents_stability_summary(spark, sf):
    """The same for four publication slices of documents, where no outlet network is planted."""
    e, out = _nets(spark, sf), None
    for evidence in ("substring", "time"):
        nets = staged(N.sliced_networks(e, evidence).select("slice", "src", "dst"), "nets")
        one = stability(nets, BATCHES).withColumn("evidence", F.lit(evidence))
        out = one if out is None else out.unionByName(one)
    return out


_DISTANCE = "SELECT slice, n_both, n_any, CASE WHEN n_any > 0 THEN 1 - n_both / n_any ELSE 0 END AS distance FROM dist"


def _slice_stability(evidence: str, min_words: int):
    @query(X.query([*_nets_sql(evidence, min_words), X.distances(BATCHES)], _DISTANCE))
    def run(spark, sf):
        """Distances between the networks of four publication slices of documents."""
        nets = N.sliced_networks(_nets(spark, sf, BATCHES, min_words), evidence).select("slice", "src", "dst")
        return Q.slice_distances(staged(nets, "nets"), BATCHES)

    return run


def named(name: str, f) -> None:
    """Registers a function that @query filed under its inner name."""
    QUERIES[name] = QUERIES.pop("run")
    if "run" in SQL:
        SQL[name] = SQL.pop("run")


named("slice_stability", _slice_stability("substring", 10))
named("stability_jaccard", _slice_stability("substring", 20))
named("stability_jaccard_time", _slice_stability("time", 20))


def _table_sql(min_words: int, where: str) -> str:
    at = "split_part(marker, ':', 1)::INT"
    per = lambda t, what: f"coalesce((SELECT {what} FROM {t} x JOIN mk USING (marker_id) WHERE {at} = s.i), 0)"
    return X.query(X.markers(min_words, 2, X.slices(BATCHES, where)), f"SELECT s.i::INT AS slice, (SELECT count(*) FROM toks WHERE slice = s.i) AS articles, coalesce((SELECT sum(len(words)) FROM toks WHERE slice = s.i), 0)::BIGINT AS total_words, (SELECT count(*) FROM mk WHERE {at} = s.i) AS markers, {per('rep', 'count(DISTINCT x.doc_id)')} AS articles_with_reports, {per('rep', 'count(*)')} AS reports, {per('kept', 'count(*)')} AS reports_kept FROM range({BATCHES}) s(i)")


def _table(min_words: int, lang: str | None):
    @query(_table_sql(min_words, f"lang = '{lang}'" if lang else "true"))
    def run(spark, sf):
        """The six counters for each of four publication slices."""
        e = _nets(spark, sf, BATCHES, min_words, lang)
        return Q.counters_by_slice(e.corpus.select("doc_id", "words", "slice"), e.markers, e.reports, e.kept, BATCHES)

    return run


for _l, _lang in ((100, "en"), (100, None), (20, "en"), (50, "en")):
    named(f"slice_counters_l{_l}" + (f"_{_lang}" if _lang else ""), _table(_l, _lang))


@query("SELECT slice, count(*) AS n, min(doc_id) AS first_id FROM (SELECT doc_id, floor((row_number() OVER (ORDER BY doc_id) - 1) * 4 / (SELECT count(*) FROM documents WHERE lang = 'en'))::INT AS slice FROM documents WHERE lang = 'en') GROUP BY slice")
def corpus_slices_en(spark, sf):
    docs = K.sliced(K.documents_as_corpus(K.table(spark, sf, "documents"), lang="en"), 4)
    return docs.groupBy("slice").agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("first_id"))


def stage_rows(spark, nodes=TIMED_NODES) -> list[tuple[int, str, float]]:
    rows = []
    for n in nodes:
        _, docs = made(spark, "er", n, n)
        seconds, _ = N.timed_stages(docs.select("doc_id", "outlet", "pub_rank", "words"), SYNTH_WORDS)
        rows += [(n, stage, s) for stage, s in seconds.items()]
    return rows


@query()
def stage_seconds(spark, sf):
    """Seconds by stage for 100, 300, 1000 and 3000 nodes with as many infections; each stage runs from tables that the
    one before has written. All its inputs are made, so sf plays no part."""
    return spark.createDataFrame(stage_rows(spark), "nodes int, stage string, seconds double")


# other sources and infections

def _reuse_sql(toks: str, n: int) -> str:
    return X.query(X.markers(n, 2, toks), "SELECT marker_id, n AS n_words, nd AS n_docs, no AS n_outlets FROM mk")


@query(_reuse_sql(f"toks AS (SELECT row_number() OVER (ORDER BY conv_id, turn) - 1 AS doc_id, role || '-' || (conv_id % 10) AS outlet, row_number() OVER (ORDER BY conv_id, turn) - 1 AS pub_rank, {X.WORDS.format('text')} AS words FROM conversations)", 5))
def conversation_reuse(spark, sf):
    found = N.gather(K.conversations_as_corpus(K.table(spark, sf, "conversations")), 5).markers
    return found.select("marker_id", "n_words", "n_docs", "n_outlets")


@query(_reuse_sql(f"toks AS (SELECT page_id AS doc_id, {PAGE_HOST} AS outlet, page_id AS pub_rank, {X.WORDS.format(PAGE_TEXT)} AS words FROM pages)", 10))
def page_reuse(spark, sf):
    found = N.gather(K.pages_as_corpus(K.table(spark, sf, "pages")), 10).markers
    return found.select("marker_id", "n_words", "n_docs", "n_outlets")


_ADOPT = [
    "times AS (SELECT o_orderkey, o_custkey, row_number() OVER (ORDER BY o_orderdate, o_orderkey) - 1 AS pub_rank FROM orders)",
    "base AS (SELECT n_name AS outlet, p_brand, p_type, pub_rank FROM times JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey)",
    "rep AS (SELECT marker_id, outlet, min(pub_rank) AS pub_rank, min(pub_rank) AS doc_id FROM (SELECT p_brand || '|' || p_type AS marker_id, outlet, pub_rank FROM base UNION ALL SELECT p_brand, outlet, pub_rank FROM base) GROUP BY marker_id, outlet)",
    "ord AS (SELECT DISTINCT p_brand || '|' || p_type AS up, p_brand AS lo FROM part)",
    "ordeq AS (SELECT up, lo FROM ord UNION ALL SELECT DISTINCT marker_id, marker_id FROM rep)",
    "flags AS (SELECT r.*, NOT EXISTS (SELECT 1 FROM ord o JOIN rep q ON q.marker_id = o.up WHERE o.lo = r.marker_id AND q.doc_id = r.doc_id) AS is_maximal, pub_rank = min(pub_rank) OVER (PARTITION BY marker_id) AS is_source FROM rep r)",
    "kept AS (SELECT marker_id, doc_id, outlet, pub_rank FROM flags WHERE NOT is_source OR is_maximal)",
]


def adoption(spark, sf) -> tuple[DataFrame, DataFrame]:
    """First time that each nation orders a brand, and a type of a brand; the type's adoption implies the brand's."""
    t = lambda name: K.table(spark, sf, name)
    times = K.ranked(t("orders").select("o_orderkey", "o_custkey", "o_orderdate"), [F.date_trunc("month", F.col("o_orderdate").cast("timestamp"))], [F.col("o_orderdate").asc(), F.col("o_orderkey").asc()])
    base = times.join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("lineitem"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("part"), F.col("l_partkey") == F.col("p_partkey"))
    both = F.explode(F.array(F.concat_ws("|", "p_brand", "p_type"), F.col("p_brand")))
    rep = base.select(both.alias("marker_id"), F.col("n_name").alias("outlet"), "pub_rank").groupBy("marker_id", "outlet").agg(F.min("pub_rank").alias("pub_rank")).withColumn("doc_id", F.col("pub_rank"))
    order = t("part").select(F.concat_ws("|", "p_brand", "p_type").alias("upper"), F.col("p_brand").alias("lower")).distinct()
    return staged(rep, "adoption"), staged(order, "adoption-order")


_ADOPTED = [*_ADOPT, X.EXPL.replace("FROM kept k", "FROM rep k"), *X.GREEDY]


@query(X.query(_ADOPTED, "SELECT src, dst, rank, gain FROM net"))
def nation_adoption_network(spark, sf):
    rep, order = adoption(spark, sf)
    return V.greedy_cover(C.explanations(rep, rep, order, via="order"))


@query(X.query([*_ADOPT, X.EXPL, *X.GREEDY], "SELECT src, dst, rank, gain FROM net"))
def network_from_reports(spark, sf):
    """Any reports, any partial order over their markers."""
    rep, order = adoption(spark, sf)
    return N.infer_from_reports(rep, order)


@query(X.query(_ADOPTED, "SELECT count(*) AS edges, avg(CASE WHEN a.n_regionkey = b.n_regionkey THEN 1.0 ELSE 0.0 END)::DOUBLE AS intra_share FROM net JOIN nation a ON a.n_name = src JOIN nation b ON b.n_name = dst WHERE rank <= 100"))
def grouping_agreement(spark, sf):
    """Share of the first 100 edges that stay inside a region."""
    rep, order = adoption(spark, sf)
    net = V.greedy_cover(C.explanations(rep, rep, order, via="order"), 100)
    return Q.intra_group_share(net, K.table(spark, sf, "nation").select(F.col("n_name").alias("outlet"), F.col("n_regionkey").alias("grp")))


_CASCADE = "rep AS (SELECT json_extract_string(props, '$.k') AS marker_id, user_id::VARCHAR AS outlet, min(event_id) AS pub_rank, min(event_id) AS doc_id FROM events GROUP BY ALL)"
_CASCADE_EXPL = "expl AS (SELECT a.marker_id, a.doc_id, b.outlet AS src, a.outlet AS dst FROM rep a JOIN rep b ON b.marker_id = a.marker_id AND b.pub_rank < a.pub_rank)"


def cascade(spark, sf) -> DataFrame:
    ev = K.table(spark, sf, "events")
    rep = ev.select(F.get_json_object("props", "$.k").alias("marker_id"), F.col("user_id").cast("string").alias("outlet"), F.col("event_id").alias("pub_rank")).groupBy("marker_id", "outlet").agg(F.min("pub_rank").alias("pub_rank"))
    return rep.withColumn("doc_id", F.col("pub_rank"))


@query(X.query([_CASCADE, _CASCADE_EXPL, *X.GREEDY], "SELECT src, dst, rank, gain FROM net"))
def event_cascade_network(spark, sf):
    """Who leads whom in the use of an event property: users as outlets, no order but time."""
    rep = staged(cascade(spark, sf), "cascade")
    none = rep.select(F.col("marker_id").alias("upper"), F.col("marker_id").alias("lower")).limit(0)
    return N.infer_from_reports(rep, none)


@query(X.query([_CASCADE], "SELECT a.outlet::BIGINT AS dst, count(*) AS explained FROM rep a WHERE EXISTS (SELECT 1 FROM rep b WHERE b.marker_id = a.marker_id AND b.pub_rank < a.pub_rank) GROUP BY a.outlet"))
def event_cascade(spark, sf):
    """Cascade of event properties over users: how many first uses of each user an earlier user explains."""
    rep = cascade(spark, sf)
    first = rep.groupBy("marker_id").agg(F.min("pub_rank").alias("_first"))
    return rep.join(first, "marker_id").filter("pub_rank > _first").groupBy(F.col("outlet").cast("long").alias("dst")).agg(F.count(F.lit(1)).alias("explained"))
