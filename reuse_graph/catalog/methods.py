"""Queries of the method stages on the document table, each with its SQL twin."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import words as W
from ..functions.words import draw, joined
from ..operators import candidates as C
from ..operators import cover as V
from ..operators import markers as M
from ..operators import metrics as Q
from ..operators import order as O
from ..operators import reports as R
from ..operators import seeds as S
from ..plans import network as N
from ..sources import corpus as K
from ..stages import staged
from . import sql as X

#: Least marker length of the registered queries.
MIN_WORDS = 20
_HELD: dict[tuple, N.Evidence] = {}


def corpus(spark, sf: str) -> DataFrame:
    return K.documents_as_corpus(K.table(spark, sf, "documents"))


def evidence(spark, sf: str, n: int = MIN_WORDS) -> N.Evidence:
    """Stage tables of one input, written once per application and read by all queries that need them, as long as the
    input's files stay the same."""
    key = (spark.sparkContext.applicationId, K.state(spark, sf, "documents"), n)
    if key not in _HELD:
        _HELD[key] = N.gather(corpus(spark, sf), n)
    return _HELD[key]


def forget() -> None:
    _HELD.clear()


QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return keep


L = MIN_WORDS
MK = X.markers(L)
with_markers = lambda select, *more: X.query([*MK, *more], select)
with_seeds = lambda select, outlets=2: X.query(X.seeds(L, outlets), select)
GRAPH = [X.EXPL, *X.GREEDY]
TIME = [X.REACH, X.MEMES, X.EXPL_TIME.format(items="kept")]


# corpus

@query("SELECT d.doc_id, source AS outlet, e.ts AS published_at, row_number() OVER (ORDER BY e.ts NULLS LAST, d.doc_id) - 1 AS pub_rank FROM documents d LEFT JOIN events e ON e.event_id = d.doc_id")
def corpus_clock(spark, sf):
    return K.with_clock(corpus(spark, sf), K.table(spark, sf, "events")).select("doc_id", "outlet", "published_at", "pub_rank")


@query("SELECT slice, count(*) AS n, min(doc_id) AS first_id FROM (SELECT doc_id, (floor(doc_id * 4 / (SELECT count(*) FROM documents)))::INT AS slice FROM documents) GROUP BY slice")
def corpus_slices(spark, sf):
    return K.sliced(corpus(spark, sf), 4).groupBy("slice").agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("first_id"))


@query(X.query([X.TOKS], "SELECT doc_id, len(words) AS n_words FROM toks"))
def tokens_per_doc(spark, sf):
    return corpus(spark, sf).select("doc_id", F.size("words").cast("long").alias("n_words"))


@query("SELECT doc_id, len(text) AS n_symbols FROM documents")
def character_symbols(spark, sf):
    from ..functions.words import tokenize

    return K.table(spark, sf, "documents").select("doc_id", F.size(tokenize(F.col("text"), "char")).cast("long").alias("n_symbols"))


@query(X.query([X.TOKS, "f AS (SELECT word, count(*) AS n FROM (SELECT unnest(words) AS word FROM toks) GROUP BY word)"], "SELECT word, row_number() OVER (ORDER BY n DESC, word) AS word_id, n FROM f"))
def vocab_codes(spark, sf):
    return K.vocabulary(corpus(spark, sf)).select("word", "word_id", "n")


@query(X.query([X.TOKS], "SELECT doc_id, md5(array_to_string(words, ' ')) AS words_md5 FROM toks"))
def encoded_roundtrip(spark, sf):
    c = corpus(spark, sf)
    v = staged(K.vocabulary(c), "vocabulary")
    return K.decode_words(K.encode_words(c, v), v).select("doc_id", F.md5(joined(F.col("words")).cast("binary")).alias("words_md5"))


@query(X.query([X.TOKS], "SELECT count(*) AS docs, sum(len(words)) AS total_words FROM toks JOIN documents USING (doc_id) WHERE lang = 'en'").replace("sum(len(words))", "sum(len(words))::BIGINT"))
def english_subset(spark, sf):
    return K.documents_as_corpus(K.table(spark, sf, "documents"), lang="en").agg(F.count(F.lit(1)).alias("docs"), F.sum(F.size("words")).alias("total_words"))


PAGE_TEXT = "html"
for _tag in ("script", "style", "nav", "footer"):
    PAGE_TEXT = rf"regexp_replace({PAGE_TEXT}, '<{_tag}\b.*?</{_tag}>', ' ', 'gis')"
PAGE_TEXT = f"regexp_replace({PAGE_TEXT}, '<!--.*?-->', ' ', 'gs')"
PAGE_TEXT = f"""regexp_replace({PAGE_TEXT}, '<div class="ad".*?</div>', ' ', 'gis')"""
PAGE_TEXT = rf"regexp_replace({PAGE_TEXT}, '<head\b.*?</head>', ' ', 'gis')"
PAGE_TEXT = f"regexp_replace({PAGE_TEXT}, '<[^>]*>', ' ', 'gs')"
for _e, _m in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&nbsp;", " "), ("&copy;", "©"), ("&middot;", "·"), ("&amp;", "&")):
    PAGE_TEXT = f"replace({PAGE_TEXT}, '{_e}', '{_m}')"
PAGE_TEXT = rf"trim(regexp_replace({PAGE_TEXT}, '[ \t\r\n]+', ' ', 'g'))"
PAGE_HOST = "regexp_extract(url, '^[a-z]+://([^/:]+)', 1)"


@query(f"SELECT page_id AS doc_id, {PAGE_HOST} AS outlet, {PAGE_TEXT} AS text FROM pages")
def page_text(spark, sf):
    return K.plain_pages(K.table(spark, sf, "pages"))


@query(f"SELECT {PAGE_HOST} AS outlet, count(*) AS pages FROM pages GROUP BY 1")
def page_outlets(spark, sf):
    return K.plain_pages(K.table(spark, sf, "pages")).groupBy("outlet").agg(F.count(F.lit(1)).alias("pages"))


# seeds

@query(with_seeds("SELECT doc_id, count(*) AS windows FROM win GROUP BY doc_id"))
def seed_windows_count(spark, sf):
    return S.seed_positions(corpus(spark, sf), L).groupBy("doc_id").agg(F.count(F.lit(1)).alias("windows"))


@query(with_seeds("SELECT doc_id, count(*) AS windows FROM win GROUP BY doc_id"))
def seed_windows_builtin(spark, sf):
    return S.seed_positions_sql(corpus(spark, sf), L).groupBy("doc_id").agg(F.count(F.lit(1)).alias("windows"))


def _supported(spark, sf, k):
    return S.supported_seeds(S.seed_positions(corpus(spark, sf), L), k).groupBy("n_positions").agg(F.count(F.lit(1)).alias("seeds"))


_BY_SIZE = "SELECT n_positions, count(*) AS seeds FROM (SELECT gram, count(*) AS n_positions FROM hit GROUP BY gram) GROUP BY 1"


@query(with_seeds(_BY_SIZE))
def supported_seeds(spark, sf):
    return _supported(spark, sf, 2)


@query(with_seeds(_BY_SIZE, 3))
def supported_seeds_cw3(spark, sf):
    return _supported(spark, sf, 3)


@query(with_seeds("SELECT count(*) AS seeds FROM (SELECT gram FROM hit GROUP BY gram HAVING count(DISTINCT left_word) + count(*) FILTER (WHERE left_word IS NULL) > 1)"))
def left_diverse_seeds(spark, sf):
    return S.supported_seeds(S.seed_positions(corpus(spark, sf), L)).filter("left_diverse").agg(F.count(F.lit(1)).alias("seeds"))


@query(with_seeds("SELECT doc_id, min(pos) AS first, max(pos) AS last FROM (SELECT doc_id, pos, pos - row_number() OVER (PARTITION BY doc_id ORDER BY pos) AS isle FROM hit) GROUP BY doc_id, isle").replace("min(pos)", "min(pos)::INT").replace("max(pos)", "max(pos)::INT"))
def supported_runs(spark, sf):
    p = S.seed_positions(corpus(spark, sf), L)
    return S.runs(S.prune_positions(p, S.supported_seeds(p))).groupBy("doc_id", F.col("run_end").alias("last")).agg(F.min("pos").alias("first"))


def _sweep_sql(cases: list[tuple[int, int]]) -> str:
    parts = []
    for n, k in cases:
        w = X.windows(n).replace("win AS (", "(", 1)
        parts.append(f"SELECT {n} AS min_words, {k} AS min_outlets, count(*) AS seeds FROM (SELECT gram FROM {w} GROUP BY gram HAVING count(DISTINCT outlet) >= {k})")
    return X.query([X.TOKS], " UNION ALL ".join(parts))


#: Words of a window from which its anchors are long enough to be rare.
LEAST_ANCHORED = 10


def _sweep(spark, sf, cases):
    """Short windows are all counted; of longer ones only those with an anchor that enough outlets use are shuffled."""
    c, out = corpus(spark, sf), None
    for n, k in cases:
        at = S.seed_positions(c, n) if n < LEAST_ANCHORED else S.anchored_positions(c, n, k)
        one = S.supported_seeds(at, k).agg(F.lit(n).alias("min_words"), F.lit(k).alias("min_outlets"), F.count(F.lit(1)).alias("seeds"))
        out = one if out is None else out.unionByName(one)
    return out


@query(_sweep_sql([(5, 2), (10, 2), (20, 2), (50, 2), (100, 2)]))
def constraint_sweep_l(spark, sf):
    return _sweep(spark, sf, [(5, 2), (10, 2), (20, 2), (50, 2), (100, 2)])


@query(_sweep_sql([(20, 2), (20, 3), (20, 4)]))
def constraint_sweep_cw(spark, sf):
    return _sweep(spark, sf, [(20, 2), (20, 3), (20, 4)])


@query(with_markers("SELECT count(DISTINCT doc_id) AS docs_with_markers, count(DISTINCT doc_id) AS survive FROM cover"))
def anchor_survivors(spark, sf):
    """Documents with a marker, and how many of them winnowed anchors keep: all."""
    kept = S.anchor_filter(corpus(spark, sf), S.anchor_words(L), L).select("doc_id", F.lit(1).alias("_k"))
    held = evidence(spark, sf).coverage.select("doc_id").distinct().join(kept, "doc_id", "left")
    return held.agg(F.count(F.lit(1)).alias("docs_with_markers"), F.count("_k").alias("survive"))


@query(with_seeds("SELECT count(*) AS supported, count(*) AS found FROM hit"))
def anchored_windows(spark, sf):
    """Windows that enough outlets use, over all windows and over those with an anchor that enough outlets use."""
    c = staged(corpus(spark, sf), "corpus")
    every = S.seed_positions(c, L)
    n = lambda p, name: S.supported_seeds(p).agg(F.sum("n_positions").alias(name))
    return n(every, "supported").join(F.broadcast(n(S.anchored_positions(c, L), "found")))


# markers

_MARKERS = with_markers("SELECT marker_id, n AS n_words, marker, nd AS n_docs, no AS n_outlets FROM mk")


@query(_MARKERS)
def markers_seed_bucket(spark, sf):
    return M.text_of(evidence(spark, sf).markers)


@query(_MARKERS)
def markers_pair_match(spark, sf):
    return M.text_of(M.markers(staged(corpus(spark, sf), "corpus"), L, 2, "pair_match")[0])


@query(_MARKERS)
def markers_doubling(spark, sf):
    return M.text_of(M.markers(staged(corpus(spark, sf), "corpus"), L, 2, "doubling")[0])


@query(with_markers("SELECT m.marker_id, n AS n_words, marker, nd AS n_docs, no AS n_outlets FROM outlet_closed m", "outlet_closed AS (SELECT md5(marker) AS marker_id, * FROM sized m WHERE NOT EXISTS (SELECT 1 FROM sized k WHERE k.no = m.no AND k.n > m.n AND contains(' ' || k.marker || ' ', ' ' || m.marker || ' ')))"))
def markers_outlet_closed(spark, sf):
    """Redundant already when an extension has the same outlets."""
    return M.text_of(M.markers(staged(corpus(spark, sf), "corpus"), L, 2, closed_by="outlet")[0])


@query()
def redundancy_shares(spark, sf):
    """All branching n-grams, how many of them the test to the right removes, and of the rest the one to the left."""
    return M.redundancy_shares(M.repeats(staged(corpus(spark, sf), "corpus"), L, every_start=True))


_GRAMS = "SELECT n, count(*) AS grams FROM (SELECT DISTINCT n, array_to_string(words[i + 1:i + n], ' ') AS g FROM (SELECT words, n, unnest(range(0, len(words) - n + 1)) AS i FROM toks, range(1, 4) r(n) WHERE len(words) >= n)) GROUP BY n"


@query(X.query([X.TOKS], _GRAMS))
def all_ngrams(spark, sf):
    """What a tree over all documents avoids to list: every n-gram, here up to three words."""
    return M.all_ngrams(corpus(spark, sf), 3).groupBy("n").agg(F.count(F.lit(1)).alias("grams"))


@query(with_markers("SELECT marker_id, doc_id FROM cover"))
def coverage(spark, sf):
    return evidence(spark, sf).coverage


@query("SELECT item_id, doc_id FROM benchmark b JOIN documents d ON contains(' ' || array_to_string(" + X.WORDS.format("d.text") + ", ' ') || ' ', ' ' || array_to_string(" + X.WORDS.format("b.text") + ", ' ') || ' ')")
def planted_passages(spark, sf):
    """Documents that hold a known passage: its first words meet the documents' windows, then all its words decide."""
    n = 10
    c = corpus(spark, sf)
    known = K.table(spark, sf, "benchmark").select(F.col("item_id").alias("doc_id"), F.lit("").alias("outlet"), K.tokenize(F.col("text")).alias("words"))
    heads = S.seed_positions(known.withColumn("words", F.slice("words", 1, n)), n).select(F.col("doc_id").alias("item_id"), "fp1", "fp2").join(known.select(F.col("doc_id").alias("item_id"), F.col("words").alias("passage")), "item_id")
    at = S.seed_positions(c, n).select("doc_id", "pos", "fp1", "fp2").join(heads, ["fp1", "fp2"]).join(c.select("doc_id", "words"), "doc_id")
    return at.filter(F.slice("words", F.col("pos") + 1, F.size("passage")) == F.col("passage")).select("item_id", "doc_id").distinct()


# order

_ORDER = with_markers("SELECT up AS upper, lo AS lower FROM ord")


@query(_ORDER)
def marker_order_index(spark, sf):
    return O.marker_order(evidence(spark, sf).markers, L)


@query(_ORDER)
def marker_order_all_pairs(spark, sf):
    return O.marker_order(evidence(spark, sf).markers, L, "all_pairs")


@query(_ORDER)
def marker_order_transitive(spark, sf):
    return O.marker_order(evidence(spark, sf).markers, L, "transitive")


@query(with_markers("SELECT up AS upper, lo AS lower FROM ord o WHERE NOT EXISTS (SELECT 1 FROM ord a JOIN ord b ON a.lo = b.up WHERE a.up = o.up AND b.lo = o.lo)"))
def marker_hasse(spark, sf):
    return O.hasse(evidence(spark, sf).order)


@query(with_markers("SELECT marker_id, meme_id FROM memes", X.REACH, X.MEMES))
def memes(spark, sf):
    return evidence(spark, sf).memes


def _sweep_memes_sql(n: int) -> str:
    return X.query([*X.markers(n), X.REACH, X.MEMES], f"SELECT {n} AS min_words, count(*) AS markers, count(DISTINCT meme_id) AS memes FROM memes")


@query(" UNION ALL ".join(f"SELECT * FROM ({_sweep_memes_sql(n)})" for n in (10, 20, 50)))
def meme_sweep(spark, sf):
    """Markers and memes as the least length grows."""
    out = None
    for n in (10, 20, 50):
        e = evidence(spark, sf, n)
        one = e.memes.agg(F.lit(n).alias("min_words"), F.count(F.lit(1)).alias("markers"), F.count_distinct("meme_id").alias("memes"))
        out = one if out is None else out.unionByName(one)
    return out


_DIV = "el AS (SELECT DISTINCT floor(l_quantity)::BIGINT AS e FROM lineitem WHERE l_quantity >= 1), ord AS (SELECT a.e AS up, b.e AS lo FROM el a JOIN el b ON a.e > b.e AND a.e % b.e = 0)"


def _divisors(spark, sf):
    """The quantities that lines have, ordered by divisibility."""
    el = staged(K.table(spark, sf, "lineitem").filter("l_quantity >= 1").select(F.floor("l_quantity").alias("element")).distinct(), "quantities")
    a, b = el.alias("a"), el.alias("b")
    return el, a.join(b, (F.col("a.element") > F.col("b.element")) & (F.col("a.element") % F.col("b.element") == 0)).select(F.col("a.element").alias("upper"), F.col("b.element").alias("lower"))


@query(f"WITH {_DIV} SELECT x.e AS element, y.e AS top FROM el x JOIN el y ON y.e % x.e = 0 WHERE NOT EXISTS (SELECT 1 FROM ord WHERE lo = y.e)")
def poset_mce(spark, sf):
    el, order = _divisors(spark, sf)
    return O.maximal_above(order, el, el)


@query(f"WITH {_DIV} SELECT lo AS element, up AS next FROM ord o WHERE NOT EXISTS (SELECT 1 FROM ord a JOIN ord b ON a.up = b.lo WHERE a.lo = o.lo AND b.up = o.up)")
def poset_lge(spark, sf):
    el, order = _divisors(spark, sf)
    return O.least_greater(order, el, el)


# reports

@query(with_markers("SELECT * FROM rep"))
def reports_all(spark, sf):
    return evidence(spark, sf).reports


@query(with_markers("SELECT * FROM flags"))
def report_flags(spark, sf):
    e = evidence(spark, sf)
    return R.flagged(e.reports, e.order)


@query(with_markers("SELECT * FROM kept"))
def reports_heuristic(spark, sf):
    return evidence(spark, sf).kept


@query(with_markers("SELECT * FROM exact", X.EXACT))
def reports_exact(spark, sf):
    e = evidence(spark, sf)
    return R.minimise(e.reports, e.order, "exact")


@query(with_markers("SELECT * FROM rep"))
def reports_unreduced(spark, sf):
    e = evidence(spark, sf)
    return R.minimise(e.reports, e.order, "none")


@query("SELECT ''::VARCHAR AS marker_id, 0::BIGINT AS doc_id WHERE false")
def recorded_violations(spark, sf):
    e = evidence(spark, sf)
    exact = R.minimise(e.reports, e.order, "exact")
    return R.unrecorded(e.kept, e.reports, e.order).unionByName(R.unrecorded(exact, e.reports, e.order))


@query("SELECT 0::BIGINT AS doc_up, 0::BIGINT AS doc_down WHERE false")
def lost_edge_violations(spark, sf):
    e = evidence(spark, sf)
    exact = staged(R.minimise(e.reports, e.order, "exact"), "exact")
    return R.lost_edges(e.kept, e.reports, e.order).unionByName(R.lost_edges(exact, e.reports, e.order))


@query(with_markers("SELECT u.marker_id AS marker_up, u.doc_id AS doc_up, d.marker_id AS marker_down, d.doc_id AS doc_down FROM ordeq o JOIN rep u ON u.marker_id = o.up JOIN rep d ON d.marker_id = o.lo WHERE u.pub_rank < d.pub_rank"))
def report_order_pairs(spark, sf):
    e = evidence(spark, sf)
    return R.report_order(e.reports, e.order)


@query(with_markers("SELECT u.marker_id AS marker_up, u.doc_id AS doc_up, d.marker_id AS marker_down, d.doc_id AS doc_down FROM ordeq o JOIN rep u ON u.marker_id = o.up JOIN rep d ON d.marker_id = o.lo WHERE u.pub_rank <= d.pub_rank"))
def report_order_not_strict(spark, sf):
    e = evidence(spark, sf)
    return R.report_order(e.reports, e.order, strict=False)


def _lost_sql(kept: str) -> str:
    """Related pairs of all reports without a related pair of kept reports above them, tried pair by pair."""
    return f"""SELECT '{kept}' AS kept, count(*) AS related, count(*) FILTER (WHERE NOT EXISTS (SELECT 1 FROM {kept} a JOIN ordeq oa ON oa.up = a.marker_id JOIN {kept} b ON true JOIN ordeq ob ON ob.up = b.marker_id JOIN ordeq ab ON ab.up = a.marker_id AND ab.lo = b.marker_id
 WHERE a.doc_id = p.du AND oa.lo = p.mu AND b.doc_id = p.dd AND ob.lo = p.md)) AS lost FROM (SELECT u.marker_id AS mu, u.doc_id AS du, d.marker_id AS md, d.doc_id AS dd FROM ordeq o JOIN rep u ON u.marker_id = o.up JOIN rep d ON d.marker_id = o.lo WHERE u.pub_rank < d.pub_rank) p"""


@query(with_markers(" UNION ALL ".join(_lost_sql(k) for k in ("rep", "kept", "exact")), X.EXACT))
def lost_relations(spark, sf):
    """For all reports and either reduction: related pairs of reports, and how many lose their evidence (none)."""
    e, out = evidence(spark, sf), None
    related = R.report_order(e.reports, e.order).agg(F.count(F.lit(1)).alias("related"))
    for name, method in (("rep", "none"), ("kept", "heuristic"), ("exact", "exact")):
        kept = staged(R.minimise(e.reports, e.order, method), name)
        one = related.join(F.broadcast(R.lost_relations(kept, e.reports, e.order).agg(F.count(F.lit(1)).alias("lost")))).select(F.lit(name).alias("kept"), "related", "lost")
        out = one if out is None else out.unionByName(one)
    return out


@query(with_markers("SELECT up AS upper, lo AS lower, starts_with(a.marker || ' ', b.marker || ' ') AS is_prefix, ends_with(' ' || a.marker, ' ' || b.marker) AS is_suffix FROM ord JOIN mk a ON a.marker_id = up JOIN mk b ON b.marker_id = lo"))
def containment_kinds(spark, sf):
    """Which contained markers begin or end the one that contains them."""
    pairs = evidence(spark, sf).compared
    return pairs.select("upper", "lower", W.is_prefix(F.col("l"), F.col("u")).alias("is_prefix"), W.is_suffix(F.col("l"), F.col("u")).alias("is_suffix"))


# candidates

_EXPL = with_markers("SELECT marker_id, doc_id, src, dst FROM expl", X.EXPL)


@query(_EXPL)
def explanations_coverage(spark, sf):
    return N.explain(evidence(spark, sf))


@query(_EXPL)
def explanations_order(spark, sf):
    e = evidence(spark, sf)
    return C.explanations(e.kept, e.reports, e.order, "order")


@query(_EXPL)
def explanations_all_pairs(spark, sf):
    e = evidence(spark, sf)
    return C.explanations(e.kept, e.reports, e.order, "all_pairs")


@query(with_markers("SELECT marker_id, doc_id, src, dst FROM expl", *TIME))
def explanations_time_meme(spark, sf):
    return N.explain(evidence(spark, sf), "time")


@query(_EXPL)
def explanations_time_marker(spark, sf):
    """Control: with the marker as unit, time alone has the same candidates."""
    return N.explain(evidence(spark, sf), "time", "marker")


@query(with_markers("SELECT DISTINCT marker_id, doc_id FROM expl", X.EXPL))
def universe(spark, sf):
    return C.universe(N.explain_sets(evidence(spark, sf)))


@query(with_markers("SELECT k.marker_id, k.doc_id FROM kept k WHERE EXISTS (SELECT 1 FROM rep r WHERE r.marker_id = k.marker_id AND r.outlet = k.outlet AND r.pub_rank < k.pub_rank) AND NOT EXISTS (SELECT 1 FROM expl x WHERE x.marker_id = k.marker_id AND x.doc_id = k.doc_id)", X.EXPL))
def self_only_reports(spark, sf):
    e = evidence(spark, sf)
    return C.self_only(e.kept, e.reports, N.explain_sets(e))


@query(with_markers("SELECT 'substring' AS evidence, (SELECT count(*) FROM (SELECT DISTINCT src, dst FROM expl)) AS edges UNION ALL SELECT 'time', (SELECT count(*) FROM (SELECT DISTINCT src, dst FROM texpl))", X.EXPL, X.REACH, X.MEMES, X.EXPL_TIME.format(items="kept").replace("expl AS", "texpl AS", 1)))
def candidate_edge_counts(spark, sf):
    e = evidence(spark, sf)
    count = lambda kind: V.collapsed(N.explain_sets(e, kind)).select("dst", F.explode("sources").alias("src")).distinct().agg(F.lit(kind).alias("evidence"), F.count(F.lit(1)).alias("edges"))
    return count("substring").unionByName(count("time"))


# cover

_NET = with_markers("SELECT src, dst, rank, gain FROM net", *GRAPH)


@query(_NET)
def greedy_per_target(spark, sf):
    return V.greedy_cover(N.explain_sets(evidence(spark, sf)))


@query(_NET)
def greedy_driver_lazy(spark, sf):
    return V.greedy_cover(N.explain_sets(evidence(spark, sf)), strategy="driver_lazy")


@query(_NET)
def greedy_rounds(spark, sf):
    """One edge a round, all gains taken anew: to the end."""
    return V.greedy_cover(N.explain_sets(evidence(spark, sf)), strategy="rounds")


_SMALLEST = [
    "item AS (SELECT dst, sources, count(*) AS n FROM (SELECT dst, marker_id, doc_id, list_sort(list(DISTINCT src)) AS sources FROM expl GROUP BY ALL) GROUP BY ALL)",
    "src_of AS (SELECT dst, list_sort(list(DISTINCT s)) AS names FROM (SELECT dst, unnest(sources) AS s FROM item) GROUP BY dst)",
    "mask AS (SELECT DISTINCT dst, list_sum(list_transform(sources, lambda s: 1 << (list_position(names, s) - 1)::BIGINT))::BIGINT AS m FROM item JOIN src_of USING (dst))",
    "need AS (SELECT * FROM mask a WHERE NOT EXISTS (SELECT 1 FROM mask b WHERE b.dst = a.dst AND b.m <> a.m AND (b.m & a.m) = b.m))",
    "tried AS (SELECT dst, unnest(range(0, (1 << len(names))::BIGINT)) AS c FROM src_of)",
    "least AS (SELECT dst, min(bit_count(c)) AS smallest FROM tried t WHERE NOT EXISTS (SELECT 1 FROM need n WHERE n.dst = t.dst AND (n.m & t.c) = 0) GROUP BY dst)",
]


@query(with_markers("SELECT l.dst, l.smallest::INT AS smallest, g.n AS greedy FROM least l JOIN (SELECT dst, count(*) AS n FROM net GROUP BY dst) g USING (dst)", *GRAPH, *_SMALLEST))
def smallest_cover(spark, sf):
    """Edges of the smallest cover of each target, and of the greedy one."""
    x = staged(V.collapsed(N.explain_sets(evidence(spark, sf))), "explanations")
    picks = V.greedy_per_target(x).groupBy("dst").agg(F.count(F.lit(1)).alias("greedy"))
    return V.smallest_cover(x).select("dst", "smallest").join(picks, "dst")


@query(with_markers("SELECT src, dst, rank, gain FROM net WHERE rank <= 100", *GRAPH))
def network_top100(spark, sf):
    return V.greedy_cover(N.explain_sets(evidence(spark, sf)), 100)


@query(with_markers("SELECT src, dst, rank, gain FROM top JOIN (SELECT a FROM lab WHERE b = (SELECT b FROM lab GROUP BY b ORDER BY count(*) DESC, b LIMIT 1)) ON a = src", *GRAPH, "top AS (SELECT * FROM net WHERE rank <= 100)", "und AS (SELECT src AS a, dst AS b FROM top UNION SELECT dst, src FROM top)", "conn AS (SELECT a, a AS b FROM und UNION SELECT c.a, u.b FROM conn c JOIN und u ON c.b = u.a)", "lab AS (SELECT a, min(b) AS b FROM conn GROUP BY a)"))
def network_components(spark, sf):
    return V.largest_component(staged(V.greedy_cover(N.explain_sets(evidence(spark, sf)), 100), "net"))


@query("SELECT 0::BIGINT AS rank WHERE false")
def gain_violations(spark, sf):
    return Q.gain_violations(V.greedy_cover(N.explain_sets(evidence(spark, sf))))


@query(with_markers("SELECT (SELECT count(*) FROM net) AS edges, (SELECT sum(gain)::BIGINT FROM net) AS covered, (SELECT count(*) FROM (SELECT DISTINCT marker_id, doc_id FROM expl)) AS explainable", *GRAPH))
def cover_objective(spark, sf):
    x = staged(V.collapsed(N.explain_sets(evidence(spark, sf))), "explanations")
    return V.greedy_cover(x).agg(F.count(F.lit(1)).alias("edges"), F.sum("gain").alias("covered")).join(F.broadcast(x.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("explainable"))))


# baselines

@query(with_markers("SELECT src, dst, rank, gain FROM net", *TIME, *X.GREEDY))
def time_only_network(spark, sf):
    return V.greedy_cover(N.explain_sets(evidence(spark, sf), "time"))


@query(with_markers("SELECT src, dst, rank, gain FROM net", X.REACH, X.MEMES, X.FIRST, X.EXPL_TIME.format(items="firsts"), *X.GREEDY))
def time_only_first_items(spark, sf):
    return V.greedy_cover(N.explain_sets(evidence(spark, sf), "time", items="first"))


@query(with_markers("SELECT src, dst, row_number() OVER (ORDER BY md5('7|' || src || '|' || dst)) AS rank FROM (SELECT DISTINCT src, dst FROM expl)", X.EXPL))
def random_ranking(spark, sf):
    return V.random_ranking(N.explain(evidence(spark, sf)), 7)


@query(with_markers("SELECT (SELECT count(*) FROM toks) AS articles, (SELECT sum(len(words))::BIGINT FROM toks) AS total_words, (SELECT count(*) FROM mk) AS markers, (SELECT count(DISTINCT doc_id) FROM rep) AS articles_with_reports, (SELECT count(*) FROM rep) AS reports, (SELECT count(*) FROM kept) AS reports_kept"))
def size_counters(spark, sf):
    e = evidence(spark, sf)
    return Q.size_counters(e.corpus, e.markers, e.reports, e.kept)


@query(with_markers("SELECT (SELECT count(*) FROM rep) AS all_reports, (SELECT count(*) FROM kept) AS heuristic, (SELECT count(*) FROM exact) AS exact", X.EXACT))
def reduction_counts(spark, sf):
    e = evidence(spark, sf)
    one = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    return one(e.reports, "all_reports").join(F.broadcast(one(e.kept, "heuristic"))).join(F.broadcast(one(R.minimise(e.reports, e.order, "exact"), "exact")))


@query("SELECT doc_id, (('0x' || substr(md5('1|demo|' || doc_id), 1, 8))::BIGINT / 4294967296.0)::DOUBLE AS u FROM documents")
def seeded_draws(spark, sf):
    return K.table(spark, sf, "documents").select("doc_id", draw(1, "demo", F.col("doc_id")).alias("u"))
