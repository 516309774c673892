import random
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from reuse_graph.operators import candidates as C
from reuse_graph.operators import cover as V
from reuse_graph.operators import markers as M
from reuse_graph.operators import metrics as Q
from reuse_graph.operators import order as O
from reuse_graph.operators import reports as R
from reuse_graph.operators import seeds as S
from reuse_graph.operators import synth as Y
from reuse_graph.plans import network as N
from reuse_graph.sources import corpus as K

CORPUS = "doc_id long, outlet string, pub_rank long, words array<string>"
GOLDEN = [(0, "A", "a b c d e"), (1, "B", "x a b c d y"), (2, "C", "b c d z")]


def make(spark, rows):
    return spark.createDataFrame([(i, o, i, t.split()) for i, o, t in rows], CORPUS)


def random_rows(seed):
    rng = random.Random(seed)
    return [(i, rng.choice("ABCD"), " ".join(rng.choice("abc") for _ in range(rng.randrange(4, 13)))) for i in range(rng.randrange(3, 8))]


def brute_markers(rows, least=2, outlets=2):
    """n-gram -> documents, for n-grams that no one-word extension covers as well."""
    held = {}
    for i, _, t in rows:
        w = t.split()
        for a in range(len(w)):
            for b in range(a + 1, len(w) + 1):
                held.setdefault(tuple(w[a:b]), set()).add(i)
    where = {i: o for i, o, _ in rows}
    words = {x for g in held for x in g}
    ok = {}
    for g, docs in held.items():
        if len(g) >= least and len({where[d] for d in docs}) >= outlets and not any(held.get(e) == docs for x in words for e in ((x, *g), (*g, x))):
            ok[" ".join(g)] = docs
    return ok


def text_key(df, e):
    t = e.select("marker_id", F.array_join("words", " ").alias("m"))
    return df.join(t, "marker_id")


def test_golden_trace(spark):
    e = N.gather(make(spark, GOLDEN), 2)
    assert {r["marker"]: r["n_docs"] for r in M.text_of(e.markers).collect()} == {"a b c d": 2, "b c d": 3}
    assert e.order.count() == 1 and e.memes.select("meme_id").distinct().count() == 1 and e.reports.count() == 5
    pairs = lambda df: {(r["m"], r["doc_id"]) for r in text_key(df, e.markers).collect()}
    kept = {("a b c d", 0), ("a b c d", 1), ("b c d", 1), ("b c d", 2)}
    assert pairs(e.kept) == kept
    assert pairs(R.minimise(e.reports, e.order, "exact")) == kept - {("b c d", 1)}
    assert {(r["src"], r["dst"]) for r in N.explain(e).select("src", "dst").distinct().collect()} == {("A", "B"), ("A", "C"), ("B", "C")}
    net = V.greedy_cover(N.explain(e)).collect()
    assert [(r["src"], r["dst"], r["gain"]) for r in sorted(net, key=lambda r: r["rank"])] == [("A", "B", 2), ("A", "C", 1)]


@pytest.mark.parametrize("seed", range(4))
def test_markers_by_every_strategy_equal_brute_force(spark, seed):
    rows = random_rows(seed)
    corpus, want = make(spark, rows), brute_markers(rows)
    for strategy in ("seed_bucket", "pair_match", "doubling"):
        found, cover = M.markers(corpus, 2, 2, strategy)
        got = {}
        for r in text_key(cover, found).collect():
            got.setdefault(r["m"], set()).add(r["doc_id"])
        assert got == want, strategy


def above_or_equal(above, m):
    return {m} | above.get(m, set())


def greatest(above, m, held):
    """Maximal members of held that contain m or are m."""
    some = above_or_equal(above, m) & held
    return {x for x in some if not above.get(x, set()) & some}


def least_above(above, m, held):
    some = above.get(m, set()) & held
    return {x for x in some if not any(y in some and x in above.get(y, set()) for y in some)}


def one_by_one(reports, above, rng):
    """The published elimination: reports in any order, each judged by the reports that are left. Documents are ranks."""
    left, order = set(reports), list(reports)
    rng.shuffle(order)
    in_doc = lambda d: {m for m, e in left if e == d}
    for m2, d2 in order:
        higher = least_above(above, m2, in_doc(d2))
        earlier = [(m1, d1) for m1, d1 in reports if d1 < d2 and m1 in above_or_equal(above, m2)]
        if higher and all(any(w in above_or_equal(above, h) for h in higher for w in greatest(above, m1, in_doc(d1))) for m1, d1 in earlier):
            left.discard((m2, d2))
    return left


def evidence_kept(kept, reports, above):
    """Eqs. 2 and 3 as they stand, for documents in strict order."""
    recorded = all(any(e == d and n in above_or_equal(above, m) for n, e in kept) for m, d in reports)
    related = lambda m1, d1, m2, d2: d1 < d2 and m1 in above_or_equal(above, m2)
    edges = all(
        any(e1 == d1 and n1 in above_or_equal(above, m1) and e2 == d2 and n2 in above_or_equal(above, m2) and related(n1, e1, n2, e2) for n1, e1 in kept for n2, e2 in kept)
        for m1, d1 in reports
        for m2, d2 in reports
        if related(m1, d1, m2, d2)
    )
    return recorded and edges


def smallest_sets(reports, above):
    """All smallest sets of reports that keep the evidence, by trying every subset."""
    for k in range(len(reports) + 1):
        found = [set(c) for c in combinations(reports, k) if evidence_kept(c, reports, above)]
        if found:
            return found
    return []


@pytest.mark.parametrize("seed", range(6))
def test_minimisation(spark, seed):
    rows = random_rows(100 + seed)
    e = N.gather(make(spark, rows), 2, reduce="none")
    above = {}
    for r in e.order.collect():
        above.setdefault(r["lower"], set()).add(r["upper"])
    all_reports = [(r["marker_id"], r["doc_id"]) for r in e.reports.collect()]
    keys = lambda df: {(r["marker_id"], r["doc_id"]) for r in df.collect()}
    exact, heuristic = R.minimise(e.reports, e.order, "exact"), R.minimise(e.reports, e.order)
    assert all(keys(exact) == one_by_one(all_reports, above, random.Random(k)) for k in range(5))
    if len(all_reports) <= 12:
        assert smallest_sets(all_reports, above) == [keys(exact)]
    assert keys(exact) <= keys(heuristic)
    for kept in (exact, heuristic):
        assert R.unrecorded(kept, e.reports, e.order).isEmpty() and R.lost_edges(kept, e.reports, e.order).isEmpty()
        assert evidence_kept(keys(kept), all_reports, above) and R.lost_relations(kept, e.reports, e.order).isEmpty()
    # The checker sees what is missing: without any one report of the exact set some evidence is lost.
    for r in sorted(keys(exact))[:2]:
        less = exact.filter(~((F.col("marker_id") == r[0]) & (F.col("doc_id") == r[1])))
        lost = not R.lost_relations(less, e.reports, e.order).isEmpty() or not R.unrecorded(less, e.reports, e.order).isEmpty()
        assert lost
    forms = [C.explanations(e.reports, e.reports, e.order, via) for via in ("coverage", "order", "all_pairs")]
    rows = [{tuple(r) for r in f.select("marker_id", "doc_id", "src", "dst").collect()} for f in forms]
    assert rows[0] == rows[1] == rows[2]
    assert rows[0] == {tuple(r) for r in N.explain(e, "time", "marker").select("marker_id", "doc_id", "src", "dst").collect()}
    assert rows[0] <= {tuple(r) for r in N.explain(e, "time").select("marker_id", "doc_id", "src", "dst").collect()}


def test_extremal_elements_of_divisibility(spark):
    el = spark.range(1, 11).select(F.col("id").alias("element"))
    rows = [(a, b) for a in range(1, 11) for b in range(1, 11) if a > b and a % b == 0]
    order = spark.createDataFrame(rows, "upper long, lower long")
    two = el.filter("element = 2")
    assert {r["top"] for r in O.maximal_above(order, two, el).collect()} == {6, 8, 10}
    assert {r["next"] for r in O.least_greater(order, two, el).collect()} == {4, 6, 10}
    assert {tuple(r) for r in O.closure(O.hasse(order)).collect()} == set(rows)


def test_cover_strategies_agree(spark):
    rng = random.Random(5)
    rows = [(f"m{i}", i, s, d) for i in range(60) for d in ["x", "y", "z"][i % 3 :][:1] for s in rng.sample("abcdef", rng.randrange(1, 4))]
    expl = spark.createDataFrame(rows, "marker_id string, doc_id long, src string, dst string")
    nets = [[tuple(r) for r in V.greedy_cover(expl, strategy=s).orderBy("rank").select("src", "dst", "rank", "gain").collect()] for s in ("per_target", "driver_lazy", "rounds")]
    assert nets[0] == nets[1] == nets[2] and sum(x[3] for x in nets[0]) == 60
    assert Q.gain_violations(V.greedy_cover(expl)).isEmpty()


def test_support_is_monotone_and_anchors_keep_markers(spark):
    rows = [(i, "ABCD"[i % 4], " ".join(random.Random(i // 3).choice("abcdefgh") for _ in range(40))) for i in range(12)]
    c = make(spark, rows)
    n = lambda l, k: S.supported_seeds(S.seed_positions(c, l), k).count()
    assert n(3, 2) >= n(6, 2) >= n(12, 2) and n(6, 2) >= n(6, 3)
    held = {r["doc_id"] for r in M.markers(c, 10)[1].collect()}
    assert held <= {r["doc_id"] for r in S.anchor_filter(c, 4, 10).collect()}


def test_substring_evidence_beats_time_alone(spark):
    n = 40
    edges = Y.er_edges(spark, n, 1.0, 3)
    docs = N.staged(Y.documents(Y.infections(edges, n, 25, max_steps=5, seed=3), seed=3), "t")
    e, true = N.gather(docs.select("doc_id", "outlet", "pub_rank", "words"), 10), Y.truth(edges)
    ap = {k: Q.pr_summary(Q.pr_curve(V.greedy_cover(N.explain(e, k)), true), edges.count()).first()["average_precision"] for k in ("substring", "time")}
    assert ap["substring"] > ap["time"]


def test_null_models_keep_their_counts(spark):
    net = spark.createDataFrame([(0, f"n{i}", f"n{(i * 3 + 1) % 11}") for i in range(11) if i != (i * 3 + 1) % 11], "slice int, src string, dst string")
    k = net.count()
    for hashed in (False, True):
        move, swap = Q.null_models(net, 5, "move", hashed=hashed), Q.null_models(net, 5, "switch", factor=5, hashed=hashed)
        assert {r["n"] for df in (move, swap) for r in df.groupBy("replicate").agg(F.count_distinct("src", "dst").alias("n")).collect()} == {k}
        assert move.filter("src = dst").isEmpty() and swap.filter("src = dst").isEmpty()
        degree = lambda df, c: sorted((r[c], r["count"]) for r in df.groupBy(c).count().collect())
        one = swap.filter("replicate = 2")
        assert all(degree(one, c) == degree(net, c) for c in ("src", "dst"))
    assert Q.jaccard_distance(net, net).first()["distance"] == 0


def test_a_seed_in_a_third_of_all_documents(spark):
    """A common line, and long copies full of it: markers stay exact, and tails stay near what markers need."""
    rng = random.Random(8)
    line = "this line is found nearly everywhere indeed".split()
    fresh = lambda n: [f"w{rng.randrange(10**6)}" for _ in range(n)]
    long = [x for _ in range(60) for x in (*line, *fresh(5))]
    rows = [(i, "ABCDE"[i % 5], " ".join([*fresh(6), *line, *fresh(6)] if i % 3 == 0 else fresh(15))) for i in range(60)]
    rows += [(60, "A", " ".join(long)), (61, "B", " ".join([*fresh(3), *long, *fresh(2)]))]
    corpus, least = make(spark, rows), 5
    found, cover = M.markers(corpus, least)
    texts = {r["m"]: r["doc_id"] for r in text_key(cover, found).groupBy("m").agg(F.collect_set("doc_id").alias("doc_id")).collect()}
    assert set(texts) >= {" ".join(line), " ".join(long)} and len(texts[" ".join(line)]) == 22
    other, _ = M.markers(corpus, least, 2, "pair_match")
    assert {tuple(r["words"]) for r in found.collect()} == {tuple(r["words"]) for r in other.collect()}
    begun = S.tail_lengths(S.starts(corpus, M.supported_hits(corpus, least), least), least)
    whole = begun.agg(F.sum(F.col("run_end") - F.col("pos") + least), F.sum("tail_words")).first()
    assert whole[1] < whole[0] / 5  # not every common line carries the rest of the long copy


def brute_nodes(rows, least=2, outlets=2):
    """n-grams after which occurrences part, in enough outlets, and how many either test for redundancy removes."""
    at, where = {}, {i: o for i, o, _ in rows}
    for i, _, t in rows:
        w = t.split()
        for a in range(len(w)):
            for b in range(a + least, len(w) + 1):
                at.setdefault(tuple(w[a:b]), []).append((i, w[a - 1] if a else None, w[b] if b < len(w) else None))
    kept = right = left = nodes = 0
    for held in at.values():
        docs = {d for d, _, _ in held}
        follow = [x for _, _, x in held]
        if len({where[d] for d in docs}) < outlets or (None not in follow and len(set(follow)) == 1):
            continue
        nodes += 1
        same = lambda k: any({h[0] for h in held if h[k] == x} == docs for x in {h[k] for h in held} - {None})  # noqa: E731, B023
        r, l = same(2), same(1)
        right, left, kept = right + r, left + (not r and l), kept + (not r and not l)
    return nodes, right, left, kept


@pytest.mark.parametrize("seed", range(3))
def test_redundancy_shares_equal_brute_force(spark, seed):
    rows = random_rows(200 + seed)
    got = M.redundancy_shares(M.repeats(make(spark, rows), 2, every_start=True)).first()
    assert tuple(got) == brute_nodes(rows)


def test_smallest_cover_is_no_larger_than_the_greedy_one(spark):
    # Greedy takes the large set first and then needs two more; two sets are enough.
    sets = {"a": {1, 2, 3, 4}, "b": {1, 2, 5}, "c": {3, 4, 6}}
    rows = [(f"m{i}", i, s, "x") for s, held in sets.items() for i in held]
    expl = spark.createDataFrame(rows, "marker_id string, doc_id long, src string, dst string")
    assert V.smallest_cover(expl).first()["smallest"] == 2 and V.greedy_cover(expl).count() == 3


def test_slices_are_equal_after_a_filter_and_keep_apart(spark):
    rows = [(i * 7, "AB"[i % 2], "p q r s t" if i % 2 else f"x{i} p q r s") for i in range(22)]
    docs = K.sliced(make(spark, rows), 4)
    counts = {r["slice"]: r["count"] for r in docs.groupBy("slice").count().collect()}
    assert sorted(counts) == [0, 1, 2, 3] and max(counts.values()) - min(counts.values()) <= 1
    joint = {(r["words"][0].split(":")[0], " ".join(w.split(":")[1] for w in r["words"])) for r in M.markers(K.kept_apart(docs), 3)[0].collect()}
    apart = {(str(s), " ".join(r["words"])) for s in range(4) for r in M.markers(docs.filter(F.col("slice") == s), 3)[0].collect()}
    assert joint == apart and joint


def test_documents_without_an_event_come_last(spark):
    docs = spark.createDataFrame([(3, "A", ["x"]), (1, "A", ["x"]), (2, "B", ["x"]), (0, "B", ["x"])], "doc_id long, outlet string, words array<string>").withColumn("pub_rank", F.lit(0))
    events = spark.createDataFrame([(3, "2024-01-01 00:00:00"), (2, "2024-01-02 00:00:00")], "event_id long, ts string").withColumn("ts", F.to_timestamp_ntz("ts"))
    assert {r["doc_id"]: r["pub_rank"] for r in K.with_clock(docs, events).collect()} == {3: 0, 2: 1, 0: 2, 1: 3}


def test_empty_tables_give_empty_results(spark):
    none = make(spark, GOLDEN).limit(0)
    for strategy in ("seed_bucket", "pair_match", "doubling"):
        assert M.markers(none, 3, 2, strategy)[0].isEmpty()
    assert N.infer_network(none, 3).isEmpty()


def test_plans_have_no_cross_join(spark):
    c = make(spark, GOLDEN)
    p = S.seed_positions(c, 2)
    plan = S.runs(S.prune_positions(p, S.supported_seeds(p)))._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def repeat_rows(df):
    """Repeat -> its numbers and documents, with the documents of all its rows together."""
    out = {}
    for r in df.collect():
        kept = out.setdefault(tuple(r["words"]), {"docs": [], "head": None})
        kept["docs"] += r["docs"]
        if r["n_docs"] is not None:
            assert kept["head"] is None
            kept["head"] = (r["n_words"], r["n_docs"], r["n_outlets"], r["right_open"], r["left_open"], r["outlet_open"])
    assert all(len(x["docs"]) == len(set(x["docs"])) == x["head"][1] for x in out.values())
    return {w: (x["head"], sorted(x["docs"])) for w, x in out.items()}


@pytest.mark.parametrize("every_start", [False, True])
def test_hot_seeds_parted_on_the_cluster_give_the_same_repeats(spark, monkeypatch, every_start):
    monkeypatch.setattr(M, "DOCS_A_ROW", 2)
    rng = random.Random(5)
    rows = [(i, rng.choice("ABCD"), " ".join(rng.choice("ab") for _ in range(rng.randrange(4, 11)))) for i in range(9)]
    rows += [(20 + i, "ABC"[i % 3], f"q{i} the same first words then " + " ".join(rng.choice("xy") for _ in range(4))) for i in range(9)]
    corpus = make(spark, rows)
    want = repeat_rows(M.repeats(corpus, 2, every_start=every_start))
    assert len(want) > 20
    assert repeat_rows(M.repeats(corpus, 2, every_start=every_start, hot_words=25)) == want


def test_a_run_of_one_word_is_one_segment(spark, monkeypatch):
    """Tails that overlap count their words once: the seed of a long run is not hot, and no round parts it level by level."""
    rows = [(i, "ABC"[i % 3], " ".join([f"x{i}", *["na"] * (60 + 9 * i), f"y{i}"])) for i in range(4)]
    corpus, least = make(spark, rows), 5
    monkeypatch.setattr(M, "_parted", None)
    found = {" ".join(r["words"]): r["n_docs"] for r in M.repeats(corpus, least, hot_words=500, only="document").collect()}
    assert found == {g: len(d) for g, d in brute_markers(rows, least).items()} and len(found) > 1


def test_order_by_fingerprints_equals_all_pairs(spark):
    rng = random.Random(3)
    texts = {tuple(rng.choice("ab") for _ in range(rng.randrange(3, 14))) for _ in range(60)} | {("a",) * n for n in (3, 5, 6, 12, 13)}
    found = spark.createDataFrame([(" ".join(t), len(t), list(t)) for t in texts], "marker_id string, n_words long, words array<string>")
    forms = [{tuple(r) for r in O.marker_order(found, 3, s).collect()} for s in ("seed_index", "all_pairs")]
    assert forms[0] == forms[1] and len(forms[0]) > 50 and not O.places(found, 3).isEmpty()


def test_stage_tables_are_made_when_asked_for(spark, monkeypatch):
    """Coverage needs no order over markers, and the network of substring evidence no memes."""
    e = N.gather(make(spark, GOLDEN), 2)
    monkeypatch.setattr(O, "memes", None)
    assert not N.explain(e).isEmpty()
    monkeypatch.setattr(O, "marker_order", None)
    assert N.gather(make(spark, GOLDEN), 2).coverage.count() == 5


def test_sweep_shuffles_anchored_windows_only(spark, tmp_path, monkeypatch):
    """Counts by length equal those over all windows, which from ten words on are never listed; no copy of the words is written."""
    from reuse_graph.catalog import methods

    rng = random.Random(4)
    same = " ".join(f"c{i}" for i in range(70))
    rows = [(i, f"s{i % 2}", f"{' '.join(f'w{rng.randrange(10**6)}' for _ in range(40))} {same if i < 4 else ''}") for i in range(8)]
    spark.createDataFrame(rows, "doc_id long, source string, text string").write.parquet(f"{tmp_path}/documents.parquet")
    every = {n: S.supported_seeds(S.seed_positions(methods.corpus(spark, str(tmp_path)), n)).count() for n in (5, 10, 20, 50, 100)}
    listed, plain = [], S.seed_positions
    monkeypatch.setattr(S, "seed_positions", lambda c, n: listed.append(n) or plain(c, n))
    monkeypatch.setattr(methods, "staged", None)
    got = {r["min_words"]: r["seeds"] for r in methods.QUERIES["constraint_sweep_l"](spark, str(tmp_path)).collect()}
    assert got == every == {5: 66, 10: 61, 20: 51, 50: 21, 100: 0} and listed == [5]
