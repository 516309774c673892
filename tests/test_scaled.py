import random

from pyspark.sql import functions as F

from reuse_graph.operators import candidates as C
from reuse_graph.functions import words as W
from reuse_graph.operators import order as O
from reuse_graph.plans import network as N


def test_reports_of_one_meme_meet_its_sightings_in_many_tasks(spark):
    """One meme holds all reports: its sightings go to its markers, and the links stay those of the joined tables."""
    rng = random.Random(1)
    rows = [(f"m{rng.randrange(40)}", i, rng.choice([None, "o0", "o1", "o2"]), rng.choice([None, *range(60)])) for i in range(400)]
    rep = spark.createDataFrame(rows, "marker_id string, doc_id long, outlet string, pub_rank long")
    memes = spark.createDataFrame([(f"m{i}", "m0" if i < 38 else f"m{i}") for i in range(40)], "marker_id string, meme_id string")
    of = {r["marker_id"]: r["meme_id"] for r in memes.collect()}
    links = {(m, d, o2, o) for m, d, o, at in rows for m2, _, o2, seen in rows if of[m] == of[m2] and None not in (o, o2, at, seen) and o != o2 and seen < at}
    found = C.time_only_sets(rep, rep, memes)
    assert {tuple(r) for r in C.one_by_one(found).collect() if r["src"] is not None} == links
    spark.conf.set("spark.sql.adaptive.enabled", "false")  # else small tasks are put together
    try:
        assert C.time_only_sets(rep, rep, memes).filter("marker_id < 'm38'").select(F.spark_partition_id()).distinct().count() > 1
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", "true")


def test_long_chains_settle_in_few_rounds(spark):
    """Contracted in tasks first: a chain whose ends are far apart, edges in any order."""
    n = 3000
    chain = [(f"c{i:05}", f"c{i + 1:05}") for i in range(n)] + [("d1", "d2"), ("d2", "d1")]
    random.Random(2).shuffle(chain)
    order = spark.createDataFrame(chain, "upper string, lower string").repartition(3)
    nodes = spark.createDataFrame([(x,) for x in sorted({x for e in chain for x in e} | {"e"})], "marker_id string")
    found = dict(map(tuple, O.memes(order, nodes, 4).collect()))
    assert found == {x: "c00000" if x[0] == "c" else "d1" if x[0] == "d" else "e" for x in found} and len(found) == n + 4


def held_markers(spark, seed: int, least: int = 2, words: str = "abc", twice: bool = False) -> N.Evidence:
    rng = random.Random(seed)
    docs = [(i, f"o{rng.randrange(4)}", i, [rng.choice(words) for _ in range(rng.randrange(4, 40))]) for i in range(14)]
    docs += [(50 + i, f"o{i}", 50 + i, list(words) * 9) for i in range(2)]  # one marker many times in another
    e = N.gather(spark.createDataFrame(docs, "doc_id long, outlet string, pub_rank long, words array<string>"), least)
    return N.Evidence(e.corpus.unionByName(e.corpus.filter("doc_id = 51")), e.markers, e.coverage, least) if twice else e


def test_homes_tell_the_whole_order(spark):
    """Against each marker with each; each pair once, and nothing is shuffled behind the documents."""
    for seed, least, words in ((1, 2, "abc"), (2, 3, "ab"), (3, 2, "a")):
        e = held_markers(spark, seed, least, words)
        pairs = O.marker_order(e.markers, least, "all_pairs").collect()
        assert len(pairs) > 10 and sorted(map(tuple, e.order.collect())) == sorted(map(tuple, pairs))
    plan = e.homes._jdf.queryExecution().executedPlan().toString().count("Exchange")
    assert plan == O.marker_order(e.markers, least, "homes", e.homes)._jdf.queryExecution().executedPlan().toString().count("Exchange")


def test_kinds_of_containment_without_words(spark):
    """Against the words themselves; markers of many lengths, runs of one word, two documents with one id."""
    for seed, least, words, twice in ((1, 2, "abc", False), (2, 3, "ab", False), (3, 2, "a", False), (4, 2, "abc", True)):
        e = held_markers(spark, seed, least, words, twice)
        of = {r["marker_id"]: r["words"] for r in e.markers.collect()}
        kinds = e.compared.select("upper", "lower", W.is_prefix(F.col("l"), F.col("u")), W.is_suffix(F.col("l"), F.col("u")))
        found = sorted(map(tuple, kinds.collect()))
        pairs = O.marker_order(e.markers, least, "all_pairs").collect()
        assert found == sorted((u, l, of[u][: len(of[l])] == of[l], of[u][-len(of[l]) :] == of[l]) for u, l in pairs)
        assert e.told_apart != twice
        assert twice or "words" not in e.compared._jdf.queryExecution().optimizedPlan().toString().split("MapInArrow")[0]


def test_pairs_travel_as_hashes_and_lose_no_sighting(spark, monkeypatch):
    """An order with two markers of one hash goes by name, with the same rows."""
    rng = random.Random(5)
    rows = [(f"m{rng.randrange(12)}", i, f"o{rng.randrange(3)}", rng.randrange(50)) for i in range(60)]
    pairs = [(f"m{a}", f"m{b}") for a in range(14) for b in range(14) if a < b and rng.random() < 0.4]
    rep, order = spark.createDataFrame(rows, "marker_id string, doc_id long, outlet string, pub_rank long"), spark.createDataFrame(pairs, "upper string, lower string")
    links = {(m, d, o2, o) for m, d, o, at in rows for up, _, o2, seen in rows if (up == m or (up, m) in pairs) and o != o2 and seen < at}
    for via in ("order", "all_pairs"):
        assert sorted(map(tuple, C.explanations(rep, rep, order, via).collect())) == sorted(links)
    plan = lambda: C.lifted(rep, order)._jdf.queryExecution().optimizedPlan().toString()
    joined = next(x for x in plan().splitlines() if "strategy=shuffle_hash" in x)
    assert "xxhash64(upper" in plan() and "Inner" in joined
    monkeypatch.setattr(C, "hashes_differ", lambda *_: False)
    for via in ("order", "all_pairs"):
        assert sorted(map(tuple, C.explanations(rep, rep, order, via).collect())) == sorted(links)
    assert "xxhash64(" not in plan()



def test_markers_of_one_family_have_many_homes(spark):
    """Documents that all hold the same markers share the work of laying them out."""
    base = list("abcdefghij")
    docs = [(i, f"o{i % 3}", i, base[: 4 + j] + [f"x{i}{j}", *base[j:], f"y{i}"]) for i in range(20) for j in (i % 6,)]
    e = N.gather(spark.createDataFrame(docs, "doc_id long, outlet string, pub_rank long, words array<string>"), 2)
    own = e.homes.select("doc_id", F.explode("held").alias("h")).filter("h.own").select("doc_id", "h.marker_id").collect()
    assert len(own) == len({r["marker_id"] for r in own}) == e.markers.count() and len({r["doc_id"] for r in own}) > 4
