import random

from reuse_graph.operators import candidates as C
from reuse_graph.operators import cover as V
from reuse_graph.operators import order as O
from reuse_graph.operators import reports as R
from reuse_graph.plans import network as N


def gathered(spark, seed: int) -> N.Evidence:
    rng = random.Random(seed)
    docs = [(i, f"o{rng.randrange(4)}", i, [rng.choice("abc") for _ in range(rng.randrange(4, 40))]) for i in range(12)]
    return N.gather(spark.createDataFrame(docs, "doc_id long, outlet string, pub_rank long, words array<string>"), 2)


def test_documents_tell_what_is_maximal_and_what_belongs_together(spark):
    """Against the joins with all pairs of the order."""
    for seed in (1, 2):
        e = gathered(spark, seed)
        flags = R.flagged(e.reports, e.order).select("marker_id", "doc_id", "is_maximal")
        found = e.marks.select("marker_id", "doc_id", "is_maximal")
        assert sorted(map(tuple, found.collect())) == sorted(map(tuple, flags.collect())) and flags.filter("not is_maximal").count() > 10
        assert sorted(map(tuple, e.memes.collect())) == sorted(map(tuple, O.memes(e.order, e.markers).collect()))
        assert sorted(map(tuple, e.kept.collect())) == sorted(map(tuple, R.minimise(e.reports, e.order).select(*e.kept.columns).collect()))


def test_explanations_and_memes_need_no_order(spark):
    e = gathered(spark, 3)
    for kind in ("substring", "time"):
        assert N.explain(e, kind).count() > 0
    assert "order" not in vars(e)


def test_documents_with_one_id_still_go_by_the_order(spark):
    docs = [(1, "a", 1, list("abcd")), (2, "b", 2, list("xabcdy")), (3, "c", 3, list("bcz")), (3, "c", 3, list("q"))]
    e = N.gather(spark.createDataFrame(docs, "doc_id long, outlet string, pub_rank long, words array<string>"), 2)
    assert e.held is None and sorted(map(tuple, e.kept.collect())) == sorted(map(tuple, R.minimise(e.reports, e.order).collect()))


def test_sources_in_one_row_are_those_of_the_pairs(spark):
    e = gathered(spark, 4)
    sets = N.explain_sets(e)
    pairs = C.explanations(e.kept, e.reports, e.order, "all_pairs")
    assert sorted(map(tuple, C.one_by_one(sets).collect())) == sorted(map(tuple, pairs.collect()))
    assert sorted(map(tuple, V.collapsed(sets).collect())) == sorted(map(tuple, V.collapsed(pairs).collect()))
    assert V.greedy_cover(sets).collect() == V.greedy_cover(pairs).collect()
