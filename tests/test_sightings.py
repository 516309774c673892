import random

from pyspark.sql import DataFrame

from reuse_graph.operators import candidates as C
from reuse_graph.operators import cover as V
from reuse_graph.plans import network as N


def test_cover_by_sightings_equals_cover_of_listed_pairs(spark, monkeypatch):
    """Ties in time and gain, an outlet with several items of a marker, null names; no list of earlier users is made."""
    rng = random.Random(5)
    rows = [(f"m{rng.randrange(12)}", i, rng.choice(["a", "b", "é", "z", "Z", "", None]), rng.randrange(30)) for i in range(150)]
    rep = spark.createDataFrame(rows, "marker_id string, doc_id long, outlet string, pub_rank long")
    order = spark.createDataFrame([("m0", "m1"), ("m0", "m2"), ("m3", "m1")], "upper string, lower string")
    for k in (None, 5):
        listed = V.greedy_cover(C.explanations(rep, rep, order, via="order"), k).collect()
        found = V.ranked(V.greedy_by_sightings(rep, C.lifted(rep, order), k), k).collect()
        assert found == listed and len(found) >= 5
    monkeypatch.setattr(C, "source_sets", None)
    assert isinstance(N.infer_from_reports(rep, order), DataFrame)
    assert N.infer_from_reports(rep.limit(0), order).count() == 0
