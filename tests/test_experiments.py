import random

import numpy as np
from pyspark.sql import functions as F

from reuse_graph.catalog import experiments as E
from reuse_graph.operators import metrics as Q
from reuse_graph.operators import synth as Y


def test_settings_are_those_of_the_experiments():
    assert (E.FULL_NODES, E.FULL_INFECTIONS, E.REPEATS, E.TIMED_NODES, E.BATCHES) == (500, {"er": 300, "scale_free": 1200}, 1000, (100, 300, 1000, 3000), 4)


def test_stability_covers_every_two_consecutive_slices(spark):
    rng = random.Random(1)
    nets = spark.createDataFrame([(s, f"n{a}", f"n{b}") for s in range(4) for a in range(8) for b in rng.sample(range(8), 2) if a != b], "slice int, src string, dst string")
    rows = E.stability(nets, 4, repeats=20, factor=2).collect()
    assert {(r["slice"], r["model"]) for r in rows} == {(s, m) for s in range(3) for m in ("move", "switch")}
    assert len(rows) == 6 and all(0 <= r["least"] <= r["mean"] <= 1 and 0 < r["p_value"] <= 1 for r in rows)


def test_distances_count_empty_slices(spark):
    nets = spark.createDataFrame([(0, "a", "b"), (0, "b", "c"), (1, "a", "b"), (4, "a", "b")], "slice int, src string, dst string")
    got = {r["slice"]: r["distance"] for r in Q.slice_distances(nets, 5).collect()}
    assert got == {0: 0.5, 1: 1.0, 2: 0.0, 3: 1.0}


def test_swaps_of_many_replicates_equal_swaps_one_by_one():
    """The joint kernel against a loop over one replicate, on the same md5 draws."""
    rng = random.Random(2)
    edges = np.array(sorted({(a, b) for a in range(7) for b in rng.sample(range(7), 3) if a != b}), dtype=np.int64)
    got, done = Q._switched(edges, 7, [0, 3], 40, 5, True)
    for k, r in enumerate((0, 3)):
        src, dst, held, accepted = edges[:, 0].tolist(), edges[:, 1].tolist(), {tuple(e) for e in edges.tolist()}, 0
        for t in range(40):
            i, j = (int(Q._md5_draws(5, "swap", r, t, side) * len(edges)) for side in "ij")
            new = (src[i], dst[j]), (src[j], dst[i])
            if i != j and all(a != b for a, b in new) and not held & set(new):
                held = held - {(src[i], dst[i]), (src[j], dst[j])} | set(new)
                dst[i], dst[j] = dst[j], dst[i]
                accepted += 1
        assert dst == got[k].tolist() and accepted == done[k] > 0


def test_grown_network_prefers_nodes_of_high_degree(spark):
    rows = Y.scale_free_edges(spark, 2000, seed=3).collect()
    edges = {(r["src"], r["dst"]) for r in rows}
    assert len(edges) == len(rows) == 1999 and all(a != b for a, b in edges)
    assert {max(e) for e in edges} == set(range(1, 2000))  # one edge for each new node
    degree = lambda k: np.bincount([r[k] for r in rows], minlength=2000)
    # Hubs: at one edge a node, a random graph of 2000 nodes has a degree over 10 with a chance of about 2e-5.
    assert degree("dst").max() > 10 and degree("src").max() > 10


def test_document_ids_are_dense_and_ordered(spark):
    docs = Y.documents(Y.infections(Y.er_edges(spark, 20, 1.0, 2), 20, 8, max_steps=4, seed=2), seed=2)
    rows = docs.orderBy("pub_rank").select("doc_id", "pub_rank", "step", "infection", F.substring("outlet", 2, 9).cast("int").alias("o")).collect()
    assert [r["pub_rank"] for r in rows] == list(range(len(rows))) == [r["doc_id"] for r in rows]
    assert [(r["step"], r["infection"], r["o"]) for r in rows] == sorted((r["step"], r["infection"], r["o"]) for r in rows)
