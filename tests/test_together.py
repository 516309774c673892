import random

import pyarrow as pa
from pyspark.sql import functions as F

from reuse_graph.operators import candidates as C
from reuse_graph.operators import cover as V
from reuse_graph.operators import markers as M
from reuse_graph.sources import corpus as K


def test_slices_are_cut_without_moving_words(spark):
    docs = spark.range(40, numPartitions=3).select("id", (F.col("id") * 7 - 5).alias("doc_id")).select("doc_id", F.lit("A").alias("outlet"), F.col("doc_id").alias("pub_rank"), F.array(F.lit("p")).alias("words"))
    cut = K.sliced(docs, 3)
    assert "Exchange" not in cut._jdf.queryExecution().toString()
    assert {r["doc_id"]: r["slice"] for r in cut.collect()} == {i * 7 - 5: i * 3 // 40 for i in range(40)}
    few = {r["doc_id"]: r["slice"] for r in K.sliced(docs.filter("doc_id < 9"), 4).collect()}
    assert few == {-5: 0, 2: 2}
    twice = K.sliced(docs.unionByName(docs), 4).groupBy("slice").count().collect()
    assert sorted((r["slice"], r["count"]) for r in twice) == [(i, 20) for i in range(4)]
    assert K.sliced(docs.limit(0), 4).isEmpty()


def test_seeds_of_a_part_are_one_call():
    """Two seeds, one of them held by two different n-grams with the same fingerprints, and one that one outlet uses."""
    at = lambda *n: [{"at": i, "n": k, "left": v} for i, k, v in n]
    rows = [
        (1, 1, 2, 7, "A", "a b c d".split(), at((0, 4, None))),
        (1, 1, 2, 8, "B", "a b c e".split(), at((0, 4, 5))),
        (1, 1, 2, 9, None, "x y z".split(), at((0, 3, None))),
        (1, 1, 2, 3, "A", "x y z".split(), at((0, 3, None))),
        (1, 2, 2, 7, "A", "q r".split(), at((0, 2, 1))),
        (1, 2, 2, 8, "B", "q r".split(), at((0, 2, 2))),
        (2, 2, 2, 7, "A", "s t".split(), at((0, 2, 1))),
        (2, 2, 2, 9, "A", "s t".split(), at((0, 2, 2))),
    ]
    kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.string(), pa.list_(pa.string()), pa.list_(pa.struct([("at", pa.int32()), ("n", pa.int32()), ("left", pa.int64())]))]
    table = pa.table([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=["fp1", "fp2", "depth", "doc_id", "outlet", "segment", "at"])
    found = {" ".join(r["words"]): (r["docs"], r["n_outlets"]) for r in M._repeats_of_groups(2, "document")(table).to_pylist()}
    assert found == {"a b c": ([7, 8], 2), "x y z": ([3, 9], 2), "q r": ([7, 8], 2)}


def test_sets_are_counted_before_they_carry_names(spark):
    """Ties in time, an outlet with several documents, its own sightings, missing times and outlets: as item by item."""
    rng = random.Random(4)
    rows = [(f"m{rng.randrange(6)}", i, rng.choice(["a", "b", "é", "Z", None]), rng.choice([*range(12), None])) for i in range(120)]
    rep = spark.createDataFrame(rows, "marker_id string, doc_id long, outlet string, pub_rank long")
    memes = spark.createDataFrame([(f"m{i}", f"m{i // 2 * 2}") for i in range(6)], "marker_id string, meme_id string")
    held = rep.join(memes, "marker_id")
    for on, items, first in (("marker_id", rep, C.earliest(rep)), ("meme_id", held, C.earliest(held, "meme_id"))):
        listed = V.collapsed(C.source_sets(items, first, on)).collect()
        sets = C.weighted_sets(items, first, on)
        counted = sets.groupBy("dst", "sources").agg(F.sum("n").alias("n")).collect()
        assert sorted((r["dst"], r["sources"], r["n"]) for r in counted) == sorted((r["dst"], r["sources"], r["n"]) for r in listed) and len(listed) > 9
