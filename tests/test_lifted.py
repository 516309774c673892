import random
from collections import defaultdict

from reuse_graph.operators import candidates as C


def made(spark, outlets: int):
    rng = random.Random(outlets)
    rows = [(f"m{rng.randrange(15)}", i, rng.choice([None, *[f"o{k}" for k in range(outlets)]]), rng.choice([None, *range(60)])) for i in range(400)]
    pairs = [(f"m{a}", f"m{b}") for a in range(15) for b in range(15) if a < b and rng.random() < 0.3] + [("m0", "m99")]
    return rows, pairs, spark.createDataFrame(rows, "marker_id string, doc_id long, outlet string, pub_rank long"), spark.createDataFrame(pairs, "upper string, lower string")


def test_sightings_travel_along_an_order_without_a_row_for_each_outlet(spark):
    """Against plain Python; more outlets than one row takes, null outlets and times, markers without reports."""
    for outlets in (3, 2 * C.WIDTH + 5):
        rows, pairs, rep, order = made(spark, outlets)
        least = defaultdict(lambda: 10**9)
        for m, _, o, at in rows:
            for to in [m, *[lo for up, lo in pairs if up == m]]:
                if o is not None and at is not None:
                    least[to, o] = min(least[to, o], at)
        found = C.lifted(rep, order)
        assert sorted(map(tuple, found.collect())) == sorted((*k, v) for k, v in least.items())
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "min(_0#" in plan and "strategy=shuffle_hash" in plan  # outlets are columns where the order is joined


def test_all_pairs_go_by_class_and_lose_no_link(spark):
    """Every pair of related reports in plain Python; a task sees no pair of single reports."""
    rows, pairs, rep, order = made(spark, 4)
    links = {(m, d, o2, o) for m, d, o, at in rows for up, _, o2, seen in rows if (up == m or (up, m) in pairs) and None not in (o, o2, at, seen) and o != o2 and seen < at}
    found = C.explanations(rep, rep, order, "all_pairs")
    assert sorted(map(tuple, found.collect())) == sorted(links)
    many = spark.range(200_000).selectExpr("'m0' as marker_id", "id as doc_id", "concat('o', id % 3) as outlet", "id as pub_rank")
    assert C.explanations(many, many, order.limit(0), "all_pairs").count() == 2 * 200_000 - 3  # 2 * 10^10 pairs of reports
