"""Synthetic networks with known truth: directed random graphs, infections spreading over them, documents that carry a
cut of the document they were infected by. All draws are md5-seeded, so every engine and partitioning agrees."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.words import draw
from ..sources.corpus import ranked
from ..stages import staged


def er_edges(spark: SparkSession, n: int, mean_out: float = 1.0, seed: int = 1) -> DataFrame:
    """(src, dst): each ordered pair of distinct nodes is an edge with probability mean_out/(n-1)."""
    return er_edges_over(spark.range(n), n, mean_out, seed)


def er_edges_over(nodes: DataFrame, n: int, mean_out: float = 1.0, seed: int = 1) -> DataFrame:
    """The same over n given nodes (id): every two of them are drawn for."""
    p = mean_out / max(1, n - 1)
    pairs = nodes.select(F.col("id").alias("src")).crossJoin(F.broadcast(nodes.select(F.col("id").alias("dst"))))
    return pairs.filter((F.col("src") != F.col("dst")) & (draw(seed, "edge", F.col("src"), F.col("dst")) < p))


def scale_free_edges(spark: SparkSession, n: int, p_in: float = 0.5, delta: float = 1.0, seed: int = 1) -> DataFrame:
    """Directed preferential attachment, each node t joined to the network of the nodes before it by one edge: with p_in
    it points at an old node chosen by in-degree + delta, else an old node chosen by out-degree + delta points at it.

    An end of a random earlier edge is a node chosen by degree. So every node's choice is a node, or the end of an
    earlier edge, which is that edge's own node or its choice in turn: chains that pointer jumping resolves for all
    nodes at once. Every edge has a new node, so there are no loops and no repeated edges.
    """
    t = F.col("t")
    rows = spark.range(2, max(2, n)).select(F.col("id").alias("t"), (draw(seed, "kind", F.col("id")) < p_in).alias("points"))
    by_degree = draw(seed, "old", t) < (t - 1) / (t - 1 + F.lit(float(delta)) * t)
    rows = rows.withColumn("edge", F.when(by_degree, 1 + F.floor(draw(seed, "edge", t) * (t - 1)))).withColumn("node", F.when(~by_degree, F.floor(draw(seed, "node", t) * t)))
    # Edge 1 is 0 -> 1. The wanted end of edge j is j itself unless j was of the same kind.
    first = rows.select("t", "points", "edge", "node", F.when(F.col("edge") == 1, F.when(F.col("points"), 1).otherwise(0)).cast("long").alias("known"))
    kinds = rows.select(F.col("t").alias("edge"), F.col("points").alias("_same"))
    met = first.join(kinds, "edge", "left").withColumn("node", F.coalesce("node", "known", F.when(F.col("_same") != F.col("points"), F.col("edge"))).cast("long"))
    chain = staged(met.select("t", "points", F.when(F.col("node").isNull(), F.col("edge")).alias("next"), "node"), "attachment")
    while not chain.filter("node is null").isEmpty():  # the distance left halves each time
        ahead = chain.select(F.col("t").alias("next"), F.col("next").alias("_next"), F.col("node").alias("_node"))
        step = chain.join(ahead, "next", "left").withColumn("node", F.coalesce("node", "_node"))
        chain = staged(step.select("t", "points", F.when(F.col("node").isNull(), F.col("_next")).alias("next"), "node"), "attachment")
    edges = chain.select(F.when(F.col("points"), F.col("t")).otherwise(F.col("node")).alias("src"), F.when(F.col("points"), F.col("node")).otherwise(F.col("t")).alias("dst"))
    return edges.unionByName(spark.range(1).select(F.lit(0).cast("long").alias("src"), F.lit(1).cast("long").alias("dst")))


def infections(edges: DataFrame, n: int, n_infections: int, p_infect: float = 0.5, max_steps: int = 10, seed: int = 1) -> DataFrame:
    """(infection, outlet, step, parent): independent spreads from a seeded start node, no recovery. Each step, every
    infected node infects each neighbour with p_infect; of several, the one with the least draw is the parent."""
    spark = edges.sparkSession
    edges = staged(edges, "truth")
    start = spark.range(n_infections).select(F.col("id").alias("infection"), F.floor(draw(seed, "start", F.col("id")) * n).cast("long").alias("outlet"), F.lit(0).alias("step"), F.lit(None).cast("long").alias("parent"))
    state = staged(start, "spread")
    for step in range(1, max_steps + 1):
        tries = state.select("infection", F.col("outlet").alias("src")).join(edges, "src")
        tries = tries.withColumn("u", draw(seed, "infect", F.col("infection"), F.lit(step), F.col("src"), F.col("dst"))).filter(F.col("u") < p_infect)
        new = tries.groupBy("infection", F.col("dst").alias("outlet")).agg(F.min(F.struct("u", "src")).alias("by"))
        new = new.join(state.select("infection", "outlet"), ["infection", "outlet"], "left_anti").select("infection", "outlet", F.lit(step).alias("step"), F.col("by.src").alias("parent"))
        new = staged(new, "spread")
        if new.isEmpty():
            break
        state = state.unionByName(new)
    return state


def documents(spread: DataFrame, doc_len: int = 100, alphabet: int = 10_000, min_copy: float = 0.3, seed: int = 1) -> DataFrame:
    """(doc_id, infection, outlet, step, pub_rank, words): a child holds a cut of its parent's words, of length uniform
    in [min_copy, 1] of doc_len from a uniform start, placed at a uniform start among fresh words."""
    state = staged(spread, "spread-all")
    d = lambda what, *more: draw(seed, what, F.col("infection"), F.col("outlet"), *more)
    fresh = F.transform(F.sequence(F.lit(0), F.lit(doc_len - 1)), lambda i: F.concat(F.lit("w"), F.floor(d("word", i) * alphabet).cast("string")))
    level, out = state.filter("step = 0").select("infection", "outlet", "step", fresh.alias("words")), None
    last = state.agg(F.max("step")).first()[0] or 0
    for step in range(last + 1):
        level = staged(level, "texts")
        out = level if out is None else out.unionByName(level)
        child = state.filter(F.col("step") == step + 1)
        old = out.select("infection", F.col("outlet").alias("parent"), F.col("words").alias("theirs"))
        n = F.floor(F.lit(doc_len) * (F.lit(min_copy) + (1 - min_copy) * d("len"))).cast("int")
        cut = child.join(old, ["infection", "parent"]).withColumn("n", n).withColumn("words", fresh)
        cut = cut.withColumn("a", F.floor(d("from") * (doc_len - F.col("n") + 1)).cast("int")).withColumn("b", F.floor(d("to") * (doc_len - F.col("n") + 1)).cast("int"))
        level = cut.select("infection", "outlet", "step", F.concat(F.slice("words", F.lit(1), F.col("b")), F.slice("theirs", F.col("a") + 1, F.col("n")), F.slice("words", F.col("b") + F.col("n") + 1, F.lit(doc_len))).alias("words"))
    # Time order: by step, then infection and outlet; ids follow it.
    out = ranked(out, [F.col("step"), F.floor(F.col("infection") / 1000)], [F.col("infection").asc(), F.col("outlet").asc()])
    return out.select(F.col("pub_rank").alias("doc_id"), "infection", F.concat(F.lit("n"), F.col("outlet").cast("string")).alias("outlet"), "step", "pub_rank", "words")


def truth(edges: DataFrame) -> DataFrame:
    name = lambda c: F.concat(F.lit("n"), F.col(c).cast("string")).alias(c)
    return edges.select(name("src"), name("dst"))
