"""The pipeline: each stage on odd rows and clashing names, and all stages on a small folder."""

import random

import corpus_pipeline as P
from pyspark.sql import functions as F

from reuse_graph.llm import linededup

from .test_operators import brute_jaccard, brute_repeated_runs, prose

INNER = ("score", "lang_pred", "lang_score", "_gone", "n_removed", "size", "taken", "_copy", "_words", "_key", "key", "c0", "c1", "node", "kept", "_size", "source_size", "target")


def odd_docs(spark):
    rng = random.Random(40)
    texts = ["the cat sat on the mat", None, "", "\n\n", "½ ²", "the cat sat on the mat", prose(rng, 50), "a\nb\nc", "x" * 5000]
    rows = [(i, t, "en", "s0" if i % 2 else None, len(t or ""), "v") for i, t in enumerate(texts)]
    rows += [rows[6]] * 3 + [(6, "another text under one id", "de", "s0", 25, "v"), (None, "no id at all", None, "s1", 12, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, extra string")
    for name in INNER:
        docs = docs.withColumn(name, F.lit(7))
    return docs.withColumn("dotted.name", F.lit(1.5)).withColumn("at", F.lit("2024-01-01").cast("timestamp_ntz"))


def test_every_stage_keeps_all_columns_of_odd_rows(spark):
    docs = odd_docs(spark)
    counts = {}
    for name, stage in P.STAGES[:-1]:
        out = stage(spark, docs, None)
        assert out.dtypes == docs.dtypes, name
        rows = out.collect()
        counts[name] = len(rows)
        assert all(r["size"] == 7 and r["dotted.name"] == 1.5 for r in rows)
        assert stage(spark, docs.limit(0), None).count() == 0, name
    # 5 rows have no letter; of equal texts one goes and repeated rows come once in the join.
    assert counts["line_dedup"] == docs.count() and counts["jaccard_join"] == 11 - 1 + 0
    assert P.STAGES[-1][1](spark, docs, None).count() == docs.count()


def test_language_stage_rejects_only_what_has_no_letters_here(spark):
    kept = P.language_id(spark, odd_docs(spark), None).select("doc_id").collect()
    assert not {r["doc_id"] for r in kept} & {1, 2, 3, 4} and len(kept) >= 8


def test_mix_stage_takes_repeated_rows_each_for_itself(spark):
    docs = spark.createDataFrame([(1, "a b c", "s")] * 3, "doc_id long, text string, source string")
    assert sorted(r["text"] for r in P.source_mix(spark, docs, None).collect()) == ["a b c"] * 3


def test_all_stages_against_plain_forms(spark, tmp_path):
    rng = random.Random(41)
    base = [prose(rng, 40) for _ in range(25)]
    texts = base + [b.rsplit(" ", 1)[0] for b in base[:8]] + base[:4]
    texts += [prose(rng, 12) + "\n" + "\n".join(["shared line one", "shared line two", "shared three"]) + "\n" + prose(rng, 12) for _ in range(5)]
    rows = [(i, t, "en", f"s{i % 3}", len(t)) for i, t in enumerate(texts)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    one = P.language_id(spark, docs, None)
    assert one.count() == len(texts)
    two = {r["doc_id"]: r for r in P.line_dedup(spark, one, None).collect()}
    plain = brute_repeated_runs(texts)
    assert [two[i]["text"] for i in range(len(texts))] == plain and all(r["n_chars"] == len(r["text"]) for r in two.values())
    three = P.jaccard_join(spark, spark.createDataFrame([two[i] for i in range(len(texts))], docs.schema), None)
    firsts = {c for _, c in brute_jaccard(plain, 80, 5)}
    assert {r["doc_id"] for r in three.collect()} == firsts and len(firsts) < len(texts)
    four = P.source_mix(spark, three, None).collect()
    words = {r["doc_id"]: len(r["text"].split()) for r in three.collect()}
    assert all(plain[r["doc_id"]].startswith(r["text"]) for r in four) and sum(len(r["text"].split()) for r in four) <= 3 * sum(words.values())
    out = P.run(spark, str(tmp_path)).collect()
    assert sorted(r["doc_id"] for r in out) == sorted(r["doc_id"] for r in four)
    assert linededup.WINDOW == 2
