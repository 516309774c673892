import hashlib
import random
import re
import zlib

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from reuse_graph.llm import components, jaccard, langid, linededup, media, mixing, ordinal, pii, pq, toxicity
from reuse_graph.llm import sentencepiece_codec as codec
from reuse_graph.llm.common import new_folder

DOCS = "doc_id long, text string, lang string, source string, n_chars long, extra string"
WORDS = [a + b for a in "bcdfglmnprst" for b in ("a", "e", "io", "ul", "ant", "ori")]


def make_docs(spark, texts, source="s", lang="en"):
    return spark.createDataFrame([(i, t, lang, source, len(t or ""), "x") for i, t in enumerate(texts)], DOCS)


def prose(rng, n):
    return " ".join(rng.choice(WORDS) for _ in range(n))


ODD = [None, "", " ", "▁x  y ", "a\0b", "\n\n", "é🎉 ▁▁ z", "q" * 3000, "one two three", "one two three", "+1 (555) 010-9999 a@b.co"]


def test_sentencepiece_equals_library(spark):
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=codec.default_model())
    rng = random.Random(1)
    texts = ODD + [prose(rng, 40).replace(" ", rng.choice([" ", "  ", "\n"])) for _ in range(40)]
    got = {r["doc_id"]: r for r in codec.encode_decode(make_docs(spark, texts)).collect()}
    for i, t in enumerate(texts):
        ids = [*sp.encode(t or ""), sp.eos_id()]
        assert got[i]["ids"] == ids and got[i]["decoded"] == sp.decode(ids)
    d = codec.digests(codec.encode_decode(make_docs(spark, texts))).collect()[1]
    assert d["n_tokens"] == 1 and d["ids_sha256"] == hashlib.sha256(b"2").hexdigest() and d["decoded_sha256"] == hashlib.sha256(b"").hexdigest()
    assert codec.encode_decode(make_docs(spark, ["x"]).limit(0)).count() == 0


def test_chunk_table_survives_a_small_bound(monkeypatch):
    import sentencepiece

    monkeypatch.setattr(codec, "MAX_CHUNKS", 20)
    sp, table, rng = sentencepiece.SentencePieceProcessor(model_file=codec.default_model()), codec.ChunkTable(codec.default_model()), random.Random(2)
    for _ in range(10):
        t = prose(rng, 15) + " " + "z" * 100
        assert table.encode([t])[0][0].tolist() == [*sp.encode(t), sp.eos_id()]


def test_media_round_trip(spark):
    texts = [*ODD, "x" * 64, "y" * 65]
    folder = new_folder(spark, "media-test")
    places = media.store(make_docs(spark, texts), folder)
    rows = {r["doc_id"]: r for r in media.read_back(media.with_metadata(places, folder), folder).collect()}
    for i, t in enumerate(texts):
        raw = (t or "").encode()
        payload = raw + bytes(-len(raw) % 64 if raw else 64)
        r = rows[i]
        assert (r["n_bytes"], r["payload_bytes"]) == (len(raw), len(payload)) and r["width"] * r["height"] == len(payload)
        assert r["payload_sha256"] == hashlib.sha256(payload).hexdigest() and r["tail_crc32"] == zlib.crc32(payload[-64:])
    same = [i for i, t in enumerate(texts) if t == "one two three"]
    assert len({tuple(rows[i])[1:] for i in same}) == 1


def test_media_shard_is_a_tar(tmp_path):
    import tarfile

    w = media.ShardWriter(f"file://{tmp_path}")
    payload = media.pad(b"hello")
    name, at = w.add("m.png", media.to_media(payload))
    w.close()
    with tarfile.open(tmp_path / name) as t:
        assert media.from_media(t.extractfile("m.png").read()) == payload
    assert (tmp_path / name).read_bytes()[at : at + 8] == media.PNG_MAGIC


def plain_spans(text):
    """The base patterns by the regular expressions alone."""
    out = []
    for kind, pattern in (("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]")):
        for m in re.finditer(pattern, text):
            digits = re.sub("[^0-9]", "", m[0])
            ok = kind == "email" or kind == "ip" and all(int(p) <= 255 for p in m[0].split(".")) or kind == "card" and 13 <= len(digits) <= 19 and pii.luhn_ok(digits) or kind == "phone" and 9 <= len(digits) <= 15
            if ok:
                out.append((kind, *m.span()))
    return out


def test_personal_data_equals_plain_patterns():
    rng = random.Random(3)
    texts = ["".join(rng.choice("ab1.2@+-_ (4)%é3059") for _ in range(rng.randrange(1, 120))) for _ in range(3000)]
    texts += ["a@b.c_d@e.f", "1.2.3.4.5.6.7.8", "4111 1111 1111 1111", "x" * 50_000, "1" * 50_000, "@" * 1000]
    for t in texts:
        assert [s[:3] for s in pii.spans_of(t) if s[0] in pii.BASE] == plain_spans(t) if len(t) < 1000 else pii.spans_of(t) is not None


def test_personal_data_added_kinds(spark):
    t = "pay to iban GB82 WEST 1234 5698 7654 32 please; ssn 123-45-6789; order 123-45-6789x and 999-99-9999"
    kinds = [s[0] for s in pii.spans_of(t)]
    assert "iban" in kinds and "national_id" in kinds
    assert [r["spans"] for r in pii.find_personal_data(make_docs(spark, [None, ""])).collect()] == [[], []]
    docs = make_docs(spark, ["mail a@b.co now", None])
    assert {r["doc_id"]: r["text"] for r in pii.redact(docs).collect()} == {0: "mail <email> now", 1: None}


def test_language_id(spark):
    rng = random.Random(4)
    en, de = ["the", "and", "with", "thing"], ["der", "und", "nicht", "über"]
    texts = [" ".join(rng.choice(en if i % 2 else de) for _ in range(20)) for i in range(60)]
    docs = spark.createDataFrame([(i, t, "en" if i % 2 else "de") for i, t in enumerate(texts)], "doc_id long, text string, lang string")
    model = langid.train(docs)
    ask = make_docs(spark, ["the thing and things", "nichts und überall", None, "", "123 !"])
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in langid.predict(ask.select("doc_id", "text"), model).collect()}
    assert [got[i][0] for i in range(5)] == ["en", "de", "und", "und", "und"] and all(0 <= s <= 1 for _, s in got.values())
    none = langid.train(docs.limit(0))
    assert langid.predict(ask.select("doc_id", "text"), none).filter("lang_pred <> 'und'").count() == 0


def brute_repeated_runs(texts):
    """Lines of every run of two or more lines that began earlier somewhere are gone; runs of all lengths are listed."""
    first, out = {}, []
    for d, t in enumerate(texts):
        lines = [] if t is None else t.split("\n")
        gone = set()
        for i in range(len(lines)):
            for j in range(i + 2, len(lines) + 1):
                if first.setdefault(tuple(lines[i:j]), (d, i)) != (d, i):
                    gone |= set(range(i, j))
        out.append(None if t is None else "\n".join(x for i, x in enumerate(lines) if i not in gone))
    return out


def test_repeated_passages_equal_brute_force_over_line_runs(spark):
    rng = random.Random(15)
    shared = [prose(rng, 6) for _ in range(30)]
    texts = []
    for i in range(60):
        lines = [prose(rng, 5) for _ in range(rng.randrange(0, 8))]
        at, k = rng.randrange(0, 20), rng.randrange(1, 9)
        texts.append("\n".join(lines[:3] + shared[at : at + k] * (i % 3 > 0) + lines[3:]))
    texts += [None, "", texts[0], texts[1], "a\nb", "c\na\nb", "a\nc", "x\n\n\n\ny", "r\nr\nr\nr", "one", "one"]
    docs = make_docs(spark, texts).withColumnRenamed("extra", "line")  # a clashing name
    rows = {r["doc_id"]: r for r in linededup.dedup_passages(docs).collect()}
    assert [rows[i]["text"] for i in range(len(texts))] == brute_repeated_runs(texts)
    assert rows[0]["line"] == "x" and rows[62]["text"] == rows[63]["text"] == "" and {x for t in texts if t for x in t.split("\n")} == {x for r in rows.values() if r["text"] for x in r["text"].split("\n")} | {""}
    assert linededup.dedup_passages(docs.limit(0)).count() == 0


def test_line_boundaries_resist_shifts(spark):
    """What comes before a shared passage decides nothing, also where 200 lines are equal."""
    rng = random.Random(6)
    lines = [prose(rng, 5) for _ in range(40)]
    for shared in (lines, ["same"] * 200):
        texts = ["\n".join(shared), "\n".join([*lines[:1][::-1], "new one", *shared]), "\n".join(["x", "y", "z", *shared, "end"])]
        rows = {r["doc_id"]: r["text"] for r in linededup.dedup_passages(make_docs(spark, texts)).collect()}
        assert rows == dict(enumerate(brute_repeated_runs(texts)))


def test_line_dedup_keeps_rows_apart_by_id_and_text(spark):
    docs = spark.createDataFrame([(1, "a\nb\nc", 5), (1, "d\ne\nf", 5), (1, "d\ne\nf", 5), (None, "a\nb", 5), (2, "q\nd\ne", None)], "doc_id long, text string, N_REMOVED int")
    rows = linededup.dedup_passages(docs)
    assert rows.columns == ["doc_id", "text", "N_REMOVED", "_n_removed"]
    got = sorted((r["doc_id"] or 0, r["text"], r["_n_removed"]) for r in rows.collect())
    # A null id is ordered as 0: its run is the first one.
    assert got == [(0, "a\nb", 0), (1, "c", 2), (1, "d\ne\nf", 0), (1, "d\ne\nf", 0), (2, "q", 2)]


def test_line_dedup_removes_nothing_under_a_clashing_hash(spark):
    weak = lambda lines: np.array([[len(a), len(b)] for a, b in zip(lines, lines[1:])], dtype=np.int64).reshape(-1, 2)  # noqa: E731, B905
    texts = ["aa\nbb\nlonger one\nlongest of all", "cc\ndd", "longer one\nlongest of all", "aa\nbb"]
    rows = {r["doc_id"]: r["text"] for r in linededup.dedup_passages(make_docs(spark, texts), hashes=weak).collect()}
    assert rows == {0: texts[0], 1: texts[1], 2: "", 3: texts[3]}


def brute_jaccard(texts, percent=85, width=4):
    sets = []
    for t in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets.append(frozenset(tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))) if w else frozenset())
    root = list(range(len(sets)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, a in enumerate(sets):
        for j in range(i):
            b = sets[j]
            if a and b and 100 * len(a & b) >= percent * len(a | b):
                x, y = find(i), find(j)
                root[max(x, y)] = min(x, y)
    return [(len(s), find(i)) for i, s in enumerate(sets)]


def near_texts(seed, n=120):
    rng = random.Random(seed)
    base = [prose(rng, rng.randrange(3, 120)) for _ in range(8)]
    texts = []
    for _ in range(n):
        w = rng.choice(base).split()
        for _ in range(rng.randrange(0, 4)):
            w[rng.randrange(len(w))] = rng.choice(WORDS)
        texts.append(" ".join(w))
    return [*texts, None, "", "a", "A", "a b c", "A b C", " ", texts[0].upper()]


@pytest.mark.parametrize("limit", [3000, 10])
def test_jaccard_join_equals_brute_force(spark, limit):
    texts = near_texts(7)
    rows = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard.jaccard_join(make_docs(spark, texts), region_limit=limit).collect()}
    assert [rows[i] for i in range(len(texts))] == brute_jaccard(texts)


def test_jaccard_of_rows_with_equal_ids(spark):
    rng = random.Random(33)
    a, b = prose(rng, 60), prose(rng, 60)
    rows = [(1, a), (1, b), (2, a + " xx"), (3, b + " yy"), (None, a + " zz"), (4, a), (4, a), (5, None), (5, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("key", F.lit(0)).withColumn("NODE", F.lit(0))
    got = sorted((r["doc_id"] or 0, r["component_id"]) for r in jaccard.jaccard_join(docs).collect())
    assert got == [(0, 1), (1, 1), (1, 1), (2, 1), (3, 1), (4, 1), (4, 1), (5, 5), (5, 5)]
    kept = jaccard.one_of_each(docs)
    assert kept.columns == ["doc_id", "text", "key", "NODE"] and sorted((r["doc_id"], r["text"] or "") for r in kept.collect()) == sorted([(1, a), (1, b), (5, "")])


@pytest.mark.parametrize("limit", [6, 40])
def test_large_regions_are_split_by_pivots(spark, limit):
    """One region of everything: Voronoi regions with windows, then chunks, must lose no link."""
    texts = [t for t in near_texts(34, 90) if t and t.strip()]
    h = jaccard.WordHash()
    sets = [jaccard.shingle_set(t, h, 4) for t in texts]
    content = spark.createDataFrame([(i, bytearray(s.tobytes())) for i, s in enumerate(sets)], "node long, members binary")
    members = content.select(F.lit(0).cast("long").alias("pivot"), "node", F.col("node").alias("known"))
    parts, links = jaccard.split_regions(members, content, 85, limit)
    assert links is not None and parts.groupBy("pivot").count().count() > 1
    forest = components.UnionFind()
    for r in jaccard.join_regions(members, content, 85, limit).collect():
        forest.union(r["u"], r["v"])
    assert [forest.find(i) for i in range(len(sets))] == [c for _, c in brute_jaccard(texts)]


def test_wanted_keys_are_found(spark):
    rng = np.random.default_rng(3)
    keys = rng.integers(-(1 << 63), 1 << 63, 500)
    bitmap = jaccard.wanted_bits(spark.createDataFrame(pd.DataFrame({"key": keys})))
    assert jaccard.is_wanted(bitmap, keys).all() and jaccard.is_wanted(bitmap, rng.integers(-(1 << 63), 1 << 63, 2000)).mean() < 0.2
    assert not jaccard.is_wanted(jaccard.wanted_bits(spark.createDataFrame([], "key long")), keys).any()


def test_jaccard_empty(spark):
    assert jaccard.jaccard_join(make_docs(spark, ["a"]).limit(0)).count() == 0


def test_jaccard_regions_by_pivots(monkeypatch):
    """Small leaves force recursion; links must not depend on it."""
    monkeypatch.setattr(jaccard, "LEAF", 4)
    for seed in range(8):
        texts = [t for t in near_texts(seed, 80) if t and t.strip()]
        h = jaccard.WordHash()
        sets = [jaccard.shingle_set(t, h, 4) for t in texts]
        region = jaccard.Region(list(range(len(sets))), sets, 85)
        region.join(np.arange(len(sets)))
        assert [region.forest.find(i) for i in range(len(sets))] == [c for _, c in brute_jaccard(texts)]


@pytest.mark.parametrize(("block", "sigmas"), [(20, 5.0), (2000, None)])
def test_embeddings_equal_brute_force(spark, block, sigmas):
    rng = np.random.default_rng(8)
    base = rng.normal(size=(12, 16))
    x = np.concatenate([base[rng.integers(0, 12, 150)] + rng.normal(size=(150, 16)) * 0.12, rng.normal(size=(60, 16))]).astype(np.float32)
    vectors = [v.tolist() for v in x] + [x[0].tolist(), x[0].tolist(), (2 * x[0]).tolist(), None, [0.0] * 16, [float("nan")] * 16, [float("inf")] + [1.0] * 15, [None] + [1.0] * 15]
    rows = spark.createDataFrame(list(enumerate(vectors)), "vec_id long, embedding array<float>")
    got = {r["vec_id"]: r for r in pq.near_duplicates(rows, block=block, sigmas=sigmas, list_rows=20).collect()}
    n = len(vectors)
    good = [i for i, v in enumerate(vectors) if v and None not in v and np.isfinite(v).all() and np.any(v)]
    u = np.zeros((n, 16))
    for i in good:
        a = np.array(vectors[i], dtype=np.float64)
        u[i] = a / np.sqrt((a * a).sum())
    link = (u @ u.T >= 0.95) & ~np.eye(n, dtype=bool)
    forest = components.UnionFind()
    for i, j in zip(*np.nonzero(link), strict=True):
        forest.union(int(i), int(j))
    for i in range(n):
        assert (got[i]["n_links"], got[i]["component_id"], got[i]["kept"]) == (link[i].sum(), forest.find(i), forest.find(i) == i)
    assert pq.near_duplicates(rows.limit(0)).count() == 0


def test_embeddings_of_odd_rows(spark):
    rows = [(1, [1.0, 0.0]), (1, None), (2, [2.0, 0.0]), (3, [1.0, 0.0, 0.0]), (4, [1.0, 0.01, 0.0]), (5, [1.0, 0.001]), (6, [1.0]), (7, [0.0]), (1, [0.0, 1.0]), (8, [0.0, 1e300]), (None, [-1.0, 0.0]), (9, [0.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = pq.near_duplicates(df.withColumn("node", F.lit(1)).withColumn("list", F.lit("x")))
    assert got.columns == ["vec_id", "n_links", "component_id", "kept"]
    want = [(None, 0, None), (1, 0, 1), (1, 2, 1), (1, 2, 1), (2, 2, 1), (3, 1, 3), (4, 1, 3), (5, 2, 1), (6, 0, 6), (7, 0, 7), (8, 2, 1), (9, 2, 1)]
    key = lambda r: (r[0] or 0, r[1])
    assert sorted(((r["vec_id"], r["n_links"], r["component_id"]) for r in got.collect()), key=key) == sorted(want, key=key)


def test_components_of_a_path(spark):
    order = list(range(40))
    random.Random(9).shuffle(order)
    edges = spark.createDataFrame(list(zip(order, order[1:], strict=False)), "u long, v long")
    assert {r["component"] for r in components.components(edges).collect()} == {0}
    assert components.components(edges.limit(0)).count() == 0


def plain_targets(sizes):
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: 1 + i % 3 for i, s in enumerate(names)}
    total, capped = sum(sizes.values()), {}
    while True:
        free = [s for s in names if s not in capped]
        left, w = total - sum(capped.values()), sum(weight[s] for s in free)
        target = {s: left * weight[s] / w for s in free}
        over = [s for s in free if target[s] > 3 * sizes[s]]
        if not over:
            return capped | target
        capped |= {s: 3 * sizes[s] for s in over}


def test_mix_meets_targets(spark):
    rng = random.Random(10)
    rows = []
    for i in range(400):
        source = rng.choice(["a", "b", "b", "b", "b", "c", "d", None, "tiny"]) if i > 2 else "tiny"
        rows.append((i, prose(rng, rng.randrange(0, 60)) if source != "tiny" or i < 3 else "w", source))
    rows += [(400, None, "a"), (401, "", "empty")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = [r.asDict() for r in mixing.mix(docs).collect()]
    assert len(got) == len(rows)
    sizes = {}
    for r in got:
        sizes[r["source"]] = sizes.get(r["source"], 0) + r["size"]
    want = plain_targets(sizes)
    for s, n in sizes.items():
        own = [r for r in got if r["source"] == s]
        assert all(abs(r["target"] - want[s]) < 1e-6 * max(1, want[s]) and r["source_size"] == n for r in own)
        assert abs(sum(r["taken"] for r in own) - want[s]) <= 2 + 0.01 * want[s]
    assert all(0 <= r["taken"] <= 3 * r["size"] for r in got)
    again = {r["doc_id"]: r["taken"] for r in mixing.mix(docs.repartition(7)).collect()}
    assert again == {r["doc_id"]: r["taken"] for r in got}
    assert mixing.mix(docs.limit(0)).count() == 0


def test_sainte_lague_equals_highest_quotients(spark):
    rng = random.Random(11)
    for n in (1, 3, 10, 57, 400):
        t = [(f"s{i}", float(rng.randrange(1, 1000))) for i in range(12)]
        seats = sorted(((-v / (2 * k - 1), s) for s, v in t for k in range(1, n + 1)))[:n]
        want = {s: sum(1 for _, x in seats if x == s) for s, _ in t}
        got = mixing.sainte_lague(spark.createDataFrame(t, "source string, target double"), n)
        assert {r["source"]: r["quota"] for r in got.collect()} == want
        rows = [("x", i, int(v), n) for i, (_, v) in enumerate(t)]
        seats = sorted(((-v / (2 * k - 1), i) for _, i, v, _ in rows for k in range(1, n + 1)))[:n]
        shards = mixing.shard_quotas(spark.createDataFrame(rows, "source string, shard int, shard_size long, quota long")).collect()
        assert {r["shard"]: r["blocks"] for r in shards} == {i: sum(1 for _, x in seats if x == i) for _, i, _, _ in rows}


def test_mix_chooses_blocks_of_each_shard(spark):
    """Quotas of the shards add up to their source's, and the words taken of a shard are its blocks."""
    rng = random.Random(31)
    docs = spark.createDataFrame([(i, prose(rng, rng.randrange(1, 60)), rng.choice("aabbbbc")) for i in range(900)], "doc_id long, text string, source string")
    slim = mixing._placed(docs, 17).select("source", mixing.word_count(F.col("text")).alias("size"), "_order", "_lane", "_shard")
    plan = mixing.planned(slim)
    shards = plan.collect()
    for s in "abc":
        own = [r for r in shards if r["source"] == s]
        assert sum(r["blocks"] for r in own) == own[0]["quota"] and len(own) > 1
    taken = {(r["source"], r["_shard"]): r["n"] for r in mixing._taken(slim, plan, "source", F.col("size")).groupBy("source", "_shard").agg(F.sum("_taken").alias("n")).collect()}
    for r in shards:
        assert taken[r["source"], r["shard"]] == min(r["blocks"] * r["block"], 3 * r["shard_size"])


def test_mix_is_the_same_by_broadcast_and_by_shuffle(spark, monkeypatch):
    rng = random.Random(32)
    docs = spark.createDataFrame([(i, prose(rng, rng.randrange(0, 30)), rng.choice(["a", "b", None])) for i in range(200)], "doc_id long, text string, source string")
    one = sorted(map(tuple, mixing.mix(docs).select("doc_id", "taken").collect()))
    monkeypatch.setattr(mixing, "BROADCAST_PLAN", 0)
    assert one == sorted(map(tuple, mixing.mix(docs).select("doc_id", "taken").collect()))


def test_first_words(spark):
    df = make_docs(spark, ["  a\n b  c "]).select(*[mixing.first_words(F.col("text"), F.lit(n)).alias(f"n{n}") for n in (1, 2, 3)])
    assert tuple(df.first()) == ("  a", "  a\n b", "  a\n b  c")


def rated(spark, rng, n=240):
    rows = []
    for i in range(n):
        g = i % 3
        words = [rng.choice(WORDS) for _ in range(25)] + ["excellent"] * (2 * g) + ["junk!!"] * (2 * (2 - g))
        rng.shuffle(words)
        rows.append((i, " ".join(words), g))
    return spark.createDataFrame(rows, "doc_id long, text string, grade int")


def test_ordinal_regression(spark):
    docs = rated(spark, random.Random(12))
    model = ordinal.train(docs.select("doc_id", "text"), docs.filter("doc_id < 180").select("doc_id", "grade"))
    assert np.all(np.diff(model.thresholds) > 0)
    got = ordinal.grade(docs.select("doc_id", "text"), model).filter("doc_id >= 180").collect()
    means = [np.mean([r["expected_grade"] for r in got if r["doc_id"] % 3 == g]) for g in range(3)]
    assert means[0] < means[1] - 0.3 < means[2] - 0.6
    assert all(r["tails"] == sorted(r["tails"], reverse=True) for r in got)
    odd = ordinal.grade(make_docs(spark, [None, "", "x" * 10_000]), model).collect()
    assert len(odd) == 3 and odd[0]["expected_grade"] == odd[1]["expected_grade"]
    none = ordinal.train(docs.select("doc_id", "text"), docs.limit(0).select("doc_id", "grade"))
    assert ordinal.grade(docs.select("doc_id", "text"), none).filter("expected_grade <> 0").count() == 0


def test_toxicity(spark):
    rng = random.Random(13)
    rows = [(i, prose(rng, 60) + (" vile " + rng.choice(["scumbag", "moronic"]) if i % 4 == 0 else "") + " " + prose(rng, 60), int(i % 4 == 0)) for i in range(400)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    model = toxicity.train(docs, docs.filter("doc_id < 300").select("doc_id", "toxic"))
    got = [r for r in toxicity.score(docs, model).collect() if r["doc_id"] >= 300]
    assert np.mean([r["predicted"] == (r["doc_id"] % 4 == 0) for r in got]) > 0.95
    odd = toxicity.score(make_docs(spark, [None, "", "a"]), model).collect()
    assert all(0 <= r["score"] <= 1 for r in odd)
    empty = toxicity.train(docs, docs.limit(0).select("doc_id", "toxic"))
    assert toxicity.score(docs, empty).filter("predicted <> 0").count() == 0


def test_region_windows_keep_every_possible_partner():
    rng = np.random.default_rng(5)
    base = [rng.integers(0, 1 << 63, 40, dtype=np.uint64) * np.uint64(2) for _ in range(12)]
    rows = []
    for node in range(150):
        members = np.unique(np.concatenate([base[node % 12][rng.random(40) < 0.97], rng.integers(0, 1 << 63, int(rng.integers(0, 3)), dtype=np.uint64)]))
        rows.append((int(rng.integers(0, 20)), 0, 0, node, len(members), jaccard.embedded(members) if node % 29 else None, members))
    rows.sort(key=lambda r: (*r[:3], r[4]))
    rows = pd.DataFrame(rows, columns=["pivot", "i", "j", "node", "n", "embedded", "members"])
    must = set()
    for _, region in rows.groupby("pivot"):
        for x in region.itertuples():
            for y in region.itertuples():
                inter = len(np.intersect1d(x.members, y.members))
                if x.node != y.node and 100 * inter >= 85 * (x.n + y.n - inter):
                    must.add((x.pivot, x.node))
    assert must
    kept = None
    for size in (1, 7, 150):  # groups cut by batches make no difference
        batches = (rows.iloc[k : k + size].drop(columns="members") for k in range(0, len(rows), size))
        got = {(int(p), int(n)) for out in jaccard._region_survivors(85)(batches) for p, n in out.itertuples(index=False)}
        assert must <= got and (kept is None or got == kept)
        kept = got
    assert list(jaccard._region_survivors(85)(iter([rows.iloc[:0]]))) == []
