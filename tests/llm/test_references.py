"""Fitted operators against plain forms of the same method, and media against an independent reader."""

import math
import random
import re
import struct
import zlib
from collections import Counter

import numpy as np

from reuse_graph.llm import langid, media, ordinal, pii, toxicity
from reuse_graph.llm.common import gram_buckets, new_folder

from .test_operators import WORDS, make_docs, prose, rated


def plain_language(train, texts):
    """The whole model by dictionaries and loops: (language, score) of each text."""
    words = {}
    for text, lang in train:
        words.setdefault(lang, Counter()).update(re.findall(r"[^\W\d_]+", text.lower()))
    langs = sorted(words)
    grams = {l: Counter(g for w in words[l] for m in [f"<{w}>"] for n in (1, 2, 3, 4) for g in (m[i : i + n] for i in range(len(m) - n + 1))) for l in langs}

    def table(counts):
        tokens = set().union(*counts.values())
        logs = {}
        for t in tokens:
            row = [math.log((counts[l][t] + 0.5) / (sum(counts[l].values()) + 0.5 * len(tokens) + 1)) for l in langs]
            logs[t] = [x - sum(row) / len(row) for x in row]
        return logs

    known, parts = table(words), {}
    for n in (1, 2, 3, 4):
        parts |= table({l: Counter({g: c for g, c in grams[l].items() if len(g) == n}) for l in langs})
    out = []
    for text in texts:
        total, count = [0.0] * len(langs), 0
        for w in re.findall(r"[^\W\d_]+", text.lower()):
            count += 1
            if w in known:
                total = [a + b for a, b in zip(total, known[w], strict=True)]
                continue
            m = f"<{w}>"
            for i in range(len(m)):
                g = next((m[i : i + n] for n in (4, 3, 2, 1) if m[i : i + n] in parts), None)
                if g:
                    total = [a + b / 2 for a, b in zip(total, parts[g], strict=True)]
        best = max(range(len(langs)), key=lambda k: (total[k], -k))
        z = [math.exp((x - total[best]) / math.sqrt(count)) for x in total]
        out.append((langs[best], z[best] / sum(z)))
    return out


def test_language_equals_plain_backoff(spark):
    rng = random.Random(20)
    sounds = {"en": ("th", "ing", "ea", "w"), "de": ("sch", "ung", "ei", "z"), "fr": ("eau", "oi", "qu", "é")}
    word = lambda l: "".join(rng.choice(sounds[l]) for _ in range(rng.randrange(1, 4)))
    train = [(" ".join(word(l) for _ in range(12)), l) for l in sounds for _ in range(15)]
    model = langid.train(spark.createDataFrame([(i, *r) for i, r in enumerate(train)], "doc_id long, text string, lang string"))
    texts = [" ".join(word(rng.choice(list(sounds))) for _ in range(9)) for _ in range(40)] + ["zzz", "thing the éé"]
    guess = model.predictor()
    for got, want in zip(map(guess, texts), plain_language(train, texts), strict=True):
        assert got[0] == want[0] and abs(got[1] - want[1]) < 1e-6


def test_language_needs_a_letter(spark):
    model = langid.train(spark.createDataFrame([(1, "the cat", "en"), (2, "der hund", "de")], "doc_id long, text string, lang string"))
    texts = ["½ ²", "①②", "１２", "_ _", "12 + 4", None, "½ the", "x" * 70]
    docs = make_docs(spark, texts).withColumnRenamed("extra", "score").withColumnRenamed("source", "Lang_Pred")
    rows = {r["doc_id"]: (r["l"], r["s"]) for r in langid.predict(docs, model, keep=tuple(docs.columns), names=("l", "s")).collect()}
    assert [rows[i] for i in range(6)] == [("und", 0.0)] * 6 and rows[6][0] == "en" and rows[7][0] in ("de", "en")


def test_ordinal_fit_meets_a_plain_optimiser(spark):
    """On few features: the fitted likelihood is that of long plain gradient descent with numeric slopes."""
    rng = np.random.default_rng(21)
    n, k, top = 300, 4, 2
    x = rng.normal(size=(n, k))
    grade = np.digitize(x @ np.array([1.5, -1.0, 0.5, 0.0]) + rng.logistic(size=n), [-0.7, 0.9])
    rows = [(np.arange(k), r) for r in x]
    model = ordinal.fit(rows, grade.astype(np.int64), l2=1e-4, rounds=600)

    def loss(p):
        w, theta = p[:k], np.array([p[k], p[k] + np.exp(p[k + 1])])
        reach = 1 / (1 + np.exp(-(x @ w)[:, None] + theta[None, :]))
        tail = np.concatenate([np.ones((n, 1)), reach, np.zeros((n, 1))], axis=1)
        return -np.log(tail[np.arange(n), grade] - tail[np.arange(n), grade + 1]).mean() + 0.5e-4 * (w @ w)

    p = np.zeros(k + top)
    for _ in range(1500):
        slope = np.array([(loss(p + d) - loss(p - d)) / 2e-5 for d in np.eye(len(p)) * 1e-5])
        p -= 0.5 * slope
    own = np.concatenate([model.weight[:k], [model.thresholds[0], np.log(model.thresholds[1] - model.thresholds[0])]])
    assert loss(own) < loss(p) + 1e-3 and np.abs(own - p).max() < 0.1


def test_toxicity_counts_and_fit_meet_plain_forms(spark):
    rng = random.Random(22)
    rows = [(i, prose(rng, 15) + (" scumbag" if i % 3 == 0 and i % 7 else "") + (" lovely" if i % 3 else ""), int(i % 3 == 0)) for i in range(150)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    model = toxicity.train(docs, docs.select("doc_id", "toxic"), least_z=3.0)
    held = [set(gram_buckets(t.lower(), toxicity.ORDERS, toxicity.BITS).tolist()) for _, t, _ in rows]
    y = np.array([r[2] for r in rows])
    pos, neg = Counter(b for h, v in zip(held, y, strict=True) if v for b in h), Counter(b for h, v in zip(held, y, strict=True) if not v for b in h)
    n1, n0 = y.sum(), len(y) - y.sum()
    want = []
    for b in set(pos) | set(neg):
        share = (pos[b] + neg[b]) / len(y)
        z = abs(pos[b] / n1 - neg[b] / n0) / math.sqrt(max(share * (1 - share), 1e-9) * (1 / n1 + 1 / n0))
        if z >= 3.0 and pos[b] + neg[b] >= 4:
            want.append(b)
    assert sorted(model.buckets.tolist()) == sorted(want)
    ratio = np.array([math.log((pos[b] + 1) / (n1 + 2)) - math.log((neg[b] + 1) / (n0 + 2)) for b in sorted(want)])
    x = np.array([[b in h for b in sorted(want)] for h in held]) * ratio
    w, c = np.zeros(len(want)), 0.0
    for _ in range(20_000):
        err = (1 / (1 + np.exp(-(x @ w + c))) - y) / len(y)
        w, c = w - 0.05 * (x.T @ err + 1e-3 * w), c - 0.05 * err.sum()
    plain = 1 / (1 + np.exp(-(x @ w + c)))
    score = model.scorer()
    got = np.array([score(t) for _, t, _ in rows])
    assert np.corrcoef(got, plain)[0, 1] > 0.98 and ((got >= 0.5) == (plain >= 0.5)).mean() > 0.97


def read_png(data):
    """Grey 8-bit image by the format's own rules: every chunk's check sum, all filter types."""
    assert data[:8] == b"\x89PNG\r\n\x1a\n"
    at, body, size = 8, b"", None
    while at < len(data):
        (n,), kind = struct.unpack(">I", data[at : at + 4]), data[at + 4 : at + 8]
        part = data[at + 8 : at + 8 + n]
        assert struct.unpack(">I", data[at + 8 + n : at + 12 + n])[0] == zlib.crc32(kind + part)
        if kind == b"IHDR":
            size = struct.unpack(">IIBBBBB", part)
        body += part if kind == b"IDAT" else b""
        at += 12 + n
    w, h, depth, colour = size[:4]
    assert (depth, colour) == (8, 0) and kind == b"IEND"
    raw, out, above = zlib.decompress(body), b"", bytes(w)
    for i in range(h):
        mode, line = raw[i * (w + 1)], bytearray(raw[i * (w + 1) + 1 : (i + 1) * (w + 1)])
        for j in range(w if mode else 0):
            left, up = line[j - 1] if j else 0, above[j]
            line[j] = (line[j] + {1: left, 2: up, 3: (left + up) // 2}[mode]) & 255
        above = bytes(line)
        out += above
    return out


def test_stored_media_by_an_independent_reader(spark):
    import hashlib

    texts = ["", "abc" * 50, "é🎉" * 30, None]
    folder = new_folder(spark, "media-read")
    places = media.dealt_by_bytes(media.store(make_docs(spark, texts), folder))
    held = {r["doc_id"]: r for r in places.collect()}
    rows = {r["doc_id"]: r for r in media.read_back(media.with_metadata(places, folder), folder).collect()}
    for i, t in enumerate(texts):
        with open(f"{folder.removeprefix('file://')}/{held[i]['shard']}", "rb") as f:
            f.seek(held[i]["offset"])
            data = f.read(held[i]["length"])
        payload = read_png(data)
        assert payload.rstrip(b"\0") == (t or "").encode()
        assert rows[i]["media_bytes"] == len(data) and rows[i]["media_sha256"] == hashlib.sha256(data).hexdigest()
        share = [c / len(payload) for c in Counter(payload).values()]
        mean = sum(payload) / len(payload)
        sd = math.sqrt(sum((x - mean) ** 2 for x in payload) / len(payload))
        entropy = abs(-sum(p * math.log2(p) for p in share))
        assert rows[i]["feature"] == f"64x{len(payload) // 64};mean={mean:.4f};sd={sd:.4f};entropy={entropy:.4f};levels={len(share)}"


def test_context_words_count_as_whole_words():
    score = lambda t: {s[0]: s[3] for s in pii.spans_of(t)}
    assert score("hotel +49 30 1234567")["phone"] == pii.PRIOR["phone"] and score("tel +49 30 1234567")["phone"] > pii.PRIOR["phone"]
    assert score("ship 10.0.0.1")["ip"] == pii.PRIOR["ip"] and score("IP: 10.0.0.1")["ip"] > pii.PRIOR["ip"]


def test_added_kinds_against_plain_checks():
    rng = random.Random(23)
    for _ in range(300):
        body = "".join(rng.choice("0123456789ABC") for _ in range(rng.randrange(11, 24)))
        code = next(f"GB{c:02d}{body}" for c in range(2, 99) if int("".join(str(int(x, 36)) for x in f"{body}GB{c:02d}")) % 97 == 1)
        at = rng.choice([i for i in range(2, len(code)) if code[i].isdigit()])
        wrong = code[:at] + rng.choice([x for x in "0123456789" if x != code[at]]) + code[at + 1 :]
        assert [s[:3] for s in pii.spans_of(f"iban {code}.") if s[0] == "iban"] == [("iban", 5, 5 + len(code))]
        assert not any(s[0] == "iban" and s[2] - s[1] == len(code) for s in pii.spans_of(f"iban {wrong}."))
    for a in ("000", "666", "123"):
        for b in ("00", "45"):
            for c in ("0000", "6789"):
                found = [s for s in pii.spans_of(f"ssn {a}-{b}-{c}") if s[0] == "national_id"]
                assert bool(found) == (a == "123" and b == "45" and c == "6789")


def test_odd_rows_and_clashing_names_in_fitted_operators(spark):
    rng = random.Random(24)
    base = rated(spark, rng, 60)
    odd = spark.createDataFrame([(None, "x", "a"), (5, None, "a"), (5, "", "a"), (5, "", "a"), (6, rng.choice(WORDS) * 5000, None)], "doc_id long, text string, Score string")
    for c in ("predicted", "expected_grade", "tails", "spans", "grade", "label"):
        odd = odd.withColumn(c, odd["Score"])
    assert ordinal.grade(odd, ordinal.train(base.select("doc_id", "text"), base.select("doc_id", "grade"))).count() == 5
    labels = base.selectExpr("doc_id", "cast(grade = 0 as int) as toxic")
    assert toxicity.score(odd, toxicity.train(base, labels)).filter("score between 0 and 1").count() == 5
    assert pii.find_personal_data(odd).count() == 5 and pii.find_personal_data(odd.limit(0)).count() == 0
    assert media.store(odd, new_folder(spark, "media-odd")).count() == 5
