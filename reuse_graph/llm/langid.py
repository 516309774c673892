"""Language identification, word first: known words score by their per-language log frequency; unseen words back off
to the longest known character n-grams they contain.

Training uses labelled rows only (text and non-null language), all of them or, above ``bound``, a seeded sample of
about that many documents. That bounds the tables: every word and n-gram of the rows read is kept, for each language.
Runs of more than LONGEST letters (scripts without spaces) are learned and scored by the n-grams of the whole run.
Prediction sees the text alone. Tables are packed on the executors; the driver only passes on their bytes.

Defined results: null text or text without a letter (digits, numerals, marks alone) is ``und`` with score 0; with no
training row everything is ``und``; ties between languages go to the first in code-point order; repeated rows are
predicted each; an empty table gives an empty table; other columns are kept as they are where ``keep`` names them,
whatever their names and types, and dropped elsewhere.
"""

from __future__ import annotations

import pickle
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructField, StructType

from .common import bounded_sample, crc_of_id, quoted, read_table, stage_table

UNDETERMINED = "und"
ORDERS = (1, 2, 3, 4)
CACHE = 100_000
#: Longer runs of letters are scored by all their n-grams each time, outside the word table and the cache.
LONGEST = 64


PACKS = 32


_WORD = re.compile(r"[^\W\d_]+")


def words_of(text: str | None) -> list[str]:
    """Runs of letters, in lower case. Numerals such as fractions and superscripts are word characters, but no letters."""
    found = _WORD.findall(text.lower()) if text else []
    if not found or text.isascii() or all(map(str.isalpha, found)):
        return found
    return [x for w in found for x in ([w] if w.isalpha() else "".join(c if c.isalpha() else " " for c in w).split())]


def grams_of(word: str) -> Iterator[str]:
    marked = f"<{word}>"
    for n in ORDERS:
        for i in range(len(marked) - n + 1):
            yield marked[i : i + n]


class Backoff:
    """Log-frequency tables of a fixed set of languages: token -> row of a matrix, each row less its own mean."""

    def __init__(self, langs: list[str], words: dict[str, np.ndarray], grams: dict[str, np.ndarray]):
        self.langs = langs
        self.words, self.word_rows = self._logs(words)
        by_order = [self._logs({t: c for t, c in grams.items() if len(t) == n}) for n in ORDERS]
        self.grams, rows = {}, []
        for index, matrix in by_order:
            base = sum(map(len, rows))
            self.grams |= {t: base + i for t, i in index.items()}
            rows.append(matrix)
        self.gram_rows = np.concatenate(rows)

    def _logs(self, counts: dict[str, np.ndarray]) -> tuple[dict[str, int], np.ndarray]:
        if not counts:
            return {}, np.zeros((0, len(self.langs)))
        c = np.stack(list(counts.values()))
        logs = np.log((c + 0.5) / (c.sum(axis=0) + 0.5 * len(c) + 1))
        return {t: i for i, t in enumerate(counts)}, logs - logs.mean(axis=1, keepdims=True)

    def backoff_grams(self, word: str) -> list[int]:
        """From each position the longest known n-gram; shorter ones only where longer ones are unseen."""
        marked, out, grams = f"<{word}>", [], self.grams
        for i in range(len(marked)):
            for n in reversed(ORDERS):
                g = grams.get(marked[i : i + n])
                if g is not None:
                    out.append(g)
                    break
        return out

    def score_words(self, words: list[str]) -> np.ndarray:
        out = np.zeros((len(words), len(self.langs)))
        known = [self.words.get(w, -1) for w in words]
        at = np.array(known, dtype=np.int64)
        out[at >= 0] = self.word_rows[at[at >= 0]]
        unseen = [i for i, k in enumerate(known) if k < 0]
        found = [self.backoff_grams(words[i]) for i in unseen]
        rows = np.repeat(np.array(unseen, dtype=np.int64), [len(f) for f in found])
        np.add.at(out, rows, self.gram_rows[np.array([g for f in found for g in f], dtype=np.int64)] / 2)
        return out

    def predictor(self):
        cache: dict[str, int] = {}
        state = {"matrix": np.zeros((4096, len(self.langs)))}

        def predict(text: str | None) -> tuple[str, float]:
            words = words_of(text)
            if not words or not self.langs:
                return UNDETERMINED, 0.0
            short = [w for w in words if len(w) <= LONGEST]
            units = len(short)
            new = [w for w in dict.fromkeys(short) if w not in cache]
            if len(cache) + len(new) > CACHE:
                cache.clear()
                new = list(dict.fromkeys(short))
            if new:
                old, now = len(cache), len(cache) + len(new)
                if now > len(state["matrix"]):
                    state["matrix"] = np.concatenate([state["matrix"], np.zeros((2 * now - len(state["matrix"]), len(self.langs)))])
                state["matrix"][old:now] = self.score_words(new)
                cache.update(zip(new, range(old, now), strict=True))
            total = state["matrix"][np.fromiter(map(cache.__getitem__, short), np.int64, len(short))].sum(axis=0)
            if units < len(words):
                long = [w for w in words if len(w) > LONGEST]
                total = total + self.score_words(long).sum(axis=0)
                units += sum(-(-len(w) // LONGEST) for w in long)
            best = int(np.argmax(total))
            z = np.exp((total - total[best]) / np.sqrt(units))
            return self.langs[best], float(z[best] / z.sum())

        return predict


def _word_counts(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for pdf in batches:
        words: Counter = Counter()
        for text, lang in zip(pdf["text"], pdf["lang"], strict=True):
            for w, c in Counter(words_of(text)).items():
                words[lang, w] += c
        yield pd.DataFrame([(l, w, c) for (l, w), c in words.items()], columns=["lang", "token", "n"])


def _gram_counts(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Every distinct word of a language counts once in its n-grams, so frequent words do not drown the rest."""
    for pdf in batches:
        grams: Counter = Counter()
        for lang, word in zip(pdf["lang"], pdf["token"], strict=True):
            for g in grams_of(word):
                grams[lang, g] += 1
        yield pd.DataFrame([(l, g, c) for (l, g), c in grams.items()], columns=["lang", "token", "n"])


def _packed(langs: list[str]):
    """Rows (kind, token, lang, n) of one pack as one binary: tokens and their counts by language."""
    at = {l: i for i, l in enumerate(langs)}

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        out = []
        for kind, rows in pdf.groupby("kind"):
            codes, tokens = pd.factorize(rows["token"], sort=True)
            counts = np.zeros((len(tokens), len(langs)), dtype=np.float32)
            counts[codes, rows["lang"].map(at).to_numpy()] = rows["n"].to_numpy()
            out.append((int(kind), pickle.dumps((list(tokens), counts))))
        return pd.DataFrame(out, columns=["kind", "pack"])

    return run


def train(labelled: DataFrame, bound: int = 3_000, seed: int = 5) -> Backoff:
    """labelled: (doc_id, text, lang). bound: about how many documents are read at most."""
    rows = bounded_sample(labelled.filter("text is not null and lang is not null").select("doc_id", "text", "lang"), "doc_id", bound, seed)
    summed = lambda df, f: df.mapInPandas(f, "lang string, token string, n long").groupBy("lang", "token").agg(F.sum("n").alias("n"))
    words = stage_table(summed(rows.select("text", "lang"), _word_counts), "langid-words")
    grams = summed(words, _gram_counts)
    langs = sorted(r["lang"] for r in words.select("lang").distinct().collect())
    counts = words.filter(F.length("token") <= LONGEST).withColumn("kind", F.lit(0)).unionByName(grams.withColumn("kind", F.lit(1)))
    packs = counts.groupBy(F.pmod(F.xxhash64("token"), F.lit(PACKS))).applyInPandas(_packed(langs), "kind int, pack binary")
    tables: tuple[dict, dict] = ({}, {})
    for r in sorted(packs.collect()):  # at most 2 * PACKS rows, of tables that ``bound`` bounds
        tokens, matrix = pickle.loads(r["pack"])
        tables[r["kind"]].update(zip(tokens, matrix, strict=True))
    return Backoff(langs, *tables)


def predict(docs: DataFrame, model: Backoff, keep: tuple[str, ...] = ("doc_id",), names: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """Adds two columns, called ``names``, to those in keep; these pass by as Arrow columns, untouched."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    at = list(keep).index("text") if "text" in keep else len(keep)
    read = [*keep, "text"][: max(len(keep), at + 1)]
    held = docs.select(*[c.alias(f"c{i}") for i, c in enumerate(quoted(read))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        guess = shared.value.predictor()
        for batch in batches:
            got = [guess(t) for t in batch.column(at).to_pylist()]
            columns = [batch.column(i) for i in range(len(keep))]
            yield pa.RecordBatch.from_arrays([*columns, pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64())], names=[*keep, *names])

    schema = StructType([*docs.select(*quoted(list(keep))).schema.fields, StructField(names[0], StringType()), StructField(names[1], DoubleType())])
    return held.mapInArrow(run, schema)


def train_split(docs: DataFrame) -> DataFrame:
    return docs.filter(F.pmod(crc_of_id(), F.lit(4)) != 2)


def op6_language_id(spark, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    model = train(train_split(docs))
    return predict(docs.select("doc_id", "text"), model).select("doc_id", (F.pmod(crc_of_id(), F.lit(4)) == 2).alias("held_out"), "lang_pred", "score")
