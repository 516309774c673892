"""Seeds: the first min_words words of any reused n-gram. They replace a tree over the whole corpus: every n-gram of at
least min_words words belongs to exactly one seed, so seeds are independent partitions of the search."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: outlet and left_code are 64-bit hashes: equal for equal names and words; left_code is null where a document starts.
POSITIONS = "doc_id long, outlet long, pos int, fp1 long, fp2 long, left_code long"
_A, _B, _C = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0x165667B19E3779F9)
#: Words that a kernel takes at a time.
MOST_WORDS = 1 << 20


def coded(corpus: DataFrame, *more: str) -> DataFrame:
    """(doc_id, outlet, codes): words and outlets as 64-bit hashes, made inside the JVM; Python sees no strings."""
    return corpus.select("doc_id", F.xxhash64("outlet").alias("outlet"), F.transform("words", lambda w: F.xxhash64(w)).alias("codes"), *more)


class Words:
    """The words of many documents in one array: flat codes, and for each place its document and position."""

    def __init__(self, codes: pa.ListArray):
        self.length = codes.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        self.flat = codes.flatten().to_numpy(zero_copy_only=False).astype(np.int64, copy=False).view(np.uint64)
        self.start = np.cumsum(self.length) - self.length
        self.doc = np.repeat(np.arange(len(self.length)), self.length)
        self.pos = np.arange(len(self.flat)) - np.repeat(self.start, self.length)

    def windows(self, n: int) -> np.ndarray:
        """Places at which n words of one document begin."""
        return np.flatnonzero(self.pos + n <= self.length[self.doc])

    def left(self, at: np.ndarray) -> pa.Array:
        first = self.pos[at] == 0
        return pa.array(self.flat[np.where(first, 0, at - 1)].view(np.int64), mask=first)

    def least(self, prints: np.ndarray, at: np.ndarray, span: int) -> np.ndarray:
        """Place of the least print among the span that begin at each of some places (the first of equals)."""
        if not len(at):
            return at
        view = np.lib.stride_tricks.sliding_window_view(prints, span)
        return np.concatenate([x + view[x].argmin(axis=1) for x in np.array_split(at, len(at) * span // (1 << 24) + 1)])


def slices(batch: pa.RecordBatch, column: int) -> Iterator[pa.RecordBatch]:
    """A batch in stretches of documents of about MOST_WORDS words; a longer document is a stretch of its own."""
    upto = np.cumsum(batch.column(column).value_lengths().fill_null(0).to_numpy(zero_copy_only=False)) // MOST_WORDS
    cuts = np.concatenate([[0], np.flatnonzero(np.diff(upto)) + 1, [batch.num_rows]])
    for lo, hi in zip(cuts, cuts[1:], strict=False):
        if hi > lo:
            yield batch.slice(int(lo), int(hi - lo))


def rolling_fingerprints(codes: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit fingerprints of every window of n codes, by doubling: log2(n) vector steps whatever n is."""
    out = []
    for mult, salt in ((_A, _B), (_C, _A)):
        part, span, result, done = (codes ^ salt) * mult, 1, None, 0
        bits = n
        while bits:
            if bits & 1:
                if result is None:
                    result, done = part.copy(), span
                else:
                    m = max(0, min(len(result), len(part) - done))
                    result = (result[:m] ^ (result[:m] >> np.uint64(29))) * mult + part[done : done + m]
                    done += span
            bits >>= 1
            if bits:
                m = max(0, len(part) - span)
                part = (part[:m] ^ (part[:m] >> np.uint64(31))) * _B + part[span : span + m]
                span *= 2
        out.append(result[: max(0, len(codes) - n + 1)].view(np.int64))
    return out[0], out[1]


def _rows(w: Words, batch: pa.RecordBatch, at: np.ndarray, prints: tuple[np.ndarray, np.ndarray]) -> pa.RecordBatch:
    doc = pa.array(w.doc[at])
    columns = [batch.column(0).take(doc), batch.column(1).take(doc), pa.array(w.pos[at].astype(np.int32)), pa.array(prints[0][at]), pa.array(prints[1][at]), w.left(at)]
    return pa.RecordBatch.from_arrays(columns, names=[c.split()[0] for c in POSITIONS.split(", ")])


def seed_positions(corpus: DataFrame, min_words: int) -> DataFrame:
    """Every window of min_words words: POSITIONS."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, 2):
                w = Words(batch.column(2))
                yield _rows(w, batch, w.windows(min_words), rolling_fingerprints(w.flat, min_words))

    return coded(corpus).mapInArrow(run, POSITIONS)


def seed_positions_sql(corpus: DataFrame, min_words: int) -> DataFrame:
    """The same rows by built-in functions alone; costs min_words hash steps per position."""
    last = F.size("words") - min_words
    at = F.posexplode(F.transform(F.sequence(F.lit(0), last), lambda i: F.struct(F.xxhash64(F.slice("words", i + 1, min_words)).alias("fp1"), F.hash(F.slice("words", i + 1, min_words)).cast("long").alias("fp2"), F.try_element_at("words", F.nullif(i, F.lit(0))).alias("left_word"))))
    rows = corpus.filter(F.size("words") >= min_words).select("doc_id", "outlet", at.alias("pos", "w"))
    return rows.select("doc_id", "outlet", "pos", "w.fp1", "w.fp2", "w.left_word")


def enough_outlets(min_outlets: int) -> Column:
    """Support test that combines map-side: two distinct outlets exist when the least and the greatest differ."""
    return F.min("outlet") < F.max("outlet") if min_outlets == 2 else F.count_distinct("outlet") >= min_outlets


def left_diverse() -> Column:
    """Whether occurrences differ in the word before them; the start of a document differs from everything."""
    starts = F.count(F.lit(1)) - F.count("left_code")
    return ((starts > 0) & (F.count(F.lit(1)) > 1)) | F.coalesce(F.min("left_code") < F.max("left_code"), F.lit(False))


def supported_seeds(positions: DataFrame, min_outlets: int = 2) -> DataFrame:
    """(fp1, fp2, n_positions, n_docs_estimate, left_diverse) of seeds that at least min_outlets outlets use."""
    stats = positions.groupBy("fp1", "fp2").agg(enough_outlets(min_outlets).alias("_ok"), F.count(F.lit(1)).alias("n_positions"), F.approx_count_distinct("doc_id").alias("n_docs_estimate"), left_diverse().alias("left_diverse"))
    return stats.filter("_ok").drop("_ok")


def prune_positions(positions: DataFrame, seeds: DataFrame) -> DataFrame:
    return positions.join(seeds.select("fp1", "fp2", "left_diverse"), ["fp1", "fp2"])


def runs(pruned: DataFrame) -> DataFrame:
    """Adds run_end, the last of the unbroken supported positions that begin here: no reused n-gram goes further."""
    island = pruned.withColumn("_isle", F.col("pos") - F.row_number().over(Window.partitionBy("doc_id").orderBy("pos")))
    return island.withColumn("run_end", F.max("pos").over(Window.partitionBy("doc_id", "_isle"))).drop("_isle")


def anchor_words(min_words: int) -> int:
    """Words of an anchor: half a seed, so that about 4 / min_words of all positions are anchors."""
    return max(1, min_words // 2)


def anchor_positions(corpus: DataFrame, k: int, min_words: int) -> DataFrame:
    """Winnowed k-word anchors: the least fingerprint of every window of min_words - k + 1 grams. Documents that
    share min_words words in a row share an anchor at the same place of them."""
    span = min_words - k + 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, 2):
                w = Words(batch.column(2))
                prints = rolling_fingerprints(w.flat, k)
                yield _rows(w, batch, np.unique(w.least(prints[0], w.windows(min_words), span)), prints)

    return coded(corpus).mapInArrow(run, POSITIONS)


def supported_anchors(corpus: DataFrame, k: int, min_words: int, min_outlets: int = 2) -> DataFrame:
    """(doc_id, anchors): places of the anchors that enough outlets use, for documents that have any."""
    anchors = anchor_positions(corpus, k, min_words).select("doc_id", "outlet", "pos", "fp1")
    shared = anchors.groupBy("fp1").agg(enough_outlets(min_outlets).alias("_ok")).filter("_ok").drop("_ok")
    return anchors.join(shared, "fp1", "left_semi").groupBy("doc_id").agg(F.collect_list("pos").alias("anchors"))


def anchor_filter(corpus: DataFrame, k: int, min_words: int, min_outlets: int = 2) -> DataFrame:
    """Documents that share at least one anchor with another outlet: a small superset of those that hold markers."""
    return corpus.join(supported_anchors(corpus, k, min_words, min_outlets).select("doc_id"), "doc_id", "left_semi")


def anchored_positions(corpus: DataFrame, min_words: int, min_outlets: int = 2) -> DataFrame:
    """The rows of seed_positions that may be supported: a window that enough outlets use has an anchor that enough
    outlets use, and only these windows are shuffled."""
    k = anchor_words(min_words)
    held = coded(corpus).join(supported_anchors(corpus, k, min_words, min_outlets), "doc_id").select("doc_id", "outlet", "codes", "anchors")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, 2):
                w = Words(batch.column(2))
                anchors = batch.column(3)
                known = np.zeros(len(w.flat) + 1, dtype=bool)
                known[np.repeat(w.start, anchors.value_lengths().to_numpy()) + anchors.flatten().to_numpy()] = True
                at = w.windows(min_words)
                at = at[known[w.least(rolling_fingerprints(w.flat, k)[0], at, min_words - k + 1)]]
                yield _rows(w, batch, at, rolling_fingerprints(w.flat, min_words))

    return held.mapInArrow(run, POSITIONS)


STARTS = "doc_id long, pos int, run_end int, fp1 long, fp2 long, left_code long, levels array<struct<f1:long,f2:long>>"


def starts(corpus: DataFrame, hits: DataFrame, min_words: int, every: bool = False) -> DataFrame:
    """hits (doc_id, pos, fp1, fp2, left_diverse) -> left-diverse seeds with the end of their run and the fingerprints
    of the 2, 4, 8.. times min_words words from them that lie in the run. every: all supported seeds."""
    per_doc = hits.groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("pos", "fp1", "fp2", "left_diverse"))).alias("at"))
    held = coded(corpus).join(per_doc, "doc_id").select("doc_id", "outlet", "codes", "at")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, 2):
                w, found = Words(batch.column(2)), batch.column(3)
                fields = found.flatten()
                pos, f1, f2 = (fields.field(i).to_numpy(zero_copy_only=False) for i in range(3))
                diverse = fields.field(3).to_numpy(zero_copy_only=False).astype(bool)
                doc = np.repeat(np.arange(batch.num_rows), found.value_lengths().to_numpy())
                # A run breaks where the document changes or a position is missing.
                breaks = np.flatnonzero((np.diff(doc) != 0) | (np.diff(pos) != 1)) + 1
                size = np.diff(np.concatenate([[0], breaks, [len(pos)]]))
                last = np.repeat(pos[np.cumsum(size) - 1], size) if len(pos) else pos
                pick = np.flatnonzero(diverse | every)
                doc, pos, f1, f2, last = doc[pick], pos[pick].astype(np.int64), f1[pick], f2[pick], last[pick].astype(np.int64)
                place, reach = w.start[doc] + pos, last - pos + min_words
                level_of, prints, n = [], [], 2 * min_words
                while len(reach) and n <= reach.max():
                    g1, g2 = rolling_fingerprints(w.flat, n)
                    own = np.flatnonzero(reach >= n)
                    level_of.append(own)
                    prints.append((g1[place[own]], g2[place[own]]))
                    n *= 2
                own = np.concatenate([*level_of, np.zeros(0, np.int64)])
                order = np.argsort(own, kind="stable")
                pair = [np.concatenate([*[p[i] for p in prints], np.zeros(0, np.int64)])[order] for i in (0, 1)]
                offsets = np.concatenate([[0], np.cumsum(np.bincount(own, minlength=len(pos)))]).astype(np.int32)
                levels = pa.ListArray.from_arrays(pa.array(offsets), pa.StructArray.from_arrays([pa.array(pair[0]), pa.array(pair[1])], names=["f1", "f2"]))
                columns = [batch.column(0).take(pa.array(doc)), pa.array(pos.astype(np.int32)), pa.array(last.astype(np.int32)), pa.array(f1), pa.array(f2), w.left(place), levels]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "pos", "run_end", "fp1", "fp2", "left_code", "levels"])

    return held.mapInArrow(run, STARTS)


def tail_lengths(begun: DataFrame, min_words: int) -> DataFrame:
    """Adds tail_words: how many words from a start a marker can have that begins there, at most twice too many.

    A longer n-gram that begins with m words whose occurrences all follow one word is no marker. So the tail ends at
    the first of the 2, 4, 8.. times min_words at which the occurrences are no longer left-diverse: long copies with
    many reused parts do not carry their whole rest for each of these.
    """
    level = begun.select("doc_id", "pos", "left_code", F.posexplode("levels").alias("level", "f"))
    level = level.select("doc_id", "pos", "left_code", "level", "f.f1", "f.f2")
    open_ = level.groupBy("level", "f1", "f2").agg(left_diverse().alias("_ok")).filter("_ok").drop("_ok")
    reached = level.join(open_, ["level", "f1", "f2"], "left_semi").groupBy("doc_id", "pos").agg(F.count(F.lit(1)).alias("_levels"))
    most = F.lit(2 * min_words) * F.pow(F.lit(2), F.coalesce("_levels", F.lit(0)))
    run = F.col("run_end") - F.col("pos") + min_words
    return begun.join(reached, ["doc_id", "pos"], "left").withColumn("tail_words", F.least(run, most).cast("int")).drop("levels", "_levels")
