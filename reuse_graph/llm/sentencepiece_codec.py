"""SentencePiece encoding and decoding through a table of distinct chunks.

When no piece of a model holds the white-space mark after another character, segmentation never crosses the start of
a marked word: a text is cut before each run of marks, every distinct chunk is segmented once by the library and the
ids (and the decoded characters) are joined back by position. The table lives in each worker and is emptied when it
holds MAX_CHUNKS entries; chunks longer than LONG characters pass by it. No shuffle is needed.

Defined results: null text counts as empty, an empty text is the end id alone and decodes to an empty text; repeated
rows are encoded each; extra columns are dropped.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import read_table

MARK = "▁"
_CHUNK = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")
MAX_CHUNKS, LONG, SLICE = 150_000, 80, 256


def default_model() -> str:
    from reuse_graph import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


class ChunkTable:
    """Distinct marked chunks of a model with their ids and decoded text."""

    def __init__(self, model_path: str):
        import sentencepiece

        self.sp = sentencepiece.SentencePieceProcessor(model_file=model_path)
        pieces = [self.sp.id_to_piece(i) for i in range(self.sp.get_piece_size())]
        self.end, self.mark_id = self.sp.eos_id(), self.sp.piece_to_id(MARK)
        self.clear()
        probe = "  a\n  b c "
        if any(MARK in p.lstrip(MARK) for p in pieces) or self.encode([probe])[0][0].tolist() != [*self.sp.encode(probe), self.end]:
            raise ValueError("this model's pieces cross white-space marks, or its normaliser changes spaces")

    def clear(self) -> None:
        self.code: dict[str, int] = {}
        self.decoded: list[str] = []
        self.flat, self.used = np.zeros(1 << 16, np.int32), 0
        self.start, self.length = np.zeros(1 << 14, np.int64), np.zeros(1 << 14, np.int64)

    def forget(self, entries: int, used: int) -> None:
        """Drop the newest entries, down to a former size."""
        for c in list(self.code)[entries:]:
            del self.code[c]
        del self.decoded[entries:]
        self.used = used

    def segment(self, chunks: list[str]) -> list[list[int]]:
        # The library puts one mark in front of what it is given, which stands for the chunk's first mark.
        got = self.sp.encode([c[1:] for c in chunks], num_threads=1)
        return [[self.mark_id] if c == MARK else ids for c, ids in zip(chunks, got, strict=True)]

    def text_of(self, ids: list[list[int]]) -> list[str]:
        return [" " + t for t in self.sp.decode(ids, num_threads=1)]

    def add(self, chunks: list[str]) -> None:
        ids = self.segment(chunks)
        n, old = np.fromiter(map(len, ids), np.int64, len(ids)), len(self.decoded)
        new, total = old + len(ids), self.used + int(n.sum())
        if new > len(self.length):
            self.start, self.length = (np.concatenate([x, np.zeros(2 * new - len(x), np.int64)]) for x in (self.start, self.length))
        if total > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros(2 * total - len(self.flat), np.int32)])
        self.flat[self.used : total] = np.fromiter(chain.from_iterable(ids), np.int32, total - self.used)
        self.length[old:new], self.start[old:new] = n, self.used + np.cumsum(n) - n
        self.decoded += self.text_of(ids)
        self.code.update(zip(chunks, range(old, new), strict=True))
        self.used = total

    def encode(self, texts: list[str]) -> list[tuple[np.ndarray, str]]:
        cut = [_CHUNK.findall(MARK + t.replace(" ", MARK)) if t else [] for t in texts]
        new = set().union(*cut) - self.code.keys()
        if len(self.code) + len(new) > MAX_CHUNKS:
            self.clear()
            new = set().union(*cut)
        long = [c for c in new if len(c) > LONG]
        if new:
            self.add(sorted(new.difference(long)))
        held, used = len(self.decoded), self.used
        if long:
            self.add(sorted(long))
        out = []
        for chunks in cut:
            codes = np.fromiter(map(self.code.__getitem__, chunks), dtype=np.int64, count=len(chunks))
            n = self.length[codes]
            at = np.repeat(self.start[codes] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
            ids = np.append(self.flat[at], np.int32(self.end))
            out.append((ids, "".join(map(self.decoded.__getitem__, codes.tolist()))[1:]))
        if long:  # they seldom come again
            self.forget(held, used)
        return out


@lru_cache(maxsize=2)
def chunk_table(model_path: str) -> ChunkTable:
    return ChunkTable(model_path)


def encode_decode(docs: DataFrame, model_path: str | None = None) -> DataFrame:
    """(doc_id, text) -> (doc_id, ids, decoded): ids end with the end id; decoded is the library's text of these ids."""
    path = model_path or default_model()

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        table = chunk_table(path)
        for pdf in batches:
            for i in range(0, len(pdf), SLICE):
                part = pdf.iloc[i : i + SLICE]
                got = table.encode([t or "" for t in part["text"]])
                yield pd.DataFrame({"doc_id": part["doc_id"].to_numpy(), "ids": [g[0] for g in got], "decoded": [g[1] for g in got]})

    return docs.select("doc_id", "text").mapInPandas(run, "doc_id long, ids array<int>, decoded string")


def digests(encoded: DataFrame) -> DataFrame:
    text_ids = F.array_join(F.col("ids").cast("array<string>"), " ")
    return encoded.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), F.sha2(text_ids.cast("binary"), 256).alias("ids_sha256"), F.sha2(F.col("decoded").cast("binary"), 256).alias("decoded_sha256"))


def op3_sentencepiece(spark, sf_dir: str) -> DataFrame:
    return digests(encode_decode(read_table(spark, sf_dir, "documents")))
