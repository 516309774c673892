"""Media columns: content-addressed payloads in tar shards, header-only reads for metadata.

A text's UTF-8 bytes, padded with zero bytes to a positive multiple of 64, are the samples of an 8-bit grey image 64
pixels wide, stored as PNG (lossless). Each task appends the images of its distinct payloads to tar shards in the
shared folder; a row carries digest, shard, offset and length. A shard never holds a payload twice. Metadata columns
come from range reads of the first bytes at the offset; features come from the payload as read back.

Shards are named by a fresh id per task attempt and only rows of the attempt that Spark commits point at them, so a
lost executor leaves at most an unreferenced file. No shuffle is needed and a hot group of copies spreads over tasks.

Defined results: null text counts as empty (64 zero bytes); equal texts give equal digests, bytes and features;
repeated rows give a row each; an empty table writes no shard. Extra columns are dropped.
"""

from __future__ import annotations

import hashlib
import struct
import tarfile
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import new_folder, read_table, stage_table

UNIT, TAR_BLOCK = 64, 512
PNG_MAGIC = b"\x89PNG\r\n\x1a\n"
HEADER_BYTES = 33
SHARD_LIMIT = 256 << 20
#: Bytes of a shard that one reading task takes together, about.
READ_BYTES = 4 << 20
PLACES = "doc_id long, n_bytes long, payload_bytes long, digest string, shard string, offset long, length long"
META = "width long, height long, bit_depth int"
READ_BACK = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def pad(raw: bytes) -> bytes:
    return raw + bytes(-len(raw) % UNIT if raw else UNIT)


def to_media(payload: bytes) -> bytes:
    rows = np.frombuffer(payload, dtype=np.uint8).reshape(-1, UNIT)
    lines = np.zeros((len(rows), UNIT + 1), dtype=np.uint8)  # each row begins with filter type 0
    lines[:, 1:] = rows
    chunk = lambda kind, body: struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))
    header = struct.pack(">IIBBBBB", UNIT, len(rows), 8, 0, 0, 0, 0)
    return PNG_MAGIC + chunk(b"IHDR", header) + chunk(b"IDAT", zlib.compress(lines.tobytes(), 1)) + chunk(b"IEND", b"")


def media_header(head: bytes) -> tuple[int, int, int]:
    if head[:8] != PNG_MAGIC or head[12:16] != b"IHDR":
        raise ValueError("not a stored image")
    width, height, depth = struct.unpack(">IIB", head[16:25])
    return width, height, depth


def from_media(media: bytes) -> bytes:
    width, height, _ = media_header(media)
    at, packed = 8, b""
    while at < len(media):
        (n,) = struct.unpack(">I", media[at : at + 4])
        if media[at + 4 : at + 8] == b"IDAT":
            packed += media[at + 8 : at + 8 + n]
        at += 12 + n
    lines = np.frombuffer(zlib.decompress(packed), dtype=np.uint8).reshape(height, width + 1)
    if lines[:, 0].any():
        raise ValueError("only filter type 0 is written here")
    return lines[:, 1:].tobytes()


def features(payload: bytes) -> str:
    x = np.frombuffer(payload, dtype=np.uint8)
    share = np.bincount(x, minlength=256) / len(x)
    used = share[share > 0]
    return f"mean={x.mean():.4f};sd={x.std():.4f};entropy={abs(-(used * np.log2(used)).sum()):.4f};levels={len(used)}"


def open_fs(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri)


class ShardWriter:
    """Appends members to tar files in a folder, a new one once the limit is reached."""

    def __init__(self, folder: str):
        self.fs, self.path = open_fs(folder)
        self.fs.create_dir(self.path, recursive=True)
        self.out, self.name, self.at = None, "", 0

    def add(self, member: str, data: bytes) -> tuple[str, int]:
        if self.out is None or self.at > SHARD_LIMIT:
            self.close()
            self.name, self.at = f"{uuid.uuid4().hex}.tar", 0
            self.out = self.fs.open_output_stream(f"{self.path}/{self.name}")
        info = tarfile.TarInfo(member)
        info.size = len(data)
        head = info.tobuf(tarfile.GNU_FORMAT)
        body = head + data + bytes(-len(data) % TAR_BLOCK)
        self.out.write(body)
        start, self.at = self.at + len(head), self.at + len(body)
        return self.name, start

    def close(self) -> None:
        if self.out is not None:
            self.out.write(bytes(2 * TAR_BLOCK))
            self.out.close()
            self.out = None


def store(docs: DataFrame, folder: str) -> DataFrame:
    """Write payloads; (doc_id, text) -> PLACES. The places are written to a stage table, so shards are written once."""

    def write(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        writer, held = ShardWriter(folder), {}
        try:
            for pdf in batches:
                rows = []
                for doc_id, text in zip(pdf["doc_id"], pdf["text"], strict=True):
                    raw = (text or "").encode("utf-8")
                    payload = pad(raw)
                    digest = hashlib.sha256(payload).hexdigest()
                    if digest not in held:
                        media = to_media(payload)
                        held[digest] = (*writer.add(f"{digest}.png", media), len(media))
                    rows.append((doc_id, len(raw), len(payload), digest, *held[digest]))
                    if len(held) > 200_000:
                        held.clear()
                        writer.close()
                yield pd.DataFrame(rows, columns=["doc_id", "n_bytes", "payload_bytes", "digest", "shard", "offset", "length"])
        finally:
            writer.close()

    return stage_table(docs.select("doc_id", "text").mapInPandas(write, PLACES), "media-places")


def dealt_by_bytes(places: DataFrame) -> DataFrame:
    """Places in reading order, stretches of READ_BYTES together: bytes, not rows, set how many tasks read back."""
    total = places.agg(F.sum("length")).first()[0] or 0
    stretch = F.floor(F.col("offset") / READ_BYTES)
    return places.repartition(int(total // READ_BYTES) + 1, F.col("shard"), stretch).sortWithinPartitions("shard", "offset")


def with_metadata(places: DataFrame, folder: str) -> DataFrame:
    """Fill width, height and bit depth by reading only the header bytes at each offset."""
    names = [f.name for f in places.schema]

    def probe(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        fs, path = open_fs(folder)
        for pdf in batches:
            found: list = [None] * len(pdf)
            order = np.lexsort((pdf["offset"].to_numpy(), pdf["shard"].to_numpy(dtype=str)))
            name, file = None, None
            for i in order:
                if pdf["shard"].iat[i] != name:
                    name = pdf["shard"].iat[i]
                    file = fs.open_input_file(f"{path}/{name}")
                found[i] = media_header(file.read_at(HEADER_BYTES, int(pdf["offset"].iat[i])))
            yield pdf.assign(**{k: [f[j] for f in found] for j, k in enumerate(("width", "height", "bit_depth"))})

    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in places.schema) + ", " + META
    return places.select(*names).mapInPandas(probe, schema)


def read_back(places: DataFrame, folder: str) -> DataFrame:
    """Read every stored payload again and describe it: READ_BACK plus the metadata columns."""

    def look(media: bytes) -> tuple:
        payload = from_media(media)
        return hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-UNIT:]), len(media), hashlib.sha256(media).hexdigest(), features(payload)

    def read(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        fs, path = open_fs(folder)
        name, file, seen = None, None, {}
        for pdf in batches:
            got = []
            for shard, offset, length in zip(pdf["shard"], pdf["offset"], pdf["length"], strict=True):
                if shard != name:
                    name, file, seen = shard, fs.open_input_file(f"{path}/{shard}"), {}
                if offset not in seen:
                    seen[offset] = look(file.read_at(int(length), int(offset)))
                got.append(seen[offset])
            keys = ("payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature")
            out = pdf[["doc_id", "n_bytes", "payload_bytes", "width", "height"]].assign(**{k: [g[j] for g in got] for j, k in enumerate(keys)})
            out["feature"] = [f"{w}x{h};{f}" for w, h, f in zip(out["width"], out["height"], out["feature"], strict=True)]
            yield out[[c.split()[0] for c in READ_BACK.split(", ")] + ["width", "height"]]

    return places.mapInPandas(read, READ_BACK + ", width long, height long")


def op4_media_columns(spark, sf_dir: str) -> DataFrame:
    folder = new_folder(spark, "media-shards")
    places = dealt_by_bytes(store(read_table(spark, sf_dir, "documents"), folder))
    return read_back(with_metadata(places, folder), folder)
