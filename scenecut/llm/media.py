"""Media columns: payloads are cut where their content says, chunks are stored once by digest, and ordered chunk lists rebuild verified media."""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WIDTH = 192


def gear_table(seed: int = 1) -> np.ndarray:
    x = np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15 + 2 * seed)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


GEAR = gear_table()


def cuts(data: bytes, least: int = 2048, bits: int = 13, most: int = 65536) -> list[int]:
    """Ends of the chunks of data: after a byte where the top bits of the rolling gear hash of the last 64 bytes are zero, but no chunk is shorter
    than least (the last may be) or longer than most. Empty data is one empty chunk."""
    n = len(data)
    if n <= least:
        return [n]
    h = GEAR[np.frombuffer(data, np.uint8)]
    for k in (1, 2, 4, 8, 16, 32):  # each step doubles the window of the hash
        h[k:] = h[k:] + (h[:-k] << np.uint64(k))
    ends = np.flatnonzero((h >> np.uint64(64 - bits)) == 0) + 1
    out, at = [], 0
    while at < n:
        k = int(np.searchsorted(ends, at + least))
        end = min(int(ends[k]) if k < len(ends) else n, at + most, n)
        out.append(end)
        at = end
    return out


def picture(text: bytes) -> bytes:
    """A grey picture, 192 samples of 8 bits a row, whose samples are the text's bytes and blanks up to whole rows, one at least."""
    rows = max(1, -(-len(text) // WIDTH))
    return b"P5\n%d %d\n255\n" % (WIDTH, rows) + text.ljust(rows * WIDTH)


def samples(media: bytes) -> bytes:
    """The samples of a picture, read by its own header."""
    magic, size, top, rest = media.split(b"\n", 3)
    width, rows = map(int, size.split())
    if magic != b"P5" or top != b"255" or len(rest) != width * rows:
        raise ValueError("not such a picture")
    return rest


def feature(payload: bytes) -> str:
    """Mean, deviation and mean step between neighbours in a row of the samples, and shares of 16 levels, in thousandths."""
    x = np.frombuffer(payload, np.uint8).reshape(-1, WIDTH).astype(np.int64)
    levels = np.bincount(x.ravel() >> 4, minlength=16) * 1000 // x.size
    step = int(np.abs(np.diff(x, axis=1)).sum()) * 1000 // x.size
    mean = int(x.sum()) * 1000 // x.size
    spread = int(round(float(x.std()) * 1000))
    return f"{mean},{spread},{step}," + ".".join(map(str, levels.tolist()))


def _rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        texts = [x.as_py() or b"" for x in b.column(1)]
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(t) for t in texts], pa.int64()), pa.array([hashlib.sha256(picture(t)).digest() for t in texts], pa.binary())], ["doc_id", "n_bytes", "media"])


def _chunks(bodies: bool, level: int):
    """(media, at, of, digest) of each chunk, or (digest, body) with the chunk packed by zstd."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack = zstandard.ZstdCompressor(level=level, write_content_size=True)
        for b in batches:
            for start in range(0, b.num_rows, 512):
                out: list[tuple] = []
                for x in b.column(0).slice(start, 512):
                    media = picture(x.as_py() or b"")
                    ends, at = cuts(media), 0
                    key = b"" if bodies else hashlib.sha256(media).digest()
                    for k, end in enumerate(ends):
                        part = media[at:end]
                        at, digest = end, hashlib.sha256(part).digest()
                        out.append((digest, pack.compress(part)) if bodies else (key, k, len(ends), digest))
                kinds = {"digest": pa.binary(), "body": pa.binary()} if bodies else {"media": pa.binary(), "at": pa.int32(), "of": pa.int32(), "digest": pa.binary()}
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds.values(), strict=True)], list(kinds))

    return run


def chunk_store(docs: DataFrame, level: int = 9) -> DataFrame:
    """(digest BINARY, body BINARY): each different chunk of the media of docs(text), once, packed."""
    return docs.select(F.col("text").cast("binary").alias("text")).mapInArrow(_chunks(True, level), "digest binary, body binary").groupBy("digest").agg(F.first("body").alias("body"))


def chunk_lists(docs: DataFrame) -> DataFrame:
    """(media BINARY, at, of INT, digest BINARY): the chunks of each different medium, in order, by the medium's digest."""
    return docs.select(F.col("text").cast("binary").alias("text")).mapInArrow(_chunks(False, 0), "media binary, at int, of int, digest binary").distinct()


def rebuilt(lists: DataFrame, store: DataFrame) -> DataFrame:
    """One row for each medium of lists: what its stored bytes, read back and verified, hold. Chunks come to their medium's task in order and one
    medium is held at a time. A chunk that is missing or doesn't have its digest raises."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = zstandard.ZstdDecompressor()
        parts: list[bytes] = []
        for b in batches:
            out: list[tuple] = []
            for key, at, of, digest, body in zip(*(b.column(k).to_pylist() for k in range(5)), strict=True):
                part = unpack.decompress(body)
                if at != len(parts) or hashlib.sha256(part).digest() != digest:
                    raise ValueError(f"chunk {at} of medium {key.hex()} is not what its list says")
                parts.append(part)
                if len(parts) == of:
                    media = b"".join(parts)
                    parts = []
                    if hashlib.sha256(media).digest() != key:
                        raise ValueError(f"medium {key.hex()} is not what was stored")
                    payload = samples(media)
                    out.append((key, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(media), key.hex(), feature(payload)))
            if out:
                kinds = (pa.binary(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], ["media", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])
        if parts:
            raise ValueError("a medium ends before its last chunk")

    kind = "media binary, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    found = lambda which: lists.where(which).join(store, "digest", "left").select("media", "at", "of", "digest", "body")
    # a medium of one chunk is whole where its chunk is; only the others go on to their medium's task
    in_order = found("of > 1").repartition("media").sortWithinPartitions("media", "at")
    return found("of = 1").mapInArrow(run, kind).unionByName(in_order.mapInArrow(run, kind))


def media_columns(docs: DataFrame, level: int = 9) -> DataFrame:
    """(doc_id, n_bytes, payload_bytes LONG, payload_sha256 STRING, tail_crc32, media_bytes LONG, media_sha256, feature STRING), a row for each row of docs(doc_id, text).

    A text (null: empty) becomes a picture; equal pictures are one medium, equal chunks one row of the store. Chunk lists meet the
    store by digest and media by theirs; only packed chunks are shuffled, those of media of several chunks twice. Repeated rows and a null doc_id stay.
    """
    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("binary").alias("text")).mapInArrow(_rows, "doc_id long, n_bytes long, media binary")
    return rows.join(rebuilt(chunk_lists(docs), chunk_store(docs, level)), "media").drop("media")
