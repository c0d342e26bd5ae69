"""Substring dedup: recurring passages are confirmed, compiled into automata shard by shard, and located in every document."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from scenecut.llm.common import fresh_name

_BASE = 0x9E3779B97F4A7C15 | 1
_STEP = 0xD6E8FEB86659FD93
_SLICE = 2 << 20
_KEY_BYTES = 12


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class WordHashes:
    """64-bit hashes of the words of many texts at once, from running sums of a random value a byte times a power of its place."""

    def __init__(self) -> None:
        self.value = _mixed(np.arange(1, 257, dtype=np.uint64) * np.uint64(_BASE))
        self.blank = np.zeros(256, bool)
        self.blank[[9, 10, 11, 12, 13, 32]] = True
        self.power = self.inverse = np.ones(1, np.uint64)

    def _grow(self, n: int) -> None:
        if len(self.power) < n + 1:
            n = max(n, _SLICE + 4096)
            for name, base in (("power", _BASE), ("inverse", pow(_BASE, -1, 1 << 64))):
                p = np.full(n + 1, base, np.uint64)
                p[0] = 1
                setattr(self, name, np.cumprod(p))

    def of(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Hashes of all words, in order, and how many words each text has."""
        flat = np.frombuffer(b"\n".join([*texts, b""]), np.uint8)
        self._grow(len(flat))
        blank = self.blank[flat]
        edge = np.diff(np.concatenate(([1], blank.view(np.int8), [1])))
        start, end = np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
        sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum(self.value[flat] * self.power[: len(flat)])))
        h = _mixed((sums[end] - sums[start]) * self.inverse[start] + (end - start).astype(np.uint64))
        ends = np.cumsum([len(t) + 1 for t in texts])
        return h, np.diff(np.concatenate(([0], np.searchsorted(start, ends))))


def _grams(h: np.ndarray, width: int, step: int) -> np.ndarray:
    """Hash of each run of width words, by where it starts."""
    out = np.zeros(max(0, len(h) - width + 1), np.uint64)
    for k in range(width if len(out) else 0):
        out = out * np.uint64(step) + h[k : k + len(out)]
    return _mixed(out)


def _anchors(h: np.ndarray, window: int, gram: int) -> np.ndarray:
    """For each window, where its least gram starts (the first of equal ones). Equal windows have equal anchors at equal places."""
    g = _grams(h, gram, _STEP)
    span = window - gram + 1
    if len(h) < window:
        return np.zeros(0, np.int64)
    return np.lib.stride_tricks.sliding_window_view(g, span).argmin(axis=1) + np.arange(len(h) - window + 1)


def _slices(batches: Iterator[pa.RecordBatch], column: int) -> Iterator[tuple[pa.RecordBatch, list[bytes]]]:
    """Runs of rows whose texts, packed in a column, hold some 2 MB together (a longer text comes alone). Only one run is unpacked at a time."""
    unpack = zstandard.ZstdDecompressor().decompress
    for b in batches:
        sizes = [zstandard.frame_content_size(x.as_buffer()) for x in b.column(column)]
        at = 0
        while at < len(sizes):
            to, room = at + 1, _SLICE - sizes[at]
            while to < len(sizes) and room >= sizes[to]:
                room -= sizes[to] + 1
                to += 1
            rows = b.slice(at, to - at)
            yield rows, [unpack(x) for x in rows.column(column).to_pylist()]
            at = to


def _per_text(hashes: WordHashes, texts: list[bytes]) -> list[np.ndarray]:
    h, n = hashes.of(texts)
    return np.split(h, np.cumsum(n)[:-1])


def _out(parts: dict[str, list], kinds: dict[str, pa.DataType]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.concatenate(v) if v and isinstance(v[0], np.ndarray) else v, kinds[k]) for k, v in parts.items()], list(parts))


def _packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(k, text): the key of each text, and it packed, as it is shuffled more than once."""
    pack = zstandard.ZstdCompressor(level=3, write_content_size=True).compress
    for b in batches:
        texts = [x or b"" for x in b.column(0).to_pylist()]
        yield pa.RecordBatch.from_arrays([pa.array([hashlib.md5(t).digest()[:_KEY_BYTES] for t in texts], pa.binary()), pa.array([pack(t) for t in texts], pa.binary())], ["k", "text"])


def _anchor_rows(window: int, gram: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for rows, texts in _slices(batches, 2):
            keys, times, hs, ks, cs = rows.column(0).to_pylist(), rows.column(1).to_pylist(), [], [], []
            for key, n, h in zip(keys, times, _per_text(hashes, texts), strict=True):
                if len(h) < window:
                    continue
                one, often = np.unique(_grams(h, gram, _STEP)[np.unique(_anchors(h, window, gram))], return_counts=True)
                hs.append(one.view(np.int64))
                ks.extend([key] * len(one))
                cs.append(often * n)
            if hs:
                yield _out({"h": hs, "k": ks, "c": cs}, {"h": pa.int64(), "k": pa.binary(), "c": pa.int64()})

    return run


def _window_rows(window: int, gram: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for rows, texts in _slices(batches, 2):
            keys, times, lists, ws, ks, cs = rows.column(0).to_pylist(), rows.column(1).to_pylist(), rows.column(3), [], [], []
            for i, (key, n, h) in enumerate(zip(keys, times, _per_text(hashes, texts), strict=True)):
                wanted = lists[i].values.to_numpy(zero_copy_only=False).view(np.uint64)
                hit = np.isin(_grams(h, gram, _STEP)[_anchors(h, window, gram)], wanted)
                one, often = np.unique(_grams(h, window, _BASE)[hit], return_counts=True)
                ws.append(one.view(np.int64))
                ks.extend([key] * len(one))
                cs.append(often * n)
            yield _out({"w": ws, "k": ks, "c": cs}, {"w": pa.int64(), "k": pa.binary(), "c": pa.int64()})

    return run


def _spans_of(starts: np.ndarray, window: int) -> bytes:
    """The words that windows at these rising starts cover, as int32 pairs [from, to)."""
    gap = np.flatnonzero(np.diff(starts) > window)
    first, last = np.concatenate(([0], gap + 1)), np.concatenate((gap, [len(starts) - 1]))
    return np.stack([starts[first], starts[last] + window], axis=1).astype("<i4").tobytes()


class Shard:
    """Passages of some holders, compiled into one automaton whose letters are words, and the documents streamed through it.

    A passage is a run of windows in its holder; each of its windows is a pattern, as another document may hold any part of it. Words are compared, not hashes. A window
    counts for its holder only if it was located again: in a streamed document, or twice among holders.
    """

    def __init__(self, window: int) -> None:
        import ahocorasick

        self.window, self.automaton = window, ahocorasick.Automaton()
        self.letters: dict[bytes, str] = {}
        self.ids: dict[str, int] = {}
        self.holders: list[tuple[bytes, np.ndarray, np.ndarray]] = []
        self.hits: np.ndarray | None = None

    def _letter(self, w: bytes) -> str:
        if w not in self.letters:
            k = len(self.letters) + 2  # the letter before the first stands for words of no passage
            self.letters[w] = chr(k if k < 0xD800 else k + 0x800)
        return self.letters[w]

    def add(self, key: bytes, words: list[bytes], starts: np.ndarray) -> None:
        """Windows of a holder, by where they start, rising."""
        at, ids = 0, np.zeros(len(starts), np.int64)
        for run in np.split(starts, np.flatnonzero(np.diff(starts) > 1) + 1):
            line = "".join([self._letter(x) for x in words[run[0] : run[-1] + self.window]]) if len(run) else ""
            for i in range(len(run)):
                pattern = line[i : i + self.window]
                k = self.ids.get(pattern)
                if k is None:
                    k = self.ids[pattern] = len(self.ids)
                    self.automaton.add_word(pattern, k)
                ids[at] = k
                at += 1
        self.holders.append((key, starts, ids))

    def compile(self) -> None:
        self.automaton.make_automaton()
        every = np.concatenate([h[2] for h in self.holders])
        self.hits = np.bincount(every, minlength=len(self.ids)) > 1

    def stream(self, words: list[bytes]) -> np.ndarray:
        """Where the shard's windows start in a document."""
        if self.hits is None:
            if not self.ids:
                return np.zeros(0, np.int64)
            self.compile()
        get = self.letters.get
        found = list(self.automaton.iter("".join([get(x, "\x01") for x in words])))
        if not found:
            return np.zeros(0, np.int64)
        ends, ids = zip(*found, strict=True)
        self.hits[list(ids)] = True
        return np.array(ends, np.int64) - (self.window - 1)

    def located(self) -> Iterator[tuple[bytes, bytes]]:
        """(key, spans) of holders: what of their passages was located again."""
        if not self.ids:
            return
        if self.hits is None:
            self.compile()
        for key, starts, ids in self.holders:
            if self.hits[ids].any():
                yield key, _spans_of(starts[self.hits[ids]], self.window)


def _streamed(window: int):
    """Rows (shard, cut, part, k, text, ws) in order, a part's holders (ws: hashes of the windows they hold) before its documents (no ws) -> (k, spans)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, unpack = WordHashes(), zstandard.ZstdDecompressor().decompress
        now, shard = None, Shard(window)
        for b in (batch.slice(at, 256) for batch in batches for at in range(0, batch.num_rows, 256)):
            out: list[tuple[bytes, bytes]] = []
            for *place, k, text, ws in zip(*(b.column(i).to_pylist() for i in range(5)), b.column(5), strict=True):
                if place != now:
                    out += shard.located()
                    now, shard = place, Shard(window)
                raw = unpack(text)
                if ws.is_valid:
                    mine = np.isin(_grams(hashes.of([raw])[0], window, _BASE), ws.values.to_numpy(zero_copy_only=False).view(np.uint64))
                    shard.add(k, raw.split(), np.flatnonzero(mine))
                elif len(starts := shard.stream(raw.split())):
                    out.append((k, _spans_of(starts, window)))
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in out], pa.binary()) for i in (0, 1)], ["k", "spans"])
        last = list(shard.located())
        yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in last], pa.binary()) for i in (0, 1)], ["k", "spans"])

    return run


def _finished(window: int, texts_too: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, texts in _slices(batches, 2):
            times, lists = rows.column(1).to_pylist(), rows.column(3).to_pylist()
            n_words, n_gone, digests, left = [], [], [], []
            for n, spans, text in zip(times, lists, texts, strict=True):
                words = text.split()
                edge = np.zeros(len(words) + 1, np.int32)
                if n > 1 and len(words) >= window:  # the text comes again as a whole, so each of its windows does
                    edge[0], edge[-1] = 1, -1
                elif spans:
                    pairs = np.frombuffer(b"".join(spans), "<i4").reshape(-1, 2)
                    np.add.at(edge, pairs[:, 0], 1)
                    np.add.at(edge, pairs[:, 1], -1)
                gone = np.cumsum(edge)[:-1] > 0
                count = int(gone.sum())
                kept = b" ".join([x for x, out in zip(words, gone.tolist(), strict=True) if not out] if count else words)
                n_words.append(len(words))
                n_gone.append(count)
                digests.append(hashlib.sha256(kept).hexdigest())
                left.append(kept if count else text)
            columns = [rows.column(0), pa.array(n_words, pa.int64()), pa.array(n_gone, pa.int64()), pa.array(digests, pa.string())]
            names = ["k", "n_words", "n_removed", "kept_sha256"]
            if texts_too:
                columns, names = [*columns, pa.array(left, pa.binary())], [*names, "kept"]
            yield pa.RecordBatch.from_arrays(columns, names)

    return run


def _key(text: Column) -> Column:
    """The digest of a text by which equal texts meet; null is empty."""
    return F.substring(F.unhex(F.md5(F.coalesce(text, F.lit("")).cast("binary"))), 1, _KEY_BYTES)


def passages(docs: DataFrame, window: int = 35, gram: int = 8, texts: bool = False, shard_windows: int = 16_000, part_docs: int = 1000) -> DataFrame:
    """(k BINARY, n_words, n_removed LONG, kept_sha256 STRING[, kept BINARY]): one row for each distinct text of docs(text), by its digest; null text is empty.

    A word is removed if it lies in a window of window words whose sequence also starts anywhere else, in the same text or in any row. kept: the rest, joined by one space,
    or the text as it is if nothing went.

    1. Copies of a text are one, with their number, so a group of copies costs a row.
    2. The least gram of a window is its anchor; one anchor serves a dozen windows. An anchor that occurs once has no window that recurs.
    3. Windows of the other anchors are counted by hash: those of two or more recur, and the text of the least key among those that have one holds it. A holder's
       windows, as words, are its passages.
    4. A holder's passages are a shard, one of more than shard_windows windows several; each shard is compiled into an automaton of its own.
    5. A document goes to the shards of the holders of its windows (in any other shard, none of its windows is a pattern) and is streamed through their automata, which locate every
       occurrence by words. A shard of more than part_docs documents has several parts, each with the same passages, so a passage in a third of the rows burdens no task.
    6. Of a holder, only windows that were located again go. So windows of equal hash and different words remove nothing wrongly; of two such that both recur, those the holder lacks stay.
    Counts combine on the map side and the look-ups are joins that adaptive execution may split. No table here is broadcast or collected.
    """
    packed = docs.select(F.col("text").cast("binary").alias("text")).mapInArrow(_packed, "k binary, text binary")
    # no key is null; said here, so that plans of all uses are equal and share one exchange
    n_texts = packed.where("k is not null").groupBy("k").agg(F.count("*").alias("n"), F.first("text").alias("text"))
    anchors = n_texts.mapInArrow(_anchor_rows(window, gram), "h long, k binary, c long")
    again = anchors.groupBy("h").agg(F.sum("c").alias("s")).where("s > 1").select("h")
    wanted = anchors.select("h", "k").join(again, "h").groupBy("k").agg(F.collect_list("h").alias("hs"))
    windows = n_texts.join(wanted, "k").select("k", "n", "text", "hs").mapInArrow(_window_rows(window, gram), "w long, k binary, c long").where("k is not null")
    recurring = windows.groupBy("w").agg(F.sum("c").alias("s"), F.min(F.xxhash64("k")).alias("o")).where("s > 1").select("w", "o")
    held = F.xxhash64("k") == F.col("o")
    found = windows.select("w", "k").join(recurring, "w").groupBy("k").agg(F.collect_list(F.when(held, F.col("w"))).alias("ws"), F.collect_set(F.when(~held, F.col("o"))).alias("os"))
    # a row for a text's own passages, and one for each other holder whose passages it may have; both tables below come from the same exchange
    kind = "struct<shard:bigint,ws:array<bigint>>"
    own = F.when(F.size("ws") > 0, F.array(F.struct(F.xxhash64("k").alias("shard"), "ws").cast(kind))).otherwise(F.array().cast(f"array<{kind}>"))
    others = F.transform("os", lambda o: F.struct(o.alias("shard"), F.lit(None).cast("array<bigint>").alias("ws")).cast(kind))
    rows = found.select("k", F.explode(F.concat(own, others)).alias("r")).select("k", "r.shard", "r.ws")
    loads = rows.groupBy("shard").agg(
        F.greatest(F.ceil(F.count_if(F.col("ws").isNull()) / part_docs), F.lit(1)).cast("int").alias("parts"), F.greatest(F.ceil(F.max(F.size("ws")) / shard_windows), F.lit(1)).cast("int").alias("cuts")
    )
    upto = lambda n: F.sequence(F.lit(0), F.col(n) - 1)
    parts = F.when(F.col("ws").isNotNull(), upto("parts")).otherwise(F.array(F.pmod(F.xxhash64("k", F.lit(1)), F.col("parts")).cast("int")))
    placed = rows.join(loads, "shard").withColumn("cut", F.explode(upto("cuts"))).withColumn("part", F.explode(parts))
    mine = F.filter("ws", lambda w: F.pmod(w, F.col("cuts")) == F.col("cut")).alias("ws")
    work = placed.select("shard", "cut", "part", "k", mine).join(n_texts, "k").select("shard", "cut", "part", "k", "text", "ws", "n")
    located = work.repartition("shard", "cut", "part").sortWithinPartitions("shard", "cut", "part", F.col("ws").isNull(), "k").mapInArrow(_streamed(window), "k binary, spans binary")
    spans = located.groupBy("k").agg(F.collect_set("spans").alias("spans"))
    out = "k binary, n_words long, n_removed long, kept_sha256 string" + ", kept binary" * texts
    return n_texts.join(spans, "k", "left").select("k", "n", "text", "spans").mapInArrow(_finished(window, texts), out)


def substring_dedup(docs: DataFrame, window: int = 35, gram: int = 8) -> DataFrame:
    """(doc_id, n_words, n_removed LONG, kept_sha256 STRING), a row for each row of docs(doc_id, text); see passages()."""
    found = passages(docs, window, gram)
    return docs.select(F.col("doc_id"), _key(F.col("text")).alias("k")).join(found, "k").drop("k")


def without_passages(docs: DataFrame, window: int = 35, gram: int = 8) -> DataFrame:
    """docs, its columns (of any names) and rows unchanged but for texts that lose words: their other words, joined by one space. Null texts stay null,
    empty ones empty; repeated rows of 35 words or more lose all their words, as each is found in the other."""
    found = passages(docs, window, gram, texts=True).select("k", F.col("kept").cast("string").alias("kept"))
    # only one side carries texts: rows go with their text's key, and whether it was null
    row = fresh_name(docs, "row")
    others = [F.col(f"`{c}`") for c in docs.columns if c != "text"]
    rest = docs.select(_key(F.col("text")).alias("k"), F.col("text").isNull().alias("blank"), F.struct(*others, F.lit(0).alias(fresh_name(docs, "none"))).alias(row))
    joined = rest.join(found, "k")
    return joined.select(*[F.when(~F.col("blank"), F.col("kept")).alias("text") if c == "text" else F.col(f"{row}.`{c}`") for c in docs.columns])
