"""SentencePiece encoding and decoding: an Aho-Corasick automaton over the pieces drives one Viterbi pass over a text."""

from __future__ import annotations

import hashlib
from array import array
from collections.abc import Callable, Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

NORMAL, UNKNOWN, CONTROL, USER_DEFINED, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
SPACE = "▁"
UNIGRAM, BPE = 1, 2


def _fields(data: bytes) -> Iterator[tuple[int, int | bytes]]:
    """(number, value) of each field of a protocol-buffer message; lengths give bytes, fixed 32 bits give 4 bytes."""
    at = 0

    def varint() -> int:
        nonlocal at
        out = shift = 0
        while True:
            b = data[at]
            at += 1
            out |= (b & 127) << shift
            shift += 7
            if b < 128:
                return out

    while at < len(data):
        tag = varint()
        kind = tag & 7
        if kind == 0:
            yield tag >> 3, varint()
        elif kind in (1, 5):
            n = 8 if kind == 1 else 4
            yield tag >> 3, data[at : at + n]
            at += n
        else:
            n = varint()
            yield tag >> 3, data[at : at + n]
            at += n


class _Made(dict):
    """A dict that asks make(key) for what it lacks; make may keep it."""

    def __init__(self, make: Callable):
        super().__init__()
        self.make = make

    def __missing__(self, key):
        return self.make(key)


class Model:
    """Pieces, scores and kinds of a .model file, and its automaton.

    Texts are taken as they are: only the identity normaliser is supported; spaces become the space mark, one goes in front if the file says so, and
    extra spaces go if it says so. A unigram file is solved by Viterbi over its scores, a BPE file by the same pass with merge order in the place of
    scores (kind overrules what the file says). Characters that no piece covers become byte pieces, or the unknown piece where the file has none.
    """

    def __init__(self, data: bytes, most_cached: int = 800_000, kind: int | None = None):
        import ahocorasick

        self.pieces: list[str] = []
        self.scores: list[float] = []
        self.kinds: list[int] = []
        self.kind, self.prefix, self.squeeze, self.byte_fallback, charsmap = UNIGRAM, True, True, False, b""
        for number, value in _fields(data):
            if number == 1:
                f = dict(_fields(value))
                self.pieces.append(f.get(1, b"").decode())
                self.scores.append(float(np.frombuffer(f[2], "<f4")[0]) if 2 in f else 0.0)
                self.kinds.append(f.get(3, NORMAL))
            elif number == 2:
                f = dict(_fields(value))
                self.kind, self.byte_fallback = f.get(3, UNIGRAM), bool(f.get(35, 0))
            elif number == 3:
                f = dict(_fields(value))
                self.prefix, self.squeeze, charsmap = bool(f.get(3, 1)), bool(f.get(4, 1)), f.get(2, b"")
        if charsmap:
            raise ValueError("only the identity normaliser is supported")
        self.bytes = {int(p[3:5], 16): i for i, (p, k) in enumerate(zip(self.pieces, self.kinds, strict=True)) if k == BYTE}
        self.byte_of = {i: b for b, i in self.bytes.items()}
        self.unknown = self.kinds.index(UNKNOWN)
        normal = [s for s, k in zip(self.scores, self.kinds, strict=True) if k == NORMAL]
        self.unknown_score = min(normal, default=0.0) - 10.0
        self.automaton = ahocorasick.Automaton()
        self.ids: dict[str, int] = {}
        for i, (p, k) in enumerate(zip(self.pieces, self.kinds, strict=True)):
            if k in (NORMAL, USER_DEFINED):
                self.ids[p] = i
                self.automaton.add_word(p, (len(p), self.scores[i], i))
        self.automaton.make_automaton()
        # no piece has a space mark after another character: then a text falls apart before each run of marks
        self.apart = not any(SPACE in p.lstrip(SPACE) for p in self.ids)
        self.most_cached = most_cached
        self.raw = [
            bytes([self.byte_of[i]]) if k == BYTE else " ⁇ ".encode() if k == UNKNOWN else b"" if k == CONTROL else p.encode() for i, (p, k) in enumerate(zip(self.pieces, self.kinds, strict=True))
        ]
        self.sizes = [len(p) for p in self.pieces]
        self.inside = {p[k : k + 2] for p in self.ids for k in range(len(p) - 1)}
        self.rank = {p: -self.scores[i] for p, i in self.ids.items()}
        # ids of parts: seen by what follows their first mark, bare by all of a part that has none; fits: whether two pieces stay as they are side by side
        self.seen: dict[str, bytes] = _Made(lambda w: self._remembered(w, SPACE + w, self.seen))
        self.bare: dict[str, bytes] = _Made(lambda w: self._remembered(w, w, self.bare))
        self.fits: dict[int, bool] = _Made(self._fitted)
        self.solve = self._merge if (kind or self.kind) == BPE else self._viterbi

    def normalised(self, text: str) -> str:
        if self.squeeze:
            text = " ".join(x for x in text.split(" ") if x)
        if not text:
            return ""
        return (SPACE if self.prefix else "") + text.replace(" ", SPACE)

    def _fallback(self, char: str) -> list[int]:
        if self.byte_fallback and len(self.bytes) == 256:
            return [self.bytes[b] for b in char.encode("utf-8", "surrogatepass")]
        return [self.unknown]

    def _viterbi(self, s: str) -> tuple[int, ...]:
        """Ids of the segmentation of s of the highest total score.

        One pass: at each end the automaton's output links give, longest first, every piece that ends there; each relaxes the best score of its
        end by that of its start. A character where no piece of one character ends may be the unknown piece. Of equal totals the longest last piece stays.
        """
        n = len(s)
        best, back = [0.0] + [-np.inf] * n, [None] * (n + 1)
        matches = self.automaton.iter(s)
        end, piece = next(matches, (n, None))
        for at in range(n):
            to, top, how, single = at + 1, -np.inf, None, False
            while end == at:
                length, score, _ = piece
                single |= length == 1
                value = best[to - length] + score
                if value > top:
                    top, how = value, piece
                end, piece = next(matches, (n, None))
            if not single and best[at] + self.unknown_score > top:
                top, how = best[at] + self.unknown_score, None
            best[to], back[to] = top, how
        out: list[list[int]] = []
        at, run = n, []
        while at:
            how = back[at]
            if how is None:
                run.append(s[at - 1])
                at -= 1
            else:
                if run:
                    out.append(self._unknown_run(run))
                    run = []
                out.append([how[2]])
                at -= how[0]
        if run:
            out.append(self._unknown_run(run))
        return tuple(i for part in reversed(out) for i in part)

    def _merge(self, s: str) -> tuple[int, ...]:
        """Ids that merging the best-scored neighbours first, leftmost of equals, leaves of s: what a BPE file means.

        The same pass over the automaton. Every prefix has one such segmentation, and pieces in a row are one if each two neighbours are; so of the
        pieces that end at a place just one fits the last piece before it, and it takes the place of the best score.
        """
        n = len(s)
        last = [-1] * (n + 1)  # the piece that ends at a place; -1: none does
        fits, ids, sizes = self.fits, self.ids, self.sizes
        for end, (length, _, i) in self.automaton.iter(s):
            to = end + 1
            if last[to] < 0:
                before = to - length
                if before:
                    was = last[before]
                    if was >= 0:
                        if not fits[was << 24 | i]:
                            continue
                    # a character that no piece covers ends there; it merges with nothing
                    elif s[before - 1] in ids:
                        continue
                last[to] = i
        out: list[int] = []  # backwards
        at, run = n, []
        while at:
            i = last[at]
            if i < 0:
                run.append(s[at - 1])
                at -= 1
                continue
            if run:
                out += reversed(self._unknown_run(run))
                run = []
            out.append(i)
            at -= sizes[i]
        if run:
            out += reversed(self._unknown_run(run))
        return tuple(out[::-1])

    def _fit(self, a: int, b: int) -> bool:
        """Whether merging leaves pieces a and b as they are when they stand side by side."""
        text, edge, rank, none = self.pieces[a] + self.pieces[b], len(self.pieces[a]), self.rank.get, np.inf
        ends = list(range(len(text) + 1))  # where parts begin, and the end
        ranks = [rank(text[k : k + 2], none) for k in range(len(text) - 1)]
        while ranks:
            best = min(ranks)
            if best == none:
                break
            k = ranks.index(best)
            if ends[k + 1] == edge:  # it takes something of both
                return False
            del ends[k + 1], ranks[k]
            if k:
                ranks[k - 1] = rank(text[ends[k - 1] : ends[k + 1]], none)
            if k < len(ranks):
                ranks[k] = rank(text[ends[k] : ends[k + 2]], none)
        return len(ends) == 3

    def _unknown_run(self, backwards: list[str]) -> list[int]:
        if self.byte_fallback:
            return [i for c in reversed(backwards) for i in self._fallback(c)]
        return [self.unknown]  # neighbouring unknown characters are one unknown piece

    def encode(self, text: str) -> list[int]:
        """Ids of a text of any length."""
        return np.frombuffer(self.encode_bytes(text), "<i4").tolist()

    def encode_bytes(self, text: str) -> bytes:
        """Ids as little-endian 32-bit numbers. Parts between which no piece can reach are solved once each and remembered, up to most_cached of them."""
        if not self.apart or not self.byte_fallback:
            return self._bytes(self.solve(self.normalised(text)))
        seen = self.seen
        if self.prefix and SPACE not in text:
            words = text.split(" ")
            if "" not in words:  # single spaces only: each word is a part, behind a mark
                return b"".join(map(seen.__getitem__, words))
        words = self.normalised(text).split(SPACE)
        out, marks = [self._solved(words[0])] if words[0] else [], 0
        for w in words[1:]:
            marks += 1
            if w:
                out.append(seen[SPACE * (marks - 1) + w])
                marks = 0
        if marks:
            out.append(seen[SPACE * (marks - 1)])
        return b"".join(out)

    @staticmethod
    def _bytes(ids) -> bytes:
        return array("i", ids).tobytes()

    def _solved(self, part: str) -> bytes:
        if "\n" in part and "\n" not in self.ids:  # a character of no piece parts what stands around it
            first, *lines = part.split("\n")
            mark = self._bytes(self._fallback("\n"))
            head = first and (self.seen[first[1:]] if first[0] == SPACE else self.bare[first])
            return mark.join([head or b"", *[self.bare[x] if x else b"" for x in lines]])
        return self._bytes(self.solve(part))

    def _remembered(self, key: str, part: str, cache: dict[str, bytes]) -> bytes:
        if 1 < len(part) <= 64 and part[-2:] not in self.inside:  # no piece holds both: what ends the part stands alone
            ids = cache[key[:-1]] + self.bare[part[-1]]
        else:
            ids = self._solved(part)
        if len(part) <= 64 and "\n" not in part:
            if len(self.seen) + len(self.bare) >= self.most_cached:
                self.seen.clear()
                self.bare.clear()
            cache[key] = ids
        return ids

    def _fitted(self, key: int) -> bool:
        if len(self.fits) > 8 * self.most_cached:
            self.fits.clear()
        self.fits[key] = found = self._fit(key >> 24, key & 0xFFFFFF)
        return found

    def decode(self, ids: list[int]) -> str:
        """The normalised text of ids, with spaces again and without the one that was put in front."""
        raw = b"".join(map(self.raw.__getitem__, ids))
        text = raw.decode("utf-8", "replace").replace(SPACE, " ")
        return text[1:] if self.prefix and text.startswith(" ") else text


def encoded(docs: DataFrame, model_path: str, most_cached: int = 800_000, ids: bool = True) -> DataFrame:
    """(doc_id, n_chars, n_pieces LONG, ids ARRAY<INT> unless ids is False, ids_sha256, decoded_sha256 STRING, round_trip BOOLEAN), a row for each row of docs(doc_id, text).

    model_path: a .model file on the driver; some MB, whatever the corpus. ids_sha256: of the ids as little-endian 32-bit numbers.
    decoded_sha256: of the text that decoding the ids gives (lowercase hex). round_trip: that text equals the one that was encoded (a text that holds the space mark itself
    does not come back). Null text is empty and has no pieces. A map over rows: nothing is shuffled, and a task holds one batch and a bounded cache.
    """
    sent = docs.sparkSession.sparkContext.broadcast(Path(model_path).read_bytes())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = Model(sent.value, most_cached)
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                texts = [x or "" for x in part.column(1).to_pylist()]
                raw = [model.encode_bytes(t) for t in texts]
                got = [np.frombuffer(x, "<i4") for x in raw]
                back = [model.decode(g.tolist()) for g in got]
                columns = {
                    "doc_id": part.column(0), "n_chars": pa.array([len(t) for t in texts], pa.int64()), "n_pieces": pa.array([len(g) for g in got], pa.int64()),
                    "ids": pa.array(got, pa.list_(pa.int32())), "ids_sha256": pa.array([hashlib.sha256(x).hexdigest() for x in raw]),
                    "decoded_sha256": pa.array([hashlib.sha256(t.encode()).hexdigest() for t in back]), "round_trip": pa.array([t == d for t, d in zip(texts, back, strict=True)]),
                }
                if not ids:
                    del columns["ids"]
                yield pa.RecordBatch.from_arrays(list(columns.values()), list(columns))

    kind = f"doc_id long, n_chars long, n_pieces long, {'ids array<int>, ' * ids}ids_sha256 string, decoded_sha256 string, round_trip boolean"
    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, kind)
