"""SimHash near-duplicates: pigeonhole blocks, a join on blocks, a check of the Hamming distance, components.

similar_groups() adds what fingerprints of 64 bits cannot give: every class of texts whose shingles agree to 0.8 or more.
"""

from __future__ import annotations

import json
from collections.abc import Iterator
from functools import lru_cache, reduce
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from scenecut.llm.common import components, matched, released, settled, union_all

_BITS = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1, bitorder="little").astype(np.int64)


def _spans(line: bytes, words: list[bytes], width: int) -> list[bytes]:
    """The shingles of a text of more than width words, repeats included; line: its words joined by one space."""
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[:-width] + 1)).tolist()
    return [line[a:b] for a, b in zip(starts, ends[width - 1 :].tolist(), strict=True)]


def _hashes(text: bytes | None, width: int, seed: int) -> np.ndarray:
    """XXH64 of each word shingle, repeats included. A-Z are lowered; a text of fewer words than width is one shingle, one without words has none."""
    words = (text or b"").lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    line, digest = b" ".join(words), xxhash.xxh64_intdigest
    parts = [line] if len(words) <= width else _spans(line, words, width)
    return np.fromiter((digest(x, seed) for x in parts), np.uint64, len(parts))


def _majority(hashes: np.ndarray) -> int:
    n = len(hashes)
    octets = hashes.view(np.uint8).reshape(n, 8)
    ones = np.concatenate([np.bincount(octets[:, k], minlength=256) @ _BITS for k in range(8)])
    return sum(1 << k for k in np.flatnonzero(2 * ones > n).tolist())


def fingerprint(text: bytes | None, width: int = 4, seed: int = 42) -> int:
    """64-bit SimHash of a text's word shingles, repeats included; 0 if it has no word.

    A-Z are lowered; a text of fewer words than width is one shingle. A bit is 1 if over half the shingles' XXH64 have it.
    """
    return _majority(_hashes(text, width, seed))


def with_fingerprints(docs: DataFrame, width: int = 4, seed: int = 42) -> DataFrame:
    """(doc_id, fp LONG) of docs(doc_id, text), a row each. Bytes go to Python by Arrow; nothing is shuffled."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            values = np.fromiter((fingerprint(x.as_py(), width, seed) for x in b.column(1)), np.uint64, b.num_rows)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(values.view(np.int64))], ["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("binary").alias("text")).mapInArrow(run, "doc_id long, fp long")


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _masks(blocks: int) -> list[int]:
    cuts = [64 * k // blocks for k in range(blocks + 1)]
    return [((1 << (b - a)) - 1) << a for a, b in zip(cuts, cuts[1:], strict=False)]


def links(points: DataFrame, distance: int = 4, blocks: int = 8) -> DataFrame:
    """(a, b) with a < b: every pair of distinct points(fp LONG) that differ in distance bits or fewer, once.

    The 64 bits are cut into blocks pieces. Two such points differ in at most distance of them, so they agree on some
    blocks - distance of them: those are the join keys, one for each choice. At 8 blocks and distance 4 that is 70 keys of 32 bits a point, so
    chance candidates stay few far beyond 10^9 points. A pair that agrees on more than one choice is taken at the
    first choice only, inside the join's condition, so no pair is emitted twice and no distinct is needed. The keys are never broadcast: Spark
    sizes a row of an explode as one of its source, so a table of 70 rows a point that is far too large for the driver would pass as a small one.
    """
    mask = _masks(blocks)
    # a choice is named by the bits of its blocks
    choices = [{"choice": sum(1 << i for i in c), "mask": _signed(sum(mask[i] for i in c))} for c in combinations(range(blocks), blocks - distance)]
    keys = F.from_json(F.lit(json.dumps(choices)), "array<struct<choice: int, mask: bigint>>")
    keyed = points.select("fp", F.explode(keys).alias("k")).select("fp", "k.choice", F.col("fp").bitwiseAND(F.col("k.mask")).alias("part"))
    a, b = F.col("x.fp"), F.col("y.fp")
    both = a.bitwiseXOR(b)
    same = reduce(Column.bitwiseOR, [F.when(both.bitwiseAND(F.lit(_signed(m))) == 0, F.lit(1 << i)).otherwise(F.lit(0)) for i, m in enumerate(mask)])
    # at its first choice a pair differs in all blocks that come before the last of the choice and are not in it: of the other blocks it agrees on, the least comes later
    rest = same.bitwiseXOR(F.col("x.choice")).bitwiseOR(F.lit(1 << blocks))
    near = (a < b) & (F.bit_count(both) <= distance) & (rest.bitwiseAND(-rest) > F.col("x.choice"))
    return keyed.alias("x").join(keyed.alias("y").hint("merge"), (F.col("x.choice") == F.col("y.choice")) & (F.col("x.part") == F.col("y.part")) & near).select(a.alias("a"), b.alias("b"))


def near_duplicates(docs: DataFrame, width: int = 4, distance: int = 4, blocks: int = 8, seed: int = 42) -> DataFrame:
    """(doc_id, fp LONG, fingerprint STRING, component_id LONG), a row for each row of docs(doc_id, text).

    Equal fingerprints meet first, by an aggregate with map-side combine, so a group of copies, however large, is one
    point of the block join. component_id is the least doc_id that links lead to. A null or blank text has fingerprint zero and is linked
    like any other; a null doc_id keeps its row but never names a component (null if no other does); repeated rows stay.
    """
    # (doc_id, fp) is written once, 16 bytes a row: texts are hashed once, however often fingerprints are read
    return grouped(settled(with_fingerprints(docs, width, seed)), distance, blocks)


def grouped(rows: DataFrame, distance: int = 4, blocks: int = 8) -> DataFrame:
    """near_duplicates() of rows(doc_id, fp LONG)."""
    points = rows.groupBy("fp").agg(F.min("doc_id").alias("least"))
    found = components(links(points.select("fp"), distance, blocks))
    rooted = points.join(found.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    named = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    member = rooted.select("fp", "root").join(named, "root").select("fp", "component_id")
    return rows.join(member, "fp").select("doc_id", "fp", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def linked(rows: DataFrame, distance: int = 4, blocks: int = 8) -> DataFrame:
    """(a, b): links of the doc_ids of rows(doc_id, fp LONG) that make their components those of grouped(): each row's to the least doc_id of its fingerprint, and
    between the least of two fingerprints that are within distance. A row can be linked to itself."""
    points = rows.groupBy("fp").agg(F.min("doc_id").alias("least"))
    x, y = points.select(F.col("fp").alias("a"), F.col("least").alias("x")), points.select(F.col("fp").alias("b"), F.col("least").alias("y"))
    across = links(points.select("fp"), distance, blocks).join(x, "a").join(y, "b").select(F.col("x").alias("a"), F.col("y").alias("b"))
    return rows.join(points, "fp").select(F.col("doc_id").alias("a"), F.col("least").alias("b")).union(across)


def _bands(hashes: np.ndarray, factors: np.ndarray, masks: np.ndarray, rows: int) -> np.ndarray:
    """A hash for each run of rows least values; two texts share a run with the chance of their similarity to the power rows."""
    least = np.full(len(factors), np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(hashes), 2048):
        np.minimum(least, ((hashes[at : at + 2048, None] ^ masks) * factors).min(axis=0), out=least)
    return np.fromiter((xxhash.xxh64_intdigest(x.tobytes()) for x in least.reshape(-1, rows)), np.uint64, len(least) // rows)


def with_signatures(docs: DataFrame, width: int = 5, bands: int = 24, rows: int = 5, seed: int = 42) -> DataFrame:
    """(doc_id, fp LONG, k BINARY, bands ARRAY<LONG>, size LONG) of docs(doc_id, text), a row each; k: digest of the lowered words; size: its different shingles. A text without words has no bands."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rng = np.random.default_rng(seed)
        masks, factors = (rng.integers(0, 1 << 64, bands * rows, dtype=np.uint64) for _ in range(2))
        factors |= np.uint64(1)
        for b in (batch.slice(at, 512) for batch in batches for at in range(0, batch.num_rows, 512)):
            fps, keys, lists, sizes = [], [], [], []
            for x in b.column(1).to_pylist():
                h = _hashes(x, width, seed)
                fps.append(_majority(h))
                keys.append(xxhash.xxh3_128_digest(b" ".join((x or b"").lower().split())))
                lists.append(_bands(h, factors, masks, rows).view(np.int64) if len(h) else [])
                sizes.append(len(np.unique(h)))
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array(np.array(fps, np.uint64).view(np.int64)), pa.array(keys, pa.binary()), pa.array(lists, pa.list_(pa.int64())), pa.array(sizes, pa.int64())], ["doc_id", "fp", "k", "bands", "size"]
            )

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("binary").alias("text")).mapInArrow(run, "doc_id long, fp long, k binary, bands array<long>, size long")


def _shingles(text: bytes | None, width: int) -> frozenset[bytes]:
    words = (text or b"").lower().split()
    line = b" ".join(words)
    return frozenset([line] if len(words) <= width else _spans(line, words, width))


def packed(docs: DataFrame) -> DataFrame:
    """(id LONG, text BINARY) of docs(doc_id, text): texts compressed, as they are shuffled. A null text is empty."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack = zstandard.ZstdCompressor(level=3, write_content_size=True).compress
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([pack(x or b"") for x in b.column(1).to_pylist()], pa.binary())], ["id", "text"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("binary").alias("text")).mapInArrow(run, "id long, text binary")


def alike(pairs: DataFrame, texts: DataFrame, width: int = 5, similarity: float = 0.8) -> DataFrame:
    """The pairs(a, b) of ids of packed texts(id, text) whose sets of shingles have a Jaccard similarity of similarity or more."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = zstandard.ZstdDecompressor().decompress
        of = lru_cache(maxsize=4)(lambda text: _shingles(unpack(text), width))  # pairs come in order of a
        for batch in (b.slice(at, 256) for b in batches for at in range(0, b.num_rows, 256)):
            good = []
            for x, y in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                s, t = of(x), _shingles(unpack(y), width)
                good.append(min(len(s), len(t)) >= similarity * max(len(s), len(t)) and (n := len(s & t)) >= similarity * (len(s) + len(t) - n))
            yield batch.select([0, 1]).filter(pa.array(good, pa.bool_()))

    left, right = texts.select(F.col("id").alias("a"), F.col("text").alias("x")), texts.select(F.col("id").alias("b"), F.col("text").alias("y"))
    return pairs.join(right, "b").join(left, "a").select("a", "b", "x", "y").mapInArrow(run, "a long, b long")


def _crossings(rows: list[tuple], width: int, similarity: float) -> Iterator[tuple[int, int]]:
    """(a, b) of a tile's rows (node, root, band, bands, side, two, text) that link its components: every pair of different roots is compared
    (across the sides, if there are two) but those of an earlier band, which meet there, and those that links found here have made one."""
    unpack, ids = zstandard.ZstdDecompressor().decompress, {}
    sets = [np.array([ids.setdefault(x, len(ids)) for x in _shingles(unpack(r[6]), width)], np.int64) for r in rows]
    sizes = np.fromiter(map(len, sets), np.int64, len(sets))
    every, starts = np.concatenate(sets), np.concatenate(([0], np.cumsum(sizes)[:-1]))
    _, label = np.unique([r[1] for r in rows], return_inverse=True)
    before, side = np.array([r[3][: r[2]] for r in rows], np.int64).reshape(len(rows), -1), np.array([r[4] for r in rows])
    held = np.zeros(len(ids), np.int64)
    for k in range(len(rows) - 1):
        open_ = (np.arange(len(rows)) > k) & (label != label[k]) & (np.minimum(sizes, sizes[k]) >= similarity * np.maximum(sizes, sizes[k]))
        if rows[k][5]:
            open_ &= side != side[k]
        open_ &= ~(before == before[k]).any(axis=1)
        if not open_.any():
            continue
        held[sets[k]] = 1
        both = np.add.reduceat(held[every], starts)
        held[sets[k]] = 0
        for j in np.flatnonzero(open_ & (both >= similarity * (sizes + sizes[k] - both))).tolist():
            if label[j] != label[k]:
                label[label == label[j]] = label[k]
                yield rows[k][0], rows[j][0]


def crossed(members: DataFrame, bands: DataFrame, texts: DataFrame, width: int = 5, similarity: float = 0.8, room: int = 150_000) -> DataFrame:
    """(a, b): links that make one of all components of members(band, value, node, size, root) with a pair in one block that agrees to similarity or more.

    A block of more than room shingles is dealt into parts by a hash of node, and each part meets itself and each other part in a
    tile, so a task holds two parts' texts however large the block is; each pair of a block is in exactly one tile.
    """
    open_ = members.groupBy("band", "value").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.ceil(F.sum("size") / room).cast("int").alias("parts"))
    dealt = members.join(open_.where("lo < hi").select("band", "value", "parts"), ["band", "value"]).withColumn("side", F.pmod(F.xxhash64("node"), "parts").cast("int"))
    tiles = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).select(
        F.struct("band", "value", F.least("side", "other").alias("p"), F.greatest("side", "other").alias("q")).alias("tile"), "node", "root", "band", "side", (F.col("side") != F.col("other")).alias("two")
    )
    # a tile of a part with itself has only rows of that part
    full = tiles.join(bands, "node").join(texts.withColumnRenamed("id", "node"), "node").select("tile", "node", "root", "band", "bands", "side", "two", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out(rows: list[tuple]) -> pa.RecordBatch:
            found = list(_crossings(rows, width, similarity))
            return pa.RecordBatch.from_arrays([pa.array([x[k] for x in found], pa.int64()) for k in (0, 1)], ["a", "b"])

        now, rows = None, []
        for b in batches:
            for tile, *r in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if tile != now and rows:
                    yield out(rows)
                    rows = []
                now = tile
                rows.append(tuple(r))
        if rows:
            yield out(rows)

    return full.repartition("tile").sortWithinPartitions("tile", "node").mapInArrow(run, "a long, b long")


def similar_groups(docs: DataFrame, width: int = 5, similarity: float = 0.8, distance: int = 4, blocks: int = 8, rounds: int | None = 2, seed: int = 42) -> DataFrame:
    """(doc_id, component_id), a row for each doc_id of docs(doc_id, text) that is not null; component_id is the least doc_id that links lead to.

    Links are those of near_duplicates() and every pair of texts that agree to similarity or more. Texts that agree to
    0.8 differ in some ten of 64 bits, far more than blocks of a fingerprint can find, so candidates come from 24
    blocks of min-hashes (a pair at 0.8 misses all with a chance below 10^-4), and the shingles decide; before that only a pair whose counts of
    different shingles cannot agree to similarity is left out. A block's members meet its least doc_id first, then the next least, and so on for rounds rounds, and a pair that is in one
    component after the first round is skipped: no such round emits more than a row a member. Blocks that still hold more than one
    component then compare all their pairs of different components, in tiles (crossed()), so no pair of a block is left out, whatever its size.
    rounds=None gives a block of n members n - 1 rounds in place of tiles.
    Texts of equal words are one; null and blank texts are one group; repeated doc_ids are one node.
    """
    rows = settled(with_signatures(docs.where("doc_id is not null"), width, seed=seed))
    base = rows.select("doc_id", "fp")
    points = rows.groupBy("k").agg(F.min("doc_id").alias("node"), F.min("fp").alias("fp"), F.first("bands").alias("bands"), F.first("size").alias("size"))
    copies = rows.select("doc_id", "k").join(points.select("k", "node"), "k").select(F.col("doc_id").alias("a"), F.col("node").alias("b"))
    # components() reads these links once: they are not written before, nor made components by themselves
    found = copies.union(linked(base, distance, blocks))
    members = points.select("node", "size", F.posexplode("bands").alias("band", "value"))
    shared = members.groupBy("band", "value").agg(F.min("node").alias("lo"), F.max("node").alias("hi")).where("lo < hi").select("band", "value")
    # members are sized by Spark as points, so that they could be broadcast by mistake
    still = settled(members.join(shared.hint("merge"), ["band", "value"]))
    # only texts that may be compared are packed and shuffled
    texts = settled(packed(matched(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), "doc_id", still.select("node").distinct(), "left_semi")))
    roots, later, done = settled(components(found)), [], 0
    released(docs.sparkSession)

    def labelled(members: DataFrame) -> DataFrame:
        return members.select("band", "value", "node", "size").join(roots, "node", "left").select("band", "value", "node", "size", F.coalesce("root", "node").alias("root"))

    def merged(pairs: DataFrame) -> DataFrame:
        new = settled(alike(pairs, texts, width, similarity))
        if new.isEmpty():
            return roots
        # roots so far stand for the links they came from
        return settled(components(roots.select(F.col("node").alias("a"), F.col("root").alias("b")).union(new)))

    still = labelled(still)
    while rounds is None or done < rounds:
        done += 1
        hubs = (
            still.groupBy("band", "value").agg(F.min(F.struct("node", "size", "root")).alias("hub"), F.min("root").alias("lo"), F.max("root").alias("hi"))
            .where("lo < hi").select("band", "value", F.col("hub.node").alias("hub"), F.col("hub.size").alias("hub_size"), F.col("hub.root").alias("hub_root"))
        )
        rest = settled(still.join(hubs, ["band", "value"]).where("node > hub"))
        if rest.isEmpty():
            break
        pairs = rest.where((F.col("root") != F.col("hub_root")) & (F.least("size", "hub_size") >= similarity * F.greatest("size", "hub_size"))).select(F.col("hub").alias("a"), F.col("node").alias("b")).distinct()
        if done == 1:
            roots = merged(pairs)
            still = labelled(rest)
        else:
            later.append(pairs)
            still = rest.select("band", "value", "node", "size", "root")
    if later:
        roots = merged(union_all(later).distinct())
    released(docs.sparkSession)
    if rounds is not None:
        found = settled(crossed(labelled(still), points.select("node", "bands"), texts, width, similarity))
        if not found.isEmpty():
            roots = settled(components(roots.select(F.col("node").alias("a"), F.col("root").alias("b")).union(found)))
    return rows.select("doc_id").distinct().join(roots, F.col("doc_id") == F.col("node"), "left").select("doc_id", F.coalesce("root", "doc_id").alias("component_id"))
