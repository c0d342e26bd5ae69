"""Quality classifier: a byte-level convolutional network in numpy over overlapping chunks that cover the whole text."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WIDTH, STRIDE, CHUNK, STEP = 7, 2, 512, 384  # bytes that a filter sees, from one place to the next, of a chunk, from one chunk to the next


@dataclass(frozen=True)
class Network:
    """Embedding (256, d), filters (WIDTH, d, n), their bias (n), weights of the 2n pooled values, and the bias of the answer."""

    embedding: np.ndarray
    filters: np.ndarray
    bias: np.ndarray
    weights: np.ndarray
    offset: float

    def tables(self) -> np.ndarray:
        """(WIDTH, 256, n): what each byte at each place of a filter adds."""
        return np.einsum("bd,kdn->kbn", self.embedding, self.filters).astype(np.float32)


def laid_out(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All texts as one array, each from an even place and followed by zeros so that the last bytes have whole filters; the places (in strides) where
    chunks begin and end, alternating; and the number of the first chunk of each text. A text of no bytes is one chunk of zeros."""
    parts, bounds, first, at, chunks = [], [], [], 0, 0
    for t in texts:
        n = max(len(t), 1)
        room = n + (WIDTH - 1) + (n + WIDTH - 1) % STRIDE
        parts.append(t + bytes(room - len(t)))
        places = -(-n // STRIDE)
        first.append(chunks)
        for begin in range(0, max(1, places - (CHUNK - STEP) // STRIDE), STEP // STRIDE):
            bounds += [at + begin, at + min(begin + CHUNK // STRIDE, places)]
            chunks += 1
        at += room // STRIDE
    return np.frombuffer(b"".join([*parts, bytes(WIDTH)]), np.uint8), np.array(bounds), np.array(first)


def _answers(tables: np.ndarray, flat: np.ndarray) -> np.ndarray:
    """Sum of filter values at each place."""
    n = (len(flat) - WIDTH) // STRIDE + 1
    out = tables[0][flat[: n * STRIDE : STRIDE]]
    for k in range(1, WIDTH):
        out += tables[k].take(flat[k : k + n * STRIDE : STRIDE][:n], axis=0)
    return out


def maxima(tables: np.ndarray, flat: np.ndarray, bounds: np.ndarray, most: int = 1 << 17) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
    """(first place, filter values, starts, ends of chunks from there) of runs of chunks that span some `most` places, so the values of a text of any length are never held at once."""
    starts, ends, k = bounds[::2], bounds[1::2], 0
    while k < len(starts):
        to = max(k + 1, int(np.searchsorted(ends, starts[k] + most, "right")))
        a, b = int(starts[k]), int(ends[to - 1])
        yield a, _answers(tables, flat[a * STRIDE : b * STRIDE + WIDTH]), starts[k:to] - a, ends[k:to] - a
        k = to


def scores(network: Network, tables: np.ndarray, texts: list[bytes]) -> np.ndarray:
    """Probability of good quality of each text: filters are max-pooled in each chunk; the mean and the greatest over chunks give one answer."""
    flat, bounds, first = laid_out(texts)
    pooled = np.concatenate([np.maximum.reduceat(z, np.stack([s, e], axis=1).ravel())[::2] for _, z, s, e in maxima(tables, flat, bounds)])
    pooled = np.maximum(pooled + network.bias, 0)
    counts = np.diff(np.append(first, len(pooled)))[:, None]
    x = np.hstack([np.add.reduceat(pooled, first) / counts, np.maximum.reduceat(pooled, first)])
    return 1 / (1 + np.exp(-np.clip(x @ network.weights + network.offset, -30, 30)))


def trained(texts: list[bytes], labels: list[int], dims: int = 6, filters: int = 24, rounds: int = 8, least_steps: int = 400, batch: int = 48, rate: float = 0.01, seed: int = 5) -> Network:
    """A network fitted to texts and their labels (0, 1), classes weighing alike, by Adam on the log loss; the prior of the labels goes back into the
    offset in the end. Labels of one class, or none, give the network that always answers with their smoothed share."""
    rng = np.random.default_rng(seed)
    y = np.array(labels, np.float64)
    prior = (y.sum() + 1) / (len(y) + 2)
    shapes = {"embedding": (256, dims), "filters": (WIDTH, dims, filters), "bias": (filters,), "weights": (2 * filters,), "offset": ()}
    p = {k: rng.normal(0, 0.5 if k == "embedding" else 0.15, s) if k not in ("bias", "offset") else np.zeros(s) for k, s in shapes.items()}
    if len(set(labels)) < 2:
        p["weights"][:] = 0
        return Network(p["embedding"], p["filters"], p["bias"], p["weights"], float(np.log(prior / (1 - prior))))
    share = np.where(y == 1, 0.5 / y.mean(), 0.5 / (1 - y.mean()))
    m1, m2, steps = {k: np.zeros(s) for k, s in shapes.items()}, {k: np.zeros(s) for k, s in shapes.items()}, 0
    for _ in range(max(rounds, -(-least_steps * batch // len(texts)))):
        order = rng.permutation(len(texts))
        for at in range(0, len(order), batch):
            rows = order[at : at + batch]
            flat, bounds, first = laid_out([texts[i] for i in rows])
            tops = [(at + a + (j := z[a:b].argmax(axis=0)), z[a + j, np.arange(filters)]) for at, z, s, e in maxima(np.einsum("bd,kdn->kbn", p["embedding"], p["filters"]).astype(np.float32), flat, bounds) for a, b in zip(s, e, strict=True)]
            where, pooled = np.stack([t[0] for t in tops]), np.stack([t[1] for t in tops]) + p["bias"]  # (chunks, filters)
            on, pooled = pooled > 0, np.maximum(pooled, 0)
            counts = np.diff(np.append(first, len(pooled)))
            of = np.repeat(np.arange(len(rows)), counts)
            top = np.stack([a + pooled[a : a + n].argmax(axis=0) for a, n in zip(first, counts, strict=True)])
            x = np.hstack([np.add.reduceat(pooled, first) / counts[:, None], np.take_along_axis(pooled, top, axis=0)])
            answer = 1 / (1 + np.exp(-np.clip(x @ p["weights"] + p["offset"], -30, 30)))
            d = (answer - y[rows]) * share[rows] / len(rows)
            back = np.outer(d, p["weights"])
            g_pool = (back[:, :filters] / counts[:, None])[of]
            np.add.at(g_pool, (top, np.arange(filters)[None, :]), back[:, filters:])
            g_pool = g_pool * on
            g_table = np.zeros((WIDTH, 256, filters))
            for k in range(WIDTH):
                np.add.at(g_table[k], (flat[where * STRIDE + k], np.arange(filters)[None, :]), g_pool)
            g = {
                "embedding": np.einsum("kbn,kdn->bd", g_table, p["filters"]), "filters": np.einsum("bd,kbn->kdn", p["embedding"], g_table) + 1e-5 * p["filters"],
                "bias": g_pool.sum(axis=0), "weights": x.T @ d + 1e-4 * p["weights"], "offset": d.sum(),
            }
            steps += 1
            for k, v in g.items():
                m1[k] = 0.9 * m1[k] + 0.1 * v
                m2[k] = 0.999 * m2[k] + 0.001 * v * v
                p[k] = p[k] - rate * (m1[k] / (1 - 0.9**steps)) / (np.sqrt(m2[k] / (1 - 0.999**steps)) + 1e-8)
    return Network(p["embedding"], p["filters"], p["bias"], p["weights"], float(p["offset"] + np.log(prior / (1 - prior))))


def held_out(doc_id: str = "doc_id"):
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def fitted(docs: DataFrame, labels: DataFrame, most_rows: int = 2000) -> Network:
    """A network fitted to a bounded sample of labelled rows: the whole texts of at most most_rows / 2 documents of each label, those of the least id hash, none of them held
    out. labels(doc_id, label 0 or 1); a document with both counts as 0; of repeated rows of an id the least text stands for it. Nothing else but text is seen."""
    known = labels.where("label in (0, 1) and doc_id is not null").where(~held_out()).groupBy("doc_id").agg(F.min("label").cast("int").alias("label"))
    per = [known.where(F.col("label") == k).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most_rows // 2) for k in (0, 1)]
    chosen = per[0].unionByName(per[1])
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).cast("binary").alias("text")).join(F.broadcast(chosen), "doc_id")
    sample = rows.groupBy("doc_id").agg(F.min(F.struct("text", "label")).alias("r")).orderBy("doc_id").select("r.text", "r.label").collect()
    return trained([bytes(r.text) for r in sample], [r.label for r in sample])


def scored(docs: DataFrame, network: Network, threshold: float = 0.7, slice_bytes: int = 1 << 18) -> DataFrame:
    """(doc_id LONG, held_out BOOLEAN, score DOUBLE, predicted INT), a row for each row of docs(doc_id, text). The whole text is covered by chunks; null text is
    empty and gets a score like any other; equal texts get equal scores; a null doc_id is not held out. A map over rows, some 256 kB of text at a time."""
    network = replace(network, embedding=network.embedding.astype(np.float32), filters=network.filters.astype(np.float32))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables = network.tables()
        for b in batches:
            texts = [x or b"" for x in b.column(2).to_pylist()]
            found, at = [], 0
            while at < len(texts):
                to, room = at + 1, slice_bytes - len(texts[at])
                while to < len(texts) and room >= len(texts[to]):
                    room -= len(texts[to])
                    to += 1
                found.append(scores(network, tables, texts[at:to]))
                at = to
            s = np.round(np.concatenate(found), 9) if found else np.zeros(0)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(s), pa.array((s >= threshold).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out"), F.col("text").cast("binary").alias("text"))
    return rows.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")
