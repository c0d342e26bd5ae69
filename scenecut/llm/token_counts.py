"""Token counts: pieces once per distinct pre-token, joined to per-document pre-token frequencies, summed; no ids are kept."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from pathlib import Path

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class PieceCounts(dict):
    """Pieces of each pre-token met so far. Beyond most entries it starts anew, so its memory is bounded whatever the vocabulary."""

    def __init__(self, tokenizer, most: int):
        super().__init__()
        self.tokenizer, self.most = tokenizer, most

    def learn(self, words) -> None:
        new = [w for w in words if w not in self]
        if len(self) + len(new) > self.most:
            self.clear()
            new = list(words)
        for k in range(0, len(new), 4096):
            part = new[k : k + 4096]
            for w, e in zip(part, self.tokenizer.encode_batch_fast([w.decode() for w in part], add_special_tokens=False), strict=True):
                self[w] = len(e)


def token_counts(docs: DataFrame, vocabulary: str, limit: int = 2048, most_cached: int = 400_000) -> DataFrame:
    """(doc_id, n_bytes LONG, n_tokens LONG, over_limit BOOLEAN) for each row of docs(doc_id, text).

    vocabulary: path, on the driver, of a tokenizers .json whose pre-tokens never reach over ASCII white space (the model file, some MB
    however large the corpus, goes with the tasks). A pre-token is a run without ASCII white space. Each task counts the frequencies of a
    batch's pre-tokens per document, asks the tokenizer once per distinct pre-token, and joins the two in memory: the same join on
    the executors would shuffle more bytes than the documents have. Texts that hold one of the model's added strings are
    counted whole by the tokenizer, as such strings are cut out before pre-tokens are. Null text: empty, no tokens; repeated rows stay.
    """
    model = Path(vocabulary).read_bytes()
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from tokenizers import Tokenizer

        tokenizer = Tokenizer.from_str(sent.value.decode())
        tokenizer.no_truncation()
        tokenizer.no_padding()
        added = [t.content.encode().lower() for t in tokenizer.get_added_tokens_decoder().values()]
        pieces = PieceCounts(tokenizer, most_cached)
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                texts = [x or b"" for x in part.column(1).to_pylist()]
                own = [None if any(a in t.lower() for a in added) else Counter(t.split()) for t in texts]
                pieces.learn(set().union(*[f for f in own if f is not None]))
                n = [
                    len(tokenizer.encode(t.decode(), add_special_tokens=False)) if f is None else sum(pieces[w] * k for w, k in f.items())
                    for t, f in zip(texts, own, strict=True)
                ]
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array([len(t) for t in texts], pa.int64()), pa.array(n, pa.int64()), pa.array([k > limit for k in n])],
                    ["doc_id", "n_bytes", "n_tokens", "over_limit"],
                )

    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("binary").alias("text"))
    return rows.mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
