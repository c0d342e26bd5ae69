"""Documents, stage by stage: quality rules, near-duplicates, recurring passages, mixing, SentencePiece."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from scenecut.llm.common import fresh_name, matched, released, row_hash, settled, table
from scenecut.llm.mixing import mixed, shuffled
from scenecut.llm.phrases import without_passages
from scenecut.llm.quality_rules import accepted
from scenecut.llm.simhash import similar_groups
from scenecut.llm.spiece import encoded


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the weighed rules keep; the others go, null and empty texts among them. Repeated rows are judged alike; an empty table gives none."""
    return accepted(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates stays: that of the least doc_id, once. Links: 5-word fingerprints within 4 bits, or 5-word shingles
    that agree to 0.8 or more. Of rows that share a doc_id the one of the least hash of all columns stands for it. A null doc_id names no document, so its rows stay.
    Null and empty texts are one group; an empty table gives none; other columns, of any names, go with their row."""
    groups = settled(similar_groups(docs.select("doc_id", "text")))
    released(spark)
    left = matched(docs, "doc_id", groups.where("doc_id <> component_id").select("doc_id"), "left_anti")
    # rows that share their id are the only ones that have to meet
    again = settled(docs.groupBy("doc_id").count().where("doc_id is not null and count > 1").select("doc_id"))
    row, name = F.struct(*[F.col(f"`{c}`") for c in docs.columns]), fresh_name(docs, "row")
    shared = matched(left, "doc_id", again, "left_semi")
    once = shared.groupBy("doc_id").agg(F.min_by(row, row_hash(shared, 3)).alias(name)).select(f"{name}.*")
    return matched(left, "doc_id", again, "left_anti").unionByName(once)


def passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words in passages of 35 words or more that recur go; a document that recurs in part keeps its other words. Null texts stay null; every row stays, a row whose
    text recurs as a whole with an empty text."""
    released(spark)
    return without_passages(docs)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them, shuffled: up to three times, and never those without words. A null source is a source; equal rows share their fate."""
    released(spark)
    return shuffled(mixed(docs))


def pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Ids of each document of the mix, a row each; a null text is empty and has none."""
    from scenecut import _tokenizer_assets

    # executors still hold what earlier stages took, so the cache is smaller than that of the operator alone
    return encoded(docs, _tokenizer_assets.path("piece_bpe_32k.model"), most_cached=250_000)


STAGES = [("quality rules", quality), ("near-duplicates", near_dedup), ("recurring passages", passages), ("mixing", mixture), ("sentencepiece", pieces)]

#: SQL cannot express fingerprints, hashed blocks or merges; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows over documents. Each stage's rows are written to the shared folder and read again as the next one's."""
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = settled(docs)
    return docs
