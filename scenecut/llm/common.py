"""Pieces that several operators of this subpackage share."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space that separates words, everywhere in this subpackage (bytes.split() cuts at the same six).
BLANKS = " \t\n\u000b\f\r"


def shared_folder(spark: SparkSession) -> None:
    """Makes checkpoint() usable: the session's spark.checkpoint.dir holds. Where it is unset, a folder is made only for a master that runs in this
    process, as in tests; on a cluster that raises, as no other machine could read it."""
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if folder is None:
            if not context.master.startswith("local["):
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors can read")
            import tempfile

            folder = tempfile.mkdtemp(prefix="scenecut-checkpoint-")
        context.setCheckpointDir(folder)


def settled(df: DataFrame) -> DataFrame:
    """df, computed once, in the shared folder: lineage ends there and a lost executor loses nothing."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def released(spark: SparkSession) -> None:
    """Lets go of the shuffle files of steps that are over. Spark deletes them when the driver's JVM finds their plans unreachable, which a driver with room to spare may not look
    for in hours; so a job of many steps asks for it between them."""
    spark.sparkContext._jvm.System.gc()


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def let(value: Column, body) -> Column:
    """body(value) with value evaluated once a row, even inside higher-order functions."""
    return F.element_at(F.transform(F.array(value), body), 1)


def word_array(text: Column) -> Column:
    """The words of a text; a null or blank text has none."""
    bare = F.btrim(F.coalesce(text, F.lit("")), F.lit(BLANKS))
    return F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, r"[\x20\x09-\x0D]+"))


def fresh_name(df: DataFrame, stem: str) -> str:
    """A column name that clashes with none of df's, in any letter case."""
    taken = {c.lower() for c in df.columns}
    name = stem
    while name.lower() in taken:
        name = f"_{name}"
    return name


def row_hash(df: DataFrame, seed: int) -> Column:
    """64 bits of all columns of a row; equal rows have equal ones."""
    kinds = dict(df.dtypes)
    plain = [F.to_json(F.struct(F.col(f"`{c}`"))) if "map<" in kinds[c] or "variant" in kinds[c] else F.col(f"`{c}`") for c in df.columns]
    return F.xxhash64(*plain, F.lit(seed))


def matched(df: DataFrame, key: str, ids: DataFrame, how: str, most: int = 2_000_000) -> DataFrame:
    """df left_semi or left_anti the one LONG column of ids, on key. ids are written and counted: up to `most` (16 MB) are broadcast, so the rows of df stay where they are;
    more are met by a shuffle of both sides. The rows are the same. Null keys match nothing."""
    name = fresh_name(df, "id")
    small = settled(ids.toDF(name))
    return df.join(F.broadcast(small) if small.count() <= most else small, F.col(f"`{key}`") == F.col(name), how)


def union_all(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def inline_table(spark: SparkSession, rows_json: str, schema: str) -> DataFrame:
    """A small table of the driver's as a plan literal, without an RDD. schema: that of one row."""
    return spark.range(1).select(F.explode(F.from_json(F.lit(rows_json), f"array<struct<{schema}>>")).alias("r")).select("r.*")


def _forest(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, root) for the end points of u, v: root is the least node that can be reached. Roots hook onto lesser ones and paths are halved until nothing moves."""
    node, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b, up = at[: len(u)], at[len(u) :], np.arange(len(node))
    while len(a):
        ra, rb = up[a], up[b]
        open_ = ra != rb
        a, b, ra, rb = a[open_], b[open_], ra[open_], rb[open_]
        np.minimum.at(up, np.maximum(ra, rb), np.minimum(ra, rb))
        while (up[up] != up).any():
            up = up[up]
    return node, node[up]


def _forests(edges: DataFrame) -> DataFrame:
    """(u, v): each partition's edges(u, v) replaced by its nodes and the least node each reaches there, without loops; what is connected stays so."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept, held, most = [], 0, 1 << 20

        def out() -> tuple[np.ndarray, np.ndarray]:
            node, root = _forest(*(np.concatenate([x[k] for x in kept]) for k in (0, 1)))
            return node[node != root], root[node != root]

        for b in batches:
            kept.append(tuple(b.column(k).to_numpy(zero_copy_only=False) for k in (0, 1)))
            held += b.num_rows
            if held > most:  # what is held follows the nodes, not the edges
                kept = [out()]
                held = len(kept[0][0])
                most = max(1 << 20, 2 * held)
        if kept:
            u, v = out()
            for at in range(0, len(u), 1 << 16):
                yield pa.RecordBatch.from_arrays([pa.array(u[at : at + (1 << 16)], pa.int64()), pa.array(v[at : at + (1 << 16)], pa.int64())], ["u", "v"])

    return edges.mapInArrow(run, "u long, v long")


def components(edges: DataFrame, max_rounds: int = 60, in_a_task: int = 2_000_000) -> DataFrame:
    """(node, root) for the end points of edges(a, b), both LONG: root is the least node that can be reached.

    Each partition first replaces its edges by a forest of them. Forests of up to in_a_task edges (32 MB) meet in one task, in one job;
    more alternate two star contractions until nothing moves. Each of those is an aggregate with map-side combine and an equi-join
    (which adaptive execution splits where a node is hot), so no group is gathered in a task. The edge set never grows
    beyond its first size; each round ends in the shared folder. Empty edges: no rows. Loops (a = b) are dropped.
    """
    now = settled(_forests(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v")))
    if now.count() <= in_a_task:
        now = settled(_forests(now.coalesce(1)))
        return now.select(F.col("u").alias("node"), F.col("v").alias("root")).union(now.select("v", "v").distinct())
    now = settled(now.distinct())
    mark = None
    for _ in range(max_rounds):
        both = now.union(now.select("v", "u"))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        # every greater neighbour of u goes to u's least neighbour (or u itself)
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        # every lesser neighbour of u, and u, go to the least of them
        small = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).union(least.select("u", "m"))
        now = settled(small.where("u <> v").distinct())
        seen = now.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        if (seen.n, seen.h) == mark:
            break
        mark = (seen.n, seen.h)
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).union(now.select("v", "v").distinct())
