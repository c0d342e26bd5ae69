"""Relational surroundings of scenes: joins, roll-ups, set operations and lookups that browsing and evaluation need."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof_cut(points: DataFrame, starts: DataFrame) -> DataFrame:
    """points(film_id, at) plus cut_at: the last start at or before each. Both lie on one line, so a running maximum does it without a range join."""
    line = points.select("film_id", "at", F.lit(1).alias("o"), F.lit(None).cast("long").alias("s")).unionByName(starts.select("film_id", F.col("start_frame").alias("at"), F.lit(0).alias("o"), F.col("start_frame").alias("s")))
    w = Window.partitionBy("film_id").orderBy("at", "o").rowsBetween(Window.unboundedPreceding, 0)
    return line.withColumn("cut_at", F.max("s").over(w)).where("o = 1").select("film_id", "at", "cut_at")


def nearest_shots(edges: DataFrame, k: int) -> DataFrame:
    """(film_id, shot_no, rank, other, w): each shot's k neighbours of the greatest weight."""
    both = edges.select("film_id", F.explode(F.array(F.struct(F.col("i").alias("shot_no"), F.col("j").alias("other")), F.struct(F.col("j").alias("shot_no"), F.col("i").alias("other")))).alias("e"), F.round("w", 9).alias("w")).select("film_id", "e.*", "w")
    rank = F.row_number().over(Window.partitionBy("film_id", "shot_no").orderBy(F.desc("w"), "other"))
    return both.withColumn("rank", rank).where(F.col("rank") <= k).select("film_id", "shot_no", "rank", "other", "w")


def strongest_cuts(best: DataFrame, k: int) -> DataFrame:
    """The k first splits of the lowest score over all films."""
    return best.select("film_id", "k", F.round("score", 6).alias("score")).orderBy("score", "film_id", "k").limit(k)


def missed(truth: DataFrame, matches: DataFrame) -> DataFrame:
    return truth.join(matches.select("film_id", F.col("truth_frame").alias("start_frame")), ["film_id", "start_frame"], "left_anti")


def films_with(shots: DataFrame, truth: DataFrame) -> DataFrame:
    return shots.select("film_id").distinct().join(truth, "film_id", "left_semi")


def rollup_scenes(shot_scene: DataFrame, shots: DataFrame) -> DataFrame:
    """Shots and frames by scene, by film and in all."""
    t = shot_scene.join(shots.select("film_id", "shot_no", "n_frames"), ["film_id", "shot_no"])
    return t.rollup("film_id", "scene_no").agg(F.count("*").alias("shots"), F.sum("n_frames").alias("frames"))


def cube_variants(scores: DataFrame) -> DataFrame:
    """scores(reel, variant, correct, true_n, found_n) by reel, by variant, by both and in all."""
    return scores.cube("reel", "variant").agg(F.sum("correct").alias("correct"), F.sum("true_n").alias("true_n"), F.sum("found_n").alias("found_n"))


def pivot_variants(scores: DataFrame, variants: list[str]) -> DataFrame:
    return scores.groupBy("reel").pivot("variant", variants).agg(F.sum("correct"))
