"""From frames to scenes."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from scenecut.functions.weights import band_radius
from scenecut.operators import ncut
from scenecut.operators.browse import scene_table
from scenecut.operators.graph import pair_report
from scenecut.operators.shots import absorb_short, detect_shots, featured_shots, shots_from_column
from scenecut.params import DecayNull, SceneParams
from scenecut.schema import FRAME, require


def shots_of(frames: DataFrame, p: SceneParams = SceneParams(), given: str | None = None) -> DataFrame:
    """Shot rows: of the column `given`, or detected and freed of short ones."""
    require(frames, FRAME)
    marked = shots_from_column(frames, given) if given else absorb_short(detect_shots(frames, p.rule), p.min_frames)
    kf = {"kf_threshold": p.kf_threshold, "kf_max": p.kf_max, "stride": p.kf_stride}
    return featured_shots(marked, p.keyframes, p.activity_norm, **kf)


def edges_of(shots: DataFrame, p: SceneParams = SceneParams()) -> DataFrame:
    """Edges (film_id, i, j, w), with w0, the weight at the film's mean content, where the stop rule asks for it."""
    report = pair_report(shots, p)
    if isinstance(p.stop, DecayNull):
        mean = report.groupBy("film_id").agg(F.avg("content").alias("_mean"))
        return report.join(mean, "film_id").select("film_id", "i", "j", "w", (F.col("decay") * F.col("_mean")).alias("w0"))
    return report.select("film_id", "i", "j", "w")


def segments_of(edges: DataFrame, shots: DataFrame, p: SceneParams = SceneParams(), engine: str = "auto", grouped_limit: int = 3_000) -> DataFrame:
    """engine: 'grouped' (a film a task), 'levels' (all films a round), or 'auto': films of up to grouped_limit shots, whose edges fit a task, by the first and longer ones by the second."""
    if engine != "auto":
        return (ncut.recursive_cut if engine == "levels" else ncut.recursive_cut_grouped)(edges, shots, p)
    long = ncut.settled(shots.groupBy("film_id").count().where(F.col("count") > grouped_limit).select("film_id"))
    if long.isEmpty():
        return ncut.recursive_cut_grouped(edges, shots, p)
    parts = [(edges.join(long, "film_id", how), shots.join(long, "film_id", how)) for how in ("left_anti", "left_semi")]
    return ncut.recursive_cut_grouped(*parts[0], p).unionByName(ncut.recursive_cut(*parts[1], p))


def cuts_of(shots: DataFrame, variants: list[SceneParams], grouped_limit: int = 3_000) -> DataFrame:
    """(variant INT, film_id, lo, hi, depth, ncut, cut_at): segments_of() for each of variants, numbered from 0. Films of up to so many pairs as grouped_limit shots have are weighed and cut in one task for all
    variants, so their pairs are neither shuffled nor written; those of more go by rounds over their edges."""
    n = F.col("n").cast("double")
    # settled for its size: a row a film
    sizes = ncut.settled(shots.groupBy("film_id").agg(F.count("*").alias("n"), (F.max("m") - F.min("m") + 1).alias("span"), F.coalesce(F.stddev_samp("n_frames"), F.lit(0.0)).alias("sigma")))

    def pairs(p: SceneParams):
        """Twice the pairs of a film, about: those of a band grow with its shots and not their square."""
        if p.mode == "dense" or p.decay == "none":
            return n * n
        radius = band_radius(F.greatest(F.col("sigma"), F.lit(float(p.sigma_min))), p.d, p.eps, p.decay, max(2.0, sum(p.weights) + sum(w for _, w in p.extra)))
        return n * F.least(n, 2 * radius * n / F.col("span"))

    long = sizes.where(reduce(Column.__or__, [pairs(p) > grouped_limit**2 for p in variants]) | (n > 100 * grouped_limit)).select("film_id")
    most = sizes.agg(F.count("*").alias("films"), F.max("n").alias("n")).first()
    # a call for several films where they are short, but calls for all cores
    together = max(1, min(16, most.films // 256)) if most.films and most.n <= grouped_limit else 1
    if long.isEmpty():
        return ncut.film_cuts(shots, variants, together)
    out, far = ncut.film_cuts(shots.join(long, "film_id", "left_anti"), variants, together), ncut.settled(shots.join(long, "film_id", "left_semi"))
    for k, p in enumerate(variants):
        segments = ncut.recursive_cut(edges_of(far, p), far, p)
        out = out.unionByName(segments.select(F.lit(k).alias("variant"), "film_id", "lo", "hi", "depth", "ncut", "cut_at"))
    return out


def detect_scenes(frames: DataFrame, p: SceneParams = SceneParams(), given: str | None = None, engine: str = "auto") -> DataFrame:
    """Scene rows (film_id, scene_no, first_shot, last_shot, a, b, t_start, t_end) of frames. Shots are written once, in the shared folder, as several steps read them. Films without
    frames have no scenes; a film of one shot is one scene."""
    shots = ncut.settled(shots_of(frames, p, given))
    segments = cuts_of(shots, [p]).drop("variant") if engine == "auto" else segments_of(edges_of(shots, p), shots, p, engine)
    return scene_table(ncut.scenes_of(segments), shots, p.fps)
