"""The affinity graph of a film's shots: complete, or the band in which weights can be felt."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from scenecut.functions import weights as W
from scenecut.operators.shots import film_sigma
from scenecut.params import SceneParams


TILE = 512


def candidate_pairs(shots: DataFrame, p: SceneParams = SceneParams()) -> DataFrame:
    """Pairs i < j of a film's shots as struct columns x, y (what weights need of them), with sigma. dense (or no decay): all; tiles of shots meet, so one join key stands for TILE
    shots on either side however long a film is. band: those whose middles are within the radius at which no weight can reach eps; shots are bucketed by radius and meet
    their own bucket and the next by an equi-join, so pairs grow with shots, not their square. A null film_id is no film; a film of one shot has no pairs."""
    sigma = film_sigma(shots, p.sigma, p.sigma_min)
    s = shots.join(sigma, "film_id")
    kept = [c for c in shots.columns if c in ("shot_no", "m", "n_frames", "activity", "keyframes") or c in {n for n, _ in p.extra}]
    x = s.select("film_id", "sigma", F.struct(*kept).alias("x"))
    y = s.select("film_id", "sigma", F.struct(*kept).alias("y"))
    if p.mode == "dense" or p.decay == "none":
        top = shots.groupBy("film_id").agg(F.floor(F.max("shot_no") / TILE).cast("int").alias("top"))
        tile = lambda c: F.floor(F.col(f"{c}.shot_no") / TILE).cast("int")
        x = x.join(top, "film_id").select("film_id", "sigma", "x", tile("x").alias("ti"), F.explode(F.sequence(tile("x"), "top")).alias("tj"))
        y = y.select("film_id", "y", F.explode(F.sequence(F.lit(0), tile("y"))).alias("ti"), tile("y").alias("tj"))
        return x.join(y, ["film_id", "ti", "tj"]).where("x.shot_no < y.shot_no").drop("ti", "tj")
    radius = W.band_radius(F.col("sigma"), p.d, p.eps, p.decay, max(2.0, sum(p.weights) + sum(w for _, w in p.extra)))
    x = x.withColumn("r", radius).withColumn("bucket", F.floor(F.col("x.m") / F.col("r")))
    y = y.withColumn("r", radius).withColumn("bucket", F.explode(F.array(F.floor(F.col("y.m") / F.col("r")), F.floor(F.col("y.m") / F.col("r")) - 1))).drop("sigma", "r")
    return x.join(y, ["film_id", "bucket"]).where((F.col("x.shot_no") < F.col("y.shot_no")) & (F.col("y.m") - F.col("x.m") <= F.col("r"))).drop("bucket", "r")


def pair_report(shots: DataFrame, p: SceneParams = SceneParams()) -> DataFrame:
    """(film_id, i, j, delta, decay, colour, activity, length, content, w): every part of every pair's weight."""
    rule = "middle" if p.pair_rule == "middle" else p.pair_rule
    size = sum(p.bins)
    pairs = candidate_pairs(shots, p)
    parts = {
        "colour": W.colour_affinity(F.col("x.keyframes"), F.col("y.keyframes"), "middle" if p.keyframes == "middle" else rule, size),
        "activity": W.activity_affinity(F.col("x.activity"), F.col("y.activity")),
        "length": W.length_affinity(F.col("x.n_frames"), F.col("y.n_frames")),
    }
    delta = F.col("y.m") - F.col("x.m")
    base = pairs.select(
        "film_id", F.col("x.shot_no").alias("i"), F.col("y.shot_no").alias("j"), delta.alias("delta"),
        W.decay(delta.cast("double"), F.col("sigma"), p.d, p.decay).alias("decay"), *[parts[k].alias(k) for k in parts],
        *[W.length_affinity(F.col(f"x.{n}"), F.col(f"y.{n}")).alias(f"_e{k}") for k, (n, _) in enumerate(p.extra)],
    )
    content: Column = W.content_affinity({k: F.col(k) for k in parts}, p.channels, p.weights)
    for k, (_, weight) in enumerate(p.extra):
        content = content + F.col(f"_e{k}") * F.lit(float(weight))
    return base.withColumn("content", content).drop(*[f"_e{k}" for k in range(len(p.extra))]).withColumn("w", F.col("decay") * F.col("content"))


def affinity_graph(shots: DataFrame, p: SceneParams = SceneParams()) -> DataFrame:
    """Edges (film_id, i, j, w), i < j: decay of the distance times content."""
    return pair_report(shots, p).select("film_id", "i", "j", "w")


def degrees(edges: DataFrame, self_weight: float = 0.0) -> DataFrame:
    """(film_id, shot_no, degree) of shots that have an edge."""
    ends = edges.select("film_id", F.explode(F.array("i", "j")).alias("shot_no"), "w")
    return ends.groupBy("film_id", "shot_no").agg((F.sum("w") + self_weight).alias("degree"))


def matrix_image(edges: DataFrame, levels: int = 256) -> DataFrame:
    """(film_id, i, j, intensity): 0 is the most alike pair of the film, levels - 1 no weight."""
    top = edges.groupBy("film_id").agg(F.max("w").alias("top"))
    return edges.join(top, "film_id").select("film_id", "i", "j", (levels - 1 - F.floor(F.col("w") / F.nullif(F.col("top"), F.lit(0.0)) * (levels - 1))).cast("int").alias("intensity"))


def matrix_overlay(edges: DataFrame, truth_shots: DataFrame, cut_shots: DataFrame, lo: int | None = None, hi: int | None = None) -> DataFrame:
    """The matrix image, or shots lo to hi of it, with layer 'weight', plus lines of true starts ('truth', lower right) and found ones ('found', upper left)
    at their shot (film_id, shot_no)."""
    image = matrix_image(edges).select("film_id", F.lit("weight").alias("layer"), "i", "j", "intensity")
    line = lambda t, layer: t.select("film_id", F.lit(layer).alias("layer"), F.col("shot_no").alias("i"), F.col("shot_no").alias("j"), F.lit(None).cast("int").alias("intensity"))
    out = image.unionByName(line(truth_shots, "truth")).unionByName(line(cut_shots, "found"))
    return out if lo is None else out.where(F.col("i").between(lo, hi) & F.col("j").between(lo, hi))


def block_contrast(edges: DataFrame, shot_scene: DataFrame) -> DataFrame:
    """Mean weight inside and across scenes; shot_scene(film_id, shot_no, scene_no)."""
    s = shot_scene.select("film_id", F.col("shot_no").alias("i"), F.col("scene_no").alias("si"))
    t = shot_scene.select("film_id", F.col("shot_no").alias("j"), F.col("scene_no").alias("sj"))
    e = edges.join(s, ["film_id", "i"]).join(t, ["film_id", "j"])
    same = F.col("si") == F.col("sj")
    return e.groupBy("film_id").agg(F.avg(F.when(same, F.col("w"))).alias("within"), F.avg(F.when(~same, F.col("w"))).alias("across"))


def decay_curve(deltas: DataFrame, ds: tuple[float, ...] = (1, 5, 20, 50), kind: str = "gauss") -> DataFrame:
    """(d, delta, sigma, weight) for each distance of deltas(delta, sigma) and each d."""
    return deltas.select("delta", "sigma", F.explode(F.array(*[F.lit(float(d)) for d in ds])).alias("d")).select(
        "d", "delta", "sigma", F.exp(-(F.col("delta") / F.col("sigma")) * (F.col("delta") / F.col("sigma")) / F.col("d")).alias("weight")
    )


def band_loss(dense: DataFrame, band: DataFrame, eps: float) -> DataFrame:
    """(film_id, pairs_dense, pairs_band, dropped, bound): weight that the band leaves out, and eps for each pair it leaves out."""
    a = dense.groupBy("film_id").agg(F.count("*").alias("pairs_dense"), F.sum("w").alias("wd"))
    b = band.groupBy("film_id").agg(F.count("*").alias("pairs_band"), F.sum("w").alias("wb"))
    t = a.join(b, "film_id", "left")
    kept = F.coalesce("pairs_band", F.lit(0))
    return t.select("film_id", "pairs_dense", kept.alias("pairs_band"), (F.col("wd") - F.coalesce("wb", F.lit(0.0))).alias("dropped"), ((F.col("pairs_dense") - kept) * eps).alias("bound"))
