"""How well scenes are found: one-to-one matches of starts within a tolerance, and what follows from them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from scenecut.functions.weights import timecode


def starts_of(scenes: DataFrame, shots: DataFrame) -> DataFrame:
    """(film_id, start_frame) of scenes(film_id, first_shot)."""
    return scenes.select("film_id", F.col("first_shot").alias("shot_no")).join(shots.select("film_id", "shot_no", F.col("a").alias("start_frame")), ["film_id", "shot_no"]).select("film_id", "start_frame")


def match_boundaries(found: DataFrame, truth: DataFrame, tolerance: float, window: str = "either", count_first: bool = True) -> DataFrame:
    """(film_id, truth_frame, found_frame): as many pairs as can be, each start once, no further apart than tolerance frames (half of it on either side with
    window='centred'). Going along the film and giving each true start the earliest found one that is free and in reach is optimal, as all reaches are equal.
    The fold is over the starts of one film."""
    reach = tolerance / 2 if window == "centred" else tolerance
    if not count_first:
        found, truth = found.where("start_frame > 0"), truth.where("start_frame > 0")
    t = truth.groupBy("film_id").agg(F.sort_array(F.collect_list("start_frame")).alias("ts"))
    f = found.groupBy("film_id").agg(F.sort_array(F.collect_list("start_frame")).alias("fs"))
    both = t.join(f, "film_id")
    # both lists merge into one walk: state is how many found starts are used up; for a true start, skip found ones that are too early
    walk = F.aggregate(
        "ts",
        F.struct(F.lit(0).alias("next"), F.array().cast("array<struct<t:bigint,f:bigint>>").alias("pairs")),
        lambda acc, x: F.transform(
            F.array(acc["next"] + F.size(F.filter(F.slice(F.col("fs"), acc["next"] + 1, F.size("fs")), lambda y: y < x - reach))),
            lambda at: F.when(
                F.coalesce(F.get("fs", at) <= x + reach, F.lit(False)),
                F.struct((at + 1).alias("next"), F.concat(acc["pairs"], F.array(F.struct(x.alias("t"), F.get("fs", at).alias("f")))).alias("pairs")),
            ).otherwise(F.struct(at.alias("next"), acc["pairs"].alias("pairs"))),
        )[0],
        lambda acc: acc["pairs"],
    )
    return both.select("film_id", F.explode(walk).alias("p")).select("film_id", F.col("p.t").alias("truth_frame"), F.col("p.f").alias("found_frame"))


def ratios(correct: Column, true: Column, found: Column, beta: float = 2.0) -> dict[str, Column]:
    """recall, precision, f1 and f_beta (beta above 1 prefers recall); null where nothing is divided by nothing."""
    r, p = correct / F.nullif(true, F.lit(0)), correct / F.nullif(found, F.lit(0))
    f = lambda b: (1 + b * b) * p * r / F.nullif(b * b * p + r, F.lit(0.0))
    return {"recall": r, "precision": p, "f1": f(1.0), "f_beta": f(beta)}


def boundary_scores(found: DataFrame, truth: DataFrame, tolerance: float, window: str = "either", count_first: bool = True, pooled: bool = True) -> DataFrame:
    """(film_id, true_n, found_n, correct, missed, false, recall, precision, f1, f_beta), and with film_id null the sums of all films."""
    m = match_boundaries(found, truth, tolerance, window, count_first)
    if not count_first:
        found, truth = found.where("start_frame > 0"), truth.where("start_frame > 0")
    parts = [truth.select("film_id", F.lit("true_n").alias("k")), found.select("film_id", F.lit("found_n").alias("k")), m.select("film_id", F.lit("correct").alias("k"))]
    all_ = parts[0].unionByName(parts[1]).unionByName(parts[2])
    counts = [F.count_if(F.col("k") == x).alias(x) for x in ("true_n", "found_n", "correct")]
    t = (all_.rollup("film_id") if pooled else all_.groupBy("film_id")).agg(*counts)
    return t.select("film_id", "true_n", "found_n", "correct", (F.col("true_n") - F.col("correct")).alias("missed"), (F.col("found_n") - F.col("correct")).alias("false"), *[c.alias(k) for k, c in ratios(F.col("correct"), F.col("true_n"), F.col("found_n")).items()])


def scene_hits(found: DataFrame, truth: DataFrame, tolerance: float) -> DataFrame:
    """(film_id, scene_no, start_frame, title, hit): each true scene, found or missed."""
    m = match_boundaries(found, truth, tolerance).select("film_id", F.col("truth_frame").alias("start_frame"), F.lit(True).alias("_hit"))
    return truth.join(m, ["film_id", "start_frame"], "left").select("film_id", "scene_no", "start_frame", "title", F.coalesce("_hit", F.lit(False)).alias("hit"))


def segmentation_balance(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(film_id, ratio, splits, merges): found / true scenes; found starts strictly inside true scenes per true scene; true ones inside found scenes per found scene."""
    f, t = found.select("film_id", "start_frame").distinct(), truth.select("film_id", "start_frame").distinct()
    both = f.withColumn("f", F.lit(1)).join(t.withColumn("t", F.lit(1)), ["film_id", "start_frame"], "full")
    g = both.groupBy("film_id").agg(F.count("f").alias("nf"), F.count("t").alias("nt"), F.count_if(F.col("t").isNull()).alias("only_f"), F.count_if(F.col("f").isNull()).alias("only_t"))
    return g.select("film_id", (F.col("nf") / F.nullif(F.col("nt"), F.lit(0))).alias("ratio"), (F.col("only_f") / F.nullif(F.col("nt"), F.lit(0))).alias("splits"), (F.col("only_t") / F.nullif(F.col("nf"), F.lit(0))).alias("merges"))


def tolerance_sweep(found: DataFrame, truth: DataFrame, tolerances: tuple[float, ...], window: str = "either") -> DataFrame:
    """(tolerance, true_n, found_n, correct, recall, precision) over all films, a row a tolerance."""
    out = None
    for t in tolerances:
        one = boundary_scores(found, truth, t, window).where("film_id is null").select(F.lit(float(t)).alias("tolerance"), "true_n", "found_n", "correct", "recall", "precision")
        out = one if out is None else out.unionByName(one)
    return out


def pace_recall(hits: DataFrame, shots: DataFrame) -> DataFrame:
    """(pace, true_n, hit_n, recall): recall of true scenes in the calmer and the livelier half of their film, by mean activity of the shots that begin in them."""
    w = Window.partitionBy("film_id").orderBy("start_frame")
    t = hits.withColumn("end", F.coalesce(F.lead("start_frame").over(w), F.lit(1 << 60)))
    # as-of: mark starts and shots on one line and count
    line = t.select("film_id", F.col("start_frame").alias("at"), F.lit(0).alias("o"), F.lit(1).alias("s"), F.lit(None).cast("double").alias("activity")).unionByName(shots.select("film_id", F.col("a").alias("at"), F.lit(1).alias("o"), F.lit(0).alias("s"), "activity"))
    numbered = line.withColumn("scene_no", F.sum("s").over(Window.partitionBy("film_id").orderBy("at", "o")).cast("int")).where("o = 1")
    mean = numbered.groupBy("film_id", "scene_no").agg(F.round(F.avg("activity"), 9).alias("activity"))
    half = F.ntile(2).over(Window.partitionBy("film_id").orderBy("activity", "scene_no"))
    j = t.join(mean, ["film_id", "scene_no"]).withColumn("half", half)
    g = j.groupBy(F.when(F.col("half") == 1, "calm").otherwise("lively").alias("pace")).agg(F.count("*").alias("true_n"), F.count_if("hit").alias("hit_n"))
    return g.select("pace", "true_n", "hit_n", (F.col("hit_n") / F.nullif(F.col("true_n"), F.lit(0))).alias("recall"))


def partition_quality(edges: DataFrame, shot_scene: DataFrame) -> DataFrame:
    """(film_id, ncut_sum, within, across): sum over scenes of cut / association, and mean weights."""
    i = shot_scene.select("film_id", F.col("shot_no").alias("i"), F.col("scene_no").alias("si"))
    j = shot_scene.select("film_id", F.col("shot_no").alias("j"), F.col("scene_no").alias("sj"))
    e = edges.join(i, ["film_id", "i"]).join(j, ["film_id", "j"]).withColumn("same", F.col("si") == F.col("sj"))
    ends = e.select("film_id", F.explode(F.array("si", "sj")).alias("scene_no"), "w", "same")
    by = ends.groupBy("film_id", "scene_no").agg(F.sum("w").alias("assoc"), F.sum(F.when(~F.col("same"), F.col("w")).otherwise(0.0)).alias("cut"))
    total = by.groupBy("film_id").agg(F.sum(F.coalesce(F.col("cut") / F.nullif(F.col("assoc"), F.lit(0.0)), F.lit(1.0))).alias("ncut_sum"))
    means = e.groupBy("film_id").agg(F.avg(F.when(F.col("same"), F.col("w"))).alias("within"), F.avg(F.when(~F.col("same"), F.col("w"))).alias("across"))
    return total.join(means, "film_id")


def window_diff(found_shots: DataFrame, true_shots: DataFrame, k: int) -> DataFrame:
    """(film_id, window_diff, pk) over windows of k shots; inputs (film_id, shot_no, scene_no)."""
    b = found_shots.select("film_id", "shot_no", F.col("scene_no").alias("f")).join(true_shots.select("film_id", "shot_no", F.col("scene_no").alias("t")), ["film_id", "shot_no"])
    w = Window.partitionBy("film_id").orderBy("shot_no")
    d = b.select("film_id", (F.lead("f", k).over(w) - F.col("f")).alias("df"), (F.lead("t", k).over(w) - F.col("t")).alias("dt")).where("df is not null")
    share = lambda c: F.count_if(c) / F.nullif(F.count("*"), F.lit(0))
    return d.groupBy("film_id").agg(share(F.col("df") != F.col("dt")).alias("window_diff"), share((F.col("df") == 0) != (F.col("dt") == 0)).alias("pk"))


def labelled_starts(starts: DataFrame, fps: float) -> DataFrame:
    return starts.withColumn("at", timecode(F.col("start_frame") / F.lit(fps)))
