"""What a viewer sees of scenes."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from scenecut.functions.weights import timecode


def scene_table(scenes: DataFrame, shots: DataFrame, fps: float) -> DataFrame:
    """scenes(film_id, scene_no, first_shot, last_shot) plus a, b, t_start, t_end in frames and seconds."""
    one = lambda k, c, n: shots.select("film_id", F.col("shot_no").alias(k), F.col(c).alias(n))
    t = scenes.join(one("first_shot", "a", "a"), ["film_id", "first_shot"]).join(one("last_shot", "b", "b"), ["film_id", "last_shot"])
    return t.select("film_id", "scene_no", "first_shot", "last_shot", "a", "b", (F.col("a") / F.lit(fps)).alias("t_start"), ((F.col("b") + 1) / F.lit(fps)).alias("t_end"))


def shot_scenes(scenes: DataFrame, shots: DataFrame) -> DataFrame:
    """(film_id, shot_no, scene_no): starts are marked and counted along the film, so no range join is needed."""
    starts = scenes.select("film_id", F.col("first_shot").alias("shot_no"), F.lit(1).alias("_s"))
    w = Window.partitionBy("film_id").orderBy("shot_no")
    return shots.select("film_id", "shot_no").join(starts, ["film_id", "shot_no"], "left").select("film_id", "shot_no", F.sum(F.coalesce("_s", F.lit(0))).over(w).cast("int").alias("scene_no"))


def chapter_menu(scenes: DataFrame, shots: DataFrame, edges: DataFrame, fps: float) -> DataFrame:
    """(film_id, scene_no, label, shot_no, frame_no): each scene by its shot of the greatest weight to the scene's others (the first of equal ones)."""
    where = shot_scenes(scenes, shots)
    i = where.select("film_id", F.col("shot_no").alias("i"), F.col("scene_no").alias("si"))
    j = where.select("film_id", F.col("shot_no").alias("j"), F.col("scene_no").alias("sj"))
    inside = edges.join(i, ["film_id", "i"]).join(j, ["film_id", "j"]).where("si = sj")
    deg = inside.select("film_id", F.explode(F.array("i", "j")).alias("shot_no"), "w").groupBy("film_id", "shot_no").agg(F.round(F.sum("w"), 9).alias("deg"))
    best = where.join(deg, ["film_id", "shot_no"], "left").groupBy("film_id", "scene_no").agg(F.min(F.struct((-F.coalesce("deg", F.lit(0.0))).alias("d"), F.col("shot_no"))).alias("best"))
    t = scene_table(scenes, shots, fps).join(best, ["film_id", "scene_no"]).select("film_id", "scene_no", "t_start", F.col("best.shot_no").alias("shot_no"))
    return t.join(shots.select("film_id", "shot_no", F.col("m").alias("frame_no")), ["film_id", "shot_no"]).select(
        "film_id", "scene_no", F.concat(F.lit("scene "), F.col("scene_no").cast("string"), F.lit(" at "), timecode(F.col("t_start"))).alias("label"), "shot_no", "frame_no"
    )


def scene_at(table: DataFrame, film: int, seconds: float) -> DataFrame:
    return table.where((F.col("film_id") == film) & (F.col("t_start") <= seconds) & (F.col("t_end") > seconds))


def skim(table: DataFrame, film: int) -> DataFrame:
    return table.where(F.col("film_id") == film).select("scene_no", timecode(F.col("t_start")).alias("at"), (F.col("t_end") - F.col("t_start")).alias("seconds"))


def scene_strip(found: DataFrame, true: DataFrame) -> DataFrame:
    """(film_id, shot_no, found, truth): parity of each shot's scene in either; inputs (film_id, shot_no, scene_no)."""
    a = found.select("film_id", "shot_no", (F.col("scene_no") % 2).alias("found"))
    return a.join(true.select("film_id", "shot_no", (F.col("scene_no") % 2).alias("truth")), ["film_id", "shot_no"])


def merge_scenes(scenes: DataFrame, shots: DataFrame, edges: DataFrame, at_least: float, rounds: int | None = None) -> DataFrame:
    """scenes with neighbours joined whose mean weight between their shots is at_least or more, again and again until none are (or for so many rounds): repairs over-segmentation.
    In a round all such neighbours of the partition before join, so runs of them become one scene. Each round ends in the shared folder."""
    from scenecut.operators.ncut import settled

    now, n = settled(scenes.select("film_id", "scene_no", "first_shot", "last_shot")), None
    done = 0
    while (count := now.count()) != n and (rounds is None or done < rounds):
        now, n, done = settled(_merged_once(now, shots, edges, at_least)), count, done + 1
    return now


def _merged_once(scenes: DataFrame, shots: DataFrame, edges: DataFrame, at_least: float) -> DataFrame:
    where = shot_scenes(scenes, shots)
    i = where.select("film_id", F.col("shot_no").alias("i"), F.col("scene_no").alias("si"))
    j = where.select("film_id", F.col("shot_no").alias("j"), F.col("scene_no").alias("sj"))
    between = edges.join(i, ["film_id", "i"]).join(j, ["film_id", "j"]).where("sj = si + 1").groupBy("film_id", F.col("sj").alias("scene_no")).agg(F.sum("w").alias("w"))
    w = Window.partitionBy("film_id").orderBy("scene_no")
    n = F.col("last_shot") - F.col("first_shot") + 1
    t = scenes.withColumn("n", n).withColumn("before", F.lag("n").over(w)).join(between, ["film_id", "scene_no"], "left")
    opens = F.when(F.coalesce(F.col("w") / F.nullif((F.col("n") * F.col("before")).cast("double"), F.lit(0.0)), F.lit(0.0)) >= at_least, 0).otherwise(1)
    t = t.withColumn("group", F.sum(opens).over(w).cast("int"))
    return t.groupBy("film_id", F.col("group").alias("scene_no")).agg(F.min("first_shot").alias("first_shot"), F.max("last_shot").alias("last_shot"))


def film_summary(frames: DataFrame, shots: DataFrame, scenes: DataFrame, fps: float) -> DataFrame:
    f = frames.groupBy("film_id").agg(F.count("*").alias("frames"))
    s = shots.groupBy("film_id").agg(F.count("*").alias("shots"))
    c = scenes.groupBy("film_id").agg(F.count("*").alias("scenes"))
    return f.join(s, "film_id").join(c, "film_id").select("film_id", (F.col("frames") / F.lit(fps)).alias("seconds"), "frames", "shots", "scenes")
