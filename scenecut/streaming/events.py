"""Event-time frames, online shots and rolling scenes over the events table or any stream of its shape."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from scenecut.functions.colour import _slots
from scenecut.sources.reels import event_pixel

EVENT = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def _timed(df: DataFrame) -> DataFrame:
    # watermarks want an instant, so the zone-less time is read as UTC
    return df.withColumn("ts", F.to_timestamp(F.concat(F.date_format("ts", "yyyy-MM-dd HH:mm:ss.SSSSSS"), F.lit("+00:00")), "yyyy-MM-dd HH:mm:ss.SSSSSSXXX"))


def batch_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _timed(spark.read.parquet(f"{sf_dir}/events.parquet"))


def stream_events(spark: SparkSession, folder: str, late: str = "10 minutes", files_per_trigger: int = 1) -> DataFrame:
    """Events of Parquet files as they come into folder; older than `late` behind the newest are dropped by what keeps state."""
    return _timed(spark.readStream.schema(EVENT).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)).withWatermark("ts", late)


def windowed_frames(events: DataFrame, width: str, slide: str | None = None) -> DataFrame:
    """A frame for each window of a user's events: counts as partial aggregates. frame_no is the window's start in seconds."""
    px = events.withColumn("film_id", F.col("user_id").cast("long")).withColumns(event_pixel())
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    f = px.groupBy("film_id", w.alias("w")).agg(F.count("*").alias("n_px"), F.array(*[F.count_if(c) for c in _slots((8, 4, 4), "marginal")]).alias("hist"))
    return f.select("film_id", F.unix_timestamp("w.start").alias("frame_no"), F.unix_timestamp("w.start").cast("double").alias("t_sec"), "n_px", "hist")


def sessions(events: DataFrame, gap: str) -> DataFrame:
    """(film_id, started, n): runs of a user's events no further apart than gap."""
    s = events.groupBy(F.col("user_id").cast("long").alias("film_id"), F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"))
    return s.select("film_id", F.unix_timestamp("w.start").alias("started"), "n")


def deduplicated(events: DataFrame) -> DataFrame:
    """Each event once, as long as its copies come within the watermark."""
    return events.dropDuplicatesWithinWatermark(["user_id", "event_id"])


SHOT = "film_id long, shot_no int, a long, b long, n_frames long, activity double"
_STATE = "hist array<bigint>, n_px long, shot_no int, a long, b long, n long, moved double"


def assembled_shots(frames: DataFrame, threshold: float = 0.7, idle: str | None = None) -> DataFrame:
    """Shots of a stream of frames (film_id, frame_no, n_px, hist, ts) in order of frame_no within each trigger; a shot comes out when the next one begins, the last one of a
    film when it has been idle (event time; never without a watermark). State of a film is one histogram and five numbers, whatever its length."""
    import pandas as pd

    def overlap(h1, n1, h2, n2) -> float:
        return sum(min(a * n2, b * n1) for a, b in zip(h1, h2, strict=True)) / (3 * n1 * n2)

    def closed(key, s) -> dict:
        return {"film_id": key[0], "shot_no": s[2], "a": s[3], "b": s[4], "n_frames": s[5], "activity": s[6] / (s[5] - 1) if s[5] > 1 else 0.0}

    def run(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        columns = ["film_id", "shot_no", "a", "b", "n_frames", "activity"]
        if state.hasTimedOut:
            yield pd.DataFrame([closed(key, state.get)], columns=columns)
            state.remove()
            return
        s, out, last = (list(state.get) if state.exists else None), [], 0
        for _, r in pd.concat(list(batches)).sort_values("frame_no").iterrows():
            h, n, no = [int(x) for x in r["hist"]], int(r["n_px"]), int(r["frame_no"])
            last = max(last, int(r["ts"].timestamp() * 1000))
            if s is None:
                s = [h, n, 0, no, no, 1, 0.0]
                continue
            sim = overlap(s[0], s[1], h, n)
            if sim < threshold:
                out.append(closed(key, s))
                s = [h, n, s[2] + 1, no, no, 1, 0.0]
            else:
                s = [h, n, s[2], s[3], no, s[5] + 1, s[6] + 1 - sim]
        if s is not None:
            state.update(tuple(s))
            if idle:
                state.setTimeoutTimestamp(max(last, state.getCurrentWatermarkMs() + 1), idle)
        yield pd.DataFrame(out, columns=columns)

    kind = "EventTimeTimeout" if idle else "NoTimeout"
    return frames.select("film_id", "frame_no", "n_px", "hist", "ts").groupBy("film_id").applyInPandasWithState(run, SHOT, _STATE, "append", kind)


def rolling_scenes(detect, horizon_shots: int, sink):
    """A foreachBatch function: shots of each batch join those not yet given out (a table in the shared folder), scenes are detected over all of them,
    and sink(final, epoch) gets those that end horizon_shots or more before a film's newest shot, which later shots are taken not to move. Only shots of
    scenes given out are dropped, so each shot is given out once, however many a batch brings; those kept are bounded by the horizon and the longest scene."""
    kept: dict[str, DataFrame] = {}

    def each(batch: DataFrame, epoch: int) -> None:
        from scenecut.operators.ncut import settled

        shots = settled(batch if "shots" not in kept else kept["shots"].unionByName(batch))
        top = shots.groupBy("film_id").agg(F.max("shot_no").alias("_top"))
        final = settled(detect(shots).join(top, "film_id").where(F.col("last_shot") <= F.col("_top") - horizon_shots).drop("_top"))
        sink(final, epoch)
        given = final.groupBy("film_id").agg(F.max("last_shot").alias("_given"))
        kept["shots"] = settled(shots.join(given, "film_id", "left").where(F.col("_given").isNull() | (F.col("shot_no") > F.col("_given"))).drop("_given"))

    return each


def cuts_with_truth(cuts: DataFrame, truth: DataFrame, tolerance: str = "3 seconds") -> DataFrame:
    """Cuts (film_id, ts) that have a true start (film_id, ts) within tolerance; both may be streams with watermarks, which bounds what is kept."""
    t = truth.select(F.col("film_id").alias("_f"), F.col("ts").alias("truth_ts"))
    near: Column = (F.col("ts") >= F.col("truth_ts") - F.expr(f"interval {tolerance}")) & (F.col("ts") <= F.col("truth_ts") + F.expr(f"interval {tolerance}"))
    return cuts.join(t, (F.col("film_id") == F.col("_f")) & near).drop("_f")
