"""Shots: where they change, what is too short, which frames stand for them, how much moves in them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from scenecut.functions.colour import hist_overlap
from scenecut.params import Adaptive, Fixed, LocalMin

def _film():
    return Window.partitionBy("film_id").orderBy("frame_no")


def consecutive_overlap(frames: DataFrame) -> DataFrame:
    """frames plus sim_prev: overlap with the frame before, null at a film's first."""
    h, n = F.lag("hist").over(_film()), F.lag("n_px").over(_film())
    joined = frames.withColumns({"_h": h, "_n": n})
    return joined.withColumn("sim_prev", hist_overlap(F.col("_h"), F.col("_n"), F.col("hist"), F.col("n_px"))).drop("_h", "_n")


def consecutive_overlap_chunked(frames: DataFrame, chunk: int = 100_000) -> DataFrame:
    """The same for films too long for one task: windows run over chunks of frames, and each chunk's first frame gets its predecessor by a join
    with the last frames of chunks (a row a chunk); chunks without frames are passed over."""
    cut = frames.withColumn("_c", F.floor(F.col("frame_no") / chunk))
    w = Window.partitionBy("film_id", "_c").orderBy("frame_no")
    inner = cut.withColumns({"_h": F.lag("hist").over(w), "_n": F.lag("n_px").over(w)})
    last = cut.groupBy("film_id", "_c").agg(F.max_by(F.struct("hist", "n_px"), "frame_no").alias("_l"))
    last = last.select("film_id", "_c", F.lag("_l").over(Window.partitionBy("film_id").orderBy("_c")).alias("_l"))
    filled = inner.join(last, ["film_id", "_c"], "left").withColumns({"_h": F.coalesce("_h", "_l.hist"), "_n": F.coalesce("_n", "_l.n_px")})
    return filled.withColumn("sim_prev", hist_overlap(F.col("_h"), F.col("_n"), F.col("hist"), F.col("n_px"))).drop("_h", "_n", "_l", "_c")


def _opens(rule) -> tuple[dict[str, Column], Column]:
    sim = F.col("sim_prev")
    if isinstance(rule, Fixed):
        return {}, sim < rule.threshold
    if isinstance(rule, Adaptive):
        w = Window.partitionBy("film_id") if rule.span is None else _film().rowsBetween(-rule.span, rule.span)
        # the mean of equal numbers can round to above each of them: what lies at the bound opens nothing
        return {"_mean": F.avg("sim_prev").over(w), "_sd": F.stddev_pop("sim_prev").over(w)}, sim < F.col("_mean") - rule.k * F.col("_sd") - 1e-12
    if isinstance(rule, LocalMin):
        # of equal lowest neighbours the first opens the shot
        return {"_least": F.min("sim_prev").over(_film().rowsBetween(-rule.radius, rule.radius)), "_before": F.min("sim_prev").over(_film().rowsBetween(-rule.radius, -1))}, (
            (sim < rule.threshold) & (sim <= F.col("_least")) & (F.col("_before").isNull() | (F.col("_before") > sim))
        )
    raise TypeError(f"rule {rule}")


def detect_shots(frames: DataFrame, rule=Fixed()) -> DataFrame:
    """frames plus sim_prev and shot_no INT from 0."""
    seen = frames if "sim_prev" in frames.columns else consecutive_overlap(frames)
    extra, opens = _opens(rule)
    return seen.withColumns(extra).withColumn("shot_no", F.sum(F.coalesce(opens, F.lit(False)).cast("int")).over(_film()).cast("int")).drop(*extra)


def shots_from_column(frames: DataFrame, key: str = "shot_key") -> DataFrame:
    """frames plus sim_prev and shot_no INT: a new shot wherever key changes."""
    seen = consecutive_overlap(frames)
    change = F.coalesce(F.lag(key).over(_film()) != F.col(key), F.lit(False)).cast("int")
    return seen.withColumn("_change", change).withColumn("shot_no", F.sum("_change").over(_film()).cast("int")).drop("_change")


def shot_table(frames: DataFrame) -> DataFrame:
    """(film_id, shot_no, a, b, m, n_frames) of frames that know their shot_no."""
    t = frames.groupBy("film_id", "shot_no").agg(F.min("frame_no").alias("a"), F.max("frame_no").alias("b"), F.count("*").alias("n_frames"))
    return t.select("film_id", "shot_no", "a", "b", F.floor((F.col("a") + F.col("b")) / 2).cast("long").alias("m"), "n_frames")


def absorb_short(frames: DataFrame, min_frames: int = 10) -> DataFrame:
    """frames with shot_no renumbered so that shots under min_frames are part of the following one; the last, if too short still, of the one before.

    Order matters, so a film's shot lengths are folded in order: an array of a film's shots, never of its frames."""
    lengths = frames.groupBy("film_id", "shot_no").agg(F.count("*").alias("n"))
    film = lengths.groupBy("film_id").agg(F.sort_array(F.collect_list(F.struct("shot_no", "n"))).alias("s"))
    fold = F.aggregate(
        "s",
        F.struct(F.lit(0).alias("cur"), F.lit(0).cast("long").alias("len"), F.array().cast("array<int>").alias("out")),
        lambda acc, x: F.struct(
            F.when(acc["len"] >= min_frames, acc["cur"] + 1).otherwise(acc["cur"]).alias("cur"),
            F.when(acc["len"] >= min_frames, x["n"]).otherwise(acc["len"] + x["n"]).alias("len"),
            F.concat(acc["out"], F.array(F.when(acc["len"] >= min_frames, acc["cur"] + 1).otherwise(acc["cur"]))).alias("out"),
        ),
        lambda acc: F.transform(acc["out"], lambda k: F.when((acc["len"] < min_frames) & (k == acc["cur"]) & (k > 0), k - 1).otherwise(k)),
    )
    mapped = film.select("film_id", F.explode(F.arrays_zip(F.transform("s", lambda x: x["shot_no"]).alias("old"), fold.alias("new"))).alias("z")).select("film_id", F.col("z.old").alias("shot_no"), F.col("z.new").cast("int").alias("_new"))
    return frames.join(mapped, ["film_id", "shot_no"]).withColumn("shot_no", F.col("_new")).drop("_new")


def shot_activity(frames: DataFrame, norm: str = "transitions") -> DataFrame:
    """(film_id, shot_no, activity): mean of 1 - overlap over the steps inside a shot; over its frames with norm='frames'. A shot of one frame has 0."""
    w = Window.partitionBy("film_id", "shot_no").orderBy("frame_no")
    inside = frames.withColumn("_first", F.row_number().over(w) == 1)
    moved = F.sum(F.when(~F.col("_first"), 1 - F.col("sim_prev")))
    over = F.count("*") if norm == "frames" else F.count(F.when(~F.col("_first"), 1))
    return inside.groupBy("film_id", "shot_no").agg(F.coalesce(moved / F.nullif(over, F.lit(0)), F.lit(0.0)).alias("activity"))


_KEY = "array<struct<frame_no:bigint,n_px:bigint,hist:array<bigint>>>"


def key_frames(frames: DataFrame, how: str = "middle", kf_threshold: float = 0.85, kf_max: int | None = None, stride: int = 10) -> DataFrame:
    """(film_id, shot_no, keyframes): the middle frame; first, middle and last (ends); each stride-th; or greedy: the middle one, then in order every frame
    that overlaps with all chosen ones by less than kf_threshold; the walk ends at kf_max key frames (None: at the shot's end)."""
    f = frames.select("film_id", "shot_no", F.struct("frame_no", "n_px", "hist").alias("f"))
    by = Window.partitionBy("film_id", "shot_no")
    if how == "greedy":
        return _greedy(frames, kf_threshold, kf_max)
    lo, hi = F.min("f.frame_no").over(by), F.max("f.frame_no").over(by)
    marked = f.withColumns({"_a": lo, "_b": hi})
    m, no = F.floor((F.col("_a") + F.col("_b")) / 2), F.col("f.frame_no")
    keep = {"middle": no == m, "ends": (no == m) | (no == F.col("_a")) | (no == F.col("_b")), "stride": (no - F.col("_a")) % stride == 0}[how]
    return marked.where(keep).groupBy("film_id", "shot_no").agg(F.sort_array(F.collect_list("f")).alias("keyframes"))


def _greedy(frames: DataFrame, threshold: float, most: int | None) -> DataFrame:
    """Shots in order, as Arrow batches bring them; a task holds a batch and one shot. Not a call a shot: shots are many and short."""
    import pyarrow as pa

    kind = pa.list_(pa.struct([("frame_no", pa.int64()), ("n_px", pa.int64()), ("hist", pa.list_(pa.int64()))]))

    def run(batches):
        import numpy as np

        def chosen(h, nos) -> list[int]:
            first = int(np.searchsorted(nos, (nos[0] + nos[-1]) // 2))
            out = [first]
            near = np.minimum(h, h[first]).sum(axis=1)
            for k in range(len(nos)):
                if most is not None and len(out) >= most:
                    break
                if near[k] < threshold - 1e-12 and k not in out:
                    out.append(k)
                    near = np.maximum(near, np.minimum(h, h[k]).sum(axis=1))
            return sorted(out)

        def picked(rows: pa.Table, edges) -> pa.RecordBatch:
            """Key frames of the shots between edges."""
            rows = rows.combine_chunks()
            col = [c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c for c in rows.columns]
            nos, n_px = col[2].to_numpy(), col[3].to_numpy()
            h = col[4].flatten().to_numpy().reshape(len(nos), -1).astype(np.float64) / (3 * n_px[:, None])
            kept = [[a] if b == a + 1 else [a + k for k in chosen(h[a:b], nos[a:b])] for a, b in zip(edges[:-1], edges[1:], strict=True)]
            at = pa.array(np.concatenate(kept), pa.int64())
            frame = pa.StructArray.from_arrays([col[2].take(at), col[3].take(at), col[4].take(at).cast(pa.list_(pa.int64()))], fields=list(kind.value_type))
            ends = np.concatenate(([0], np.cumsum([len(k) for k in kept]))).astype(np.int32)
            heads = pa.array(edges[:-1], pa.int64())
            return pa.RecordBatch.from_arrays([col[0].take(heads), col[1].take(heads), pa.ListArray.from_arrays(pa.array(ends), frame, type=kind)], ["film_id", "shot_no", "keyframes"])

        held = []
        for b in batches:
            if not b.num_rows:
                continue
            held.append(b)
            same = (b.column(0)[b.num_rows - 1], b.column(1)[b.num_rows - 1]) == (held[0].column(0)[0], held[0].column(1)[0])
            if same:  # one shot so far
                continue
            rows = pa.Table.from_batches(held)
            film, shot = (rows.column(k).to_numpy() for k in (0, 1))
            edges = np.concatenate(([0], np.flatnonzero((film[1:] != film[:-1]) | (shot[1:] != shot[:-1])) + 1))
            yield picked(rows.slice(0, int(edges[-1])), edges)
            held = rows.slice(int(edges[-1])).combine_chunks().to_batches()
        if held:
            rows = pa.Table.from_batches(held)
            film, shot = (rows.column(k).to_numpy() for k in (0, 1))
            edges = np.concatenate(([0], np.flatnonzero((film[1:] != film[:-1]) | (shot[1:] != shot[:-1])) + 1, [len(film)]))
            yield picked(rows, edges)

    rows = frames.where("film_id is not null").select(F.col("film_id").cast("long").alias("film_id"), F.col("shot_no").cast("int").alias("shot_no"), F.col("frame_no").cast("long").alias("frame_no"), F.col("n_px").cast("long").alias("n_px"), F.col("hist").cast("array<bigint>").alias("hist"))
    return rows.repartition("film_id", "shot_no").sortWithinPartitions("film_id", "shot_no", "frame_no").mapInArrow(run, f"film_id long, shot_no int, keyframes {_KEY}")


def featured_shots(frames: DataFrame, how: str = "middle", norm: str = "transitions", **kf) -> DataFrame:
    """Shot rows, with activity and key frames, of frames that know shot_no and sim_prev: shot_table(), shot_activity() and key_frames() joined. For middle frames all three are
    had from one pass, as frames may be dear to make; a frame_no is there once in a film."""
    keys = ["film_id", "shot_no"]
    if how != "middle":
        return shot_table(frames).join(shot_activity(frames, norm), keys).join(key_frames(frames, how, **kf), keys)
    by = Window.partitionBy(*keys)
    no, moved = F.col("frame_no"), F.when(~F.col("_first"), 1 - F.col("sim_prev"))
    seen = frames.where("film_id is not null and shot_no is not null").select(
        *keys, no, "sim_prev", F.struct("frame_no", "n_px", "hist").alias("_f"), (F.row_number().over(by.orderBy("frame_no")) == 1).alias("_first"), F.min(no).over(by).alias("_a"), F.max(no).over(by).alias("_b")
    )
    middle = F.floor((F.col("_a") + F.col("_b")) / 2)
    over = F.count("*") if norm == "frames" else F.count(F.when(~F.col("_first"), 1))
    t = seen.groupBy(*keys).agg(
        F.min(no).alias("a"), F.max(no).alias("b"), F.count("*").alias("n_frames"), F.coalesce(F.sum(moved) / F.nullif(over, F.lit(0)), F.lit(0.0)).alias("activity"), F.max_by("_f", F.when(no == middle, no)).alias("_key")
    )
    return t.where("_key is not null").select(*keys, "a", "b", F.floor((F.col("a") + F.col("b")) / 2).cast("long").alias("m"), "n_frames", "activity", F.array("_key").alias("keyframes"))


def shot_durations(shots: DataFrame) -> DataFrame:
    return shots.select("film_id", "shot_no", "n_frames")


def film_sigma(shots: DataFrame, kind: str = "population", least: float = 1.0) -> DataFrame:
    """(film_id, sigma, n_shots): deviation of shot durations, not under `least`; a film of equal shots would know no distance otherwise."""
    dev = F.stddev_pop("n_frames") if kind == "population" else F.stddev_samp("n_frames")
    return shots.groupBy("film_id").agg(F.greatest(F.coalesce(dev, F.lit(0.0)), F.lit(float(least))).alias("sigma"), F.count("*").cast("int").alias("n_shots"))


def pace_summary(shots: DataFrame) -> DataFrame:
    """Calm or lively: mean activity and mean and median length of a film's shots."""
    return shots.groupBy("film_id").agg(F.count("*").alias("n_shots"), F.avg("activity").alias("mean_activity"), F.avg("n_frames").alias("mean_frames"), F.percentile("n_frames", F.lit(0.5)).alias("median_frames"))


def shot_boundary_scores(given: DataFrame, found: DataFrame) -> DataFrame:
    """How many starts of given shots are starts of found ones, by film: both frames with shot_no."""
    starts = lambda t: shot_table(t).select("film_id", F.col("a").alias("start"))
    g, f = starts(given).withColumn("g", F.lit(1)), starts(found).withColumn("f", F.lit(1))
    both = g.join(f, ["film_id", "start"], "full")
    return both.groupBy("film_id").agg(F.count("g").alias("given"), F.count("f").alias("found"), F.count(F.when(F.col("g").isNotNull() & F.col("f").isNotNull(), 1)).alias("correct"))
