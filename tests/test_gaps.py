"""Films with frame numbers that leave whole chunks empty."""

from pyspark.sql import functions as F

from scenecut.operators.shots import consecutive_overlap, consecutive_overlap_chunked


def test_chunks_without_frames_are_passed_over(spark):
    rows = [(0, n, float(n), 1, [1] * 16) for n in (0, 1, 50, 51, 90)]
    frames = spark.createDataFrame(rows, "film_id long, frame_no long, t_sec double, n_px long, hist array<bigint>")
    plain, chunked = ([r.sim_prev for r in f.orderBy("frame_no").select(F.col("sim_prev")).collect()] for f in (consecutive_overlap(frames), consecutive_overlap_chunked(frames, 10)))
    assert plain == chunked and plain[0] is None and None not in plain[1:]
