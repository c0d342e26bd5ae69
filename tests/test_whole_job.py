"""Operators do the whole job, whatever the size of a shot, film or batch."""

import pytest

FRAMES = "film_id long, frame_no long, shot_no int, n_px long, hist array<bigint>"


def test_greedy_key_frames_have_no_cap(spark):
    from scenecut.operators import shots as S
    from scenecut.params import SceneParams

    rows = []
    for k in range(12):  # every frame differs from all others in its three slots
        h = [0] * 16
        for s in (k % 8, 8 + (k // 4) % 4, 12 + k % 4):
            h[s] = 1
        rows.append((0, k, 0, 1, h))
    frames = spark.createDataFrame(rows, FRAMES)
    nos = lambda d: [x.frame_no for x in d.first().keyframes]
    assert nos(S.key_frames(frames, "greedy", 0.85)) == list(range(12))
    assert nos(S.key_frames(frames, "greedy", 0.85, 8)) == list(range(8))
    assert SceneParams().kf_max is None


def _graph(spark, n):
    """Even and odd shots hold together, at 1 against 0.01."""
    edges = [(0, i, j, 1.0 if (j - i) % 2 == 0 else 0.01) for i in range(n) for j in range(i + 1, n)]
    return spark.createDataFrame(edges, "film_id long, i int, j int, w double"), spark.createDataFrame([(0, k) for k in range(n)], "film_id long, shot_no int")


def test_exhaustive_cut_of_more_than_sixteen_shots(spark):
    from scenecut.operators import ncut as N

    (row,) = N.exhaustive_cut(*_graph(spark, 20)).collect()
    assert row.side == sum(1 << k for k in range(0, 20, 2))
    assert row.score == pytest.approx(2 * 1.0 / (10 * (9 + 0.1)))
    with pytest.raises(Exception, match="too large"):
        N.exhaustive_cut(*_graph(spark, 25)).collect()


@pytest.mark.parametrize("sizes", [(100,), (3, 40, 1, 60), (10,) * 8])
def test_rolling_scenes_gives_every_shot_once(spark, sizes):
    from pyspark.sql import functions as F

    from scenecut.streaming.events import rolling_scenes

    out, at = [], 0
    number = (F.col("shot_no") / 4).cast("int")
    detect = lambda d: d.groupBy("film_id", number.alias("scene_no")).agg(F.min("shot_no").alias("first_shot"), F.max("shot_no").alias("last_shot"))
    each = rolling_scenes(detect, 5, lambda d, _: out.extend(d.collect()))
    for epoch, n in enumerate(sizes):
        each(spark.range(at, at + n).select(F.explode(F.array(F.lit(1).cast("long"), F.lit(2).cast("long"))).alias("film_id"), F.col("id").cast("int").alias("shot_no")), epoch)
        at += n
    want = [(4 * k, 4 * k + 3) for k in range(at) if 4 * k + 3 <= at - 1 - 5]
    for film in (1, 2):
        assert sorted((r.first_shot, r.last_shot) for r in out if r.film_id == film) == want


def test_overlay_of_detected_scenes(spark, sf):
    from scenecut.plans.detect import detect_scenes
    from scenecut.registry import QUERIES, TALK
    from scenecut.sources import reels

    rows = QUERIES["matrix_overlay_detected"](spark, sf).collect()
    scenes = detect_scenes(reels.talk(spark, sf), TALK, "shot_key").collect()
    assert {(r.film_id, r.i) for r in rows if r.layer == "found"} == {(r.film_id, r.first_shot) for r in scenes}
    assert {r.layer for r in rows} == {"weight", "truth", "found"}
