"""Frames that lie exactly at an adaptive bound."""

from functools import reduce
from operator import add

from scenecut.operators import shots as S
from scenecut.params import Adaptive


def test_equal_overlaps_open_no_shot(spark):
    """Summed one by one, 21 overlaps of 40 / 48 have a mean that rounds to above 40 / 48; still none of them is under it."""
    assert reduce(add, [40 / 48] * 21) / 21 > 40 / 48
    frames = spark.createDataFrame([(1, k, 40 / 48 if k else None) for k in range(60)] + [(2, k, 0.25 if k == 30 else 40 / 48 if k else None) for k in range(60)], "film_id long, frame_no long, sim_prev double")
    for rule in (Adaptive(1.5, 10), Adaptive(1.5)):
        starts = S.shot_table(S.detect_shots(frames, rule)).orderBy("film_id", "a").select("film_id", "a").collect()
        assert [tuple(r) for r in starts] == [(1, 0), (2, 0), (2, 30)]
