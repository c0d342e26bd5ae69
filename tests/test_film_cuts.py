"""A film weighed and cut in one task: the same segments as by its edges, and no edges in the plan."""

import pytest
from pyspark.sql import functions as F


def rows(df):
    return sorted((r.film_id, r.lo, r.hi, r.depth, None if r.ncut is None else round(r.ncut, 9), r.cut_at) for r in df.collect())


@pytest.mark.parametrize("kf", ["middle", "ends", "greedy"])
def test_film_cuts_give_the_segments_of_edges(spark, sf, kf):
    from scenecut.params import Ceiling, DecayNull, Scenes
    from scenecut.plans.detect import cuts_of, edges_of, segments_of, shots_of
    from scenecut.plans.workloads import TALK, change
    from scenecut.sources import reels

    p = change(TALK, keyframes=kf)
    shots = shots_of(reels.talk(spark, sf), p, "shot_key").cache()
    variants = [p, change(p, decay="laplace", stop=Ceiling(0.9)), change(p, decay="linear", stop=DecayNull()), change(p, decay="none", stop=Scenes(7)), change(p, mode="band", eps=1e-3, min_shots=2)]
    variants += [change(p, channels=("activity", "length", "colour"), weights=(0.5, 1.0, 2.0), extra=(("n_frames", 0.5),), sigma="sample", self_loops=True), change(p, pair_rule="mean", scope="film", min_seconds=3.0)]
    cuts = cuts_of(shots, variants).cache()
    for k, v in enumerate(variants):
        assert rows(cuts.where(F.col("variant") == k)) == rows(segments_of(edges_of(shots, v), shots, v, "grouped")), k
    far = cuts_of(shots, variants[:1], grouped_limit=1)
    assert rows(far) == rows(cuts.where("variant = 0"))


def test_variants_share_one_pass_over_films(spark, sf):
    from scenecut.plans.detect import shots_of
    from scenecut.operators.ncut import film_cuts
    from scenecut.plans.workloads import PLANTED, change
    from scenecut.sources import reels

    plan = film_cuts(shots_of(reels.planted(spark, sf), PLANTED, "shot_key"), [change(PLANTED, d=x) for x in (1.0, 5.0, 20.0)])._jdf.queryExecution().executedPlan().toString()
    assert plan.count("FlatMapGroupsInArrow") == 1 and "exp(" not in plan.lower()


def test_greedy_key_frames_are_not_a_call_a_shot(spark, sf):
    from scenecut.operators import shots as S
    from scenecut.sources import reels

    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        f = S.shots_from_column(reels.talk(spark, sf))
        few = {(r.film_id, r.shot_no): [k.frame_no for k in r.keyframes] for r in S.key_frames(f, "greedy").collect()}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    k = S.key_frames(f, "greedy")
    assert {(r.film_id, r.shot_no): [x.frame_no for x in r.keyframes] for r in k.collect()} == few
    assert len(few) == f.select("film_id", "shot_no").distinct().count()
    assert "FlatMapGroupsInPandas" not in k._jdf.queryExecution().executedPlan().toString()
