"""Many short films cost neither a call nor a pass each: neighbours are cut in one call, and shots are had from their frames in one pass."""

from pyspark.sql import functions as F


def test_neighbouring_films_in_one_call_give_the_same(spark, sf):
    from scenecut.operators.ncut import film_cuts
    from scenecut.params import Ceiling, DecayNull, Scenes
    from scenecut.plans.detect import shots_of
    from scenecut.plans.workloads import PLANTED, change
    from scenecut.sources import reels

    shots = shots_of(reels.planted(spark, sf), PLANTED, "shot_key").where("film_id < 5").cache()
    variants = [PLANTED, change(PLANTED, stop=DecayNull()), change(PLANTED, d=1.0, stop=Ceiling(0.9)), change(PLANTED, stop=Scenes(5))]
    rows = lambda t: sorted((r.variant, r.film_id, r.lo, r.hi, r.depth, r.cut_at is None if r.ncut is None else (round(r.ncut, 9), r.cut_at)) for r in t.collect())
    assert rows(film_cuts(shots, variants, together=3, room=1)) == rows(film_cuts(shots, variants, together=4)) == rows(film_cuts(shots, variants))


def test_shots_of_middle_frames_are_one_pass(spark, sf):
    from scenecut.operators import shots as S
    from scenecut.sources import reels

    frames = S.shots_from_column(reels.planted(spark, sf)).where("film_id < 3")
    shots = S.featured_shots(frames)
    joins = lambda t: t._jdf.queryExecution().optimizedPlan().toString().count("Join ")
    assert joins(shots) == joins(frames)
    keys = ["film_id", "shot_no"]
    want = S.shot_table(frames).join(S.shot_activity(frames), keys).join(S.key_frames(frames), keys)
    flat = lambda t: sorted(map(tuple, t.withColumn("activity", F.round("activity", 12)).select(shots.columns).collect()), key=lambda r: r[:2])
    assert flat(shots) == flat(want)


def test_level_recursion_of_small_films_needs_no_rounds(spark, sf):
    from scenecut.operators import graph as G
    from scenecut.operators import ncut as N
    from scenecut.plans.detect import shots_of
    from scenecut.plans.workloads import PLANTED
    from scenecut.sources import reels

    shots = shots_of(reels.planted(spark, sf), PLANTED, "shot_key").where("film_id < 3").cache()
    edges, written = G.affinity_graph(shots, PLANTED).cache(), []

    def settle(df):
        written.append(df.columns)
        return N.settled(df)

    rows = lambda t: sorted((r.film_id, r.lo, r.hi, r.depth, None if r.ncut is None else (round(r.ncut, 9), r.cut_at)) for r in t.collect())
    small = rows(N.recursive_cut(edges, shots, PLANTED, settle))
    assert not any("i" in c for c in written)  # no edge is written
    middle = sorted(r["count"] for r in shots.groupBy("film_id").count().collect())[1]
    assert small == rows(N.recursive_cut(edges, shots, PLANTED, settle, in_a_task=middle - 1)) and len({r[0] for r in small}) == 3
