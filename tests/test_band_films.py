"""A long film of few pairs is cut in a task, not by rounds."""


def test_long_films_of_a_band_need_no_rounds(spark, sf, monkeypatch):
    from scenecut.operators import ncut as N
    from scenecut.plans.detect import cuts_of, edges_of, segments_of, shots_of
    from scenecut.plans.workloads import PLANTED, change
    from scenecut.sources import reels

    p = change(PLANTED, mode="band", eps=1e-2, d=1.0)
    shots = shots_of(reels.planted(spark, sf), p, "shot_key").where("film_id < 2").cache()
    rows = lambda t: sorted((r.film_id, r.lo, r.hi, r.depth, r.cut_at) for r in t.collect())
    want = rows(segments_of(edges_of(shots, p), shots, p, "grouped"))
    least = min(r["count"] for r in shots.groupBy("film_id").count().collect())
    monkeypatch.setattr(N, "recursive_cut", None)
    assert rows(cuts_of(shots, [p], grouped_limit=least - 1)) == want
