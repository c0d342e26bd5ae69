"""Rounds of the level recursion do not shuffle edges to meet segments they are known to lie in."""


def test_confined_curve_is_the_same_with_one_join_less(spark, sf):
    from scenecut.operators import graph as G
    from scenecut.operators import ncut as N
    from scenecut.plans.detect import shots_of
    from scenecut.plans.workloads import TALK
    from scenecut.sources import reels

    shots = shots_of(reels.talk(spark, sf), TALK, "shot_key").cache()
    edges, root = G.affinity_graph(shots, TALK).cache(), N.root_segments(shots)
    rows = lambda t: sorted((r.film_id, r.k, round(r.score, 9)) for r in t.collect())
    joined, confined = N.split_curve(edges, shots, root), N.split_curve(edges, shots, root, confined=True)
    assert rows(joined) == rows(confined)
    joins = lambda t: t._jdf.queryExecution().optimizedPlan().toString().count("Join ")
    assert joins(confined) < joins(joined)
    deep = lambda t: sorted((r.film_id, r.lo, r.hi, r.depth, r.cut_at) for r in t.collect())
    assert deep(N.recursive_cut(edges, shots, TALK)) == deep(N.recursive_cut_grouped(edges, shots, TALK))
