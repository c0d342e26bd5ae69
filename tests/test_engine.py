"""Worked examples, brute force and algebra for scene detection."""

import itertools
import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from scenecut.functions import colour as C
from scenecut.functions import weights as W
from scenecut.operators import baselines as B
from scenecut.operators import graph as G
from scenecut.operators import measures as E
from scenecut.operators import ncut as N
from scenecut.operators import shots as S
from scenecut.params import Ceiling, DecayNull, SceneParams, Scenes
from scenecut.plans import workloads
from scenecut.plans.detect import detect_scenes, edges_of, shots_of
from scenecut.schema import FRAME, require
from scenecut.sources import reels

FRAMES = "film_id long, frame_no long, t_sec double, n_px long, hist array<bigint>"


def one(spark, column):
    return spark.range(1).select(column.alias("x")).first().x


def hist(*slots):
    return [1 if k in slots else 0 for k in range(16)]


def test_rgb_to_hsv_corners(spark):
    rgb = lambda *c: one(spark, C.rgb_to_hsv(*map(F.lit, c)))
    assert [round(rgb(*c).h) for c in ((255, 0, 0), (0, 255, 0), (0, 0, 255))] == [0, 120, 240]
    assert all(rgb(g, g, g).s == 0 for g in (0, 7, 255))
    b = one(spark, C.hsv_bins(F.struct(F.lit(360.0).alias("h"), F.lit(1.0).alias("s"), F.lit(1.0).alias("v"))))
    assert tuple(b) == (7, 3, 3)


def test_overlap_is_one_for_equal_and_zero_for_disjoint(spark):
    arr = lambda h: F.array(*[F.lit(x).cast("long") for x in h])
    a, b = hist(0, 8, 12), hist(1, 9, 13)
    n = F.lit(1).cast("long")
    assert one(spark, C.hist_overlap(arr(a), n, arr(a), n)) == 1
    assert one(spark, C.hist_overlap(arr(a), n, arr(b), n)) == 0
    l1 = one(spark, C.hist_l1(arr(a), n, arr(hist(0, 9, 13)), n))
    assert l1 == pytest.approx(2 * (1 - 1 / 3))


def test_weights(spark):
    assert one(spark, W.decay(F.lit(10.0), F.lit(10.0), 20)) == pytest.approx(0.951229, abs=1e-6)
    assert one(spark, W.activity_affinity(F.lit(0.0), F.lit(0.0))) == 1
    assert one(spark, W.activity_affinity(F.lit(0.2), F.lit(0.6))) == pytest.approx(0.5)
    W.register(spark)
    assert spark.sql("select timecode(3725.9) t, activity_affinity(0.2, 0.6) a").first().t == "01:02:05"


def test_short_shots_run_forward_and_the_last_joins_back(spark):
    rows, no = [], 0
    for shot, n in enumerate((12, 4, 5, 20, 3)):
        for _ in range(n):
            rows.append((0, no, shot))
            no += 1
    f = spark.createDataFrame(rows, "film_id long, frame_no long, shot_no int")
    got = S.shot_table(S.absorb_short(f, 10)).orderBy("shot_no").collect()
    assert [r.n_frames for r in got] == [12, 32]


def test_activity_of_one_frame_is_zero(spark):
    f = spark.createDataFrame([(0, 0, 0.0, 1, hist(0, 8, 12)), (0, 1, 1.0, 1, hist(1, 8, 12)), (0, 2, 2.0, 1, hist(1, 8, 13))], FRAMES)
    marked = S.consecutive_overlap(f).withColumn("shot_no", F.when(F.col("frame_no") == 0, 0).otherwise(1))
    got = {r.shot_no: r.activity for r in S.shot_activity(marked).collect()}
    assert got[0] == 0 and got[1] == pytest.approx(1 / 3)


def test_schema_check_names_the_column(spark):
    with pytest.raises(ValueError, match="hist"):
        require(spark.createDataFrame([(0, 0, 0.0, 1, "x")], "film_id long, frame_no long, t_sec double, n_px long, hist string"), FRAME)


def graph(spark, w, films=1):
    n = len(w)
    edges = [(f, i, j, float(w[i][j])) for f in range(films) for i in range(n) for j in range(i + 1, n) if w[i][j]]
    shots = [(f, k, k, k) for f in range(films) for k in range(n)]
    return spark.createDataFrame(edges, "film_id long, i int, j int, w double"), spark.createDataFrame(shots, "film_id long, shot_no int, a long, b long")


def brute(w, lo, hi):
    """Scores of all splits straight from the definitions."""
    out = []
    for k in range(lo, hi):
        a, b, v = range(lo, k + 1), range(k + 1, hi + 1), range(lo, hi + 1)
        cut = sum(w[i][j] for i in a for j in b)
        assoc = lambda x: sum(w[c][d] for c in x for d in v if c != d)  # noqa: B023, E731
        out.append((cut / assoc(a) if assoc(a) else 1) + (cut / assoc(b) if assoc(b) else 1))
    return out


def random_graph(n, seed):
    rng = random.Random(seed)
    w = np.zeros((n, n))
    for i, j in itertools.combinations(range(n), 2):
        w[i, j] = w[j, i] = rng.random() * math.exp(-abs(i - j) / 5)
    return w


@pytest.mark.parametrize("seed", [1, 2])
def test_split_curve_is_the_definition(spark, seed):
    w = random_graph(12, seed)
    edges, shots = graph(spark, w)
    got = N.split_curve(edges, shots, N.root_segments(shots)).orderBy("k").collect()
    assert [r.score for r in got] == pytest.approx(brute(w, 0, 11))
    assert all(r.assoc_l + r.assoc_r == pytest.approx(w.sum()) for r in got)
    i, j = np.triu_indices(12, 1)
    assert N.local_curve(i, j, w[i, j], 0, 11)[3].tolist() == pytest.approx(brute(w, 0, 11))


def test_constant_graph_is_never_cut(spark):
    n = 7
    edges, shots = graph(spark, np.full((n, n), 0.4) - 0.4 * np.eye(n))
    assert all(r.score == pytest.approx(n / (n - 1)) for r in N.split_curve(edges, shots, N.root_segments(shots)).collect())
    assert N.scenes_of(N.recursive_cut_grouped(edges, shots)).count() == 1


def test_two_blocks(spark):
    w = np.full((6, 6), 0.05)
    w[:3, :3] = w[3:, 3:] = 1
    edges, shots = graph(spark, w - np.diag(np.diag(w)))
    b = N.best_split(N.split_curve(edges, shots, N.root_segments(shots))).first()
    assert (b.k, round(b.score, 6)) == (2, 0.139535)


def test_one_chance_match_merges_links_but_not_cuts(spark):
    rows = workloads.accidental_link(spark).collect()
    cut = sorted((r.first_shot, r.last_shot) for r in rows if r.method == "normalized cut")
    assert cut == [(0, 1), (2, 4)]
    assert [(r.first_shot, r.last_shot) for r in rows if r.method == "pair links"] == [(0, 4)]
    edges, shots = workloads._accidental(spark)
    assert round(N.best_split(N.split_curve(edges, shots, N.root_segments(shots))).first().score, 6) == 0.802139


@pytest.mark.parametrize("p", [SceneParams(), SceneParams(stop=Ceiling(0.7)), SceneParams(stop=Scenes(4)), SceneParams(self_loops=True, max_depth=2), SceneParams(scope="film", criterion="ncut", max_depth=3)])
def test_engines_agree(spark, p):
    edges, shots = graph(spark, random_graph(14, 3), films=2)
    rows = lambda d: sorted((r.film_id, r.lo, r.hi, r.depth, -1 if r.cut_at is None else r.cut_at, round(r.ncut or 0, 9)) for r in d.collect())
    a, b = rows(N.recursive_cut(edges, shots, p)), rows(N.recursive_cut_grouped(edges, shots, p))
    assert a == b
    leaves = [x for x in a if x[0] == 0 and x[4] == -1]
    assert sorted(k for x in leaves for k in range(x[1], x[2] + 1)) == list(range(14))


def test_free_cut_is_never_worse_and_dp_never_above_greedy(spark):
    w = random_graph(9, 5)
    edges, shots = graph(spark, w)
    free = N.exhaustive_cut(edges, shots).first().score
    assert free <= min(brute(w, 0, 8)) + 1e-9
    total = lambda scenes: sum((w[a : b + 1].sum() - w[a : b + 1, a : b + 1].sum()) / w[a : b + 1].sum() for a, b in scenes)
    dp = [(r.first_shot, r.last_shot) for r in N.dp_partition(edges, shots, 3).collect()]
    best = min(total(list(zip([0, *[c + 1 for c in cs]], [*cs, 8], strict=True))) for cs in itertools.combinations(range(8), 2))
    assert total(dp) == pytest.approx(best)
    assert N.spectral_cut(edges, shots).count() == 9


def test_matching_is_maximal(spark):
    rng = random.Random(7)
    for _ in range(4):
        t, f = sorted(rng.sample(range(60), 6)), sorted(rng.sample(range(60), 7))
        frame = lambda xs: spark.createDataFrame([(0, x) for x in xs], "film_id long, start_frame long")
        got = E.match_boundaries(frame(f), frame(t), 4).count()

        def best(k, free):
            if k == len(t):
                return 0
            return max([best(k + 1, free), *[1 + best(k + 1, free - {x}) for x in free if abs(x - t[k]) <= 4]])

        assert got == best(0, frozenset(f))


def test_published_counts(spark):
    counts = spark.createDataFrame([("slow", 18, 28, 15), ("action", 36, 70, 32)], "film string, true_n long, found_n long, correct long")
    r = {x.film: x for x in __import__("scenecut.registry", fromlist=["x"])._table1(counts, 3).collect()}
    assert (r["slow"].recall, r["slow"].precision, r["action"].recall, r["action"].precision) == (0.833, 0.536, 0.889, 0.457)
    assert (r["slow"].missed, r["slow"].false, r["action"].missed, r["action"].false) == (3, 13, 4, 38)


def test_band_drops_no_more_than_its_bound(spark, sf):
    s = shots_of(reels.talk(spark, sf), workloads.TALK, "shot_key")
    dense, band = G.affinity_graph(s, workloads.TALK), G.affinity_graph(s, workloads.change(workloads.TALK, mode="band", eps=1e-3))
    assert all(-1e-9 <= r.dropped <= r.bound for r in G.band_loss(dense, band, 1e-3).collect())
    assert dense.where("w < 0 or w > 2").count() == 0


def test_planted_scenes_are_found(spark, sf):
    r = workloads.w2_action_film(spark, sf).where("film_id is null").first()
    assert r.recall >= 0.7 and r.f1 >= 0.55


def test_end_to_end_scenes_cover_films(spark, sf):
    p = workloads.change(workloads.PLANTED, stop=DecayNull())
    frames = reels.planted(spark, sf)
    t = detect_scenes(frames, p, "shot_key")
    assert t.agg(F.sum(F.col("b") - F.col("a") + 1)).first()[0] == frames.count()
    assert "w0" in edges_of(shots_of(frames, p, "shot_key"), p).columns


def test_links_and_controls(spark):
    f = spark.createDataFrame([(0, k, float(k), 1, hist(k // 2, 8, 12)) for k in range(8)], FRAMES)
    shots = S.featured_shots(S.consecutive_overlap(f).withColumn("shot_no", F.col("frame_no").cast("int")))
    scenes = lambda d: sorted((r.first_shot, r.last_shot) for r in d.collect())
    assert scenes(B.overlapping_links(shots, 0.99, 3)) == [(0, 1), (2, 3), (4, 5), (6, 7)]
    assert scenes(B.uniform_scenes(shots, 2)) == [(0, 3), (4, 7)]
    assert scenes(B.transition_graph_scenes(shots, 0.99)) == [(0, 1), (2, 3), (4, 5), (6, 7)]
    assert len(scenes(B.random_scenes(shots, spark.createDataFrame([(0, 3)], "film_id long, n int")))) == 3


def test_streamed_shots_are_batch_shots(spark, tmp_path):
    from scenecut.streaming.events import assembled_shots

    rows = [(0, k, 1, hist(0 if k < 3 else 5, 8, 12), k) for k in range(7)]
    src = spark.createDataFrame(rows, "film_id long, frame_no long, n_px long, hist array<bigint>, sec long").withColumn("ts", F.timestamp_seconds("sec")).drop("sec")
    src.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(src.schema).parquet(str(tmp_path / "in"))
    q = assembled_shots(stream).writeStream.format("memory").queryName("assembled").option("checkpointLocation", str(tmp_path / "c")).start()
    q.processAllAvailable()
    q.stop()
    got = spark.sql("select * from assembled").collect()
    assert [(r.a, r.b, r.n_frames, r.activity) for r in got] == [(0, 2, 3, 0.0)]
