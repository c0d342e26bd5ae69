"""The experiments, on the given tables. Each returns rows; nothing is tuned on the truth it is scored with unless a column says so."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from scenecut.operators import baselines as B
from scenecut.operators import graph as G
from scenecut.operators import measures as E
from scenecut.operators import ncut as N
from scenecut.operators import shots as S
from scenecut.params import Ceiling, DecayNull, Fixed, SceneParams, Scenes
from scenecut.plans.detect import cuts_of, edges_of, segments_of, shots_of
from scenecut.sources import reels

change = replace
PLANTED = SceneParams(mode="dense", min_frames=1, fps=1.0, tolerance_s=3.0, min_shots=2)
TALK = SceneParams(mode="dense", min_frames=1, fps=2.5, tolerance_s=30.0)
COLUMNS = ("true_n", "found_n", "correct", "recall", "precision", "f1")


def _pooled(found: DataFrame, truth: DataFrame, p: SceneParams, **labels) -> DataFrame:
    t = E.boundary_scores(found, truth, p.tolerance_s * p.fps, p.window).where("film_id is null")
    return t.select(*[F.lit(v).alias(k) for k, v in labels.items()], *[F.round(c, 6).alias(c) if c in ("recall", "precision", "f1") else F.col(c) for c in COLUMNS])


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def _detected(shots: DataFrame, p: SceneParams) -> DataFrame:
    return E.starts_of(N.scenes_of(cuts_of(shots, [p])), shots)


def _starts_all(shots: DataFrame, variants: list[SceneParams]) -> DataFrame:
    """(variant, film_id, start_frame): _detected() for each of variants. Films are shuffled once and cut by all of them, and the starts written, as scores read them twice."""
    leaves = cuts_of(shots, variants).where("cut_at is null").select("variant", "film_id", F.col("lo").alias("shot_no"))
    return N.settled(leaves.join(shots.select("film_id", "shot_no", F.col("a").alias("start_frame")), ["film_id", "shot_no"]).select("variant", "film_id", "start_frame"))


def _pooled_all(found: DataFrame, truth: DataFrame, p: SceneParams, labels: list[dict]) -> DataFrame:
    """_pooled() for each variant of found(variant, film_id, start_frame), whose labels are those at its number, scored in one plan: a film of a variant is a film of its own."""
    n = len(labels)
    keyed = lambda t: t.withColumn("film_id", F.col("film_id") * n + F.col("variant")).drop("variant")
    wanted = truth.withColumn("variant", F.explode(F.sequence(F.lit(0), F.lit(n - 1))))
    t = E.boundary_scores(keyed(found), keyed(wanted), p.tolerance_s * p.fps, p.window, pooled=False)
    t = t.groupBy(F.pmod("film_id", F.lit(n)).alias("variant")).agg(*[F.sum(c).alias(c) for c in COLUMNS[:3]])
    q = E.ratios(F.col("correct"), F.col("true_n"), F.col("found_n"))
    named = [F.element_at(F.array(*[F.lit(x[k]) for x in labels]), F.col("variant").cast("int") + 1).alias(k) for k in labels[0]]
    return t.select(*named, *COLUMNS[:3], *[F.round(q[c], 6).alias(c) for c in COLUMNS[3:]])


def _reel(spark: SparkSession, d: str, name: str, p: SceneParams) -> tuple[DataFrame, DataFrame]:
    """Shots and truth, written once as several variants read them."""
    irregular, paced = name == "planted_irregular", name == "planted_paced"
    frames = reels.planted(spark, d, irregular=irregular, paced=paced) if name.startswith("planted") else reels.REELS[name](spark, d)
    return N.settled(shots_of(frames, p, "shot_key")), N.settled(reels.truth(frames))


def w1_slow_film(spark, d):
    """Dialogue: every film of the talk reel."""
    s, t = _reel(spark, d, "talk", TALK)
    return E.boundary_scores(_detected(s, TALK), t, 75.0).select("film_id", *[F.round(c, 6).alias(c) if c in ("recall", "precision", "f1") else F.col(c) for c in COLUMNS])


def w2_action_film(spark, d):
    s, t = _reel(spark, d, "planted", PLANTED)
    return E.boundary_scores(_detected(s, PLANTED), t, 3.0).select("film_id", *[F.round(c, 6).alias(c) if c in ("recall", "precision", "f1") else F.col(c) for c in COLUMNS])


def _whole_chain(frames: DataFrame, p: SceneParams) -> DataFrame:
    """What the scored table of the two films holds, a row a film and one for all: frames, shots, true, found and correct scenes, misses, false ones, ratios. Nothing but frames is given."""
    shots, truth = N.settled(shots_of(frames, p)), reels.truth(frames)
    sizes = shots.rollup("film_id").agg(F.sum("n_frames").alias("frames"), F.count("*").alias("shots")).withColumnRenamed("film_id", "_film")
    t = E.boundary_scores(_detected(shots, p), truth, p.tolerance_s * p.fps)
    t = t.join(F.broadcast(sizes) if shots.select("film_id").distinct().count() < 100_000 else sizes, F.col("film_id").eqNullSafe(F.col("_film")))
    return t.select("film_id", "frames", "shots", *COLUMNS[:3], "missed", "false", *[F.round(c, 6).alias(c) for c in COLUMNS[3:]])


#: Shots detected, those under ten frames absorbed, greedy key frames, the best of all their pairs. Thresholds lie between what neighbouring frames of these reels can reach inside a shot and across one.
TALK_DETECTED = SceneParams(mode="dense", rule=Fixed(0.4), keyframes="greedy", fps=2.5, tolerance_s=30.0)
PLANTED_DETECTED = SceneParams(mode="dense", rule=Fixed(0.75), keyframes="greedy", fps=1.0, tolerance_s=10.0, min_shots=2)


def w1_detected(spark, d):
    """Dialogue, from frames to scores with nothing given."""
    return _whole_chain(reels.talk(spark, d, apart=True), TALK_DETECTED)


def w2_detected(spark, d):
    """Four suppliers a film, so that shots are long enough to be kept."""
    return _whole_chain(reels.planted(spark, d, pixels=4, pooled=4, apart=True), PLANTED_DETECTED)


def w3_one_parameter_set(spark, d):
    """d = 20, both channels, the same stop rule for all reels; only the frame rate and tolerance differ, as they belong to the film."""
    rows = []
    for name, fps, tol in (("talk", 2.5, 30.0), ("planted", 1.0, 3.0), ("planted_irregular", 1.0, 3.0), ("planted_paced", 1.0, 3.0)):
        p = SceneParams(mode="dense", min_frames=1, fps=fps, tolerance_s=tol)
        s, t = _reel(spark, d, name, p)
        rows.append(_pooled(_detected(s, p), t, p, reel=name))
    return _union(rows)


def w3_prose(spark, d):
    """Whole documents as film, in the band of the graph: the complete one would grow with the square of a film."""
    p = SceneParams(min_frames=1, fps=2.5, tolerance_s=6.0, mode="band", eps=1e-3)
    s, t = _reel(spark, d, "prose", p)
    return _pooled(_detected(s, p), t, p, reel="prose")


def w4_scene_lists(spark, d):
    s, t = _reel(spark, d, "planted", PLANTED)
    return E.scene_hits(_detected(s, PLANTED), t, 3.0)


def _accidental(spark) -> tuple[DataFrame, DataFrame]:
    heavy = {(0, 1), (2, 3), (2, 4), (3, 4), (0, 4)}
    rows = ", ".join(f"(0L, {i}, {j}, {1.2 if (i, j) in heavy else 0.3}D)" for i in range(5) for j in range(i + 1, 5))
    edges = spark.sql(f"select * from values {rows} as e(film_id, i, j, w)")
    shots = spark.range(5).select(F.lit(0).cast("long").alias("film_id"), F.col("id").cast("int").alias("shot_no"), F.col("id").alias("a"), F.col("id").alias("b"))
    return edges, shots


def _cut_and_linked(cuts: DataFrame, links: DataFrame) -> DataFrame:
    named = lambda t, method: t.select(F.lit(method).alias("method"), "film_id", "scene_no", "first_shot", "last_shot")
    return named(N.scenes_of(cuts), "normalized cut").unionByName(named(links, "pair links"))


def accidental_link(spark) -> DataFrame:
    """Scenes {0,1} and {2,3,4} with one chance match (0,4): linking merges them, the cut does not."""
    edges, shots = _accidental(spark)
    return _cut_and_linked(N.recursive_cut_grouped(edges, shots, SceneParams()), B._linked(shots, edges.where("w >= 0.9").select("film_id", "i", "j")))


def w9_accidental_link(spark, d):
    """Every film of the planted reel, scene by scene: any two like shots, however far, hold all between, so chance matches merge scenes; the cut does not."""
    s = N.settled(shots_of(reels.planted(spark, d), PLANTED, "shot_key"))
    return _cut_and_linked(cuts_of(s, [PLANTED]), B.pair_link_scenes(s, 0.9))


def w10_channels(spark, d):
    rows = []
    for name in ("planted", "planted_paced"):
        s, t = _reel(spark, d, name, PLANTED)
        kinds = (("both", ("colour", "activity"), (1.0, 1.0)), ("colour", ("colour",), (1.0,)), ("activity", ("activity",), (1.0,)), ("with length", ("colour", "activity", "length"), (1.0, 1.0, 1.0)))
        found = _starts_all(s, [change(PLANTED, channels=ch, weights=wt) for _, ch, wt in kinds])
        rows.append(_pooled_all(found, t, PLANTED, [{"reel": name, "variant": label} for label, _, _ in kinds]))
    return _union(rows)


def w11_decay(spark, d):
    s, t = _reel(spark, d, "planted", PLANTED)
    variants = [("gauss", x) for x in (1.0, 5.0, 20.0, 50.0, 100.0)] + [("laplace", 20.0), ("linear", 20.0), ("none", 20.0)]
    return _pooled_all(_starts_all(s, [change(PLANTED, decay=k, d=x) for k, x in variants]), t, PLANTED, [{"kind": k, "d": x} for k, x in variants])


def w11_stop_rules(spark, d):
    s, t = _reel(spark, d, "planted", PLANTED)
    rules = [("structureless", PLANTED), ("structureless, self loops", change(PLANTED, self_loops=True)), ("ceiling 0.8", change(PLANTED, stop=Ceiling(0.8))), ("ceiling 0.9", change(PLANTED, stop=Ceiling(0.9))), ("decay null", change(PLANTED, stop=DecayNull())), ("25 scenes", change(PLANTED, stop=Scenes(25)))]
    return _pooled_all(_starts_all(s, [p for _, p in rules]), t, PLANTED, [{"rule": n} for n, _ in rules])


def w12_baselines(spark, d):
    """Every baseline over its thresholds and look-aheads, beside the cut with d swept as widely, on the two planted reels. Scores are pooled over all films:
    there is no split into films to tune on and films to report, and the prose reel is not in it."""
    rows = []
    for name in ("planted", "planted_irregular"):
        s, t = _reel(spark, d, name, PLANTED)
        cuts = {f"ncut d={x:g}": change(PLANTED, d=x) for x in (5.0, 20.0, 100.0)} | {"ncut colour": change(PLANTED, channels=("colour",), weights=(1.0,)), "linear decay cut": change(PLANTED, decay="linear")}
        rows.append(_pooled_all(_starts_all(s, list(cuts.values())), t, PLANTED, [{"reel": name, "method": k} for k in cuts]))
        start = lambda sc, s=s: E.starts_of(sc, s)
        found = [(f"links t={x:g} ahead={n}", start(B.overlapping_links(s, x, n))) for x in (0.5, 0.67, 0.9) for n in (2, 3, 5)]
        found += [(f"pair links t={x:g}", start(B.pair_link_scenes(s, x))) for x in (0.5, 0.9)]
        found += [("links luv", start(B.overlapping_links(s, 0.7, 3, "luv"))), ("tempo", start(B.tempo_edges(s))), ("two levels", start(B.grouped_scenes(s))), ("two levels, auto", start(B.grouped_scenes(s, auto=1.0))), ("transition graph", start(B.transition_graph_scenes(s)))]
        n = t.groupBy("film_id").agg(F.count("*").cast("int").alias("n"))
        found += [("every shot", start(B.every_shot(s))), ("random", start(B.random_scenes(s, n))), ("uniform", start(B.uniform_scenes(s, 25)))]
        rows.append(_pooled_all(_union([f.withColumn("variant", F.lit(k)) for k, (_, f) in enumerate(found)]), t, PLANTED, [{"reel": name, "method": label} for label, _ in found]))
    return _union(rows)


def w13_null_reels(spark, d):
    """Films without scenes: how many cuts the rules make."""
    rows = []
    for name, p, given in (("vectors", change(PLANTED, min_shots=1), "shot_key"), ("ticks", change(PLANTED, min_shots=1, min_frames=3, rule=Fixed(0.9)), None)):
        s = N.settled(shots_of(reels.REELS[name](spark, d), p, given))
        for label, q in (("structureless", p), ("decay null", change(p, stop=DecayNull()))):
            sc = N.scenes_of(segments_of(edges_of(s, q), s, q))
            n = sc.agg(F.count("*").alias("scenes"), F.count_distinct("film_id").alias("films"))
            rows.append(n.select(F.lit(name).alias("reel"), F.lit(label).alias("rule"), "films", "scenes").crossJoin(F.broadcast(s.agg(F.count("*").alias("shots")))))
    return _union(rows)


def w14_tolerance(spark, d):
    s, t = _reel(spark, d, "planted", PLANTED)
    found = N.settled(_detected(s, PLANTED))
    rows = []
    for window in ("either", "centred"):
        for first in (True, False):
            for tol in (0.0, 1.5, 3.0, 6.0):
                r = E.boundary_scores(found, t, tol, window, first).where("film_id is null")
                rows.append(r.select(F.lit(window).alias("window"), F.lit(first).alias("count_first"), F.lit(tol).alias("tolerance"), *COLUMNS))
    return _union(rows)


def w15_complexity(spark, d):
    """Splits scored for films of growing length: suppliers pooled."""
    rows = []
    for pooled in (1, 2, 4):
        s = N.settled(shots_of(reels.planted(spark, d, pooled=pooled), PLANTED, "shot_key"))
        e = edges_of(s, PLANTED)
        w = N.work_counters(segments_of(e, s, PLANTED), e)
        rows.append(w.select(F.lit(pooled).alias("pooled"), "film_id", "segments_scored", "splits_scored", "levels", "edges"))
    return _union(rows)


def w17_dense_and_band(spark, d):
    """The complete graph and the band over all suppliers: pairs and scores."""
    s, t = _reel(spark, d, "planted", PLANTED)
    rows = []
    for label, p in (("dense", PLANTED), ("band 1e-3", change(PLANTED, mode="band", eps=1e-3)), ("band 1e-9", change(PLANTED, mode="band", eps=1e-9))):
        n = G.affinity_graph(s, p).agg(F.count("*").alias("pairs"))
        rows.append(_pooled(_detected(s, p), t, p, mode=label).crossJoin(F.broadcast(n)))
    return _union(rows)


def w18_shot_detection(spark, d):
    rows = []
    for name in ("talk", "planted"):
        f = reels.REELS[name](spark, d)
        for x in (0.3, 0.7, 0.9):
            b = S.shot_boundary_scores(S.shots_from_column(f), S.detect_shots(f, Fixed(x)))
            rows.append(b.agg(F.sum("given").alias("given"), F.sum("found").alias("found"), F.sum("correct").alias("correct")).select(F.lit(name).alias("reel"), F.lit(x).alias("threshold"), "given", "found", "correct"))
    return _union(rows)


WORKLOADS = {f.__name__: f for f in (w1_slow_film, w1_detected, w2_action_film, w2_detected, w3_one_parameter_set, w3_prose, w4_scene_lists, w9_accidental_link, w10_channels, w11_decay, w11_stop_rules, w12_baselines, w13_null_reels, w14_tolerance, w15_complexity, w17_dense_and_band, w18_shot_detection)}
