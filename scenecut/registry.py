"""Named queries over whole tables, and for each that SQL can express its DuckDB twin."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from scenecut.functions import colour as C
from scenecut.functions.weights import timecode
from scenecut.operators import baselines as B
from scenecut.operators import browse as V
from scenecut.operators import graph as G
from scenecut.operators import measures as E
from scenecut.operators import ncut as N
from scenecut.operators import relational as R
from scenecut.operators import shots as S
from scenecut.params import Adaptive, Ceiling, DecayNull, Fixed, LocalMin, SceneParams, Scenes
from scenecut.plans import twins as T
from scenecut.plans import workloads as W
from scenecut.plans.detect import detect_scenes, edges_of, segments_of, shots_of
from scenecut.sources import reels
from scenecut.streaming import events as X

PLANTED = W.PLANTED
TALK = W.TALK
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def _query(sql: str | None = None, name: str | None = None):
    def keep(f):
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return keep


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    return detect_scenes(reels.planted(spark, sf_dir), PLANTED, "shot_key")


def _hist():
    return F.array_join("hist", ",").alias("hist")


_r = lambda c, n=None: F.round(F.col(c) if isinstance(c, str) else c, 6).alias(n or c)


def _shots(spark, sf_dir, **kw) -> DataFrame:
    return shots_of(reels.planted(spark, sf_dir), PLANTED, "shot_key")


def _scenes(spark, sf_dir, p=PLANTED) -> tuple[DataFrame, DataFrame, DataFrame]:
    shots = N.settled(_shots(spark, sf_dir))
    edges = edges_of(shots, p)
    return shots, edges, N.scenes_of(segments_of(edges, shots, p))


_P = [T.planted(), T.SIM, T.GIVEN, T.SHOTS]
_PE = [*_P, T.edges()]
_PX = [*_P, T.links(0.5, 3)]  # scenes by links, where a query needs scenes that SQL can make
_FOUND = "found as (select film_id, a as start_frame from scenes join shots on shots.film_id = scenes.film_id and shots.shot_no = scenes.first_shot)".replace("select film_id", "select scenes.film_id")
_ST = "st as (select film_id, shot_no, scene_no from scenes_n)"

# frames and colour

for _n, _f, _sql in (("talk", reels.talk, T.talk()), ("planted", reels.planted, T.planted()), ("tick", reels.ticks, T.ticks()), ("order", reels.orders, T.orders())):
    _query(T.query(_sql, select="select film_id, frame_no, round(t_sec, 6) as t_sec, n_px, array_to_string(hist, ',') as hist from frames"), f"{_n}_frames")(
        lambda spark, d, f=_f: f(spark, d).select("film_id", "frame_no", _r("t_sec"), "n_px", _hist())
    )


@_query()
def prose_frames(spark, d):
    return reels.prose(spark, d).select("film_id", "frame_no", _r("t_sec"), "n_px", _hist(), "shot_key", "scene_key")


@_query()
def markup_frames(spark, d):
    return reels.markup(spark, d).select("film_id", "frame_no", "n_px", _hist())


_RGB = """rgb as (
select film_id, frame_no, px_no, [cast(greatest(0, least(255, floor((e[3 * px_no + c] :: double + 0.5) * 255 + 0.5))) as int) for c in range(1, 4)] as p from (
    select label as film_id, row_number() over (partition by label order by vec_id) - 1 as frame_no, unnest(generate_series(0, 20)) as px_no, embedding as e from embeddings)
), unit as (select film_id, frame_no, px_no, p[1] / 255.0::double as r, p[2] / 255.0::double as g, p[3] / 255.0::double as b from rgb
), hsv as (
select *, case when mx = mn then 0 when mx = r and g < b then 60 * ((g - b) / (mx - mn) + 6) when mx = r then 60 * ((g - b) / (mx - mn)) when mx = g then 60 * ((b - r) / (mx - mn) + 2) else 60 * ((r - g) / (mx - mn) + 4) end as h,
    case when mx = 0 then 0 else (mx - mn) / mx end as s, mx as v from (select *, greatest(r, g, b) as mx, least(r, g, b) as mn from unit)
), bins as (select film_id, frame_no, px_no, cast(least(floor(h / 360 * 8), 7) as int) as h, cast(least(floor(s * 4), 3) as int) as s, cast(least(floor(v * 4), 3) as int) as v from hsv)"""


@_query(T.query(_RGB, select="select film_id, frame_no, px_no, round(h, 6) as h, round(s, 6) as s, round(v, 6) as v from hsv"))
def vector_hsv(spark, d):
    px = reels.vector_pixels(spark, d).withColumn("c", C.rgb_to_hsv(F.col("r"), F.col("g"), F.col("b")))
    return px.select("film_id", "frame_no", "px_no", _r(F.col("c.h"), "h"), _r(F.col("c.s"), "s"), _r(F.col("c.v"), "v"))


@_query(T.query(_RGB, select="select film_id, frame_no, count(*) as n_px, concat_ws(',', " + ", ".join(f"count(*) filter (where {c})" for c in T.SLOTS) + ") as hist from bins group by all"))
def vector_histograms(spark, d):
    return reels.vectors(spark, d).select("film_id", "frame_no", "n_px", _hist())


@_query(T.query(_RGB, select="select film_id, frame_no, h * 16 + s * 4 + v as slot, count(*) as n from bins group by all"))
def joint_histograms(spark, d):
    px = reels.vector_pixels(spark, d).withColumn("bin", C.hsv_bins(C.rgb_to_hsv(F.col("r"), F.col("g"), F.col("b")))).select("film_id", "frame_no", "bin.*")
    return C.frame_histograms(px, layout="joint").select("film_id", "frame_no", F.posexplode("hist").alias("slot", "n")).where("n > 0")


_LUV = """lin as (select film_id, frame_no, px_no, [case when x <= 0.04045 then x / 12.92 else pow((x + 0.055) / 1.055, 2.4) end for x in [r, g, b]] as c from unit
), xyz as (select film_id, frame_no, px_no, 0.4124564::double * c[1] + 0.3575761::double * c[2] + 0.1804375::double * c[3] as x, 0.2126729::double * c[1] + 0.7151522::double * c[2] + 0.0721750::double * c[3] as y, 0.0193339::double * c[1] + 0.1191920::double * c[2] + 0.9503041::double * c[3] as z from lin
), luv as (select film_id, frame_no, px_no, case when y > pow(6.0::double / 29, 3) then 116 * cbrt(y) - 16 else pow(29.0::double / 3, 3) * y end as l, x, y, x + 15 * y + 3 * z as den from xyz)"""


@_query(T.query(_RGB, _LUV, select="""select film_id, frame_no, px_no, round(l, 4) as l, round(13 * l * (case when den = 0 then 0 else 4 * x / den - 0.19783000664283681::double end), 4) + 0.0 as u,
    round(13 * l * (case when den = 0 then 0 else 9 * y / den - 0.46831999493879100::double end), 4) + 0.0 as v from luv"""))
def vector_luv(spark, d):
    px = reels.vector_pixels(spark, d).withColumn("c", C.rgb_to_luv(F.col("r"), F.col("g"), F.col("b")))
    return px.select("film_id", "frame_no", "px_no", *[(F.round(f"c.{k}", 4) + 0.0).alias(k) for k in "luv"])


@_query(T.query(_RGB, select="select film_id, frame_no, px_no % 3 as region, count(*) as n_px, concat_ws(',', " + ", ".join(f"count(*) filter (where {c})" for c in T.SLOTS) + ") as hist from bins group by all"))
def region_histograms(spark, d):
    px = reels.vector_pixels(spark, d).withColumn("bin", C.hsv_bins(C.rgb_to_hsv(F.col("r"), F.col("g"), F.col("b")))).select("film_id", "frame_no", "px_no", "bin.*")
    return C.region_histograms(px, F.col("px_no") % 3).select("film_id", "frame_no", F.col("region").cast("long").alias("region"), "n_px", _hist())


@_query(T.query(T.talk(), select="select film_id, frame_no, k as slot, round(hist[k + 1] / (3.0 * n_px), 6) as share from frames, range(16) as r(k)"))
def normalised_histograms(spark, d):
    return reels.talk(spark, d).select("film_id", "frame_no", F.posexplode(C.normalise(F.col("hist"), F.col("n_px"))).alias("slot", "x")).select("film_id", "frame_no", F.col("slot").cast("long").alias("slot"), _r("x", "share"))


@_query(T.query(T.ticks(), T.SIM, select="select film_id, frame_no, round(sim_prev, 6) as sim_prev from sims"))
def frame_overlap(spark, d):
    return S.consecutive_overlap(reels.ticks(spark, d)).select("film_id", "frame_no", _r("sim_prev"))


@_query(ORACLES["frame_overlap"])
def frame_overlap_chunked(spark, d):
    return S.consecutive_overlap_chunked(reels.ticks(spark, d), 20).select("film_id", "frame_no", _r("sim_prev"))


@_query(T.query(T.talk(), T.SIM, select="""
select film_id, frame_no, round((""" + " + ".join(f"abs(ph[{k}] * n_px - hist[{k}] * pn)" for k in range(1, 17)) + """) / cast(3 * pn * n_px as double), 6) as l1,
round(""" + " + ".join(f"case when ph[{k}] + hist[{k}] = 0 then 0.0 else pow(ph[{k}] / (3.0::double * pn) - hist[{k}] / (3.0::double * n_px), 2) / (ph[{k}] / (3.0::double * pn) + hist[{k}] / (3.0::double * n_px)) end" for k in range(1, 17)) + """, 6) as chi2,
round((""" + " + ".join(f"ph[{k}] * hist[{k}]" for k in range(1, 17)) + ") / (sqrt(" + " + ".join(f"ph[{k}] * ph[{k}]" for k in range(1, 17)) + ") * sqrt(" + " + ".join(f"hist[{k}] * hist[{k}]" for k in range(1, 17)) + ")), 6) as cosine from sims where ph is not null"))
def hist_metrics(spark, d):
    w = S._film()
    f = reels.talk(spark, d).select("film_id", "frame_no", "hist", "n_px", F.lag("hist").over(w).alias("ph"), F.lag("n_px").over(w).alias("pn")).where("ph is not null")
    a = (F.col("ph"), F.col("pn"), F.col("hist"), F.col("n_px"))
    return f.select("film_id", "frame_no", _r(C.hist_l1(*a), "l1"), _r(C.hist_chi2(*a), "chi2"), _r(C.hist_cosine(a[0], a[2]), "cosine"))


# shots

_RULES = {
    "shots_fixed": (Fixed(0.9), "sim_prev < 0.9"),
    "shots_adaptive": (Adaptive(2.0), "sim_prev < mean - 2.0 * sd"),
    "shots_adaptive_span": (Adaptive(1.5, 10), "sim_prev < mean - 1.5 * sd"),
    "shots_localmin": (LocalMin(5, 0.95), "sim_prev < 0.95 and sim_prev <= least and (before is null or before > sim_prev)"),
}


def _rule_sql(opens: str, span: str) -> str:
    w = f"(partition by film_id{span})"
    near = "(partition by film_id order by frame_no rows between 5 preceding and {})"
    more = f"more as (select *, avg(sim_prev) over {w} as mean, stddev_pop(sim_prev) over {w} as sd, min(sim_prev) over {near.format('5 following')} as least, min(sim_prev) over {near.format('1 preceding')} as before from sims)"
    mark = T.marked(opens).replace("from sims", "from more")
    return T.query(T.ticks(), T.SIM, more, mark, select="select film_id, shot_no, min(frame_no) as a, max(frame_no) as b, (min(frame_no) + max(frame_no)) // 2 as m, count(*) as n_frames from marked group by all")


for _n, (_rule, _sql) in _RULES.items():
    _query(_rule_sql(_sql, " order by frame_no rows between 10 preceding and 10 following" if "span" in _n else ""), _n)(lambda spark, d, r=_rule: S.shot_table(S.detect_shots(reels.ticks(spark, d), r)))

@_query(T.query(T.ticks(), T.SIM, T.marked("sim_prev < 0.9", "marked0"), T.absorbed(10), recursive=True, select="select film_id, shot_no, min(frame_no) as a, max(frame_no) as b, count(*) as n_frames from marked group by all"))
def shots_absorbed(spark, d):
    return S.shot_table(S.absorb_short(S.detect_shots(reels.ticks(spark, d), Fixed(0.9)), 10)).drop("m")


@_query(T.query(*_P, select="select film_id, shot_no, a, b, m, n_frames from bounds"))
def shot_table(spark, d):
    return S.shot_table(S.shots_from_column(reels.planted(spark, d)))


_MARK = [T.planted(), T.SIM, T.GIVEN, "ends as (select *, min(frame_no) over w as a, max(frame_no) over w as b from marked window w as (partition by film_id, shot_no))"]
for _how, _cond in (("middle", "frame_no = (a + b) // 2"), ("ends", "frame_no in (a, b, (a + b) // 2)"), ("stride", "(frame_no - a) % 4 = 0")):
    _query(T.query(*_MARK, select=f"select film_id, shot_no, frame_no, array_to_string(hist, ',') as hist from ends where {_cond}"), f"keyframes_{_how}")(
        lambda spark, d, how=_how: S.key_frames(S.shots_from_column(reels.planted(spark, d)), how, stride=4).select("film_id", "shot_no", F.explode("keyframes").alias("k")).select("film_id", "shot_no", "k.frame_no", F.array_join("k.hist", ",").alias("hist"))
    )


@_query(T.query(T.talk(), T.SIM, T.GIVEN, T.greedy(0.85), select="select film_id, shot_no, cast(len(chosen) as int) as n, array_to_string(list_sort([c.f for c in chosen]), ',') as frames from picked", recursive=True))
def keyframes_greedy(spark, d):
    k = S.key_frames(S.shots_from_column(reels.talk(spark, d)), "greedy", 0.85)
    return k.select("film_id", "shot_no", F.size("keyframes").alias("n"), F.array_join(F.transform("keyframes", lambda x: x["frame_no"]), ",").alias("frames"))


@_query(T.query(*_P, select="select film_id, shot_no, round(activity, 6) as activity from act"))
def shot_activity(spark, d):
    return S.shot_activity(S.shots_from_column(reels.planted(spark, d))).select("film_id", "shot_no", _r("activity"))


@_query(T.query(*_P, select="select film_id, shot_no, round(activity_frames, 6) as activity from act"))
def shot_activity_frames_norm(spark, d):
    return S.shot_activity(S.shots_from_column(reels.planted(spark, d)), "frames").select("film_id", "shot_no", _r("activity"))


@_query(T.query(*_P, select="select film_id, round(sigma, 6) as sigma, n_shots from sigma"))
def film_sigma(spark, d):
    return S.film_sigma(_shots(spark, d)).select("film_id", _r("sigma"), "n_shots")


@_query(T.query(*_P, select="select film_id, round(avg(activity), 6) as mean_activity, round(avg(n_frames), 6) as mean_frames, round(median(n_frames), 6) as median_frames, count(*) as n_shots from shots group by film_id"))
def pace_summary(spark, d):
    return S.pace_summary(_shots(spark, d)).select("film_id", "n_shots", _r("mean_activity"), _r("mean_frames"), _r("median_frames"))


@_query(T.query(T.planted(), T.SIM, T.GIVEN, """g as (select film_id, min(frame_no) as s from marked group by film_id, shot_no), f as (select film_id, frame_no as s from sims where sim_prev is null or sim_prev < 0.3)""", select="""
select film_id, count(g.s) as given, count(f.s) as found, count(case when g.s is not null and f.s is not null then 1 end) as correct from g full join f using (film_id, s) group by film_id"""))
def shot_boundaries(spark, d):
    f = reels.planted(spark, d)
    return S.shot_boundary_scores(S.shots_from_column(f), S.detect_shots(f, Fixed(0.3)))


# affinity and graph


@_query(T.query(*_PE, select="select film_id, i, j, delta, round(decay, 6) as decay, round(colour, 6) as colour, round(activity, 6) as activity, round(length, 6) as length, round(content, 6) as content, round(decay * content, 6) as w from report"))
def pair_report(spark, d):
    return G.pair_report(_shots(spark, d), PLANTED).select("film_id", "i", "j", "delta", *[_r(c) for c in ("decay", "colour", "activity", "length", "content", "w")])


def _edges_sql(kind="gauss", weights=(1.0, 1.0), where="true") -> str:
    return T.query(*_P, T.edges(kind, 20.0, weights), select=f"select film_id, i, j, round(w, 6) as w from edges where {where}")


for _n, _kw, _sql in (
    ("graph_dense", {}, _edges_sql()),
    ("graph_linear", {"decay": "linear"}, _edges_sql(kind="linear")),
    ("graph_laplace", {"decay": "laplace"}, _edges_sql(kind="laplace")),
    ("graph_no_decay", {"decay": "none"}, _edges_sql(kind="none")),
    ("colour_affinity", {"decay": "none", "channels": ("colour",), "weights": (1.0,)}, _edges_sql(kind="none", weights=(1.0, 0.0))),
    ("activity_affinity", {"decay": "none", "channels": ("activity",), "weights": (1.0,)}, _edges_sql(kind="none", weights=(0.0, 1.0))),
    ("graph_weighted", {"weights": (0.7, 0.3)}, _edges_sql(weights=(0.7, 0.3))),
    ("graph_extra_channel", {"extra": (("n_frames", 0.5),)}, _edges_sql(weights=(1.0, 1.0, 0.5))),
):
    _query(_sql, _n)(lambda spark, d, kw=_kw: G.affinity_graph(_shots(spark, d), W.change(PLANTED, **kw)).select("film_id", "i", "j", _r("w")))


@_query(T.query(*_PE, select="select film_id, i, j, round(w, 6) as w from report join sigma using (film_id), lateral (select decay * content as w) where delta <= sigma * sqrt(20.0::double * ln(2 / 0.001::double))"))
def graph_band(spark, d):
    return G.affinity_graph(_shots(spark, d), W.change(PLANTED, mode="band", eps=1e-3)).select("film_id", "i", "j", _r("w"))


@_query(T.query(*_PE, select="""select film_id, count(*) as pairs_dense, count(case when delta <= sigma * sqrt(20.0::double * ln(2 / 0.001::double)) then 1 end) as pairs_band,
round(sum(case when delta > sigma * sqrt(20.0::double * ln(2 / 0.001::double)) then decay * content else 0 end), 6) as dropped, round(0.001 * count(case when delta > sigma * sqrt(20.0::double * ln(2 / 0.001::double)) then 1 end), 6) as bound from report join sigma using (film_id) group by film_id"""))
def band_loss(spark, d):
    s = _shots(spark, d)
    t = G.band_loss(G.affinity_graph(s, PLANTED), G.affinity_graph(s, W.change(PLANTED, mode="band", eps=1e-3)), 1e-3)
    return t.select("film_id", "pairs_dense", "pairs_band", (F.round("dropped", 6) + 0.0).alias("dropped"), _r("bound"))


_TP = [T.talk(), T.SIM, T.GIVEN, T.SHOTS, T.edges()]


@_query(T.query(*_TP, select="select film_id, i, j, round(decay, 6) as decay, round(colour, 6) as colour, round(activity, 6) as activity, round(decay * content, 6) as w from report"))
def pair_report_talk(spark, d):
    return G.pair_report(shots_of(reels.talk(spark, d), TALK, "shot_key"), TALK).select("film_id", "i", "j", *[_r(c) for c in ("decay", "colour", "activity", "w")])


_SETS = "keys as (select film_id, shot_no, hist, n_px from (select *, min(frame_no) over v as a, max(frame_no) over v as b from marked window v as (partition by film_id, shot_no)) where frame_no in (a, b, (a + b) // 2))"
_COLOUR_SETS = f"select x.film_id, x.shot_no as i, y.shot_no as j, round({{}}({T.overlap('x.hist', 'x.n_px', 'y.hist', 'y.n_px')}), 6) as colour from keys x join keys y on x.film_id = y.film_id and x.shot_no < y.shot_no group by all"


@_query(T.query(T.talk(), T.SIM, T.GIVEN, _SETS, select=_COLOUR_SETS.format("max")))
def colour_affinity_sets(spark, d):
    """The best of all pairs of two shots' key frames, three each."""
    p = W.change(TALK, keyframes="ends", pair_rule="max")
    return G.pair_report(shots_of(reels.talk(spark, d), p, "shot_key"), p).select("film_id", "i", "j", _r("colour"))


@_query(T.query(T.talk(), T.SIM, T.GIVEN, _SETS, select=_COLOUR_SETS.format("avg")))
def colour_affinity_mean(spark, d):
    p = W.change(TALK, keyframes="ends", pair_rule="mean")
    return G.pair_report(shots_of(reels.talk(spark, d), p, "shot_key"), p).select("film_id", "i", "j", _r("colour"))


@_query(T.query(*_TP, select="select d, film_id, i, j, round(exp(-(delta / sigma) * (delta / sigma) / d), 6) as weight from report join sigma using (film_id), (values (1.0::double), (5.0), (20.0), (50.0)) v(d)"))
def decay_curve(spark, d):
    pairs = G.candidate_pairs(shots_of(reels.talk(spark, d), TALK, "shot_key"), TALK).select("film_id", F.col("x.shot_no").alias("i"), F.col("y.shot_no").alias("j"), (F.col("y.m") - F.col("x.m")).alias("delta"), "sigma")
    c = G.decay_curve(pairs.select("delta", "sigma").distinct())
    return pairs.join(c, ["delta", "sigma"]).select("d", "film_id", "i", "j", _r("weight"))


@_query(T.query(*_PE, select="select film_id, shot_no, round(sum(w), 6) as degree from (select film_id, i as shot_no, w from edges union all select film_id, j, w from edges) group by all"))
def degrees(spark, d):
    return G.degrees(G.affinity_graph(_shots(spark, d), PLANTED)).select("film_id", "shot_no", _r("degree"))


@_query(T.query(*_TP, select="select film_id, i, j, cast(255 - floor(w / max(w) over (partition by film_id) * 255) as int) as intensity from edges"))
def matrix_image(spark, d):
    return G.matrix_image(G.affinity_graph(shots_of(reels.talk(spark, d), TALK, "shot_key"), TALK))


_TRUE_SHOTS = """sts as (select film_id, shot_no, cast(sum(n) over (partition by film_id order by shot_no) as int) as scene_no from (
    select s.film_id, s.shot_no, case when t.start_frame is null then 0 else 1 end as n from shots s left join truth t on t.film_id = s.film_id and t.start_frame = s.a))"""


def _true_shots(truth: DataFrame, shots: DataFrame) -> DataFrame:
    starts = truth.select("film_id", F.col("start_frame").alias("a"), "scene_no").join(shots.select("film_id", "shot_no", "a"), ["film_id", "a"]).select("film_id", "scene_no", F.col("shot_no").alias("first_shot"))
    return V.shot_scenes(starts, shots)


@_query(T.query(*_TP, T.TRUTH, _TRUE_SHOTS, select="""
select film_id, 'weight' as layer, i, j, cast(255 - floor(w / max(w) over (partition by film_id) * 255) as int) as intensity from edges
union all select film_id, 'truth', shot_no, shot_no, null from (select film_id, min(shot_no) as shot_no from sts group by film_id, scene_no)
union all select film_id, 'found', shot_no, shot_no, null from shots where shot_no % 5 = 0"""))
def matrix_overlay(spark, d):
    f = reels.talk(spark, d)
    s = shots_of(f, TALK, "shot_key")
    starts = _true_shots(reels.truth(f), s).groupBy("film_id", "scene_no").agg(F.min("shot_no").alias("shot_no"))
    return G.matrix_overlay(G.affinity_graph(s, TALK), starts, B.every_shot(s).where("first_shot % 5 = 0").select("film_id", F.col("first_shot").alias("shot_no")))


@_query(T.query(*_TP, T.TRUTH, _TRUE_SHOTS, T.tree(), T.LEAVES, recursive=True, select="""
select film_id, 'weight' as layer, i, j, cast(255 - floor(w / max(w) over (partition by film_id) * 255) as int) as intensity from edges
union all select film_id, 'truth', shot_no, shot_no, null from (select film_id, min(shot_no) as shot_no from sts group by film_id, scene_no)
union all select film_id, 'found', first_shot, first_shot, null from scenes"""))
def matrix_overlay_detected(spark, d):
    """matrix_overlay() with the scenes that the cut finds; the 'found' layer of the other one is what its SQL twin can make."""
    f = reels.talk(spark, d)
    s = N.settled(shots_of(f, TALK, "shot_key"))
    edges = N.settled(G.affinity_graph(s, TALK))
    starts = _true_shots(reels.truth(f), s).groupBy("film_id", "scene_no").agg(F.min("shot_no").alias("shot_no"))
    return G.matrix_overlay(edges, starts, N.scenes_of(segments_of(edges, s, TALK)).select("film_id", F.col("first_shot").alias("shot_no")))


@_query(T.query(*_PE, T.TRUTH, _TRUE_SHOTS, select="""select e.film_id, round(avg(case when a.scene_no = b.scene_no then w end), 6) as within, round(avg(case when a.scene_no <> b.scene_no then w end), 6) as across
from edges e join sts a on a.film_id = e.film_id and a.shot_no = e.i join sts b on b.film_id = e.film_id and b.shot_no = e.j group by e.film_id"""))
def block_contrast(spark, d):
    f, s = reels.planted(spark, d), _shots(spark, d)
    return G.block_contrast(G.affinity_graph(s, PLANTED), _true_shots(reels.truth(f), s)).select("film_id", _r("within"), _r("across"))


# normalized cuts

_CURVE = "select film_id, lo, hi, k, round(cut, 6) + 0.0 as cut, round(assoc_l, 6) as assoc_l, round(assoc_r, 6) as assoc_r, round(score, 6) + 0.0 as score from curve"


def _curve(spark, d, **kw) -> DataFrame:
    s = _shots(spark, d)
    return N.split_curve(G.affinity_graph(s, PLANTED), s, N.root_segments(s), **kw)


for _n, _kw, _sql in (
    ("split_curve", {}, {}),
    ("mincut_curve", {"criterion": "mincut"}, {"criterion": "mincut"}),
    ("avgcut_curve", {"criterion": "avgcut"}, {"criterion": "avgcut"}),
    ("minmax_curve", {"criterion": "minmax"}, {"criterion": "minmax"}),
    ("self_loop_curve", {"self_loops": True}, {"loop": 2.0}),
    ("film_scope_curve", {"scope": "film"}, {"scope": "film"}),
):
    _query(T.query(*_PE, T.curve(T.ROOT, **_sql), select=_CURVE), _n)(
        lambda spark, d, kw=_kw: _curve(spark, d, **kw).select("film_id", "lo", "hi", "k", (F.round("cut", 6) + 0.0).alias("cut"), _r("assoc_l"), _r("assoc_r"), (F.round("score", 6) + 0.0).alias("score"))
    )


@_query(T.query(*_PE, T.curve(T.ROOT), select="select film_id, lo, hi, b.k as k, round(b.s, 6) as score from curve_best"))
def best_split(spark, d):
    return N.best_split(_curve(spark, d)).select("film_id", "lo", "hi", "k", _r("score"))


_HALVES = "select film_id, lo, cast(b.k as int) as hi, 1 as depth from curve_best where b.s < 1 union all select film_id, cast(b.k + 1 as int), hi, 1 from curve_best where b.s < 1"


@_query(T.query(*_PE, T.curve(T.ROOT), T.curve(_HALVES, "second"), select="select film_id, lo, hi, depth, b.k as cut_at, round(b.s, 6) as ncut from curve_best where b.s < 1 union all select film_id, lo, hi, depth, b.k, round(b.s, 6) from second_best where b.s < 1"))
def bisect_two_levels(spark, d):
    s = _shots(spark, d)
    seg = N.recursive_cut(G.affinity_graph(s, PLANTED), s, W.change(PLANTED, min_shots=1, max_depth=2))
    return seg.where("cut_at is not null").select("film_id", "lo", "hi", "depth", "cut_at", _r("ncut"))


_TREE = T.tree(min_shots=2)
_CUT = [*_PE, _TREE, T.LEAVES]
_SCENES = "select film_id, scene_no, first_shot, last_shot from scenes"
for _n, _stop, _sql in (
    ("scenes_structureless", PLANTED.stop, _TREE), ("scenes_ceiling", Ceiling(0.8), T.tree("b.s < 0.8", 2)), ("scenes_k", Scenes(25), T.best_first(25, 2)), ("scenes_decay_null", DecayNull(), T.tree("b.s < b.n", 2)),
):
    _query(T.query(*_PE, _sql, T.LEAVES, select=_SCENES, recursive=True), _n)(lambda spark, d, stop=_stop: _scenes(spark, d, W.change(PLANTED, stop=stop))[2])


@_query(T.query(*_CUT, select=_SCENES, recursive=True))
def scenes_by_levels(spark, d):
    s = N.settled(_shots(spark, d))
    return N.scenes_of(N.recursive_cut(G.affinity_graph(s, PLANTED), s, PLANTED))


@_query(T.query(*_CUT, recursive=True, select="""select s.film_id, s.lo, s.hi, s.depth, round(s.ncut, 6) as ncut, s.cut_at, t.plo as parent_lo, t.phi as parent_hi
from tree_seg s join tree t on t.film_id = s.film_id and t.lo = s.lo and t.hi = s.hi where s.cut_at is not null"""))
def scene_cut_tree(spark, d):
    s = _shots(spark, d)
    return N.cut_tree(segments_of(edges_of(s, PLANTED), s, PLANTED, "grouped")).withColumn("ncut", F.round("ncut", 6))


@_query()
def spectral_scenes(spark, d):
    s = _shots(spark, d)
    return N.spectral_cut(G.affinity_graph(s, PLANTED), s).select("film_id", "shot_no", "side", _r("score"))


@_query()
def dp_scenes(spark, d):
    s = _shots(spark, d)
    return N.dp_partition(G.affinity_graph(s, PLANTED), s, 25)


_VECTORS = [_RGB, "frames as (select film_id, frame_no, frame_no / 1.0::double as t_sec, count(*) as n_px, [" + ", ".join(f"count(*) filter (where {c})" for c in T.SLOTS) + "] as hist, cast(frame_no // 10 as varchar) as shot_key, null::varchar as scene_key from bins group by all)"]


_FREE = (*_VECTORS, T.SIM, T.GIVEN, T.SHOTS, T.edges(), """n as (select film_id, count(*) as n from shots group by film_id
), masks as (select film_id, n, unnest(generate_series(2, (1::bigint << n) - 2, 2)) as mask from n where n > 1
), sums as (
select k.film_id, n, mask, sum(case when (mask >> i) & 1 <> (mask >> j) & 1 then w else 0 end) as cut,
    sum(w * (2 - ((mask >> i) & 1) - ((mask >> j) & 1))) as l, sum(w * (((mask >> i) & 1) + ((mask >> j) & 1))) as r from masks k join edges e on e.film_id = k.film_id group by all
), best as (select film_id, n, min({'s': round(case when l > 0 then cut / l else 1 end + case when r > 0 then cut / r else 1 end, 12), 'm': mask}) as b from sums group by all)""")


def _free_sides(spark, d):
    s = shots_of(reels.vectors(spark, d), W.change(PLANTED, min_shots=1), "shot_key")
    return N.free_cut(G.affinity_graph(s, PLANTED), s)


@_query(T.query(*_FREE, select="select film_id, xor((1::bigint << n) - 1, b.m) as side, round(b.s, 6) as score from best"))
def exhaustive_cut(spark, d):
    """side is a BIGINT, whose 63 bits name the shots of shot 0's side. Where that side has a shot after the 63rd no BIGINT names it: side is null there, and exhaustive_cut_sides has it."""
    named = F.bit_or(F.when(F.col("side") == 0, F.expr("shiftleft(1L, shot_no)")))
    last = F.max(F.when(F.col("side") == 0, F.col("shot_no")))
    return _free_sides(spark, d).groupBy("film_id", "score").agg(F.when(last < 63, named).alias("side")).select("film_id", "side", _r("score"))


@_query(T.query(*_FREE, select="select film_id, cast(shot as integer) as shot_no, cast((b.m >> shot) & 1 as integer) as side, round(b.s, 6) as score from (select *, unnest(generate_series(0, n - 1)) as shot from best)"))
def exhaustive_cut_sides(spark, d):
    """The cut of exhaustive_cut, a row for each shot: 0 on the side of shot 0, 1 on the other, for films of any length."""
    return _free_sides(spark, d).select("film_id", "shot_no", "side", _r("score"))


_WORK = """work as (select film_id, count(*) as segments_scored, cast(sum(hi - lo) as bigint) as splits_scored, max(depth) + 1 as levels, pow(2.0, max(hi)) - 1 as unconstrained,
    (select count(*) from edges e where e.film_id = t.film_id) as edges from tree t where lo < hi group by film_id)"""


@_query(T.query(*_CUT, _WORK, select="select * from work", recursive=True))
def work_counters(spark, d):
    s = _shots(spark, d)
    e = edges_of(s, PLANTED)
    return N.work_counters(segments_of(e, s, PLANTED), e)


# baselines


def _baseline(sql, name, f):
    _query(sql and T.query(*_P, sql, select="select film_id, scene_no, first_shot, last_shot from scenes"), name)(lambda spark, d: f(_shots(spark, d)))


_baseline(T.links(0.5, 3), "links_overlapping", lambda s: B.overlapping_links(s, 0.5, 3))
_baseline(T.links(0.9, None), "links_pairwise", lambda s: B.pair_link_scenes(s, 0.9))
_baseline(None, "links_luv", lambda s: B.overlapping_links(s, 0.5, 3, "luv"))
_baseline("tiles as (select *, ntile(25) over (partition by film_id order by shot_no) as scene_no from shots), scenes as (select film_id, scene_no, min(shot_no) as first_shot, max(shot_no) as last_shot from tiles group by all)", "uniform_scenes", lambda s: B.uniform_scenes(s, 25))
_baseline(None, "random_scenes", lambda s: B.random_scenes(s, s.groupBy("film_id").agg(F.lit(25).alias("n"))))
_baseline("scenes as (select film_id, cast(row_number() over (partition by film_id order by shot_no) as int) as scene_no, shot_no as first_shot, shot_no as last_shot from shots)", "every_shot", B.every_shot)
_baseline(None, "transition_graph", lambda s: B.transition_graph_scenes(s))
_baseline(None, "two_level_groups", lambda s: B.grouped_scenes(s))
_baseline(None, "two_level_groups_auto", lambda s: B.grouped_scenes(s, auto=1.0))

_TEMPO = """z as (
select film_id, shot_no, coalesce((activity - avg(activity) over f) / nullif(stddev_pop(activity) over f, 0), 0) - coalesce((n_frames - avg(n_frames) over f) / nullif(stddev_pop(n_frames) over f, 0), 0) as raw from shots window f as (partition by film_id)
), smooth as (select film_id, shot_no, (""" + " + ".join(f"coalesce({'lead' if o >= 0 else 'lag'}(raw, {abs(o)}) over o, 0) * exp(-{o * o} / 2.0::double)" for o in range(-2, 3)) + ") / (" + " + ".join(f"case when {'lead' if o >= 0 else 'lag'}(raw, {abs(o)}) over o is null then 0 else exp(-{o * o} / 2.0::double) end" for o in range(-2, 3)) + """) as tempo from z window o as (partition by film_id order by shot_no)
), slope as (select *, round(abs(tempo - lag(tempo) over (partition by film_id order by shot_no)), 12) as slope from smooth
), tempo as (select *, avg(slope) over f as mean, stddev_pop(slope) over f as sd, lag(slope) over o as p, lead(slope) over o as n from slope window f as (partition by film_id), o as (partition by film_id order by shot_no)), """ + T.scenes("slope > mean + sd and slope > coalesce(p, -1) and slope >= coalesce(n, -1)", "tempo")
_baseline(_TEMPO, "tempo_edges", lambda s: B.tempo_edges(s))

_NEXT = "nx as (select *, lead(kh) over o as yh, lead(kn) over o as yn, lead(activity) over o as ya from shots window o as (partition by film_id order by shot_no))"


@_query(T.query(*_P, _NEXT, f"sm as (select film_id, {T.overlap('kh', 'kn', 'yh', 'yn')} + case when activity + ya = 0 then 1 else 2 * least(activity, ya) / (activity + ya) end as s from nx where yh is not null)", select="""
select film_id, round(avg(s), 6) as mean, round(stddev_pop(s), 6) as spread, round(avg(s) - stddev_pop(s), 6) as group_t, round(avg(s) - 0.5 * stddev_pop(s), 6) as scene_t from sm group by film_id"""))
def auto_thresholds(spark, d):
    return B.auto_thresholds(_shots(spark, d)).select("film_id", _r("mean"), _r("spread"), _r("group_t"), _r("scene_t"))


@_query(T.query(_RGB, """rf as (select film_id, frame_no, px_no % 3 as region, count(*) as n_px, [""" + ", ".join(f"count(*) filter (where {c})" for c in T.SLOTS) + """] as hist from bins group by all
), rk as (select film_id, region, cast(frame_no // 10 as int) as shot_no, max_by({'n': n_px, 'h': hist}, -abs(frame_no % 10 - 4) * 1000 - frame_no % 10) as k from rf group by all
), shots as (select distinct film_id, shot_no from rk), links as (
select x.film_id, x.shot_no, max(y.shot_no) as far from rk x join rk y on x.film_id = y.film_id and x.region = y.region and y.shot_no > x.shot_no and y.shot_no <= x.shot_no + 3
where """ + T.overlap("x.k.h", "x.k.n", "y.k.h", "y.k.n") + """ >= 0.8 group by x.film_id, x.shot_no
), reached as (select s.film_id, s.shot_no, max(coalesce(far, s.shot_no)) over (partition by s.film_id order by s.shot_no rows between unbounded preceding and 1 preceding) as reach
from shots s left join links l on l.film_id = s.film_id and l.shot_no = s.shot_no), """ + T.scenes("reach < shot_no", "reached"), select="select * from scenes"))
def region_links(spark, d):
    px = reels.vector_pixels(spark, d).withColumn("bin", C.hsv_bins(C.rgb_to_hsv(F.col("r"), F.col("g"), F.col("b")))).select("film_id", "frame_no", "px_no", "bin.*")
    f = C.region_histograms(px, F.col("px_no") % 3, fps=1.0).withColumn("shot_no", F.floor(F.col("frame_no") / 10).cast("int"))
    mid = f.groupBy("film_id", "region", "shot_no").agg(F.max_by(F.struct("frame_no", "n_px", "hist"), -F.abs(F.col("frame_no") % 10 - 4)).alias("k"))
    return B.region_links(mid.select("film_id", "region", "shot_no", F.array("k").alias("keyframes")), 0.8, 3)


# measures: on scenes by links, which SQL can make too


def _linked(spark, d):
    s = _shots(spark, d)
    sc = B.overlapping_links(s, 0.5, 3)
    return s, sc, E.starts_of(sc, s), reels.truth(reels.planted(spark, d))


_M = [*_PX, T.TRUTH, _FOUND, T.matches(3)]
_COUNTS = "counts as (select film_id, (select count(*) from truth t where t.film_id = f.film_id) as true_n, (select count(*) from found x where x.film_id = f.film_id) as found_n, (select count(*) from matched m where m.film_id = f.film_id) as correct from (select distinct film_id from shots) f), alls as (select * from counts union all select null, sum(true_n), sum(found_n), sum(correct) from counts)"
_RATIO = "film_id, cast(true_n as bigint) as true_n, cast(found_n as bigint) as found_n, cast(correct as bigint) as correct, cast(true_n - correct as bigint) as missed, cast(found_n - correct as bigint) as false, round(correct / true_n, 6) as recall, round(correct / found_n, 6) as precision, round(2 * correct / (true_n + found_n), 6) as f1, round(5 * correct / (4 * true_n + found_n), 6) as f_beta"


@_query(T.query(*_M, _COUNTS, select=f"select {_RATIO} from alls", recursive=True))
def boundary_scores(spark, d):
    _, _, found, truth = _linked(spark, d)
    t = E.boundary_scores(found, truth, 3)
    return t.select("film_id", "true_n", "found_n", "correct", "missed", "false", *[F.when(F.col("correct") > 0, F.round(c, 6)).otherwise(0.0).alias(c) for c in ("recall", "precision", "f1", "f_beta")])


@_query(T.query(*_M, select="select t.film_id, t.scene_no, t.start_frame, t.title, m.truth_frame is not null as hit from truth t left join matched m on m.film_id = t.film_id and m.truth_frame = t.start_frame", recursive=True))
def scene_hits(spark, d):
    _, _, found, truth = _linked(spark, d)
    return E.scene_hits(found, truth, 3)


@_query(T.query(*_M, select="select t.film_id, t.scene_no, t.start_frame from truth t anti join matched m on m.film_id = t.film_id and m.truth_frame = t.start_frame", recursive=True))
def missed_scenes_anti(spark, d):
    _, _, found, truth = _linked(spark, d)
    return R.missed(truth, E.match_boundaries(found, truth, 3)).select("film_id", "scene_no", "start_frame")


@_query(T.query(*_PX, T.TRUTH, _FOUND, "b as (select film_id, start_frame, f.start_frame as f, t.start_frame as t from found f full join truth t using (film_id, start_frame))", select="""
select film_id, round(count(f) / count(t), 6) as ratio, round(count(case when t is null then 1 end) / count(t), 6) as splits, round(count(case when f is null then 1 end) / count(f), 6) as merges from b group by film_id"""))
def segmentation_balance(spark, d):
    _, _, found, truth = _linked(spark, d)
    return E.segmentation_balance(found, truth).select("film_id", _r("ratio"), _r("splits"), _r("merges"))


_SWEEP = (0, 3, 6, 12)


@_query(
    T.query(
        *_PX, T.TRUTH, _FOUND, *[T.matches(t).replace("tl as", f"tl{t} as").replace("fl as", f"fl{t} as").replace("walk as", f"walk{t} as").replace("from tl join fl", f"from tl{t} join fl{t}").replace("from walk", f"from walk{t}").replace("matched as", f"matched{t} as") for t in _SWEEP],
        select=" union all ".join(f"select {t}.0::double as tolerance, (select count(*) from truth) as true_n, (select count(*) from found) as found_n, (select count(*) from matched{t}) as correct" for t in _SWEEP), recursive=True,
    )
)
def tolerance_sweep(spark, d):
    _, _, found, truth = _linked(spark, d)
    return E.tolerance_sweep(found, truth, _SWEEP).select("tolerance", "true_n", "found_n", "correct")


@_query(T.query(*_M, """h as (select t.*, m.truth_frame is not null as hit from truth t left join matched m on m.film_id = t.film_id and m.truth_frame = t.start_frame
), ms as (select s.film_id, t.scene_no, round(avg(s.activity), 9) as activity from shots s asof join truth t on t.film_id = s.film_id and s.a >= t.start_frame group by all
), halves as (select h.hit, ntile(2) over (partition by film_id order by activity, scene_no) as half from h join ms using (film_id, scene_no))""", recursive=True, select="""
select case when half = 1 then 'calm' else 'lively' end as pace, count(*) as true_n, count(*) filter (where hit) as hit_n, round(count(*) filter (where hit) / count(*), 6) as recall from halves group by 1"""))
def pace_recall(spark, d):
    s, _, found, truth = _linked(spark, d)
    return E.pace_recall(E.scene_hits(found, truth, 3), s).select("pace", "true_n", "hit_n", _r("recall"))


@_query(T.query(*_PX, T.edges(), _ST, """e as (select edges.*, a.scene_no as si, b.scene_no as sj from edges join st a on a.film_id = edges.film_id and a.shot_no = i join st b on b.film_id = edges.film_id and b.shot_no = j
), by_scene as (select film_id, scene_no, sum(w) as assoc, sum(case when same then 0 else w end) as cut from (select film_id, si as scene_no, w, si = sj as same from e union all select film_id, sj, w, si = sj from e) group by all)""", select="""
select film_id, round(q, 6) as ncut_sum, round(within, 6) as within, round(across, 6) as across from (select film_id, sum(coalesce(cut / nullif(assoc, 0), 1)) as q from by_scene group by film_id)
join (select film_id, avg(case when si = sj then w end) as within, avg(case when si <> sj then w end) as across from e group by film_id) using (film_id)"""))
def partition_quality(spark, d):
    s, sc, _, _ = _linked(spark, d)
    return E.partition_quality(G.affinity_graph(s, PLANTED), V.shot_scenes(sc, s)).select("film_id", _r("ncut_sum"), _r("within"), _r("across"))


@_query(T.query(*_PX, _ST, T.TRUTH, _TRUE_SHOTS, "d as (select film_id, lead(f, 3) over o - f as df, lead(t, 3) over o - t as dt from (select st.film_id, st.shot_no, st.scene_no as f, sts.scene_no as t from st join sts on sts.film_id = st.film_id and sts.shot_no = st.shot_no) window o as (partition by film_id order by shot_no))", select="""
select film_id, round(count(*) filter (where df <> dt) / count(*), 6) as window_diff, round(count(*) filter (where (df = 0) <> (dt = 0)) / count(*), 6) as pk from d where df is not null group by film_id"""))
def window_diff(spark, d):
    s, sc, _, truth = _linked(spark, d)
    return E.window_diff(V.shot_scenes(sc, s), _true_shots(truth, s), 3).select("film_id", _r("window_diff"), _r("pk"))


@_query(T.query(T.planted(), T.SIM, T.GIVEN, """g as (select film_id, min(frame_no) as s from marked group by film_id, shot_no), f as (select film_id, frame_no as s from sims where sim_prev is null or sim_prev < 0.3),
n as (select film_id as film, count(g.s) as true_n, count(f.s) as found_n, count(case when g.s is not null and f.s is not null then 1 end) as correct from g full join f using (film_id, s) group by film_id)""", select="""
select film, round(correct / nullif(true_n, 0), 12) as recall, round(correct / nullif(found_n, 0), 12) as precision, round(2 * correct / (true_n + found_n), 12) as f1, true_n - correct as missed, found_n - correct as false from n"""))
def table1_arithmetic(spark, d):
    """The scored table's ratios for each film of the planted reel, whose shots are given and detected."""
    f = reels.planted(spark, d)
    t = S.shot_boundary_scores(S.shots_from_column(f), S.detect_shots(f, Fixed(0.3))).select(F.col("film_id").alias("film"), F.col("given").alias("true_n"), F.col("found").alias("found_n"), "correct")
    return _table1(t, 12)


def _table1(counts: DataFrame, places: int) -> DataFrame:
    q = E.ratios(F.col("correct"), F.col("true_n"), F.col("found_n"))
    return counts.select("film", *[F.round(q[k], places).alias(k) for k in ("recall", "precision", "f1")], (F.col("true_n") - F.col("correct")).alias("missed"), (F.col("found_n") - F.col("correct")).alias("false"))


# browsing

_TABLE = "tab as (select c.film_id, c.scene_no, first_shot, last_shot, p.a, q.b, p.a / 1.0::double as t_start, (q.b + 1) / 1.0::double as t_end from scenes c join shots p on p.film_id = c.film_id and p.shot_no = first_shot join shots q on q.film_id = c.film_id and q.shot_no = last_shot)"


@_query(T.query(*_PX, _TABLE, select="select * from tab"))
def scene_table(spark, d):
    s, sc, _, _ = _linked(spark, d)
    return V.scene_table(sc, s, 1.0)


@_query(T.query(*_PX, _TABLE, T.edges(), _ST, """dg as (select film_id, shot_no, round(sum(w), 9) as deg from (
    select e.film_id, unnest([i, j]) as shot_no, w from edges e join st a on a.film_id = e.film_id and a.shot_no = i join st b on b.film_id = e.film_id and b.shot_no = j where a.scene_no = b.scene_no) group by all
), pick as (select *, row_number() over (partition by film_id, scene_no order by coalesce(deg, 0) desc, shot_no) as r from st left join dg using (film_id, shot_no))""", select="""
select t.film_id, t.scene_no, 'scene ' || t.scene_no || ' at ' || printf('%02d:%02d:%02d', t.a // 3600, t.a % 3600 // 60, t.a % 60) as label, p.shot_no, s.m as frame_no from tab t join pick p on p.film_id = t.film_id and p.scene_no = t.scene_no and r = 1 join shots s on s.film_id = p.film_id and s.shot_no = p.shot_no"""))
def chapter_menu(spark, d):
    s, sc, _, _ = _linked(spark, d)
    return V.chapter_menu(sc, s, G.affinity_graph(s, PLANTED), 1.0)


@_query(T.query(*_PX, _TABLE, select="select * from tab where film_id = 3 and t_start <= 100 and t_end > 100"))
def scene_at(spark, d):
    s, sc, _, _ = _linked(spark, d)
    return V.scene_at(V.scene_table(sc, s, 1.0), 3, 100.0)


@_query(T.query(*_PX, _TABLE, select="select scene_no, printf('%02d:%02d:%02d', a // 3600, a % 3600 // 60, a % 60) as at, t_end - t_start as seconds from tab where film_id = 3"))
def skim(spark, d):
    s, sc, _, _ = _linked(spark, d)
    return V.skim(V.scene_table(sc, s, 1.0), 3)


_STRIP = "select st.film_id, st.shot_no, st.scene_no % 2 as found, sts.scene_no % 2 as truth from st join sts on sts.film_id = st.film_id and sts.shot_no = st.shot_no"


@_query(T.query(*_CUT, _ST, T.TRUTH, _TRUE_SHOTS, select=_STRIP, recursive=True))
def scene_strip_lively(spark, d):
    """Strips of the scenes that the cut finds and of the true ones."""
    s, _, sc = _scenes(spark, d)
    return V.scene_strip(V.shot_scenes(sc, s), _true_shots(reels.truth(reels.planted(spark, d)), s))


@_query(T.query(*_TP, T.tree(), T.LEAVES, _ST, T.TRUTH, _TRUE_SHOTS, select=_STRIP, recursive=True))
def scene_strip_calm(spark, d):
    f = reels.talk(spark, d)
    s = N.settled(shots_of(f, TALK, "shot_key"))
    return V.scene_strip(V.shot_scenes(N.scenes_of(segments_of(edges_of(s, TALK), s, TALK)), s), _true_shots(reels.truth(f), s))


@_query(T.query(*_TP, T.TRUTH, _TRUE_SHOTS, T.tree(), T.LEAVES, recursive=True, select="""select * from (
select film_id, 'weight' as layer, i, j, cast(255 - floor(w / max(w) over (partition by film_id) * 255) as int) as intensity from edges
union all select film_id, 'truth', shot_no, shot_no, null from (select film_id, min(shot_no) as shot_no from sts group by film_id, scene_no)
union all select film_id, 'found', first_shot, first_shot, null from scenes) where i between 5 and 20 and j between 5 and 20"""))
def matrix_overlay_zoom(spark, d):
    """Shots 5 to 20 of the overlay."""
    f = reels.talk(spark, d)
    s = N.settled(shots_of(f, TALK, "shot_key"))
    edges = N.settled(G.affinity_graph(s, TALK))
    starts = _true_shots(reels.truth(f), s).groupBy("film_id", "scene_no").agg(F.min("shot_no").alias("shot_no"))
    return G.matrix_overlay(edges, starts, N.scenes_of(segments_of(edges, s, TALK)).select("film_id", F.col("first_shot").alias("shot_no")), 5, 20)


@_query(T.query(*_PX, _ST, T.TRUTH, _TRUE_SHOTS, select="select st.film_id, st.shot_no, st.scene_no % 2 as found, sts.scene_no % 2 as truth from st join sts on sts.film_id = st.film_id and sts.shot_no = st.shot_no"))
def scene_strip(spark, d):
    s, sc, _, truth = _linked(spark, d)
    return V.scene_strip(V.shot_scenes(sc, s), _true_shots(truth, s))


@_query()
def merged_scenes(spark, d):
    s, e, sc = _scenes(spark, d)
    return V.merge_scenes(sc, s, e, 1.2)


@_query(T.query(*_PX, select="select film_id, cast(f as double) as seconds, f as frames, (select count(*) from shots s where s.film_id = x.film_id) as shots, (select count(*) from scenes c where c.film_id = x.film_id) as scenes from (select film_id, count(*) as f from frames group by film_id) x"))
def film_summary(spark, d):
    s, sc, _, _ = _linked(spark, d)
    return V.film_summary(reels.planted(spark, d), s, sc, 1.0)


# relational surroundings


@_query(T.query(*_PX, _ST, select="select st.film_id, st.scene_no, count(*) as shots, cast(sum(n_frames) as bigint) as frames from st join shots s on s.film_id = st.film_id and s.shot_no = st.shot_no group by rollup (st.film_id, st.scene_no)"))
def rollup_scenes(spark, d):
    s, sc, _, _ = _linked(spark, d)
    return R.rollup_scenes(V.shot_scenes(sc, s), s)


@_query(T.query(*_PE, T.curve(T.ROOT), select="select film_id, b.k as k, round(b.s, 6) as score from curve_best order by score, film_id, k limit 20"))
def topk_cuts(spark, d):
    return R.strongest_cuts(N.best_split(_curve(spark, d)), 20)


@_query(T.query(*_PX, _FOUND, select="select s.film_id, s.m as at, max(f.start_frame) as cut_at from shots s join found f on f.film_id = s.film_id and f.start_frame <= s.m group by all"))
def asof_cut(spark, d):
    s, _, found, _ = _linked(spark, d)
    return R.asof_cut(s.select("film_id", F.col("m").alias("at")), found)


@_query(T.query(*_P, T.TRUTH, select="select distinct film_id from shots where film_id in (select film_id from truth)"))
def films_semi(spark, d):
    f = reels.planted(spark, d)
    return R.films_with(_shots(spark, d), reels.truth(f))


for _n, _op in (("boundary_intersect", "intersect"), ("boundary_except", "except")):
    _query(T.query(*_PX, T.TRUTH, _FOUND, select=f"select film_id, start_frame from found {_op} select film_id, start_frame from truth"), _n)(
        lambda spark, d, op=_op: (lambda x: x[2].intersect(x[3].select("film_id", "start_frame")) if op == "intersect" else x[2].subtract(x[3].select("film_id", "start_frame")))(_linked(spark, d))
    )


@_query(T.query(*_PE, "bo as (select film_id, i as shot_no, j as other, round(w, 9) as w from edges union all select film_id, j, i, round(w, 9) from edges)", select="select film_id, shot_no, rank, other from (select *, row_number() over (partition by film_id, shot_no order by w desc, other) as rank from bo) where rank <= 3"))
def nearest_shots(spark, d):
    return R.nearest_shots(G.affinity_graph(_shots(spark, d), PLANTED), 3).select("film_id", "shot_no", "rank", "other")


@_query("select cast(regexp_extract(props, '\"k\": *(\\d+)', 1) as int) as k, count(*) as n, round(avg(value), 6) as mean from events group by 1")
def props_json(spark, d):
    e = spark.read.parquet(f"{d}/events.parquet").select(F.from_json("props", "k int").alias("p"), "value")
    return e.groupBy(F.col("p.k").alias("k")).agg(F.count("*").alias("n"), _r(F.avg("value"), "mean"))


@_query(T.query(T.talk(), select="select film_id, frame_no, printf('%02d:%02d:%02d', cast(floor(t_sec) as bigint) // 3600, cast(floor(t_sec) as bigint) % 3600 // 60, cast(floor(t_sec) as bigint) % 60) as at from frames"))
def timecodes(spark, d):
    return reels.talk(spark, d).select("film_id", "frame_no", timecode(F.col("t_sec")).alias("at"))


# event windows, batch form

_EP = "case event_type when 'view' then 0 when 'click' then 1 when 'signup' then 2 when 'purchase' then 3 when 'error' then 4 else 5 end"
_TICK = [f"count(*) filter (where {_EP} = {k})" for k in range(8)] + [f"count(*) filter (where {c})" for c in ("value < 20", "value >= 20 and value < 50", "value >= 50 and value < 100", "value >= 100")] + [f"count(*) filter (where least(cast(regexp_extract(props, '\"k\": *(\\d+)', 1) as int) // 25, 3) = {k})" for k in range(4)]


@_query(f"select user_id as film_id, epoch(time_bucket(interval '1 hour', ts))::bigint as frame_no, count(*) as n_px, concat_ws(',', {', '.join(_TICK)}) as hist from events group by 1, 2")
def event_windows_tumbling(spark, d):
    return X.windowed_frames(X.batch_events(spark, d), "1 hour").select("film_id", "frame_no", "n_px", _hist())


@_query(f"select user_id as film_id, epoch(b)::bigint as frame_no, count(*) as n_px, concat_ws(',', {', '.join(_TICK)}) as hist from (select *, unnest([time_bucket(interval '30 minutes', ts), time_bucket(interval '30 minutes', ts) - interval '30 minutes']) as b from events) group by 1, 2")
def event_windows_sliding(spark, d):
    return X.windowed_frames(X.batch_events(spark, d), "1 hour", "30 minutes").select("film_id", "frame_no", "n_px", _hist())


@_query("""with g as (select *, case when ts - lag(ts) over (partition by user_id order by ts) < interval '6 hours' then 0 else 1 end as o from events), s as (select *, sum(o) over (partition by user_id order by ts) as n from g)
select user_id as film_id, cast(floor(epoch(min(ts))) as bigint) as started, count(*) as n from s group by user_id, n""")
def event_sessions(spark, d):
    return X.sessions(X.batch_events(spark, d), "6 hours")


# workloads

def _by_film_sql(reel: str, min_shots: int, tolerance: float) -> str:
    return T.query(reel, T.SIM, T.GIVEN, T.SHOTS, T.edges(), T.tree(min_shots=min_shots), T.LEAVES, T.TRUTH, T.matches(tolerance), _COUNTS, recursive=True,
                   select=f"select film_id, cast(true_n as bigint) as true_n, cast(found_n as bigint) as found_n, cast(correct as bigint) as correct, {T.RATIOS} from alls")


def _union_sql(rows: list[str]) -> str:
    return " union all ".join(rows)


_IRREGULAR, _PACED = T.planted(irregular=True), T.planted(paced=True)
_CHANNELS = (("both", (1.0, 1.0)), ("colour", (1.0, 0.0)), ("activity", (0.0, 1.0)), ("with length", (1.0, 1.0, 1.0)))
_DECAYS = [("gauss", x) for x in (1.0, 5.0, 20.0, 50.0, 100.0)] + [("laplace", 20.0), ("linear", 20.0), ("none", 20.0)]
_STOPS = (("structureless", _TREE), ("structureless, self loops", T.tree(min_shots=2, loop=2.0)), ("ceiling 0.8", T.tree("b.s < 0.8", 2)), ("ceiling 0.9", T.tree("b.s < 0.9", 2)), ("decay null", T.tree("b.s < b.n", 2)), ("25 scenes", T.best_first(25, 2)))
_MODES = (("dense", "true"), ("band 1e-3", T.in_band(1e-3)), ("band 1e-9", T.in_band(1e-9)))
def _detected_sql(reel: str, threshold: float, min_shots: int, tolerance: float) -> str:
    """The whole chain: shots detected, freed of short ones, greedy key frames, best pair of them, the recursion, scores, a row a film and one for all."""
    return T.query(
        reel, T.SIM, T.marked(f"sim_prev < {threshold}", "marked0"), T.absorbed(10), T.greedy(0.85), T.SHOTS, T.set_edges(), T.tree(min_shots=min_shots), T.LEAVES, T.TRUTH, T.matches(tolerance), _COUNTS,
        "sizes as (select film_id, cast(sum(n_frames) as bigint) as frames, count(*) as shots from shots group by rollup (film_id))", recursive=True,
        select=f"""select a.film_id, frames, shots, cast(true_n as bigint) as true_n, cast(found_n as bigint) as found_n, cast(correct as bigint) as correct, cast(true_n - correct as bigint) as missed,
cast(found_n - correct as bigint) as false, {T.RATIOS} from alls a join sizes z on z.film_id is not distinct from a.film_id""",
    )


_WORKLOAD_SQL = {
    "w1_detected": _detected_sql(T.talk(True), 0.4, 1, 75.0),
    "w2_detected": _detected_sql(T.planted(pooled=4, pixels=4, apart=True), 0.75, 2, 10.0),
    "w1_slow_film": _by_film_sql(T.talk(), 1, 75.0),
    "w2_action_film": _by_film_sql(T.planted(), 2, 3.0),
    "w3_one_parameter_set": _union_sql([T.pooled(r, T.edges(), T.tree(), t, {"reel": f"'{n}'"}) for n, r, t in (("talk", T.talk(), 75.0), ("planted", T.planted(), 3.0), ("planted_irregular", _IRREGULAR, 3.0), ("planted_paced", _PACED, 3.0))]),
    "w4_scene_lists": T.query(*_CUT, T.TRUTH, T.matches(3.0), recursive=True, select="select t.film_id, t.scene_no, t.start_frame, t.title, m.truth_frame is not null as hit from truth t left join matched m on m.film_id = t.film_id and m.truth_frame = t.start_frame"),
    "w10_channels": _union_sql([T.pooled(r, T.edges(weights=w), _TREE, 3.0, {"reel": f"'{n}'", "variant": f"'{c}'"}) for n, r in (("planted", T.planted()), ("planted_paced", _PACED)) for c, w in _CHANNELS]),
    "w11_decay": _union_sql([T.pooled(T.planted(), T.edges(k, x), _TREE, 3.0, {"kind": f"'{k}'", "d": f"{x}::double"}) for k, x in _DECAYS]),
    "w11_stop_rules": _union_sql([T.pooled(T.planted(), T.edges(), c, 3.0, {"rule": f"'{n}'"}) for n, c in _STOPS]),
    "w14_tolerance": _union_sql([
        T.pooled(T.planted(), T.edges(), _TREE, t / 2 if w == "centred" else t, {"window": f"'{w}'", "count_first": str(first).lower(), "tolerance": f"{t}::double"}, first)
        for w in ("either", "centred") for first in (True, False) for t in (0.0, 1.5, 3.0, 6.0)
    ]),
    "w15_complexity": _union_sql([
        "select * from (" + T.query(T.planted(pooled=n), T.SIM, T.GIVEN, T.SHOTS, T.edges(), _TREE, _WORK, select=f"select {n} as pooled, film_id, segments_scored, splits_scored, levels, edges from work", recursive=True) + ")" for n in (1, 2, 4)
    ]),
    "w17_dense_and_band": _union_sql([T.pooled(T.planted(), T.edges(where=w), _TREE, 3.0, {"mode": f"'{n}'"}, more=", (select count(*) from edges) as pairs") for n, w in _MODES]),
    "w18_shot_detection": _union_sql([
        "select * from (" + T.query(r, T.SIM, T.GIVEN, f"g as (select film_id, min(frame_no) as s from marked group by film_id, shot_no), f as (select film_id, frame_no as s from sims where sim_prev is null or sim_prev < {x})",
                                    select=f"select '{n}' as reel, {x}::double as threshold, count(g.s) as given, count(f.s) as found, count(case when g.s is not null and f.s is not null then 1 end) as correct from g full join f using (film_id, s)") + ")"
        for n, r in (("talk", T.talk()), ("planted", T.planted())) for x in (0.3, 0.7, 0.9)
    ]),
}

for _n, _f in W.WORKLOADS.items():
    _query(_WORKLOAD_SQL.get(_n), _n)(_f)
