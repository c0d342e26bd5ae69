"""Earlier ways to find scenes, each from the same shots and to the same scene rows (film_id, scene_no, first_shot, last_shot)."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from scenecut.functions.colour import bin_centre_luv, luv_distance
from scenecut.functions.weights import activity_affinity, colour_affinity

MOST_SHOTS = 4000


def _order():
    return Window.partitionBy("film_id").orderBy("shot_no")


def scenes_from_flags(shots: DataFrame, opens: str) -> DataFrame:
    """Scenes of shots whose column `opens` is true where a scene starts; the first shot always does."""
    t = shots.select("film_id", "shot_no", (F.coalesce(F.col(opens), F.lit(False)) & (F.lag("shot_no").over(_order()).isNotNull())).cast("int").alias("_o"))
    t = t.withColumn("scene_no", (F.sum("_o").over(_order()) + 1).cast("int"))
    return t.groupBy("film_id", "scene_no").agg(F.min("shot_no").alias("first_shot"), F.max("shot_no").alias("last_shot"))


def _linked(shots: DataFrame, links: DataFrame) -> DataFrame:
    """Scenes when each link (film_id, i, j) joins i, j and all between: a scene starts where no link from before reaches."""
    reach = links.groupBy("film_id", F.col("i").alias("shot_no")).agg(F.max("j").alias("_far"))
    t = shots.select("film_id", "shot_no").join(reach, ["film_id", "shot_no"], "left").withColumn("_far", F.coalesce("_far", "shot_no"))
    before = F.max("_far").over(_order().rowsBetween(Window.unboundedPreceding, -1))
    return scenes_from_flags(t.withColumn("_opens", before < F.col("shot_no")), "_opens")


def _ahead(shots: DataFrame, lookahead: int | None) -> DataFrame:
    """Pairs of shots (x, y), y after x by lookahead shots at most: by equi-joins on shot numbers, or all pairs of a film where it is None."""
    x = shots.select("film_id", F.struct("shot_no", "keyframes", "activity", "m").alias("x"))
    y = shots.select("film_id", F.struct("shot_no", "keyframes", "activity", "m").alias("y"))
    if lookahead is None:
        return x.join(y, "film_id").where("x.shot_no < y.shot_no")
    x = x.withColumn("_at", F.explode(F.sequence(F.col("x.shot_no") + 1, F.col("x.shot_no") + lookahead)))
    return x.join(y.withColumn("_at", F.col("y.shot_no")), ["film_id", "_at"]).drop("_at")


def similarity(rule: str = "max") -> Column:
    """Likeness of x and y: key-frame overlap."""
    return colour_affinity(F.col("x.keyframes"), F.col("y.keyframes"), rule)


def _luv_links(shots: DataFrame, threshold: float, lookahead: int) -> DataFrame:
    """Links where 1 - mean distance / 100 of all pairs of the two shots' key-frame colours in L*u*v* is threshold or more. Colours are taken once for each key frame."""
    keys = shots.select("film_id", "shot_no", F.explode("keyframes").alias("k")).select("film_id", "shot_no", bin_centre_luv(F.col("k.hist"), F.col("k.n_px")).alias("c"))
    x = keys.select("film_id", F.col("shot_no").alias("i"), F.col("c").alias("p")).withColumn("j", F.explode(F.sequence(F.col("i") + 1, F.col("i") + lookahead)))
    pairs = x.join(keys.select("film_id", F.col("shot_no").alias("j"), F.col("c").alias("q")), ["film_id", "j"])
    near = pairs.groupBy("film_id", "i", "j").agg(F.avg(luv_distance(F.col("p"), F.col("q"))).alias("d"))
    return near.where(1 - F.col("d") / 100 >= threshold).select("film_id", "i", "j")


def overlapping_links(shots: DataFrame, threshold: float = 0.5, lookahead: int = 3, kind: str = "overlap") -> DataFrame:
    """Story units: a shot is linked to like shots within the look-ahead, and a link holds all between."""
    if kind == "luv":
        return _linked(shots, _luv_links(shots, threshold, lookahead))
    pairs = _ahead(shots, lookahead).where(similarity() >= threshold)
    return _linked(shots, pairs.select("film_id", F.col("x.shot_no").alias("i"), F.col("y.shot_no").alias("j")))


def pair_link_scenes(shots: DataFrame, threshold: float = 0.9) -> DataFrame:
    """One on one: any two like shots, however far, hold all between: one chance match merges scenes."""
    pairs = _ahead(shots, None).where(similarity() >= threshold)
    return _linked(shots, pairs.select("film_id", F.col("x.shot_no").alias("i"), F.col("y.shot_no").alias("j")))


def region_links(shots_by_region: DataFrame, threshold: float = 0.5, lookahead: int = 3, need: int = 1) -> DataFrame:
    """Links over frame regions: shots are alike if at least `need` of their regions are; shots_by_region: shot rows with a column region."""
    x = shots_by_region.select("film_id", "region", F.struct("shot_no", "keyframes").alias("x")).withColumn("_at", F.explode(F.sequence(F.col("x.shot_no") + 1, F.col("x.shot_no") + lookahead)))
    y = shots_by_region.select("film_id", "region", F.struct("shot_no", "keyframes").alias("y")).withColumn("_at", F.col("y.shot_no"))
    alike = x.join(y, ["film_id", "region", "_at"]).where(similarity() >= threshold)
    links = alike.groupBy("film_id", F.col("x.shot_no").alias("i"), F.col("y.shot_no").alias("j")).agg(F.count("*").alias("n")).where(F.col("n") >= need)
    return _linked(shots_by_region.select("film_id", "shot_no").distinct(), links)


def auto_thresholds(shots: DataFrame, a: float = 1.0) -> DataFrame:
    """(film_id, mean, spread, group_t, scene_t): thresholds from likeness of successive shots: mean less a deviations for groups, half as many for scenes."""
    t = shots.select("film_id", "shot_no", F.struct("shot_no", "keyframes", "activity", "m").alias("y"), F.lag(F.struct("shot_no", "keyframes", "activity", "m")).over(_order()).alias("x")).where("x is not null")
    s = t.select("film_id", (similarity() + activity_affinity(F.col("x.activity"), F.col("y.activity"))).alias("s"))
    g = s.groupBy("film_id").agg(F.avg("s").alias("mean"), F.stddev_pop("s").alias("spread"))
    return g.select("film_id", "mean", "spread", (F.col("mean") - a * F.col("spread")).alias("group_t"), (F.col("mean") - a / 2 * F.col("spread")).alias("scene_t"))


def tempo_edges(shots: DataFrame, alpha: float = 1.0, beta: float = 1.0, width: int = 2, k: float = 1.0) -> DataFrame:
    """Tempo: activity (for camera motion) and shortness of shots, both standardised, are smoothed by Gaussian weights over width shots on either side; a scene starts where
    the slope is a local extreme and beyond k deviations."""
    film = Window.partitionBy("film_id")
    z = lambda c: F.coalesce((F.col(c) - F.avg(c).over(film)) / F.nullif(F.stddev_pop(c).over(film), F.lit(0.0)), F.lit(0.0))
    t = shots.select("film_id", "shot_no", (alpha * z("activity") - beta * z("n_frames")).alias("raw"))
    bell = [math.exp(-(o * o) / (2 * (width / 2) ** 2)) for o in range(-width, width + 1)]
    at = lambda o: (F.lead("raw", o) if o >= 0 else F.lag("raw", -o)).over(_order())
    top = sum((F.coalesce(at(o), F.lit(0.0)) * w for o, w in zip(range(-width, width + 1), bell, strict=True)), F.lit(0.0))
    low = sum((F.when(at(o).isNotNull(), w).otherwise(0.0) for o, w in zip(range(-width, width + 1), bell, strict=True)), F.lit(0.0))
    t = t.withColumn("tempo", top / low)
    t = t.withColumn("slope", F.round(F.abs(F.col("tempo") - F.lag("tempo").over(_order())), 12))
    t = t.withColumns({"_sd": F.stddev_pop("slope").over(film), "_mean": F.avg("slope").over(film), "_p": F.lag("slope").over(_order()), "_n": F.lead("slope").over(_order())})
    opens = (F.col("slope") > F.col("_mean") + k * F.col("_sd")) & (F.col("slope") > F.coalesce("_p", F.lit(-1.0))) & (F.col("slope") >= F.coalesce("_n", F.lit(-1.0)))
    return scenes_from_flags(t.withColumn("_opens", opens), "_opens")


def uniform_scenes(shots: DataFrame, count: int) -> DataFrame:
    """count scenes of equally many shots, the first ones taking what is over."""
    t = shots.select("film_id", "shot_no", F.ntile(count).over(_order()).alias("scene_no"))
    return t.groupBy("film_id", "scene_no").agg(F.min("shot_no").alias("first_shot"), F.max("shot_no").alias("last_shot"))


def random_scenes(shots: DataFrame, counts: DataFrame, seed: int = 0) -> DataFrame:
    """As many scenes as counts(film_id, n) says, at starts that a hash picks."""
    first = F.lag("shot_no").over(_order()).isNull()
    t = shots.select("film_id", "shot_no", first.alias("_first")).withColumn("_r", F.when(~F.col("_first"), F.row_number().over(Window.partitionBy("film_id", "_first").orderBy(F.xxhash64("film_id", "shot_no", F.lit(seed))))))
    return scenes_from_flags(t.join(counts.select("film_id", F.col("n").alias("_n")), "film_id").withColumn("_opens", F.col("_r") < F.col("_n")), "_opens")


def every_shot(shots: DataFrame) -> DataFrame:
    return shots.select("film_id", (F.row_number().over(_order())).cast("int").alias("scene_no"), F.col("shot_no").alias("first_shot"), F.col("shot_no").alias("last_shot"))


def _grouped(shots: DataFrame, make) -> DataFrame:
    """make(overlap matrix, activity, middles) -> True where a scene starts; a film a task, whose matrix is dense: a film of more than MOST_SHOTS shots ends the query."""
    import pandas as pd

    most = MOST_SHOTS

    def run(key, pdf: pd.DataFrame) -> pd.DataFrame:
        import numpy as np

        if len(pdf) > most:
            raise ValueError(f"a film of {len(pdf)} shots: this baseline holds a matrix and takes {most} at most")
        pdf = pdf.sort_values("shot_no")
        sets = [np.stack([np.asarray(k["hist"], float) / (3 * k["n_px"]) for k in ks]) for ks in pdf["keyframes"]]
        n = len(sets)
        flat, of = np.concatenate(sets), np.repeat(np.arange(n), [len(s) for s in sets])
        sim = np.zeros((n, n))
        for i, s in enumerate(sets):
            v = np.minimum(s[:, None, :], flat[None, :, :]).sum(axis=2).max(axis=0)
            np.maximum.at(sim[i], of, v)
        starts = np.asarray(make(sim, pdf["activity"].to_numpy(), pdf["m"].to_numpy()), bool)
        starts[0] = True
        no = np.cumsum(starts)
        out = pd.DataFrame({"film_id": key[0], "scene_no": no, "shot": pdf["shot_no"].to_numpy()}).groupby(["film_id", "scene_no"], as_index=False)["shot"].agg(["min", "max"])
        return out.rename(columns={"min": "first_shot", "max": "last_shot"})[["film_id", "scene_no", "first_shot", "last_shot"]]

    return shots.select("film_id", "shot_no", "keyframes", "activity", "m").groupBy("film_id").applyInPandas(run, "film_id long, scene_no int, first_shot int, last_shot int")


def transition_graph_scenes(shots: DataFrame, sim_min: float = 0.7, window: int = 50) -> DataFrame:
    """Shots are clustered by complete link (all members alike by sim_min or more and within window shots); going from cluster to cluster as time does, a step that is the
    only way between what it parts is a scene change: no cluster has shots on both sides."""

    def make(sim, activity, m):
        import numpy as np

        n = len(sim)
        far = np.abs(np.subtract.outer(np.arange(n), np.arange(n))) > window
        like = np.where(far, -1.0, sim)
        np.fill_diagonal(like, -1.0)
        members = {k: [k] for k in range(n)}
        while True:
            k = int(like.argmax())
            a, b = divmod(k, n)
            if like[a, b] < sim_min:
                break
            members[min(a, b)] += members.pop(max(a, b))
            a, b = min(a, b), max(a, b)
            like[a] = np.minimum(like[a], like[b])
            like[:, a] = like[a]
            like[a, a] = -1.0
            like[b] = like[:, b] = -1.0
        reach = np.arange(n)
        for group in members.values():
            reach[min(group)] = max(group)
        return np.concatenate(([True], np.maximum.accumulate(reach)[:-1] < np.arange(1, n)))

    return _grouped(shots, make)


def grouped_scenes(shots: DataFrame, group_t: float = 1.3, scene_t: float = 1.0, reach: float = 30.0, auto: float | None = None) -> DataFrame:
    """Two levels, in order of time: a shot joins the group whose last shot is most like it (colour and activity, less the farther), if by group_t or more; else it opens one. A new
    group joins the scene of the group most like it by scene_t or more, and all between; else it opens one. auto: thresholds from successive shots, by so many deviations."""

    def make(sim, activity, m):
        import numpy as np

        n = len(sim)
        total = activity[:, None] + activity[None, :]
        act = np.where(total > 0, 2 * np.minimum(activity[:, None], activity[None, :]) / np.where(total > 0, total, 1), 1.0)
        pull = np.maximum(0, 1 - np.abs(np.subtract.outer(np.arange(n), np.arange(n))) / reach)
        both = sim + act
        like = both * pull
        gt, st = group_t, scene_t
        if auto is not None and n > 1:
            near = np.array([both[k, k + 1] for k in range(n - 1)])  # as in auto_thresholds()
            gt, st = near.mean() - auto * near.std(), near.mean() - auto / 2 * near.std()
        groups, scene, starts = [], [], np.zeros(n, bool)
        for k in range(n):
            best = max(((like[g[-1], k], x) for x, g in enumerate(groups)), default=(-1.0, -1))
            if best[0] >= gt:
                groups[best[1]].append(k)
                home = scene[best[1]]
            else:
                close = max(((np.mean([like[q, k] for q in g[-3:]]), x) for x, g in enumerate(groups)), default=(-1.0, -1))
                home = scene[close[1]] if close[0] >= st else k
                groups.append([k])
                scene.append(home)
            # the scene that k belongs to holds everything since it opened
            if home == k:
                starts[k] = True
            else:
                starts[home + 1 : k + 1] = False
                scene = [min(s, home) if s > home else s for s in scene]
        return starts

    return _grouped(shots, make)
