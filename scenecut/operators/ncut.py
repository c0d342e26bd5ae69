"""Contiguous normalized cuts: every split of every segment at once, or a film a task."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from scenecut.params import Ceiling, DecayNull, SceneParams, Scenes, Structureless

MOST_SHOTS = 4000
MATRIX = 512  # films of up to so many shots are cut by matrices of their weights, longer ones by their edges
SELF = 2.0  # content of a shot with itself, at no distance


def root_segments(shots: DataFrame) -> DataFrame:
    return shots.groupBy("film_id").agg(F.min("shot_no").alias("lo"), F.max("shot_no").alias("hi")).select("film_id", "lo", "hi", F.lit(0).alias("depth"))


def score(cut: Column, left: Column, right: Column, n_left: Column, n_right: Column, criterion: str = "ncut") -> Column:
    """A split's score; a side without association counts 1."""
    part = lambda by: F.coalesce(cut / F.nullif(by, F.lit(0.0)), F.lit(1.0))
    if criterion == "ncut":
        return part(left) + part(right)
    if criterion == "mincut":
        return cut
    if criterion == "avgcut":
        return cut / n_left + cut / n_right
    if criterion == "minmax":  # against what is inside a side
        return part(F.round(left - cut, 12)) + part(F.round(right - cut, 12))
    raise ValueError(f"criterion {criterion}")


def split_curve(edges: DataFrame, shots: DataFrame, segments: DataFrame, criterion: str = "ncut", self_loops: bool = False, scope: str = "segment", weight: str = "w", confined: bool = False) -> DataFrame:
    """(film_id, lo, hi, depth, k, cut, assoc_l, assoc_r, score): for each segment, each split after shot k. confined: edges are known to lie inside segments, so they need not meet them.

    A shot's weight to later shots of its segment minus that to earlier ones, summed along the segment, leaves what crosses; sums of degrees give
    the sides. So all splits cost one pass over the edges and one over the shots. scope='film': sides are associated with the whole film.
    """
    seg = segments.select("film_id", "lo", "hi", "depth")
    placed = shots.select("film_id", "shot_no").join(seg, "film_id").where(F.col("shot_no").between(F.col("lo"), F.col("hi")))
    inside = edges.select("film_id", "i", "j", F.col(weight).alias("w"))
    if not confined:
        at = placed.select("film_id", F.col("shot_no").alias("i"), F.col("hi").alias("_hi"))
        inside = inside.join(at, ["film_id", "i"]).where(F.col("j") <= F.col("_hi"))
    sides = inside.select("film_id", F.explode(F.array(F.struct(F.col("i").alias("shot_no"), F.col("w").alias("net"), F.col("w").alias("deg")), F.struct(F.col("j").alias("shot_no"), (-F.col("w")).alias("net"), F.col("w").alias("deg")))).alias("s")).select("film_id", "s.*")
    sums = sides.groupBy("film_id", "shot_no").agg(F.sum("net").alias("net"), F.sum("deg").alias("deg"))
    if scope == "film":
        whole = edges.select("film_id", F.explode(F.array("i", "j")).alias("shot_no"), F.col(weight).alias("w")).groupBy("film_id", "shot_no").agg(F.sum("w").alias("_all"))
        sums = sums.join(whole, ["film_id", "shot_no"], "right").select("film_id", "shot_no", F.coalesce("net", F.lit(0.0)).alias("net"), F.col("_all").alias("deg"))
    loop = SELF if self_loops else 0.0
    full = placed.join(sums, ["film_id", "shot_no"], "left").select("film_id", "lo", "hi", "depth", "shot_no", F.coalesce("net", F.lit(0.0)).alias("net"), (F.coalesce("deg", F.lit(0.0)) + loop).alias("deg"))
    by = Window.partitionBy("film_id", "lo", "hi", "depth")
    upto = by.orderBy("shot_no").rowsBetween(Window.unboundedPreceding, 0)
    run = full.withColumns({"cut": F.sum("net").over(upto), "assoc_l": F.sum("deg").over(upto), "total": F.sum("deg").over(by)}).where("shot_no < hi")
    run = run.withColumn("assoc_r", F.col("total") - F.col("assoc_l"))
    n_l, n_r = F.col("shot_no") - F.col("lo") + 1, F.col("hi") - F.col("shot_no")
    return run.select("film_id", "lo", "hi", "depth", F.col("shot_no").alias("k"), "cut", "assoc_l", "assoc_r", score(F.col("cut"), F.col("assoc_l"), F.col("assoc_r"), n_l, n_r, criterion).alias("score"))


def best_split(curve: DataFrame) -> DataFrame:
    """(film_id, lo, hi, depth, score, k): the least score, compared to 12 places; of equal ones the first."""
    best = F.min(F.struct(F.round("score", 12).alias("score"), F.col("k")))
    return curve.groupBy("film_id", "lo", "hi", "depth").agg(best.alias("b")).select("film_id", "lo", "hi", "depth", "b.score", "b.k")


def _allowed(curve: DataFrame, shots: DataFrame, p: SceneParams) -> DataFrame:
    if p.min_shots > 1:
        curve = curve.where((F.col("k") - F.col("lo") + 1 >= p.min_shots) & (F.col("hi") - F.col("k") >= p.min_shots))
    if p.min_seconds > 0:
        t = shots.select("film_id", "shot_no", "a", "b")
        ends = lambda name, col: t.select("film_id", F.col("shot_no").alias(name), F.col(col).alias(f"_{name}"))
        curve = curve.join(ends("lo", "a"), ["film_id", "lo"]).join(ends("hi", "b"), ["film_id", "hi"]).join(ends("k", "b"), ["film_id", "k"])
        need = p.min_seconds * p.fps
        curve = curve.where((F.col("_k") - F.col("_lo") + 1 >= need) & (F.col("_hi") - F.col("_k") >= need)).drop("_lo", "_hi", "_k")
    return curve


def recursive_cut(edges: DataFrame, shots: DataFrame, p: SceneParams = SceneParams(), settle=None, in_a_task: int = MATRIX) -> DataFrame:
    """Segments (film_id, lo, hi, depth, ncut, cut_at) of the whole recursion, leaves with a null cut_at.

    Films of up to in_a_task shots (a matrix of 2 MB) need no rounds: their edges meet once and all their levels are cut there. For longer ones one round splits every open segment of every film together; a round costs one plan over the edges that are left, and one count comes to the driver. Edges
    across a split leave for good, so rounds shrink. settle(df): cuts lineage (by default a reliable checkpoint in the shared folder).
    """
    settle = settle or settled
    if isinstance(p.stop, Scenes):
        return _best_first(edges, shots, p, settle)
    sizes = settle(shots.groupBy("film_id").count())
    rest = sizes.where(f"count > {int(in_a_task)} or film_id is null").select("film_id")
    if rest.isEmpty():
        return _small_films(edges, shots, p)
    small, rest = sizes.where(f"count <= {int(in_a_task)}").select("film_id"), [t.join(rest, t["film_id"].eqNullSafe(rest["film_id"]), "left_semi") for t in (edges, shots)]
    if not small.where("film_id is not null").isEmpty():
        return _small_films(edges.join(small, "film_id", "left_semi"), shots.join(small, "film_id", "left_semi"), p).unionByName(_rounds(*rest, p, settle))
    return _rounds(*rest, p, settle)


def _rounds(edges: DataFrame, shots: DataFrame, p: SceneParams, settle) -> DataFrame:
    """recursive_cut() of films of any length, a round a level."""
    with_null = isinstance(p.stop, DecayNull)
    live, done = settle(root_segments(shots)), []
    left = settle(edges)
    confined = p.scope == "segment"  # edges leave with each split, so those left lie inside open segments
    for depth in range(p.max_depth):
        _released(edges.sparkSession)
        curve = _allowed(split_curve(left, shots, live, p.criterion, p.self_loops, p.scope, confined=confined), shots, p)
        best = best_split(curve)
        if with_null:
            null = split_curve(left, shots, live, p.criterion, p.self_loops, p.scope, "w0", confined).select("film_id", "lo", "hi", "k", F.col("score").alias("limit"))
            best = best.join(null, ["film_id", "lo", "hi", "k"])
        else:
            best = best.withColumn("limit", F.lit(float(getattr(p.stop, "limit", 1.0))))
        ok = best.where(F.col("score") < F.round("limit", 12)).select("film_id", "lo", "hi", F.col("score").alias("ncut"), F.col("k").alias("cut_at"))
        judged = settle(live.join(ok, ["film_id", "lo", "hi"], "left"))
        done.append(judged)
        split = judged.where("cut_at is not null")
        if depth + 1 == p.max_depth or not split.count():
            break
        halves = F.explode(F.array(F.struct(F.col("lo").alias("lo"), F.col("cut_at").alias("hi")), F.struct((F.col("cut_at") + 1).alias("lo"), F.col("hi").alias("hi")))).alias("h")
        grown = split.select("film_id", "depth", halves).select("film_id", "h.lo", "h.hi", (F.col("depth") + 1).alias("depth"))
        live = settle(grown.where("lo < hi"))
        done.append(grown.where("lo = hi").select("film_id", "lo", "hi", "depth", F.lit(None).cast("double").alias("ncut"), F.lit(None).cast("int").alias("cut_at")))
        if p.scope == "film":  # sides are associated with all of the film, so no edge may go
            continue
        cuts = split.select("film_id", F.col("lo").alias("_l"), F.col("hi").alias("_h"), F.col("cut_at").alias("_c"))
        # edges inside a half; a shot's split segment is found by an equi-join on shots, so a film of many segments is no product
        home = shots.select("film_id", F.col("shot_no").alias("i")).join(cuts, "film_id").where(F.col("i").between(F.col("_l"), F.col("_h")))
        left = settle(left.join(home, ["film_id", "i"]).where((F.col("j") <= F.col("_h")) & ((F.col("j") <= F.col("_c")) | (F.col("i") > F.col("_c")))).drop("_l", "_h", "_c"))
    out = done[0]
    for d in done[1:]:
        out = out.unionByName(d)
    last = out.where("cut_at is not null").where(F.col("depth") == p.max_depth - 1)
    halves = F.explode(F.array(F.struct(F.col("lo").alias("lo"), F.col("cut_at").alias("hi")), F.struct((F.col("cut_at") + 1).alias("lo"), F.col("hi").alias("hi")))).alias("h")
    rest = last.select("film_id", "depth", halves).select("film_id", "h.lo", "h.hi", (F.col("depth") + 1).alias("depth"), F.lit(None).cast("double").alias("ncut"), F.lit(None).cast("int").alias("cut_at"))
    return out.unionByName(rest)


def _best_first(edges: DataFrame, shots: DataFrame, p: SceneParams, settle) -> DataFrame:
    """count - 1 rounds; in each, every film splits its open segment of the lowest score."""
    none = [F.lit(None).cast("double").alias("ncut"), F.lit(None).cast("int").alias("cut_at")]
    segs = settle(root_segments(shots).select("*", *none))
    edges = settle(edges)
    for _ in range(p.stop.count - 1):
        leaves = segs.where("cut_at is null and lo < hi")
        best = best_split(_allowed(split_curve(edges, shots, leaves, p.criterion, p.self_loops, p.scope), shots, p))
        pick = best.groupBy("film_id").agg(F.min(F.struct("score", "lo", "hi", "k")).alias("b")).select("film_id", "b.lo", "b.hi", F.col("b.score").alias("_s"), F.col("b.k").alias("_k"))
        now = segs.join(pick, ["film_id", "lo", "hi"], "left")
        kept = now.select("film_id", "lo", "hi", "depth", F.coalesce("ncut", "_s").alias("ncut"), F.coalesce("cut_at", "_k").alias("cut_at"))
        halves = F.explode(F.array(F.struct(F.col("lo").alias("lo"), F.col("_k").alias("hi")), F.struct((F.col("_k") + 1).alias("lo"), F.col("hi").alias("hi")))).alias("h")
        new = now.where("_k is not null").select("film_id", "depth", halves).select("film_id", "h.lo", "h.hi", (F.col("depth") + 1).alias("depth"), *none)
        segs = settle(kept.unionByName(new))
    return segs


def _released(spark) -> None:
    """Lets go of the shuffle files and checkpoints of rounds that are over: Spark deletes them when the driver's JVM finds them unreachable, which it may not look for until a job of many rounds ends."""
    import gc

    gc.collect()  # Python's handles keep plans of the JVM alive
    spark.sparkContext._jvm.System.gc()


def settled(df: DataFrame) -> DataFrame:
    """df in the shared folder of spark.checkpoint.dir. Where none is set, a folder is made only for a master in this process (tests); on a cluster that raises."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        folder = df.sparkSession.conf.get("spark.checkpoint.dir", None)
        if folder is None:
            if not context.master.startswith("local["):
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors can read")
            import tempfile

            folder = tempfile.mkdtemp(prefix="scenecut-checkpoint-")
        context.setCheckpointDir(folder)
    return df.checkpoint()


def _scores(cut, left, right, criterion: str):
    """score() of numpy arrays whose last axis runs over the splits of a segment."""
    import numpy as np

    with np.errstate(divide="ignore", invalid="ignore"):
        part = lambda by: np.where(by != 0, cut / by, 1.0)
        k, n = np.arange(1, cut.shape[-1] + 1), cut.shape[-1] + 1
        return {"ncut": lambda: part(left) + part(right), "mincut": lambda: cut, "avgcut": lambda: cut / k + cut / (n - k), "minmax": lambda: part(np.round(left - cut, 12)) + part(np.round(right - cut, 12))}[criterion]()


def local_curve(i, j, w, lo: int, hi: int, criterion: str = "ncut", loop: float = 0.0, degree=None):
    """cut, left, right, score for each split of lo..hi; numpy arrays of the edges inside."""
    import numpy as np

    n = hi - lo + 1
    fwd, back = np.bincount(i - lo, w, n), np.bincount(j - lo, w, n)
    deg = (fwd + back if degree is None else degree[lo : hi + 1]) + loop
    cut, left = np.cumsum(fwd - back)[:-1], np.cumsum(deg)[:-1]
    right = deg.sum() - left
    s = _scores(cut, left, right, criterion)
    return cut, left, right, s


def local_cut(i, j, w, w0, n: int, p: SceneParams, starts=None, ends=None) -> list[tuple]:
    """(lo, hi, depth, ncut, cut_at) of one film's recursion over shots 0..n-1."""
    import heapq

    import numpy as np

    loop = SELF if p.self_loops else 0.0
    degree = np.bincount(i, w, n) + np.bincount(j, w, n) if p.scope == "film" else None
    degree0 = np.bincount(i, w0, n) + np.bincount(j, w0, n) if p.scope == "film" and w0 is not None else None

    def best(lo: int, hi: int, at):
        s = local_curve(i[at], j[at], w[at], lo, hi, p.criterion, loop, degree)[3]
        k = np.arange(lo, hi)
        ok = (k - lo + 1 >= p.min_shots) & (hi - k >= p.min_shots)
        if p.min_seconds > 0:
            need = p.min_seconds * p.fps
            ok &= (ends[lo:hi] - starts[lo] + 1 >= need) & (ends[hi] - ends[lo:hi] >= need)
        if not ok.any():
            return None
        s = np.where(ok, np.round(s, 12), np.inf)
        x = int(s.argmin())
        return float(s[x]), lo + x

    def halves(lo: int, hi: int, k: int, at):
        return (lo, k, at[j[at] <= k]), (k + 1, hi, at[i[at] > k])

    whole = np.arange(len(i))
    out: list[tuple] = []
    if isinstance(p.stop, Scenes):
        done: dict[tuple, tuple] = {(0, n - 1): (0, None, None)}
        heap: list[tuple] = []

        def add(lo, hi, at):  # (lo, hi) differ, so arrays are never compared
            if lo < hi and (b := best(lo, hi, at)):
                heapq.heappush(heap, (b[0], lo, hi, b[1], at))

        add(0, n - 1, whole)
        for _ in range(p.stop.count - 1):
            if not heap:
                break
            s, lo, hi, k, at = heapq.heappop(heap)
            depth = done[(lo, hi)][0]
            done[(lo, hi)] = (depth, s, k)
            for a, b, sub in halves(lo, hi, k, at):
                done[(a, b)] = (depth + 1, None, None)
                add(a, b, sub)
        return [(lo, hi, *v) for (lo, hi), v in done.items()]
    stack = [(0, n - 1, 0, whole)]
    while stack:
        lo, hi, depth, at = stack.pop()
        found = best(lo, hi, at) if lo < hi and depth < p.max_depth else None
        if found:
            limit = getattr(p.stop, "limit", 1.0)
            if isinstance(p.stop, DecayNull):
                limit = round(float(local_curve(i[at], j[at], w0[at], lo, hi, p.criterion, loop, degree0)[3][found[1] - lo]), 12)
            if found[0] < limit:
                out.append((lo, hi, depth, found[0], found[1]))
                stack += [(a, b, depth + 1, sub) for a, b, sub in halves(lo, hi, found[1], at)]
                continue
        out.append((lo, hi, depth, None, None))
    return out


def matrix_cuts(w: list, w0: list, limit, p: SceneParams, starts: list, ends: list) -> list:
    """local_cut() of many films at once: arrays film (its place in w), lo, hi, depth, ncut, cut_at (nan and -1 where there is no split). w: for each film the square matrix of its weights,
    those of i < j and else zero; limit: the score under which a film's segments are split, nan where w0, the weights at mean content, give it. Not for Scenes, whose splits hang on each other.

    A shot's weight to the later shots of its segment is a running sum along its row, and to the earlier ones one up its column, so a segment costs two look-ups a shot however many pairs
    it has. Halves are shorter than what they come from: segments are scored by length, the longest first, and all of one length together.
    """
    import numpy as np

    loop = SELF if p.self_loops else 0.0
    size = np.array([len(x) for x in w], np.int64)
    off, first = (np.concatenate(([0], np.cumsum(x)))[:-1] for x in (size**2, size))
    a, b = np.concatenate(starts), np.concatenate(ends)

    def sums(m):
        m = [np.zeros((n, n)) if x is None else x for x, n in zip(m, size, strict=True)]
        later, earlier = [x.cumsum(axis=1) for x in m], [x[::-1].cumsum(axis=0)[::-1] for x in m]
        whole = np.concatenate([x[:, -1] + y[0] for x, y in zip(later, earlier, strict=True)]) if p.scope == "film" else None
        return np.concatenate([x.ravel() for x in later]), np.concatenate([x.ravel() for x in earlier]), whole

    def curve(of, f, lo, at):
        n, start = size[f][:, None], off[f][:, None]
        fwd, back = of[0][start + at * n + at[:, -1:]], of[1][start + lo[:, None] * n + at]
        deg = (fwd + back if of[2] is None else of[2][first[f][:, None] + at]) + loop
        cut, left = np.cumsum(fwd - back, axis=1)[:, :-1], np.cumsum(deg, axis=1)[:, :-1]
        return np.round(_scores(cut, left, deg.sum(axis=1)[:, None] - left, p.criterion), 12)

    real, null = sums(w), sums(w0) if any(x is not None for x in w0) else None
    films = np.arange(len(w))
    pool, out = np.stack([films, np.zeros_like(films), size - 1, np.zeros_like(films)]), []
    for length in range(int(size.max()), 0, -1):
        now = pool[2] - pool[1] == length - 1
        if not now.any():
            continue
        (f, lo, hi, depth), pool = pool[:, now], pool[:, ~now]
        ncut, cut_at = np.full(len(f), np.nan), np.full(len(f), -1)
        if length > 1:
            at = lo[:, None] + np.arange(length)
            k = np.arange(1, length)
            ok = np.broadcast_to((k >= p.min_shots) & (length - k >= p.min_shots), (len(f), length - 1))
            if p.min_seconds > 0:
                need, x = p.min_seconds * p.fps, first[f][:, None] + at
                ok = ok & (b[x[:, :-1]] - a[x[:, :1]] + 1 >= need) & (b[x[:, -1:]] - b[x[:, :-1]] >= need)
            s = np.where(ok, curve(real, f, lo, at), np.inf)
            x = s.argmin(axis=1)
            rows = np.arange(len(f))
            best, under = s[rows, x], limit[f]
            if null is not None:
                under = np.where(np.isnan(under), curve(null, f, lo, at)[rows, x], under)
            go = ok[rows, x] & (best < under) & (depth < p.max_depth)
            ncut[go], cut_at[go] = best[go], (lo + x)[go]
            for half in ((f, lo, lo + x, depth + 1), (f, lo + x + 1, hi, depth + 1)):
                pool = np.concatenate([pool, np.stack(half)[:, go]], axis=1)
        out.append((f, lo, hi, depth, ncut, cut_at))
    return [np.concatenate(x) for x in zip(*out, strict=True)]


_SEGMENTS = "film_id long, lo int, hi int, depth int, ncut double, cut_at int"


def recursive_cut_grouped(edges: DataFrame, shots: DataFrame, p: SceneParams = SceneParams()) -> DataFrame:
    """The same segments, a film a task: for films whose edges fit one. One shuffle by film; edges(film_id, i, j, w[, w0])."""
    import pandas as pd

    has_null = "w0" in edges.columns

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        import numpy as np

        right = right.sort_values("shot_no")
        base, n = int(right["shot_no"].iloc[0]) if len(right) else 0, len(right)
        if not n:
            return pd.DataFrame([], columns=["film_id", "lo", "hi", "depth", "ncut", "cut_at"])
        e = left.sort_values(["i", "j"])
        rows = local_cut(e["i"].to_numpy(np.int64) - base, e["j"].to_numpy(np.int64) - base, e["w"].to_numpy(float), e["w0"].to_numpy(float) if has_null else None, n, p, right["a"].to_numpy(), right["b"].to_numpy())
        out = pd.DataFrame(rows, columns=["lo", "hi", "depth", "ncut", "cut_at"])
        out["ncut"], out["cut_at"] = out["ncut"].astype("Float64"), (out["cut_at"].astype("Int64") + base).astype("Int32")
        out["lo"], out["hi"] = out["lo"] + base, out["hi"] + base
        out.insert(0, "film_id", int(right["film"].iloc[0]))
        return out

    return edges.groupBy("film_id").cogroup(shots.select(F.col("film_id").alias("film"), "shot_no", "a", "b").groupBy("film")).applyInPandas(run, _SEGMENTS)


def _small_films(edges: DataFrame, shots: DataFrame, p: SceneParams, together: int = 16, room: int = 1 << 21) -> DataFrame:
    """recursive_cut() of films whose matrices fit a task: edges are shuffled once for all levels, and films of neighbouring ids are one call."""
    import pyarrow as pa

    null = ["w0"] if "w0" in edges.columns else []

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        import numpy as np

        right = right.sort_by([("film", "ascending"), ("shot_no", "ascending")])
        film, no, a, b = (right.column(c).to_numpy() for c in ("film", "shot_no", "a", "b"))
        e = {c: left.column(c).to_numpy() for c in ("film_id", "i", "j", "w", *null)}
        order = np.argsort(e["film_id"], kind="stable")
        edges = np.concatenate(([0], np.flatnonzero(film[1:] != film[:-1]) + 1, [len(film)])) if len(film) else [0]
        out, held, used = [], [], 0

        def cut_held():
            ids, base, w, w0, starts, ends = zip(*held, strict=True)
            limit = np.full(len(held), np.nan if isinstance(p.stop, DecayNull) else float(getattr(p.stop, "limit", 1.0)))
            f, lo, hi, depth, ncut, cut_at = matrix_cuts(w, w0, limit, p, starts, ends)
            base = np.array(base)[f]
            out.append((np.array(ids)[f], lo + base, hi + base, depth, ncut, np.where(cut_at < 0, -1, cut_at + base)))
            held.clear()

        for x, y in zip(edges[:-1], edges[1:], strict=True):
            n, base = int(y - x), int(no[x])
            at = order[np.searchsorted(e["film_id"], film[x], "left", order) : np.searchsorted(e["film_id"], film[x], "right", order)]
            squares = []
            for c in ("w", *null):
                squares.append(np.zeros((n, n)))
                squares[-1][e["i"][at] - base, e["j"][at] - base] = e[c][at]
            held.append((film[x], base, squares[0], squares[1] if null and isinstance(p.stop, DecayNull) else None, a[x:y], b[x:y]))
            used += n * n
            if used >= room:
                cut_held()
                used = 0
        if held:
            cut_held()
        cols = [np.concatenate(z) for z in zip(*out, strict=True)] if out else [np.zeros(0)] * 6
        leaf = cols[5] < 0
        arrays = [pa.array(cols[0].astype(np.int64)), *[pa.array(z.astype(np.int32)) for z in cols[1:4]], pa.array(cols[4].astype(float), mask=leaf), pa.array(cols[5].astype(np.int32), mask=leaf)]
        return pa.Table.from_arrays(arrays, ["film_id", "lo", "hi", "depth", "ncut", "cut_at"])

    near = lambda c: F.floor(F.col(c) / together)
    e = edges.select(F.col("film_id").cast("long").alias("film_id"), F.col("i").cast("int").alias("i"), F.col("j").cast("int").alias("j"), *[F.col(c).cast("double").alias(c) for c in ("w", *null)])
    s = shots.select(F.col("film_id").cast("long").alias("film"), F.col("shot_no").cast("int").alias("shot_no"), F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b"))
    return e.groupBy(near("film_id")).cogroup(s.groupBy(near("film"))).applyInArrow(run, _SEGMENTS)


def _pairs(h, n_px, size, m, activity, n_frames, extra: dict, sigma: float, p: SceneParams, known: dict):
    """(i, j, content, decay) of a film's pairs as numpy arrays, in order of i, j: what pair_report() gives. h and n_px: key frames of all shots in order, size: how many each shot has.
    known: what other variants have found of the same film; what they share is found once."""
    import math

    import numpy as np

    n = len(size)
    at = np.concatenate(([0], np.cumsum(size)))
    first = p.keyframes == "middle" or p.pair_rule == "middle"
    radius = np.inf
    if p.mode != "dense" and p.decay != "none":
        most = max(2.0, sum(p.weights) + sum(w for _, w in p.extra))
        radius = sigma * {"gauss": math.sqrt(p.d * math.log(most / p.eps)), "laplace": p.d * math.log(most / p.eps), "linear": float(p.d)}[p.decay]
    like = lambda x, y: np.where(x + y == 0, 1.0, 2 * np.minimum(x, y) / np.where(x + y == 0, 1.0, x + y))

    def once(name, make):
        key = (radius, name)
        if key not in known:
            known[key] = make()
        return known[key]

    def overlap(k, to):  # of key frame k with those of the slice
        return np.minimum(h[k] * n_px[to, None], h[to] * n_px[k]).sum(axis=1) / (3 * n_px[k] * n_px[to])

    def row(x, end):
        if first:
            return overlap(at[x], at[x + 1 : end])
        to, starts = slice(at[x + 1], at[end]), at[x + 1 : end] - at[x + 1]
        rows = [overlap(k, to) for k in range(at[x], at[x + 1])]
        if p.pair_rule == "max":
            return np.maximum.reduceat(np.max(rows, axis=0), starts)
        return np.sum([np.add.reduceat(r, starts) for r in rows], axis=0) / (len(rows) * size[x + 1 : end])

    def places():
        ends = np.maximum(np.searchsorted(m, m + radius, "right"), np.arange(1, n + 1)) if np.isfinite(radius) else np.full(n, n)
        i = np.repeat(np.arange(n), ends - np.arange(1, n + 1))
        return ends, i, np.concatenate([np.arange(x + 1, ends[x]) for x in range(n)]) if len(i) else i

    ends, i, j = once("places", places)

    def colour():
        if not len(i):
            return np.zeros(0)
        if first and not np.isfinite(radius) and n <= MATRIX:  # all pairs of few shots: a matrix for each bin, not a call for each shot
            one, px = np.ascontiguousarray(h[at[:-1]].T), n_px[at[:-1]]
            same = (px == px[0]).all()
            common = np.zeros((n, n), np.int64)
            for x in one:
                if x.any():
                    common += np.minimum.outer(x, x) if same else np.minimum(np.multiply.outer(x, px), np.multiply.outer(px, x))
            return (common * px[0] if same else common)[i, j] / (3 * px[i] * px[j])
        return np.concatenate([row(x, ends[x]) for x in range(n) if ends[x] > x + 1])

    content = np.zeros(len(i))
    for c, weight in zip(p.channels, p.weights, strict=True):
        if c == "colour":
            part = once((c, first, p.pair_rule), colour)
        else:
            v = (activity if c == "activity" else n_frames).astype(float)
            part = once(c, lambda v=v: like(v[i], v[j]))
        content = content + part * float(weight)
    for c, weight in p.extra:
        content = content + once(("extra", c), lambda v=extra[c]: like(v[i], v[j])) * float(weight)
    z = once(("z", sigma), lambda: np.abs(m[j] - m[i]) / sigma)
    fall = {"gauss": lambda: np.exp(-(z * z) / p.d), "laplace": lambda: np.exp(-z / p.d), "linear": lambda: np.maximum(0.0, 1 - z / p.d), "none": lambda: np.ones(len(z))}[p.decay]()
    if np.isfinite(radius):
        near = m[j] - m[i] <= radius
        return i[near], j[near], content[near], fall[near]
    return i, j, content, fall


def film_cuts(shots: DataFrame, variants: list[SceneParams], together: int = 1, room: int = 1 << 21) -> DataFrame:
    """(variant INT, film_id, lo, hi, depth, ncut, cut_at): the segments of recursive_cut_grouped() over pair_report() for each of variants, a film a task. Weights are made where they
    are cut, so what is shuffled is a film's shots, once for all variants, and not its pairs. For films whose pairs fit a task. A null film_id is no film.

    together: so many films of neighbouring ids are one call, as a call for each of many short films costs more than their cuts; matrices of at most room weights (or one film's) are held
    at a time. Films of more than MATRIX shots, and Scenes, are cut by their edges."""
    import pyarrow as pa

    extra = sorted({n for p in variants for n, _ in p.extra})
    shape = lambda p: (p.criterion, p.self_loops, p.scope, p.min_shots, p.min_seconds, p.fps, p.max_depth)

    def run(group: pa.Table) -> pa.Table:
        import numpy as np

        group = group.sort_by([("film_id", "ascending"), ("shot_no", "ascending")]).combine_chunks()
        col = {c: group.column(c).combine_chunks() for c in group.column_names}
        every = {c: v.to_numpy(zero_copy_only=False) for c, v in col.items() if c not in ("px", "hist")}
        px, sizes = col["px"].flatten().to_numpy(), col["px"].value_lengths().to_numpy().astype(np.int64)
        hists = col["hist"].flatten().to_numpy().reshape(len(px), -1)
        frames = np.concatenate(([0], np.cumsum(sizes)))
        films = every["film_id"]
        edges = np.concatenate(([0], np.flatnonzero(films[1:] != films[:-1]) + 1, [len(films)]))
        out, held, used = [], {}, 0

        def add(k, film, lo, hi, depth, ncut, cut_at):
            out.append((k, film, lo, hi, depth, ncut, cut_at))

        def cut_held():
            for of in held.values():
                k, film, base, w, w0, limit, a, b = zip(*of, strict=True)
                f, lo, hi, depth, ncut, cut_at = matrix_cuts(w, w0, np.array(limit), variants[k[0]], a, b)
                base = np.array(base)[f]
                add(np.array(k)[f], np.array(film)[f], lo + base, hi + base, depth, ncut, np.where(cut_at < 0, -1, cut_at + base))
            held.clear()

        for x, y in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True):
            of, known = {c: v[x:y] for c, v in every.items()}, {}
            n, base, lengths = y - x, int(of["shot_no"][0]), of["n_frames"].astype(float)
            h, n_px, size = hists[frames[x] : frames[y]], px[frames[x] : frames[y]], sizes[x:y]
            for k, p in enumerate(variants):
                dev = lengths.std() if p.sigma == "population" else lengths.std(ddof=1) if n > 1 else 0.0
                i, j, content, fall = _pairs(h, n_px, size, of["m"], of["activity"], of["n_frames"], {e: of[f"_x_{e}"].astype(float) for e in extra}, max(float(dev), float(p.sigma_min)), p, known)
                w0 = fall * (content.mean() if len(content) else 0.0) if isinstance(p.stop, DecayNull) else None
                if n > MATRIX or isinstance(p.stop, Scenes):
                    f, lo, hi, depth, ncut, cut_at = (np.array(z) for z in zip(*[(0, *r[:3], np.nan if r[3] is None else r[3], -1 if r[4] is None else r[4]) for r in local_cut(i, j, fall * content, w0, n, p, of["a"], of["b"])], strict=True))
                    add(np.full(len(f), k), np.full(len(f), films[x]), lo + base, hi + base, depth, ncut, np.where(cut_at < 0, -1, cut_at + base))
                    continue
                square = []
                for v in (fall * content, w0):
                    square.append(None if v is None else np.zeros((n, n)))
                    if v is not None:
                        square[-1][i, j] = v
                limit = np.nan if w0 is not None else float(getattr(p.stop, "limit", 1.0))
                held.setdefault(shape(p), []).append((k, films[x], base, *square, limit, of["a"], of["b"]))
                used += n * n
                if used >= room:
                    cut_held()
                    used = 0
        cut_held()
        k, film, lo, hi, depth, ncut, cut_at = (np.concatenate(z) for z in zip(*out, strict=True))
        leaf = cut_at < 0
        arrays = [pa.array(k, pa.int32()), pa.array(film, pa.int64()), *[pa.array(z, pa.int32()) for z in (lo, hi, depth)], pa.array(ncut, pa.float64(), mask=leaf), pa.array(cut_at, pa.int32(), mask=leaf)]
        return pa.Table.from_arrays(arrays, ["variant", "film_id", "lo", "hi", "depth", "ncut", "cut_at"])

    flat = shots.where("film_id is not null").select(
        F.col("film_id").cast("long").alias("film_id"), "shot_no", "a", "b", "m", "n_frames", "activity", F.transform("keyframes", lambda x: x["n_px"]).alias("px"),
        F.flatten(F.transform("keyframes", lambda x: x["hist"])).alias("hist"), *[F.col(x).alias(f"_x_{x}") for x in extra],
    )
    return flat.groupBy(F.floor(F.col("film_id") / together)).applyInArrow(run, f"variant int, {_SEGMENTS}")


def scenes_of(segments: DataFrame) -> DataFrame:
    """(film_id, scene_no, first_shot, last_shot): the leaves in order."""
    w = Window.partitionBy("film_id").orderBy("lo")
    return segments.where("cut_at is null").select("film_id", F.row_number().over(w).cast("int").alias("scene_no"), F.col("lo").alias("first_shot"), F.col("hi").alias("last_shot"))


def cut_tree(segments: DataFrame) -> DataFrame:
    """Each split with its parent: (film_id, lo, hi, depth, ncut, cut_at, parent_lo, parent_hi); the parent is the split one level up that holds it."""
    s = segments.where("cut_at is not null")
    q = s.select("film_id", F.col("lo").alias("parent_lo"), F.col("hi").alias("parent_hi"), (F.col("depth") + 1).alias("depth"))
    t = s.join(q, ["film_id", "depth"], "left").where((F.col("depth") == 0) | ((F.col("lo") >= F.col("parent_lo")) & (F.col("hi") <= F.col("parent_hi"))))
    return t.select("film_id", "lo", "hi", "depth", "ncut", "cut_at", "parent_lo", "parent_hi")


def _by_film(edges: DataFrame, shots: DataFrame, schema: str, make) -> DataFrame:
    """make(W matrix, shots rows) -> rows without film_id; W is dense: a film of more than MOST_SHOTS shots ends the query."""
    import pandas as pd

    most = MOST_SHOTS
    names = [x.split()[0] for x in schema.split(", ")]

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        import numpy as np

        right = right.sort_values("shot_no")
        n = len(right)
        if not n:
            return pd.DataFrame([], columns=["film_id", *names])
        if n > most:
            raise ValueError(f"a film of {n} shots: this cut holds its matrix and takes {most} at most; recursive_cut() has no such bound")
        w = np.zeros((n, n))
        base = int(right["shot_no"].iloc[0])
        i, j = left["i"].to_numpy(np.int64) - base, left["j"].to_numpy(np.int64) - base
        w[i, j] = w[j, i] = left["w"].to_numpy(float)
        out = pd.DataFrame(make(w, base), columns=names)
        out.insert(0, "film_id", int(right["film"].iloc[0]))
        return out

    return edges.groupBy("film_id").cogroup(shots.select(F.col("film_id").alias("film"), "shot_no").groupBy("film")).applyInPandas(run, f"film_id long, {schema}")


def exhaustive_cut(edges: DataFrame, shots: DataFrame, most: int = 24) -> DataFrame:
    """(film_id, side, score): the best of all two-way cuts of a film, contiguous or not; side: bits of the shots of shot 0's side. Time doubles with each shot, so a film
    of more than `most` shots ends the query with an error; a film of one shot has no cut."""

    def make(w, base):
        import numpy as np

        n = len(w)
        if n > most:
            raise ValueError(f"exhaustive_cut: a film of {n} shots is too large; at most {most} can be enumerated")
        if n < 2:
            return []
        deg, best = w.sum(axis=1), (np.inf, 0)
        for lo in range(1, 2 ** (n - 1), 1 << 16):
            masks = np.arange(lo, min(lo + (1 << 16), 2 ** (n - 1)), dtype=np.int64) * 2  # shot 0 stays on its side
            other = ((masks[:, None] >> np.arange(n)) & 1).astype(float)
            cut = ((1 - other) @ w * other).sum(axis=1)
            left, right = (1 - other) @ deg, other @ deg
            with np.errstate(divide="ignore", invalid="ignore"):
                s = np.round(np.where(left > 0, cut / left, 1.0) + np.where(right > 0, cut / right, 1.0), 12)
            k = int(s.argmin())
            if s[k] < best[0]:
                best = (float(s[k]), int(((1 << n) - 1) ^ masks[k]))
        return [(best[1], best[0])]

    return _by_film(edges, shots, "side long, score double", make)


def _free_cut(w, grid: int = 32):
    """(score, sides): the least score of all two-way cuts of a graph of weights w >= 0, rounded to 12 places as in exhaustive_cut(), and each shot's side. Of equal scores the
    cut of the least mask of side 1 (bits by shot, shot 0 on side 0).

    Branch and bound: shots are placed from the last to the first, side 0 before side 1, so cuts come in order of their masks. A score is under s if cut < s f / total, where
    f = a (total - a) and a is the degrees of one side. f is concave, so it is under each of its tangents, and a tangent is linear: with it, the least that the shots still to be
    placed can add along the chain of neighbours is known for each place beforehand. Where that is not under s with some tangent, no cut of the branch is. Nothing else is left out.
    """
    import numpy as np

    deg = w.sum(axis=1)
    # shots without weight change no score; they count only for cuts that leave a side without weight, whose score is 1
    kept, bare = np.flatnonzero(deg > 0), np.flatnonzero(deg <= 0).tolist()
    if not len(kept):
        return 2.0, [int(k == 1) for k in range(len(w))]
    full = range(len(w))
    w, deg, n = w[np.ix_(kept, kept)], deg[kept], len(kept)
    total, fixed = float(deg.sum()), 0 if kept[0] == 0 else n - 1

    def score(other):
        cut, left, right = float((1 - other) @ w @ other), float((1 - other) @ deg), float(other @ deg)
        return round((cut / left if left > 0 else 1.0) + (cut / right if right > 0 else 1.0), 12)

    at = np.arange(n)
    starts = [x for k in range(n) for x in (at > k, at == k)]
    best = min(score((~x if x[fixed] else x).astype(float)) for x in starts if x.any())
    found, next_ = None, np.append(np.diagonal(w, 1), 0.0)
    # tangents at u0 of the degrees of side 0 (the first half) and of side 1
    u0 = np.tile(np.linspace(0, total / 2, grid), 2)
    of = np.stack([np.arange(2 * grid) < grid, np.arange(2 * grid) >= grid]).astype(float)

    def bounds():
        # until a cut of the best score is met, equal ones count; the rest is room for rounding
        s = best + (0.5e-12 if found is None else -0.5e-12) + 1e-13 + 1e-12 * best
        slope = s / total * (total - 2 * u0)
        low = np.zeros((n, 2, 2 * grid))
        for t in range(n - 1):
            a = [low[t, k] - slope * deg[t] * of[k] + (np.inf if k and t == fixed else 0.0) for k in (0, 1)]
            low[t + 1] = np.minimum(a[0], a[1] + next_[t]), np.minimum(a[0] + next_[t], a[1])
        return low, s / total * u0**2, slope

    low, level, slope = bounds()
    # (shots to place, cut so far, degrees of either side, sides, weights to either side)
    stack = [(n, 0.0, (0.0, 0.0), (), np.zeros((2, n)))]
    while stack:
        t, cut, sums, sides, to = stack.pop()
        if not t:
            if any(sides):
                now = score(np.array(sides, float))
                if now < best or found is None and now == best:
                    best, found = now, sides
                    low, level, slope = bounds()
            continue
        i = t - 1
        for k in (1, 0):
            if k and i == fixed:
                continue
            c, v = cut + float(to[1 - k, i]), (sums[0] + (1 - k) * float(deg[i]), sums[1] + k * float(deg[i]))
            if ((low[i, k] + c - level - slope * (v[0] * of[0] + v[1] * of[1])) > 0).any():
                continue
            more = to.copy()
            more[k] += w[i]
            stack.append((i, c, v, (k, *sides), more))
    out = [(best, [0] * len(full))]
    for k, x in zip(kept.tolist(), found, strict=True):
        out[0][1][k] = x
    for sets in ([k for k in bare if k][:1], kept.tolist() if bare and bare[0] == 0 else []):
        if sets:
            out.append((1.0, [int(k in set(sets)) for k in full]))
    return min(out, key=lambda x: (x[0], x[1][::-1]))


def free_cut(edges: DataFrame, shots: DataFrame) -> DataFrame:
    """(film_id, shot_no, side INT, score): the best of all two-way cuts of a film, contiguous or not, as exhaustive_cut() gives it, for films of any number of shots: side 0 is
    that of shot 0. The search leaves out only what cannot be better. Where weights fall with time it is short; a film whose shots are all equally alike may take time
    that doubles with each shot. A film of one shot has no cut."""

    def make(w, base):
        if len(w) < 2:
            return []
        score, sides = _free_cut(w)
        return [(base + k, side, score) for k, side in enumerate(sides)]

    return _by_film(edges, shots, "shot_no int, side int, score double", make)


def spectral_cut(edges: DataFrame, shots: DataFrame, contiguous: bool = True) -> DataFrame:
    """(film_id, shot_no, side INT, score): a first cut by a sweep over all places of an order of the shots: that of the second generalised eigenvector of the graph, or (contiguous) that of time."""

    def make(w, base):
        import numpy as np

        n = len(w)
        if n < 2:
            return [(base + k, 0, None) for k in range(n)]
        deg = np.maximum(w.sum(axis=1), 1e-12)
        order = np.arange(n)
        if not contiguous:
            half = 1 / np.sqrt(deg)
            _, vec = np.linalg.eigh(np.eye(n) - half[:, None] * w * half[None, :])
            order = np.argsort(vec[:, 1] * half, kind="stable")
        # every place of the sweep, by running sums in that order
        p, d = w[np.ix_(order, order)], deg[order]
        cut, left = np.cumsum(np.triu(p).sum(axis=1) - np.tril(p).sum(axis=1))[:-1], np.cumsum(d)[:-1]
        s = np.round(cut / left + cut / (d.sum() - left), 12)
        best = (float(s.min()), int(s.argmin()))
        side = np.ones(n, int)
        side[order[: best[1] + 1]] = 0
        return [(base + k, int(side[k]), float(best[0])) for k in range(n)]

    return _by_film(edges, shots, "shot_no int, side int, score double", make)


def dp_partition(edges: DataFrame, shots: DataFrame, count: int) -> DataFrame:
    """(film_id, scene_no, first_shot, last_shot): of all contiguous partitions of a film into count scenes the one of the least sum of cut / association."""

    def make(w, base):
        import numpy as np

        n = len(w)
        k_max = min(count, n)
        deg = w.sum(axis=1)
        d, s2 = np.concatenate(([0], np.cumsum(deg))), np.zeros((n + 1, n + 1))
        s2[1:, 1:] = w.cumsum(axis=0).cumsum(axis=1)
        cost = np.full((n + 1, n + 1), np.inf)
        for a in range(n):
            b = np.arange(a + 1, n + 1)
            inside = s2[b, b] - s2[a, b] - s2[b, a] + s2[a, a]
            assoc = d[b] - d[a]
            with np.errstate(divide="ignore", invalid="ignore"):
                cost[a, b] = np.where(assoc > 0, (assoc - inside) / assoc, 1.0)
        best, back = cost[0].copy(), np.zeros((k_max + 1, n + 1), int)
        for k in range(2, k_max + 1):
            t = best[:, None] + cost
            back[k] = t.argmin(axis=0)
            best = t.min(axis=0)
        ends, at = [n], n
        for k in range(k_max, 1, -1):
            at = int(back[k][at])
            ends.append(at)
        ends = sorted({*ends, 0})
        return [(x + 1, base + a, base + b - 1) for x, (a, b) in enumerate(zip(ends, ends[1:], strict=False))]

    return _by_film(edges, shots, "scene_no int, first_shot int, last_shot int", make)


def work_counters(segments: DataFrame, edges: DataFrame) -> DataFrame:
    """(film_id, segments_scored, splits_scored, levels, edges, unconstrained): what recursion looked at, beside the two-way cuts that an unconstrained first step would have."""
    s = segments.where("lo < hi").groupBy("film_id").agg(
        F.count("*").alias("segments_scored"), F.sum(F.col("hi") - F.col("lo")).cast("long").alias("splits_scored"), (F.max("depth") + 1).cast("int").alias("levels"), F.max(F.col("hi") + 1).alias("n")
    )
    e = edges.groupBy("film_id").agg(F.count("*").alias("edges"))
    return s.join(e, "film_id", "left").select("film_id", "segments_scored", "splits_scored", "levels", F.coalesce("edges", F.lit(0)).alias("edges"), (F.pow(F.lit(2.0), F.col("n") - 1) - 1).alias("unconstrained"))


__all__ = ["Ceiling", "DecayNull", "Scenes", "Structureless"]
