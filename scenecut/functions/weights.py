"""Affinity of two shots as columns."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from scenecut.functions.colour import hist_overlap

DECAYS = ("gauss", "laplace", "linear", "none")


def decay(delta: Column, sigma: Column, d: float = 20.0, kind: str = "gauss") -> Column:
    """Weight of a distance between middle frames, 1 at none: gauss exp(-(delta/sigma)^2/d), laplace exp(-(delta/sigma)/d),
    linear 1 - delta/(sigma d) down to 0, none 1."""
    z = F.abs(delta) / sigma
    if kind == "gauss":
        return F.exp(-(z * z) / F.lit(float(d)))
    if kind == "laplace":
        return F.exp(-z / F.lit(float(d)))
    if kind == "linear":
        return F.greatest(F.lit(0.0), 1 - z / F.lit(float(d)))
    if kind == "none":
        return F.lit(1.0)
    raise ValueError(f"decay {kind}")


def band_radius(sigma: Column, d: float, eps: float, kind: str, most: float = 2.0) -> Column:
    """The distance beyond which no weight can reach eps, as contents are at most `most`."""
    import math

    factor = {"gauss": math.sqrt(d * math.log(most / eps)), "laplace": d * math.log(most / eps), "linear": float(d)}
    if kind not in factor:
        raise ValueError("without a decay there is no band")
    return sigma * F.lit(factor[kind])


def activity_affinity(x: Column, y: Column) -> Column:
    """2 min / sum; two shots without any activity are equally calm: 1."""
    return F.when(x + y == 0, 1.0).otherwise(2 * F.least(x, y) / F.nullif(x + y, F.lit(0.0)))


def length_affinity(x: Column, y: Column) -> Column:
    return activity_affinity(x.cast("double"), y.cast("double"))


def colour_affinity(ki: Column, kj: Column, rule: str = "max", size: int = 16) -> Column:
    """Overlap of two key-frame sets: the greatest of all pairs, their mean, or that of the first frames only (sets of one, as the middle frame's)."""
    if rule == "middle":
        return hist_overlap(ki[0]["hist"], ki[0]["n_px"], kj[0]["hist"], kj[0]["n_px"], size)
    pairs = F.flatten(F.transform(ki, lambda p: F.transform(kj, lambda q: hist_overlap(p["hist"], p["n_px"], q["hist"], q["n_px"], size))))
    if rule == "max":
        return F.array_max(pairs)
    if rule == "mean":
        return F.aggregate(pairs, F.lit(0.0), lambda s, x: s + x) / F.nullif(F.size(pairs), F.lit(0))
    raise ValueError(f"pair rule {rule}")


def content_affinity(parts: dict[str, Column], channels: tuple[str, ...], weights: tuple[float, ...]) -> Column:
    """Weighted sum of the named parts."""
    return reduce(lambda a, b: a + b, [parts[c] * F.lit(float(w)) for c, w in zip(channels, weights, strict=True)])


def timecode(seconds: Column) -> Column:
    """HH:mm:ss of a number of seconds."""
    s = F.floor(seconds).cast("long")
    return F.concat_ws(":", *[F.lpad(x.cast("string"), 2, "0") for x in (F.floor(s / 3600), F.floor(s % 3600 / 60), s % 60)])


SQL_FUNCTIONS = {
    "activity_affinity": ("x DOUBLE, y DOUBLE", "DOUBLE", "CASE WHEN x + y = 0 THEN 1.0D ELSE 2 * least(x, y) / nullif(x + y, 0) END"),
    "time_decay": ("delta DOUBLE, sigma DOUBLE, d DOUBLE", "DOUBLE", "exp(-(delta / sigma) * (delta / sigma) / d)"),
    "timecode": ("seconds DOUBLE", "STRING", "concat_ws(':', lpad(floor(seconds / 3600), 2, '0'), lpad(floor(seconds % 3600 / 60), 2, '0'), lpad(floor(seconds) % 60, 2, '0'))"),
    "hist_overlap": (
        "h1 ARRAY<BIGINT>, n1 BIGINT, h2 ARRAY<BIGINT>, n2 BIGINT", "DOUBLE",
        "(" + " + ".join(f"least(h1[{k}] * n2, h2[{k}] * n1)" for k in range(16)) + ") / nullif(3 * n1 * n2, 0)",
    ),
}


def register(spark) -> None:
    """Names for SQL: the analyzer puts their bodies in place, so nothing is called row by row."""
    for name, (args, kind, body) in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
