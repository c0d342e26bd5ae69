"""Colour of frames: spaces, bins, histograms of integer counts, and measures between two of them."""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

MARGINAL, JOINT = "marginal", "joint"


def _sum(cols: list[Column]) -> Column:
    return reduce(lambda a, b: a + b, cols)


def rgb_to_hsv(r: Column, g: Column, b: Column) -> Column:
    """struct(h 0..360, s 0..1, v 0..1) of channels 0..255; greys have hue and saturation 0."""
    r, g, b = (x.cast("double") / 255 for x in (r, g, b))
    top, low = F.greatest(r, g, b), F.least(r, g, b)
    span = top - low
    h = F.when(span == 0, 0.0).when(top == r, F.pmod((g - b) / F.nullif(span, F.lit(0.0)), F.lit(6.0))).when(top == g, (b - r) / F.nullif(span, F.lit(0.0)) + 2).otherwise((r - g) / F.nullif(span, F.lit(0.0)) + 4)
    return F.struct((h * 60).alias("h"), F.when(top == 0, 0.0).otherwise(span / F.nullif(top, F.lit(0.0))).alias("s"), top.alias("v"))


def hsv_bins(hsv: Column, bins: tuple[int, int, int] = (8, 4, 4)) -> Column:
    """struct(h, s, v INT): equal bins; the upper edge belongs to the last."""
    h, s, v = (hsv[k] / top for k, top in (("h", 360.0), ("s", 1.0), ("v", 1.0)))
    cut = lambda x, n: F.least(F.floor(x * n), F.lit(n - 1)).cast("int")
    return F.struct(*[cut(x, n).alias(k) for k, x, n in zip("hsv", (h, s, v), bins, strict=True)])


def _slots(bins: tuple[int, int, int], layout: str) -> list[Column]:
    """One condition for each bin of a histogram, over columns h, s, v."""
    h, s, v = (F.col(c) for c in "hsv")
    if layout == JOINT:
        return [(h == i) & (s == j) & (v == k) for i in range(bins[0]) for j in range(bins[1]) for k in range(bins[2])]
    return [c == i for c, n in ((h, bins[0]), (s, bins[1]), (v, bins[2])) for i in range(n)]


def frame_histograms(px: DataFrame, bins: tuple[int, int, int] = (8, 4, 4), layout: str = MARGINAL, fps: float = 29.97, keys: tuple[str, ...] = ()) -> DataFrame:
    """Frames of pixels: counts side by side (marginal) or by triple (joint). Partial counts combine before the shuffle, so pixels never cross the network."""
    counts = F.array(*[F.count_if(c) for c in _slots(bins, layout)])
    return px.groupBy("film_id", "frame_no", *keys).agg(F.count("*").alias("n_px"), counts.alias("hist")).select("film_id", "frame_no", *keys, (F.col("frame_no") / F.lit(fps)).alias("t_sec"), "n_px", "hist")


def region_histograms(px: DataFrame, regions: Column, bins: tuple[int, int, int] = (8, 4, 4), fps: float = 29.97) -> DataFrame:
    """Frames of pixels, one histogram for each region of the frame; pixels whose region is null are left out."""
    return frame_histograms(px.withColumn("region", regions).where("region is not null"), bins, MARGINAL, fps, ("region",))


def rolling_histograms(px: DataFrame, pixels: int, bins: tuple[int, int, int] = (8, 4, 4), fps: float = 29.97, keep: tuple[str, ...] = (), within: tuple[str, ...] = ()) -> DataFrame:
    """A frame for each pixel of a table reel: the histogram of it and the pixels - 1 before it in its film, and in its run of the columns `within`."""
    w = Window.partitionBy("film_id", *within).orderBy("frame_no").rowsBetween(-(pixels - 1), 0)
    if pixels == 1:
        n, counts = F.lit(1).cast("long"), [c.cast("long") for c in _slots(bins, MARGINAL)]
    else:
        n, counts = F.count("*").over(w), [F.sum(c.cast("long")).over(w) for c in _slots(bins, MARGINAL)]
    return px.select("film_id", "frame_no", (F.col("frame_no") / F.lit(float(fps))).alias("t_sec"), n.alias("n_px"), F.array(*counts).alias("hist"), *keep)


def normalise(hist: Column, n_px: Column, parts: int = 3) -> Column:
    """Shares of a histogram: each of its marginals sums to 1 / parts, so all of it to 1."""
    return F.transform(hist, lambda c: c / F.nullif(parts * n_px, F.lit(0)))


def hist_overlap(h1: Column, n1: Column, h2: Column, n2: Column, size: int = 16, parts: int = 3) -> Column:
    """Intersection of two normalised histograms, 0..1. Integer until the one division, so it is exact. A loop over the arrays: unrolled, it makes methods that
    are too large for the JVM to compile, and takes many times as long."""
    common = F.aggregate(F.zip_with(h1, h2, lambda a, b: F.least(a * n2, b * n1)), F.lit(0).cast("long"), lambda s, x: s + x)
    return common / F.nullif(parts * n1 * n2, F.lit(0))


def hist_l1(h1: Column, n1: Column, h2: Column, n2: Column, size: int = 16, parts: int = 3) -> Column:
    return _sum([F.abs(h1[k] * n2 - h2[k] * n1) for k in range(size)]) / F.nullif(parts * n1 * n2, F.lit(0))


def hist_chi2(h1: Column, n1: Column, h2: Column, n2: Column, size: int = 16, parts: int = 3) -> Column:
    p = [(h1[k] / F.nullif(parts * n1, F.lit(0)), h2[k] / F.nullif(parts * n2, F.lit(0))) for k in range(size)]
    return _sum([F.when(a + b == 0, 0.0).otherwise((a - b) * (a - b) / F.nullif(a + b, F.lit(0.0))) for a, b in p])


def hist_cosine(h1: Column, h2: Column, size: int = 16) -> Column:
    dot = lambda x, y: _sum([x[k] * y[k] for k in range(size)]).cast("double")
    return dot(h1, h2) / F.nullif(F.sqrt(dot(h1, h1)) * F.sqrt(dot(h2, h2)), F.lit(0.0))


def rgb_to_luv(r: Column, g: Column, b: Column) -> Column:
    """struct(l, u, v) of sRGB channels 0..255 under the D65 white."""
    lin = [F.when(x <= 0.04045, x / 12.92).otherwise(F.pow((x + 0.055) / 1.055, F.lit(2.4))) for x in (c.cast("double") / 255 for c in (r, g, b))]
    # fixed values: sRGB to XYZ
    x, y, z = (_sum([k * c for k, c in zip(row, lin, strict=True)]) for row in ((0.4124564, 0.3575761, 0.1804375), (0.2126729, 0.7151522, 0.0721750), (0.0193339, 0.1191920, 0.9503041)))
    white_u, white_v = 0.19783000664283681, 0.46831999493879100
    den = x + 15 * y + 3 * z
    up, vp = F.when(den == 0, white_u).otherwise(4 * x / F.nullif(den, F.lit(0.0))), F.when(den == 0, white_v).otherwise(9 * y / F.nullif(den, F.lit(0.0)))
    light = F.when(y > (6 / 29) ** 3, 116 * F.cbrt(y) - 16).otherwise((29 / 3) ** 3 * y)
    return F.struct(light.alias("l"), (13 * light * (up - white_u)).alias("u"), (13 * light * (vp - white_v)).alias("v"))


def luv_distance(p: Column, q: Column) -> Column:
    return F.sqrt(_sum([(p[k] - q[k]) * (p[k] - q[k]) for k in ("l", "u", "v")]))


def bin_centre_luv(hist: Column, n_px: Column, bins: tuple[int, int, int] = (8, 4, 4)) -> Column:
    """struct(l, u, v) of the colour in the middle of a marginal histogram's mean hue vector, saturation and value."""
    import math

    def mean(at: int, n: int, f) -> Column:
        return _sum([hist[at + k] * F.lit(float(f(k, n))) for k in range(n)]) / F.nullif(n_px, F.lit(0))

    x = mean(0, bins[0], lambda k, n: math.cos(2 * math.pi * (k + 0.5) / n))
    y = mean(0, bins[0], lambda k, n: math.sin(2 * math.pi * (k + 0.5) / n))
    s = mean(bins[0], bins[1], lambda k, n: (k + 0.5) / n) * F.sqrt(x * x + y * y)
    v = mean(bins[0] + bins[1], bins[2], lambda k, n: (k + 0.5) / n)
    hue = F.pmod(F.atan2(y, x) / (2 * math.pi) * 6, F.lit(6.0))
    return let(F.struct(hue.alias("h"), s.alias("s"), v.alias("v")), lambda c: let(_hsv_to_rgb(c), lambda q: rgb_to_luv(q["r"], q["g"], q["b"])))


def let(value: Column, body) -> Column:
    """body(value), value evaluated once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def _hsv_to_rgb(c: Column) -> Column:
    """struct(r, g, b 0..255) of struct(h 0..6, s, v 0..1)."""
    f = c["h"] - F.floor(c["h"])
    v = c["v"]
    p, q, t = v * (1 - c["s"]), v * (1 - c["s"] * f), v * (1 - c["s"] * (1 - f))
    sector = F.least(F.floor(c["h"]), F.lit(5)).cast("int") + 1
    pick = lambda *six: (F.element_at(F.array(*six), sector) * 255)
    return F.struct(pick(v, q, p, p, t, v).alias("r"), pick(t, v, v, q, p, p).alias("g"), pick(p, p, t, v, v, q).alias("b"))


def image_histogram(bins: tuple[int, int, int] = (8, 4, 4)):
    """A function (data BINARY, channels INT) -> ARRAY<BIGINT>: the marginal histogram of raw 8-bit samples, channel order RGB, Arrow-batched; the one
    place where Python sees frames. Null data: null."""
    import colorsys

    @F.pandas_udf("array<bigint>")
    def run(data: pd.Series, channels: pd.Series) -> pd.Series:
        import numpy as np

        def one(raw, n):
            if raw is None:
                return None
            n = int(n)
            px = np.frombuffer(raw, np.uint8)[: len(raw) // n * n].reshape(-1, n)
            rgb, counts = (np.repeat(px[:, :1], 3, axis=1) if n == 1 else px[:, :3]), np.zeros(sum(bins), np.int64)
            colours, often = np.unique(rgb, axis=0, return_counts=True)
            for (r, g, b), k in zip(colours.tolist(), often.tolist(), strict=True):
                h, s, v = colorsys.rgb_to_hsv(r / 255, g / 255, b / 255)
                for at, x, m in ((0, h, bins[0]), (bins[0], s, bins[1]), (bins[0] + bins[1], v, bins[2])):
                    counts[at + min(int(x * m), m - 1)] += k
            return counts.tolist()

        return pd.Series([one(d, n) for d, n in zip(data, channels, strict=True)])

    return run
