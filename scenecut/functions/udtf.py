"""Table functions for SQL users."""

from __future__ import annotations

import re

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="frame_no bigint, place int")
class ShotFrames:
    """shot_frames(a, b): the frames of a shot, counted from 0."""

    def eval(self, a: int, b: int):
        if a is not None and b is not None:
            for k in range(a, b + 1):
                yield k, k - a


@udtf(returnType="k int, cut double, score double")
class SplitCurve:
    """split_curve(n, weights): scores of all splits of a film of n shots, given its upper triangle row by row."""

    def eval(self, n: int, weights: list):
        fwd, back, at = [0.0] * n, [0.0] * n, 0
        for i in range(n):
            for j in range(i + 1, n):
                fwd[i] += weights[at]
                back[j] += weights[at]
                at += 1
        total, cut, left = sum(fwd) + sum(back), 0.0, 0.0
        for k in range(n - 1):
            cut, left = cut + fwd[k] - back[k], left + fwd[k] + back[k]
            right = total - left
            yield k, cut, (cut / left if left else 1.0) + (cut / right if right else 1.0)


@udtf(returnType="place int, tag string")
class TagStream:
    """tag_stream(html): start tags in order."""

    def eval(self, html: str):
        for k, m in enumerate(re.finditer(r"<([a-zA-Z][a-zA-Z0-9]*)", html or "")):
            yield k, m[1].lower()


def register(spark: SparkSession) -> None:
    for name, f in (("shot_frames", ShotFrames), ("split_curve", SplitCurve), ("tag_stream", TagStream)):
        spark.udtf.register(name, f)
