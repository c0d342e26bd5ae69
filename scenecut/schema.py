"""Fixed schemas and their check."""

from __future__ import annotations

from pyspark.sql import DataFrame

PIXEL = "film_id long, frame_no long, h int, s int, v int"
FRAME = "film_id long, frame_no long, t_sec double, n_px long, hist array<bigint>"
KEYFRAMES = "array<struct<frame_no:bigint,n_px:bigint,hist:array<bigint>>>"
SHOT = f"film_id long, shot_no int, a long, b long, m long, n_frames long, activity double, keyframes {KEYFRAMES}"
EDGE = "film_id long, i int, j int, w double"
SEGMENT = "film_id long, lo int, hi int, depth int, ncut double, cut_at int"
SCENE = "film_id long, scene_no int, first_shot int, last_shot int, a long, b long, t_start double, t_end double"
TRUTH = "film_id long, scene_no int, start_frame long, title string, source string"


def require(df: DataFrame, schema: str) -> DataFrame:
    """df, if it has the schema's columns with the schema's types (more are welcome); else an error that names what is wrong."""
    have = {c: t.replace("bigint", "long") for c, t in df.dtypes}
    depth, parts, cur = 0, [], ""
    for ch in schema:
        depth += (ch == "<") - (ch == ">")
        if ch == "," and not depth:
            parts.append(cur)
            cur = ""
        else:
            cur += ch
    for part in [*parts, cur]:
        name, kind = part.strip().split(" ", 1)
        kind = kind.strip().replace("bigint", "long")
        if have.get(name) != kind:
            raise ValueError(f"column {name} should be {kind}, is {have.get(name, 'missing')}")
    return df
