"""Spark sizes a row of an explode as its source's: tables of many rows a point must not be broadcast for that, whatever the threshold."""

from scenecut.llm import simhash


def _broadcast_of_many(df) -> list[str]:
    """Nodes that make several rows of one between a broadcast of the final plan and the shuffle below it, whose size is known."""
    df.collect()
    found, inside, known = [], None, None
    for line in df._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0].splitlines():
        depth = len(line) - len(line.lstrip(" :+-*|"))
        known = None if known is not None and depth <= known else known
        inside = None if inside is not None and depth <= inside else inside
        if inside is None:
            inside = depth if "BroadcastExchange" in line else None
        elif known is None:
            known = depth if " Exchange " in line else None
            found += [line] if "Generate" in line or "MapInArrow" in line else []
    return found


def test_keys_of_points_are_not_broadcast(spark):
    points = spark.range(500).selectExpr("xxhash64(id) as fp").repartition(3)
    assert not _broadcast_of_many(simhash.links(points))
