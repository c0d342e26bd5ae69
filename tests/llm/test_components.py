"""Components of a graph: one task where its forest fits one, star contractions where not."""

import random

from pyspark.sql import functions as F


def plain(edges):
    root = {x: x for e in edges for x in e}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        x, y = sorted((find(a), find(b)))
        root[y] = x
    return {x: find(x) for e in edges if e[0] != e[1] for x in e}


def test_small_graphs_take_few_jobs_and_large_ones_the_same_roots(spark):
    from scenecut.llm.common import components

    rng = random.Random(3)
    edges = [(k, k + 1) for k in range(0, 400)] + [(9_000 + k, 8_000 + k // 3) for k in range(300)] + [(-5, 7_000), (7_000, -5), (6_000, 6_000)]
    edges += [(rng.randrange(20_000, 22_000), rng.randrange(20_000, 22_000)) for _ in range(900)]
    rng.shuffle(edges)
    df = spark.createDataFrame(edges, "a long, b long").repartition(7)
    context = spark.sparkContext
    context.setJobGroup("components", "")
    try:
        got = {r.node: r.root for r in components(df).collect()}
        jobs = len(context.statusTracker().getJobIdsForGroup("components"))
    finally:
        context.setLocalProperty("spark.jobGroup.id", None)
    assert got == plain(edges)
    assert jobs <= 12, jobs
    assert {r.node: r.root for r in components(df, in_a_task=0).collect()} == got


def test_a_partition_of_many_edges_is_folded_as_it_comes(spark):
    from scenecut.llm.common import components

    n = 1_300_000
    df = spark.range(n).coalesce(1).select((F.col("id") % 1000).alias("a"), ((F.col("id") * 7 + 13) % 1000).alias("b"))
    roots = {r.root for r in components(df).collect()}
    assert roots == set(plain({(k % 1000, (k * 7 + 13) % 1000) for k in range(1000)}).values())
