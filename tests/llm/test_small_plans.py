"""The driver keeps what it plans: links and groups have to plan little, and give the same."""

import random

from scenecut.llm import simhash


def test_links_plan_is_small_and_pairs_are_all(spark):
    rng, points = random.Random(5), set()
    for _ in range(12):
        base = rng.getrandbits(64)
        points.add(base)
        points.update(base ^ sum(1 << k for k in rng.sample(range(64), rng.randint(1, 6))) for _ in range(8))
    # differences in one block, and in four blocks that lie together
    points |= {0, 0b1111, 1 << 63, (1 << 8) | (1 << 16) | (1 << 24) | (1 << 32), 0b11111}
    signed = sorted(x - (1 << 64) if x >> 63 else x for x in points)
    found = simhash.links(spark.createDataFrame([(x,) for x in signed], "fp long"))
    want = sorted((x, y) for x in signed for y in signed if x < y and ((x ^ y) & (2**64 - 1)).bit_count() <= 4)
    assert sorted(map(tuple, found.collect())) == want
    plan = found._jdf.queryExecution().toString()
    assert plan.count(" WHEN ") <= 80  # 350 with a branch for each choice of blocks


def test_similar_groups_run_few_jobs(spark):
    docs = spark.createDataFrame([(k, " ".join(f"w{(k // 2) * 31 + i}" for i in range(40)) + (" x" if k % 2 else "")) for k in range(40)], "doc_id long, text string")
    spark.sparkContext.setJobGroup("few jobs", "few jobs")
    try:
        rows = {r.doc_id: r.component_id for r in simhash.similar_groups(docs).collect()}
        jobs = len(spark.sparkContext.statusTracker().getJobIdsForGroup("few jobs"))
    finally:
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert rows == {k: k - k % 2 for k in range(40)}
    assert jobs <= 76  # 82 when links of fingerprints were made components by themselves
