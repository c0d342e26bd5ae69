"""Texts of equal sets of shingles, but for a line that recurs more often in one."""

import random


def test_recurring_lines_do_not_part_alike_texts(spark):
    from scenecut.llm.simhash import fingerprint, similar_groups

    rng = random.Random(3)
    texts = []
    for _ in range(60):
        body, line = ([f"{c}{rng.randrange(10**6)}" for _ in range(n)] for c, n in (("w", 600), ("l", 8)))
        texts += [" ".join(body + line), " ".join(body + line * 28)]
    far = sum((fingerprint(texts[k].encode(), 5) ^ fingerprint(texts[k + 1].encode(), 5)).bit_count() > 22 for k in range(0, 120, 2))
    assert far > 10
    got = {r.doc_id: r.component_id for r in similar_groups(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    missed = sum(got[k] != got[k + 1] for k in range(0, 120, 2))
    assert not missed, f"{missed} of 60 pairs missed, {far} of them over 22 bits apart"
    assert len(set(got.values())) == 60
