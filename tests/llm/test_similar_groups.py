"""The pipeline's near-duplicate stage against all pairs of small fixtures."""

import random
from itertools import combinations

import pytest

SCHEMA = "doc_id long, text string, source string"


def shingles(text):
    w = (text or "").encode().lower().split()
    return {b" ".join(w[k : k + 5]) for k in range(max(1, len(w) - 4))}


def classes(rows):
    """doc_id -> least doc_id reachable, by fingerprints within 4 bits or shingles that agree to 0.8."""
    from scenecut.llm.simhash import fingerprint

    items = [(r.doc_id, shingles(r.text), fingerprint((r.text or "").encode(), 5)) for r in rows if r.doc_id is not None]
    root = {i: i for i, _, _ in items}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for (i, s, f), (j, t, g) in combinations(items, 2):
        if 5 * len(s & t) >= 4 * len(s | t) or (f ^ g).bit_count() <= 4:
            a, b = sorted((find(i), find(j)))
            root[b] = a
    return {i: find(i) for i in root}


def edited(rng, text, share):
    return " ".join(rng.choice("qrstuv") if rng.random() < share else w for w in text.split())


@pytest.fixture(scope="module")
def rows():
    rng = random.Random(5)
    make = lambda n: " ".join(f"w{rng.randrange(400)}" for _ in range(n))
    out = [make(rng.randint(1, 200)) for _ in range(40)]
    for base in (make(120), make(300), make(30)):  # a family whose members agree with each other to 0.5 and more
        out += [base, *(edited(rng, base, 0.015) for _ in range(25))]
    chain = make(150).split()
    out += [" ".join(chain[k : k + 120]) for k in range(0, 30, 5)]  # neighbours agree, ends do not
    out += [None, "", " \n", out[0].upper(), out[0].replace(" ", "\n"), "a b", "A B", "z" * 9000, make(4000)]
    rng.shuffle(out)
    return out


def test_classes_equal_all_pairs(spark, rows):
    from scenecut.llm.simhash import similar_groups

    docs = spark.createDataFrame([(k * 7 % 1009, t, "s") for k, t in enumerate(rows)] + [(None, "no id", "s"), (14, rows[2], "s")], SCHEMA)
    want = classes(docs.collect())
    for rounds in (None, 6):
        got = similar_groups(docs, rounds=rounds).collect()
        assert len(got) == len(want) and {r.doc_id: r.component_id for r in got} == want
    assert similar_groups(docs.limit(0)).count() == 0


def test_alike_decides_at_the_threshold(spark):
    from scenecut.llm.simhash import alike, packed

    a = " ".join(f"v{k}" for k in range(13))  # nine shingles
    texts = {1: a, 2: " ".join(a.split()[:12]), 3: " ".join(a.split()[2:]), 4: a.upper(), 5: None, 6: " "}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    pairs = list(combinations(sorted(texts), 2))
    want = {p for p in pairs if 5 * len(shingles(texts[p[0]]) & shingles(texts[p[1]])) >= 4 * len(shingles(texts[p[0]]) | shingles(texts[p[1]]))}
    assert {tuple(r) for r in alike(spark.createDataFrame(pairs, "a long, b long"), packed(docs)).collect()} == want


def test_stage_on_a_table(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    want = classes(docs.collect())
    got = {r.doc_id for r in corpus_pipeline.near_dedup(spark, docs, sf).select("doc_id").collect()}
    assert got == set(want.values())
