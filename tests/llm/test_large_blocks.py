"""Min-hash blocks of many members: no pair of one is left out."""

import random
from itertools import combinations

N = 2000


def family():
    """Texts with a long common template and an own end each, strangers to each other at 0.77; the last 100 share six words of their end with a text of the middle: 0.81."""
    rng = random.Random(11)
    template = [f"t{k}" for k in range(204)]
    ends = [[f"e{rng.randrange(10**6)}" for _ in range(30)] for _ in range(N)]
    planted = {N - 1 - k: 1000 + k for k in range(100)}
    for j, i in planted.items():
        ends[j][:6] = ends[i][:6]
    return [" ".join(template + e) for e in ends], planted


def test_a_family_of_thousands_equals_all_pairs(spark):
    """distance=0: at 4 bits chance fingerprint links make such a family one component, which hides what its blocks miss."""
    from scenecut.llm.simhash import fingerprint, similar_groups

    texts, planted = family()
    words = [t.split() for t in texts]
    sets = [{" ".join(w[k : k + 5]) for k in range(len(w) - 4)} for w in words]
    prints = [fingerprint(t.encode(), 5) for t in texts]
    root = list(range(N))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    alike = set()
    for i, j in combinations(range(N), 2):
        n = len(sets[i] & sets[j])
        if 5 * n >= 4 * (len(sets[i]) + len(sets[j]) - n):
            alike.add((i, j))
        elif prints[i] != prints[j]:
            continue
        a, b = sorted((find(i), find(j)))
        root[b] = a
    assert alike >= {(j, i) for i, j in planted.items()}
    got = {r.doc_id: r.component_id for r in similar_groups(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), distance=0).collect()}
    missed = [p for p in alike if got[p[0]] != got[p[1]]]
    assert not missed, f"{len(missed)} of {len(alike)} pairs at 0.8 missed"
    assert got == {i: find(i) for i in range(N)}
