"""The best of all two-way cuts, for films that no mask of bits can name."""

import random

import pytest


def _masks(w):
    """(score, mask) of the best cut by trying all, with the least mask of equal scores."""
    n, best = len(w), (9.0, 0)
    for m in range(2, 2**n, 2):
        side = [(m >> k) & 1 for k in range(n)]
        cut, sums = sum(w[i][j] for i in range(n) for j in range(n) if side[i] < side[j]), [sum(sum(w[i]) for i in range(n) if side[i] == s) for s in (0, 1)]
        score = round(sum(cut / x if x > 0 else 1.0 for x in sums), 9)
        best = min(best, (score, m))
    return best


@pytest.mark.parametrize("kind", ["near", "any", "whole", "sparse", "bare"])
def test_free_cut_is_the_best_of_all_masks(kind):
    import numpy as np

    from scenecut.operators import ncut as N

    rng = random.Random(kind)
    for _ in range(12):
        n = rng.randint(2, 7)
        w = np.zeros((n, n))
        bare = {k for k in range(n) if kind == "bare" and rng.random() < 0.4}
        for i in range(n):
            for j in range(i + 1, n):
                x = {"near": 5.0 ** -((j - i) ** 2) * rng.uniform(0.2, 2), "whole": rng.randint(0, 2), "sparse": rng.choice([0, 0, 0, 0.25, 1])}.get(kind, rng.random())
                w[i, j] = w[j, i] = 0 if {i, j} & bare else x
        score, sides = N._free_cut(w)
        want = _masks(w.tolist())
        assert score == pytest.approx(want[0], abs=1e-9)
        assert sum(x << k for k, x in enumerate(sides)) == want[1]


def test_free_cut_of_a_long_film(spark):
    from scenecut.operators import ncut as N

    n = 150  # all links of neighbours are 1 but one; shots 40 and 42 are held by one another more than by what lies around them
    weights = {(i, i + 1): 0.05 if i == 70 else 1.0 for i in range(n - 1)} | {(40, 42): 3.0}
    edges = spark.createDataFrame([(0, i, j, w) for (i, j), w in weights.items()], "film_id long, i int, j int, w double")
    rows = N.free_cut(edges, spark.createDataFrame([(0, k) for k in range(n)], "film_id long, shot_no long")).collect()
    assert sorted((r.shot_no, r.side) for r in rows) == [(k, int(k > 70)) for k in range(n)]
    left = sum(w * ((i <= 70) + (j <= 70)) for (i, j), w in weights.items())
    right = sum(w * ((i > 70) + (j > 70)) for (i, j), w in weights.items())
    assert rows[0].score == pytest.approx(0.05 / left + 0.05 / right)


def test_query_takes_films_of_more_than_24_shots(spark, tmp_path):
    from scenecut.registry import QUERIES

    rng = random.Random(4)
    sizes = {0: 300, 1: 1300}
    rows = [(1000 * label + k, [rng.random() for _ in range(64)], label) for label, n in sizes.items() for k in range(n)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    cuts = {r.film_id: r for r in QUERIES["exhaustive_cut"](spark, str(tmp_path)).collect()}
    sides = {}
    for r in QUERIES["exhaustive_cut_sides"](spark, str(tmp_path)).collect():
        sides.setdefault(r.film_id, {})[r.shot_no] = r.side
        assert r.score == cuts[r.film_id].score
    assert {k: len(x) for k, x in sides.items()} == {0: 30, 1: 130}
    for film, x in sides.items():
        mask = sum(1 << k for k, side in x.items() if side == 0)
        assert cuts[film].side == (mask if mask < 1 << 63 else None)
