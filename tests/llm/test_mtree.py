import math

import numpy as np
import pytest

from streamwalk.llm import mtree as M


def brute(rows, every, k):
    ok = [(i, [math.floor(1024 * float(np.float32(x))) for x in v]) for i, v in rows if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v)]
    out = []
    for q, a in ok:
        if q % every == 0:
            got = sorted((-sum(x * y for x, y in zip(a, b)), i) for i, b in ok if i != q and len(a) == len(b))[:k]
            out += [(q, r + 1, i, -s) for r, (s, i) in enumerate(got)]
    return sorted(out)


@pytest.mark.parametrize("small", [False, True])
def test_matches_brute_force(spark, monkeypatch, small):
    if small:
        monkeypatch.setattr(M, "TREE_ROWS", 60)
        monkeypatch.setattr(M, "QUERY_BLOCK", 3)
    rng = np.random.default_rng(1)
    base = rng.normal(size=(4, 8))
    rows = [(int(i), [float(np.float32(x)) for x in base[i % 4] + 0.3 * rng.normal(size=8)]) for i in range(400)]
    rows += [(500 + i, rows[7][1]) for i in range(150)]  # copies: ties
    rows += [(700, None), (701, [1.0] * 7 + [None]), (710, [float("nan")] * 8), (720, [float("inf")] + [0.0] * 7), (730, [0.0] * 8), (740, [1.0, 2.0]), (741, [3.0, 1.0]), (None, [1.0] * 8), (750, [])]
    df = spark.createDataFrame([(i, v, 3) for i, v in rows], "vec_id long, embedding array<float>, score int")
    got = sorted((r.query_id, r.rank, r.vec_id, r.score) for r in M.top_products(df, every=10, k=10).collect())
    assert got == brute(rows, 10, 10)


def test_bounds_spare_work():
    rng = np.random.default_rng(2)
    centres = rng.integers(-900, 900, (40, 16))
    x = (centres[rng.integers(0, 40, 6000)] + rng.integers(-30, 30, (6000, 16))).astype(np.int64)
    norm = float(np.sqrt((x.astype(float) ** 2).sum(axis=1).max())) + 1e-6
    tree = M.MTree.load(M.MTree(x, np.arange(6000), norm).dump())
    worked = 0
    for q in x[:20]:
        best, n = tree.search(q, 10, [])
        worked += n
        assert best == sorted((-int(s), i) for i, s in enumerate(x @ q))[:10]
    assert worked < 20 * 6000 * 0.7


def test_large_components_are_exact(spark):
    df = spark.createDataFrame([(0, [2.0**20, 1.0]), (1, [2.0**20, 1.0]), (2, [2.0**20, 1.0009765625])], "vec_id long, embedding array<double>")
    got = [(r.vec_id, r.score) for r in M.top_products(df).orderBy("rank").collect()]
    assert got == [(2, 2**60 + 1024 * 1025), (1, 2**60 + 1024 * 1024)]


def test_empty_table(spark):
    assert M.top_products(spark.createDataFrame([], "vec_id long, embedding array<float>")).collect() == []


def test_each_row_of_a_repeated_query_id_gets_a_list(spark):
    rows = [(0, [1.0, 2.0]), (0, [1.0, 2.0]), (1, [3.0, 1.0]), (2, [2.0, 2.0]), (3, [0.0, 1.0])]
    got = sorted(map(tuple, M.top_products(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), k=2, scale=1).collect()))
    assert got == [(0, 1, 2, 6), (0, 1, 2, 6), (0, 2, 1, 5), (0, 2, 1, 5)]
