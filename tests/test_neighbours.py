import random

import duckdb
import pytest

from streamwalk.operators import neighbours
from streamwalk.sources.graphs import BUILDERS, graph


@pytest.mark.parametrize("odd", [False, True])
def test_knn_equals_sql(spark, tmp_path, monkeypatch, odd):
    """Several blocks, copies, ties; odd: null vectors, null and infinite elements, other lengths."""
    monkeypatch.setattr(neighbours, "BLOCK", 60)
    monkeypatch.setattr(neighbours, "STRIP", 16)
    rng = random.Random(3)
    rows = [(i * 3, [rng.choice((-1.5, -0.1, 0.3, 0.7, 2.25)) for _ in range(6)]) for i in range(150)]
    rows += [(1000 + i, rows[i % 2][1]) for i in range(60)] + [(2000 + i, [0.0] * 6) for i in range(4)]
    if odd:
        rows += [(3000, None), (3001, None), (3002, [None] * 6), (3003, [0.5, None, 1.5, 0.0, 2.0, 1.0]), (3004, [1.0, 2.0]), (3005, []), (3006, [float("inf"), 1.0, 0.0, 0.0, 0.0, 0.0]), (3007, [float("nan")] + [1.0] * 5)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").coalesce(1).write.parquet(str(tmp_path / "embeddings.parquet"))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{tmp_path}/embeddings.parquet/*.parquet'")
    assert sorted(map(tuple, graph(spark, str(tmp_path), "knn").edges.collect())) == sorted(con.execute(BUILDERS["knn"][1]).fetchall())


def test_few_vectors(spark):
    some = spark.createDataFrame([(1, [1.0]), (2, [2.0]), (None, [3.0])], "vec_id long, embedding array<float>")
    assert sorted(map(tuple, neighbours.nearest(some, 3).collect())) == [(1, 2), (2, 1)] and neighbours.nearest(some.limit(0), 3).isEmpty()
