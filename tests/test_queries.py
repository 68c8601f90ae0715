"""Registered queries against DuckDB on the smallest tables."""

import duckdb
import pytest

from streamwalk import registry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Long walks and searches have tests of their own.
SLOW = {"mixing_cliques", "mixing_refused", "tester_error_rates", "sweep_bound", "exact_mixing_time_cycle", "power_l32_cliques", "pagerank_pages", "heavy_nodes", "heavy_quality", "pagerank_coverage", "bracket_contains_phi", "ledger_vs_bound", "progress_per_pass", "ablation_hop_length", "stitched_beats_single_steps", "bipartite_graphs", "dist_coverage", "l1_error", "batch_counts_endpoints", "batch_endpoints", "use_budget", "naive_batch", "stream_components", "stream_replay_walk"}


@pytest.fixture(scope="module")
def duck(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


def plain(v):
    if isinstance(v, float):
        return round(v, 5) + 0.0
    return tuple(map(plain, v)) if isinstance(v, (list, tuple)) else v


@pytest.mark.parametrize("name", [n for n in registry.oracle_sql() if n not in SLOW])
def test_equals_sql(spark, sf_dir, duck, name):
    df = registry.queries()[name](spark, sf_dir)
    columns = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=str)
    cur = duck.execute(registry.oracle_sql()[name])
    names = [d[0] for d in cur.description]
    assert sorted(names) == columns
    assert got == sorted((tuple(plain(r[names.index(c)]) for c in columns) for r in cur.fetchall()), key=str)


def test_entry_imports():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
