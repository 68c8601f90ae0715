"""Queries of the walk engine."""

from __future__ import annotations

from . import relational_queries, walk_queries, workload_queries
from .sources.graphs import BUILDERS
from .streaming import queries as stream_queries


def flagship(spark, sf_dir):
    return walk_queries.flagship(spark, sf_dir)


def queries():
    return {f"g_{n}": f for n, (f, _) in BUILDERS.items()} | walk_queries.QUERIES | workload_queries.QUERIES | relational_queries.QUERIES | stream_queries.QUERIES


def oracle_sql():
    return {f"g_{n}": s for n, (_, s) in BUILDERS.items()} | walk_queries.SQL | workload_queries.SQL | relational_queries.SQL | stream_queries.SQL
