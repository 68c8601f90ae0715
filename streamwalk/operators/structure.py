"""Connected and bipartite: whether a walk on the graph can mix at all."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.graphs import EdgeStream
from ..sources.scratch import Scratch
from .components import connected_components


def components(g: EdgeStream, scratch: Scratch | None = None) -> DataFrame:
    """node, label: components without regard to direction."""
    scratch = scratch or Scratch(g.edges.sparkSession, "structure")
    return connected_components(g.edges.select(F.col("src").alias("a"), F.col("dst").alias("b")), scratch)


def double_cover(g: EdgeStream) -> DataFrame:
    """Edges between even and odd copies of the nodes: 2v and 2v + 1."""
    return g.edges.select((2 * F.col("src")).alias("a"), (2 * F.col("dst") + 1).alias("b")).unionByName(g.edges.select((2 * F.col("src") + 1).alias("a"), (2 * F.col("dst")).alias("b")))


def odd_components(g: EdgeStream, scratch: Scratch | None = None) -> DataFrame:
    """Labels of components with an odd cycle: there a node's two copies meet."""
    scratch = scratch or Scratch(g.edges.sparkSession, "structure")
    cover = connected_components(double_cover(g), scratch)
    both = cover.select(F.expr("node div 2").alias("node"), F.pmod("node", F.lit(2)).alias("side"), "label")
    met = both.where("side = 0").select("node", F.col("label").alias("even")).join(both.where("side = 1").select("node", F.col("label").alias("odd")), "node")
    return met.groupBy(F.expr("least(even, odd) div 2").alias("label")).agg(F.max(F.col("even") == F.col("odd")).alias("odd_cycle"))


def is_bipartite(g: EdgeStream, scratch: Scratch | None = None) -> bool:
    """No component has an odd cycle."""
    return odd_components(g, scratch).where("odd_cycle").isEmpty()
