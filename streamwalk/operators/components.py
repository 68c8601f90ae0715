"""Connected components of an edge table, by alternating star contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.scratch import Scratch


def _star(arcs: DataFrame, keep) -> tuple[DataFrame, DataFrame]:
    """Hang neighbours of each node ``u`` on the smallest id among ``u`` and its neighbours.

    The minimum is a combinable aggregate and the join back is one that AQE can split, so that a
    node with very many neighbours does not have to fit in one task.
    """
    least = arcs.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
    return arcs.join(least, "u").where(keep).select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v"), least


def connected_components(edges: DataFrame, scratch: Scratch, max_rounds: int = 60) -> DataFrame:
    """(node, label) for every node of ``edges`` (columns a, b); the label is the component's least id.

    Each round writes its edges to the shared folder, which cuts lineage and survives lost
    executors; the driver sees one count and one checksum per round.  Loops (a = b) give a
    component of their own; null ends are ignored; no edges give no rows.
    """
    edges = edges.where("a is not null and b is not null")
    loops = edges.where("a = b").select(F.col("a").alias("node")).distinct()
    stars = scratch.save(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "stars", few=True)
    seen = None
    for _ in range(max_rounds):
        now = stars.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == seen or not now[0]:
            break
        seen = now
        both = stars.unionByName(stars.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large, _ = _star(both, F.col("v") > F.col("u"))
        large = scratch.save(large.distinct(), "large", few=True)
        small, least = _star(large, F.lit(True))
        after = scratch.save(small.unionByName(least.select("u", F.col("m").alias("v"))).where("u <> v").distinct(), "stars", few=True)
        scratch.drop(large)
        scratch.drop(stars)
        stars = after
    else:
        raise RuntimeError(f"no fixed point after {max_rounds} rounds")
    roots = stars.select(F.col("v").alias("node")).distinct().withColumn("label", F.col("node"))
    found = stars.select(F.col("u").alias("node"), F.col("v").alias("label")).unionByName(roots)
    return found.unionByName(loops.join(found, "node", "left_anti").withColumn("label", F.col("node")))
