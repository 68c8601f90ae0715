"""Conductance: brackets from the mixing time, exact by cuts, upper bounds by sweeps."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .distributions import stationary, transitions, vector_step
from .network import Network


def conductance_bracket(m_time: float, form: str = "paper", eps: float = 0.1, pi_min: float = 0.01, lazy: bool = False) -> tuple[float, float]:
    """Bounds on the conductance of an undirected chain that mixes to eps in m_time steps.

    paper: 1/(2M) to sqrt(2/M), logarithms dropped.  log_corrected keeps them, with t = eps/2:
    half of 1/(1 + M / ln(1/(2t))) to sqrt(2 ln(1/(t pi_min)) / M); lazy chains count double.
    """
    m_time = max(float(m_time), 1.0)
    if form == "paper":
        return 1 / (2 * m_time), math.sqrt(2 / m_time)
    t, twice = eps / 2, 2 if lazy else 1
    return twice * 0.5 / (1 + m_time / math.log(1 / (2 * t))), twice * math.sqrt(2 * math.log(1 / (t * pi_min)) / m_time)


def exact_conductance(net: Network, denominator: str = "volume", side: str = "count") -> DataFrame:
    """phi: the least of cut / denominator over all cuts of a graph with up to 20 nodes.

    A row per cut, its edges counted by bits of a mask.  ``denominator`` volume: degrees of the
    smaller side; touching: its edges; internal: edges inside it.  ``side``: smaller by nodes or volume.
    """
    if net.n > 20:
        raise ValueError(f"{net.n} nodes; cuts are enumerated up to 20")
    spark = net.nodes.sparkSession
    ids = net.nodes.select("node", "idx")
    e = net.g.edges.join(ids.select(F.col("node").alias("src"), F.col("idx").alias("i")), "src").join(ids.select(F.col("node").alias("dst"), F.col("idx").alias("j")), "dst").select("i", "j", "mult")
    cuts = spark.range(1, (1 << net.n) - 1).withColumnRenamed("id", "mask")
    rows = cuts.crossJoin(F.broadcast(e))  # at most 20 * 20 distinct edges
    a, b = F.expr("(mask >> cast(i as int)) & 1"), F.expr("(mask >> cast(j as int)) & 1")
    per = rows.groupBy("mask").agg(F.sum(F.when((a == 1) & (b == 0), F.col("mult")).otherwise(0)).alias("cut"), F.sum(F.when((a == 1) & (b == 1), F.col("mult")).otherwise(0)).alias("twice_inside"), F.sum(F.when(a == 1, F.col("mult")).otherwise(0)).alias("volume"), F.sum("mult").alias("all"))
    size = F.bit_count("mask")
    small = (2 * size <= net.n) if side == "count" else (2 * F.col("volume") <= F.col("all"))
    below = {"volume": F.col("volume"), "touching": F.col("twice_inside") / 2 + F.col("cut"), "internal": F.col("twice_inside") / 2}[denominator]
    return per.where(small & (below > 0)).agg(F.min(F.col("cut") / below).alias("phi"))


def sweep_conductance(net: Network, steps: int = 60, seed_node: int | None = None) -> DataFrame:
    """phi, nodes of the best cut along the second eigenvector, found by lazy iteration: an upper bound."""
    pi = net.scratch.save(stationary(net), "pi")
    moves = net.scratch.save(transitions(net, lazy=True), "moves")
    v = net.nodes.select("node", F.when(F.col("idx") == 0, 1.0).otherwise(0.0).alias("p"))
    for step in range(1, steps + 1):
        v = vector_step(net, v, moves)
        if step % 8 == 0:
            v = net.scratch.save(v, "sweep")
    score = v.join(pi.select("node", F.col("p").alias("pi")), "node").select("node", (F.col("p") / F.col("pi")).alias("f"))
    from .ranking import numbered

    order = numbered(score.withColumn("key", F.struct(-F.col("f"), F.col("node"))), "key", "rank").select("node", "rank")
    e = net.g.edges.join(order.select(F.col("node").alias("src"), F.col("rank").alias("a")), "src").join(order.select(F.col("node").alias("dst"), F.col("rank").alias("b")), "dst")
    # an edge to a later node adds to the cut at its first end and leaves it at the second
    change = e.select(F.col("a").alias("rank"), F.when(F.col("b") > F.col("a"), F.col("mult")).otherwise(-F.col("mult")).alias("cut"), F.col("mult").alias("volume"))
    total = net.nodes.agg(F.sum("out_w")).first()[0]
    # running sums by blocks of the ranks, blocks moved by their totals
    ranks = change.groupBy("rank").agg(F.sum("cut").alias("c"), F.sum("volume").alias("v")).withColumn("block", F.expr("rank div 4096"))
    before = Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    blocks = ranks.groupBy("block").agg(F.sum("c").alias("bc"), F.sum("v").alias("bv")).select("block", F.coalesce(F.sum("bc").over(before), F.lit(0)).alias("bc"), F.coalesce(F.sum("bv").over(before), F.lit(0)).alias("bv"))
    run = Window.partitionBy("block").orderBy("rank")
    sweep = ranks.withColumns({"c": F.sum("c").over(run), "v": F.sum("v").over(run)}).join(blocks, "block").select("rank", (F.col("c") + F.col("bc")).alias("cut"), (F.col("v") + F.col("bv")).alias("volume"))
    phi = F.col("cut") / F.least("volume", F.lit(total) - F.col("volume"))
    return sweep.where((F.col("volume") < total) & (F.col("volume") > 0)).select(phi.alias("phi"), (F.col("rank") + 1).alias("nodes")).orderBy("phi", "nodes").limit(1)
