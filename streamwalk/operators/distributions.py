"""Walk distributions: exact by vector iteration, estimated from endpoints, and their distances."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.cost import walks_needed
from ..sources.scratch import Scratch
from .batch import batch_walks
from .network import Network

CUT = 8


def point(net: Network, node: int) -> DataFrame:
    return net.nodes.select("node", F.when(F.col("node") == node, 1.0).otherwise(0.0).alias("p"))


def uniform(net: Network) -> DataFrame:
    return net.nodes.select("node", F.lit(1.0 / net.n).alias("p"))


def stationary(net: Network) -> DataFrame:
    """deg / 2m of an undirected graph: stays the same under a step."""
    total = net.nodes.agg(F.sum("out_w")).first()[0]
    return net.nodes.select("node", (F.col("out_w") / F.lit(float(total))).alias("p"))


def transitions(net: Network, lazy: bool = False) -> DataFrame:
    """src, dst, prob of one step without resets.  Dead ends keep their mass unless they jump; a lazy
    chain stays with chance one half."""
    e = net.g.edges.groupBy("src", "dst").agg(F.sum("mult").alias("mult"))
    moves = e.join(net.nodes.select(F.col("node").alias("src"), "out_w"), "src").select("src", "dst", (F.col("mult") / F.col("out_w")).alias("prob"))
    own = lambda p: [F.col("node").alias("src"), F.col("node").alias("dst"), F.lit(p).alias("prob")]
    if net.g.sink_policy != "reset":
        moves = moves.unionByName(net.nodes.where("out_w = 0").select(*own(1.0)))
    if lazy:
        moves = moves.withColumn("prob", F.col("prob") / 2).unionByName(net.nodes.select(*own(0.5))).groupBy("src", "dst").agg(F.sum("prob").alias("prob"))
    return moves


def vector_step(net: Network, v: DataFrame, moves: DataFrame) -> DataFrame:
    """One multiplication by the transition matrix: a join and an aggregate, every node kept.

    ``v`` is read once, so a plan of many steps stays a chain; only where dead ends jump is it read
    twice, and the caller writes it each step.
    """
    beta = net.g.reset
    moved = v.join(moves, v["node"] == moves["src"]).groupBy(F.col("dst").alias("node")).agg(F.sum(F.col("p") * F.col("prob")).alias("q"))
    out = net.nodes.select("node").join(moved, "node", "left").withColumn("q", F.coalesce("q", F.lit(0.0)))
    even = F.lit(beta / net.n)
    if net.g.sink_policy == "reset":
        lost = v.join(net.nodes.where("out_w = 0").select("node"), "node").agg(F.coalesce(F.sum("p"), F.lit(0.0)).alias("lost"))
        out, even = out.crossJoin(F.broadcast(lost)), even + (1 - beta) * F.col("lost") / net.n  # one row
    return out.select("node", ((1 - beta) * F.col("q") + even).alias("p"))


def steps_between_writes(net: Network) -> int:
    return 1 if net.g.sink_policy == "reset" else CUT


def power_distribution(net: Network, start: DataFrame, l: int, lazy: bool = False) -> DataFrame:
    """Exact distribution after l steps: l passes, a vector of all nodes."""
    moves, v, cut = net.scratch.save(transitions(net, lazy), "moves"), start, steps_between_writes(net)
    for step in range(1, l + 1):
        v = vector_step(net, v, moves)
        net.ledger.add("step", passes=1, rows=net.n, width=1)
        if step % cut == 0 and step < l:
            v = net.scratch.save(v, "vector", few=True)
    return v


def power_pagerank(net: Network, iterations: int = 200, tolerance: float | None = None) -> DataFrame:
    """PageRank by iteration from the uniform vector; the graph's own reset and sink policy hold."""
    moves, v, cut = net.scratch.save(transitions(net), "moves"), uniform(net), steps_between_writes(net)
    for step in range(1, iterations + 1):
        after = vector_step(net, v, moves)
        net.ledger.add("step", passes=1, rows=net.n, width=1)
        if step % cut == 0:
            after = net.scratch.save(after, "vector", few=True)
            if tolerance is not None and l1_distance(after, v) <= tolerance:
                return after
        v = after
    return v


def l1_frame(a: DataFrame, b: DataFrame) -> DataFrame:
    both = a.select("node", F.col("p").alias("pa")).join(b.select("node", F.col("p").alias("pb")), "node", "full")
    return both.agg(F.coalesce(F.sum(F.abs(F.coalesce("pa", F.lit(0.0)) - F.coalesce("pb", F.lit(0.0)))), F.lit(0.0)).alias("l1"))


def l1_distance(a: DataFrame, b: DataFrame) -> float:
    return l1_frame(a, b).first()[0]


def estimate_distribution(endpoints: DataFrame, k: int) -> DataFrame:
    """node, p: share of the walks that end at each node."""
    return endpoints.groupBy(F.col("pos").alias("node")).agg((F.count("*") / F.lit(float(k))).alias("p"))


def with_envelope(dist: DataFrame, eps: float) -> DataFrame:
    """Adds the additive error sqrt(eps p) + eps and the factors 1 -+ sqrt(eps/p) -+ eps/p."""
    ratio = F.sqrt(F.lit(eps) / F.col("p")) + F.lit(eps) / F.col("p")
    return dist.withColumn("additive", F.sqrt(F.col("p") * eps) + eps).withColumn("low_factor", 1 - ratio).withColumn("high_factor", 1 + ratio)


def coverage(estimate: DataFrame, exact: DataFrame, eps: float) -> DataFrame:
    """nodes, inside, worst: how many nodes the estimate puts within sqrt(eps p) + eps of the exact p."""
    both = exact.select("node", F.col("p").alias("p")).join(estimate.select("node", F.col("p").alias("e")), "node", "full")
    p, e = F.coalesce("p", F.lit(0.0)), F.coalesce("e", F.lit(0.0))
    err = F.abs(p - e)
    return both.agg(F.count("*").alias("nodes"), F.count_if(err <= F.sqrt(p * eps) + eps + 1e-12).alias("inside"), F.max(err).alias("worst"))


def heavy_nodes(dist: DataFrame, threshold: float | None = None, k: int | None = None) -> DataFrame:
    """Nodes above the threshold, or the k heaviest; ties to the smaller node."""
    out = dist.where(F.col("p") > threshold) if threshold is not None else dist
    return out.orderBy(F.desc("p"), "node").limit(k) if k is not None else out


def heavy_quality(estimate: DataFrame, exact: DataFrame, k: int) -> DataFrame:
    """precision, recall, max_error of the k heaviest nodes."""
    a, b = heavy_nodes(estimate, k=k), heavy_nodes(exact, k=k)
    hit = a.join(b, "node", "left_semi").count()
    worst = b.select("node", F.col("p").alias("x")).join(estimate, "node", "left").agg(F.max(F.abs(F.col("x") - F.coalesce("p", F.lit(0.0))))).first()[0]
    spark = estimate.sparkSession
    return spark.createDataFrame([(hit / max(1, a.count()), hit / max(1, b.count()), float(worst or 0.0))], "precision double, recall double, max_error double")


def walk_distribution(net: Network, start, l: int, eps: float, alpha: float = 1.0, seed: int = 0, method: str = "use_probability") -> DataFrame:
    """Estimated distribution after l steps with additive error sqrt(eps p) + eps."""
    k = walks_needed(net.n, eps)
    walkers, _ = batch_walks(net, start, l, k, alpha, seed=seed, method=method)
    return estimate_distribution(walkers, k)


def pagerank_walks(net: Network, eps: float, m_time: int | None = None, alpha: float | None = None, seed: int = 0, method: str = "use_probability", regime: str | None = None) -> DataFrame:
    """PageRank from endpoints of walks as long as the mixing time, resets inside the draw.

    ``regime`` heavy_nodes sets eps = M/n and alpha = M**-0.5.  Without ``m_time`` it is estimated
    first, by simulation while the edges fit a worker and by stitched walks beyond.
    """
    if m_time is None:
        from .mixing_time import LOCAL_RUNS, mixing_time

        sampler = "local" if net.runs.count() <= LOCAL_RUNS else "stitched"
        m_time = max(1, mixing_time(net, 0.25, uniform(net), directed=True, sampler=sampler, seed=seed).length)
    if regime == "heavy_nodes":
        eps, alpha = max(m_time / net.n, 1e-9), m_time**-0.5
    alpha = alpha if alpha is not None else 1.0
    return walk_distribution(net, uniform(net), m_time, eps, alpha, seed, method)


def power_squares(net: Network, upto: int, lazy: bool = False, scratch: Scratch | None = None) -> list[DataFrame]:
    """Matrices (src, dst, prob) of 1, 2, 4, ... steps by squaring; for graphs with few nodes."""
    moves = transitions(net, lazy)
    out, length = [net.scratch.save(moves, "power")], 1
    while 2 * length <= upto:
        m = out[-1]
        n = m.select(F.col("src").alias("mid"), F.col("dst").alias("to"), F.col("prob").alias("q"))
        sq = m.join(n, m["dst"] == n["mid"]).groupBy("src", F.col("to").alias("dst")).agg(F.sum(F.col("prob") * F.col("q")).alias("prob"))
        out.append(net.scratch.save(sq, "power"))
        length *= 2
    return out


def times_matrix(v: DataFrame, m: DataFrame) -> DataFrame:
    return v.join(m, v["node"] == m["src"]).groupBy(F.col("dst").alias("node")).agg(F.sum(F.col("p") * F.col("prob")).alias("p"))


def mixing_curve(net: Network, start: DataFrame, upto: int, lazy: bool = False) -> DataFrame:
    """l, l1: distance to the stationary distribution after 1, 2, 4, ... steps."""
    pi, out = stationary(net), None
    for j, m in enumerate(power_squares(net, upto, lazy)):
        row = l1_frame(times_matrix(start, m), pi).select(F.lit(1 << j).cast("long").alias("l"), "l1")
        out = row if out is None else out.unionByName(row)
    return out


def exact_mixing_time(net: Network, eps: float, start: DataFrame, upto: int = 1 << 12, lazy: bool = False) -> int:
    """Least l with distance eps or less to the stationary distribution.

    Distances fall with l, so the powers of two are descended: about 2 log2(l) small products.
    """
    pi = net.scratch.save(stationary(net), "pi")
    if l1_distance(start, pi) <= eps:
        return 0
    powers = power_squares(net, 1, lazy)
    while l1_distance(times_matrix(start, powers[-1]), pi) > eps:
        if 1 << len(powers) > upto:
            raise RuntimeError(f"not mixed after {upto} steps")
        m = powers[-1]
        n = m.select(F.col("src").alias("mid"), F.col("dst").alias("to"), F.col("prob").alias("q"))
        powers.append(net.scratch.save(m.join(n, m["dst"] == n["mid"]).groupBy("src", F.col("to").alias("dst")).agg(F.sum(F.col("prob") * F.col("q")).alias("prob")), "power"))
    at, v = 0, start
    for j in reversed(range(len(powers))):
        further = net.scratch.save(times_matrix(v, powers[j]), "vector")
        if l1_distance(further, pi) > eps:
            at, v = at + (1 << j), further
    return at + 1
