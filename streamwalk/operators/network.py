"""Edge streams made ready for draws.

Each node's out-edges get slots 0 .. weight-1, a repeated edge several.  Slots are kept as runs of one
target, cut at cells of equal width, as many for a node as it has distinct edges: at most two rows an
edge, however often it is repeated.  A uniform draw is then an equality join on (node, cell), which
spreads a hub's edges, and meets two runs or fewer on average.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.coins import coin, threshold
from ..plans.ledger import Ledger
from ..sources.graphs import EdgeStream
from ..sources.scratch import Scratch
from .ranking import numbered

#: Parts in which a node's edges are numbered on their own.
PARTS = 16


def degrees(g: EdgeStream) -> DataFrame:
    """node, out_w, in_w of every node, by one combinable aggregate over both ends."""
    ends = F.array(F.struct(F.col("src").alias("node"), F.col("mult").alias("o"), F.lit(0).cast("long").alias("i")), F.struct(F.col("dst").alias("node"), F.lit(0).cast("long").alias("o"), F.col("mult").alias("i")))
    return g.edges.select(F.inline(ends)).groupBy("node").agg(F.sum("o").alias("out_w"), F.sum("i").alias("in_w"))


def intervals(g: EdgeStream) -> DataFrame:
    """src, lo, hi, dst, out_w: consecutive ranges of slots, ordered by dst inside PARTS parts of each node."""
    e = g.edges.groupBy("src", "dst").agg(F.sum("mult").alias("mult")).withColumn("part", F.pmod("dst", F.lit(PARTS)))
    parts = e.groupBy("src", "part").agg(F.sum("mult").alias("pw"))
    by = Window.partitionBy("src")
    parts = parts.select("src", "part", (F.sum("pw").over(by.orderBy("part")) - F.col("pw")).alias("base"), F.sum("pw").over(by).alias("out_w"))
    hi = F.sum("mult").over(Window.partitionBy("src", "part").orderBy("dst"))
    rows = e.withColumn("h", hi).join(parts, ["src", "part"])
    return rows.select("src", (F.col("h") - F.col("mult") + F.col("base")).alias("lo"), (F.col("h") + F.col("base")).alias("hi"), "dst", "out_w")


@dataclass
class Network:
    """Written tables: runs (src, cell, lo, hi, dst, dst_w, dst_width) of slots, nodes (node, idx, out_w, width)."""

    g: EdgeStream
    scratch: Scratch
    runs: DataFrame
    nodes: DataFrame
    n: int
    ledger: Ledger

    @property
    def slots(self) -> DataFrame:
        """src, slot, dst, dst_w: a row for each slot."""
        return self.runs.select("src", F.explode(F.sequence("lo", F.col("hi") - 1)).alias("slot"), "dst", "dst_w")

    @property
    def jumps(self) -> bool:
        return self.g.reset > 0 or self.g.sink_policy == "reset"


def prepare(g: EdgeStream, ledger: Ledger | None = None) -> Network:
    """Runs of slots and node table of a graph; two scans of the edges, counted as statistics."""
    ledger = ledger or Ledger(g.name)
    scratch = Scratch(g.edges.sparkSession, "network")
    edges = scratch.save(g.edges.select("src", "dst", F.coalesce("mult", F.lit(1)).cast("long").alias("mult")), "edges")
    g = g.with_(edges=edges)
    kinds = g.edges.groupBy("src").agg(F.countDistinct("dst").alias("kinds")).withColumnRenamed("src", "node")
    width = F.greatest(F.lit(1), F.ceil(F.col("out_w") / F.coalesce("kinds", F.lit(1)))).cast("long").alias("width")
    numbers = numbered(degrees(g).select("node", "out_w"), "node", "idx")
    nodes = scratch.save(numbers.join(kinds, "node", "left").select("node", "idx", "out_w", width), "nodes")
    n, sinks = nodes.agg(F.count("*"), F.count_if(F.col("out_w") == 0)).first()
    if sinks and g.sink_policy == "error":
        raise ValueError(f"{sinks} nodes have no out-edge")
    each = intervals(g).join(nodes.select(F.col("node").alias("src"), "width"), "src")
    each = each.where("hi > lo").withColumn("cell", F.explode(F.expr("sequence(lo div width, (hi - 1) div width)")))
    each = each.select("src", "cell", F.expr("greatest(lo, cell * width)").alias("lo"), F.expr("least(hi, (cell + 1) * width)").alias("hi"), "dst")
    ends = nodes.select(F.col("node").alias("dst"), F.col("out_w").alias("dst_w"), F.col("width").alias("dst_width"))
    runs = scratch.save(each.join(ends, "dst").select("src", "cell", "lo", "hi", "dst", "dst_w", "dst_width"), "runs")
    ledger.add("stats", passes=2, rows=n, width=3)
    return Network(g, scratch, runs, nodes, n, ledger)


def located(net: Network, rows: DataFrame, node: str = "pos") -> DataFrame:
    """Adds the out-weight of ``node`` as pos_w and its cells' width as pos_width."""
    rows = rows.join(net.nodes.select(F.col("node").alias(node), F.col("out_w").alias("pos_w"), F.col("width").alias("pos_width")), node, "left")
    return rows.withColumns({"pos_w": F.coalesce("pos_w", F.lit(0)), "pos_width": F.coalesce("pos_width", F.lit(1))})


def advance(net: Network, rows: DataFrame, seed: int, purpose: str, **key: Column) -> DataFrame:
    """One uniform step of every row from (pos, pos_w, pos_width); resets and dead ends are resolved in the draw."""
    g, u = net.g, coin(seed, purpose, **key)
    jump = F.lit(False)
    if g.sink_policy == "reset":
        jump = jump | (F.col("pos_w") == 0)
    if g.reset > 0:
        jump = jump | (coin(seed, "reset-" + purpose, **key) < F.lit(threshold(g.reset)))
    rows = rows.withColumn("at_slot", F.when(jump | (F.col("pos_w") == 0), F.lit(-1)).otherwise(F.pmod(u, F.greatest("pos_w", F.lit(1)))))
    rows = rows.withColumn("at_cell", F.expr("if(at_slot < 0, -1L, at_slot div pos_width)"))
    runs = net.runs.select(F.col("src").alias("pos"), F.col("cell").alias("at_cell"), F.col("lo").alias("run_lo"), F.col("hi").alias("run_hi"), "dst", "dst_w", "dst_width").alias("run")
    met = [F.col(f"at.{c}") == F.col(f"run.{c}") for c in ("pos", "at_cell")] + [F.col("at.at_slot") >= F.col("run.run_lo"), F.col("at.at_slot") < F.col("run.run_hi")]
    out = rows.alias("at").join(runs, met, "left").select("at.*", "run.dst", "run.dst_w", "run.dst_width")
    if net.jumps:
        to = net.nodes.select(F.col("idx").alias("to_idx"), F.col("node").alias("to_node"), F.col("out_w").alias("to_w"), F.col("width").alias("to_width"))
        out = out.withColumn("to_idx", F.when(jump, F.pmod(coin(seed, "jump-" + purpose, **key), F.lit(net.n)))).join(to, "to_idx", "left")
        out = out.withColumns({"dst": F.coalesce("to_node", "dst"), "dst_w": F.coalesce("to_w", "dst_w"), "dst_width": F.coalesce("to_width", "dst_width")}).drop("to_idx", "to_node", "to_w", "to_width")
    out = out.withColumns({"pos": F.coalesce("dst", "pos"), "pos_w": F.coalesce("dst_w", "pos_w"), "pos_width": F.coalesce("dst_width", "pos_width")})
    return out.drop("at_slot", "at_cell", "dst", "dst_w", "dst_width")


def draw_scan(g: EdgeStream, requests: DataFrame, seed: int, most: int = 2_000_000) -> DataFrame:
    """Draws with replacement in one scan of unordered edges: node, k, dst for requests (node, k).

    Each edge races for each request of its node with an exponential time, the fastest wins, and the
    partial minimum is kept map side.  Requests are broadcast if there are at most ``most`` of them,
    and joined otherwise.
    """
    small = requests.count() <= most
    wanted = requests.select(F.col("node").alias("src"), "k")
    rows = g.edges.join(F.broadcast(wanted) if small else wanted, "src")
    h = (coin(seed, "draw", node=F.col("src"), ordinal=F.col("k"), step=F.col("dst")) + 1) / F.lit(float((1 << 52) + 1))
    won = rows.groupBy("src", "k").agg(F.min_by("dst", F.struct((-F.ln(h) / F.col("mult")).alias("time"), F.col("dst"))).alias("dst"))
    return won.select(F.col("src").alias("node"), "k", "dst")


def draw_reservoir(g: EdgeStream, s: int, seed: int) -> DataFrame:
    """s draws with replacement of every node by mergeable reservoirs: node, k, dst.

    Partial reservoirs are made per input partition and merged by node; of two partials a slot comes
    from the left with the left's share of the weight.
    """
    import pandas as pd

    def partial(batches):
        import random

        held: dict[int, list] = {}
        for pdf in batches:
            for src, dst, mult in zip(pdf["src"], pdf["dst"], pdf["mult"]):
                r = held.setdefault(src, [0, [None] * s])
                r[0] += mult
                rng = random.Random(f"{seed}|{src}|{dst}|{r[0]}")
                r[1] = [dst if rng.random() * r[0] < mult else old for old in r[1]]
            if len(held) > 200_000:
                yield pd.DataFrame([(n, c, d) for n, (c, d) in held.items()], columns=["node", "w", "slots"])
                held = {}
        if held:
            yield pd.DataFrame([(n, c, d) for n, (c, d) in held.items()], columns=["node", "w", "slots"])

    def merge(key, pdf):
        import random

        weight, slots = 0, [None] * s
        for w, other in sorted(zip(pdf["w"], map(list, pdf["slots"]))):
            weight += w
            rng = random.Random(f"{seed}|merge|{key[0]}|{weight}")
            slots = [o if rng.random() * weight < w else mine for mine, o in zip(slots, other)]
        return pd.DataFrame({"node": key[0], "k": range(1, s + 1), "dst": slots})

    parts = g.edges.select("src", "dst", "mult").mapInPandas(partial, "node long, w long, slots array<long>")
    return parts.groupBy("node").applyInPandas(merge, "node long, k long, dst long")
