"""Many walks at once in doubling batches; each batch sizes the next one's store of hop walks."""

from __future__ import annotations

import json
import math
from bisect import bisect_right
from collections import Counter, defaultdict

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.coins import BITS, coin, coin_py, is_anchor_py, threshold
from ..plans import cost
from ..plans.ledger import Ledger
from .network import Network
from .walks import DONE, HOP, REPAIR, STATE, anchors, chase_row, hop_walks, reconstruct, run_walks, steps_of, use_counts_from_steps  # noqa: F401

#: Runs of slots, and steps of hops and walks, up to which one task takes all batches.
ONE_TASK_RUNS, ONE_TASK_STEPS = 1 << 16, 1_000_000

USE = "anchor long, phase int, n_used long, trials long, est double, bound double"


def starts_from(dist: DataFrame, k: int, seed: int = 0, phase: int = 0) -> DataFrame:
    """walk_id 1..k with starts drawn from a distribution (node, p) by its running sum.

    Tosses and ends of the running sum meet by cells of equal width, so no pair of far-away values is
    looked at.  A toss takes the first node whose end is beyond it, or the last node: rounding of the
    sums loses no toss.
    """
    from .ranking import numbered

    spark = dist.sparkSession
    total = dist.agg(F.sum("p")).first()[0]
    ordered = numbered(dist.where("p > 0"), "node", "idx")
    # running sums by blocks of the numbering, blocks moved by their totals
    from pyspark.sql import Window

    blocks = ordered.withColumn("block", F.expr("idx div 4096"))
    sums = blocks.groupBy("block").agg(F.sum("p").alias("bp")).withColumn("base", F.coalesce(F.sum("bp").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
    run = F.sum("p").over(Window.partitionBy("block").orderBy("idx"))
    cdf = blocks.withColumn("run", run).join(sums, "block").select("node", "idx", ((F.col("base") + F.col("run") - F.col("p")) / total).alias("lo"), ((F.col("base") + F.col("run")) / total).alias("hi"))
    cells = max(16, 1 << math.ceil(math.log2(max(1, k))))
    last = cdf.agg(F.max("idx")).first()[0]
    cdf = cdf.withColumn("hi", F.when(F.col("idx") == last, 1.0).otherwise(F.col("hi")))
    slack = 1e-9  # what rounding may put between the end of one block and the beginning of the next
    cdf = cdf.withColumn("cell", F.explode(F.sequence(F.floor((F.col("lo") - slack) * cells), F.floor((F.col("hi") + slack) * cells))))
    tosses = spark.range(1, k + 1).select(F.col("id").alias("walk_id"), (coin(seed, "start", phase=phase, walk=F.col("id")) / F.lit(float(1 << BITS))).alias("u")).withColumn("cell", F.floor(F.col("u") * cells))
    met = tosses.join(cdf, "cell").where((F.col("u") < F.col("hi")) | (F.col("idx") == last))
    return met.groupBy("walk_id").agg(F.min_by("node", "idx").alias("start"))


def _starts(net: Network, start, k: int, seed: int, phase: int) -> DataFrame:
    spark = net.nodes.sparkSession
    if isinstance(start, DataFrame):
        return starts_from(start, k, seed, phase)
    return spark.range(1, k + 1).select(F.col("id").alias("walk_id"), F.lit(start).cast("long").alias("start"))


def use_probability(walkers: DataFrame, trials: int, phase: int) -> DataFrame:
    """Share of walks that wanted each anchor's hop, with its error bound.  Shortages count as demand:
    an under-sized store would else make itself smaller."""
    used = walkers.select("walk_id", F.explode(F.array_union("spent", F.when(F.col("short") > 0, F.col("stall")).otherwise(F.expr("cast(array() as array<bigint>)")))).alias("anchor"))
    est = used.groupBy("anchor").agg(F.countDistinct("walk_id").alias("n_used"))
    p = F.col("n_used") / F.lit(float(trials))
    return est.select("anchor", F.lit(phase).alias("phase"), "n_used", F.lit(trials).cast("long").alias("trials"), p.alias("est"), (F.sqrt(p / 2**phase) + 1 / 2**phase).alias("bound"))


def use_counts(walkers: DataFrame, trials: int, phase: int, l: int, w: int) -> DataFrame:
    """Mean number of uses of each anchor in one walk, with its error bound."""
    est = walkers.select(F.explode("spent").alias("anchor")).groupBy("anchor").agg(F.count("*").alias("n_used"))
    q = F.col("n_used") / F.lit(float(trials))
    return est.select("anchor", F.lit(phase).alias("phase"), "n_used", F.lit(trials).cast("long").alias("trials"), q.alias("est"), (F.sqrt(q / 2**phase * (l / w)) + l / (w * 2**phase)).alias("bound"))


def use_budget(use: DataFrame, l: int, w: int) -> DataFrame:
    """total, budget, ok: a walk uses ceil(l / w) hops at most."""
    return use.agg(F.coalesce(F.sum("est"), F.lit(0.0)).alias("total")).withColumn("budget", F.lit(float(math.ceil(l / w)))).withColumn("ok", F.col("total") <= F.col("budget") + 1e-9)


def size_store(net: Network, use: DataFrame | None, alpha: float, seed: int, phase: int, c: float, floor: float, spread: float) -> DataFrame:
    """anchor, copies = ceil(c (2^j est + sqrt(2^j est spread) + floor) ln n)."""
    log_n = math.log(max(net.n, 3))
    held = anchors(net, alpha, seed)
    if use is None:
        return held.withColumn("copies", F.lit(math.ceil(c * floor * log_n)).cast("long"))
    d = F.coalesce(F.col("est"), F.lit(0.0)) * float(2**phase)
    return held.join(use.select("anchor", "est"), "anchor", "left").select("anchor", F.ceil(c * (d + F.sqrt(d * spread) + floor) * log_n).cast("long").alias("copies"))


def batch_walks(net: Network, start, l: int, k: int, alpha: float = 1.0, c: float = 2.0, c_store: float | None = None, growth: int = 2, seed: int = 0, method: str = "use_probability", start_phase: int = 1, s: int | None = None, w: int | None = None) -> tuple[DataFrame, DataFrame]:
    """k endpoints of walks of length l: (walk_id, start, pos, ...), and the last use estimates.

    ``method`` use_probability: a walk takes an anchor's hop once, shares sizes the store.
    use_count: hops are refillable, mean counts size the store; its first batch walks the first way,
    is reconstructed, and counts what refillable walks would have used.
    ``start`` is a node or a distribution (node, p).  The last batch's first k walks are kept.
    """
    if method not in ("use_probability", "use_count"):
        raise ValueError(method)
    refill, log_n = method == "use_count", math.log(max(net.n, 3))
    s, w = cost.plan_params(max(l, 1), alpha, s, w, force=True)
    c_store = c + 1 if c_store is None else c_store
    rounds = max(0, math.ceil(math.log2(max(1.0, k / (c * log_n))) / math.log2(growth) - 1e-9))
    use, walkers = None, None
    for j in range(max(0, start_phase - 1), rounds + 1):
        n_walks = math.ceil(c * log_n) * growth**j if j < rounds else max(k, 1)
        first = j == max(0, start_phase - 1)
        again = refill and not first
        floor, spread = (l / w, l / w) if again else (1.0, 1.0)
        if first:
            copies = size_store(net, None, alpha, seed, j, max(c_store, math.ceil(n_walks / log_n)), 1.0, 1.0)
        else:
            copies = size_store(net, use, alpha, seed, j, c_store * c, floor, spread)
        hops = hop_walks(net, copies, w, seed, phase=j)
        net.ledger.phases.append((j, n_walks, net.ledger.entries["hops"]["peak_rows"]))
        walkers = run_walks(net, _starts(net, start, n_walks, seed, j), l, alpha, hops, w, s, refill=again, shared=True, seed=seed, phase=j)
        if not refill:
            use = use_probability(walkers, n_walks, j)
        elif first:
            counted = use_counts_from_steps(reconstruct(net, walkers, w, seed, phase=j), alpha, w, seed)
            q = F.sum("n_used") / F.lit(float(n_walks))
            use = counted.groupBy("anchor").agg(F.sum("n_used").alias("n_used"), q.alias("est")).select("anchor", F.lit(j).alias("phase"), "n_used", F.lit(n_walks).cast("long").alias("trials"), "est", (F.sqrt(F.col("est") / growth**j * (l / w)) + l / (w * growth**j)).alias("bound"))
        else:
            use = use_counts(walkers, n_walks, j, l, w)
        use = net.scratch.save(use, "use")
    return walkers.where(F.col("walk_id") <= k), use


def one_task_suffices(net: Network, l: int, k: int, alpha: float = 1.0, c: float = 2.0) -> bool:
    """Whether a graph and its batches are so small that dealing them out costs more than the steps."""
    w, copies = cost.plan_params(max(l, 1), alpha, force=True)[1], c * (c + 1) * math.log(max(net.n, 3))
    steps = copies * (cost.phases(k, net.n, c) * net.n * alpha * w + 2 * k * l)
    return steps <= ONE_TASK_STEPS and net.runs.count() <= ONE_TASK_RUNS


def batch_walks_in_one(net: Network, start, l: int, k: int, alpha: float = 1.0, c: float = 2.0, growth: int = 2, seed: int = 0) -> DataFrame:
    """The walks of ``batch_walks`` (use_probability), every hop, ordinal, stall and draw by the same tosses,
    with all batches in one task that holds the runs.  For what ``one_task_suffices`` allows, l 1 or more."""
    log_n, c_store = math.log(max(net.n, 3)), c + 1
    s, w = cost.plan_params(l, alpha, force=True)
    rounds = max(0, math.ceil(math.log2(max(1.0, k / (c * log_n))) / math.log2(growth) - 1e-9))
    sizes = [math.ceil(c * log_n) * growth**j if j < rounds else max(k, 1) for j in range(rounds + 1)]
    nodes = net.nodes.orderBy("idx").select("node", "out_w").collect()
    names, width = [r.node for r in nodes], {r.node: r.out_w for r in nodes}
    held: dict = defaultdict(lambda: ([], []))
    for r in net.runs.orderBy("src", "lo").select("src", "lo", "dst").collect():
        held[r.src][0].append(r.lo)
        held[r.src][1].append(r.dst)
    held, beta, to_any, n = dict(held), net.g.reset, net.g.sink_policy == "reset", net.n

    def step(pos: int, purpose: str, **key) -> int:
        out_w = width.get(pos, 0)
        if (to_any and not out_w) or (beta and coin_py(seed, "reset-" + purpose, **key) < threshold(beta)):
            return names[coin_py(seed, "jump-" + purpose, **key) % n]
        if not out_w:
            return pos
        low, dst = held[pos]
        return dst[bisect_right(low, coin_py(seed, purpose, **key) % out_w) - 1]

    def hop(walkers: list[dict], copies: dict, ends: dict) -> None:
        used, wants = Counter(v for x in walkers for v in x["spent"]), defaultdict(list)
        for x in walkers:
            if x["stage"] == HOP:
                if x["pos"] in copies and x["len"] + w <= l and x["pos"] not in x["spent"]:
                    wants[x["pos"]].append(x)
                else:
                    x["stall"], x["stage"] = [x["pos"]], REPAIR
        for pos, asking in wants.items():
            asking.sort(key=lambda x: (x["walk_id"] % 64, x["walk_id"]))
            for ordinal, x in enumerate(asking, used[pos] + 1):
                if ordinal <= copies[pos]:
                    x["pos"], x["len"] = ends[pos, ordinal], x["len"] + w
                    x["segs"].append({"kind": "hop", "frm": pos, "to": x["pos"], "len": w, "ord": ordinal})
                    x["spent"].append(pos)
                    x["stage"] = DONE if x["len"] >= l else HOP
                else:
                    x["stall"], x["short"], x["stage"] = [pos], x["short"] + 1, REPAIR

    def repair(walkers: list[dict], j: int) -> None:
        for x in walkers:
            if x["stage"] == REPAIR:
                known = dict.fromkeys([*x["spent"], *x["stall"]])
                x["draws"] = [{"node": v, "k": i, "dst": step(v, "draw", phase=j, walk=x["walk_id"], node=v, ordinal=i, step=x["rounds"])} for v in known for i in range(1, s + 1)]
                chase_row(x, l, alpha, w, seed, False, True)

    def run(batches):
        starts: dict = defaultdict(list)
        for batch in batches:
            for j, walk, at in zip(*(batch.column(i).to_pylist() for i in range(3))):
                starts[j].append((walk, at))
        use, walkers, told, anchored = Counter(), [], Ledger(), [v for v in names if is_anchor_py(v, alpha, seed)]
        for j, size in enumerate(sizes):
            if j:
                share = {v: use[v] / float(sizes[j - 1]) * float(2**j) for v in anchored}
                copies = {v: math.ceil(c_store * c * (d + math.sqrt(d) + 1.0) * log_n) for v, d in share.items()}
            else:
                copies = dict.fromkeys(anchored, math.ceil(max(c_store, math.ceil(size / log_n)) * log_n))
            ends = {}
            for v, many in copies.items():
                for ordinal in range(1, many + 1):
                    at = v
                    for i in range(1, w + 1):
                        at = step(at, "hop", phase=j, node=v, ordinal=ordinal, step=i)
                    ends[v, ordinal] = at
            told.add("hops", passes=w, rows=len(ends), width=3)
            told.phases.append((j, size, len(ends)))
            walkers = [{"walk_id": i, "start": v, "pos": v, "len": 0, "stage": HOP, "spent": [], "stall": [], "segs": [], "rounds": 0, "short": 0, "max_stall": 0} for i, v in sorted(starts[j])]
            hops_now, total = True, 0
            for turn in range(20 * (l + 10) + 1):
                if hops_now:
                    hop(walkers, copies, ends)
                else:
                    repair(walkers, j)
                    told.add("repair", passes=1)
                stages, length = Counter(x["stage"] for x in walkers), sum(x["len"] for x in walkers)
                if not hops_now:
                    told.rounds.append((stages[REPAIR], length - total))
                words = sum(len(x["spent"]) + len(x["stall"]) for x in walkers)
                told.add("walkers", rows=words, width=1)
                told.add("draws", rows=words * s, width=4)
                total, hops_now = length, stages[HOP] > 0
                if not stages[HOP] and not stages[REPAIR]:
                    break
            else:
                raise RuntimeError("the walks don't end")
            told.shortages += sum(x["short"] for x in walkers)
            use = Counter(v for x in walkers for v in {*x["spent"], *(x["stall"] if x["short"] else [])})
        log = json.dumps({"entries": told.entries, "rounds": told.rounds, "phases": told.phases, "shortages": told.shortages})
        seg = pa.struct([("kind", pa.string()), *[(f, pa.int64()) for f in ("frm", "to", "len", "ord")]])
        kinds = [(f, pa.int64()) for f in ("walk_id", "start", "pos", "len")] + [("stage", pa.int32())] + [(f, pa.list_(pa.int64())) for f in ("spent", "stall")] + [("segs", pa.list_(seg))] + [(f, pa.int32()) for f in ("rounds", "short", "max_stall")]
        yield pa.RecordBatch.from_pylist([x | {"log": None if i else log} for i, x in enumerate(walkers)], schema=pa.schema([*kinds, ("log", pa.string())]))

    phased = [_starts(net, start, size, seed, j).select(F.lit(j).alias("phase"), "walk_id", "start") for j, size in enumerate(sizes)]
    every = phased[0]
    for more in phased[1:]:
        every = every.unionByName(more)
    walked = net.scratch.save(every.coalesce(1).mapInArrow(run, STATE + ", log string"), "walkers")
    net.ledger.merge(**json.loads(walked.where("log is not null").first().log))
    return walked.drop("log").where(F.col("walk_id") <= k)


def batch_walks_counts(net: Network, start, l: int, k: int, alpha: float = 1.0, **options) -> tuple[DataFrame, DataFrame]:
    return batch_walks(net, start, l, k, alpha, method="use_count", **options)


def stitched_walks_naive(net: Network, starts: DataFrame, l: int, alpha: float = 1.0, seed: int = 0) -> DataFrame:
    """K walks with a hop copy each: passes of one walk, K times its space."""
    return run_walks(net, starts, l, alpha, seed=seed)
