"""Walks: single steps, one pass, random order, stitched from hop walks, refillable, reconstruction.

A stitched walk jumps from anchors by hop walks that were taken beforehand, and repairs a stall with
batches of drawn edges.  All walks of a batch share each pass over the edges.  State is one row per
walk, written each round; the driver sees three counts a round.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.coins import coin, is_anchor, is_anchor_py
from ..plans.cost import plan_params
from ..plans.ledger import Ledger
from .network import Network, advance, located

HOP, REPAIR, DONE = 0, 1, 2
SEGMENT = "struct<kind:string,frm:bigint,to:bigint,len:bigint,ord:bigint>"
#: Steps after which a plan is written, so that it doesn't grow without bound.
CUT = 8


def _starts(starts: DataFrame) -> DataFrame:
    return starts.select(F.col("walk_id").cast("long").alias("walk_id"), F.col("start").cast("long").alias("start"))


def naive_walk(net: Network, starts: DataFrame, l: int, seed: int = 0, phase: int = 0) -> DataFrame:
    """One step per pass: walk_id, start, path (the nodes of steps 0 to l)."""
    rows = located(net, _starts(starts).withColumn("pos", F.col("start"))).withColumn("path", F.array("pos"))
    for step in range(1, l + 1):
        rows = advance(net, rows, seed, "step", phase=phase, walk=F.col("walk_id"), step=step).withColumn("path", F.concat("path", F.array("pos")))
        net.ledger.add("step", passes=1)
        if step % CUT == 0 and step < l:
            rows = net.scratch.save(rows, "naive")
    return rows.select("walk_id", "start", "path")


def steps_of(paths: DataFrame) -> DataFrame:
    """walk_id, step, node."""
    return paths.select("walk_id", F.posexplode("path").alias("step", "node")).withColumn("step", F.col("step").cast("long"))


def one_pass_walk(net: Network, starts: DataFrame, l: int, seed: int = 0) -> DataFrame:
    """Walks from l draws of every node that one pass takes: the k-th visit of a node uses draw k."""
    asked = net.nodes.select(F.col("node").alias("pos"), F.col("out_w").alias("pos_w"), F.col("width").alias("pos_width"), F.col("node"), F.explode(F.sequence(F.lit(1), F.lit(max(l, 1)))).alias("k"))
    draws = net.scratch.save(advance(net, asked, seed, "draw", node=F.col("node"), ordinal=F.col("k")).select(F.col("node").alias("at"), F.col("k").alias("visit"), F.col("pos").alias("next")), "draws")
    net.ledger.add("step", passes=1, rows=net.n * l, width=3)
    rows = _starts(starts).withColumn("path", F.array("start"))
    for step in range(1, l + 1):
        last = rows.withColumn("at", F.element_at("path", -1)).withColumn("visit", F.expr("size(filter(path, x -> x = element_at(path, -1)))"))
        rows = last.join(draws, ["at", "visit"]).select("walk_id", "start", F.concat("path", F.array("next")).alias("path"))
        if step % CUT == 0 and step < l:
            rows = net.scratch.save(rows, "one_pass")
    return rows


def random_order_walk(net: Network, start: int, l: int, seed: int = 0, most: int = 1_000_000) -> DataFrame:
    """A walk over edges that come in a new random order in every pass: each sweep takes each edge
    that leaves the present node, and ends when it would come back to a node of the same sweep.

    A sweep is sequential by its nature: the edges are read by one task, and graphs of more than
    ``most`` edges are refused.  Returns walk_id, start, path, passes.
    """
    if (net.g.edges.agg(F.sum("mult")).first()[0] or 0) > most:
        raise ValueError(f"a sweep is the work of one task: more than {most} edges")
    edges = net.g.edges.select("src", "dst", F.explode(F.sequence(F.lit(1), F.col("mult").cast("int"))).alias("copy"))

    def sweep(pdf):
        import pandas as pd

        from ..functions.coins import coin_py

        rows = list(zip(pdf["src"].tolist(), pdf["dst"].tolist(), pdf["copy"].tolist()))
        path, passes = [start], 0
        while len(path) <= l:
            passes += 1
            order = sorted(rows, key=lambda r: (coin_py(seed, "order", phase=passes, node=r[0], ordinal=r[2], step=r[1]), r))
            seen, before = {path[-1]}, len(path)
            for src, dst, _ in order:
                if src == path[-1]:
                    path.append(dst)
                    if len(path) > l or dst in seen:
                        break
                    seen.add(dst)
            if len(path) == before:
                path.append(path[-1])  # a dead end: the walk stays
        return pd.DataFrame([(1, start, path, passes)], columns=["walk_id", "start", "path", "passes"])

    return edges.withColumn("whole", F.lit(1)).groupBy("whole").applyInPandas(sweep, "walk_id long, start long, path array<long>, passes long")


def anchors(net: Network, alpha: float, seed: int = 0) -> DataFrame:
    """Nodes kept by independent sampling: a filter, no exchange."""
    return net.nodes.where(is_anchor(F.col("node"), alpha, seed)).select(F.col("node").alias("anchor"))


def hop_walks(net: Network, copies: DataFrame, w: int, seed: int = 0, phase: int = 0) -> DataFrame:
    """anchor, ordinal, endpoint of walks of length w from each anchor, as many as ``copies`` (anchor,
    copies) says.  All of them advance together, one pass per step."""
    rows = copies.select("anchor", F.explode(F.expr("sequence(1L, copies)")).alias("ordinal"), F.col("anchor").alias("pos"))
    rows = located(net, rows)
    for step in range(1, w + 1):
        rows = advance(net, rows, seed, "hop", phase=phase, node=F.col("anchor"), ordinal=F.col("ordinal"), step=step)
        if step % CUT == 0 and step < w:
            rows = net.scratch.save(rows, "hops")
    kept = net.scratch.save(rows.select("anchor", "ordinal", F.col("pos").alias("endpoint")), "hops")
    net.ledger.add("hops", passes=w, rows=kept.count(), width=3)
    return kept


def _ordinals(wants: DataFrame, used: DataFrame) -> DataFrame:
    """Ordinal of the hop each wanting walk gets: those used before come first, then walks by number.

    It depends on walk numbers and past use alone, never on where a hop ends.  Many walks may want
    one anchor: they are numbered in 64 parts and the parts are moved.
    """
    part = F.pmod("walk_id", F.lit(64))
    wants = wants.withColumn("part", part)
    sizes = wants.groupBy("pos", "part").agg(F.count("*").alias("c"))
    sizes = sizes.select("pos", "part", F.coalesce(F.sum("c").over(Window.partitionBy("pos").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("base"))
    own = F.row_number().over(Window.partitionBy("pos", "part").orderBy("walk_id"))
    out = wants.withColumn("own", own).join(sizes, ["pos", "part"]).join(used, "pos", "left")
    return out.withColumn("ordinal", (F.col("own") + F.col("base") + F.coalesce("used", F.lit(0))).cast("long")).drop("part", "own", "base", "used")


def _hop(net: Network, walkers: DataFrame, hops: DataFrame, l: int, alpha: float, w: int, seed: int, refill: bool, shared: bool, exact: bool) -> DataFrame:
    """Each walk in stage HOP takes one hop if it may, else it stalls."""
    fits = (F.col("len") + w <= l) if exact else F.lit(True)
    may = (F.col("stage") == HOP) & is_anchor(F.col("pos"), alpha, seed) & fits
    if not refill:
        may = may & ~F.array_contains("spent", F.col("pos"))
    wants, rest = walkers.where(may), walkers.where(~may)
    stalls = F.col("stage") == HOP
    rest = rest.withColumns({"stall": F.when(stalls, F.array("pos")).otherwise(F.col("stall")), "stage": F.when(stalls, REPAIR).otherwise(F.col("stage"))})
    if shared:
        used = walkers.select(F.explode("spent").alias("pos")).groupBy("pos").agg(F.count("*").alias("used"))
        wants = _ordinals(wants, used)
    elif refill:
        wants = wants.withColumn("ordinal", F.expr("cast(size(filter(spent, x -> x = pos)) + 1 as bigint)"))
    else:
        wants = wants.withColumn("ordinal", F.col("walk_id"))
    out = wants.join(hops.withColumnRenamed("anchor", "pos"), ["pos", "ordinal"], "left")
    found = F.col("endpoint").isNotNull()
    seg = F.struct(F.lit("hop").alias("kind"), F.col("pos").alias("frm"), F.col("endpoint").alias("to"), F.lit(w).cast("long").alias("len"), F.col("ordinal").alias("ord"))
    out = out.withColumns({
        "segs": F.when(found, F.concat("segs", F.array(seg))).otherwise(F.col("segs")), "spent": F.when(found, F.concat("spent", F.array("pos"))).otherwise(F.col("spent")),
        "len": F.when(found, F.col("len") + w).otherwise(F.col("len")), "stall": F.when(found, F.col("stall")).otherwise(F.array("pos")),
        "short": F.col("short") + F.when(found, 0).otherwise(1), "pos": F.coalesce("endpoint", "pos"),
    })
    out = out.withColumn("stage", F.when(F.col("len") >= l, DONE).when(found, HOP).otherwise(REPAIR))
    return out.select(*walkers.columns).unionByName(rest.select(*walkers.columns))


def requests(walkers: DataFrame, s: int, refill: bool) -> DataFrame:
    """walk_id, node, k, round: s draws of each stalled walk's stall nodes, and of its spent anchors
    unless hops are refillable."""
    nodes = F.col("stall") if refill else F.array_union("spent", "stall")
    return walkers.where(F.col("stage") == REPAIR).select("walk_id", F.col("rounds").alias("round"), F.explode(nodes).alias("node")).withColumn("k", F.explode(F.sequence(F.lit(1), F.lit(s))))


def chase_row(row: dict, l: int, alpha: float, w: int, seed: int, refill: bool, exact: bool) -> None:
    """Walk a stalled walk along its draws, then say how it goes on.

    The k-th visit of a node takes its k-th draw.  The walk ends the round where draws run out: at a
    known node a new round follows; at an anchor that may hop the repair is over; any other node
    joins the stall nodes.  An anchor too near the end joins them too.
    """
    given: dict[int, dict[int, int]] = {}
    for d in row.pop("draws") or []:
        given.setdefault(d["node"], {})[d["k"]] = d["dst"]
    visits: dict[int, int] = {}
    pos, segs = row["pos"], row["segs"]
    while row["len"] < l:
        k = visits[pos] = visits.get(pos, 0) + 1
        to = given.get(pos, {}).get(k)
        if to is None:
            break
        segs.append({"kind": "edge", "frm": pos, "to": to, "len": 1, "ord": k})
        pos, row["len"] = to, row["len"] + 1
    row["pos"], row["rounds"], row["max_stall"] = pos, row["rounds"] + 1, max(row["max_stall"], len(row["stall"]))
    known = pos in row["stall"] or (not refill and pos in row["spent"])
    if row["len"] >= l:
        row["stage"] = DONE
    elif not known:
        if is_anchor_py(pos, alpha, seed) and (not exact or row["len"] + w <= l):
            row["stage"], row["stall"] = HOP, []
        else:
            row["stall"] = [*row["stall"], pos]


STATE = f"walk_id long, start long, pos long, len long, stage int, spent array<long>, stall array<long>, segs array<{SEGMENT}>, rounds int, short int, max_stall int"


def repair_round(net: Network, walkers: DataFrame, l: int, alpha: float, w: int, s: int, seed: int, phase: int, refill: bool, exact: bool) -> DataFrame:
    """One pass over the edges for all stalled walks."""
    asked = located(net, requests(walkers, s, refill).withColumn("pos", F.col("node")))
    drawn = advance(net, asked, seed, "draw", phase=phase, walk=F.col("walk_id"), node=F.col("node"), ordinal=F.col("k"), step=F.col("round"))
    drawn = drawn.groupBy("walk_id").agg(F.collect_list(F.struct("node", "k", F.col("pos").alias("dst"))).alias("draws"))
    joined = walkers.join(drawn, "walk_id", "left")

    def chase(batches):
        for batch in batches:
            rows = batch.to_pylist()
            for row in rows:
                if row["stage"] == REPAIR:
                    chase_row(row, l, alpha, w, seed, refill, exact)
                else:
                    row.pop("draws")
            yield pa.RecordBatch.from_pylist(rows, schema=pa.schema([f for f in batch.schema if f.name != "draws"]))

    return joined.select(*walkers.columns, "draws").mapInArrow(chase, STATE)


def run_walks(net: Network, starts: DataFrame, l: int, alpha: float, hops: DataFrame | None = None, w: int | None = None, s: int | None = None, *, refill: bool = False, shared: bool = False, exact_length: bool = True, seed: int = 0, phase: int = 0) -> DataFrame:
    """Stitched walks of length l from every start; the state table of the finished walks.

    ``hops`` holds walk i's hop as ordinal i of each anchor, unless ``shared`` (walks get ordinals in
    turn) or ``refill`` (a walk takes its anchor's next ordinal; spent anchors may be used again).
    With ``exact_length`` a hop is taken only if it fits, so that the endpoint has the law of exactly
    l steps; without it the last hop may overshoot.
    """
    s, w = plan_params(max(l, 1), alpha, s, w, force=True)
    if hops is None:
        n_walks = starts.count()
        copies = (max(1, -(-l // w)) if refill else 1) * (n_walks if refill else 1)
        wanted = anchors(net, alpha, seed).withColumn("copies", F.lit(copies if refill else n_walks).cast("long"))
        hops = hop_walks(net, wanted, w, seed, phase)
        shared = shared or (refill and n_walks > 1)
    none = F.expr("cast(array() as array<bigint>)")
    walkers = _starts(starts).select("walk_id", "start", F.col("start").alias("pos"), F.lit(0).cast("long").alias("len"), F.lit(DONE if l == 0 else HOP).alias("stage"), none.alias("spent"), none.alias("stall"), F.expr(f"cast(array() as array<{SEGMENT}>)").alias("segs"), F.lit(0).alias("rounds"), F.lit(0).alias("short"), F.lit(0).alias("max_stall"))
    walkers = net.scratch.save(walkers, "walkers")
    hop_now, total, before = True, 0, 0
    while l:
        if hop_now:
            after = net.scratch.save(_hop(net, walkers, hops, l, alpha, w, seed, refill, shared, exact_length), "walkers")
        else:
            after = net.scratch.save(repair_round(net, walkers, l, alpha, w, s, seed, phase, refill, exact_length), "walkers")
            net.ledger.add("repair", passes=1)
        net.scratch.drop(walkers)
        walkers = after
        ready, stalled, length, held, short = walkers.agg(F.count_if(F.col("stage") == HOP), F.count_if(F.col("stage") == REPAIR), F.sum("len"), F.sum(F.size("spent") + F.size("stall")), F.sum("short")).first()
        if not hop_now:
            net.ledger.rounds.append((stalled, length - total))
        net.ledger.add("walkers", rows=held, width=1)
        net.ledger.add("draws", rows=held * s, width=4)
        total, hop_now = length, ready > 0
        if not ready and not stalled:
            net.ledger.shortages += short
            break
        before += 1
        if before > 20 * (l + 10):
            raise RuntimeError("the walks don't end")
    return walkers


def stitched_walk(net: Network, start: DataFrame, l: int, alpha: float = 1.0, **options) -> DataFrame:
    """One walk (or several side by side with a hop copy each, the naive batch)."""
    return run_walks(net, start, l, alpha, **options)


def refillable_walk(net: Network, start: DataFrame, l: int, alpha: float = 1.0, **options) -> DataFrame:
    """Walks whose anchors can be used again, each use by the next hop; stalls come at other nodes only."""
    return run_walks(net, start, l, alpha, refill=True, **options)


def segments(walkers: DataFrame) -> DataFrame:
    """walk_id, seg, kind, from, to, len, ord and the step at which the segment begins."""
    rows = walkers.select("walk_id", F.posexplode("segs").alias("seg", "x")).select("walk_id", "seg", "x.kind", F.col("x.frm").alias("from"), "x.to", "x.len", "x.ord")
    return rows.withColumn("first", F.sum("len").over(Window.partitionBy("walk_id").orderBy("seg")) - F.col("len"))


def reconstruct(net: Network, walkers: DataFrame, w: int, seed: int = 0, phase: int = 0) -> DataFrame:
    """walk_id, step, node of every step: hops are replayed from their tosses, all at once."""
    segs = net.scratch.save(segments(walkers), "segments")
    replay = located(net, segs.where("kind = 'hop'").select("walk_id", "seg", "first", F.col("from").alias("anchor"), "ord", F.col("from").alias("pos"))).withColumn("path", F.expr("cast(array() as array<bigint>)"))
    for step in range(1, w + 1):
        replay = advance(net, replay, seed, "hop", phase=phase, node=F.col("anchor"), ordinal=F.col("ord"), step=step).withColumn("path", F.concat("path", F.array("pos")))
        if step % CUT == 0 and step < w:
            replay = net.scratch.save(replay, "replay")
    net.ledger.add("reconstruct", passes=w)
    inner = replay.select("walk_id", "first", F.posexplode("path").alias("i", "node")).select("walk_id", (F.col("first") + F.col("i") + 1).alias("step"), "node")
    single = segs.where("kind = 'edge'").select("walk_id", (F.col("first") + 1).alias("step"), F.col("to").alias("node"))
    zero = walkers.select("walk_id", F.lit(0).cast("long").alias("step"), F.col("start").alias("node"))
    return zero.unionByName(inner).unionByName(single)


def use_counts_from_steps(steps: DataFrame, alpha: float, w: int, seed: int = 0) -> DataFrame:
    """walk_id, anchor, n_used: what a refillable walk would have used, told from full walks: at an
    anchor count one and skip w steps, elsewhere go on by one."""
    paths = steps.groupBy("walk_id").agg(F.sort_array(F.collect_list(F.struct("step", "node"))).alias("p"))
    flags = paths.select("walk_id", F.transform("p", lambda x: F.struct(x["node"].alias("node"), is_anchor(x["node"], alpha, seed).alias("t"))).alias("p"))
    fold = f"aggregate(slice(p, 1, size(p) - {w}), named_struct('skip', 0, 'out', cast(array() as array<bigint>)), (a, x) -> if(a.skip > 0, named_struct('skip', a.skip - 1, 'out', a.out), if(x.t, named_struct('skip', {w} - 1, 'out', concat(a.out, array(x.node))), a))).out"
    guarded = F.when(F.size("p") > w, F.expr(fold)).otherwise(F.expr("cast(array() as array<bigint>)"))
    return flags.select("walk_id", F.explode(guarded).alias("anchor")).groupBy("walk_id", "anchor").agg(F.count("*").alias("n_used"))
