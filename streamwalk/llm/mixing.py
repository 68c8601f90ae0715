"""Mixing sources to target weights, by quotas of blocks split among shards.

All of it is DataFrame expressions.  Documents take a hashed order inside their source; equal ranges
of the hash are the source's permuted blocks.  A source's target of words is whole passes over it
and a rest, and the rest is the head of the order.  The blocks that the mix uses are quotas of whole
numbers; a tree over the output shards splits them in two again and again by multivariate
hypergeometric draws, so each shard gets an exact share, and each source's blocks are dealt by it.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.scratch import Scratch
from .common import word_count

WEIGHTS = (5, 2, 1)
TOTAL = 1.5
MOST_PASSES = 2
#: Documents of a hash range in which the rest of a source may end, and shards' blocks of a source.
RANGE_DOCS = 4096
BLOCKS_PER_SHARD = 32
#: Pieces of a shard that are shuffled apart: so many at least, and more for more documents.
LEAST_PIECES, PIECE_DOCS = 64, 65_536
BITS = 52


def coin(*parts) -> Column:
    """A whole number of 52 bits, the same in any engine with md5."""
    text = F.concat_ws("|", *[p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts])
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("long")


def keyed(docs: DataFrame, seed: int) -> DataFrame:
    """Adds columns mx_key (source, null apart), mx_id, mx_size (words) and mx_h (place in the hashed order)."""
    known = F.col("doc_id").cast("long")
    return docs.withColumns({
        "mx_key": F.coalesce(F.concat(F.lit("s"), F.col("source")), F.lit("z")),
        "mx_id": F.coalesce(known, F.lit((1 << 63) - 1)), "mx_size": word_count(F.col("text")),
        "mx_h": coin(seed, F.coalesce(known.cast("string"), F.lit("null"))),
    })


def targets(sizes: DataFrame, weights=WEIGHTS, total: float = TOTAL, most: int = MOST_PASSES) -> DataFrame:
    """mx_key, source_size, target: weights repeat over the sources by code point, null last; no
    target is above ``most`` times its source's size, and what is above goes to the others by weight.

    That fixed point is target = least(cap, level * weight) for one level, found from running sums
    over the sources in order of cap / weight.  One row per source: the only table in one task.
    """
    rank = F.row_number().over(Window.orderBy("mx_key"))
    rows = sizes.withColumn("w", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod(rank - 1, F.lit(len(weights))) + 1).cast("int")))
    rows = rows.withColumn("cap", (most * F.col("source_size")).cast("double"))
    order = Window.orderBy(F.col("cap") / F.col("w"), "mx_key")
    everything = Window.partitionBy()
    rows = rows.withColumns({
        "k": F.row_number().over(order), "full": F.coalesce(F.sum("cap").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)),
        "left": F.sum("w").over(order.rowsBetween(0, Window.unboundedFollowing)), "all": F.sum("source_size").over(everything),
    })
    rows = rows.withColumn("level", (total * F.col("all") - F.col("full")) / F.col("left"))
    fits = F.col("level") <= F.col("cap") / F.col("w")
    rows = rows.withColumn("found", F.coalesce(F.min_by("level", F.when(fits, F.col("k"))).over(everything), F.lit(float("inf"))))
    return rows.select("mx_key", "source_size", F.least("cap", F.col("found") * F.col("w")).alias("target"))


def _draw(all_: str, own: str, take: str, u: str) -> str:
    """SQL for a hypergeometric draw: of ``take`` units out of ``all_``, how many of the ``own`` ones.

    The law's logarithms follow from ratios of neighbours; ``u`` in [0, 1) picks by the running sum.
    """
    lo, hi = f"greatest(0L, {take} + {own} - {all_})", f"least({take}, {own})"
    step = f"ln((({own} - x + 1D) * ({take} - x + 1D)) / (x * ({all_} - {own} - {take} + x + 0D)))"
    grown = f"if(x = {lo}, 0D, s.l + {step})"
    top = f"aggregate(sequence({lo}, {hi}), named_struct('l', 0D, 'm', 0D), (s, x) -> named_struct('l', {grown}, 'm', greatest(s.m, {grown}))).m"
    mass = f"aggregate(sequence({lo}, {hi}), named_struct('l', 0D, 't', 0D), (s, x) -> named_struct('l', {grown}, 't', s.t + exp({grown} - t.m))).t"
    pick = f"aggregate(sequence({lo}, {hi}), named_struct('l', 0D, 't', 0D, 'p', -1L), (s, x) -> named_struct('l', {grown}, 't', s.t + exp({grown} - z.m), 'p', if(s.p < 0 and s.t + exp({grown} - z.m) >= {u} * z.t, x, s.p))).p"
    with_top = f"transform(array(named_struct('m', {top})), t -> named_struct('m', t.m, 't', {mass}))"
    return f"transform({with_top}, z -> transform(array({pick}), p -> if(p < 0, {hi}, p))[0])[0]"


def split_tree(quotas: DataFrame, shards: int, seed: int) -> DataFrame:
    """shard, counts: the quotas' array of units per source split among the shards.

    ``quotas`` is one row with ``counts``.  A node holds the shards from lo up to hi; its left half
    takes as many units as its shards' equal share, of each source by a hypergeometric draw given
    those before.  The tree is as deep as log2(shards) and all its nodes of a depth are rows.
    """
    total = "aggregate(counts, 0L, (a, c) -> a + c)"
    nodes = quotas.select(F.lit(0).alias("lo"), F.lit(shards).alias("hi"), "counts", F.expr(total).alias("units"))
    share = lambda s: f"(({s}) * units div {shards})"
    u = f"conv(substr(md5(concat_ws('|', '{seed}', 'tree', lo, hi, e.i)), 1, 13), 16, 10) / {float(1 << BITS)}D"
    chosen = _draw("a.n", "e.c", "a.k", u)
    for _ in range(max(0, math.ceil(math.log2(max(shards, 1))))):
        inner = nodes.where("hi - lo > 1").withColumn("mid", F.expr("(lo + hi) div 2").cast("int"))
        left = f"""aggregate(transform(counts, (c, i) -> named_struct('c', c, 'i', i)),
            named_struct('n', {total}, 'k', {share('mid')} - {share('lo')}, 'out', cast(array() as array<bigint>)),
            (a, e) -> transform(array({chosen}), d -> named_struct('n', a.n - e.c, 'k', a.k - d, 'out', concat(a.out, array(d))))[0]).out"""
        inner = inner.withColumn("left", F.expr(left))
        halves = inner.select(F.inline(F.expr("array(named_struct('lo', lo, 'hi', mid, 'counts', left, 'units', units), named_struct('lo', mid, 'hi', hi, 'counts', zip_with(counts, left, (c, l) -> c - l), 'units', units))")))
        nodes = nodes.where("hi - lo <= 1").select("lo", "hi", "counts", "units").unionByName(halves)
    return nodes.select(F.col("lo").alias("shard"), "counts")


def plan(docs: DataFrame, scratch: Scratch, shards: int = 8, seed: int = 7, weights=WEIGHTS, total: float = TOTAL, most: int = MOST_PASSES) -> tuple[DataFrame, DataFrame, int, int]:
    """The documents' sizes and places (written), and the mix's block table.

    Block table: mx_key, block, source_size, target, whole (shards of its whole passes), rest (shard
    of the rest, or null), and where the rest ends.  Sums are per source and hash range first, which
    any task can combine; only the one range in which a rest ends is looked at by document.
    """
    rows = scratch.save(keyed(docs, seed).select("mx_key", "mx_id", "mx_size", "mx_h", F.col("doc_id").cast("long").alias("doc_id")), "sizes")
    n = rows.count()
    bits = min(24, max(4, math.ceil(math.log2(max(1, n / RANGE_DOCS)))))
    block_bits = min(bits, max(4, math.ceil(math.log2(max(1, shards * BLOCKS_PER_SHARD)))))
    ranged = rows.withColumn("range", F.shiftright("mx_h", BITS - bits).cast("int"))
    ranges = scratch.save(ranged.groupBy("mx_key", "range").agg(F.sum("mx_size").alias("words")), "ranges", few=True)
    aims = scratch.save(targets(ranges.groupBy("mx_key").agg(F.sum("words").alias("source_size")), weights, total, most), "targets", few=True)
    aims = aims.withColumn("passes", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("int")).withColumn("over", F.col("target") - F.col("passes") * F.col("source_size"))
    before = F.coalesce(F.sum("words").over(Window.partitionBy("mx_key").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    placed = ranges.withColumn("before", before).join(aims, "mx_key")
    # the range in which the rest ends: it begins within the rest and does not end in it
    ends = scratch.save(placed.where((F.col("over") > 0) & (F.col("before") <= F.col("over")) & (F.col("before") + F.col("words") > F.col("over"))).select("mx_key", "range", "before", "over"), "ends", few=True)
    last = ranged.join(ends, ["mx_key", "range"]).groupBy("mx_key", "range", "before", "over", "mx_h", "mx_id").agg(F.sum("mx_size").alias("words"))
    run = F.coalesce(F.sum("words").over(Window.partitionBy("mx_key").orderBy("mx_h", "mx_id").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    last = last.withColumn("at", F.col("before") + run).where(F.col("at") + F.col("words") / 2 <= F.col("over"))
    cuts = ends.select("mx_key", F.col("range").alias("cut_range")).join(last.groupBy("mx_key").agg(F.max(F.struct("mx_h", "mx_id")).alias("cut")), "mx_key", "left")
    # units: a block once for each whole pass and once for the rest
    block = F.shiftright("range", bits - block_bits)
    blocks = ranges.select("mx_key", block.alias("block"), "range").groupBy("mx_key", "block").agg(F.min("range").alias("low")).join(aims, "mx_key").join(cuts, "mx_key", "left")
    in_rest = (F.col("over") > 0) & (F.col("low") <= F.coalesce(F.col("cut_range"), F.lit(1 << 30)))
    blocks = scratch.save(blocks.withColumn("copies", F.col("passes") + in_rest.cast("int")), "blocks", few=True)
    units = blocks.where("copies > 0").select("mx_key", "block", F.explode(F.expr("sequence(1, copies)")).alias("copy"))
    place = F.row_number().over(Window.partitionBy("mx_key").orderBy(coin(seed, "unit", F.col("mx_key"), F.col("block"), F.col("copy")), "block", "copy"))
    units = scratch.save(units.withColumn("place", place), "units", few=True)
    counts = units.groupBy("mx_key").agg(F.count("*").alias("c"))
    quotas = counts.agg(F.sort_array(F.collect_list(F.struct("mx_key", "c"))).alias("q"))
    leaves = split_tree(quotas.select(F.col("q.c").alias("counts")), shards, seed)
    leaves = leaves.crossJoin(F.broadcast(quotas)).select("shard", F.arrays_zip(F.col("q.mx_key").alias("mx_key"), "counts").alias("z"))
    shares = leaves.select("shard", F.inline("z")).toDF("shard", "mx_key", "own")
    upto = F.sum("own").over(Window.partitionBy("mx_key").orderBy("shard"))
    shares = shares.withColumn("upto", upto).groupBy("mx_key").agg(F.sort_array(F.collect_list("upto")).alias("upto"))
    dealt = units.join(shares, "mx_key").withColumn("shard", F.expr("cast(size(filter(upto, x -> x < place)) as int)"))
    dealt = dealt.groupBy("mx_key", "block").agg(F.sort_array(F.collect_list(F.struct("copy", "shard"))).alias("dealt"))
    out = blocks.join(dealt, ["mx_key", "block"], "left").select("mx_key", "block", "source_size", "target", "passes", "over", "cut_range", "cut", F.coalesce(F.col("dealt.shard"), F.expr("cast(array() as array<int>)")).alias("dealt"))
    return rows, scratch.save(out, "plan", few=True), bits, block_bits


def assign(rows: DataFrame, table: DataFrame, bits: int, block_bits: int) -> DataFrame:
    """Adds source_size, target and ``shards`` (one entry for each time the document is taken)."""
    ranged = rows.withColumn("mx_range", F.shiftright("mx_h", BITS - bits).cast("int")).withColumn("block", F.shiftright("mx_range", bits - block_bits))
    joined = ranged.join(table, ["mx_key", "block"])
    end = F.coalesce(F.col("cut_range"), F.lit(1 << 30))
    taken = (F.col("over") > 0) & ((F.col("mx_range") < end) | ((F.col("mx_range") == end) & F.coalesce(F.struct("mx_h", "mx_id") <= F.col("cut"), F.lit(False))))
    times = F.col("passes") + F.when(taken, 1).otherwise(0)
    return joined.withColumn("shards", F.slice("dealt", 1, times)).drop("mx_range", "block", "passes", "over", "cut_range", "cut", "dealt")


def mix_sizes(docs: DataFrame, **options) -> DataFrame:
    """doc_id, size, source_size, target, taken, shards of every document.

    Null text has size 0, null source is the last source, null doc_ids come last in the order.
    Rows with equal source and doc_id are taken together.  A source's taken words miss its target by
    half a document at most; an empty table gives no rows; reruns with one seed agree.
    """
    scratch = Scratch(docs.sparkSession, "mixing")
    rows, table, bits, block_bits = plan(docs.select("doc_id", "text", "source"), scratch, **options)
    out = assign(rows, table, bits, block_bits)
    return out.select("doc_id", F.col("mx_size").alias("size"), "source_size", "target", (F.col("mx_size") * F.size("shards")).alias("taken"), "shards")


def mix_documents(docs: DataFrame, shards: int = 8, seed: int = 7, shard_column: str | None = None, **options) -> DataFrame:
    """The mix itself: the rows of ``docs``, each as often as it is taken, dealt to the shards and
    shuffled inside each.  All columns stay; ``shard_column`` names one to add."""
    scratch, columns = Scratch(docs.sparkSession, "mixing"), docs.columns
    rows, table, bits, block_bits = plan(docs.select("doc_id", "text", "source"), scratch, shards=shards, seed=seed, **options)
    held = docs.select(F.struct(*[F.col(f"`{c}`") for c in columns]).alias("mx_row"), "doc_id", "text", "source")
    out = assign(keyed(held, seed), table, bits, block_bits).select("mx_row", "mx_id", F.posexplode("shards").alias("mx_copy", "mx_shard"))
    # a shard is many partitions at scale: deal by shard and hash, then shuffle each piece
    spread = F.pmod(coin(seed, "spread", F.col("mx_id"), F.col("mx_copy")), F.lit(max(LEAST_PIECES, math.ceil(rows.count() / PIECE_DOCS))))
    scratch.drop(rows)
    out = out.withColumn("mx_spread", spread).repartition("mx_shard", "mx_spread").sortWithinPartitions("mx_shard", coin(seed, "local", F.col("mx_id"), F.col("mx_copy")))
    return out.select("mx_row.*", *([F.col("mx_shard").alias(shard_column)] if shard_column else []))
