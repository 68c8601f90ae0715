"""Contiguous shards of least greatest size.

Equal texts are one group that stays together; groups lie in order of their text's digest.  The
least capacity with which the groups fill the shards in order is found by bisection, many
capacities at a time: each step of the greedy check asks, for all of them, for the last group that
ends within reach.  Running sums come from range partitions and their totals, so no task sees more
than a range.  DataFrame expressions only; the driver holds capacities, cuts and a total per range.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.scratch import Scratch

#: Capacities tried at once.
TRIES = 31


def running_ends(groups: DataFrame, scratch: Scratch, key: str = "key", size: str = "size") -> DataFrame:
    """key, size, end: sizes added up in order of a distinct key."""
    ranged = scratch.save(groups.select(key, size).repartitionByRange(key).withColumn("part", F.spark_partition_id()), "ranged")
    parts = ranged.groupBy("part").agg(F.sum(size).alias("sum"))
    parts = parts.withColumn("base", F.coalesce(F.sum("sum").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("sum")
    inside = F.sum(size).over(Window.partitionBy("part").orderBy(key).rowsBetween(Window.unboundedPreceding, 0))
    return scratch.save(ranged.join(parts, "part").withColumn("end", (inside + F.col("base")).cast("long")).select(key, size, "end"), "ends")


def _reached(ends: DataFrame, limits: list[int], past: int) -> list[int]:
    """For each limit the greatest group end up to it (``past`` if there is none)."""
    wanted = [F.max(F.when(F.col("end") <= x, F.col("end"))).alias(f"m{i}") for i, x in enumerate(limits)]
    row = ends.where((F.col("end") > past) & (F.col("end") <= max(limits))).agg(*wanted).first()
    return [past if v is None else v for v in row]


def least_capacity(ends: DataFrame, shards: int) -> tuple[int, int]:
    """(capacity, total): the least capacity with which greedy filling needs ``shards`` at most."""
    total, largest = (x or 0 for x in ends.agg(F.max("end"), F.max("size")).first())
    low = max(largest, -(-total // shards))
    high = max(low, total // shards + largest)  # enough: a shard closes within a group of its share
    while low < high:
        step = max(1, (high - low) // (TRIES + 1))
        tries = sorted({min(low + i * step, high - 1) for i in range(TRIES)})
        at = [0] * len(tries)
        for _ in range(shards):
            at = [max(a, r) for a, r in zip(at, _reached(ends, [a + c for a, c in zip(at, tries)], min(at)))]
        fits = [c for c, a in zip(tries, at) if a >= total]
        fails = [c for c, a in zip(tries, at) if a < total]
        high = min(fits, default=high)
        low = max(fails, default=low - 1) + 1
    return low, total


def cut_ends(ends: DataFrame, shards: int, capacity: int, total: int) -> list[int]:
    """Ends of all shards but the last.

    Of the cuts that keep the capacity, each is the one nearest to an equal share of what is left:
    greedy filling alone would leave the last shards empty after a very large group.
    """
    latest, at = [], total  # at least so much must be placed before each of the last shards
    for _ in range(shards - 1):
        row = ends.where(F.col("end") >= at - capacity).agg(F.min("end")).first()
        at = 0 if at <= capacity else row[0]
        latest.append(at)
    cuts, at = [], 0
    for j, least in enumerate(reversed(latest)):
        aim = at + (total - at) / (shards - j)
        below = ends.where((F.col("end") > at) & (F.col("end") <= aim)).agg(F.max("end")).first()[0]
        above = ends.where((F.col("end") > aim) & (F.col("end") <= at + capacity)).agg(F.min("end")).first()[0]
        options = [x for x in (below, above, least) if x is not None and max(least, at) <= x <= at + capacity] or [at]
        at = min(options, key=lambda x: (abs(x - aim), x))
        cuts.append(at)
    return cuts


def shard_documents(docs: DataFrame, shards: int = 8) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard of every row, by the law ``bytes``.

    size is the text's UTF-8 bytes plus 1 (null: 1, grouped with empty).  Rows with equal texts share
    a shard, which bounds how even sizes can be; within that the greatest shard is as small as it can
    be.  slot numbers a shard's rows from 0 by digest and doc_id; grown_shard is null under this law.
    Null and repeated doc_ids are rows like others; an empty table gives no rows.
    """
    scratch = Scratch(docs.sparkSession, "sharding")
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.sha2(text.cast("binary"), 256).alias("key"))
    rows = scratch.save(rows, "rows")
    ends = running_ends(rows.groupBy("key").agg(F.sum("size").alias("size")), scratch)
    capacity, total = least_capacity(ends, shards)
    cuts = cut_ends(ends, shards, capacity, total) if total else []
    bounds = {r["end"]: r["key"] for r in ends.where(F.col("end").isin(cuts)).select("end", "key").collect()} if cuts else {}  # shards - 1 rows
    shard = F.lit(0)
    for c in cuts:  # a cut at 0 lies before all groups
        shard = shard + (F.col("key") > F.lit(bounds.get(c, ""))).cast("int")
    placed = rows.withColumn("shard", shard)
    # slots: ranges of (shard, key, doc_id), so that a large group of copies spreads too
    ranged = scratch.save(placed.repartitionByRange("shard", "key", "doc_id").withColumn("part", F.spark_partition_id()), "placed")
    counts = ranged.groupBy("shard", "part").agg(F.count("*").alias("n"))
    before = F.coalesce(F.sum("n").over(Window.partitionBy("shard").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    counts = counts.withColumn("base", before).drop("n")
    own = F.row_number().over(Window.partitionBy("part", "shard").orderBy("key", "doc_id"))
    out = ranged.withColumn("own", own).join(counts, ["shard", "part"])
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), F.col("shard").cast("int").alias("shard"), (F.col("base") + F.col("own") - 1).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
