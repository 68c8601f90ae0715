"""Numbers for rows in a total order, without one task that sees all of them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.scratch import Scratch


def numbered(df: DataFrame, key: str, name: str, start: int = 0) -> DataFrame:
    """Adds ``name``: 0, 1, ... in order of the distinct column ``key``.

    Ranges of the key are written once, so that the boundaries hold; each range is numbered on its
    own and moved by the number of rows in the ranges before, a table with a row per range.
    """
    scratch = Scratch(df.sparkSession, "numbered")
    ranged = scratch.save(df.repartitionByRange(key).withColumn("range_no", F.spark_partition_id()), "ranges")
    counts = ranged.groupBy("range_no").agg(F.count("*").alias("n"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("range_no").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    counts = counts.select("range_no", before.alias("base"))
    own = F.row_number().over(Window.partitionBy("range_no").orderBy(key))
    return ranged.withColumn("own", own).join(counts, "range_no").withColumn(name, (F.col("own") + F.col("base") - 1 + start).cast("long")).drop("own", "base", "range_no")
