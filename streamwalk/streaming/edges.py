"""One-pass work on edge streams with Structured Streaming.

``events`` stands for the stream: an edge joins an event's user to the next user of the same type, or
its type to the user.  Times without zone are read as UTC before they can carry a watermark.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.coins import coin_py, is_anchor
from ..sources.scratch import Scratch

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def type_node() -> Column:
    """Number of the event type, as a node."""
    return F.abs(F.xxhash64("event_type")) % 1000 + 1_000_000


def stream_events(spark: SparkSession, sf_dir: str, files_per_batch: int = 1) -> DataFrame:
    """The table as a stream, be it one file or a folder of files."""
    reader = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch)
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/events.parquet")
    if path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(path).isDirectory():
        return reader.parquet(f"{sf_dir}/events.parquet")
    return reader.option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def stream_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """src (user), dst (type node), ts."""
    return stream_events(spark, sf_dir).select(F.col("user_id").alias("src"), type_node().alias("dst"), F.col("ts").cast("timestamp").alias("ts"), "event_id", "event_type")


def drained(stream: DataFrame, mode: str = "append", keys: tuple[str, ...] = ()) -> DataFrame:
    """Run the stream over what is there and return the result table.

    Appended rows go to files.  A complete result is written by each batch and the last one counts.  Updates
    are written with their batch's number, and each of the ``keys`` keeps its last row.
    """
    if (mode == "update") != bool(keys):
        raise ValueError("updates, and only they, need the columns that tell rows apart")
    scratch = Scratch(stream.sparkSession, "stream")
    if mode == "append":
        out = f"{scratch.path}/rows"
        q = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", f"{scratch.path}/log").trigger(availableNow=True).start()
        q.awaitTermination()
        return stream.sparkSession.read.schema(stream.schema).parquet(out)
    last = {}

    def keep(batch: DataFrame, number: int) -> None:
        now = scratch.save(batch.withColumn("_batch", F.lit(number)), "batch", few=True)
        last["df"] = now if "df" not in last or mode == "complete" else last["df"].unionByName(now)

    q = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{scratch.path}/log").trigger(availableNow=True).start()
    q.awaitTermination()
    if not last:
        return stream.sparkSession.createDataFrame([], stream.schema)
    if mode == "update":
        newest = last["df"].groupBy(*keys).agg(F.max("_batch").alias("_batch"))
        last["df"] = last["df"].join(newest, [*keys, "_batch"])
    return last["df"].select(*stream.columns)


def degree_counts(edges: DataFrame) -> DataFrame:
    """Degrees in one pass."""
    return edges.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("degree"))


def anchor_edges(edges: DataFrame, alpha: float, seed: int) -> DataFrame:
    """Edges that leave anchors; no state."""
    return edges.where(is_anchor(F.col("src"), alpha, seed))


def windowed(edges: DataFrame, width: str, slide: str | None = None, session: bool = False, late: str = "10 minutes") -> DataFrame:
    """Edges per window and event type, late rows dropped by the watermark."""
    marked = edges.withWatermark("ts", late)
    if session:
        return marked.groupBy(F.session_window("ts", width).alias("w"), "src").agg(F.count("*").alias("c")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "src", "c")
    return marked.groupBy(F.window("ts", width, slide).alias("w"), "event_type").agg(F.count("*").alias("c")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "c")


def without_repeats(edges: DataFrame, late: str = "10 minutes") -> DataFrame:
    """First of the edges with equal ends inside the watermark."""
    return edges.withWatermark("ts", late).dropDuplicatesWithinWatermark(["src", "dst"])


def with_anchor_table(edges: DataFrame, anchors: DataFrame) -> DataFrame:
    """Stream joined to a static table of anchors (column node)."""
    return edges.join(anchors.withColumnRenamed("node", "src"), "src", "left_semi")


def clicks_before(edges: DataFrame, kind: str, before: str, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Stream-stream interval join: events of one type with those of another by the same user shortly before."""
    a = edges.where(F.col("event_type") == kind).select(F.col("src").alias("user"), F.col("ts").alias("at"), F.col("event_id").alias("event")).withWatermark("at", late)
    b = edges.where(F.col("event_type") == before).select(F.col("src").alias("user_b"), F.col("ts").alias("at_b"), F.col("event_id").alias("earlier")).withWatermark("at_b", late)
    return a.join(b, F.expr(f"user = user_b AND at_b <= at AND at_b >= at - interval {within}")).select("event", "earlier")


def reservoirs(edges: DataFrame, s: int, seed: int = 1) -> DataFrame:
    """s draws with replacement of every node's edges, kept in state as the edges pass."""

    def update(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        seen, slots = state.get if state.exists else (0, [None] * s)
        slots = list(slots)
        for pdf in frames:
            for event, dst in sorted(zip(pdf["event_id"], pdf["dst"])):
                seen += 1
                slots = [dst if coin_py(seed, "draw", node=key[0], ordinal=k, step=event) % seen == 0 else old for k, old in enumerate(slots)]
        state.update((seen, slots))
        yield pd.DataFrame({"node": key[0], "k": range(s), "dst": slots, "seen": seen})

    return edges.groupBy("src").applyInPandasWithState(update, "node long, k int, dst long, seen long", "seen long, slots array<long>", "update", "NoTimeout")


def replay_walk(spark: SparkSession, sf_dir: str, start: int, l: int, seed: int = 1) -> list[int]:
    """A walk that takes one step in each replay of the stream: the pass keeps, of the edges that
    leave the present node, the one with the least toss."""
    path = [start]
    for step in range(1, l + 1):
        scratch, at, best = Scratch(spark, "replay"), path[-1], {}
        edges = stream_edges(spark, sf_dir)
        both = edges.select("src", "dst", "event_id").union(edges.select("dst", "src", "event_id"))

        def keep(batch: DataFrame, number: int, step: int = step, best: dict = best, at: int = at) -> None:
            from ..functions.coins import coin

            toss = coin(seed, "step", node=F.lit(at), ordinal=F.col("event_id"), step=step)
            found = batch.where(F.col("src") == at).agg(F.min(F.struct(toss.alias("u"), F.col("dst").alias("dst"))).alias("m")).first().m
            if found is not None and ("m" not in best or found.u < best["m"].u):
                best["m"] = found

        q = both.writeStream.foreachBatch(keep).option("checkpointLocation", f"{scratch.path}/log").trigger(availableNow=True).start()
        q.awaitTermination()
        path.append(best["m"].dst if best else at)
    return path


class LiveComponents:
    """Component labels kept up to date batch by batch: new edges are merged with one star per component."""

    def __init__(self, spark: SparkSession):
        self.scratch, self.labels = Scratch(spark, "live"), None

    def absorb(self, batch: DataFrame) -> None:
        from ..operators.components import connected_components

        edges = batch.select(F.col("src").alias("a"), F.col("dst").alias("b"))
        if self.labels is not None:
            edges = edges.unionByName(self.labels.select(F.col("node").alias("a"), F.col("label").alias("b")))
        self.labels = self.scratch.save(connected_components(edges, self.scratch), "labels", few=True)
