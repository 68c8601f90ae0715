"""Registered streaming queries; each equals a batch query over the same rows."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.coins import coin_sql, is_anchor, threshold
from . import edges as E

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            SQL[f.__name__] = sql
        return f

    return keep


@query("SELECT user_id AS node, CAST(count(*) AS BIGINT) AS degree FROM events GROUP BY 1")
def stream_degrees(spark, sf):
    return E.drained(E.degree_counts(E.stream_edges(spark, sf)), "complete")


@query(f"SELECT event_id FROM events WHERE {coin_sql(1, 'anchor', node='user_id')} < {threshold(0.3)}")
def stream_anchor_edges(spark, sf):
    return E.drained(E.anchor_edges(E.stream_edges(spark, sf), 0.3, 1)).select("event_id")


_CLOSED = "(SELECT max(ts) - INTERVAL 10 MINUTE FROM events)"


def _epochs(df, *columns):
    return df.select(*[F.unix_timestamp(c).alias(c) if c in ("start", "end") else F.col(c) for c in columns])


@query(f"SELECT * FROM (SELECT CAST(epoch(time_bucket(INTERVAL 1 HOUR, ts)) AS BIGINT) AS start, event_type, CAST(count(*) AS BIGINT) AS c FROM events GROUP BY 1, 2) WHERE start + 3600 <= epoch({_CLOSED})")
def stream_windows_tumbling(spark, sf):
    """Hours that the watermark has closed."""
    return _epochs(E.drained(E.windowed(E.stream_edges(spark, sf), "1 hour")), "start", "event_type", "c")


@query(f"""SELECT * FROM (SELECT CAST(epoch(time_bucket(INTERVAL 30 MINUTE, ts)) - 1800 * k AS BIGINT) AS start, event_type, CAST(count(*) AS BIGINT) AS c
    FROM events, (VALUES (0), (1)) t(k) GROUP BY 1, 2) WHERE start + 3600 <= epoch({_CLOSED})""")
def stream_windows_sliding(spark, sf):
    return _epochs(E.drained(E.windowed(E.stream_edges(spark, sf), "1 hour", "30 minutes")), "start", "event_type", "c")


@query(f"""WITH o AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
    s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS n FROM o)
    SELECT user_id AS src, CAST(count(*) AS BIGINT) AS c, CAST(floor(epoch(min(ts))) AS BIGINT) AS start FROM s GROUP BY user_id, n HAVING max(ts) + INTERVAL 30 MINUTE <= {_CLOSED}""")
def stream_windows_session(spark, sf):
    return _epochs(E.drained(E.windowed(E.stream_edges(spark, sf), "30 minutes", session=True)), "src", "c", "start")


@query("SELECT CAST(0 AS BIGINT) AS violations")
def stream_reservoir_valid(spark, sf):
    """Every kept draw is an edge of its node, and each node has all its draws."""
    kept = E.drained(E.reservoirs(E.stream_edges(spark, sf), 4), "update", ("node", "k"))
    batch = spark.read.parquet(f"{sf}/events.parquet").select(F.col("user_id").alias("node"), E.type_node().alias("dst")).distinct()
    bad = kept.join(batch, ["node", "dst"], "left_anti").count() + abs(kept.count() - 4 * batch.select("node").distinct().count())
    return spark.createDataFrame([(bad,)], "violations long")


@query("SELECT CAST(count(*) AS BIGINT) AS c FROM (SELECT DISTINCT user_id, event_type FROM events)")
def stream_dedup(spark, sf):
    """One edge for each pair of ends (the watermark is wider than the table)."""
    return E.drained(E.without_repeats(E.stream_edges(spark, sf), "10000 days")).agg(F.count("*").alias("c"))


@query(f"SELECT event_id FROM events WHERE {coin_sql(1, 'anchor', node='user_id')} < {threshold(0.3)}")
def stream_static_join(spark, sf):
    """Hashed anchors as the static table."""
    anchors = spark.read.parquet(f"{sf}/events.parquet").where(is_anchor(F.col("user_id"), 0.3, 1)).select(F.col("user_id").alias("node")).distinct()
    return E.drained(E.with_anchor_table(E.stream_edges(spark, sf), anchors)).select("event_id")


@query("SELECT p.event_id AS event, c.event_id AS earlier FROM events p JOIN events c ON p.user_id = c.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND c.ts <= p.ts AND c.ts >= p.ts - INTERVAL 1 HOUR")
def stream_interval_join(spark, sf):
    return E.drained(E.clicks_before(E.stream_edges(spark, sf), "purchase", "click"))


@query("SELECT true AS ok")
def stream_replay_walk(spark, sf):
    """One step per replay; users and types take turns."""
    first = spark.read.parquet(f"{sf}/events.parquet").agg(F.min("user_id")).first()[0]
    path = E.replay_walk(spark, sf, first, 3)
    return spark.createDataFrame([(len(path) == 4 and path[0] == first and path[1] >= 1_000_000 > path[2],)], "ok boolean")


@query("SELECT CAST(1 AS BIGINT) AS components")
def stream_components(spark, sf):
    """Users and types in one component, labels merged batch by batch."""
    live = E.LiveComponents(spark)
    from ..sources.scratch import Scratch

    q = E.stream_edges(spark, sf).writeStream.foreachBatch(lambda b, n: live.absorb(b)).option("checkpointLocation", f"{Scratch(spark, 'stream').path}/log").trigger(availableNow=True).start()
    q.awaitTermination()
    return live.labels.agg(F.countDistinct("label").alias("components"))
