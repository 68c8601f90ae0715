import datetime as dt
import shutil

from pyspark.sql import functions as F

from streamwalk.streaming import edges as E
from streamwalk.streaming import queries as Q


def folder(spark, sf_dir, tmp_path):
    """The same events in two files, users apart, as Spark writes tables."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    half = F.col("user_id") % 2 == 0
    for k, part in enumerate((events.where(half), events.where(~half))):
        part.coalesce(1).write.mode("append").parquet(f"{tmp_path}/events.parquet")
    return str(tmp_path)


def test_a_table_in_two_files_loses_no_node(spark, sf_dir, tmp_path):
    sf = folder(spark, sf_dir, tmp_path)
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    want = {r.user_id: r["count"] for r in events.groupBy("user_id").count().collect()}
    assert {r.node: r.degree for r in Q.stream_degrees(spark, sf).collect()} == want
    assert Q.stream_reservoir_valid(spark, sf).first().violations == 0
    assert Q.stream_dedup(spark, sf).first().c == events.select("user_id", "event_type").distinct().count()
    kept = E.drained(E.reservoirs(E.stream_edges(spark, sf), 2), "update", ("node", "k")).collect()
    assert {(r.node, r.k) for r in kept} == {(n, k) for n in want for k in range(2)} and all(r.seen == want[r.node] for r in kept)


def test_late_rows_are_dropped_and_rows_in_time_are_not(spark, tmp_path):
    at = lambda h, m: dt.datetime(2024, 1, 1, h, m)
    schema = E.EVENTS
    batches = [[(1, at(9, 5), 1, "click", 0.0, ""), (2, at(12, 0), 1, "click", 0.0, "")], [(3, at(12, 1), 1, "click", 0.0, "")], [(4, at(11, 55), 2, "click", 0.0, ""), (5, at(9, 30), 2, "click", 0.0, "")], [(6, at(14, 30), 1, "click", 0.0, "")]]
    import os
    import time

    for k, rows in enumerate(batches):  # files are read in order of their times
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{tmp_path}/part{k}")
        os.makedirs(f"{tmp_path}/t/events.parquet", exist_ok=True)
        name = next(f for f in os.listdir(f"{tmp_path}/part{k}") if f.endswith(".parquet"))
        shutil.copy(f"{tmp_path}/part{k}/{name}", f"{tmp_path}/t/events.parquet/{k}.parquet")
        os.utime(f"{tmp_path}/t/events.parquet/{k}.parquet", (time.time() - 100 + 10 * k,) * 2)
    got = {r.start.hour: r.c for r in E.drained(E.windowed(E.stream_edges(spark, f"{tmp_path}/t"), "1 hour")).collect()}
    assert got[9] == 1 and got[11] == 1  # 9:30 came two batches after 12:00 and was late, 11:55 was not
