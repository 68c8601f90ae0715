import datetime

import duckdb

from streamwalk import registry


def test_range_window_rounds_times_as_its_sql(spark, tmp_path):
    """Cut to whole seconds, events 3600.2 and 3599.6 s before were told apart wrongly."""
    day = datetime.datetime(2024, 1, 1)
    micros = (0, 400_000, 500_000, 999_999, 1_500_000, 2_500_000, 3_600_000_000, 3_600_400_000, 3_600_500_000, 3_600_999_999, 3_601_500_000, 3_602_499_999, -500_000, -1_500_000)
    rows = [(i, day + datetime.timedelta(microseconds=m), u) for u in (1, None) for i, m in enumerate(micros, 100 * (u or 0))] + [(900, None, 1), (901, None, 1)]
    rows += [(950 + i, datetime.datetime(1970, 1, 1) + datetime.timedelta(microseconds=m), 2) for i, m in enumerate(micros)]
    spark.createDataFrame(rows, "event_id long, ts timestamp_ntz, user_id long").coalesce(1).write.parquet(str(tmp_path / "events.parquet"))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    got = registry.queries()["win_range_time"](spark, str(tmp_path)).select("event_id", "c")
    assert sorted(map(tuple, got.collect())) == sorted(con.execute(f"SELECT event_id, c FROM ({registry.oracle_sql()['win_range_time']})").fetchall())
