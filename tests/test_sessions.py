"""Sessions of events against their SQL, on gaps about the limit."""

from datetime import datetime, timedelta

import duckdb

import __spark_entry__ as driver


def test_sessions_end_at_the_gap(spark, tmp_path):
    start = datetime(2024, 1, 1, 12)
    gaps = [0, 1799, 1800, 1801, 0.4, 1799.9, 1800.2, 0]
    rows, at = [], start
    for k, gap in enumerate(gaps):
        at += timedelta(seconds=gap)
        rows += [(k, at, 1), (100 + k, start + timedelta(seconds=1800 * k), 2), (200 + k, start, None)]
    rows += [(300, None, 1), (301, None, 1), (302, None, None)]
    path = str(tmp_path / "events.parquet")
    con = duckdb.connect()
    con.execute("CREATE TABLE events (event_id BIGINT, ts TIMESTAMP, user_id BIGINT)")
    con.executemany("INSERT INTO events VALUES (?, ?, ?)", rows)
    con.execute(f"COPY events TO '{path}' (FORMAT parquet)")
    key = lambda r: tuple((v is None, v or 0) for v in r)
    wanted = sorted(con.execute(driver.oracle_sql()["events_sessions"]).fetchall(), key=key)
    found = sorted(map(tuple, driver.queries()["events_sessions"](spark, str(tmp_path)).collect()), key=key)
    assert found == wanted and (2, int((start - datetime(1970, 1, 1)).total_seconds()), 1) in found
