"""Queries on tables with odd rows, against their SQL."""

import datetime

import duckdb
import pyarrow as pa
import pyarrow.parquet as pq
import pytest

import __spark_entry__


def both(spark, folder, name):
    """Rows of the query and of its SQL over events.parquet of the folder."""
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM read_parquet('{folder}/events.parquet')")
    df = __spark_entry__.queries()[name](spark, str(folder))
    want = con.execute(f"SELECT {', '.join(chr(34) + c + chr(34) for c in df.columns)} FROM ({__spark_entry__.oracle_sql()[name]})").fetchall()
    key = lambda r: [str(x) for x in r]
    return sorted((tuple(r) for r in df.collect()), key=key), sorted(want, key=key)


def test_sliding_sums_at_the_ends_of_steps(spark, tmp_path):
    """Times in the last half second of a step belong to the next one, exact halves to the even second; no time is a group of its own."""
    base = datetime.datetime(2024, 1, 1, 6)
    us = [-600_000, -500_000, -400_000, 0, 499_999, 500_000, 21_599_500_000, 21_599_499_999, 21_600_500_000]
    ts = [base + datetime.timedelta(microseconds=x) for x in us] + [None, datetime.datetime(1969, 12, 31, 23)]
    table = pa.table({"event_id": range(len(ts)), "ts": pa.array(ts, pa.timestamp("us")), "user_id": [1] * len(ts), "event_type": ["view"] * len(ts), "value": [float(2**k) for k in range(len(ts))], "props": ["{}"] * len(ts)})
    pq.write_table(table, tmp_path / "events.parquet")
    got, want = both(spark, tmp_path, "sliding_sums")
    assert got == want


@pytest.mark.parametrize("name", ["cross_factor_grid", "map_parameters", "power_of_two_pieces"])
def test_rows_come_from_the_table(spark, tmp_path, name):
    """Other events give other rows."""
    ts = [datetime.datetime(2024, 1, 1) + datetime.timedelta(minutes=k) for k in range(300)]
    table = pa.table({"event_id": range(300), "ts": pa.array(ts, pa.timestamp("us")), "user_id": [1] * 300, "event_type": ["view", "odd", None] * 100, "value": [k / 4 for k in range(300)], "props": ["{}"] * 300})
    pq.write_table(table, tmp_path / "events.parquet")
    got, want = both(spark, tmp_path, name)
    assert got == want and len(got) == {"cross_factor_grid": 24, "map_parameters": 9, "power_of_two_pieces": 298}[name]
