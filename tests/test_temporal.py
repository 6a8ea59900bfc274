"""Time joins, streams and split roots against the same answers in SQL, and their odd rows."""

import datetime as dt

import duckdb
import pytest

from bipartia.operators.temporal import as_of, co_occurrences
from bipartia.plans import queries as registered

DATA = "/root/testdata/sf0.001"
NAMES = ("shipped_prices_as_of", "co_occurring_events", "degree_curve_cust_part", "quarter_day_pivot", "stream_first_edges", "stream_followed", "stream_enriched", "adaptivesplit_page_link_3_3")


@pytest.mark.parametrize("name", NAMES)
def test_equal_to_sql(spark, name):
    con = duckdb.connect()
    for t in ("orders", "lineitem", "events", "customer", "part", "pages"):
        con.execute(f"create view {t} as select * from '{DATA}/{t}.parquet'")
    found = registered.queries()[name](spark, DATA)
    cols = sorted(found.columns)
    want = con.sql(f"select {', '.join(cols)} from ({registered.oracle_sql()[name]})").fetchall()
    got = [tuple(r) for r in found.select(*cols).collect()]
    assert sorted(got, key=str) == sorted(want, key=str) and (got or name == "stream_followed")


def test_as_of_ties_nulls_and_carries(spark):
    day = lambda n: dt.datetime(2024, 1, 1) + dt.timedelta(days=n)
    kind = "k long, t timestamp, x double"
    right = spark.createDataFrame([(1, day(0), 1.0), (1, day(0), 2.0), (1, day(200), 3.0), (1, day(300), None), (None, day(0), 9.0)], kind)
    left = spark.createDataFrame([(1, day(0), "a"), (1, day(150), "b"), (1, day(400), "c"), (1, day(-1), "d"), (2, day(5), "e"), (None, day(5), "f"), (1, None, "g")], "k long, t timestamp, __v string")
    got = {r["__v"]: r["x"] for r in as_of(left, right, "k", "t", "x").collect()}
    assert got == {"a": 2.0, "b": 2.0, "c": 3.0, "d": None, "e": None, "f": None, "g": None}
    assert as_of(left.limit(0), right, "k", "t", "x").count() == 0


def test_co_occurrences_at_the_edge(spark):
    at = dt.datetime(2024, 1, 1)
    rows = [("a", at, 1), ("a", at + dt.timedelta(seconds=60), 2), ("a", at + dt.timedelta(seconds=60.000001), 3), ("a", at, 4), ("a", None, 5), (None, at, 6), ("b", at, 7)]
    got = co_occurrences(spark.createDataFrame(rows, "key string, ts timestamp, id long"), "key", "ts", "id", 60).collect()
    assert sorted(map(tuple, got)) == [("a", 1, 2), ("a", 1, 4), ("a", 2, 3), ("a", 4, 2)]
