"""Queries against their SQL on tables with larger keys: later days, readings past a picture's plane, events that arrive at one place."""

import datetime as dt

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from tilecube.model import READINGS
from tilecube.operators import index
from tilecube.sources import archive
from tilecube.streaming import ingest
from tests.oracle_compare import compare

SF = "/root/testdata/sf0.001"


@pytest.fixture
def shifted(tmp_path):
    """A folder with one table, repeated with its key shifted, and a connection that sees it."""

    def make(table, key, shifts):
        con = duckdb.connect()
        con.execute("SET TimeZone='UTC'")
        path = tmp_path / f"{table}.parquet"
        con.execute(f"COPY (SELECT * REPLACE ({key} + s AS {key}) FROM '{SF}/{table}.parquet', unnest({shifts}) t(s)) TO '{path}' (FORMAT parquet)")
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{path}'")
        return str(tmp_path), con

    return make


@pytest.fixture
def selected(tmp_path):
    """A folder with one table as a SELECT from the given one makes it, and a connection that sees it."""

    def make(table, what):
        con = duckdb.connect()
        con.execute("SET TimeZone='UTC'")
        con.execute(f"COPY (SELECT {what} FROM '{SF}/{table}.parquet', range(2) r(s)) TO '{tmp_path}/{table}.parquet' (FORMAT parquet)")
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{tmp_path}/{table}.parquet'")
        return str(tmp_path), con

    return make


def equals_sql(spark, made, name):
    return compare(spark, made[1], made[0], entry.queries()[name], entry.oracle_sql()[name])


def test_tiles_of_all_days(spark, shifted):
    """Orders of 2013, 2030 and 2046: no day is left out."""
    made = shifted("orders", "o_orderkey", [0, 576 * 6000, 576 * 12000])
    assert equals_sql(spark, made, "index_arrays") == 3 * 1500


ODD_ORDERS = {
    "values": "* REPLACE (CASE WHEN o_orderkey % 7 <> s THEN o_totalprice END AS o_totalprice, o_orderkey + s * 5760 AS o_orderkey)",
    "keys": "* REPLACE (CASE WHEN o_orderkey % 7 <> s THEN o_orderkey + s * 5760 END AS o_orderkey)",
    "repeats": "* REPLACE (o_totalprice + s * (o_orderkey % 3 - 1) AS o_totalprice)",
    "below": "* REPLACE (o_orderkey - s * 2000 AS o_orderkey)",
}


@pytest.mark.parametrize("what", ODD_ORDERS.values(), ids=ODD_ORDERS)
def test_orders_without_a_place_in_an_array(spark, selected, what):
    """Orders without a price, without a key, with the key of another, and with keys below 0: all come back."""
    assert equals_sql(spark, selected("orders", what), "index_arrays") == 2 * 1500


@pytest.mark.parametrize("shift", [1 << 31, -(1 << 30)])
def test_days_that_python_has_no_date_for(spark, selected, shift):
    folder, con = selected("orders", f"* REPLACE (o_orderkey + s * {shift} + {shift} AS o_orderkey)")
    days = entry.queries()["index_arrays"](spark, folder).selectExpr("datediff(day, DATE'1970-01-01') AS d", "h", "v", "x", "y", "value").collect()
    want = con.sql(f"SELECT day - DATE '1970-01-01' AS d, h, v, x, y, value FROM ({entry.oracle_sql()['index_arrays']})").fetchall()
    assert len(days) == 2 * 1500 and sorted(map(tuple, days)) == sorted(want)


def test_a_cell_keeps_its_largest_value(spark):
    cells = spark.createDataFrame([("d", dt.date(2020, 1, 1), 0, 0, *c) for c in [(1, 1, 5), (1, 1, 9), (1, 1, 7), (0, 1, 3), (4, 0, 8), (2, 0, None), (-1, 2, 6)]], READINGS)
    packed = archive.pack(cells, 4)
    assert [(r.x, r.y, r.value) for r in archive.to_cells(packed.drop("again")).where("value IS NOT NULL").collect()] == [(0, 1, 3), (1, 1, 9)]
    rest = archive.without_place(cells, packed, 4).collect()
    assert sorted((r.x, r.y, r.value or 0) for r in rest) == [(-1, 2, 6), (1, 1, 5), (1, 1, 7), (2, 0, 0), (4, 0, 8)]


def test_days_with_an_open_end(spark):
    """Days may be bounded on either side, on both or not at all."""
    days = [dt.date(1900, 1, 1), dt.date(2029, 12, 31), dt.date(2030, 1, 2), dt.date(2999, 1, 1)]
    cells = spark.createDataFrame([("far", d, 17, 8, i, 3 - i, 10 + i) for i, d in enumerate(days)], READINGS)
    ix = index.build_daily(cells, 4, 4, 16)
    got = lambda *a: sorted((r.day, r.value) for r in archive.to_cells(index.day_arrays(ix, "far", *a)).where("value IS NOT NULL").collect())
    want = [(d, 10 + i) for i, d in enumerate(days)]
    assert got() == want
    assert got(days[1]) == want[1:] and got(None, days[2]) == want[:3] and got(days[1], days[2]) == want[1:3]


@pytest.mark.parametrize("name", ["pyramid_footprint", "pyramid_rollup", "pyramid_replicate", "heatmap_pixels", "heatmap_colors"])
def test_readings_past_the_plane(spark, shifted, name):
    """Parts of tiles above and below the plane's lower edge: none is left out."""
    made = shifted("part", "p_partkey", [0, 2304 * 9 - 100, 2304 * 26])
    inside = entry.queries()[name](spark, SF).count()
    assert equals_sql(spark, made, name) > inside


@pytest.mark.parametrize("name", ["pyramid_rollup", "pyramid_replicate"])
def test_parts_without_a_size_or_key(spark, selected, name):
    """They count: pixels of a few, of nothing else, and the one that has no place."""
    made = selected("part", "* REPLACE (CASE WHEN p_partkey % 7 <> 3 AND s = 0 THEN p_size END AS p_size, CASE WHEN p_partkey % 5 <> 1 THEN p_partkey + s * 20000 END AS p_partkey)")
    assert equals_sql(spark, made, name) > entry.queries()[name](spark, SF).count()


def test_late_rows_with_one_place_of_arrival(spark, shifted):
    """Events half a month apart that come to one place: the earlier one comes first, however the rows lie."""
    folder, con = shifted("events", "event_id", [0, 100_003 + 500, 2 * 100_003 + 250])
    sql = entry.oracle_sql()["stream_late_rows_shuffled"].replace("ORDER BY event_id ROWS", "ORDER BY event_id, ts ROWS")
    query = entry.queries()["stream_late_rows_shuffled"]
    assert compare(spark, con, folder, query, sql) == 5
    for ts in ("ts", "ts DESC"):
        con.execute(f"COPY (SELECT * FROM events ORDER BY {ts}) TO '{folder}/other.parquet' (FORMAT parquet)")
        events = spark.read.parquet(f"{folder}/other.parquet").coalesce(1).withColumn("event_id", (F.col("event_id") * 7919) % 100_003)
        got = ingest.late_rows(ingest.as_readings(events)).groupBy("dataset").count().collect()
        assert sorted(map(tuple, got)) == sorted(con.sql(sql).fetchall())


def test_late_rows_without_a_dataset_or_event(spark):
    """Rows without a dataset are one group, and rows without an event_id come last."""
    rows = [(1, None, "2024-01-20"), (2, None, "2024-01-01"), (None, None, "2024-01-02"), (150_000, "view", "2024-01-20"), (None, "view", "2024-01-03")]
    r = spark.createDataFrame(rows, "event_id bigint, dataset string, day string").withColumn("ts", F.to_timestamp("day"))
    assert sorted((x.dataset or "", x.day) for x in ingest.late_rows(r).collect()) == [("", "2024-01-01"), ("", "2024-01-02"), ("view", "2024-01-03")]
