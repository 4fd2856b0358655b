"""Builds and recovery over whole feeds, against the twins without their choice of days."""

import pytest

import __spark_entry__ as entry
from tests.oracle_compare import compare, connection

SF = "/root/testdata/sf0.001"
FIVE, FEB96, THREE = "day < DATE '2012-12-25'", "day BETWEEN DATE '1996-02-01' AND DATE '1996-02-29'", "day < DATE '2012-12-23'"
DAYS = {
    "daily_values_zorder": FIVE, "values_without_stock": FIVE, "node_aggs_leaf": FIVE, "node_map_lookup": FIVE,
    "node_aggs_all": FEB96, "densify": FEB96, "recover_x": THREE, "recover_y": THREE,
}


def whole_equals_twin(spark, name, days, sf=SF):
    sql = entry.oracle_sql()[name]
    assert days in sql
    con = connection(sf)
    return compare(spark, con, sf, entry.queries()[f"{name}_whole"], sql.replace(days, "true")), len(con.sql(sql).fetchall())


@pytest.mark.parametrize("name", sorted(DAYS))
def test_whole_feed(spark, name):
    n, some = whole_equals_twin(spark, name, DAYS[name])
    assert n > some


def test_whole_derived(spark):
    """Variances to within a unit of the last digit, as both sides round sums of floating-point numbers."""
    sql = entry.oracle_sql()["node_aggs_derived"]
    rel = connection(SF).sql(sql.replace(FIVE, "true"))
    names = rel.columns
    want = {(r["period"], r["node_id"]): r for r in (dict(zip(names, r, strict=True)) for r in rel.fetchall())}
    rows = entry.queries()["node_aggs_derived_whole"](spark, SF).collect()
    assert {(r.period, r.node_id) for r in rows} == set(want) and len(rows) == len(want) > len(connection(SF).sql(sql).fetchall())
    for r in rows:
        w = want[r.period, r.node_id]
        assert (r.avg, r["range"]) == (w["avg"], w["range"]) and abs(r.var_pop - w["var_pop"]) < 0.011


CELLS = {n: "day = DATE '2013-12-28'" for n in ("geolocate", "locate", "missing_causes", "outside_earth_cells")} | {"video_frames": "day < DATE '2014-01-07'"}
SF_CELLS = "/root/testdata/sf0.01"


@pytest.mark.parametrize("name", sorted(CELLS))
def test_cells_of_all_days(spark, name):
    n, some = whole_equals_twin(spark, name, CELLS[name], SF_CELLS)
    assert n > some or name in ("missing_causes", "outside_earth_cells")  # groups that one day has as well


@pytest.mark.parametrize("name", ["missing_causes", "outside_earth_cells"])
def test_counts_of_all_days(spark, name):
    total = lambda q: sum(r.n for r in entry.queries()[q](spark, SF_CELLS).collect())
    assert total(f"{name}_whole") > 20 * total(name)
