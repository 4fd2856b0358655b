import numpy as np
import pytest
from pyspark.sql import functions as F

from tilecube.functions import geometry
from tilecube.operators import recover
from tilecube.sources import archive, feeds


def test_worked_examples():
    v = np.full((9, 9), np.nan)
    v[4, 3], v[4, 7], v[3, 4], v[6, 4] = 5, 9, 4, 7  # at distances 1 and 3 in the row, 1 and 2 in the column
    assert recover._line_estimates(v)[4, 4] == 6 and recover._line_estimates(v.T).T[4, 4] == 5
    assert recover.fill_tile(v)[4, 4] == 5.5
    one = np.full((3, 3), np.nan)
    one[1, 2] = 7
    got = recover.fill_tile(one)
    assert got[1, 0] == 7 and not np.isnan(got).any()
    assert np.isnan(recover.fill_tile(np.full((3, 3), np.nan))).all()


def test_facts():
    rng = np.random.default_rng(3)
    for _ in range(60):
        v = rng.integers(0, 100, (12, 12)).astype(float)
        hole = rng.random((12, 12)) < rng.random()
        w = np.where(hole, np.nan, v)
        got = recover.fill_tile(w)
        if (~hole).any():
            assert not np.isnan(got).any() and got.min() >= np.nanmin(w) and got.max() <= np.nanmax(w)
            assert (got[~hole] == v[~hole]).all()
    y, x = np.mgrid[0:12, 0:12]
    plane = (3.0 * x + 5 * y + 1).astype(float)
    w = plane.copy()
    w[4:7, 3:8] = np.nan
    assert np.allclose(recover.fill_tile(w), plane)


def test_cell_and_array_paths_agree(spark, sf_dir):
    cells = feeds.masked(feeds.ord1s(spark, sf_dir)).select(*feeds.COLUMNS)
    arr = recover.fill_arrays(archive.to_arrays(cells, 12)).select("day", "res", F.posexplode("est").alias("p", "e"))
    a = {(r.day, r.p % 12, r.p // 12): round(r.e, 9) for r in arr.collect()}
    b = {(r.day, r.x, r.y): round(r.value_est, 9) for r in recover.fill(cells).collect()}
    assert all(a[k] == v for k, v in b.items()) and len(b) > 1000


def test_one_exchange(spark, sf_dir, tmp_path):
    # From a table: where a feed's dataset and tile are literals, the optimiser folds them away and the windows' keys differ.
    feeds.masked(feeds.ord1s(spark, sf_dir)).write.parquet(str(tmp_path / "cells"))
    cells = spark.read.parquet(str(tmp_path / "cells"))
    text = recover.fill(cells)._jdf.queryExecution().executedPlan().toString()
    assert text.count("Exchange hashpartitioning") == 1


@pytest.mark.parametrize(("mode", "lon"), [("inverse", 35.310502), ("as_printed", 26.923844)])
def test_worked_location(spark, mode, lon):
    c = spark.range(1).select(*geometry.cell_to_lonlat(F.lit(21), F.lit(6), F.lit(100), F.lit(100), 1200, mode)).first()
    assert round(c[0], 6) == 29.166667 and round(c[1], 6) == lon


def test_date_line_is_split():
    assert len(geometry.rect_to_grid(-5, 5, 170, -170, 12)) == 2


def plain_fill(v, excluded, passes=2):
    """Cell by cell."""
    out = v.copy()
    out[excluded] = np.nan
    for _ in range(passes):
        new = out.copy()
        for y, x in zip(*np.nonzero(np.isnan(out) & ~excluded), strict=True):
            est = []
            for line, k in ((out[y], x), (out[:, x], y)):
                ok = np.flatnonzero(~np.isnan(line))
                a, b = ok[ok < k], ok[ok > k]
                if len(a) and len(b):
                    est.append((line[a[-1]] * (b[0] - k) + line[b[0]] * (k - a[-1])) / (b[0] - a[-1]))
                elif len(a) or len(b):
                    est.append(line[a[-1] if len(a) else b[0]])
            if est:
                new[y, x] = np.mean(est)
        out = new
    return out


def test_excluded_cells_neither_give_nor_get():
    rng = np.random.default_rng(4)
    for _ in range(150):
        n = rng.integers(2, 12)
        v = rng.integers(0, 99, (n, n)).astype(float)
        v[rng.random((n, n)) < rng.random()] = np.nan
        ex = rng.random((n, n)) < rng.random() / 2
        assert np.allclose(recover.fill_tile(v, ex), plain_fill(v, ex), equal_nan=True)
        most = recover.fill_tile(v, ex, None)
        assert np.isnan(most[ex]).all() and np.allclose(most, recover.fill_tile(v, ex, 30), equal_nan=True)


def test_masks_and_the_earth(spark):
    cells = spark.range(4 * 144).selectExpr("CAST(17 + id div 144 % 2 AS INT) AS h", "CAST(8 + id div 288 AS INT) AS v", "CAST(id % 12 AS INT) AS x", "CAST(id % 144 div 12 AS INT) AS y", "id % 5 = 0 AND id < 288 AS water")
    got = {(r.h, r.v): recover.excluded_cells(r.h, r.v, 12, bytes(r.mask), False) for r in recover.pack_mask(cells, 12).collect()}
    want = {}
    for r in cells.where("water").collect():
        want.setdefault((r.h, r.v), np.zeros((12, 12), bool))[r.y, r.x] = True
    assert set(got) == set(want) and all((got[k] == want[k]).all() for k in want)
    pole = spark.range(144).selectExpr("14 AS h", "0 AS v", "CAST(id % 12 AS INT) AS x", "CAST(id div 12 AS INT) AS y")
    lon = geometry.cell_to_lonlat(*(F.col(c) for c in ("h", "v", "x", "y")), 12)[1]
    for h, v in ((14, 0), (14, 1), (15, 0), (15, 1), (0, 8), (35, 17)):
        out = {(r.x, r.y) for r in pole.withColumn("h", F.lit(h)).withColumn("v", F.lit(v)).where(geometry.is_outside(lon)).collect()}
        own = recover.outside_earth(h, v, 12)
        assert {(int(x), int(y)) for y, x in zip(*np.nonzero(own), strict=True)} == out if own is not None else not out


def test_labels_of_swaths_and_water(spark, sf_dir):
    from tilecube.operators import quality

    cells = feeds.masked(feeds.ord1s(spark, sf_dir)).where("day = DATE'2012-12-21'")
    water = cells.select("h", "v", "x", "y", "water")
    got = quality.label_swaths(quality.classify_missing(quality.with_water(cells.drop("water"), water), 12, F.col("water")), 12).collect()
    assert {(r.x, r.y) for r in got if r.cause == "water"} == {(r.x, r.y) for r in water.where("water").collect()}
    valid = {(r.x, r.y) for r in got if r.cause == "valid"}
    for r in got:
        empty = not any((x, r.y) in valid for x in range(12)) or not any((r.x, y) in valid for y in range(12))
        assert r.swath == (r.cause == "recoverable" and empty)
    assert any(r.swath for r in got)
