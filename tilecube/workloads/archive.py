"""Archive, projection, missing data and recovery on the feeds."""

from __future__ import annotations

import functools

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecube.functions import geometry, zorder
from tilecube.model import TILE_KEY, DateRange, day, parse_tile, tile_name
from tilecube.operators import baseline, quality, recover
from tilecube.plans import stock
from tilecube.registry import workload
from tilecube.sources import archive, feeds
from tilecube.workloads import twins as T

RES, CAP = 12, 4
ONE_DAY = "day = DATE'2013-12-28'"


@workload("array_to_cells", f"WITH {T.EMB} SELECT dataset, day, h, v, x, y, value FROM emb")
def array_to_cells(spark, sf_dir) -> DataFrame:
    return archive.to_cells(feeds.emb_arrays(spark, sf_dir))


@workload("tile_names", f"WITH {T.ORD4} SELECT DISTINCT format('h{{:02d}}v{{:02d}}', h, v) AS tile_id, h, v FROM ord4")
def tile_names(spark, sf_dir):
    t = feeds.ord4(spark, sf_dir).select(tile_name(F.col("h"), F.col("v")).alias("tile_id")).distinct()
    h, v = parse_tile(F.col("tile_id"))
    return t.select("tile_id", h.alias("h"), v.alias("v"))


_LAT = "(9 - (v + y / 12.0::DOUBLE)) * 10"
_OFF = "(h + x / 12.0::DOUBLE - 18) * 10"


@workload("geolocate", f"WITH {T.ORD4} SELECT h, v, x, y, round({_LAT}, 6) AS lat, round({_OFF} / cos(radians({_LAT})), 6) AS lon_inverse, round({_OFF} * cos(radians({_LAT})), 6) AS lon_printed FROM ord4 WHERE day = DATE '2013-12-28'")
def geolocate(spark, sf_dir, where=ONE_DAY):
    c = feeds.ord4(spark, sf_dir).where(where)
    at = [F.col(n) for n in ("h", "v", "x", "y")]
    lat, inverse = geometry.cell_to_lonlat(*at, RES)
    _, printed = geometry.cell_to_lonlat(*at, RES, "as_printed")
    return c.select("h", "v", "x", "y", F.round(lat, 6).alias("lat"), F.round(inverse, 6).alias("lon_inverse"), F.round(printed, 6).alias("lon_printed"))


@workload("locate", f"WITH {T.ORD4} SELECT h, v, x, y, true AS ok FROM ord4 WHERE day = DATE '2013-12-28'")
def locate(spark, sf_dir, where=ONE_DAY):
    c = feeds.ord4(spark, sf_dir).where(where)
    lat, lon = geometry.cell_to_lonlat(F.col("h"), F.col("v"), F.col("x") + 0.5, F.col("y") + 0.5, RES)
    h, v, x, y = geometry.lonlat_to_cell(lat, lon, RES)
    return c.select("h", "v", "x", "y", ((h == F.col("h")) & (v == F.col("v")) & (x == F.col("x")) & (y == F.col("y"))).alias("ok"))


@workload("archive_file_list", f"WITH {T.SHIP} SELECT DISTINCT day, format('h{{:02d}}v{{:02d}}', h, v) AS tile_id FROM ship WHERE day BETWEEN DATE '1996-02-01' AND DATE '1996-02-29' AND h = 17")
def archive_file_list(spark, sf_dir):
    got = baseline.list_files(feeds.ship(spark, sf_dir), "ship_qty", 17, 17, 0, 17, DateRange(day("1996-02-01"), day("1996-02-29")))
    return got.select("day", tile_name(F.col("h"), F.col("v")).alias("tile_id"))


_OUT = f"NOT coalesce(({_OFF} / cos(radians({_LAT}))) BETWEEN -180 AND 180, false)"


@workload("missing_causes", f"""WITH {T.POLE}, c AS (SELECT *, CASE WHEN {_OUT} THEN 'outside_earth' WHEN {T.WATER} THEN 'water' WHEN (x + y) % 5 = 0 THEN 'recoverable' ELSE 'valid' END AS cause
  FROM pole WHERE day = DATE '2013-12-28') SELECT cause, count(*) AS n FROM c GROUP BY cause""")  # fmt: skip
def missing_causes(spark, sf_dir, where=ONE_DAY):
    c = feeds.pole(spark, sf_dir).where(where).withColumn("value", F.when((F.col("x") + F.col("y")) % 5 != 0, F.col("value")))
    return quality.classify_missing(c, RES, F.expr(feeds.WATER)).groupBy("cause").agg(F.count("*").alias("n"))


@workload("outside_earth_cells", f"WITH {T.POLE} SELECT h, v, count(*) AS n FROM pole WHERE day = DATE '2013-12-28' AND {_OUT} GROUP BY h, v")
def outside_earth_cells(spark, sf_dir, where=ONE_DAY):
    c = feeds.pole(spark, sf_dir).where(where)
    return quality.classify_missing(c, RES).where("cause = 'outside_earth'").groupBy("h", "v").agg(F.count("*").alias("n"))


# The twins above are of one day; these run over the whole feed and have none.
for _f in (geolocate, locate, missing_causes, outside_earth_cells):
    workload(f"{_f.__name__}_whole")(functools.partial(_f, where="true"))


@workload("water_mask_resample", """WITH m AS (SELECT a % 48 AS x, a // 48 AS y, ((a % 48 // 5) + 2 * (a // 48 // 3)) % 3 = 1 AS water FROM range(2304) t(a)),
m24 AS (SELECT x // 2 AS x, y // 2 AS y, sum(water::INT) * 2 >= count(*) AS water FROM m GROUP BY ALL), m12 AS (SELECT x // 2 AS x, y // 2 AS y, sum(water::INT) * 2 >= count(*) AS water FROM m24 GROUP BY ALL)
SELECT 17 AS h, 8 AS v, x::INTEGER AS x, y::INTEGER AS y, water FROM m12""")
def water_mask_resample(spark, sf_dir):
    m = spark.range(2304).selectExpr("17 AS h", "8 AS v", "CAST(id % 48 AS INT) AS x", "CAST(id div 48 AS INT) AS y", "((id % 48 div 5) + 2 * (id div 48 div 3)) % 3 = 1 AS water")
    return quality.resample_mask(quality.resample_mask(m, 2), 2)


def _masked(spark, sf_dir):
    return feeds.masked(feeds.ord1s(spark, sf_dir))


@workload("admissible_cells", f"WITH {T.ORD1S}, {T.MASKED} SELECT day, count(*) AS n_admissible, count(*) FILTER (value IS NULL) AS n_holes FROM masked WHERE NOT water GROUP BY day")
def admissible_cells(spark, sf_dir):
    c = quality.admissible(quality.classify_missing(_masked(spark, sf_dir), RES, F.col("water")))
    return c.groupBy("day").agg(F.count("*").alias("n_admissible"), F.sum(F.col("value").isNull().cast("bigint")).alias("n_holes"))


@workload("densify", f"WITH {T.SHIP} SELECT day, h, v, CAST(144 AS BIGINT) AS n_cells, 144 - count(*) AS n_missing FROM ship WHERE day BETWEEN DATE '1996-02-01' AND DATE '1996-02-29' GROUP BY day, h, v")
def densify(spark, sf_dir, where="day BETWEEN DATE'1996-02-01' AND DATE'1996-02-29'"):
    c = archive.densify(feeds.ship(spark, sf_dir).where(where), RES)
    return c.groupBy("day", "h", "v").agg(F.count("*").alias("n_cells"), F.sum(F.col("value").isNull().cast("bigint")).alias("n_missing"))


workload("densify_whole")(functools.partial(densify, where="true"))


_LINES = T.RECOVERED.replace("WHERE NOT water)", "WHERE NOT water AND day < DATE '2012-12-23')")


def _axis(axis, where="day < DATE'2012-12-23'"):
    def run(spark, sf_dir):
        c = _masked(spark, sf_dir).where("NOT water").where(where).repartition(*TILE_KEY)
        return c.select("day", "x", "y", "value", F.round(recover.axis_estimate(axis), 6).alias("est")).where("value IS NULL").select("day", "x", "y", "est")

    return run


for _a in "xy":
    workload(f"recover_{_a}", f"WITH {_LINES} SELECT day, x, y, round(e{_a}, 6) AS est FROM p1_e WHERE val IS NULL")(_axis(_a))
    workload(f"recover_{_a}_whole")(_axis(_a, "true"))


@workload("recover_full", f"WITH {T.RECOVERED} SELECT day, x, y, round(val, 6) AS value_est, pass_no FROM p2")
def recover_full(spark, sf_dir):
    return recover.fill(_masked(spark, sf_dir).where("NOT water")).select("day", "x", "y", F.round("value_est", 6).alias("value_est"), "pass_no")


@workload("recover_two_pass", f"WITH {T.RECOVERED} SELECT day, x, y, round(val, 6) AS value_est FROM p2 WHERE pass_no = 2")
def recover_two_pass(spark, sf_dir):
    return recover.fill(_masked(spark, sf_dir).where("NOT water")).where("pass_no = 2").select("day", "x", "y", F.round("value_est", 6).alias("value_est"))


@workload("recovery_accuracy", f"WITH {T.RECOVERED} SELECT count(*) AS n_holes, round(avg(abs(val - truth)), 4) AS mae, round(sqrt(avg((val - truth) * (val - truth))), 4) AS rmse, round(max(abs(val - truth)), 4) AS max_err FROM p2 WHERE pass_no > 0")
def recovery_accuracy(spark, sf_dir):
    got = recover.fill(_masked(spark, sf_dir).where("NOT water")).where("is_filled")
    e = F.col("value_est") - F.col("truth")
    return got.agg(F.count("*").alias("n_holes"), F.round(F.avg(F.abs(e)), 4).alias("mae"), F.round(F.sqrt(F.avg(e * e)), 4).alias("rmse"), F.round(F.max(F.abs(e)), 4).alias("max_err"))


@workload("recovery_mean_fill", f"WITH {T.ORD1S}, {T.MASKED}, m AS (SELECT *, avg(value) OVER (PARTITION BY day) AS est FROM masked WHERE NOT water) SELECT count(*) AS n_holes, round(avg(abs(est - truth)), 4) AS mae FROM m WHERE value IS NULL")
def recovery_mean_fill(spark, sf_dir):
    got = recover.mean_fill(_masked(spark, sf_dir).where("NOT water")).where("value IS NULL")
    return got.agg(F.count("*").alias("n_holes"), F.round(F.avg(F.abs(F.col("value_est") - F.col("truth"))), 4).alias("mae"))


@workload("morton_keys", f"WITH {T.lookup(12, 4)} SELECT x, y, z FROM lk")
def morton_keys(spark, sf_dir):
    c = spark.range(144).selectExpr("CAST(id % 12 AS INT) AS x", "CAST(id div 12 AS INT) AS y")
    return c.select("x", "y", zorder.morton(F.col("x"), F.col("y"), 4).alias("z"))


@workload("stock_lookup", f"WITH {T.lookup(8, 3)}, {T.lookup(12, 4, 'l2')} SELECT 8 AS res, * FROM lk UNION ALL SELECT 12, * FROM l2")
def stock_lookup(spark, sf_dir):
    a, b = (stock.get(r, CAP).lookup_df(spark).withColumn("res", F.lit(r)) for r in (8, 12))
    return a.unionByName(b)


@workload("stock_nodes", f'WITH {T.nodes(12, 4, 4)} SELECT CAST(node_id AS BIGINT) AS node_id, level, start, "end", is_leaf FROM nodes')
def stock_nodes(spark, sf_dir):
    return stock.get(RES, CAP).nodes_df(spark).select("node_id", "level", "start", "end", "is_leaf")
