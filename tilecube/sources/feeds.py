"""Readings made from the given tables by integer arithmetic, so that any engine can replay them (FIXTURES.md)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecube.session import read_table

RES = 12
COLUMNS = ["dataset", "day", "h", "v", "x", "y", "value"]


def _readings(df: DataFrame, dataset, day, h, v, x, y, value) -> DataFrame:
    """Selects the canonical columns from SQL expressions."""
    return df.selectExpr(f"{dataset} AS dataset", f"CAST({day} AS DATE) AS day", *(f"CAST({e} AS INT) AS {n}" for n, e in (("h", h), ("v", v), ("x", x), ("y", y))), f"CAST({value} AS BIGINT) AS value")


CENTS = "round(o_totalprice * 100)"


def ord1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dense, one tile."""
    o = read_table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice")
    return _readings(o, "'ord'", "date_add(DATE'2012-12-20', CAST(o_orderkey div 144 AS INT))", "21", "6", "o_orderkey % 144 % 12", "(o_orderkey % 144) div 12", CENTS)


def ord1s(spark: SparkSession, sf_dir: str) -> DataFrame:
    """As ord1 with a smooth field."""
    o = read_table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice")
    x, y, di = "(o_orderkey % 144 % 12)", "((o_orderkey % 144) div 12)", "(o_orderkey div 144)"
    value = f"1000 + 40 * {x} + 25 * {y} + 5 * ({di} % 30) + (CAST({CENTS} AS BIGINT) % 7)"
    return _readings(o, "'ords'", f"date_add(DATE'2012-12-20', CAST({di} AS INT))", "21", "6", x, y, value)


def ord4(spark: SparkSession, sf_dir: str, pole: bool = False) -> DataFrame:
    """Dense, two by two tiles around the crossing of equator and prime meridian, or (pole) at the northern edge."""
    o = read_table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice")
    t, r = "((o_orderkey % 576) div 144)", "(o_orderkey % 576 % 144)"
    return _readings(o, "'pole'" if pole else "'ord4'", "date_add(DATE'2013-12-28', CAST(o_orderkey div 576 AS INT))", f"{14 if pole else 17} + {t} % 2", f"{0 if pole else 8} + {t} div 2", f"{r} % 12", f"{r} div 12", CENTS)


def pole(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ord4(spark, sf_dir, pole=True)


def ship(spark: SparkSession, sf_dir: str, price: bool = False) -> DataFrame:
    """Sparse, seven years, four tiles; the largest quantity (or price in cents) of a cell and day."""
    c = ["l_shipdate", "l_partkey", "l_orderkey", "l_extendedprice" if price else "l_quantity"]
    cells = _readings(
        read_table(spark, sf_dir, "lineitem").select(*c), "'ship_price'" if price else "'ship_qty'", "l_shipdate", "17 + (l_partkey div 12) % 2", "8 + (l_orderkey div 12) % 2",
        "l_partkey % 12", "l_orderkey % 12", "round(l_extendedprice * 100)" if price else "l_quantity",
    )
    return cells.groupBy(*COLUMNS[:-1]).agg(F.max("value").alias("value"))


def evt_raw(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as readings, not yet one for each cell and day: with ts and event_id."""
    e = read_table(spark, sf_dir, "events")
    k = "CAST(get_json_object(props, '$.k') AS INT)"
    return e.selectExpr("event_id", "user_id", "ts", "event_type AS dataset", "CAST(ts AS DATE) AS day", "17 AS h", "8 AS v", "CAST(user_id % 12 AS INT) AS x", f"CAST({k} % 12 AS INT) AS y", "CAST(round(value * 100) AS BIGINT) AS value")


def evt(spark: SparkSession, sf_dir: str) -> DataFrame:
    return evt_raw(spark, sf_dir).groupBy(*COLUMNS[:-1]).agg(F.max("value").alias("value"))


def emb_arrays(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Array form: eight by eight tiles."""
    e = read_table(spark, sf_dir, "embeddings")
    return e.selectExpr(
        "'emb' AS dataset", "date_add(DATE'2013-01-01', CAST(vec_id div 4 AS INT)) AS day", "CAST(17 + (vec_id % 4) % 2 AS INT) AS h", "CAST(8 + (vec_id % 4) div 2 AS INT) AS v",
        "8 AS res", "transform(embedding, e -> CAST(floor(CAST(e AS DOUBLE) * 10000) AS BIGINT)) AS vals",
    )


def part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One day, tiles of 48 by 48 cells."""
    p = read_table(spark, sf_dir, "part").select("p_partkey", "p_size")
    m, t = "(p_partkey % 2304)", "(p_partkey div 2304)"
    return _readings(p, "'part'", "DATE'2014-04-08'", f"10 + {t} % 3", f"7 + {t} div 3", f"{m} % 48", f"{m} div 48", "p_size")


PLANES = {"ord4": (17 * RES, 8 * RES, 2 * RES, 2 * RES), "ord1": (21 * RES, 6 * RES, RES, RES)}


def gazetteer(spark: SparkSession, sf_dir: str, plane: str = "ord4") -> DataFrame:
    """Place names with rectangles on a feed's plane: world, regions, nations, suppliers."""
    gx, gy, w, h = PLANES[plane]
    region, nation, supplier = (read_table(spark, sf_dir, t) for t in ("region", "nation", "supplier"))
    box = lambda x0, y0, x1, y1: [f"CAST({e} AS INT) AS {n}" for n, e in (("x0", x0), ("y0", y0), ("x1", x1), ("y1", y1))]
    world = spark.range(1).selectExpr("'WORLD' AS name", "'world' AS kind", *box(gx, gy, gx + w, gy + h))
    r0, r1 = f"{gx} + ({w} * n_regionkey) div 5", f"{gx} + ({w} * (n_regionkey + 1)) div 5"
    regions = region.selectExpr("r_name AS name", "'region' AS kind", *box(r0.replace("n_region", "r_region"), gy, r1.replace("n_region", "r_region"), gy + h))
    b = "(n_nationkey div 5)"
    nations = nation.selectExpr("n_name AS name", "'nation' AS kind", *box(r0, f"{gy} + ({h} * {b}) div 5", r1, f"{gy} + ({h} * ({b} + 1)) div 5"))
    sx, sy = f"{gx} + s_suppkey % {w}", f"{gy} + (s_suppkey div {w}) % {h}"
    suppliers = supplier.selectExpr("s_name AS name", "'supplier' AS kind", *box(sx, sy, f"{sx} + 1", f"{sy} + 1"))
    return world.unionByName(regions).unionByName(nations).unionByName(suppliers)


#: Which cells the test masks take as water, and which cells are hidden.
WATER = "((x div 4) + 2 * (y div 4)) % 7 = 3"
HIDDEN = "(((x div 3) + (y div 3) + di) % 5 = 0 OR (x + 2 * di) % 12 = 0 OR (di % 3 = 0 AND y = di % 12))"


def masked(readings: DataFrame, first_day: str = "2012-12-20") -> DataFrame:
    """Adds truth (the value), water, and value = null where a cloud or swath hides the cell."""
    di = f"datediff(day, DATE'{first_day}')"
    hidden = HIDDEN.replace("di", di).replace(f"{di}v", "div")
    out = readings.selectExpr("*", f"({WATER}) AS water", f"({hidden}) AS hidden")
    return out.withColumn("truth", F.col("value")).withColumn("value", F.when(F.col("hidden"), None).otherwise(F.col("value"))).drop("hidden")
