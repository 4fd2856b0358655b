"""The ways the engine is compared with: no index, no layers, no shared tree, post-processing, brute force."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecube.functions.zorder import morton
from tilecube.model import DateRange, Rect
from tilecube.operators import query
from tilecube.operators.index import Index
from tilecube.plans import stock


def list_files(arrays: DataFrame, dataset: str, h0: int, h1: int, v0: int, v1: int, dates: DateRange) -> DataFrame:
    """(day, h, v) of the archive's files that a query has to fetch; partition columns only."""
    where = (F.col("dataset") == dataset) & F.col("day").between(F.lit(dates.d0), F.lit(dates.d1)) & F.col("h").between(h0, h1) & F.col("v").between(v0, v1)
    return arrays.where(where).select("day", "h", "v").distinct()


def naive_select(arrays: DataFrame, dataset: str, gx: int, gy: int, dates: DateRange, res: int) -> DataFrame:
    """A cell's series from un-indexed files: every day's whole array is read for one value."""
    h, v, pos = gx // res, gy // res, (gy % res) * res + gx % res
    where = (F.col("dataset") == dataset) & F.col("day").between(F.lit(dates.d0), F.lit(dates.d1)) & (F.col("h") == h) & (F.col("v") == v)
    got = arrays.where(where).select("day", F.element_at("vals", pos + 1).alias("value"))
    return got.where(F.col("value").isNotNull())


def grid_select(arrays: DataFrame, dataset: str, rect: Rect, dates: DateRange, res: int) -> DataFrame:
    """A rectangle from un-indexed files: the grid picks files, and their cells are filtered one by one."""
    from tilecube.sources.archive import to_cells

    where = (F.col("dataset") == dataset) & F.col("day").between(F.lit(dates.d0), F.lit(dates.d1))
    where = where & F.col("h").between(rect.x0 // res, (rect.x1 - 1) // res) & F.col("v").between(rect.y0 // res, (rect.y1 - 1) // res)
    return brute_select(to_cells(arrays.where(where)), dataset, rect, dates, res)


def portal_cost(arrays: DataFrame, dataset: str, h: int, v: int, dates: DateRange, x: int = 0, y: int = 0) -> DataFrame:
    """Files and values a download portal hands out for one cell's series, and the valid values that answer it."""
    files = arrays.where((F.col("dataset") == dataset) & (F.col("h") == h) & (F.col("v") == v) & F.col("day").between(F.lit(dates.d0), F.lit(dates.d1)))
    answer = F.element_at("vals", (F.col("res") * y + x + 1).cast("int"))
    return files.agg(F.count("*").alias("files"), F.coalesce(F.sum(F.col("res").cast("bigint") * F.col("res")), F.lit(0)).alias("values_downloaded"), F.count(answer).alias("values_answered"))


def select_then_aggregate(index: Index, dataset: str, rect: Rect, dates: DateRange) -> DataFrame:
    got = query.select(index, dataset, rect, dates)
    return query._named(got.agg(F.sum("value").alias("n_sum"), F.min("value").alias("n_min"), F.max("value").alias("n_max"), F.count("value").alias("n_cnt")))


def brute_select(readings: DataFrame, dataset: str, rect: Rect, dates: DateRange, res: int) -> DataFrame:
    gx, gy = F.col("h") * res + F.col("x"), F.col("v") * res + F.col("y")
    inside = gx.between(rect.x0, rect.x1 - 1) & gy.between(rect.y0, rect.y1 - 1)
    return readings.where((F.col("dataset") == dataset) & F.col("day").between(F.lit(dates.d0), F.lit(dates.d1)) & inside & F.col("value").isNotNull())


def brute_aggregate(readings: DataFrame, dataset: str, rect: Rect, dates: DateRange, res: int) -> DataFrame:
    got = brute_select(readings, dataset, rect, dates, res)
    return query._named(got.agg(F.sum("value").alias("n_sum"), F.min("value").alias("n_min"), F.max("value").alias("n_max"), F.count("value").alias("n_cnt")))


def build_without_stock(readings: DataFrame, res: int) -> DataFrame:
    """(dataset, day, h, v, vals) with every tile's codes computed and sorted anew; cells without a value left out."""
    z = morton(F.col("x"), F.col("y"), stock.bits_for(res))
    rows = readings.withColumn("z", z).groupBy("dataset", "day", "h", "v").agg(F.array_sort(F.collect_list(F.struct("z", "value"))).alias("s"))
    return rows.select("dataset", "day", "h", "v", F.transform("s", lambda e: e["value"]).alias("vals"))


def storage_full_tree(index: Index) -> DataFrame:
    """Node rows as they would be stored without a shared tree: with the range and the box of each node."""
    shape = index.tree.nodes_df(index.spark).select("node_id", "start", "end", "x0", "y0", "x1", "y1", "is_leaf")
    return index.nodes.join(F.broadcast(shape), "node_id")
