"""What a front end asks for: datasets, places, series to compare, stored images, and requests that are worked off later."""

from __future__ import annotations

import datetime as dt

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecube.model import DateRange, Rect
from tilecube.operators import images, pyramid, query, render
from tilecube.operators.index import Index, day_arrays

REQUESTS = "req_id string, kind string, dataset string, x0 int, y0 int, x1 int, y1 int, d0 date, d1 date, contact string, state string, result_path string"


def datasets(readings: DataFrame) -> DataFrame:
    return readings.groupBy("dataset").agg(F.min("day").alias("d0"), F.max("day").alias("d1"), F.count("*").alias("n"))


def date_range(a: str | dt.date, b: str | dt.date) -> DateRange:
    """Either order, text or dates."""
    x, y = (dt.date.fromisoformat(t) if isinstance(t, str) else t for t in (a, b))
    return DateRange(min(x, y), max(x, y))


def place(gazetteer: DataFrame, name: str) -> Rect | None:
    r = gazetteer.where(F.upper("name") == name.upper()).orderBy("kind").select("x0", "y0", "x1", "y1").first()
    return r and Rect(*r)


def compare_points(index: Index, dataset: str, p1: tuple[int, int], p2: tuple[int, int], dates: DateRange) -> DataFrame:
    """(day, v1, v2, diff): two cells' series side by side."""
    a = query.point_series(index, dataset, *p1, dates).withColumnRenamed("value", "v1")
    b = query.point_series(index, dataset, *p2, dates).withColumnRenamed("value", "v2")
    return a.join(b, "day", "full").select("day", "v1", "v2", (F.col("v1") - F.col("v2")).alias("diff"))


def tile(store: DataFrame, level: int, tx: int, ty: int) -> bytes | None:
    """A stored image; None means it has to be made from the data."""
    r = store.where((F.col("i") == level) & (F.col("tx") == tx) & (F.col("ty") == ty)).select("png").first()
    return r and bytes(r[0])


def tile_or_draw(store: DataFrame, index: Index, dataset: str, day: dt.date, rect: Rect, level: int, tx: int, ty: int, tile_px: int, vmin: float, vmax: float) -> bytes:
    """A stored image, or the same image made from the index where none is stored."""
    got = tile(store, level, tx, ty)
    if got is not None:
        return got
    side, n = pyramid.side(rect), tile_px << level
    cell = lambda p: -(-p * side // n)  # the first cell whose pixel is p or later
    x0, y0, x1, y1 = (cell(e) for e in (tx * tile_px, ty * tile_px, (tx + 1) * tile_px, (ty + 1) * tile_px))
    part = Rect(rect.x0 + x0, rect.y0 + y0, min(rect.x0 + x1, rect.x1), min(rect.y0 + y1, rect.y1))
    cells = query.snapshot(index, dataset, part, day)
    here = pyramid.place(cells, index.res, rect, level + 1, tile_px).where((F.col("i") == level) & (F.col("tx") == tx) & (F.col("ty") == ty))
    return render.encode(render.coloured(pyramid.plot(here), vmin, vmax), tile_px, tile_px)


def visible_tiles(store: DataFrame, level: int, window: tuple[int, int, int, int], tile_px: int) -> DataFrame:
    """(i, tx, ty, present) of the images that a window shows."""
    spark = store.sparkSession
    wanted = spark.createDataFrame(pyramid.viewport(level, *window, tile_px), "i int, tx int, ty int")
    have = store.where(F.col("i") == level).select("i", "tx", "ty", F.lit(True).alias("present")).distinct()
    return wanted.join(have, ["i", "tx", "ty"], "left").withColumn("present", F.coalesce("present", F.lit(False)))


def submit(spark: SparkSession, path: str, req_id: str, kind: str, dataset: str, rect: Rect, dates: DateRange, contact: str) -> None:
    """Adds a request to the table at `path`."""
    row = (req_id, kind, dataset, rect.x0, rect.y0, rect.x1, rect.y1, dates.d0, dates.d1, contact, "pending", None)
    spark.createDataFrame([row], REQUESTS).write.mode("append").parquet(f"{path}/in")


#: Pixels of the longer side of requested pictures.
PICTURE = 512


def answered(index: Index, kind: str, dataset: str, rect: Rect, dates: DateRange) -> DataFrame:
    """What a request asks for: select, aggregate, heatmap (first day) or video; pictures are rows (name, png)."""
    if kind in ("select", "aggregate"):
        return (query.select if kind == "select" else query.aggregate)(index, dataset, rect, dates)
    if kind not in ("heatmap", "video"):
        raise ValueError("kind must be select, aggregate, heatmap or video")
    wide, tall = max(1, rect.x1 - rect.x0), max(1, rect.y1 - rect.y0)
    w, h = (max(1, e * PICTURE // max(wide, tall)) for e in (wide, tall))
    arrays = day_arrays(index, dataset, dates.d0, dates.d0 if kind == "heatmap" else dates.d1, render.tiles_of(rect, index.res))
    low, high = query.aggregate(index, dataset, rect, dates).select("n_min", "n_max").first()
    px = render.coloured(render.draw(arrays, index.res, rect, w, h), low or 0, high or 0, ("day",))
    if kind == "heatmap":
        return index.spark.createDataFrame([(f"{dataset}-{dates.d0}.png", bytearray(render.encode(px, w, h)))], "name string, png binary")
    made = {r["day"]: bytes(r["png"]) for r in render.frames(px, w, h).collect()}  # packed frames
    movie = images.apng([made[d] for d in sorted(made)]) if made else b""
    return index.spark.createDataFrame([(f"{dataset}-{dates.d0}-{dates.d1}.png", bytearray(movie))], "name string, png binary")


def run_pending(spark: SparkSession, path: str, index: Index) -> DataFrame:
    """Works off requests without a result; the results table names where each answer lies (what a mail would link to)."""
    todo = spark.read.schema(REQUESTS).parquet(f"{path}/in")
    try:
        done = spark.read.schema(REQUESTS).parquet(f"{path}/done")
        todo = todo.join(done.select("req_id"), "req_id", "left_anti")
    except Exception as e:  # no request was answered yet
        if "PATH_NOT_FOUND" not in str(e):
            raise
    for r in todo.select(*[c.split()[0] for c in REQUESTS.split(", ")]).collect():  # requests of people, few
        out = f"{path}/results/{r['req_id']}"
        answered(index, r["kind"], r["dataset"], Rect(r["x0"], r["y0"], r["x1"], r["y1"]), DateRange(r["d0"], r["d1"])).write.mode("overwrite").parquet(out)
        spark.createDataFrame([(*r[:-2], "done", out)], REQUESTS).write.mode("append").parquet(f"{path}/done")
    return spark.read.schema(REQUESTS).parquet(f"{path}/done")
