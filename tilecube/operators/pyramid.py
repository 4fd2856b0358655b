"""Multi-level heat maps: level i has 2^i x 2^i images of tile_px x tile_px pixels.

`replicate` sends every reading to its image on every level. `adaptive` keeps a copy on level i with probability
alpha0 * min(1, tile_px^2 / (P / 4^i)), so that an image gets about as many readings as it has pixels, wherever it is; the choice is
a hash of the reading, hence the same in every retry. `rollup` builds a level from the one below: four pixels make one,
nothing is copied, and the result equals replication.
"""

from __future__ import annotations

import datetime as dt

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tilecube.model import Rect
from tilecube.operators import images, query
from tilecube.operators.index import Index

KEY = ["i", "tx", "ty", "px", "py"]


def estimate_points(rect: Rect, days: int = 1, share: float = 1.0) -> int:
    """Readings of a rectangle from its area; nothing is counted."""
    return round((rect.x1 - rect.x0) * (rect.y1 - rect.y0) * days * share)


def rates(points: int, levels: int, tile_px: int = 256, alpha0: float = 1.0) -> list[float]:
    if points <= 0:
        return [1.0] * levels
    return [min(1.0, alpha0 * min(1.0, tile_px**2 / (points / 4**i))) for i in range(levels)]


def side(rect: Rect) -> int:
    """The pyramid's base is the smallest square that holds the rectangle."""
    return max(rect.x1 - rect.x0, rect.y1 - rect.y0, 1)


def reading_hash(level: Column) -> Column:
    """31 bits from a reading's identity and the level; production form."""
    return F.pmod(F.xxhash64("dataset", "day", "h", "v", "x", "y", level), F.lit(1 << 31))


def place(cells: DataFrame, res: int, rect: Rect, levels: int, tile_px: int, keep: list[float] | None = None, hashed=reading_hash, footprint: bool = False, clip: bool = True, missing: bool = False) -> DataFrame:
    """(i, tx, ty, px, py, value): a copy of each reading for each level that keeps it. The filter comes before any shuffle.

    With `footprint` a reading has its ground size: it goes to every pixel that it overlaps, and so to every image at whose border it lies.
    Without `clip` the rectangle gives origin and scale only: readings outside go to images outside the 2^i x 2^i.
    With `missing` readings without a value are placed as well.
    """
    s = side(rect)
    gx, gy = F.col("h") * res + F.col("x") - rect.x0, F.col("v") * res + F.col("y") - rect.y0
    rows = (cells if missing else cells.where(F.col("value").isNotNull())).withColumn("gx", gx).withColumn("gy", gy)
    if clip:
        rows = rows.where(f"gx >= 0 AND gx < {rect.x1 - rect.x0} AND gy >= 0 AND gy < {rect.y1 - rect.y0}")
    rows = rows.withColumn("i", F.explode(F.sequence(F.lit(0), F.lit(levels - 1))))
    if keep is not None:
        limit = F.element_at(F.array(*(F.lit(int(r * (1 << 31))) .cast("bigint") for r in keep)), F.col("i") + 1)
        rows = rows.where(hashed(F.col("i")) < limit)
    for g, t, p in (("gx", "tx", "px"), ("gy", "ty", "py")):
        size = f"CAST({tile_px} * shiftleft(1, i) AS BIGINT)"
        first, last = (F.expr(f"CAST({e} div {s} AS INT)") for e in (f"({g} * {size})", f"(({g} + 1) * {size} - 1)"))
        rows = rows.withColumn(p, F.explode(F.sequence(first, F.greatest(first, last))) if footprint else first).withColumn(t, F.expr(f"CAST({p} div {tile_px} AS INT)")).withColumn(p, F.col(p) % tile_px)
    return rows


def plot(placed: DataFrame) -> DataFrame:
    """(i, tx, ty, px, py, vsum, vcnt) of all placed readings; partial sums keep the top image's task small."""
    return placed.groupBy(*KEY).agg(F.sum("value").alias("vsum"), F.count("*").alias("vcnt"))


def rollup(cells: DataFrame, res: int, rect: Rect, levels: int, tile_px: int, clip: bool = True, missing: bool = False) -> DataFrame:
    """All levels from the finest by sums of four pixels."""
    fine = plot(place(cells, res, rect, levels, tile_px, clip=clip, missing=missing).where(F.col("i") == levels - 1))
    level = fine.select((F.col("tx") * tile_px + F.col("px")).alias("gx"), (F.col("ty") * tile_px + F.col("py")).alias("gy"), "vsum", "vcnt")
    out = None
    for i in range(levels - 1, -1, -1):
        tiled = level.select(F.lit(i).alias("i"), *(F.expr(f"CAST({g} div {tile_px} AS INT)").alias(t) for g, t in (("gx", "tx"), ("gy", "ty"))), *((F.col(g) % tile_px).cast("int").alias(p) for g, p in (("gx", "px"), ("gy", "py"))), "vsum", "vcnt")
        out = tiled if out is None else out.unionByName(tiled)
        if i:
            level = level.groupBy(F.expr("CAST(gx div 2 AS INT)").alias("gx"), F.expr("CAST(gy div 2 AS INT)").alias("gy")).agg(F.sum("vsum").alias("vsum"), F.sum("vcnt").alias("vcnt"))
    return out


def build(cells: DataFrame, res: int, rect: Rect, levels: int, tile_px: int = 256, method: str = "adaptive", alpha0: float = 1.0, points: int | None = None, footprint: bool = False, clip: bool = True, missing: bool = False) -> DataFrame:
    """The pyramid of one method. With `missing` vcnt counts readings without a value too, so that vsum / vcnt is no mean of values."""
    if method == "rollup":
        if footprint:
            raise ValueError("sums of four pixels can't tell what straddles them")
        return rollup(cells, res, rect, levels, tile_px, clip, missing)
    keep = None
    if method == "adaptive":
        keep = rates(estimate_points(rect) if points is None else points, levels, tile_px, alpha0)
    elif method != "replicate":
        raise ValueError("method must be replicate, adaptive or rollup")
    return plot(place(cells, res, rect, levels, tile_px, keep, footprint=footprint, clip=clip, missing=missing))


def build_day(index: Index, dataset: str, day: dt.date, rect: Rect, levels: int, tile_px: int = 256, method: str = "adaptive", alpha0: float = 1.0, footprint: bool = False) -> DataFrame:
    """The pyramid of one day: a selection through the index, partition, plot."""
    return build(query.snapshot(index, dataset, rect, day), index.res, rect, levels, tile_px, method, alpha0, footprint=footprint)


def write(pyramid: DataFrame, vmin: float, vmax: float, tile_px: int) -> DataFrame:
    """(name, i, tx, ty, png): images as rows, many to a file; a group is one image of tile_px^2 pixels at most."""
    import numpy as np
    import pandas as pd

    from tilecube.operators.render import color

    rows = pyramid.withColumns(color(F.col("vsum") / F.col("vcnt"), vmin, vmax)).select(*KEY, "r", "g", "b", "a")

    def encode(key, pdf: pd.DataFrame) -> pd.DataFrame:
        rgba = np.zeros((tile_px, tile_px, 4), np.uint8)
        rgba[pdf["py"], pdf["px"]] = pdf[["r", "g", "b", "a"]].to_numpy()
        i, tx, ty = map(int, key)
        return pd.DataFrame({"name": [f"tile-{i}-{tx}-{ty}.png"], "i": [i], "tx": [tx], "ty": [ty], "png": [images.png(rgba)]})

    return rows.groupBy("i", "tx", "ty").applyInPandas(encode, "name string, i int, tx int, ty int, png binary")


def viewport(level: int, x0: int, y0: int, x1: int, y1: int, tile_px: int) -> list[tuple[int, int, int]]:
    """Images of a level that a window of its pixels shows."""
    n = 1 << level
    return [(level, tx, ty) for tx in range(max(0, x0 // tile_px), min(n, -(-x1 // tile_px))) for ty in range(max(0, y0 // tile_px), min(n, -(-y1 // tile_px)))]
