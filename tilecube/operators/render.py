"""Heat maps: readings to pixels, colours, overlays and videos.

A reading is painted as a rectangle of its own ground size. Pixels stay sparse rows (sum, count) until an image is encoded;
a pixel's value is the mean of what falls on it, and pixels that nothing touches are transparent.
"""

from __future__ import annotations

import datetime as dt
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tilecube.functions.geometry import cell_to_lonlat, rect_to_grid
from tilecube.model import GRID_COLUMNS, GRID_ROWS, Rect
from tilecube.operators import images
from tilecube.operators.index import Index, day_arrays
from tilecube.operators.recover import excluded_cells, fill_arrays, fill_tile, tile_values, with_mask
from tilecube.plans.covers import spatial_filter


def _global(res: int) -> tuple[Column, Column]:
    return F.col("h") * res + F.col("x"), F.col("v") * res + F.col("y")


def pixel_rows(cells: DataFrame, res: int, rect: Rect, width: int, height: int, footprint: bool = True, clip: bool = True) -> DataFrame:
    """One row (px, py) for each pixel that a reading of the rectangle touches, besides the reading's own columns.

    Without `clip` the rectangle gives origin and scale only: readings outside go to pixels outside the width and height.
    """
    w, h = rect.x1 - rect.x0, rect.y1 - rect.y0
    gx, gy = _global(res)
    at = cells.withColumn("_x", gx - rect.x0).withColumn("_y", gy - rect.y0)
    if clip:
        at = at.where(f"_x >= 0 AND _x < {w} AND _y >= 0 AND _y < {h}")

    def span(c: str, n: int, size: int) -> Column:
        first = F.expr(f"CAST(({c} * {n}) div {size} AS INT)")
        last = F.expr(f"CAST((({c} + 1) * {n} - 1) div {size} AS INT)")
        return F.explode(F.sequence(first, F.greatest(first, last))) if footprint and n > size else first

    return at.withColumn("px", span("_x", width, w)).withColumn("py", span("_y", height, h)).drop("_x", "_y")


def pixels(cells: DataFrame, res: int, rect: Rect, width: int, height: int, by: tuple[str, ...] = (), value: str = "value", footprint: bool = True, clip: bool = True) -> DataFrame:
    """(*by, px, py, vsum, vcnt); partial sums are combined before the shuffle, which has a row for each pixel."""
    rows = pixel_rows(cells.where(F.col(value).isNotNull()), res, rect, width, height, footprint, clip)
    return rows.groupBy(*by, "px", "py").agg(F.sum(value).alias("vsum"), F.count(value).alias("vcnt"))


def color(value: Column, vmin: float, vmax: float) -> dict[str, Column]:
    """r, g, b, a: from blue at the minimum through the spectrum to red at the maximum."""
    t = F.lit(0.0) if vmax == vmin else F.greatest(F.lit(0.0), F.least(F.lit(1.0), (value - vmin) / (vmax - vmin)))
    s = (1 - t) * 4  # the hue in steps of sixty degrees
    part = lambda e: F.floor(255 * F.greatest(F.lit(0.0), F.least(F.lit(1.0), e)) + 0.5).cast("int")
    return {"r": part(2 - s), "g": part(F.least(s, 4 - s)), "b": part(s - 2), "a": F.lit(255)}


def overlay(parts: DataFrame, mode: str = "blend", by: tuple[str, ...] = ()) -> DataFrame:
    """One image of per-tile images (h, v, px, py, vsum, vcnt): `blend` means over all tiles, `stack` shows the last tile only."""
    if mode == "blend":
        return parts.groupBy(*by, "px", "py").agg(F.sum("vsum").alias("vsum"), F.sum("vcnt").alias("vcnt"))
    top = F.max_by(F.struct("vsum", "vcnt"), F.col("h") * 1000 + F.col("v"))
    return parts.groupBy(*by, "px", "py").agg(top.alias("top")).select(*by, "px", "py", F.col("top.vsum").alias("vsum"), F.col("top.vcnt").alias("vcnt"))


def recovered_cells(arrays: DataFrame, max_passes: int | None = 2, mask: DataFrame | None = None, earth: bool = True, res: int | None = None) -> DataFrame:
    """Cells of array-form tiles with holes filled while they are read: no stored copy. Excluded cells stay empty."""
    est = fill_arrays(arrays, max_passes, mask, earth, res).select("dataset", "day", "h", "v", "res", F.posexplode("est").alias("pos", "value")).where("value IS NOT NULL")
    return est.select("dataset", "day", "h", "v", (F.col("pos") % F.col("res")).cast("int").alias("x"), F.floor(F.col("pos") / F.col("res")).cast("int").alias("y"), "value")


@dataclass(frozen=True)
class Globe:
    """A picture's extent in degrees, for pictures on a plane of longitude and latitude."""

    lat0: float
    lat1: float
    lon0: float
    lon1: float


def tiles_of(area: Rect | Globe, res: int) -> list[tuple[int, int]]:
    """The tiles of the grid that a picture's area overlaps: the only ones that are read."""
    rects = [area] if isinstance(area, Rect) else rect_to_grid(area.lat0, area.lat1, area.lon0, area.lon1, res)
    return [(b.h, b.v) for r in rects for b in spatial_filter(r, [(h, v) for h in range(GRID_COLUMNS) for v in range(GRID_ROWS)], res)]


def in_area(tiles: DataFrame, area: Rect | Globe, res: int) -> DataFrame:
    """Rows of the tiles that the area overlaps; bounds on h and v reach the scan."""
    names = tiles_of(area, res)
    if not names:
        return tiles.where("false")
    hs, vs = [h for h, _ in names], [v for _, v in names]
    near = tiles.where(F.col("h").between(min(hs), max(hs)) & F.col("v").between(min(vs), max(vs)))
    if len(set(names)) == (max(hs) - min(hs) + 1) * (max(vs) - min(vs) + 1):
        return near
    return near.join(F.broadcast(tiles.sparkSession.createDataFrame(sorted(set(names)), "h int, v int")), ["h", "v"], "left_semi")  # 648 rows at most


def _spans(first: np.ndarray, last: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """(cell, pixel) pairs, by pixel, of cells that touch pixels first..last of an axis with so many pixels."""
    first, last = np.maximum(first, 0), np.minimum(last, size - 1)
    n = np.maximum(last - first + 1, 0)
    cell = np.repeat(np.arange(len(first)), n)
    pixel = np.repeat(first, n) + np.arange(len(cell)) - np.repeat(np.cumsum(n) - n, n)
    order = np.argsort(pixel, kind="stable")
    return cell[order], pixel[order]


def _axis(at: np.ndarray, extent: int, size: int, footprint: bool) -> tuple[np.ndarray, np.ndarray]:
    """Pairs for an axis of the grid's plane: global cells less the picture's origin."""
    cell = np.flatnonzero((at >= 0) & (at < extent))
    first = at[cell] * size // extent
    last = np.maximum(((at[cell] + 1) * size - 1) // extent, first) if footprint and size > extent else first
    c, p = _spans(first, last, size)
    return cell[c], p


def draw_grid(v: np.ndarray, h: int, row: int, rect: Rect, width: int, height: int, footprint: bool) -> tuple[np.ndarray, ...]:
    """(px, py, vsum, vcnt) of a tile's picture on the grid's plane; NaN cells are left out. Rows and columns are added up one after the other."""
    res = len(v)
    cx, px = _axis(h * res + np.arange(res) - rect.x0, rect.x1 - rect.x0, width, footprint)
    cy, py = _axis(row * res + np.arange(res) - rect.y0, rect.y1 - rect.y0, height, footprint)
    if not len(cx) or not len(cy):
        return tuple(np.zeros(0, k) for k in (np.int32, np.int32, float, np.int64))
    fx, fy = (np.flatnonzero(np.append(True, np.diff(p) != 0)) for p in (px, py))
    part = v[cy[0] : cy.max() + 1] if len(cy) == cy.max() - cy[0] + 1 else v
    ys = cy - (cy[0] if part is not v else 0)
    ok = ~np.isnan(part)
    sums = [np.add.reduceat(np.add.reduceat(e[ys] if part is v else e, fy, axis=0)[:, cx], fx, axis=1) for e in (np.where(ok, part, 0.0), ok.astype(np.int64))]
    iy, ix = np.nonzero(sums[1])
    return px[fx][ix].astype(np.int32), py[fy][iy].astype(np.int32), sums[0][iy, ix], sums[1][iy, ix]


def draw_globe(v: np.ndarray, h: int, row: int, box: Globe, width: int, height: int, footprint: bool) -> tuple[np.ndarray, ...]:
    """The same on a plane of longitude and latitude: a row of cells has one latitude, and widens towards the poles."""
    res = len(v)
    y, x = np.nonzero(~np.isnan(v))
    lat = (GRID_ROWS / 2 - (row + np.arange(res) / res)) * 10
    wide = 1 / np.cos(np.radians(lat))
    offset = (h + np.arange(res) / res - GRID_COLUMNS / 2) * 10
    lon = offset[x] * wide[y]
    scale_x, scale_y = width / (box.lon1 - box.lon0), height / (box.lat1 - box.lat0)
    at = lambda e: np.floor(np.round(e, 9)).astype(np.int64)
    px = at((lon - box.lon0) * scale_x)
    py = at((box.lat1 - lat) * scale_y)[y]
    keep = (np.abs(lon) <= 180) & (lon >= box.lon0) & (lon < box.lon1) & (lat[y] > box.lat0) & (lat[y] <= box.lat1)
    px2, py2 = px, py
    if footprint:
        px2 = np.maximum(px, np.ceil(np.round(((offset + 10 / res)[x] * wide[y] - box.lon0) * scale_x, 9)).astype(np.int64) - 1)
        py2 = np.maximum(py, np.ceil(np.round((box.lat1 - lat + 10 / res) * scale_y, 9)).astype(np.int64)[y] - 1)
    px, py, px2, py2, val = (e[keep] for e in (px, py, np.minimum(px2, width - 1), np.minimum(py2, height - 1), v[y, x]))
    nx, ny = px2 - px + 1, py2 - py + 1
    if (nx > 1).any() or (ny > 1).any():
        n = nx * ny
        cell = np.repeat(np.arange(len(px)), n)
        k = np.arange(len(cell)) - np.repeat(np.cumsum(n) - n, n)
        px, py, val = px[cell] + k % nx[cell], py[cell] + k // nx[cell], val[cell]
    flat, back = np.unique(py * width + px, return_inverse=True)
    return (flat % width).astype(np.int32), (flat // width).astype(np.int32), np.bincount(back, val, len(flat)).astype(float), np.bincount(back, minlength=len(flat))


def draw(arrays: DataFrame, res: int, area: Rect | Globe, width: int, height: int, recover: bool = False, mask: DataFrame | None = None, max_passes: int | None = 2, footprint: bool = True) -> DataFrame:
    """(day, px, py, vsum, vcnt) from tiles in array form: choose tiles, draw each in one vector step, lay the pictures over each other.

    The area's type says what the picture's plane is: the grid's own (Rect) or longitude and latitude (Globe). With `recover` holes are
    filled on the way, never in water (`mask`) nor outside the earth. What is shuffled are the tiles' pixels.
    """

    def run(batches):
        for b in batches:
            days = b.column("day")
            for i, (h, v, r, m, vals) in enumerate(tile_values(b)):
                if recover:
                    vals = fill_tile(vals, excluded_cells(h, v, r, m, True), max_passes)
                one = draw_grid if isinstance(area, Rect) else draw_globe
                px, py, total, n = one(vals, h, v, area, width, height, footprint)
                yield pa.record_batch([days.take(pa.array(np.full(len(px), i))), pa.array(px), pa.array(py), pa.array(total), pa.array(n.astype(np.int64))], ["day", "px", "py", "vsum", "vcnt"])

    near = with_mask(in_area(arrays, area, res), mask if recover else None, res).select("day", "h", "v", "res", "mask", "vals")
    return overlay(near.mapInArrow(run, "day date, px int, py int, vsum double, vcnt bigint"), by=("day",))


def pixels_globe(cells: DataFrame, res: int, box: Globe, width: int, height: int, by: tuple[str, ...] = ()) -> DataFrame:
    """Pixels on a plane of longitude and latitude from readings, one pixel for each: for sparse readings that aren't in array form."""
    lat, lon = cell_to_lonlat(*(F.col(c) for c in ("h", "v", "x", "y")), res)
    rows = cells.where(F.col("value").isNotNull()).withColumn("lat", lat).withColumn("lon", lon)
    rows = rows.where((F.abs("lon") <= 180) & (F.col("lon") >= box.lon0) & (F.col("lon") < box.lon1) & (F.col("lat") > box.lat0) & (F.col("lat") <= box.lat1))
    at = lambda e: F.floor(F.round(e, 9)).cast("int")
    px, py = at((F.col("lon") - box.lon0) * (width / (box.lon1 - box.lon0))), at((F.lit(box.lat1) - F.col("lat")) * (height / (box.lat1 - box.lat0)))
    return rows.groupBy(*by, px.alias("px"), py.alias("py")).agg(F.sum("value").alias("vsum"), F.count("value").alias("vcnt"))


def coloured(px: DataFrame, vmin: float, vmax: float, by: tuple[str, ...] = ()) -> DataFrame:
    """(*by, px, py, value, r, g, b, a) of pixels."""
    mean = px.select(*by, "px", "py", (F.col("vsum") / F.col("vcnt")).alias("value"))
    return mean.withColumns(color(F.col("value"), vmin, vmax))


def heatmap(source: DataFrame | Index, res: int, day: dt.date, area: Rect | Globe, width: int, height: int, vmin: float, vmax: float, footprint: bool = True, recover: bool = False, mask: DataFrame | None = None, dataset: str | None = None) -> DataFrame:
    """(px, py, value, r, g, b, a) of one day, from readings, tiles in array form, or an index.

    Only tiles that the area overlaps are read. Readings can't be recovered here, as what they lack isn't in them.
    """
    if isinstance(source, Index):
        source = day_arrays(source, dataset, day, day, tiles_of(area, res))
    chosen = source.where(F.col("day") == F.lit(day))
    if dataset is not None:
        chosen = chosen.where(F.col("dataset") == dataset)
    if "vals" in chosen.columns:
        px = draw(chosen, res, area, width, height, recover, mask, footprint=footprint)
    elif recover:
        raise ValueError("recovery needs tiles in array form or an index")
    elif isinstance(area, Globe):
        px = pixels_globe(in_area(chosen, area, res), res, area, width, height)
    else:
        px = pixels(in_area(chosen, area, res), res, area, width, height, footprint=footprint)
    return coloured(px, vmin, vmax)


STRIP_PIXELS = 1 << 20


def _rgba(rows: pd.DataFrame, width: int, height: int, top: int = 0) -> np.ndarray:
    rgba = np.zeros((height, width, 4), np.uint8)
    rgba[rows["py"].to_numpy() - top, rows["px"].to_numpy()] = rows[["r", "g", "b", "a"]].to_numpy()
    return rgba


def encode(colored: DataFrame, width: int, height: int) -> bytes:
    """The PNG of colour rows. Tasks pack strips of rows; the driver puts the packed strips in order."""
    tall = max(1, STRIP_PIXELS // width)

    def pack(key, rows: pd.DataFrame) -> pd.DataFrame:
        top = int(key[0]) * tall
        return pd.DataFrame({"strip": [key[0]], "data": [images.strip(_rgba(rows, width, min(tall, height - top), top))]})

    rows = colored.select("px", "py", "r", "g", "b", "a", F.expr(f"CAST(py div {tall} AS INT)").alias("strip"))
    packed = {r["strip"]: bytes(r["data"]) for r in rows.groupBy("strip").applyInPandas(pack, "strip int, data binary").collect()}
    empty = lambda i: images.strip(np.zeros((min(tall, height - i * tall), width, 4), np.uint8))
    return images.png_of_strips([packed.get(i) or empty(i) for i in range(-(-height // tall))], width, height)


def frames(colored: DataFrame, width: int, height: int) -> DataFrame:
    """(day, png): an image for each day that has pixels, each encoded in a task."""

    def one(key, rows: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"day": [key[0]], "png": [images.png(_rgba(rows, width, height))]})

    return colored.select("day", "px", "py", "r", "g", "b", "a").groupBy("day").applyInPandas(one, "day date, png binary")


def video(cells: DataFrame, res: int, d0: dt.date, d1: dt.date, area: Rect | Globe, width: int, height: int, vmin: float, vmax: float, recover: bool = False, mask: DataFrame | None = None) -> bytes:
    """One image for each day, in order, as an animated PNG, from readings or tiles in array form.

    All days are one job keyed by day and pixel; the driver gets packed frames only.
    """
    days = in_area(cells.where(F.col("day").between(F.lit(d0), F.lit(d1))), area, res)
    if "vals" in cells.columns:
        px = draw(days, res, area, width, height, recover, mask)
    else:
        px = pixels(days, res, area, width, height, by=("day",)) if isinstance(area, Rect) else pixels_globe(days, res, area, width, height, ("day",))
    made = {r["day"]: bytes(r["png"]) for r in frames(coloured(px, vmin, vmax, ("day",)), width, height).collect()}
    blank = images.png(np.zeros((height, width, 4), np.uint8))
    return images.apng([made.get(d0 + dt.timedelta(days=i), blank) for i in range((d1 - d0).days + 1)])


def stretch(cells: DataFrame, low: float = 0.02, high: float = 0.98) -> tuple[float, float]:
    """A colour range from percentiles."""
    return tuple(cells.agg(F.percentile_approx("value", [low, high], 10_000)).first()[0])
