"""From grid cells to latitude and longitude and back, on the sinusoidal grid of 36 by 18 tiles."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

from tilecube.model import GRID_COLUMNS, GRID_ROWS, Rect

MODES = ("inverse", "as_printed")


def cell_to_lonlat(h: Column, v: Column, x: Column, y: Column, res: int, mode: str = "inverse") -> tuple[Column, Column]:
    """(lat, lon) of a cell's corner. `inverse` divides the offset by the cosine, `as_printed` multiplies."""
    if mode not in MODES:
        raise ValueError(f"mode must be one of {MODES}")
    lat = (F.lit(GRID_ROWS / 2) - (v + y / F.lit(float(res)))) * 10
    offset = (h + x / F.lit(float(res)) - F.lit(GRID_COLUMNS / 2)) * 10
    c = F.cos(F.radians(lat))
    return lat, (offset / c if mode == "inverse" else offset * c)


def lonlat_to_cell(lat: Column, lon: Column, res: int) -> tuple[Column, Column, Column, Column]:
    """(h, v, x, y) of the cell that holds a place; the poles' last row is clipped into the grid."""
    gx = F.floor((lon * F.cos(F.radians(lat)) / 10 + GRID_COLUMNS / 2) * res)
    gy = F.floor((F.lit(GRID_ROWS / 2) - lat / 10) * res)
    gx = F.greatest(F.lit(0), F.least(gx, F.lit(GRID_COLUMNS * res - 1)))
    gy = F.greatest(F.lit(0), F.least(gy, F.lit(GRID_ROWS * res - 1)))
    whole = lambda c: F.floor(c / res).cast("int")
    return whole(gx), whole(gy), (gx % res).cast("int"), (gy % res).cast("int")


def is_outside(lon: Column) -> Column:
    return F.coalesce(~lon.between(-180, 180), F.lit(True))


def tile_extent(h: int, v: int) -> dict[str, float]:
    """A tile's sinusoidal extent, in tiles, its latitudes, and the longitudes it reaches inside the earth."""
    lat0, lat1 = (GRID_ROWS / 2 - v - 1) * 10, (GRID_ROWS / 2 - v) * 10
    widths = [math.cos(math.radians(a)) for a in (lat0, lat1)]
    lon = lambda x, wide: (x - GRID_COLUMNS / 2) * 10 / wide
    lon0 = max(-180.0, lon(h, min(widths))) if h < GRID_COLUMNS / 2 else lon(h, max(widths))
    lon1 = lon(h + 1, max(widths)) if h + 1 < GRID_COLUMNS / 2 else min(180.0, lon(h + 1, min(widths)))
    return {"x0": h, "x1": h + 1, "y0": v, "y1": v + 1, "lat0": lat0, "lat1": lat1, "lon0": lon0, "lon1": lon1}


def rect_to_grid(lat0: float, lat1: float, lon0: float, lon1: float, res: int) -> list[Rect]:
    """Rectangles of global cells that cover a latitude-longitude box; two if it goes over the date line."""
    if lon0 > lon1:
        return rect_to_grid(lat0, lat1, lon0, 180, res) + rect_to_grid(lat0, lat1, -180, lon1, res)
    lat0, lat1 = max(-90.0, lat0), min(90.0, lat1)
    if lat1 < lat0:
        raise ValueError("inverted latitudes")
    widths = [math.cos(math.radians(a)) for a in (lat0, lat1)] + [1.0] * (lat0 <= 0 <= lat1)
    xs = [(lon * c / 10 + GRID_COLUMNS / 2) * res for lon in (lon0, lon1) for c in widths]
    clip = lambda a, most: min(max(math.ceil(a - 1e-9), 0), most)
    return [Rect(clip(min(xs), GRID_COLUMNS * res), clip((GRID_ROWS / 2 - lat1 / 10) * res, GRID_ROWS * res), clip(max(xs), GRID_COLUMNS * res), clip((GRID_ROWS / 2 - lat0 / 10) * res, GRID_ROWS * res))]
