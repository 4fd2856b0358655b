"""Names, schemas and value types: datasets, tiles, rectangles and date ranges."""

from __future__ import annotations

import datetime as dt
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

GRID_COLUMNS, GRID_ROWS = 36, 18
LEVELS = ("year", "month", "day")
TILE_KEY = ["dataset", "day", "h", "v"]
READINGS = "dataset string, day date, h int, v int, x int, y int, value bigint"
ARRAYS = "dataset string, day date, h int, v int, res int, vals array<bigint>"


@dataclass(frozen=True)
class DatasetSpec:
    """A phenomenon: its resolution, its mark for missing values and its domain."""

    name: str
    res: int
    fill: int | None = None
    vmin: float | None = None
    vmax: float | None = None
    land_only: bool = False

    def __post_init__(self):
        if self.res <= 0:
            raise ValueError("res must be positive")


@dataclass(frozen=True)
class Rect:
    """A half-open rectangle in global cells: gx = h * res + x, gy = v * res + y."""

    x0: int
    y0: int
    x1: int
    y1: int

    def __post_init__(self):
        if self.x1 < self.x0 or self.y1 < self.y0:
            raise ValueError("inverted rectangle")


@dataclass(frozen=True)
class DateRange:
    """Days from d0 to d1, both included."""

    d0: dt.date
    d1: dt.date

    def __post_init__(self):
        if self.d1 < self.d0:
            raise ValueError("inverted date range")


def tile_name(h: Column, v: Column) -> Column:
    return F.format_string("h%02dv%02d", h, v)


def parse_tile(name: Column) -> tuple[Column, Column]:
    return tuple(F.regexp_extract(name, r"^h(\d{2})v(\d{2})$", i).cast("int") for i in (1, 2))


def day(text: str) -> dt.date:
    return dt.date.fromisoformat(text)
