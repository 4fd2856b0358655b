"""Which parts of the index a query needs: periods, tiles, boxes of cells."""

from __future__ import annotations

import calendar
import datetime as dt
from dataclasses import dataclass

from tilecube.model import LEVELS, DateRange, Rect


def period_end(level: str, start: dt.date) -> dt.date:
    if level == "day":
        return start
    if level == "month":
        return start.replace(day=calendar.monthrange(start.year, start.month)[1])
    return dt.date(start.year, 12, 31)


def temporal_cover(available: set[tuple[str, dt.date]], dates: DateRange, levels=LEVELS) -> list[tuple[str, dt.date]]:
    """Whole periods, years before months before days, that make up the available days of a range.

    A period is taken if it lies inside the range and no chosen one holds it; so none is ever read in part.
    """
    chosen: list[tuple[str, dt.date]] = []
    covered: list[tuple[dt.date, dt.date]] = []
    for level in (x for x in LEVELS if x in levels):
        for _, start in sorted(p for p in available if p[0] == level):
            end = period_end(level, start)
            if dates.d0 <= start and end <= dates.d1 and not any(a <= start and end <= b for a, b in covered):
                chosen.append((level, start))
        covered += [(s, period_end(lv, s)) for lv, s in chosen if lv == level and level != "day"]
    return chosen


@dataclass(frozen=True)
class TileBox:
    """A tile of the grid and the cells of it that a rectangle takes."""

    h: int
    v: int
    contained: bool
    x0: int
    y0: int
    x1: int
    y1: int


def spatial_filter(rect: Rect, tiles: list[tuple[int, int]], res: int) -> list[TileBox]:
    """Tiles that overlap a rectangle, with the rectangle clipped to each; found once for all periods."""
    out = []
    for h, v in sorted(tiles):
        x0, y0 = max(0, rect.x0 - h * res), max(0, rect.y0 - v * res)
        x1, y1 = min(res, rect.x1 - h * res), min(res, rect.y1 - v * res)
        if x0 < x1 and y0 < y1:
            out.append(TileBox(h, v, (x0, y0, x1, y1) == (0, 0, res, res), x0, y0, x1, y1))
    return out
