"""spark.read.format("tilecube"): an index as a table of readings, with pushed ranges.

Options: path, dataset, res, capacity, block_cells. Comparisons on day, gx and gy (global cells) are pushed down: days become a cover of
periods, gx and gy a cover of tiles and positions, and a task reads the blocks of some tiles of one period. Filters stay with Spark as well, so the
cover only has to be wide enough. Needs spark.sql.python.filterPushdown.enabled=true; the store must be one that pyarrow reads.
"""

from __future__ import annotations

import datetime as dt
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual

from tilecube.model import DateRange, Rect
from tilecube.plans import stock
from tilecube.plans.covers import spatial_filter, temporal_cover

SCHEMA = "dataset string, day date, gx int, gy int, h int, v int, x int, y int, value bigint"
#: Tiles of a period that a task reads.
TILES = 16
WIDEST = {"day": (dt.date(1, 1, 1), dt.date(9999, 12, 31)), "gx": (0, 1 << 30), "gy": (0, 1 << 30)}


@dataclass
class Part(InputPartition):
    level: str
    period: dt.date
    tiles: tuple[tuple[int, int], ...] = ()


class TilecubeReader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.path, self.dataset = options["path"], options["dataset"]
        self.res, self.capacity = int(options["res"]), int(options.get("capacity", stock.CAPACITY))
        self.bounds = dict(WIDEST)

    def pushFilters(self, filters):
        """Narrows the bounds by what it understands; every filter is still evaluated by Spark."""
        for f in filters:
            name = getattr(f, "attribute", ("",))[0]
            if name not in self.bounds or not isinstance(f, EqualTo | GreaterThan | GreaterThanOrEqual | LessThan | LessThanOrEqual):
                yield f
                continue
            lo, hi = self.bounds[name]
            if isinstance(f, EqualTo | GreaterThan | GreaterThanOrEqual):
                lo = max(lo, f.value)
            if isinstance(f, EqualTo | LessThan | LessThanOrEqual):
                hi = min(hi, f.value)
            self.bounds[name] = (lo, hi)
            yield f

    def _table(self, name: str, columns: list[str], where):
        import pyarrow.dataset as ds
        from pyarrow import fs

        store, folder = fs.FileSystem.from_uri(f"{self.path}/{name}")
        kinds = pa.schema([("dataset", pa.string()), ("level", pa.string()), ("period", pa.date32())])
        return ds.dataset(folder, filesystem=store, format="parquet", partitioning=ds.partitioning(kinds, flavor="hive"), exclude_invalid_files=True).to_table(columns=columns, filter=where)

    def partitions(self):
        import pyarrow.dataset as ds

        got = self._table("catalog", ["level", "period", "h", "v"], ds.field("dataset") == self.dataset)
        (x0, x1), (y0, y1), (d0, d1) = (self.bounds[k] for k in ("gx", "gy", "day"))
        tiles: dict[tuple, list] = {}
        for lv, p, h, v in zip(*(got[c].to_pylist() for c in ("level", "period", "h", "v")), strict=True):
            inside = x0 < (h + 1) * self.res and x1 >= h * self.res and y0 < (v + 1) * self.res and y1 >= v * self.res
            tiles.setdefault((lv, p), []).extend([(h, v)] * inside)
        cover = temporal_cover(set(tiles), DateRange(d0, d1)) if d0 <= d1 and x0 <= x1 and y0 <= y1 else []
        parts = [Part(lv, p, tuple(sorted(tiles[lv, p])[k : k + TILES])) for lv, p in cover for k in range(0, len(tiles[lv, p]), TILES)]
        return parts or [Part("none", dt.date(1970, 1, 1))]

    def read(self, partition: Part):
        import pyarrow.dataset as ds

        (x0, x1), (y0, y1) = self.bounds["gx"], self.bounds["gy"]
        if not partition.tiles:
            return
        here = (ds.field("dataset") == self.dataset) & (ds.field("level") == partition.level) & (ds.field("period") == partition.period)
        cat = self._table("catalog", ["h", "v", "days"], here)
        days = {(h, v): d for h, v, d in zip(*(cat[c].to_pylist() for c in ("h", "v", "days")), strict=True) if (h, v) in partition.tiles}
        if x0 > x1 or y0 > y1 or not days:
            return
        tree = stock.get(self.res, self.capacity)
        for box in spatial_filter(Rect(x0, y0, x1 + 1, y1 + 1), list(days), self.res):
            runs = tree.cover(box.x0, box.y0, box.x1, box.y1).runs
            tile = here & (ds.field("h") == box.h) & (ds.field("v") == box.v) & (ds.field("end") > int(runs[0, 0])) & (ds.field("start") < int(runs[-1, 1]))
            got = self._table("values", ["c", "start", "end", "vals"], tile)
            for c, start, end, vals in zip(got["c"].to_pylist(), got["start"].to_pylist(), got["end"].to_pylist(), got["vals"], strict=True):
                pos = np.concatenate([np.arange(max(a, start), min(b, end)) for a, b in runs] or [[]]).astype(np.int64)
                if not len(pos):
                    continue
                at = ((pos - start)[:, None] * c + np.arange(c)).ravel()
                value = vals.values.take(pa.array(at))
                x, y = (np.repeat(e, c).astype(np.int32) for e in tree.cells(pos))
                n = len(at)
                known = np.array(days[box.h, box.v], dtype="datetime64[D]")[np.tile(np.arange(c), len(pos))]
                full = lambda e, n=n: pa.array(np.full(n, e, np.int32))
                cols = [pa.array([self.dataset] * n), pa.array(known), pa.array(x + box.h * self.res, pa.int32()), pa.array(y + box.v * self.res, pa.int32()), full(box.h), full(box.v), pa.array(x), pa.array(y), value]
                batch = pa.record_batch(cols, [e.split()[0] for e in SCHEMA.split(", ")])
                yield batch.filter(value.is_valid())


class TilecubeSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "tilecube"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> TilecubeReader:
        return TilecubeReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(TilecubeSource)
