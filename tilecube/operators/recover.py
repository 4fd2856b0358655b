"""Filling recoverable holes from the nearest values along a cell's row and column.

Along an axis, two neighbours are weighed by each other's distance; one alone is taken as it is. The cell's estimate is the mean of
the axes that have one. Cells with nothing in row and column are filled by a further pass over the first one's
estimates. Valid values never change, and support never leaves the tile and day.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tilecube.model import GRID_COLUMNS, GRID_ROWS, TILE_KEY


def axis_estimate(axis: str, value: str = "value") -> Column:
    """The estimate along 'x' (within the row) or 'y' (within the column); null if that line has no value."""
    line = "y" if axis == "x" else "x"
    w = Window.partitionBy(*TILE_KEY, line).orderBy(axis)
    known = F.when(F.col(value).isNotNull(), F.struct(F.col(axis).alias("at"), F.col(value).cast("double").alias("val")))
    a = F.last(known, ignorenulls=True).over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    b = F.first(known, ignorenulls=True).over(w.rowsBetween(Window.currentRow, Window.unboundedFollowing))
    da, db = F.col(axis) - a["at"], b["at"] - F.col(axis)
    both = (a["val"] * db + b["val"] * da) / (da + db)
    return F.when(a.isNotNull() & b.isNotNull() & (da + db > 0), both).otherwise(F.coalesce(a["val"], b["val"]))


def fill(cells: DataFrame, max_passes: int = 2) -> DataFrame:
    """Adds value_est, is_filled and pass_no (0: was valid; null: nothing to go by). Cells must be the admissible ones.

    One exchange serves both axes and all passes: rows are dealt by tile and day.
    """
    out = cells.repartition(*TILE_KEY).withColumn("value_est", F.col("value").cast("double"))
    out = out.withColumn("pass_no", F.when(F.col("value").isNotNull(), 0))
    for n in range(1, max_passes + 1):
        out = out.withColumn("_x", axis_estimate("x", "value_est")).withColumn("_y", axis_estimate("y", "value_est"))
        mean = F.when(F.col("_x").isNotNull() & F.col("_y").isNotNull(), (F.col("_x") + F.col("_y")) / 2).otherwise(F.coalesce("_x", "_y"))
        hole = F.col("value_est").isNull()
        out = out.withColumn("pass_no", F.when(hole & mean.isNotNull(), n).otherwise(F.col("pass_no"))).withColumn("value_est", F.when(hole, mean).otherwise(F.col("value_est"))).drop("_x", "_y")
    return out.withColumn("is_filled", F.coalesce(F.col("pass_no") > 0, F.lit(False)))


def _estimates_at(v: np.ndarray, ok: np.ndarray, turned: bool = False) -> np.ndarray:
    """Estimates at every place that isn't ok, in row-major order, along the rows of `ok`; v has the values, rows as columns if turned.

    Such places come in gaps. A gap's two ends are looked up once, and the places in it share them.
    """
    n, m = ok.shape
    gap = np.zeros((n, m + 2), bool)
    np.logical_not(ok, out=gap[:, 1:-1])
    flat = gap.ravel()
    edge = np.flatnonzero(flat[1:] != flat[:-1]) + 1
    start, end = edge[0::2], edge[1::2]
    row, left, right = start // (m + 2), start % (m + 2) - 2, end % (m + 2) - 1  # places in the row; -1 and m are beyond it
    at = lambda r, c: v[c, r] if turned else v[r, c]
    size = end - start
    lv, rv = (np.where((c >= 0) & (c < m), at(row, np.clip(c, 0, m - 1)), np.nan).astype(float) for c in (left, right))
    one = np.isnan(lv) | np.isnan(rv)
    # Along a gap the weighted mean of its ends is a straight line; with one end it is level.
    base = np.where(np.isnan(lv), rv, lv)
    slope = np.where(one, 0.0, (rv - lv) / (right - left))
    step = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size - 1, size)
    return np.repeat(base, size) + np.repeat(slope, size) * step


def _line_estimates(v: np.ndarray) -> np.ndarray:
    """Estimates along the last axis at every place of an array with NaN holes; valid places keep their values."""
    out, ok = v.astype(float), ~np.isnan(v)
    out[~ok] = _estimates_at(v, ok)
    return out


def fill_tile(v: np.ndarray, excluded: np.ndarray | None = None, max_passes: int | None = 2) -> np.ndarray:
    """The same on one tile (rows are y), for arrays with NaN holes; excluded cells neither give nor get. Only holes are worked on.

    max_passes None goes on until nothing changes.
    """
    out = v.astype(float)
    if excluded is not None:
        out[excluded] = np.nan
    done = 0
    while max_passes is None or done < max_passes:
        ok = ~np.isnan(out)
        if ok.all() or not ok.any():
            break
        gaps = ~ok
        across = _estimates_at(out, ok)
        down = np.empty(out.shape[::-1])
        down[gaps.T] = _estimates_at(out, np.ascontiguousarray(ok.T), turned=True)
        down = down.T[gaps]
        got = np.where(np.isnan(across), down, np.where(np.isnan(down), across, (across + down) / 2))
        if excluded is not None:
            got[excluded[gaps]] = np.nan
        if np.isnan(got).all():
            break
        out[gaps] = got
        done += 1
    return out


def outside_earth(h: int, v: int, res: int) -> np.ndarray | None:
    """Which cells of a tile lie beyond the date line; None if none does."""
    lat = (GRID_ROWS / 2 - (v + np.arange(res) / res)) * 10
    lon = (h + np.arange(res) / res - GRID_COLUMNS / 2) * 10
    # As a quotient with the cosine the longitude is beyond 180 where the offset is beyond 180 times the cosine.
    out = np.abs(lon)[None, :] > 180 * np.cos(np.radians(lat))[:, None] * (1 + 1e-12)
    return out if out.any() else None


def pack_mask(cells: DataFrame, res: int) -> DataFrame:
    """(h, v, mask) of a mask's cells (h, v, x, y, water): one bit for each cell of a tile, in row-major order."""
    wet = cells.where("water").groupBy("h", "v").agg(F.collect_set((F.col("y") * res + F.col("x")).cast("int")).alias("at"))

    def run(batches):
        for b in batches:
            bits = []
            for at in b.column("at"):
                m = np.zeros(res * res, bool)
                m[at.values.to_numpy(zero_copy_only=False)] = True
                bits.append(np.packbits(m).tobytes())
            yield pa.record_batch([b.column("h"), b.column("v"), pa.array(bits, pa.binary())], ["h", "v", "mask"])

    return wet.mapInArrow(run, "h int, v int, mask binary")


#: Bytes of a packed mask of the whole grid that may be broadcast.
MASK_BYTES = 256 << 20


def with_mask(arrays: DataFrame, mask: DataFrame | None, res: int | None = None) -> DataFrame:
    """Adds `mask` to tiles in array form; without one it is null. `res`, if known, decides about a broadcast."""
    if mask is None:
        return arrays.withColumn("mask", F.lit(None).cast("binary"))
    small = res is not None and GRID_COLUMNS * GRID_ROWS * res * res // 8 <= MASK_BYTES
    return arrays.join(F.broadcast(mask) if small else mask, ["h", "v"], "left")


def excluded_cells(h: int, v: int, res: int, mask: bytes | None, earth: bool) -> np.ndarray | None:
    """Cells that are water or, if asked, outside the earth; None if there are none."""
    out = outside_earth(h, v, res) if earth else None
    if mask is not None:
        wet = np.unpackbits(np.frombuffer(mask, np.uint8), count=res * res).astype(bool).reshape(res, res)
        out = wet if out is None else out | wet
    return out


def tile_values(batch: pa.RecordBatch):
    """(h, v, res, mask, values with NaN holes as a square) of each tile of a batch in array form."""
    names = ("h", "v", "res", "mask") if "mask" in batch.schema.names else ("h", "v", "res")
    for i, key in enumerate(zip(*(batch.column(c).to_pylist() for c in names), strict=True)):
        h, v, res, *mask = key
        vals = batch.column("vals")[i].values
        yield h, v, res, mask[0] if mask else None, vals.to_numpy(zero_copy_only=False).astype(float).reshape(res, res)


def fill_arrays(arrays: DataFrame, max_passes: int | None = 2, mask: DataFrame | None = None, earth: bool = True, res: int | None = None) -> DataFrame:
    """Array form to array form with `est` (array of double): tile by tile. Without a mask, or with a broadcast one, nothing is shuffled."""
    names = arrays.columns

    def run(batches):
        for b in batches:
            est = []
            for h, v, r, m, vals in tile_values(b):
                est.append(pa.array(fill_tile(vals, excluded_cells(h, v, r, m, earth), max_passes).ravel(), from_pandas=True))
            yield pa.record_batch([*(b.column(c) for c in names), pa.array(est, pa.list_(pa.float64()))], [*names, "est"])

    fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in arrays.schema.fields)
    return with_mask(arrays, mask, res).mapInArrow(run, f"{fields}, est array<double>")


def mean_fill(cells: DataFrame) -> DataFrame:
    """A yard-stick: the mean of the tile and day."""
    mean = F.avg("value").over(Window.partitionBy(*TILE_KEY))
    return cells.withColumn("value_est", F.coalesce(F.col("value").cast("double"), mean))
