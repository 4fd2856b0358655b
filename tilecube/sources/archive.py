"""The four-level archive: dataset, day, tile, and a dense row-major array of a tile's values."""

from __future__ import annotations

import datetime as dt
import functools

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecube.model import ARRAYS, TILE_KEY


PACKED = f"{ARRAYS}, again array<struct<x:int,y:int,value:bigint>>"


def has_place(res: int) -> Column:
    """Whether an array can hold a reading: it has a value, and its tile, day and a cell of the tile are known."""
    known = [F.col(c).isNotNull() for c in (*TILE_KEY, "value")] + [F.coalesce(F.col(c).between(0, res - 1), F.lit(False)) for c in ("x", "y")]
    return functools.reduce(Column.__and__, known)


def pack(readings: DataFrame, res: int) -> DataFrame:
    """Cell form to array form: one row for each tile and day, missing cells null. Groups are one tile at most.

    A cell that was read more than once has its largest value; the others are in `again`.
    """
    import numpy as np
    import pyarrow as pa

    pos = (F.col("y") * res + F.col("x")).alias("pos")
    tiled = readings.dropna(subset=TILE_KEY)
    packed = tiled.groupBy(*TILE_KEY).agg(F.collect_list(F.when(has_place(res), F.struct(pos, F.col("value")))).alias("cells"))

    def run(batches):
        for b in batches:
            if not b.num_rows:
                continue
            cells = b.column(4)
            flat, ends = cells.flatten(), cells.value_lengths().to_numpy(zero_copy_only=False)
            row = np.repeat(np.arange(b.num_rows, dtype=np.int64), ends)
            at, value = row * res * res + flat.field("pos").to_numpy(zero_copy_only=False), flat.field("value").to_numpy(zero_copy_only=False)
            values = np.zeros(b.num_rows * res * res, np.int64)
            missing = np.ones(len(values), bool)
            missing[at] = False
            more = np.zeros(len(at), bool)
            if len(at) > len(missing) - np.count_nonzero(missing):
                order = np.lexsort((value, at))
                at, value = at[order], value[order]
                more[:-1] = at[:-1] == at[1:]
            values[at[~more]] = value[~more]
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, len(values) + 1, res * res, dtype=np.int32)), pa.array(values, mask=missing))
            of, p = np.divmod(at[more], res * res)
            x, y = (e.astype(np.int32) for e in (p % res, p // res))
            rest = pa.StructArray.from_arrays([pa.array(x), pa.array(y), pa.array(value[more])], ["x", "y", "value"])
            again = pa.ListArray.from_arrays(pa.array(np.searchsorted(of, np.arange(b.num_rows + 1)).astype(np.int32)), rest)
            yield pa.record_batch([*b.columns[:4], pa.array(np.full(b.num_rows, res, np.int32)), lists, again], ["dataset", "day", "h", "v", "res", "vals", "again"])

    return packed.mapInArrow(run, PACKED)


def to_arrays(readings: DataFrame, res: int) -> DataFrame:
    """The arrays alone."""
    return pack(readings, res).drop("again")


def without_place(readings: DataFrame, packed: DataFrame, res: int) -> DataFrame:
    """The readings that `packed` arrays of them don't hold: no value, no tile or no cell of it, or a cell's lesser values."""
    names = [*TILE_KEY, "x", "y", "value"]
    return readings.where(~has_place(res)).select(*names).unionByName(packed.select(*TILE_KEY, F.inline("again")).select(*names))


def to_cells(arrays: DataFrame) -> DataFrame:
    """Array form to cell form; a cell's coordinates follow from its place."""
    cells = arrays.select(*TILE_KEY, "res", F.posexplode("vals").alias("pos", "value"))
    return cells.select(*TILE_KEY, (F.col("pos") % F.col("res")).cast("int").alias("x"), F.floor(F.col("pos") / F.col("res")).cast("int").alias("y"), "value")


def write(arrays: DataFrame, path: str) -> None:
    """Partitions by dataset and day; a day written again replaces the old one."""
    arrays.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("dataset", "day").parquet(path)


def read(spark: SparkSession, path: str, dataset: str | None = None, d0: dt.date | None = None, d1: dt.date | None = None) -> DataFrame:
    """Array form, with partitions pruned by dataset and days."""
    df = spark.read.schema(ARRAYS).parquet(path)
    if dataset is not None:
        df = df.where(F.col("dataset") == dataset)
    if d0 is not None:
        df = df.where(F.col("day") >= F.lit(d0))
    if d1 is not None:
        df = df.where(F.col("day") <= F.lit(d1))
    return df


def densify(readings: DataFrame, res: int) -> DataFrame:
    """One row for each cell of each tile and day that has a reading; cells without one are null."""
    tiles = readings.select(*TILE_KEY).distinct()
    grid = tiles.withColumn("c", F.explode(F.sequence(F.lit(0), F.lit(res * res - 1))))
    cells = grid.select(*TILE_KEY, (F.col("c") % res).cast("int").alias("x"), F.floor(F.col("c") / res).cast("int").alias("y"))
    return cells.join(readings, [*TILE_KEY, "x", "y"], "left")
