"""The daily, monthly and yearly background work: quality, recovery, index."""

from __future__ import annotations

import datetime as dt

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tilecube.operators import index, quality, recover
from tilecube.operators.index import Index


def clean(cells: DataFrame, res: int, water: Column | None = None, max_passes: int = 2) -> DataFrame:
    """Readings with recoverable holes filled (rounded to whole values) and excluded cells left out."""
    ok = quality.admissible(quality.classify_missing(cells, res, water))
    filled = recover.fill(ok, max_passes).where(F.col("value_est").isNotNull())
    return filled.select("dataset", "day", "h", "v", "x", "y", F.round("value_est").cast("bigint").alias("value"))


def daily(cells: DataFrame, path: str, asof: dt.date, res: int, capacity: int, block_cells: int, water: Column | None = None) -> Index:
    """A new day's cells (holes are null) go through recovery into the index; finished months and years are merged."""
    return index.append_day(clean(cells, res, water), path, asof, res, capacity, block_cells)
