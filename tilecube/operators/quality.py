"""Why a value is missing, and which cells may be filled or used."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tilecube.functions.geometry import cell_to_lonlat, is_outside

CAUSES = ("outside_earth", "water", "recoverable", "valid")


def classify_missing(cells: DataFrame, res: int, water: Column | None = None, mode: str = "inverse") -> DataFrame:
    """Adds `cause`. Clouds and swath gaps are both recoverable; geometry comes before water, water before values."""
    _, lon = cell_to_lonlat(*(F.col(c) for c in ("h", "v", "x", "y")), res, mode)
    water = F.lit(False) if water is None else water
    return cells.withColumn("cause", F.when(is_outside(lon), "outside_earth").when(water, "water").when(F.col("value").isNull(), "recoverable").otherwise("valid"))


def label_swaths(cells: DataFrame, res: int) -> DataFrame:
    """Adds `swath`: a recoverable cell in a row or column of its tile that has no valid value at all."""
    from pyspark.sql import Window

    key = ["dataset", "day", "h", "v"]
    valid = (F.col("cause") == "valid").cast("int")
    none = lambda axis: F.max(valid).over(Window.partitionBy(*key, axis)) == 0
    return cells.withColumn("swath", (F.col("cause") == "recoverable") & (none("x") | none("y")))


def admissible(cells: DataFrame) -> DataFrame:
    """Cells that may carry a value: neither outside the earth nor water."""
    return cells.where(~F.col("cause").isin("outside_earth", "water"))


def with_water(cells: DataFrame, mask: DataFrame) -> DataFrame:
    """Adds the mask's `water`; the mask has a row for each cell of the world at most, tiles of one resolution."""
    return cells.join(mask.select("h", "v", "x", "y", "water"), ["h", "v", "x", "y"], "left").withColumn("water", F.coalesce("water", F.lit(False)))


def resample_mask(mask: DataFrame, factor: int, rule: str = "majority") -> DataFrame:
    """A mask at a coarser resolution; rule: majority (ties are water), any or all of the fine cells."""
    n, wet = F.count("*"), F.sum(F.col("water").cast("int"))
    decide = {"majority": wet * 2 >= n, "any": wet > 0, "all": wet == n}[rule]
    key = ["h", "v", F.floor(F.col("x") / factor).cast("int").alias("x"), F.floor(F.col("y") / factor).cast("int").alias("y")]
    return mask.groupBy(*key).agg(decide.alias("water"))
