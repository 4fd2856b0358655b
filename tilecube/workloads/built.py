"""Indexes of the feeds, built once for each session and input and kept in the shared folder."""

from __future__ import annotations

import datetime as dt

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from tilecube.operators import index
from tilecube.session import shared_dir
from tilecube.sources import archive, feeds

RES, CAP, BLOCK = 12, 4, 64
_made: dict[tuple[str, str, str], index.Index] = {}
SHIP_ASOF = dt.date(2001, 11, 5)
MAKERS = {"ord": feeds.ord1, "ord4": feeds.ord4, "ship_qty": feeds.ship}


_archives: dict[tuple[str, str], str] = {}


def archive_of(spark: SparkSession, sf_dir: str) -> str:
    """The dense feed as an archive with a file for each day, written once for each session and input."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _archives:
        path = shared_dir(spark, "archive-ord")
        archive.write(archive.to_arrays(feeds.ord1(spark, sf_dir), RES).repartition("day"), path)
        _archives[key] = path
    return _archives[key]


def of(spark: SparkSession, sf_dir: str, dataset: str) -> index.Index:
    """The three-layer index of a feed. The dense feeds' last day is partial, so it is the day of asking, as far as Python's dates go."""
    key = (spark.sparkContext.applicationId, sf_dir, dataset)
    if key not in _made:
        readings = MAKERS[dataset](spark, sf_dir)
        asof = SHIP_ASOF if dataset == "ship_qty" else readings.agg(F.expr("greatest(DATE'0001-01-01', least(max(day), DATE'9999-12-31'))")).first()[0]
        path = shared_dir(spark, f"index-{dataset}")
        _made[key] = index.bulk_load(readings, path, asof, RES, CAP, BLOCK, by=("dataset", "level"), rest=dataset == "ord4")
    return _made[key]
