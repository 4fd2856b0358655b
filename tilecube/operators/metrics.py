"""Measures of cost and accuracy, as numbers for reports."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecube.model import LEVELS
from tilecube.operators.index import Index
from tilecube.plans import stock


def stock_tree(res: int, capacity: int = stock.CAPACITY) -> dict[str, float]:
    """Seconds to build a stock tree, and its megabytes."""
    t = time.perf_counter()
    tree = stock.StockTree(res, capacity)
    return {"res": res, "seconds": time.perf_counter() - t, "mb": tree.nbytes / 1e6, "nodes": len(tree.ids)}


def tile_build(res: int, capacity: int = stock.CAPACITY, shared: bool = True) -> float:
    """Seconds to sort one synthetic tile and aggregate its tree, with the shared tree or with one of its own."""
    values = (np.arange(res * res, dtype=np.int64) * 2654435761) % 50_000
    tree = stock.get(res, capacity)
    t = time.perf_counter()
    if not shared:
        tree = stock.StockTree(res, capacity)
    out = tree.totals(values[tree.order], np.ones(res * res, bool))
    assert out["n_sum"][0] == values.sum() and out["n_cnt"][0] == res * res
    return time.perf_counter() - t


def bytes_of(spark: SparkSession, folder: str) -> int:
    """Bytes of all files below a folder of the shared store; 0 if it isn't there."""
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    files = p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    return files.getContentSummary(p).getLength() if files.exists(p) else 0


def storage(spark: SparkSession, path: str) -> dict[str, int]:
    """Bytes of an index's tables."""
    return {name: bytes_of(spark, f"{path}/{name}") for name in ("values", "nodes", "catalog")}


def storage_by_level(spark: SparkSession, path: str, dataset: str) -> list[tuple[str, str, int]]:
    """(level, table, bytes): what each layer takes, and so what a merge reads and writes."""
    return [(lv, t, bytes_of(spark, f"{path}/{t}/dataset={dataset}/level={lv}")) for lv in LEVELS for t in ("values", "nodes")]


def layers(index: Index) -> DataFrame:
    return index.values.groupBy("level").agg(F.sum(F.size("vals")).alias("n_values"), F.count("*").alias("n_blocks"))


def accuracy(filled: DataFrame, truth: str = "truth") -> DataFrame:
    """Errors of filled cells against a hidden truth."""
    e = F.col("value_est") - F.col(truth)
    return filled.where("is_filled").agg(F.count("*").alias("n_holes"), F.avg(F.abs(e)).alias("mae"), F.sqrt(F.avg(e * e)).alias("rmse"), F.max(F.abs(e)).alias("max_err"))
