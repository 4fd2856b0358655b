"""Selection and aggregate queries: rectangle and date range, through covers of periods, tiles and nodes.

The cover is worked out on the driver from the stock tree and what the catalog says (asked once for each index); its size follows the
box's edge, not its area or the number of periods, and the same cover serves all periods. Runs are cut at block borders in tasks
and met with blocks by number, as a broadcast where they are few enough. Tiles inside the rectangle pass whole.
"""

from __future__ import annotations

import datetime as dt
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tilecube.functions.geometry import cell_to_lonlat, rect_to_grid
from tilecube.model import LEVELS, READINGS, DateRange, Rect
from tilecube.operators.index import Index, Summary, periods
from tilecube.plans import stock
from tilecube.plans.covers import TileBox, spatial_filter, temporal_cover
from tilecube.plans.stock import Cover

__all__ = ["periods"]

BROADCAST_ROWS = 2_000_000


@dataclass
class Plan:
    """A query's covers: what is read, before anything is read."""

    dataset: str
    periods: list[tuple[str, dt.date]]
    tiles: list[TileBox]
    covers: dict[tuple[int, int], Cover]

    @property
    def runs(self) -> list[tuple[int, int, int, int]]:
        return [(h, v, int(a), int(b)) for (h, v), c in self.covers.items() for a, b in c.runs]

    @property
    def border(self) -> list[tuple[int, int, int, int]]:
        return [(h, v, int(a), int(b)) for (h, v), c in self.covers.items() for a, b in c.border]

    @property
    def nodes(self) -> list[tuple[int, int, int]]:
        return [(h, v, int(n)) for (h, v), c in self.covers.items() for n in c.nodes]

    def cost(self) -> dict[str, int]:
        return {
            "partitions": len(self.periods), "tiles": len(self.tiles), "full_nodes": sum(len(c.nodes) for c in self.covers.values()),
            "part_leaves": sum(len(c.leaves) for c in self.covers.values()), "cells_scanned": sum(c.leaf_cells for c in self.covers.values()),
            "visited": sum(c.visited for c in self.covers.values()), "cells": sum(int((c.runs[:, 1] - c.runs[:, 0]).sum()) for c in self.covers.values()),
        }


def cover_of(tree, known: Summary, dataset: str, rect: Rect, dates: DateRange, levels=LEVELS) -> Plan:
    """The covers, from what the catalog says; nothing is read and no job runs."""
    boxes = spatial_filter(rect, list(known.tiles), tree.res)
    shapes: dict[tuple[int, int, int, int], Cover] = {}  # tiles inside the rectangle share one answer
    covers = {}
    for b in boxes:
        shape = (b.x0, b.y0, b.x1, b.y1)
        if shape not in shapes:
            shapes[shape] = tree.cover(*shape)
        covers[b.h, b.v] = shapes[shape]
    return Plan(dataset, temporal_cover(set(known.periods), dates, levels), boxes, covers)


def plan(index: Index, dataset: str, rect: Rect, dates: DateRange, levels=LEVELS) -> Plan:
    return cover_of(index.tree, index.summary(dataset), dataset, rect, dates, levels)


def _in_periods(p: Plan) -> Column:
    """A condition on the partition columns alone, so that other periods' files aren't opened."""
    cond = F.lit(False)
    for level in LEVELS:
        days = [d for lv, d in p.periods if lv == level]
        if days:
            cond = cond | ((F.col("level") == level) & F.col("period").isin(days))
    return (F.col("dataset") == p.dataset) & cond


def _small(df: DataFrame, rows: int) -> DataFrame:
    """A broadcast if it has few enough rows; else Spark chooses how to join."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def _in_tiles(tiles) -> Column:
    """Bounds on h and v, for pruning; a join names the tiles themselves."""
    return F.col("h").isin(sorted({h for h, _ in tiles})) & F.col("v").isin(sorted({v for _, v in tiles}))


def run_pieces(index: Index, levels: list[str], runs: list[tuple], key: str = "") -> DataFrame:
    """(key columns, level, h, v, block_id, r0, r1): runs (key..., h, v, r0, r1) cut at the borders of each layer's blocks, in tasks."""
    spark = index.spark
    names = [x.split()[0] for x in key.split(", ") if x]
    wanted = spark.createDataFrame(runs, ", ".join(filter(None, [key, "h int, v int, r0 bigint, r1 bigint"])))
    sizes = F.array(*(F.struct(F.lit(lv).alias("level"), F.lit(index.cells_of(lv)).cast("bigint").alias("size")) for lv in levels))
    each = wanted.select(*names, "h", "v", "r0", "r1", F.explode(sizes).alias("s")).select(*names, "s.level", "h", "v", "r0", "r1", "s.size")
    each = each.withColumn("block_id", F.explode(F.expr("sequence(r0 div size, (r1 - 1) div size)")))
    cut = each.select(*names, "level", "h", "v", "block_id", F.greatest("r0", F.col("block_id") * F.col("size")).alias("r0"), F.least("r1", (F.col("block_id") + 1) * F.col("size")).alias("r1"))
    pieces = sum((b - 1) // n - a // n + 1 for *_, a, b in runs for n in map(index.cells_of, levels))
    return _small(cut, pieces)


def fetch(index: Index, p: Plan, runs: list[tuple[int, int, int, int]]) -> DataFrame:
    """(level, period, h, v, c, start, vals): of each block that holds positions of the runs the matching slice, and where it starts.

    Blocks are opened by number; a block comes once for each run in it.
    """
    levels = sorted({lv for lv, _ in p.periods})
    blocks = index.values.where(_in_periods(p) & _in_tiles({(r[0], r[1]) for r in runs}) & _span(index, runs, levels))
    hit = blocks.join(run_pieces(index, levels, runs), ["level", "h", "v", "block_id"]) if runs and levels else blocks.where("false").withColumn("r0", F.lit(0)).withColumn("r1", F.lit(0))
    part = F.slice("vals", ((F.col("r0") - F.col("start")) * F.col("c") + 1).cast("int"), ((F.col("r1") - F.col("r0")) * F.col("c")).cast("int"))
    return hit.select("level", "period", "h", "v", "c", F.col("r0").cast("bigint").alias("start"), part.alias("vals"))


def _span(index: Index, runs: list[tuple], levels: list[str]) -> Column:
    """Bounds on the blocks' positions, for pruning row groups."""
    lo, hi = min((r[-2] for r in runs), default=0), max((r[-1] for r in runs), default=0)
    return (F.col("end") > lo) & (F.col("start") < hi)


def fetch_all(index: Index, p: Plan) -> DataFrame:
    """The same for all cells of a query: tiles inside the rectangle pass whole, without looking at runs or nodes."""
    inside = [(b.h, b.v) for b in p.tiles if b.contained]
    partly = fetch(index, p, [r for r in p.runs if (r[0], r[1]) not in set(inside)])
    if not inside:
        return partly
    tiles = index.spark.createDataFrame(inside, "h int, v int")
    whole = index.values.where(_in_periods(p) & _in_tiles(inside)).join(F.broadcast(tiles), ["h", "v"])  # 648 rows at most
    return whole.select("level", "period", "h", "v", "c", "start", "vals").unionByName(partly)


def to_rows(index: Index, dataset: str, parts: DataFrame) -> DataFrame:
    """(dataset, day, h, v, x, y, value) of slices with their `days`: places follow from positions, tile by tile, in one vector step."""
    res, capacity = index.res, index.capacity

    def run(batches):
        for b in batches:
            if not b.num_rows:
                continue
            tree = stock.get(res, capacity)
            vals, days = b.column("vals"), b.column("days")
            n = vals.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
            row = np.repeat(np.arange(b.num_rows), n)
            at = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
            c, start = (b.column(k).to_numpy(zero_copy_only=False).astype(np.int64)[row] for k in ("c", "start"))
            values = vals.flatten()
            keep = np.flatnonzero(values.is_valid().to_numpy(zero_copy_only=False))
            row, at, c, start = row[keep], at[keep], c[keep], start[keep]
            x, y = tree.cells(start + at // c)
            first = np.cumsum(days.value_lengths().to_numpy(zero_copy_only=False)) - days.value_lengths().to_numpy(zero_copy_only=False)
            which = pa.array(row)
            cols = [pa.array([dataset] * len(row)), days.flatten().take(pa.array(first[row] + at % c)), b.column("h").take(which), b.column("v").take(which), pa.array(x.astype(np.int32)), pa.array(y.astype(np.int32)), values.take(pa.array(keep))]
            yield pa.record_batch(cols, ["dataset", "day", "h", "v", "x", "y", "value"])

    return parts.select("h", "v", "c", "start", "vals", "days").mapInArrow(run, READINGS)


def dated(index: Index, p: Plan, parts: DataFrame) -> DataFrame:
    """Adds the days of each record: a day's is its own, those of longer periods are in the catalog."""
    own = F.array("period")
    longer = sum(1 for lv, _ in p.periods if lv != "day")
    if not longer:
        return parts.withColumn("days", own)
    days = index.catalog.where(_in_periods(p) & (F.col("level") != "day")).select("level", "period", "h", "v", "days")
    got = parts.join(_small(days, longer * len(p.tiles)), ["level", "period", "h", "v"], "left")
    return got.withColumn("days", F.when(F.col("level") == "day", own).otherwise(F.col("days")))


def select(index: Index, dataset: str, rect: Rect, dates: DateRange, levels=LEVELS) -> DataFrame:
    """(dataset, day, h, v, x, y, value) of all valid values in the range."""
    p = plan(index, dataset, rect, dates, levels)
    return to_rows(index, dataset, dated(index, p, fetch_all(index, p)))


def snapshot(index: Index, dataset: str, rect: Rect, day: dt.date) -> DataFrame:
    """One day's selection, as pictures and pyramids take it."""
    return select(index, dataset, rect, DateRange(day, day))


def point_series(index: Index, dataset: str, gx: int, gy: int, dates: DateRange, levels=LEVELS) -> DataFrame:
    """(day, value) of one cell, in the order of days."""
    return select(index, dataset, Rect(gx, gy, gx + 1, gy + 1), dates, levels).select("day", "value").orderBy("day")


def _of_slices(parts: DataFrame, *key: str) -> DataFrame:
    """Partial aggregates of slices; values aren't taken apart."""
    good = F.filter("vals", lambda v: v.isNotNull())
    total = F.aggregate("good", F.lit(0).cast("bigint"), lambda a, v: a + v)
    rows = parts.withColumn("good", good).where(F.size("good") > 0)
    return rows.select(*key, total.alias("n_sum"), F.array_min("good").alias("n_min"), F.array_max("good").alias("n_max"), F.size("good").cast("bigint").alias("n_cnt"))


def _pieces(index: Index, p: Plan) -> DataFrame:
    """Partial aggregates of a query: stored ones of whole nodes, and those of border cells' values."""
    nodes = _small(index.spark.createDataFrame(p.nodes, "h int, v int, node_id bigint"), len(p.nodes))
    stored = index.nodes.where(_in_periods(p) & _in_tiles(p.covers)).join(nodes, ["h", "v", "node_id"]).select("level", "period", "n_sum", "n_min", "n_max", "n_cnt")
    if not p.border:
        return stored
    return stored.unionByName(_of_slices(fetch(index, p, p.border), "level", "period"))


TOTALS = [F.sum, F.min, F.max, F.sum]


def _totals() -> list[Column]:
    return [f(c).alias(c) for f, c in zip(TOTALS, ("n_sum", "n_min", "n_max", "n_cnt"), strict=True)]


def _named(df: DataFrame, *key: str) -> DataFrame:
    n = F.coalesce("n_cnt", F.lit(0)).cast("bigint")
    return df.select(*key, "n_sum", "n_min", "n_max", n.alias("n_cnt"), F.round(F.col("n_sum") / F.col("n_cnt"), 6).alias("avg"), (F.col("n_max") - F.col("n_min")).alias("range"))


def aggregate(index: Index, dataset: str, rect: Rect, dates: DateRange, levels=LEVELS) -> DataFrame:
    """One row (n_sum, n_min, n_max, n_cnt, avg, range); of nothing: count 0 and nulls. Without stored nodes the values are added up."""
    p = plan(index, dataset, rect, dates, levels)
    pieces = _of_slices(fetch_all(index, p)) if index.nodes is None else _pieces(index, p)
    return _named(pieces.agg(*_totals()))


def aggregate_by(index: Index, dataset: str, rect: Rect, dates: DateRange, level: str) -> DataFrame:
    """(period, ...) for each period of one layer inside the range."""
    p = plan(index, dataset, rect, dates, (level,))
    return _named(_pieces(index, p).groupBy("period").agg(*_totals()), "period")


def aggregate_many(index: Index, dataset: str, queries: list[tuple[object, Rect]], dates: DateRange, id_type: str = "int") -> DataFrame:
    """(query_id, ...) for many rectangles in one job: all covers together are one table of nodes and one of runs."""
    plans = {q: plan(index, dataset, r, dates) for q, r in queries}
    first = next(iter(plans.values()))
    spark, key = index.spark, f"query_id {id_type}"
    ids = spark.createDataFrame([(q,) for q, _ in queries], key)
    rows = [(q, *n) for q, p in plans.items() for n in p.nodes]
    nodes = _small(spark.createDataFrame(rows, f"{key}, h int, v int, node_id bigint"), len(rows))
    stored = index.nodes.where(_in_periods(first) & _in_tiles({r[1:3] for r in rows})).join(nodes, ["h", "v", "node_id"]).select("query_id", "n_sum", "n_min", "n_max", "n_cnt")
    runs = [(q, *r) for q, p in plans.items() for r in p.border]
    levels = sorted({lv for lv, _ in first.periods})
    if runs and levels:
        blocks = index.values.where(_in_periods(first) & _in_tiles({r[1:3] for r in runs}) & _span(index, runs, levels))
        hit = blocks.join(run_pieces(index, levels, runs, key), ["level", "h", "v", "block_id"])
        part = F.slice("vals", ((F.col("r0") - F.col("start")) * F.col("c") + 1).cast("int"), ((F.col("r1") - F.col("r0")) * F.col("c")).cast("int"))
        stored = stored.unionByName(_of_slices(hit.select("query_id", part.alias("vals")), "query_id"))
    return _named(ids.join(stored.groupBy("query_id").agg(*_totals()), "query_id", "left"), "query_id")


def opened(index: Index, dataset: str, rect: Rect, dates: DateRange, levels=LEVELS) -> DataFrame:
    """One row (partitions, blocks, values_read, values_matching): what a selection opens, by the blocks that its runs meet."""
    p = plan(index, dataset, rect, dates, levels)
    names = sorted({lv for lv, _ in p.periods})
    blocks = index.values.where(_in_periods(p) & _in_tiles(p.covers))
    each = blocks.join(run_pieces(index, names, p.runs), ["level", "h", "v", "block_id"]) if p.runs and names else blocks.where("false").withColumn("r0", F.lit(0)).withColumn("r1", F.lit(0))
    per = each.groupBy("level", "period", "h", "v", "block_id").agg(F.max(F.size("vals")).alias("n"), F.sum((F.col("r1") - F.col("r0")) * F.col("c")).alias("m"))
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("bigint")
    return per.agg(F.count_distinct("level", "period").alias("partitions"), F.count("*").alias("blocks"), total("n").alias("values_read"), total("m").alias("values_matching"))


def local_summary(path: str, dataset: str) -> Summary:
    """What the catalog in a store that pyarrow reads says, without Spark."""
    import pyarrow.dataset as ds
    from pyarrow import fs

    store, folder = fs.FileSystem.from_uri(f"{path}/catalog")
    kinds = ds.partitioning(pa.schema([("dataset", pa.string()), ("level", pa.string()), ("period", pa.date32())]), flavor="hive")
    got = ds.dataset(folder, filesystem=store, format="parquet", partitioning=kinds, exclude_invalid_files=True).to_table(columns=["level", "period", "h", "v"], filter=ds.field("dataset") == dataset)
    pairs = lambda a, b: set(zip(got[a].to_pylist(), got[b].to_pylist(), strict=True))
    return Summary(tuple(sorted(pairs("h", "v"))), frozenset(pairs("level", "period")))


def _local_blocks(path: str, p: Plan, h: int, v: int, runs: np.ndarray):
    """(level, period, c, start, positions inside the runs, their values) of a tile's blocks, a block at a time."""
    import pyarrow.dataset as ds

    if not len(runs):
        return
    for level, period in p.periods:
        tile = (ds.field("h") == h) & (ds.field("v") == v) & (ds.field("end") > int(runs[0, 0])) & (ds.field("start") < int(runs[-1, 1]))
        blocks = _local(ds, f"{path}/values/dataset={p.dataset}/level={level}/period={period}", ["c", "start", "end", "vals"], tile)
        if blocks is None:
            continue
        for c, start, end, vals in zip(*(blocks[k].to_pylist() for k in ("c", "start", "end")), blocks["vals"], strict=True):
            near = runs[(runs[:, 0] < end) & (runs[:, 1] > start)]
            if len(near):
                pos = np.concatenate([np.arange(max(a, start), min(b, end)) for a, b in near])
                yield level, period, c, pos, vals.values.take(pa.array(((pos - start)[:, None] * c + np.arange(c)).ravel()))


def local_aggregate(index: Index, path: str, dataset: str, rect: Rect, dates: DateRange) -> dict[str, int | None]:
    """The same on this machine alone, without a Spark job: for small covers in a store that pyarrow reads."""
    import pyarrow.compute as pc
    import pyarrow.dataset as ds

    p = cover_of(index.tree, local_summary(path, dataset), dataset, rect, dates)
    total, low, high, n = 0, None, None, 0

    def add(s, lo, hi, c):
        nonlocal total, low, high, n
        if c:
            total, n = total + s, n + c
            low, high = lo if low is None else min(low, lo), hi if high is None else max(high, hi)

    for (h, v), c in p.covers.items():
        for level, period in p.periods:
            tile = (ds.field("h") == h) & (ds.field("v") == v) & ds.field("node_id").isin([int(x) for x in c.nodes])
            nodes = _local(ds, f"{path}/nodes/dataset={dataset}/level={level}/period={period}", ["n_sum", "n_min", "n_max", "n_cnt"], tile)
            if nodes is not None and nodes.num_rows:
                add(*(f(nodes[k]).as_py() for f, k in ((pc.sum, "n_sum"), (pc.min, "n_min"), (pc.max, "n_max"), (pc.sum, "n_cnt"))))
        for *_, values in _local_blocks(path, p, h, v, c.border):
            add(pc.sum(values).as_py(), pc.min(values).as_py(), pc.max(values).as_py(), len(values) - values.null_count)
    return {"n_sum": total if n else None, "n_min": low, "n_max": high, "n_cnt": n}


def _local(ds, folder: str, columns: list[str], where):
    from pyarrow import fs

    store, name = fs.FileSystem.from_uri(folder)
    if store.get_file_info(name).type == fs.FileType.NotFound:
        return None
    return ds.dataset(name, filesystem=store, format="parquet").to_table(columns=columns, filter=where)


def local_select(index: Index, path: str, dataset: str, rect: Rect, dates: DateRange) -> list[tuple]:
    """(day, h, v, x, y, value) on this machine alone."""
    import pyarrow.dataset as ds

    p, out = cover_of(index.tree, local_summary(path, dataset), dataset, rect, dates), []
    known: dict[tuple, list] = {}

    def days_of(level, period, h, v):
        if level == "day":
            return [period]
        if (level, period) not in known:
            got = _local(ds, f"{path}/catalog/dataset={dataset}/level={level}/period={period}", ["h", "v", "days"], None)
            known[level, period] = {(a, b): d for a, b, d in zip(*(got[k].to_pylist() for k in ("h", "v", "days")), strict=True)}
        return known[level, period][h, v]

    for (h, v), c in p.covers.items():
        for level, period, card, pos, values in _local_blocks(path, p, h, v, c.runs):
            x, y = (np.repeat(e, card).tolist() for e in index.tree.cells(pos))
            days = days_of(level, period, h, v) * len(pos)
            out += [(d, h, v, a, b, e) for d, a, b, e in zip(days, x, y, values.to_pylist(), strict=True) if e is not None]
    return out


def select_lonlat(index: Index, dataset: str, lat: tuple[float, float], lon: tuple[float, float], dates: DateRange, exact: bool = True) -> DataFrame:
    """(dataset, day, h, v, x, y, value, lat, lon) of a latitude-longitude box, which may go over the date line.

    The box's bounds on the grid are selected; exact tests each cell's own place as well, since such a box is no rectangle there.
    """
    out = None
    for rect in rect_to_grid(*lat, *lon, index.res):
        part = select(index, dataset, rect, dates)
        out = part if out is None else out.unionByName(part)
    a, b = cell_to_lonlat(*(F.col(c) for c in ("h", "v", "x", "y")), index.res)
    out = out.withColumn("lat", a).withColumn("lon", b)
    if not exact:
        return out
    inside = F.col("lon").between(*lon) if lon[0] <= lon[1] else (F.col("lon") >= lon[0]) | (F.col("lon") <= lon[1])
    return out.where(F.col("lat").between(*lat) & inside)


LOCAL_VALUES = 2_000_000


def answer(index: Index, path: str, dataset: str, rect: Rect, dates: DateRange, engine: str = "auto") -> dict[str, int | None]:
    """Aggregates by the `cluster` or on this machine (`local`); `auto` goes by what the cover would read."""
    if engine not in ("auto", "local", "cluster"):
        raise ValueError("engine must be auto, local or cluster")
    if engine == "auto":
        c = cover_of(index.tree, local_summary(path, dataset), dataset, rect, dates).cost()
        engine = "local" if c["partitions"] * (c["full_nodes"] + c["cells_scanned"]) <= LOCAL_VALUES else "cluster"
    if engine == "local":
        return local_aggregate(index, path, dataset, rect, dates)
    return aggregate(index, dataset, rect, dates).select("n_sum", "n_min", "n_max", "n_cnt").first().asDict()


def explain(index: Index, dataset: str, rect: Rect, dates: DateRange) -> dict[str, int]:
    """What a query will open and look at, before it runs."""
    return plan(index, dataset, rect, dates).cost()
