"""The index: values in Z-order blocks and node aggregates, in day, month and year layers.

`values` holds blocks of a tile's Z-order; a block of n positions with cardinality c has n * c values, those of a position side
by side in time order, and the coarser the layer the fewer positions a block has. `nodes` holds sum, minimum, maximum and count of the valid values under each node that has any. `catalog`
names a period's tiles with the days they have. Only the tree's numbers are stored: its shape is the
stock tree's. Node sums of periods add up node by node, so layers are built from finer layers, not from readings.

A tile's blocks and nodes are worked out in one task from its array: a permutation, and sums from the leaves to the root. Files hold a range of
(dataset, level, period, tile, position) of about a set number of rows, so no task has more than that, whatever a period holds.
"""

from __future__ import annotations

import datetime as dt
import math
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecube.model import ARRAYS, LEVELS, READINGS, TILE_KEY
from tilecube.plans import stock
from tilecube.plans.covers import period_end
from tilecube.session import written
from tilecube.sources.archive import pack, to_arrays, without_place

BLOCK_CELLS = 4096
#: By how much a layer's blocks have fewer positions than those of the layer below, as a position has more values there.
FINER = {"day": 1, "month": 4, "year": 16}
VALUES = "dataset string, level string, period date, h int, v int, res int, c int, block_id bigint, start bigint, end bigint, vals array<bigint>"
NODES = "dataset string, level string, period date, h int, v int, node_id bigint, n_sum bigint, n_min bigint, n_max bigint, n_cnt bigint, n_sumsq double"
CATALOG = "dataset string, level string, period date, period_end date, h int, v int, res int, c int, days array<date>, dirty boolean"


def cells_of(level: str, block_cells: int = BLOCK_CELLS) -> int:
    """Positions of a layer's blocks; a finer layer's are a multiple, so that blocks can be cut when layers are merged."""
    n = block_cells
    for lv in reversed(LEVELS[LEVELS.index(level) :]):
        want = max(1, n // FINER[lv])
        n = next(k for k in range(want, 0, -1) if n % k == 0)
    return n


@dataclass(frozen=True)
class Summary:
    """What the catalog says of a dataset: its tiles (648 at most) and periods (thousands)."""

    tiles: tuple[tuple[int, int], ...]
    periods: frozenset[tuple[str, dt.date]]


@dataclass
class Index:
    values: DataFrame
    nodes: DataFrame | None
    catalog: DataFrame
    res: int
    capacity: int
    block_cells: int
    path: str | None = None
    known: dict[str, Summary] = field(default_factory=dict, repr=False, compare=False)
    rest: DataFrame | None = None

    @property
    def spark(self) -> SparkSession:
        return self.values.sparkSession

    @property
    def tree(self) -> stock.StockTree:
        return stock.get(self.res, self.capacity)

    def cells_of(self, level: str) -> int:
        return cells_of(level, self.block_cells)

    def summary(self, dataset: str) -> Summary:
        """Asked of the catalog once; an index that was added to is loaded anew and asks again."""
        if dataset not in self.known:
            rows = self.catalog.where(F.col("dataset") == dataset)
            got = rows.agg(F.collect_set(F.struct("h", "v")).alias("tiles"), F.collect_set(F.struct("level", "period")).alias("periods")).first()
            self.known[dataset] = Summary(tuple(sorted((t["h"], t["v"]) for t in got["tiles"])), frozenset((p["level"], p["period"]) for p in got["periods"]))
        return self.known[dataset]


def period_of(level: str, day: Column) -> Column:
    return day.cast("date") if level == "day" else F.trunc(day, level).cast("date")


#: Cells of the tiles that are worked on at once: one large tile, or many small ones.
STEP_CELLS = 1 << 22


def _tiles(batches):
    """(rows of tiles with one resolution, the resolution, their values by tile, which are valid)."""
    for b in batches:
        res = b.column("res").to_numpy()
        cells = np.cumsum(res.astype(np.int64) ** 2)
        first = 0
        while first < b.num_rows:
            same = np.append(np.flatnonzero(res[first:] != res[first]), b.num_rows - first)[0]
            fits = np.searchsorted(cells[first:], (cells[first - 1] if first else 0) + STEP_CELLS, "right")
            part = b.slice(first, max(1, min(same, fits)))
            v = part.column("vals").flatten()
            shape = (part.num_rows, int(res[first]) ** 2)
            yield part, int(res[first]), v.fill_null(0).to_numpy(zero_copy_only=False).reshape(shape), v.is_valid().to_numpy(zero_copy_only=False).reshape(shape)
            first += part.num_rows


def _keys(tiles: pa.RecordBatch, row: np.ndarray) -> list[pa.Array]:
    """dataset, level, period, h, v of the tiles in the given rows."""
    dataset, day, h, v = (tiles.column(c).take(pa.array(row)) for c in TILE_KEY)
    return [dataset, pa.array(["day"] * len(row)), day, h, v]


def blocks_of(arrays: DataFrame, capacity: int, block_cells: int) -> DataFrame:
    """Array form to day-level blocks: each tile's values are put in Z-order by the stock tree's permutation."""
    size = cells_of("day", block_cells)

    def run(batches):
        for tiles, res, vals, valid in _tiles(batches):
            order = stock.get(res, capacity).order
            starts = np.arange(0, res * res, size, dtype=np.int64)
            row, start = (e.ravel() for e in np.meshgrid(np.arange(tiles.num_rows), starts, indexing="ij"))
            end = np.minimum(start + size, res * res)
            offsets = np.append(0, np.cumsum(end - start)).astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(offsets), pa.array(vals[:, order].ravel(), mask=~valid[:, order].ravel()))
            ints = [pa.array(np.full(len(row), e, np.int32)) for e in (res, 1)]
            yield pa.record_batch([*_keys(tiles, row), *ints, *map(pa.array, (start // size, start, end)), lists], [x.split()[0] for x in VALUES.split(", ")])

    return arrays.mapInArrow(run, VALUES)


def nodes_of(arrays: DataFrame, capacity: int, leaves_only: bool = False) -> DataFrame:
    """Array form to day-level aggregates of every node with a valid value; nothing is shuffled."""

    def run(batches):
        for tiles, res, vals, valid in _tiles(batches):
            tree = stock.get(res, capacity)
            got = tree.totals(vals[:, tree.order], valid[:, tree.order])
            row, node = np.nonzero((got["n_cnt"] > 0) & (tree.leaf | (not leaves_only)))
            cols = [pa.array(tree.ids[node].astype(np.int64)), *(pa.array(got[k][row, node]) for k in ("n_sum", "n_min", "n_max", "n_cnt", "n_sumsq"))]
            yield pa.record_batch([*_keys(tiles, row), *cols], [x.split()[0] for x in NODES.split(", ")])

    return arrays.mapInArrow(run, NODES)


def node_aggregates(readings: DataFrame, res: int, capacity: int, leaves_only: bool = False) -> DataFrame:
    """The same from readings: one shuffle brings a tile's cells together."""
    return nodes_of(to_arrays(readings, res), capacity, leaves_only)


def derive(nodes: DataFrame) -> DataFrame:
    """Adds avg, range, variance and standard deviation from the stored sums."""
    mean = F.col("n_sum") / F.col("n_cnt")
    var = F.greatest(F.lit(0.0), F.col("n_sumsq") / F.col("n_cnt") - mean * mean)
    return nodes.withColumn("avg", mean).withColumn("range", F.col("n_max") - F.col("n_min")).withColumn("var_pop", var).withColumn("stddev_pop", F.sqrt(var))


def catalog_of(tiles: DataFrame, res: int) -> DataFrame:
    """The day layer's catalog: a row for each tile and day of readings or arrays."""
    d = tiles.select(*TILE_KEY).distinct()
    return d.select("dataset", F.lit("day").alias("level"), F.col("day").alias("period"), F.col("day").alias("period_end"), "h", "v", F.lit(res).alias("res"), F.lit(1).alias("c"), F.array("day").alias("days"), F.lit(False).alias("dirty"))


def build_arrays(arrays: DataFrame, res: int, capacity: int = stock.CAPACITY, block_cells: int = BLOCK_CELLS, aggregates: bool = True) -> Index:
    """The day layer of tiles in array form, without any shuffle; without aggregates it takes no more room than the values."""
    nodes = nodes_of(arrays, capacity) if aggregates else None
    return Index(blocks_of(arrays, capacity, block_cells), nodes, catalog_of(arrays, res), res, capacity, block_cells)


def build_daily(readings: DataFrame, res: int, capacity: int = stock.CAPACITY, block_cells: int = BLOCK_CELLS, aggregates: bool = True) -> Index:
    """The day layer of readings: they are packed into arrays first."""
    return build_arrays(to_arrays(readings, res), res, capacity, block_cells, aggregates)


def merge_values(values: DataFrame, level: str, block_cells: int = BLOCK_CELLS) -> DataFrame:
    """Blocks of a coarser level: the records of each position, one input after the other in time order, in smaller blocks."""
    size = cells_of(level, block_cells)
    period = period_of(level, F.col("period"))
    part = F.explode(F.expr(f"sequence(start, end - 1, CAST({size} AS BIGINT))")).alias("from")
    cut = values.select("dataset", period.alias("to"), "period", "h", "v", "res", "c", "start", "end", "vals", part)
    upto = F.least("end", F.col("from") + size)
    piece = F.slice("vals", ((F.col("from") - F.col("start")) * F.col("c") + 1).cast("int"), ((upto - F.col("from")) * F.col("c")).cast("int"))
    cut = cut.select("dataset", "to", "period", "h", "v", "res", "c", F.col("from").alias("start"), upto.alias("end"), piece.alias("vals"))
    got = cut.groupBy("dataset", "to", "h", "v", "res", "start", "end").agg(F.array_sort(F.collect_list(F.struct("period", "c", "vals"))).alias("inputs"), F.sum("c").cast("int").alias("c"))
    n = (F.col("end") - F.col("start")).cast("int")
    record = lambda p: F.flatten(F.transform("inputs", lambda t: F.slice(t["vals"], p * t["c"] + 1, t["c"])))
    woven = F.flatten(F.transform(F.sequence(F.lit(0), n - 1), record))
    return got.select("dataset", F.lit(level).alias("level"), F.col("to").alias("period"), "h", "v", "res", "c", F.expr(f"start div {size}").alias("block_id"), "start", "end", woven.alias("vals"))


def merge_nodes(nodes: DataFrame, level: str) -> DataFrame:
    """Nodes with the same number, added up."""
    got = nodes.groupBy("dataset", period_of(level, F.col("period")).alias("to"), "h", "v", "node_id").agg(F.sum("n_sum").alias("n_sum"), F.min("n_min").alias("n_min"), F.max("n_max").alias("n_max"), F.sum("n_cnt").alias("n_cnt"), F.sum("n_sumsq").alias("n_sumsq"))
    return got.select("dataset", F.lit(level).alias("level"), F.col("to").alias("period"), "h", "v", "node_id", "n_sum", "n_min", "n_max", "n_cnt", "n_sumsq")


def merge_catalog(catalog: DataFrame, level: str) -> DataFrame:
    to = period_of(level, F.col("period"))
    end = F.last_day("to") if level == "month" else F.make_date(F.year("to"), F.lit(12), F.lit(31))
    got = catalog.groupBy("dataset", to.alias("to"), "h", "v", "res").agg(F.sum("c").cast("int").alias("c"), F.array_sort(F.flatten(F.collect_list("days"))).alias("days"))
    return got.select("dataset", F.lit(level).alias("level"), F.col("to").alias("period"), end.alias("period_end"), "h", "v", "res", "c", "days", F.lit(False).alias("dirty"))


def concluded(level: str, asof: dt.date) -> Column:
    """Whether the period that a row's finer period belongs to is over."""
    p = period_of(level, F.col("period"))
    end = F.last_day(p) if level == "month" else F.make_date(F.year(p), F.lit(12), F.lit(31))
    return end < F.lit(asof.isoformat()).cast("date")


def compact(index: Index, asof: dt.date, from_level: str, level: str) -> Index:
    """The layer `level` of all its concluded periods, made from the layer below."""
    pick = lambda df: df.where((F.col("level") == from_level) & concluded(level, asof))
    nodes = None if index.nodes is None else merge_nodes(pick(index.nodes), level)
    return Index(merge_values(pick(index.values), level, index.block_cells), nodes, merge_catalog(pick(index.catalog), level), index.res, index.capacity, index.block_cells)


def union(*parts: Index) -> Index:
    out = parts[0]
    for p in parts[1:]:
        nodes = None if out.nodes is None else out.nodes.unionByName(p.nodes)
        out = Index(out.values.unionByName(p.values), nodes, out.catalog.unionByName(p.catalog), out.res, out.capacity, out.block_cells)
    return out


PARTITIONS = ("dataset", "level", "period")
#: Values of a file of blocks and rows of a file of nodes: some 100 MB each before compression.
FILE_VALUES, FILE_NODES = 1 << 24, 1 << 21


def save(index: Index, path: str, by: tuple[str, ...] = PARTITIONS, file_values: int = FILE_VALUES, file_nodes: int = FILE_NODES) -> None:
    """Partitions by dataset, level and period, which a later write of the same period replaces; sorted for row-group pruning.

    Rows are dealt by ranges of period, tile and position into as many tasks as the catalog's tiles fill files, so a period is
    spread over tasks and a task has about a file. Where periods are small, by=("dataset", "level") keeps many in a file and leaves pruning to
    row groups; such a table is added to, level by level, and can't have single periods replaced.
    """
    part = ["dataset", "level", "period"]
    put(index.catalog.repartitionByRange(*part), f"{path}/catalog", [*part, "h", "v"], by)
    size = index.catalog.agg(F.sum(F.col("c").cast("long") * index.res**2).alias("values"), F.count("*").alias("tiles")).first()
    tasks = max(1, math.ceil((size["values"] or 0) / file_values))
    put(index.values.repartitionByRange(tasks, *part, "h", "v", "start"), f"{path}/values", [*part, "h", "v", "start"], by)
    if index.nodes is not None:
        tasks = max(1, math.ceil(size["tiles"] * len(index.tree.ids) / file_nodes))
        put(index.nodes.repartitionByRange(tasks, *part, "h", "v", "node_id"), f"{path}/nodes", [*part, "h", "v", "node_id"], by)


def put(df: DataFrame, path: str, order: list[str], by: tuple[str, ...]) -> None:
    df.sortWithinPartitions(*order).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(*by).parquet(path)


def load(spark: SparkSession, path: str, res: int, capacity: int, block_cells: int = BLOCK_CELLS, aggregates: bool = True) -> Index:
    read = lambda name, schema: spark.read.schema(schema).parquet(f"{path}/{name}")
    return Index(read("values", VALUES), read("nodes", NODES) if aggregates else None, read("catalog", CATALOG), res, capacity, block_cells, path)


def bulk_load(readings: DataFrame, path: str, asof: dt.date, res: int, capacity: int = stock.CAPACITY, block_cells: int = BLOCK_CELLS, levels=("month", "year"), by: tuple[str, ...] = PARTITIONS, rest: bool = False) -> Index:
    """All days, then the months that are over from their days, then the years that are over from their months.

    With `rest` the readings that blocks have no place for are kept as a table beside them, which no layer or sum takes in.
    """
    packed = written(pack(readings, res), "packed")
    ix = bulk_load_arrays(packed.drop("again"), path, asof, res, capacity, block_cells, levels, by)
    if not rest:
        return ix
    without_place(readings, packed, res).write.mode("overwrite").parquet(f"{path}/rest")
    return replace(ix, rest=ix.spark.read.schema(READINGS).parquet(f"{path}/rest"))


def bulk_load_arrays(arrays: DataFrame, path: str, asof: dt.date, res: int, capacity: int = stock.CAPACITY, block_cells: int = BLOCK_CELLS, levels=("month", "year"), by: tuple[str, ...] = PARTITIONS) -> Index:
    """The same from tiles in array form, such as an archive's."""
    spark = arrays.sparkSession
    save(build_arrays(arrays, res, capacity, block_cells), path, by)
    below = "day"
    for level in levels:
        save(compact(load(spark, path, res, capacity, block_cells), asof, below, level), path, by)
        below = level
    return load(spark, path, res, capacity, block_cells)


def append_day(readings: DataFrame, path: str, asof: dt.date, res: int, capacity: int, block_cells: int = BLOCK_CELLS) -> Index:
    """Adds days (or replaces them); months and years that are over and hold one of them are merged again."""
    spark = readings.sparkSession
    arrays = written(to_arrays(readings, res), "packed")
    days = [r[0] for r in arrays.select("day").distinct().collect()]  # the days of one append
    save(build_arrays(arrays, res, capacity, block_cells), path)
    rebuild(spark, path, days, asof, res, capacity, block_cells)
    return load(spark, path, res, capacity, block_cells)


def mark_dirty(catalog: DataFrame, late: DataFrame) -> DataFrame:
    """The catalog with `dirty` set for each period, on any level, of a tile for which late readings (dataset, day, h, v) are set aside."""
    each = late.select("dataset", "h", "v", F.explode(F.array(*(F.struct(F.lit(lv).alias("level"), period_of(lv, F.col("day")).alias("period")) for lv in LEVELS))).alias("p"))
    hit = each.select("dataset", "h", "v", "p.level", "p.period", F.lit(True).alias("hit")).distinct()
    return catalog.join(hit, ["dataset", "level", "period", "h", "v"], "left").withColumn("dirty", F.col("dirty") | F.coalesce("hit", F.lit(False))).select(*catalog.columns)


def rebuild(spark: SparkSession, path: str, days: list[dt.date], asof: dt.date, res: int, capacity: int, block_cells: int = BLOCK_CELLS) -> None:
    """Merges again what depends on the given days: an index is interleaved, so a late day can't be put in place."""
    below = "day"
    for level in ("month", "year"):
        starts = {d.replace(day=1) if level == "month" else d.replace(month=1, day=1) for d in days}
        due = [s for s in starts if period_end(level, s) < asof]
        if due:
            whole = load(spark, path, res, capacity, block_cells)
            inside = F.lit(False)
            for s in due:
                inside = inside | F.col("period").between(F.lit(s), F.lit(period_end(level, s)))
            part = Index(whole.values.where(inside), whole.nodes.where(inside), whole.catalog.where(inside), res, capacity, block_cells)
            save(compact(part, asof, below, level), path)
        below = level


def day_arrays(index: Index, dataset: str, d0: dt.date | None = None, d1: dt.date | None = None, tiles: list[tuple[int, int]] | None = None) -> DataFrame:
    """Tiles of all days, or of those from d0 to d1, in array form, put together from the day layer's blocks: what pictures are drawn from."""
    rows = index.values.where((F.col("dataset") == dataset) & (F.col("level") == "day"))
    if d0 is not None:
        rows = rows.where(F.col("period") >= F.lit(d0))
    if d1 is not None:
        rows = rows.where(F.col("period") <= F.lit(d1))
    if tiles is not None:
        spark = index.spark
        rows = rows.join(F.broadcast(spark.createDataFrame(sorted(set(tiles)), "h int, v int")), ["h", "v"], "left_semi")  # 648 rows at most
    whole = rows.groupBy("dataset", F.col("period").alias("day"), "h", "v", "res").agg(F.array_sort(F.collect_list(F.struct("start", "vals"))).alias("b"))
    joined = whole.select(*TILE_KEY, "res", F.flatten(F.transform("b", lambda e: e["vals"])).alias("vals"))
    capacity = index.capacity

    def run(batches):
        for b in batches:
            for i, res in enumerate(b.column("res").to_pylist()):
                vals = b.column("vals")[i].values.take(pa.array(stock.get(res, capacity).lookup))
                yield pa.record_batch([*(b.column(c).slice(i, 1) for c in (*TILE_KEY, "res")), pa.ListArray.from_arrays(pa.array([0, len(vals)], pa.int32()), vals)], [*TILE_KEY, "res", "vals"])

    return joined.mapInArrow(run, ARRAYS)


def tile_catalog(index: Index) -> DataFrame:
    """The tiles of the grid that have an index at all."""
    return index.catalog.select("dataset", "h", "v").distinct()


def periods(index: Index, dataset: str) -> frozenset[tuple[str, dt.date]]:
    """(level, period) of a dataset: thousands at most."""
    return index.summary(dataset).periods


assert LEVELS[-1] == "day"
