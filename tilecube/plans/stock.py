"""Stock trees: for a resolution, the Z-order of its cells and the quad tree over them, made once.

The tree holds no data: it is a function of resolution and capacity, and all tiles of a resolution share it. A node covers
the positions [start, end) of the Z-order. The root is node 1, node n's children are 4n to 4n + 3, empty quarters
are left out, and a node with more cells than the capacity is split.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property, lru_cache

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from tilecube.functions.zorder import bits_for, np_demorton, np_morton

CAPACITY = 100


@dataclass(frozen=True)
class Cover:
    """What a box takes of a tile: whole nodes, leaves at its border, runs of positions, nodes looked at."""

    nodes: np.ndarray
    leaves: np.ndarray
    leaf_cells: int
    border: np.ndarray  # runs (start, end) of the border leaves' cells inside the box
    runs: np.ndarray  # runs (start, end) of all cells inside the box
    visited: int


class StockTree:
    def __init__(self, res: int, capacity: int = CAPACITY):
        if res <= 0 or capacity < 1:
            raise ValueError("res and capacity must be positive")
        self.res, self.capacity, self.bits = res, capacity, bits_for(res)
        side = np.arange(res, dtype=np.int64)
        z = np_morton(side[None, :], side[:, None], self.bits).ravel()  # by row-major place
        self.order = np.argsort(z, kind="stable").astype(np.int32)  # row-major place at each position
        self.lookup = np.empty(res * res, np.int32)
        self.lookup[self.order] = np.arange(res * res, dtype=np.int32)
        self._build(z[self.order])

    def _build(self, codes: np.ndarray) -> None:
        """Level by level: the nodes of a depth are the distinct leading bit pairs of the sorted codes."""
        ids, starts, ends, levels, leaf = [], [], [], [], []
        open_ids = np.array([1], np.int64)
        open_start, open_end = np.array([0]), np.array([self.res**2])
        for depth in range(self.bits + 1):
            split = (open_end - open_start > self.capacity) & (depth < self.bits)
            ids.append(open_ids)
            starts.append(open_start)
            ends.append(open_end)
            levels.append(np.full(len(open_ids), depth))
            leaf.append(~split)
            if not split.any():
                break
            child = (open_ids[split, None] * 4 + np.arange(4)).ravel()
            shift = 2 * (self.bits - depth - 1)
            low = (child - 4 ** (depth + 1)) << shift
            a, b = np.searchsorted(codes, low), np.searchsorted(codes, low + (1 << shift))
            open_ids, open_start, open_end = child[b > a], a[b > a], b[b > a]
        cat = np.concatenate
        self.ids, self.start, self.end = (cat(x).astype(np.int32) for x in (ids, starts, ends))
        self.level, self.leaf = cat(levels).astype(np.int8), cat(leaf)

    def boxes(self, rows: np.ndarray) -> np.ndarray:
        """(x0, y0, x1, y1) of nodes, clipped to the tile; worked out from the numbers, not kept."""
        level = self.level[rows].astype(np.int64)
        x, y = np_demorton((self.ids[rows] - 4**level) << (2 * (self.bits - level)), self.bits)
        size = 1 << (self.bits - level)
        return np.column_stack([x, y, np.minimum(x + size, self.res), np.minimum(y + size, self.res)])

    @property
    def nbytes(self) -> int:
        return sum(a.nbytes for a in (self.lookup, self.ids, self.start, self.end, self.level, self.leaf))

    @property
    def depth(self) -> int:
        return int(self.level[-1])

    @cached_property
    def leaf_rows(self) -> np.ndarray:
        """Rows of the leaves in the order of their positions."""
        leaf = np.flatnonzero(self.leaf)
        return leaf[np.argsort(self.start[leaf], kind="stable")]

    @cached_property
    def upward(self) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """For each depth from the lowest: its inner nodes, all nodes of the next depth, and where each one's children begin there."""
        out = []
        for depth in range(self.depth - 1, -1, -1):
            inner, kids = np.flatnonzero((self.level == depth) & ~self.leaf), np.flatnonzero(self.level == depth + 1)
            out.append((inner, kids, np.flatnonzero(np.append(True, np.diff(self.ids[kids] >> 2) != 0))))
        return out

    def totals(self, z: np.ndarray, valid: np.ndarray) -> dict[str, np.ndarray]:
        """Sum, minimum, maximum, count and sum of squares of every node, from values in Z-order: leaves first, then depth by depth.

        A row is a tile; a single tile may be given without the outer axis.
        """
        n, low, high = len(self.ids), np.iinfo(np.int64).min, np.iinfo(np.int64).max
        zero = np.where(valid, z, 0)
        parts = {"n_sum": (np.add, zero), "n_min": (np.minimum, np.where(valid, z, high)), "n_max": (np.maximum, np.where(valid, z, low)), "n_cnt": (np.add, valid.astype(np.int64)), "n_sumsq": (np.add, zero.astype(float) ** 2)}
        out = {}
        for name, (f, values) in parts.items():
            got = np.zeros((*values.shape[:-1], n), values.dtype)
            got[..., self.leaf_rows] = f.reduceat(values, self.start[self.leaf_rows], axis=-1)
            for inner, kids, first in self.upward:
                got[..., inner] = f.reduceat(got[..., kids], first, axis=-1)
            out[name] = got
        return out

    def at(self, node: np.ndarray) -> np.ndarray:
        """Rows of nodes; ids are sorted within and across levels."""
        return np.searchsorted(self.ids, node)

    def cells(self, positions: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        place = self.order[positions]
        return place % self.res, place // self.res

    def cover(self, x0: int, y0: int, x1: int, y1: int) -> Cover:
        """Walks down from the root: whole nodes are taken, disjoint ones left, others opened."""
        x0, y0, x1, y1 = max(0, x0), max(0, y0), min(self.res, x1), min(self.res, y1)
        full, border, visited = [], [], 0
        row = np.array([0]) if x1 > x0 and y1 > y0 else np.array([], int)
        while len(row):
            visited += len(row)
            b = self.boxes(row)
            inside = (b[:, 0] >= x0) & (b[:, 1] >= y0) & (b[:, 2] <= x1) & (b[:, 3] <= y1)
            apart = (b[:, 0] >= x1) | (b[:, 1] >= y1) | (b[:, 2] <= x0) | (b[:, 3] <= y0)
            full.append(row[inside])
            rest = row[~inside & ~apart]
            border.append(rest[self.leaf[rest]])
            rest = rest[~self.leaf[rest]]
            child = (self.ids[rest].astype(np.int64)[:, None] * 4 + np.arange(4)).ravel()
            at = np.minimum(self.at(child), len(self.ids) - 1)
            row = at[self.ids[at] == child]
        full = np.concatenate(full) if full else np.array([], int)
        border = np.concatenate(border) if border else np.array([], int)
        pos = np.concatenate([np.arange(self.start[r], self.end[r]) for r in border]) if len(border) else np.array([], int)
        x, y = self.cells(pos)
        pos_in = pos[(x >= x0) & (x < x1) & (y >= y0) & (y < y1)]
        edge = joined(np.column_stack([pos_in, pos_in + 1]))
        whole = np.column_stack([self.start[full], self.end[full]])
        return Cover(self.ids[full], self.ids[border], len(pos), edge, joined(np.concatenate([whole, edge])), visited)

    def nodes_df(self, spark: SparkSession) -> DataFrame:
        import pandas as pd

        box = self.boxes(np.arange(len(self.ids))).astype(np.int32)
        data = pd.DataFrame({"res": np.int32(self.res), "node_id": self.ids.astype(np.int64), "level": self.level.astype(np.int32), "start": self.start.astype(np.int64), "end": self.end.astype(np.int64), **{c: box[:, i] for i, c in enumerate(("x0", "y0", "x1", "y1"))}, "is_leaf": self.leaf})
        return spark.createDataFrame(data, "res int, node_id bigint, level int, start bigint, end bigint, x0 int, y0 int, x1 int, y1 int, is_leaf boolean")

    def lookup_df(self, spark: SparkSession) -> DataFrame:
        """(x, y, z, pos) of all cells: for resolutions whose cells may be broadcast."""
        import pandas as pd

        pos = np.arange(self.res**2)
        x, y = self.cells(pos)
        return spark.createDataFrame(pd.DataFrame({"x": x.astype(np.int32), "y": y.astype(np.int32), "z": np_morton(x, y, self.bits), "pos": pos.astype(np.int64)}), "x int, y int, z bigint, pos bigint")


def joined(runs: np.ndarray) -> np.ndarray:
    """Sorted runs with touching ones put together."""
    runs = runs[np.argsort(runs[:, 0], kind="stable")].reshape(-1, 2).astype(np.int64)
    if not len(runs):
        return runs
    new = np.append(True, runs[1:, 0] != runs[:-1, 1])
    return np.column_stack([runs[new, 0], runs[np.append(np.flatnonzero(new)[1:] - 1, len(runs) - 1), 1]])


@lru_cache(maxsize=8)
def get(res: int, capacity: int = CAPACITY) -> StockTree:
    """The tree of a resolution, kept by each process: it is computed anew where needed and never shipped."""
    return StockTree(res, capacity)


def catalogue(resolutions=(1200, 2400, 4800), capacity: int = CAPACITY) -> dict[int, StockTree]:
    return {r: get(r, capacity) for r in resolutions}
