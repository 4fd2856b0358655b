"""Arrow functions and table functions for SQL users: tile_fill, tile_zorder, tile_nodes, quad_cover, png_encode."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tilecube.operators import images
from tilecube.operators.recover import fill_tile
from tilecube.plans import stock


def cell_of(res: int, capacity: int) -> Callable[[Column], Column]:
    """Struct (x, y) of positions, for resolutions too large for a broadcast lookup."""

    @F.pandas_udf("x int, y int")
    def f(pos: pd.Series) -> pd.DataFrame:
        x, y = stock.get(res, capacity).cells(pos.to_numpy())
        return pd.DataFrame({"x": x.astype(np.int32), "y": y.astype(np.int32)})

    return f


def _filled(v, r, excluded=None):
    out = fill_tile(np.array(v, float).reshape(r, r), None if excluded is None else np.array(excluded, bool).reshape(r, r)).ravel()
    return pa.array(out, from_pandas=True).to_pylist()


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def tile_fill(vals: pd.Series, res: pd.Series) -> pd.Series:
    return pd.Series([None if v is None else _filled(v, r) for v, r in zip(vals, res, strict=True)])


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def tile_fill_land(vals: pd.Series, res: pd.Series, excluded: pd.Series) -> pd.Series:
    """The same where an array of booleans tells the cells that neither give nor get."""
    return pd.Series([None if v is None else _filled(v, r, e) for v, r, e in zip(vals, res, excluded, strict=True)])


@F.pandas_udf(T.ArrayType(T.LongType()))
def tile_zorder(vals: pd.Series, res: pd.Series) -> pd.Series:
    def one(v, r):
        order = stock.get(int(r)).order
        return pa.array(v, pa.int64(), from_pandas=True).take(pa.array(order)).to_pylist()

    return pd.Series([None if v is None else one(v, r) for v, r in zip(vals, res, strict=True)])


@F.pandas_udf(T.BinaryType())
def png_encode(gray: pd.Series, width: pd.Series) -> pd.Series:
    """A grey image of row-major values 0..255; nulls are transparent."""

    def one(v, w):
        g = np.array([np.nan if e is None else e for e in v], float).reshape(-1, w)
        a = np.where(np.isnan(g), 0, 255)
        return images.png(np.dstack([np.nan_to_num(g)] * 3 + [a]).astype(np.uint8))

    return pd.Series([None if v is None else one(v, int(w)) for v, w in zip(gray, width, strict=True)])


class QuadCover:
    """kind: node (a whole node), run (positions of border cells)."""

    def eval(self, res: int, capacity: int, x0: int, y0: int, x1: int, y1: int):
        t = stock.get(res, capacity)
        c = t.cover(x0, y0, x1, y1)
        for n in c.nodes:
            k = int(t.at(n))
            yield "node", int(n), int(t.start[k]), int(t.end[k])
        for a, b in c.border:
            yield "run", None, int(a), int(b)


class TileNodes:
    def eval(self, vals: list, res: int, capacity: int):
        t = stock.get(res, capacity)
        v = pa.array(vals, pa.int64()).take(pa.array(t.order))
        got = t.totals(v.fill_null(0).to_numpy(zero_copy_only=False), v.is_valid().to_numpy(zero_copy_only=False))
        some = np.flatnonzero(got["n_cnt"])
        yield from zip(t.ids[some].tolist(), *(got[k][some].tolist() for k in ("n_sum", "n_min", "n_max", "n_cnt")), strict=True)


def register(spark: SparkSession) -> None:
    for f in (tile_fill, tile_fill_land, tile_zorder, png_encode):
        spark.udf.register(f.__name__, f)
    spark.udtf.register("quad_cover", F.udtf(QuadCover, returnType="kind string, node_id bigint, start bigint, end bigint"))
    spark.udtf.register("tile_nodes", F.udtf(TileNodes, returnType="node_id bigint, n_sum bigint, n_min bigint, n_max bigint, n_cnt bigint"))
