"""Z-order of integer cell coordinates, as Column expressions and as array functions.

x takes the even bits and y the odd ones. With B bits for each coordinate, the node at depth k over a cell has the number
4^k + (z >> 2(B - k)); its parent is that number shifted right by two.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def bits_for(res: int) -> int:
    return max(1, (res - 1).bit_length())


def _spread(c: Column, bits: int) -> Column:
    out = F.lit(0).cast("bigint")
    for b in range(bits):
        out = out.bitwiseOR(F.shiftleft(F.shiftright(c, b).bitwiseAND(F.lit(1)).cast("bigint"), 2 * b))
    return out


def morton(x: Column, y: Column, bits: int) -> Column:
    return _spread(x, bits).bitwiseOR(F.shiftleft(_spread(y, bits), 1))


def demorton(z: Column, bits: int) -> tuple[Column, Column]:
    def gather(c: Column) -> Column:
        out = F.lit(0).cast("bigint")
        for b in range(bits):
            out = out.bitwiseOR(F.shiftleft(F.shiftright(c, 2 * b).bitwiseAND(F.lit(1).cast("bigint")), b))
        return out.cast("int")

    return gather(z), gather(F.shiftright(z, 1))


def node_at(z: Column, depth: int, bits: int) -> Column:
    return F.lit(4**depth).cast("bigint") + F.shiftright(z, 2 * (bits - depth))


def parent(node: Column) -> Column:
    return F.shiftright(node, 2)


def level_of(node: Column) -> Column:
    """Depth of a node: half the position of its highest bit."""
    return ((F.length(F.bin(node)) - 1) / 2).cast("int")


def np_morton(x: np.ndarray, y: np.ndarray, bits: int) -> np.ndarray:
    z = np.zeros(np.broadcast(x, y).shape, np.int64)
    for b in range(bits):
        z |= ((x.astype(np.int64) >> b) & 1) << (2 * b) | ((y.astype(np.int64) >> b) & 1) << (2 * b + 1)
    return z


def np_demorton(z: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    x, y = np.zeros_like(z), np.zeros_like(z)
    for b in range(bits):
        x |= ((z >> (2 * b)) & 1) << b
        y |= ((z >> (2 * b + 1)) & 1) << b
    return x, y
