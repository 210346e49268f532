"""Hilbert curve indices in any number of dimensions, as columns and as numpy arrays.

Both forms walk the bits of the coordinates from the highest to the lowest and
carry the orientation of the current cell (an entry corner and a direction). One
table, indexed by direction and corner-relative digit, gives each step.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


@lru_cache(maxsize=None)
def step_tables(dims: int) -> tuple[list[int], list[int], list[int]]:
    """For (direction, digit xor entry): rank in the cell, change of entry, next direction."""
    full, size = (1 << dims) - 1, 1 << dims

    def rotate_left(x: int, by: int) -> int:
        by %= dims
        return ((x << by) | (x >> (dims - by))) & full

    rank_of_gray = {g ^ (g >> 1): g for g in range(size)}

    def trailing_ones(x: int) -> int:
        n = 0
        while x & 1:
            n, x = n + 1, x >> 1
        return n

    ranks, entries, directions = [], [], []
    for d in range(dims):
        for x in range(size):
            rank = rank_of_gray[rotate_left(x, dims - (d + 1) % dims)]
            even = 2 * ((rank - 1) // 2) if rank else 0
            turn = 0 if rank == 0 else trailing_ones(rank if rank % 2 else rank - 1) % dims
            ranks.append(rank)
            entries.append(rotate_left(even ^ (even >> 1), d + 1))
            directions.append((d + turn + 1) % dims)
    return ranks, entries, directions


def index_column(coords: list[Column], bits: int) -> Column:
    """Hilbert index of integer coordinates in [0, 2**bits) as a native column."""
    dims = len(coords)
    ranks, entries, directions = step_tables(dims)
    digits = []
    for level in reversed(range(bits)):
        digit = F.lit(0)
        for j, c in enumerate(coords):
            digit = digit.bitwiseOR(F.shiftleft(F.shiftright(c.cast("int"), level).bitwiseAND(F.lit(1)), j))
        digits.append(digit)
    table = [F.array(*[F.lit(v) for v in t]) for t in (ranks, entries, directions)]

    def step(s: Column, digit: Column) -> Column:
        at = s["d"] * F.lit(1 << dims) + s["e"].bitwiseXOR(digit)
        return F.struct(
            (F.shiftleft(s["h"], dims).bitwiseOR(F.get(table[0], at).cast("long"))).alias("h"),
            s["e"].bitwiseXOR(F.get(table[1], at)).alias("e"),
            F.get(table[2], at).alias("d"),
        )

    start = F.struct(F.lit(0).cast("long").alias("h"), F.lit(0).alias("e"), F.lit(0).alias("d"))
    return F.aggregate(F.array(*digits), start, step, lambda s: s["h"])


def index_array(coords: np.ndarray, bits: int) -> np.ndarray:
    """The same index for a (rows, dims) integer array."""
    rows, dims = coords.shape
    ranks, entries, directions = (np.array(t, dtype=np.int64) for t in step_tables(dims))
    h, e, d = (np.zeros(rows, dtype=np.int64) for _ in range(3))
    weights = (1 << np.arange(dims, dtype=np.int64))[None, :]
    for level in reversed(range(bits)):
        digit = (((coords.astype(np.int64) >> level) & 1) * weights).sum(axis=1)
        at = d * (1 << dims) + (e ^ digit)
        h = (h << dims) | ranks[at]
        e ^= entries[at]
        d = directions[at]
    return h
