"""Content hashes as SQL text that Spark and DuckDB evaluate alike.

Values are taken modulo a prime below 2**31, so every product fits in a BIGINT.
"""

from __future__ import annotations

import random

from pyspark.sql import Column
from pyspark.sql import functions as F

PRIME = 2_147_483_647
RANK_LIMIT = PRIME * (PRIME + 1)


def _constants(seed: int, n: int) -> list[int]:
    draw = random.Random(seed * 7919 + 17)
    return [draw.randrange(1, PRIME) for _ in range(n)]


def universal_sql(value: str, buckets: int, seed: int = 0) -> str:
    """A pairwise hash of an integer into ``buckets``."""
    a, b = _constants(seed, 2)
    return f"((({a} * ({value} % {PRIME}) + {b}) % {PRIME}) % {buckets})"


def universal(value: str, buckets: int, seed: int = 0) -> Column:
    return F.expr(universal_sql(value, buckets, seed)).cast("int")


def _half(src: str, dst: str, seed: int) -> str:
    a, b, c, d, e, f = _constants(seed, 6)
    z = f"((({a} * ({src} % {PRIME}) + {b}) % {PRIME} + ({c} * ({dst} % {PRIME}) + {d}) % {PRIME}) % {PRIME})"
    return f"((({z} * {z}) % {PRIME} * {e} + {f} * ({z} % {PRIME})) % {PRIME})"


def mixed_sql(value: str, buckets: int, seed: int = 0) -> str:
    """A hash of an integer into ``buckets`` that is no straight line in it."""
    return f"({_half(value, value, seed)} % {PRIME} % {buckets})"


def rank_sql(src: str = "src", dst: str = "dst", seed: int = 0) -> str:
    """A number in [0, RANK_LIMIT) for an edge, from its ends alone."""
    return f"({_half(src, dst, seed * 2 + 1)} * {PRIME + 1} + {_half(src, dst, seed * 2 + 2)})"


def edge_rank(seed: int = 0, src: str = "src", dst: str = "dst") -> Column:
    return F.expr(rank_sql(src, dst, seed))
