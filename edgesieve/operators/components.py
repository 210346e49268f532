"""Connected components by rounds of joins, for graphs that no single task can hold.

Each round sends every vertex's larger neighbours, then its smaller ones, to the
smallest vertex it sees. The edge set ends as stars around the smallest vertex
of each component, after a number of rounds that grows with the logarithm of the
longest path in practice. Minima are pre-aggregated, but the join that hands them
back sends a hub's edges to one task, which sorts and streams them: its time grows
with the largest degree, its memory does not.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgesieve.runtime import stage, unstage


def _round(edges: DataFrame) -> DataFrame:
    """One large-star and one small-star step on edges (src > dst)."""
    both = edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    low = both.groupBy("src").agg(F.min("dst").alias("__m")).select("src", F.least("src", "__m").alias("__m"))
    large = both.join(low, "src").where("dst > src").select(F.col("dst").alias("src"), F.col("__m").alias("dst")).distinct()
    least = large.groupBy("src").agg(F.min("dst").alias("__m"))
    small = large.join(least, "src")
    to_least = small.where("dst <> __m").select(F.col("dst").alias("src"), F.col("__m").alias("dst"))
    return to_least.unionByName(least.select("src", F.col("__m").alias("dst"))).distinct()


def _mark(edges: DataFrame) -> tuple:
    row = edges.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("src", "dst").cast("decimal(38,0)")).alias("h")).first()
    return row["n"], row["h"]


def star_components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(id, component) for each vertex of an edge: the smallest id its edges reach.

    ``edges`` has src and dst in any order; loops and repeated edges are allowed,
    rows with a null end are not edges. No edges give no rows.
    """
    state = edges.where("src <> dst").select(F.greatest("src", "dst").alias("src"), F.least("src", "dst").alias("dst")).distinct()
    state = stage(state, "stars")
    mark = _mark(state)
    for _ in range(most_rounds):
        if not mark[0]:
            break
        after = stage(_round(state), "stars")
        now = _mark(after)
        unstage(state)
        state = after
        if now == mark:
            break
        mark = now
    else:
        raise RuntimeError("components did not settle")
    roots = state.select(F.col("dst").alias("id"), F.col("dst").alias("component")).distinct()
    return state.select(F.col("src").alias("id"), F.col("dst").alias("component")).unionByName(roots)
