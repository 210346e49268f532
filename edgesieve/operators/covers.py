"""Vertex covers and edge covers from maximal matchings."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgesieve.budget import Budget
from edgesieve.hashing import edge_rank
from edgesieve.operators.matching import ends_of, maximal_matching
from edgesieve.runtime import stage


def vertex_cover(edges: DataFrame, budget: Budget | None = None, seed: int = 0) -> DataFrame:
    """(id): the ends of a maximal matching, at most twice the smallest cover."""
    return ends_of(maximal_matching(edges, budget, seed=seed))


def edge_cover(edges: DataFrame, budget: Budget | None = None, seed: int = 0) -> DataFrame:
    """(src, dst, origin): the matching, and for every other vertex with an edge its edge of smallest rank.

    Vertices without edges can't be covered and are left out; free vertices are
    never adjacent, so no edge is added twice.
    """
    matching = stage(maximal_matching(edges, budget, seed=seed).select("src", "dst"), "matching")
    rank = edge_rank(seed)
    at = edges.select("src", "dst", rank.alias("rank"), F.explode(F.array("src", "dst")).alias("id"))
    free = at.join(ends_of(matching), "id", "left_anti")
    patch = free.groupBy("id").agg(F.min_by(F.struct("src", "dst"), F.struct("rank", "src", "dst")).alias("e")).select("e.src", "e.dst")
    return matching.withColumn("origin", F.lit("matched")).unionByName(patch.withColumn("origin", F.lit("patched")))
