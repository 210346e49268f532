"""Certificates: one row each, recomputed from the edges; every count of faults is 0 for a right answer.

Beside the faults stand the graph's own numbers, so that another engine can hold
the whole row against the base tables.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgesieve.operators.matching import drop_conflicts, ends_of


def _count(df: DataFrame, name: str) -> DataFrame:
    return df.agg(F.count(F.lit(1)).alias(name))


def _one_row(*facts: DataFrame) -> DataFrame:
    """One-row tables side by side."""
    out = facts[0]
    for f in facts[1:]:
        out = out.join(F.broadcast(f))
    return out


def matching(edges: DataFrame, found: DataFrame) -> DataFrame:
    """(m, n, used_twice, free_edges, foreign_edges): edges, their vertices, and what a maximal matching has none of."""
    used = ends_of(found).groupBy("id").agg(F.count(F.lit(1)).alias("n"))
    twice = used.agg(F.coalesce(F.sum((F.col("n") > 1).cast("long")), F.lit(0)).cast("long").alias("used_twice"))
    free = _count(drop_conflicts(edges, used.select("id")), "free_edges")
    foreign = _count(found.join(edges, ["src", "dst"], "left_anti"), "foreign_edges")
    return _one_row(_count(edges, "m"), ends_of(edges).agg(F.count_distinct("id").alias("n")), twice, free, foreign)


def vertex_cover(edges: DataFrame, cover: DataFrame) -> DataFrame:
    return _one_row(_count(edges, "m"), _count(cover, "cover_size"), _count(drop_conflicts(edges, cover), "untouched_edges"))


def edge_cover(edges: DataFrame, cover: DataFrame) -> DataFrame:
    covered = cover.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    return _one_row(_count(cover, "cover_edges"), ends_of(edges).agg(F.count_distinct("id").alias("n")), _count(ends_of(edges).distinct().join(covered, "id", "left_anti"), "uncovered_vertices"))


def forest(edges: DataFrame, found: DataFrame) -> DataFrame:
    """(forest_edges, n, components, cycle_edges, split_vertices): a forest has n - components edges and the graph's components."""
    from edgesieve.operators.components import star_components

    ours, theirs = star_components(found), star_components(edges)
    facts = ours.agg((F.count(F.lit(1)) - F.count_distinct("component")).alias("tree_edges"))
    shape = theirs.agg(F.count(F.lit(1)).alias("n"), F.count_distinct("component").alias("components"))
    split = _count(theirs.join(ours.withColumnRenamed("component", "own"), "id", "left").where("own IS NULL OR own <> component"), "split_vertices")
    return _one_row(_count(found, "forest_edges"), shape, facts, split).withColumn("cycle_edges", F.col("forest_edges") - F.col("tree_edges")).drop("tree_edges")


def cut_value(edges: DataFrame, side: DataFrame) -> DataFrame:
    """The weight that crosses between ``side`` (id) and the rest."""
    mark = side.select("id", F.lit(1).alias("s"))
    out = edges
    for end, name in (("src", "a"), ("dst", "b")):
        out = out.join(mark.select(F.col("id").alias(end), F.col("s").alias(name)), end, "left")
    return out.where("coalesce(a, 0) <> coalesce(b, 0)").agg(F.coalesce(F.sum("w"), F.lit(0)).cast("long").alias("value"))
