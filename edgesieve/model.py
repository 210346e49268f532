"""Edge and vertex tables: simple undirected graphs with src < dst."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: What becomes of parallel edges: the lightest for forests, the heaviest for matchings, the sum for cuts.
COLLAPSE = {"min": F.min, "max": F.max, "sum": F.sum, "count": F.count}


def canonical_edges(df: DataFrame, collapse: str = "distinct", src: str = "src", dst: str = "dst", w: str | None = None) -> DataFrame:
    """Edges with src < dst, without loops, nulls and repeats; w is 1 where no weight is given."""
    ends = [F.least(F.col(src), F.col(dst)).cast("long").alias("src"), F.greatest(F.col(src), F.col(dst)).cast("long").alias("dst")]
    edges = df.where(F.col(src).isNotNull() & F.col(dst).isNotNull() & (F.col(src) != F.col(dst)))
    if collapse == "distinct":
        return edges.select(*ends).distinct().withColumn("w", F.lit(1).cast("long"))
    weight = F.col(w).cast("long") if w else F.lit(1).cast("long")
    return edges.select(*ends, weight.alias("w")).groupBy("src", "dst").agg(COLLAPSE[collapse]("w").cast("long").alias("w"))


def vertices_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
