"""Edge lists from files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgesieve.model import canonical_edges


def read_edges(spark: SparkSession, path: str, kind: str = "parquet", collapse: str = "distinct", w: str | None = None) -> DataFrame:
    """Canonical edges from Parquet, JSON or CSV with src and dst, or from text lines of ``src dst [w]``."""
    if kind == "text":
        parts = F.split(F.trim("value"), r"\s+")
        lines = spark.read.text(path).where(~F.col("value").startswith("#") & (F.trim("value") != ""))
        rows = lines.select(F.get(parts, F.lit(0)).try_cast("long").alias("src"), F.get(parts, F.lit(1)).try_cast("long").alias("dst"), F.coalesce(F.get(parts, F.lit(2)).try_cast("long"), F.lit(1)).alias("w"))
    elif kind == "csv":
        rows = spark.read.csv(path, header=True, inferSchema=True)
    else:
        rows = getattr(spark.read, kind)(path)
    return canonical_edges(rows, collapse, w=w)


def write_edges(edges: DataFrame, path: str, by: str | None = None) -> None:
    """Parquet files, in a folder for each value of ``by`` where given; an existing path is an error."""
    writer = edges.write.mode("errorifexists")
    (writer.partitionBy(by) if by else writer).parquet(path)


def save_bucketed(edges: DataFrame, table: str, buckets: int, by: str = "src") -> DataFrame:
    """A table whose files are dealt and sorted by an end, so that joins on it need no exchange of the edges."""
    edges.write.mode("errorifexists").bucketBy(buckets, by).sortBy(by).saveAsTable(table)
    return edges.sparkSession.table(table)


def run_only(df: DataFrame) -> None:
    """Compute all rows and keep none, for timing."""
    df.write.format("noop").mode("overwrite").save()
