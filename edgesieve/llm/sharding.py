"""Shards along a Hilbert curve over several metadata dimensions.

Each dimension is quantised by mass over all rows (numbers by approximate
quantiles, strings by the mass of hashed bins), the cells are ordered along the
curve, and the order is cut into runs whose row counts differ by one at most.
Files written in this order have narrow ranges in every dimension at once.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from edgesieve.llm.hilbert import index_column
from edgesieve.runtime import stage

#: Hashed bins of a string dimension; bounds what its statistics can hold.
STRING_BINS = 1024


def _cell_of(value: Column, cuts: list[float]) -> Column:
    """How many cut points aren't above the value."""
    return F.size(F.filter(F.array(*[F.lit(float(c)) for c in cuts]), lambda c: c <= value)) if cuts else F.lit(0)


def _quantise(docs: DataFrame, dims: list[str], bits: int) -> list[Column]:
    """Coordinates in [0, 2**bits) for each dimension, from one pass over narrow columns.

    Nulls share the lowest cell. The statistics that reach the driver are
    2**bits - 1 cut points or STRING_BINS counts a dimension, whatever the input.
    """
    cells = 1 << bits
    kinds = dict(docs.dtypes)
    fractions = F.array(*[F.lit(i / cells) for i in range(1, cells)])
    numbers = [d for d in dims if kinds[d] != "string"]
    strings = [d for d in dims if kinds[d] == "string"]
    coords: dict[str, Column] = {}
    if numbers:
        row = docs.agg(*[F.percentile_approx(F.col(d).cast("double"), fractions, F.lit(4096)).alias(f"q{i}") for i, d in enumerate(numbers)]).first()
        for i, d in enumerate(numbers):
            cuts = row[f"q{i}"] or []
            value = F.col(d).cast("double")
            coords[d] = F.coalesce(F.when(value.isNotNull(), _cell_of(value, cuts)), F.lit(0))
    for d in strings:
        place = F.pmod(F.xxhash64(F.coalesce(F.col(d), F.lit(""))), F.lit(STRING_BINS)).cast("int")
        counts = {r["b"]: r["n"] for r in docs.groupBy(place.alias("b")).count().withColumnRenamed("count", "n").collect()}
        total, seen, to = sum(counts.values()) or 1, 0, []
        for b in range(STRING_BINS):
            to.append(seen * cells // total)
            seen += counts.get(b, 0)
        coords[d] = F.get(F.array(*[F.lit(v) for v in to]), place)
    return [coords[d] for d in dims]


def curve_order(docs: DataFrame, dims: list[str], bits: int = 5) -> Column:
    """The Hilbert index of a row's quantised metadata, as a column of ``docs``."""
    return index_column(_quantise(docs, dims, bits), bits)


def hilbert_shards(docs: DataFrame, shards: int, dims: list[str] | None = None, bits: int = 5) -> DataFrame:
    """Shard and slot of each row: runs of the curve with row counts at most one apart.

    Returns doc_id, size, text_crc32, curve, shard, slot; the text is read once
    for its size and checksum and never shuffled. Ties on the curve are ordered
    by checksum and doc_id, so a cell or a group of copies that holds a third of
    the rows is cut like any other run. Null ids and texts are ordinary values
    (checksum 0, size 8); repeated rows get slots of their own; no rows give no rows.
    """
    dims = dims or ["source", "lang", "n_chars", "doc_id"]
    text = F.coalesce(F.col("text"), F.lit(""))
    narrow = docs.select(
        "doc_id",
        (F.octet_length(text).cast("long") + 8).alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
        curve_order(docs, dims, bits).alias("curve"),
    )
    keys = ["curve", "text_crc32", "doc_id"]
    ordered = narrow.repartitionByRange(*keys).sortWithinPartitions(*keys)
    placed = stage(ordered.withColumn("__at", F.monotonically_increasing_id()), "curve")
    run, row = F.shiftright("__at", 33), F.col("__at").bitwiseAND(F.lit((1 << 33) - 1))
    runs = placed.groupBy(run.alias("__run")).agg(F.count(F.lit(1)).alias("__n"))
    up_to = Window.orderBy("__run").rowsBetween(Window.unboundedPreceding, -1)
    runs = runs.select("__run", F.coalesce(F.sum("__n").over(up_to), F.lit(0)).alias("__before"), F.sum("__n").over(Window.partitionBy(F.lit(0))).alias("__all"))
    # one row for each range partition: its size is bounded by their number
    joined = placed.withColumn("__run", run).join(F.broadcast(runs), "__run")
    position = F.col("__before") + row
    shard = F.expr(f"CAST(__position * {shards} DIV __all AS INT)")
    first = F.expr(f"(shard * __all + {shards - 1}) DIV {shards}")
    return (
        joined.withColumn("__position", position)
        .withColumn("shard", shard)
        .withColumn("slot", F.col("__position") - first)
        .select("doc_id", "size", "text_crc32", "curve", "shard", "slot")
    )


def write_shards(docs: DataFrame, path: str, dims: list[str] | None = None, bits: int = 5) -> None:
    """Write whole rows as files in curve order, one run of the curve a file."""
    dims = dims or ["source", "lang", "n_chars", "doc_id"]
    keyed = docs.withColumn("__curve", curve_order(docs, dims, bits)).withColumn("__tie", F.xxhash64("doc_id"))
    keyed.repartitionByRange("__curve", "__tie").sortWithinPartitions("__curve", "__tie").drop("__curve", "__tie").write.parquet(path)
