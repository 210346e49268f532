"""Measures of graphs: degrees, volumes by degree, density and its growth."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from edgesieve.kernels import id_hash
from edgesieve.runtime import is_made, is_staged, map_batches, release, stage, unstage
from edgesieve.sources.graphs import power_of_two


def degrees(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("id"), "w").groupBy("id").agg(F.count(F.lit(1)).alias("degree"), F.sum("w").cast("long").alias("weight"))


def degree_volume(edges: DataFrame) -> DataFrame:
    """For each doubling of degree: vertices and their edge ends."""
    bucket = F.floor(F.log2(F.col("degree") + 0.5)).cast("int")
    return degrees(edges).groupBy(bucket.alias("bucket")).agg(F.count(F.lit(1)).alias("vertices"), F.sum("degree").alias("volume"))


def density_exponent(edges: DataFrame) -> DataFrame:
    n = edges.select(F.explode(F.array("src", "dst")).alias("id")).agg(F.count_distinct("id").alias("n"))
    return edges.agg(F.count(F.lit(1)).alias("m")).join(F.broadcast(n)).select("n", "m", F.round(F.log("m") / F.log("n") - 1, 6).alias("c"))


def snapshots(timed: DataFrame, unit: str = "month") -> DataFrame:
    """(period, n, m): vertices and edges present by the end of each period, from edges with ts."""
    first = timed.groupBy("src", "dst").agg(F.min("ts").alias("ts"))
    period = F.date_trunc(unit, F.col("ts")).cast("date")
    new_edges = first.groupBy(period.alias("period")).agg(F.count(F.lit(1)).alias("de"))
    born = timed.select(F.explode(F.array("src", "dst")).alias("id"), "ts").groupBy("id").agg(F.min("ts").alias("ts"))
    new_vertices = born.groupBy(F.date_trunc(unit, F.col("ts")).cast("date").alias("period")).agg(F.count(F.lit(1)).alias("dn"))
    # one row for each period
    up_to = Window.orderBy("period").rowsBetween(Window.unboundedPreceding, 0)
    both = new_edges.join(new_vertices, "period", "full").select("period", F.coalesce("de", F.lit(0)).alias("de"), F.coalesce("dn", F.lit(0)).alias("dn"))
    return both.select("period", F.sum("dn").over(up_to).alias("n"), F.sum("de").over(up_to).alias("m"))


def densification_fit(snaps: DataFrame) -> DataFrame:
    """The exponent of m against n over snapshots."""
    return snaps.where("n > 1 AND m > 0").agg(F.round(F.regr_slope(F.log("m"), F.log("n")), 6).alias("exponent"), F.count(F.lit(1)).alias("periods"))


#: Vertices of a block whose edges to another block are one matrix of bits.
BLOCK = 1_500


#: MB of bits that are on their way to blocks of three at a time.
SENT_MB = 256


def triangles(edges: DataFrame) -> DataFrame:
    """The number of triangles: by products of blocks of bits where the graph is dense, else by wedges.

    Edges that a function makes are counted and turned to bits where they are made;
    others, and those of a graph with few, are stored.
    """
    made = is_made(edges)
    held = edges if made or is_staged(edges) else stage(edges.select("src", "dst"), "triangles")
    row = (map_batches(edges, _ends, "id long, m long").agg(F.count_distinct("id").alias("n"), F.sum("m").alias("m")) if made else density_exponent(held)).first()
    if not row or not row["n"] or row["n"] * row["n"] > 64 * row["m"]:
        return wedge_triangles(stage(edges.select("src", "dst"), "triangles") if made else held)
    if not made:
        return block_triangles(held, -(-row["n"] // BLOCK))
    blocks = power_of_two(row["n"] / BLOCK)
    return closed_triangles(stage(map_batches(edges, lambda batches: _bits_of(batches, blocks), BITS), "bits"), blocks)


def _ends(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The vertices of a partition's edges, and in the first row their number."""
    names, m = np.zeros(0, dtype=np.int64), 0
    for batch in batches:
        names = np.union1d(names, np.concatenate([np.unique(np.asarray(batch.column(c))) for c in ("src", "dst")]))
        m += len(batch)
    if m:
        yield pa.RecordBatch.from_arrays([pa.array(names), pa.array([m, *[0] * (len(names) - 1)], pa.int64())], names=["id", "m"])


BITS = "a int, b int, rows array<long>, columns array<long>, bits binary"


def _bits_of(batches: Iterator[pa.RecordBatch], blocks: int) -> Iterator[pa.RecordBatch]:
    """The edges of each batch as matrices of bits, one for each two blocks that it has edges of."""
    for batch in batches:
        src, dst = np.asarray(batch.column("src")), np.asarray(batch.column("dst"))
        a, b = (id_hash(x) % blocks for x in (src, dst))
        low = (a < b) | ((a == b) & (src < dst))
        src, dst, a, b = np.where(low, src, dst), np.where(low, dst, src), np.where(low, a, b), np.where(low, b, a)
        both = a * blocks + b
        for pair in np.unique(both):
            of = both == pair
            yield from _bits(pa.table({"a": pa.array(a[of][:1], pa.int32()), "b": pa.array(b[of][:1], pa.int32())}), src[of], dst[of]).to_batches()


def _bits(table: pa.Table, src: np.ndarray, dst: np.ndarray) -> pa.Table:
    """The edges of one pair of blocks as the ends' names and a packed matrix of bits."""
    rows, u = np.unique(src, return_inverse=True)
    columns, v = np.unique(dst, return_inverse=True)
    matrix = np.zeros((len(rows), len(columns)), dtype=bool)
    matrix[u, v] = True
    return pa.table({"a": table["a"][:1], "b": table["b"][:1], "rows": pa.array([rows.tolist()], pa.list_(pa.int64())), "columns": pa.array([columns.tolist()], pa.list_(pa.int64())), "bits": pa.array([np.packbits(matrix, axis=1).tobytes()], pa.binary())})


def _closed(table: pa.Table) -> pa.Table:
    """Triangles with a vertex in each of three blocks: wedges by a product of two matrices, closed by the third."""
    pieces, held = {}, {}
    for r in table.to_pylist():
        rows, columns = np.array(r["rows"]), np.array(r["columns"])
        pieces.setdefault((r["a"], r["b"]), []).append((rows, columns, np.unpackbits(np.frombuffer(r["bits"], np.uint8).reshape(len(rows), -1), axis=1, count=len(columns))))
    for two, parts in pieces.items():
        rows, columns = (np.unique(np.concatenate([p[side] for p in parts])) for side in (0, 1))
        held[two] = rows, columns, np.zeros((len(rows), len(columns)), dtype=np.float32)
        for x, y, bits in parts:
            at = np.ix_(np.searchsorted(rows, x), np.searchsorted(columns, y))
            held[two][2][at] = np.maximum(held[two][2][at], bits)
    i, j, k = (table[c][0].as_py() for c in ("i", "j", "k"))
    n = 0
    if all(x in held for x in ((i, j), (j, k), (i, k))):
        (ra, ca, first), (rb, cb, then), (rc, cc, close) = held[i, j], held[j, k], held[i, k]
        _, x, y = np.intersect1d(ca, rb, return_indices=True)
        _, p, q = np.intersect1d(ra, rc, return_indices=True)
        _, s, t = np.intersect1d(cb, cc, return_indices=True)
        # counts of a block stay far below 2 ** 24, where float32 is exact
        wedges = first[np.ix_(p, x)] @ then[np.ix_(y, s)]
        n = int((wedges * close[np.ix_(q, t)]).sum(dtype=np.float64))
    return pa.table({"n": pa.array([n], pa.int64())})


def block_triangles(edges: DataFrame, blocks: int) -> DataFrame:
    """The vertices are dealt to blocks and ordered by block and id; each three blocks in order are one task.

    An edge is shuffled once, as two ids; the matrices of bits are sent to each
    three blocks they belong to, some at a time. The tasks are blocks ** 3 / 6.
    """
    block = lambda c: F.pmod(F.xxhash64(c), F.lit(blocks)).cast("int")
    a, b = block("src"), block("dst")
    low = (a < b) | ((a == b) & (F.col("src") < F.col("dst")))
    turned = edges.select(F.when(low, F.col("src")).otherwise(F.col("dst")).alias("src"), F.when(low, F.col("dst")).otherwise(F.col("src")).alias("dst"), F.least(a, b).alias("a"), F.greatest(a, b).alias("b"))
    bits = stage(turned.groupBy("a", "b").applyInArrow(lambda t: _bits(t, np.asarray(t["src"]), np.asarray(t["dst"])), BITS), "bits")
    return closed_triangles(bits, blocks)


def closed_triangles(bits: DataFrame, blocks: int) -> DataFrame:
    """The triangles of stored bits; threes of blocks are worked on so many at a time that ``SENT_MB`` are on their way."""
    spark = bits.sparkSession
    size = bits.agg(F.sum(F.length("bits") + 8 * (F.size("rows") + F.size("columns"))).alias("n")).first()["n"] or 0
    turns = min(blocks**3, max(1, math.ceil(size * blocks / (SENT_MB * 2**20))))
    each = F.sequence(F.lit(0), F.lit(blocks - 1))
    three = F.array_distinct(F.transform(each, lambda c: F.array_sort(F.array("a", "b", c))))
    n = 0
    for turn in range(turns):
        # a pair of blocks belongs to each three that has both; two of a kind only where it stands so
        now = F.filter(three, lambda t: F.pmod(F.xxhash64(t), F.lit(turns)) == turn)
        sent = bits.withColumn("t", F.explode(now)).select("*", F.col("t")[0].alias("i"), F.col("t")[1].alias("j"), F.col("t")[2].alias("k"))
        n += sent.drop("t").groupBy("i", "j", "k").applyInArrow(lambda t: _closed(t), "n long").agg(F.sum("n").alias("n")).first()["n"] or 0
        if turns > 1:
            release(spark)
    unstage(bits)
    return spark.createDataFrame([(n,)], "triangles long")


def wedge_triangles(edges: DataFrame) -> DataFrame:
    """Wedges stand at their end of smallest degree, so a hub makes few of them."""
    degree = edges.select(F.explode(F.array("src", "dst")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("degree"))
    both = edges.join(degree.toDF("src", "ds"), "src").join(degree.toDF("dst", "dd"), "dst")
    low = F.struct("ds", "src") < F.struct("dd", "dst")
    turned = both.select(F.when(low, F.col("src")).otherwise(F.col("dst")).alias("a"), F.when(low, F.col("dst")).otherwise(F.col("src")).alias("b"))
    wedge = turned.alias("x").join(turned.alias("y"), F.expr("x.a = y.a AND x.b < y.b")).select(F.col("x.b").alias("src"), F.col("y.b").alias("dst"))
    return wedge.join(edges.select("src", "dst"), ["src", "dst"]).agg(F.count(F.lit(1)).alias("triangles"))
