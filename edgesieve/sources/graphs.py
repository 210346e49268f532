"""Graphs built from the given tables, and generated ones with known answers.

Ids of different tables are told apart by a tag: id * 4 + tag (0 customer, 1
part, 2 supplier, 3 other).
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgesieve.hashing import edge_rank, mixed_sql
from edgesieve.model import canonical_edges
from edgesieve.runtime import map_batches, read_table, stage

CENTS = "CAST(ROUND(l_extendedprice * 100) AS BIGINT)"


def _lines(spark: SparkSession, d: str, *columns: str) -> DataFrame:
    return read_table(spark, d, "lineitem").select(*columns)


def part_supplier(spark: SparkSession, d: str) -> DataFrame:
    rows = _lines(spark, d, "l_partkey", "l_suppkey", "l_quantity")
    rows = rows.select((F.col("l_partkey") * 4 + 1).alias("src"), (F.col("l_suppkey") * 4 + 2).alias("dst"), F.round("l_quantity").cast("long").alias("w"))
    return canonical_edges(rows, "sum", w="w")


def customer_supplier(spark: SparkSession, d: str) -> DataFrame:
    orders = read_table(spark, d, "orders").select("o_orderkey", "o_custkey")
    rows = _lines(spark, d, "l_orderkey", "l_suppkey", "l_extendedprice").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return canonical_edges(rows.select((F.col("o_custkey") * 4).alias("src"), (F.col("l_suppkey") * 4 + 2).alias("dst"), F.expr(CENTS).alias("w")), "sum", w="w")


def customer_part(spark: SparkSession, d: str) -> DataFrame:
    orders = read_table(spark, d, "orders").select("o_orderkey", "o_custkey")
    rows = _lines(spark, d, "l_orderkey", "l_partkey", "l_quantity").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return canonical_edges(rows.select((F.col("o_custkey") * 4).alias("src"), (F.col("l_partkey") * 4 + 1).alias("dst"), F.round("l_quantity").cast("long").alias("w")), "sum", w="w")


def part_copurchase(spark: SparkSession, d: str) -> DataFrame:
    """Parts of one order; an order has a few lines, so the self-join is bounded by the table."""
    a = _lines(spark, d, "l_orderkey", "l_partkey")
    pairs = a.alias("a").join(a.alias("b"), F.expr("a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey"))
    return canonical_edges(pairs.select((F.col("a.l_partkey") * 4 + 1).alias("src"), (F.col("b.l_partkey") * 4 + 1).alias("dst")), "sum")


def supplier_coorder(spark: SparkSession, d: str) -> DataFrame:
    a = _lines(spark, d, "l_orderkey", "l_suppkey", "l_quantity")
    pairs = a.alias("a").join(a.alias("b"), F.expr("a.l_orderkey = b.l_orderkey AND a.l_suppkey < b.l_suppkey"))
    w = F.round(F.col("a.l_quantity") + F.col("b.l_quantity")).cast("long")
    return canonical_edges(pairs.select((F.col("a.l_suppkey") * 4 + 2).alias("src"), (F.col("b.l_suppkey") * 4 + 2).alias("dst"), w.alias("w")), "sum", w="w")


def nation_trade(spark: SparkSession, d: str) -> DataFrame:
    orders = read_table(spark, d, "orders").select("o_orderkey", "o_custkey")
    customer = read_table(spark, d, "customer").select("c_custkey", "c_nationkey")
    supplier = read_table(spark, d, "supplier").select("s_suppkey", "s_nationkey")
    rows = _lines(spark, d, "l_orderkey", "l_suppkey", "l_quantity").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    rows = rows.join(customer, F.col("o_custkey") == F.col("c_custkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
    rows = rows.select(F.col("c_nationkey").cast("long").alias("src"), F.col("s_nationkey").cast("long").alias("dst"), F.round("l_quantity").cast("long").alias("w"))
    return canonical_edges(rows, "sum", w="w")


def power_of_two(least: float) -> int:
    """The first power of two from ``least`` on: groups of so many values of a hash lie in groups of fewer."""
    return 1 << max(0, math.ceil(math.log2(max(least, 1))))


def _crossed(packed: DataFrame) -> DataFrame:
    """Each two rows of a stored table of groups, and each with itself, partition by partition: no shuffle."""
    low, high = (packed.select(*(F.col(c).alias(side + c) for c in packed.columns)) for side in ("low_", "high_"))
    return low.hint("shuffle_replicate_nl").join(high, F.col("low_mine") <= F.col("high_mine"))


def _meetings(spark: SparkSession, d: str, minutes: int, users: DataFrame | None = None) -> DataFrame:
    """(src, dst) of any two events of one type less than ``minutes`` apart, of the users given: a range join on time buckets."""
    width = minutes * 60
    e = read_table(spark, d, "events").select("user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    if users is not None:
        e = e.join(users.select(F.col("id").alias("user_id")), "user_id", "left_anti")
    left = e.withColumn("bucket", F.floor(F.col("us") / (width * 1_000_000)))
    right = left.withColumn("bucket", F.explode(F.array(F.col("bucket") - 1, F.col("bucket"), F.col("bucket") + 1)))
    near = left.alias("a").join(right.alias("b"), F.expr(f"a.event_type = b.event_type AND a.bucket = b.bucket AND a.user_id < b.user_id AND abs(a.us - b.us) < {width}000000"))
    return near.select(F.col("a.user_id").alias("src"), F.col("b.user_id").alias("dst"))


#: Users of a group whose events are one row, and meetings that a task holds at a time.
USERS, MEETINGS = 1_500, 1_000_000


def _pack_events(table: pa.Table) -> pa.Table:
    """The events of a group of users as one row: the kinds of event, and for each its users and times in order of time."""
    table = table.sort_by([("event_type", "ascending"), ("us", "ascending")])
    kinds = table["event_type"].to_pylist()
    heads = [k for k in range(len(kinds)) if not k or kinds[k] != kinds[k - 1]]
    row = {"mine": table["mine"][0].as_py(), "kinds": [kinds[k] for k in heads], "heads": heads, "users": np.asarray(table["user_id"]).tobytes(), "us": np.asarray(table["us"]).tobytes()}
    return pa.Table.from_pylist([row], pa.schema([("mine", pa.int32()), ("kinds", pa.list_(pa.string())), ("heads", pa.list_(pa.int64())), ("users", pa.binary()), ("us", pa.binary())]))


def _met(a: tuple, b: tuple, width: int) -> np.ndarray:
    """How often each user of a group has an event less than ``width`` apart from one of the same kind of each user of the other."""
    (names, kinds), (others, against) = a, b
    met = np.zeros(len(names) * len(others), dtype=np.int64)
    for kind in kinds.keys() & against.keys():
        (u, at), (v, times) = kinds[kind], against[kind]
        low, high = np.searchsorted(times, at - width, side="right"), np.searchsorted(times, at + width)
        upto = np.cumsum(high - low)
        start = 0
        while start < len(u):
            before = upto[start - 1] if start else 0
            end = max(start + 1, int(np.searchsorted(upto, before + MEETINGS, side="right")))
            each = (high - low)[start:end]
            right = np.arange(each.sum()) + np.repeat(low[start:end] - (upto[start:end] - each - before), each)
            met += np.bincount(np.repeat(u[start:end], each) * len(others) + v[right], minlength=len(met))
            start = end
    return met.reshape(len(names), len(others))


def _met_pairs(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[pa.RecordBatch]:
    """The edges of every two groups of users that stand in a row."""

    def group(one: dict, side: str) -> tuple[np.ndarray, dict]:
        names, u = np.unique(np.frombuffer(one[side + "users"], np.int64), return_inverse=True)
        us, heads = np.frombuffer(one[side + "us"], np.int64), [*one[side + "heads"], len(u)]
        return names, {kind: (u[x:y], us[x:y]) for kind, x, y in zip(one[side + "kinds"], heads, heads[1:], strict=False)}

    for batch in batches:
        for k in range(len(batch)):
            one = {c: batch.column(c)[k].as_py() for c in batch.schema.names}
            a, b = group(one, "low_"), group(one, "high_")
            met = _met(a, b, width)
            x, y = np.nonzero(np.triu(met, 1) if one["low_mine"] == one["high_mine"] else met)
            u, v = a[0][x], b[0][y]
            if len(u):
                yield pa.RecordBatch.from_arrays([pa.array(np.minimum(u, v)), pa.array(np.maximum(u, v)), pa.array(met[x, y])], names=["src", "dst", "w"])


def user_cooccurrence(spark: SparkSession, d: str, minutes: int = 10) -> DataFrame:
    """Users with events of one type less than ten minutes apart.

    Where meetings are many, groups of users meet in a task each and no meeting is
    shuffled: the events of a group are a row of a stored table, whose rows are
    crossed. Where they are few, events meet by a join.
    """
    width = minutes * 60 * 1_000_000
    e = read_table(spark, d, "events").select(F.col("user_id").cast("long").alias("user_id"), "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us")).dropna()
    users = e.agg(F.count_distinct("user_id").alias("n")).first()["n"]
    groups = power_of_two(users / USERS)
    near = e.groupBy("event_type", F.floor(F.col("us") / width).alias("bucket")).agg(F.count(F.lit(1)).alias("n")).agg(F.sum(F.col("n") * F.col("n")).alias("met"), F.sum("n").alias("events")).first()
    # each event is looked up in each group, or each meeting is a row of a join
    if not near["events"] or near["met"] < near["events"] * groups:
        return canonical_edges(_meetings(spark, d, minutes), "sum")
    mine = F.pmod(F.xxhash64("user_id"), F.lit(groups)).cast("int")
    packed = stage(e.withColumn("mine", mine).repartition(groups, "mine").groupBy("mine").applyInArrow(lambda t: _pack_events(t), "mine int, kinds array<string>, heads array<long>, users binary, us binary"), "events")
    return map_batches(_crossed(packed), lambda batches: _met_pairs(batches, width), "src long, dst long, w long")


def user_cooccurrence_part(spark: SparkSession, d: str, over: int, upto: int, without: DataFrame | None = None, minutes: int = 10) -> DataFrame:
    """The edges of :func:`user_cooccurrence` with a rank over ``over`` and up to ``upto`` and no end in ``without`` (id).

    A meeting is dropped by its edge's rank before it is shuffled, and an event of
    a user in ``without`` before it meets another.
    """
    rank = edge_rank(0)
    return canonical_edges(_meetings(spark, d, minutes, without).where((rank > over) & (rank <= upto)), "sum")


def vectors(spark: SparkSession, d: str) -> DataFrame:
    """(id, q): embeddings as coordinates times 10,000."""
    return read_table(spark, d, "embeddings").select(F.col("vec_id").alias("id"), F.transform("embedding", lambda x: F.round(x.cast("double") * 10_000).cast("long")).alias("q"))


#: Vectors of a group; the pairs of two groups are made in one go, so many rows of them at a time.
GROUP, TILE = 1_000, 64
PACKED = "mine int, ids binary, each binary, q binary, kind string"


def _pack(table: pa.Table) -> pa.Table:
    """The vectors of a group as one row: ids, lengths (-1 where the vector or a part of it is null), and a matrix of the narrowest whole numbers."""
    lists = table["q"].combine_chunks()
    lists = lists if isinstance(lists, pa.ListArray) else lists.chunk(0)
    each = np.asarray(lists.value_lengths().fill_null(0))
    q = np.zeros((len(each), max(1, int(each.max(initial=0)))), dtype=np.int64)
    values = lists.flatten()
    q[np.arange(q.shape[1])[None, :] < each[:, None]] = np.asarray(values.fill_null(0))
    gaps = np.zeros(len(each), dtype=bool)
    np.logical_or.at(gaps, np.repeat(np.arange(len(each)), each), np.asarray(values.is_null()))
    each = np.where(np.asarray(lists.is_valid()) & ~gaps, each, -1)
    kind = next(k for k in (np.int16, np.int32, np.int64) if np.iinfo(k).min <= q.min() and q.max() <= np.iinfo(k).max)
    row = {"mine": table["mine"][0].as_py(), "ids": np.asarray(table["id"]).astype(np.int64).tobytes(), "each": each.astype(np.int64).tobytes(), "q": q.astype(kind).tobytes(), "kind": np.dtype(kind).name}
    return pa.Table.from_pylist([row], pa.schema([("mine", pa.int32()), ("ids", pa.binary()), ("each", pa.binary()), ("q", pa.binary()), ("kind", pa.string())]))


def _unpack(ids: bytes, each: bytes, q: bytes, kind: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    ids = np.frombuffer(ids, np.int64)
    return ids, np.frombuffer(each, np.int64), np.frombuffer(q, kind).reshape(len(ids), -1).astype(np.int64)


def _distances(left: tuple, right: tuple, same: bool) -> Iterator[pa.RecordBatch]:
    """The pairs of the vectors of two groups (or of one) with their squared distances, in tiles of products of matrices."""
    (a, here, p), (b, there, q) = left, right
    wide = max(p.shape[1], q.shape[1])
    p, q = (np.pad(x, ((0, 0), (0, wide - x.shape[1]))) for x in (p, q))
    # a distance is null where a vector or a part of it is, or the lengths differ
    even = here[0] >= 0 and (here == here[0]).all() and (there == here[0]).all()
    if 4 * wide * max(int(np.abs(x).max()) for x in (p, q)) ** 2 < 1 << 53:
        p, q = p.astype(np.float64), q.astype(np.float64)  # every sum is a whole number that a double holds
    squares = (q * q).sum(axis=1)[None, :]
    for at in range(0, len(a), TILE):
        u, x = a[at : at + TILE][:, None], p[at : at + TILE]
        w = (x * x).sum(axis=1)[:, None] + squares
        w -= 2 * (x @ q.T)
        w = w.astype(np.int64, copy=False)
        known = None if even else (here[at : at + TILE][:, None] == there[None, :]) & (there >= 0)[None, :]
        if same:
            kept = u < b[None, :]
            columns = [np.broadcast_to(u, kept.shape)[kept], np.broadcast_to(b, kept.shape)[kept], w[kept]]
            known = None if even else known[kept]
        else:  # an id is in one group, so no two are equal
            columns = [np.minimum(u, b[None, :]).ravel(), np.maximum(u, b[None, :]).ravel(), w.ravel()]
            known = None if even else known.ravel()
        yield pa.RecordBatch.from_arrays([pa.array(columns[0]), pa.array(columns[1]), pa.array(columns[2], mask=None if even else ~known)], names=["src", "dst", "w"])


def _pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The pairs of every two groups that stand in a row.

    Tiles are rows of a group that the task has met before, against all of the
    other: so a fold that follows soon holds an edge of each new vertex.
    """
    met = set()
    for batch in batches:
        for k in range(len(batch)):
            one = {c: batch.column(c)[k].as_py() for c in batch.schema.names}
            sides = {one[side + "mine"]: _unpack(*(one[side + c] for c in ("ids", "each", "q", "kind"))) for side in ("low_", "high_")}
            first, last = sorted((one["low_mine"], one["high_mine"]), key=lambda g: g not in met)
            yield from _distances(sides[first], sides[last], first == last)
            met |= sides.keys()


def vector_pairs(spark: SparkSession, d: str) -> DataFrame:
    """All pairs of vectors by squared distance: a small table by design; ``forest.vector_forest`` needs no pairs.

    A group of vectors is packed into one row of a stored table, and the rows are
    crossed partition by partition: no vector is copied for the groups it meets.
    """
    v = vectors(spark, d).where("id IS NOT NULL")
    groups = max(1, -(-v.count() // GROUP))
    mine = F.pmod(F.xxhash64("id"), F.lit(groups)).cast("int")
    packed = stage(v.select("id", "q", mine.alias("mine")).repartition(groups, "mine").groupBy("mine").applyInArrow(lambda t: _pack(t), PACKED), "vectors")
    return map_batches(_crossed(packed), _pairs, "src long, dst long, w long")


def page_links(spark: SparkSession, d: str) -> DataFrame:
    """Pages (even ids) and the paths they link to (odd ids, by the path's hash)."""
    pages = read_table(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="(/[^"]*)"'), F.lit(1))).alias("path"))
    return canonical_edges(pages.select((F.col("page_id") * 2).alias("src"), (F.conv(F.substring(F.md5("path"), 1, 12), 16, 10).cast("long") * 2 + 1).alias("dst")), "sum")


def turn_chain(spark: SparkSession, d: str) -> DataFrame:
    c = read_table(spark, d, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("src"), "turn")
    follow = c.select((F.col("src") - 1).alias("before"), F.col("src").alias("dst"), "turn").where("turn > 0")
    return canonical_edges(c.join(follow, c["src"] == follow["before"]).select(c["src"], "dst"))


def region_nation(spark: SparkSession, d: str) -> DataFrame:
    n = read_table(spark, d, "nation")
    return canonical_edges(n.select((F.col("n_nationkey") + 100).alias("src"), F.col("n_regionkey").alias("dst")))


#: Words of a shingle that documents and benchmark items share.
SHINGLE = 5


def _shingles(df: DataFrame, key: str) -> DataFrame:
    """(key, s): the distinct runs of five words of each whole text, by hash."""
    words = F.filter(F.split(F.coalesce(F.col("text"), F.lit("")), r"[\x20\x09-\x0D]+"), lambda w: w != "")
    df = df.select(key, words.alias("words")).where(F.size("words") >= SHINGLE)
    runs = F.transform(F.sequence(F.lit(1), F.size("words") - (SHINGLE - 1)), lambda i: F.md5(F.array_join(F.slice("words", i, SHINGLE), " ").cast("binary")))
    return df.select(key, F.explode(F.array_distinct(runs)).alias("s"))


def document_benchmark(spark: SparkSession, d: str) -> DataFrame:
    """Documents (id * 4) and benchmark items (id * 4 + 1) by the five-word runs they share.

    A vertex cover of this graph is a set of documents and items whose removal
    leaves no overlap. Runs that no item has are dropped before the shuffle where
    the items' runs are few enough for Spark to broadcast.
    """
    items = _shingles(read_table(spark, d, "benchmark"), "item_id")
    docs = _shingles(read_table(spark, d, "documents").where("doc_id IS NOT NULL"), "doc_id")
    shared = docs.join(items, "s").select((F.col("doc_id") * 4).alias("src"), (F.col("item_id") * 4 + 1).alias("dst"))
    return canonical_edges(shared, "sum")


def random_edges(spark: SparkSession, n: int, m: int, seed: int = 0) -> DataFrame:
    h = lambda k: F.pmod(F.xxhash64(F.lit(seed * 3 + k), "id"), F.lit(n))
    return canonical_edges(spark.range(m).select(h(0).alias("src"), h(1).alias("dst"), (F.pmod(F.xxhash64(F.lit(seed * 3 + 2), "id"), F.lit(1000)) + 1).alias("w")), "min", w="w")


def path(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n - 1).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"), F.lit(1).cast("long").alias("w"))


def star(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(1, n).select(F.lit(0).cast("long").alias("src"), F.col("id").alias("dst"), F.lit(1).cast("long").alias("w"))


def cycle(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n).select(F.least("id", (F.col("id") + 1) % n).alias("src"), F.greatest("id", (F.col("id") + 1) % n).alias("dst"), F.lit(1).cast("long").alias("w"))


def clique(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n * n).select(F.floor(F.col("id") / n).alias("src"), (F.col("id") % n).alias("dst"), F.lit(1).cast("long").alias("w")).where("src < dst")


def planted_cut(spark: SparkSession, n: int, bridges: int, degree: int = 16, seed: int = 0) -> DataFrame:
    """Two random halves joined by a few edges: the cut is ``bridges`` when the halves are denser."""
    half = n // 2
    h = lambda k: F.expr(mixed_sql("id", half, seed * 5 + k))
    inner = spark.range(n * degree // 2).select((h(0) + (F.col("id") % 2) * half).alias("src"), (h(1) + (F.col("id") % 2) * half).alias("dst"))
    across = spark.range(bridges).select((F.col("id") % half).alias("src"), (F.col("id") % half + half).alias("dst"))
    return canonical_edges(inner).unionByName(canonical_edges(across))


def planted_cut_sql(n: int, bridges: int, degree: int = 16, seed: int = 0) -> str:
    half = n // 2
    a, b = (mixed_sql("id", half, seed * 5 + k) for k in (0, 1))
    inner = f"SELECT {a} + (id % 2) * {half} AS a, {b} + (id % 2) * {half} AS b FROM (SELECT unnest(range({n * degree // 2})) AS id)"
    return f"SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst, CAST(1 AS BIGINT) AS w FROM ({inner}) WHERE a <> b UNION ALL SELECT DISTINCT id % {half} AS src, id % {half} + {half} AS dst, CAST(1 AS BIGINT) AS w FROM (SELECT unnest(range({bridges})) AS id)"


def orders_in_halves(spark: SparkSession, d: str, bridges: int = 6, seed: int = 0) -> DataFrame:
    """The same of given tables: two halves of as many vertices as there are customers, an edge inside one for each order, and a bridge for each of the first nations."""
    half = read_table(spark, d, "customer").agg(F.expr("count(*) DIV 2").alias("half"))
    orders = read_table(spark, d, "orders").where("o_orderkey IS NOT NULL").select(F.col("o_orderkey").alias("id")).join(F.broadcast(half))
    h = lambda k: F.expr(f"{mixed_sql('id', 'half', seed * 5 + k)} + (id % 2) * half")
    nations = read_table(spark, d, "nation").where(F.col("n_nationkey") < bridges).select(F.col("n_nationkey").cast("long").alias("id")).join(F.broadcast(half))
    across = nations.select(F.expr("id % half").alias("src"), F.expr("id % half + half").alias("dst"))
    return canonical_edges(orders.select(h(0).alias("src"), h(1).alias("dst"))).unionByName(canonical_edges(across))


def orders_in_halves_sql(bridges: int = 6, seed: int = 0) -> str:
    half = "(SELECT count(*) // 2 AS half FROM customer)"
    a, b = (f"{mixed_sql('id', 'half', seed * 5 + k)} + (id % 2) * half" for k in (0, 1))
    inner = f"SELECT {a} AS a, {b} AS b FROM (SELECT o_orderkey AS id FROM orders), {half}"
    return f"SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst, CAST(1 AS BIGINT) AS w FROM ({inner}) WHERE a <> b UNION ALL SELECT DISTINCT n_nationkey % half AS src, n_nationkey % half + half AS dst, CAST(1 AS BIGINT) AS w FROM nation, {half} WHERE n_nationkey < {bridges}"


def tight(spark: SparkSession, top: int, size: int) -> DataFrame:
    """Weights that make the combined class matching lose nearly a factor of 8.

    Groups U and V of ``size`` vertices are completely joined at the low end of
    class ``top``, each vertex with a private partner at the class's high end; for every
    lower class a group stands against U and one against V in the same way. Weights are scaled by 2.
    """
    parts, name = [], 0

    def group() -> int:
        nonlocal name
        name += 1
        return name * (1 << 20)

    def complete(a: int, b: int, w: int) -> None:
        parts.append(spark.range(size * size).select((F.floor(F.col("id") / size) + a).alias("src"), (F.col("id") % size + b).alias("dst"), F.lit(w).alias("w")))

    def private(a: int, w: int) -> None:
        b = group()
        parts.append(spark.range(size).select((F.col("id") + a).alias("src"), (F.col("id") + b).alias("dst"), F.lit(w).alias("w")))

    u, v = group(), group()
    complete(u, v, (1 << top) + 1)
    for side in (u, v):
        private(side, 2 << top)
        for k in range(1, top):
            x = group()
            complete(side, x, (1 << k) + 1)
            private(x, 2 << k)
    parts.append(spark.createDataFrame([(0, 1, 2)], "src long, dst long, w int"))  # sets the unit
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return canonical_edges(out, "max", w="w")
