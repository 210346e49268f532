"""Global minimum cut: contract many randomly labelled copies to a small size, then cut each exactly.

Every step is keyed by the copy and, where a copy's edges exceed the budget, by a
part of it, so no task holds more than the budget's edges. Sides of cuts are rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from contextlib import nullcontext
from itertools import chain, groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from edgesieve.budget import Budget, CutParams, density
from edgesieve.hashing import edge_rank
from edgesieve.kernels import hash_step, exact_min_cut, local_forest
from edgesieve.ledger import Ledger
from edgesieve.runtime import arrow_batches, is_made, map_batches, stage, unstage

#: Ranges of labels that are counted to find the label of a given place.
RANGES = 64


def edge_label(w: Column, seed: int, copy: Column) -> Column:
    """The smallest of w uniform labels in law, by a monotone of it: an exponential of rate w."""
    u = (F.pmod(F.xxhash64(F.lit(seed), copy, "src", "dst"), F.lit(1 << 52)) + 0.5) / float(1 << 52)
    return -F.log(u) / w


def copies_of(edges: DataFrame, copies: int) -> DataFrame:
    return edges.select(F.explode(F.sequence(F.lit(0), F.lit(copies - 1))).alias("copy"), "src", "dst", "w")


def label_copies(edges: DataFrame, copies: int, seed: int = 0) -> DataFrame:
    """One row for each edge and copy; labels are hashes, so they are recomputed and never stored."""
    return copies_of(edges, copies).withColumn("label", edge_label(F.col("w"), seed, F.col("copy")))


def _label_forest(table: pa.Table) -> pa.Table:
    table = table.take(pa.array(np.lexsort((np.asarray(table["dst"]), np.asarray(table["src"]), np.asarray(table["label"])))))
    return table.take(pa.array(local_forest(np.asarray(table["src"]), np.asarray(table["dst"]))[0]))


def _largest(df: DataFrame) -> tuple[int, int]:
    """The most rows of a copy, and the number of copies."""
    row = df.groupBy("copy").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n").alias("n"), F.count(F.lit(1)).alias("copies")).first()
    return row["n"] or 0, row["copies"]


def _as_one(df: DataFrame, copies: int) -> DataFrame:
    """The copies as one graph of disjoint parts, whose vertices are id * copies + copy."""
    end = lambda c: (F.col(c) * copies + F.col("copy")).alias(c)
    return df.select(end("src"), end("dst"), *(c for c in df.columns if c not in ("copy", "src", "dst")))


def sparsify(labelled: DataFrame, budget: Budget, ledger: Ledger | None = None) -> tuple[DataFrame, bool]:
    """(edges, fits): forests of parts of each copy, over and over, until a copy's edges fit one task.

    For every threshold the edges left connect what all edges up to it connect.
    ``fits`` is False where forests alone exceed the budget.
    """
    columns = ("copy", "src", "dst", "label")
    state = stage(labelled.select(*columns), "labelled")
    live, copies = _largest(state)
    for turn in range(budget.max_passes):
        if live <= budget.eta:
            return state, True
        parts = budget.parts(live)
        dealt = state.withColumn("__part", edge_rank(turn + 23) % parts)
        most = dealt.groupBy("copy", "__part").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0]
        after = stage(dealt.groupBy("copy", "__part").applyInArrow(lambda t: _label_forest(t), dealt.schema).drop("__part"), "label-forests")
        left = _largest(after)[0]
        if ledger is not None:
            ledger.add(turn, "label forests", rounds=1, edges_in=live * copies, edges_out=left * copies, parts=parts * copies, max_part_edges=most)
        unstage(state)
        state, before, live = after, live, left
        if live > 0.9 * before:
            break
    return state, live <= budget.eta


def label_forest(labelled: DataFrame, budget: Budget | None = None, ledger: Ledger | None = None) -> DataFrame:
    """(copy, src, dst, label) of the forest of each copy under its labels."""
    budget = budget or Budget()
    sparse, fits = sparsify(labelled, budget, ledger)
    if fits:
        out = sparse.groupBy("copy").applyInArrow(lambda t: _label_forest(t), sparse.schema)
    else:
        from edgesieve.operators.baselines import boruvka_forest

        copies = (sparse.agg(F.max("copy")).first()[0] or 0) + 1
        found = boruvka_forest(_as_one(sparse, copies).withColumnRenamed("label", "w"))
        out = found.select(F.pmod("src", F.lit(copies)).cast("int").alias("copy"), F.expr(f"src DIV {copies}").alias("src"), F.expr(f"dst DIV {copies}").alias("dst"), F.col("w").alias("label"))
    out = stage(out, "label-forest")
    unstage(sparse)
    return out


def label_array(src: np.ndarray, dst: np.ndarray, w: np.ndarray, seed: int, copy: int) -> np.ndarray:
    """The labels of :func:`edge_label` for the edges of one copy."""
    h = np.array([42], dtype=np.uint64)
    for value in (seed, copy):
        h = hash_step(h, np.array([value], dtype=np.uint64), False)
    for value in (src, dst):
        h = hash_step(h, value.astype(np.int64).view(np.uint64), True)
    return -np.log(((h & np.uint64((1 << 52) - 1)).astype(np.float64) + 0.5) / float(1 << 52)) / w


def _blocks(edges: DataFrame, n: int, copies: int, parts: int, budget: Budget) -> int:
    """Over how many blocks of copies a part's edges are dealt: enough tasks, and at most the budget's rows out of one."""
    tasks = 2 * edges.sparkSession.sparkContext.defaultParallelism
    return min(copies, max(-(-tasks // parts), -(-copies * min(n, budget.eta) // budget.eta)))


def _dealt(edges: DataFrame, parts: int, blocks: int) -> DataFrame:
    part = (edge_rank(29) % parts).cast("int").alias("part")
    return edges.select("src", "dst", "w", part, F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("block"))


def _dealt_forests(edges: DataFrame, n: int, copies: int, seed: int = 0, budget: Budget | None = None, ledger: Ledger | None = None) -> DataFrame:
    """:func:`label_forest` of :func:`label_copies`, where edges are shuffled once for a block of copies and not for each.

    A task has one part of the edges and makes the forests of its block's copies,
    whose labels are hashes that it computes itself.
    """
    budget = budget or Budget()
    m = edges.count()
    parts = 1 if m <= budget.eta else budget.parts(m)
    blocks = _blocks(edges, n, copies, parts, budget)

    def forests(table: pa.Table) -> pa.Table:
        src, dst, w = (np.asarray(table[c]) for c in ("src", "dst", "w"))
        out = []
        for copy in range(int(table["block"][0].as_py()), copies, blocks):
            label = label_array(src, dst, w, seed, copy)
            order = np.lexsort((dst, src, label))
            picked = order[local_forest(src[order], dst[order])[0]]
            out.append(pa.table({"copy": pa.array(np.full(len(picked), copy, dtype=np.int32)), "src": pa.array(src[picked]), "dst": pa.array(dst[picked]), "label": pa.array(label[picked])}))
        return pa.concat_tables(out)

    found = stage(_dealt(edges, parts, blocks).groupBy("part", "block").applyInArrow(lambda t: forests(t), "copy int, src long, dst long, label double"), "copy-forests")
    if ledger is not None:
        ledger.add(0, "label forests", rounds=1, edges_in=m * copies, edges_out=found.count(), parts=parts * blocks, max_part_edges=-(-m // parts))
    if parts == 1:
        return found
    out = label_forest(found, budget, ledger)
    unstage(found)
    return out


def _dealt_contraction(edges: DataFrame, components: DataFrame, n: int, copies: int, budget: Budget | None = None) -> DataFrame:
    """:func:`contract` of :func:`copies_of`, where a task renames one part of the edges for a block of copies.

    The new names of a block's copies, n rows for each at most, are sent to each
    part; parallel edges are added up in the task before they are shuffled.
    """
    budget = budget or Budget()
    parts = max(1, budget.parts(edges.count()))
    blocks = _blocks(edges, n, copies, parts, budget)

    def renamed(edge: pa.Table, names: pa.Table) -> pa.Table:
        src, dst, w = (np.asarray(edge[c]) for c in ("src", "dst", "w"))
        order = np.lexsort((np.asarray(names["id"]), np.asarray(names["copy"])))
        copy, old, new = (np.asarray(names[c])[order] for c in ("copy", "id", "component"))
        out = []
        for c in np.unique(copy) if len(src) else ():
            a, b = np.searchsorted(copy, c), np.searchsorted(copy, c, side="right")
            ends = []
            for end in (src, dst):
                at = np.minimum(np.searchsorted(old[a:b], end), b - a - 1)
                ends.append(np.where(old[a:b][at] == end, new[a:b][at], end))
            low, high = np.minimum(*ends), np.maximum(*ends)
            kept = np.flatnonzero(low != high)
            kept = kept[np.lexsort((high[kept], low[kept]))]
            if len(kept):
                x, y = low[kept], high[kept]
                heads = np.flatnonzero(np.concatenate(([True], (x[1:] != x[:-1]) | (y[1:] != y[:-1]))))
                out.append(pa.table({"copy": pa.array(np.full(len(heads), c, dtype=np.int32)), "src": pa.array(x[heads]), "dst": pa.array(y[heads]), "w": pa.array(np.add.reduceat(w[kept], heads))}))
        return pa.concat_tables(out) if out else pa.table({"copy": pa.array([], pa.int32()), "src": pa.array([], pa.int64()), "dst": pa.array([], pa.int64()), "w": pa.array([], pa.int64())})

    left = _dealt(edges, parts, blocks).groupBy("part", "block")
    right = components.select("copy", "id", "component", (F.col("copy") % blocks).cast("int").alias("block"), F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part")).groupBy("part", "block")
    summed = left.cogroup(right).applyInArrow(lambda a, b: renamed(a, b), "copy int, src long, dst long, w long")
    return summed.groupBy("copy", "src", "dst").agg(F.sum("w").alias("w"))


#: Edges of a chunk, which is one row of a stored table, and MB of them that a task reads for its copies.
CHUNK, READ_MB = 50_000, 64


def _pack(batches: Iterator[pa.RecordBatch], most: int) -> Iterator[pa.RecordBatch]:
    """The edges in chunks, each as one row."""
    held = []
    for batch in batches:
        held.append(batch)
        if sum(map(len, held)) >= most:
            table = pa.Table.from_batches(held)
            while len(table) >= most:
                yield _packed(table.slice(0, most))
                table = table.slice(most)
            held = table.to_batches()
    if sum(map(len, held)):
        yield _packed(pa.Table.from_batches(held))


def _packed(table: pa.Table) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([np.asarray(table[c]).astype(np.int64).tobytes()], pa.binary()) for c in ("src", "dst", "w")], names=["src", "dst", "w"])


def _chunks(edges: DataFrame, most: int) -> tuple[DataFrame, int]:
    """The edges in chunks as a stored table, and over how many partitions the copies are crossed with it."""
    chunks = stage(edges.select("src", "dst", F.col("w").cast("long").alias("w")).mapInArrow(lambda batches: _pack(batches, most), "src binary, dst binary, w binary"), "edge-chunks")
    size = chunks.agg(F.sum(F.length("src") + F.length("dst") + F.length("w")).alias("n")).first()["n"] or 0
    parts = max(1, -(-size // (READ_MB << 20)))
    return chunks.coalesce(parts), parts


def _by_copy(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[dict, Iterator[tuple]]]:
    """For each copy its row, and its chunks of edges, which stand one after another."""
    rows = ({c: batch.column(c)[k].as_py() for c in batch.schema.names} for batch in batches for k in range(len(batch)))
    for _, own in groupby(rows, lambda r: r["copy"]):
        first = next(own)
        yield first, ((np.frombuffer(r[c], np.int64) for c in ("src", "dst", "w")) for r in chain([first], own))


def copy_forests(edges: DataFrame, n: int, copies: int, seed: int = 0, budget: Budget | None = None, ledger: Ledger | None = None) -> DataFrame:
    """:func:`label_forest` of :func:`label_copies`, where edges are stored once and not shuffled for the copies.

    A task reads the edges chunk by chunk for one copy after another, whose labels
    are hashes that it computes itself, and holds a copy's forest and a chunk:
    the budget's edges together. Where a forest takes up over half of the budget,
    parts of the edges are dealt to blocks of copies.
    """
    budget, spark = budget or Budget(), edges.sparkSession
    if 2 * n > budget.eta:
        return _dealt_forests(edges, n, copies, seed, budget, ledger)
    most = min(CHUNK, budget.eta - n)
    chunks, parts = _chunks(edges, most)

    def forests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for row, own in _by_copy(batches):
            held = [np.zeros(0, dtype=kind) for kind in (np.int64, np.int64, np.float64)]
            for src, dst, w in own:
                label = label_array(src, dst, w, seed, row["copy"])
                if len(held[0]) and len(held[0]) == n - 1:  # all vertices are connected by lighter edges
                    src, dst, label = (x[label <= held[2][-1]] for x in (src, dst, label))
                src, dst, label = (np.concatenate(x) for x in zip(held, (src, dst, label), strict=True))
                order = np.lexsort((dst, src, label))
                picked = order[local_forest(src[order], dst[order])[0]]
                held = [src[picked], dst[picked], label[picked]]
            if len(held[0]):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(held[0]), row["copy"], dtype=np.int32)), *map(pa.array, held)], names=["copy", "src", "dst", "label"])

    each = spark.range(0, copies, 1, min(copies, 2 * spark.sparkContext.defaultParallelism)).select(F.col("id").cast("int").alias("copy"))
    with arrow_batches(spark, 8):
        found = stage(each.hint("shuffle_replicate_nl").crossJoin(chunks).mapInArrow(lambda batches: forests(batches), "copy int, src long, dst long, label double"), "copy-forests")
    if ledger is not None:
        m = edges.count()
        ledger.add(0, "label forests", rounds=1, edges_in=m * copies, edges_out=found.count(), parts=parts * copies, max_part_edges=min(m, most + n))
    if parts == 1:
        return found
    out = label_forest(found, budget, ledger)
    unstage(found)
    return out


def contract_copies(edges: DataFrame, components: DataFrame, n: int, copies: int, budget: Budget | None = None) -> DataFrame:
    """:func:`contract` of :func:`copies_of`, where a task renames the edges chunk by chunk for one copy after another.

    The new names of a copy, n rows at most, are one row; parallel edges are added
    up in the task. Where one task reads all edges, a copy's are one batch and
    nothing is shuffled.
    """
    budget = budget or Budget()
    if 2 * n > budget.eta:
        return _dealt_contraction(edges, components, n, copies, budget)
    chunks, parts = _chunks(edges, min(CHUNK, budget.eta - n))

    def packed(table: pa.Table) -> pa.Table:
        order = np.argsort(np.asarray(table["id"]))
        return pa.table({"copy": table["copy"][:1], "old": pa.array([np.asarray(table["id"])[order].tobytes()], pa.binary()), "new": pa.array([np.asarray(table["component"])[order].tobytes()], pa.binary())})

    def renamed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for row, own in _by_copy(batches):
            old, new = (np.frombuffer(row[c], np.int64) for c in ("old", "new"))
            held = [np.zeros(0, dtype=np.int64)] * 3
            for src, dst, w in own:
                ends = []
                for end in (src, dst):
                    at = np.minimum(np.searchsorted(old, end), len(old) - 1)
                    ends.append(np.where(old[at] == end, new[at], end))
                low, high = np.minimum(*ends), np.maximum(*ends)
                low, high, w = (np.concatenate((x, y[low != high])) for x, y in zip(held, (low, high, w), strict=True))
                order = np.lexsort((high, low))
                low, high, w = low[order], high[order], w[order]
                heads = np.flatnonzero(np.concatenate(([True], (low[1:] != low[:-1]) | (high[1:] != high[:-1])))) if len(low) else np.zeros(0, dtype=np.int64)
                held = [low[heads], high[heads], np.add.reduceat(w, heads) if len(heads) else w]
            if len(held[0]):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(held[0]), row["copy"], dtype=np.int32)), *map(pa.array, held)], names=["copy", "src", "dst", "w"])

    names = stage(components.groupBy("copy").applyInArrow(lambda t: packed(t), "copy int, old binary, new binary"), "names")
    names = names.repartition(min(copies, 2 * edges.sparkSession.sparkContext.defaultParallelism), "copy")
    out = map_batches(names.hint("shuffle_replicate_nl").crossJoin(chunks), renamed, "copy int, src long, dst long, w long")
    return out if parts == 1 else out.groupBy("copy", "src", "dst").agg(F.sum("w").alias("w"))


def find_threshold_forest(forest: DataFrame, n: int, target: int) -> DataFrame:
    """(copy, threshold) that leaves ``target`` components: the (n - target)-th smallest forest label.

    Labels are counted in ranges of each copy, and only the range that holds the
    place is ordered.
    """
    place = max(1, n - target)
    cuts = forest.groupBy("copy").agg(F.percentile_approx("label", F.array(*[F.lit(i / RANGES) for i in range(1, RANGES)]), F.lit(10_000)).alias("cuts"))
    placed = forest.join(cuts, "copy").withColumn("range", F.size(F.filter("cuts", lambda c: c < F.col("label")))).drop("cuts")
    up_to = Window.partitionBy("copy").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    counted = placed.groupBy("copy", "range").agg(F.count(F.lit(1)).alias("n")).withColumn("before", F.coalesce(F.sum("n").over(up_to), F.lit(0)))
    inside = placed.join(counted.where(F.lit(place).between(F.col("before") + 1, F.col("before") + F.col("n"))), ["copy", "range"])
    at = F.row_number().over(Window.partitionBy("copy").orderBy("label", "src", "dst"))
    return inside.withColumn("at", F.col("before") + at).where(F.col("at") == place).select("copy", F.col("label").alias("threshold"))


def _count_components(table: pa.Table) -> pa.Table:
    _, names, least = local_forest(np.asarray(table["src"]), np.asarray(table["dst"]))
    return pa.table({"copy": table["copy"][:1], "candidate": table["candidate"][:1], "merged": pa.array([len(names) - len(np.unique(least))], pa.int64())})


def find_threshold_search(labelled: DataFrame, n: int, target: int, fanout: int = 8, budget: Budget | None = None, ledger: Ledger | None = None, most_levels: int | None = None) -> DataFrame:
    """The same by levels of ``fanout`` candidates for each copy at once.

    Components fall as the threshold grows; each level keeps the interval whose
    ends lie on both sides of the target, and ends once a candidate meets it. The
    candidates are counted on each copy's sparse edges, which fit one task. A copy
    without an exact hit after the last level is settled by its forest's labels.
    """
    budget, ledger = budget or Budget(), ledger if ledger is not None else Ledger("search")
    sparse, fits = sparsify(labelled, budget, ledger)
    if not fits:
        return find_threshold_forest(label_forest(sparse, budget, ledger), n, target)
    if most_levels is None:
        m = max(2, _largest(sparse)[0])
        most_levels = math.ceil(math.log(m) / math.log(max(fanout, 2))) + 2
    state = stage(sparse.groupBy("copy").agg(F.lit(0.0).alias("low"), F.max("label").alias("high")), "search")
    best = None
    for level in range(most_levels):
        grid = state.select("copy", "low", "high", F.explode(F.sequence(F.lit(1), F.lit(fanout))).alias("candidate")).withColumn("tau", F.col("low") + (F.col("high") - F.col("low")) * F.col("candidate") / fanout)
        under = sparse.join(grid, "copy").where("label <= tau").select("copy", "candidate", "src", "dst")
        merged = under.groupBy("copy", "candidate").applyInArrow(lambda t: _count_components(t), "copy int, candidate int, merged long")
        counted = grid.join(merged, ["copy", "candidate"], "left").withColumn("left", F.lit(n) - F.coalesce("merged", F.lit(0)))
        hit = F.max(F.when(F.col("left") == target, F.col("tau")))
        low = F.coalesce(F.max(F.when(F.col("left") > target, F.col("tau"))), F.min("low"))
        high = F.coalesce(F.min(F.when(F.col("left") <= target, F.col("tau"))), F.max("high"))
        best = stage(counted.groupBy("copy").agg(hit.alias("hit"), low.alias("low"), high.alias("high")), "search")
        open_copies = best.where("hit IS NULL").count()
        ledger.add(level, "search level", rounds=1, edges_out=open_copies)
        unstage(state)
        # a settled copy stays at its hit
        state = best.select("copy", F.coalesce("hit", "low").alias("low"), F.coalesce("hit", "high").alias("high"))
        if not open_copies:
            unstage(sparse)
            return best.select("copy", F.col("hit").alias("threshold"))
    rest = sparse.join(best.where("hit IS NULL").select("copy"), "copy", "left_semi")
    settled = find_threshold_forest(label_forest(rest, budget, ledger), n, target)
    out = stage(best.where("hit IS NOT NULL").select("copy", F.col("hit").alias("threshold")).unionByName(settled), "thresholds")
    unstage(sparse)
    return out


def _prefix_components(table: pa.Table) -> pa.Table:
    _, names, least = local_forest(np.asarray(table["src"]), np.asarray(table["dst"]))
    return pa.table({"copy": pa.array([table["copy"][0].as_py()] * len(names), pa.int32()), "id": pa.array(names), "component": pa.array(least)})


def merged_vertices(under: DataFrame, budget: Budget | None = None) -> DataFrame:
    """(copy, id, component) of the vertices that edges (copy, src, dst) connect: in a task a copy where it fits, else by rounds of joins."""
    budget = budget or Budget()
    live, copies = _largest(under)
    if live <= budget.eta:
        return under.groupBy("copy").applyInArrow(lambda t: _prefix_components(t), "copy int, id long, component long")
    from edgesieve.operators.components import star_components

    copies = (under.agg(F.max("copy")).first()[0] or 0) + 1
    found = star_components(_as_one(under, copies))
    return found.select(F.pmod("id", F.lit(copies)).cast("int").alias("copy"), F.expr(f"id DIV {copies}").alias("id"), F.expr(f"component DIV {copies}").alias("component"))


def contract(edges: DataFrame, components: DataFrame, parts: int | None = None) -> DataFrame:
    """(copy, src, dst, w) after renaming ends by ``components`` (copy, id, component); others keep their names.

    Ends are renamed by two joins, in ``parts`` partitions where given; loops go,
    parallel edges add up.
    """
    out = edges.select("copy", "src", "dst", "w")
    for end in ("src", "dst"):
        name = components.select("copy", F.col("id").alias(end), F.col("component").alias("__to"))
        if parts:
            out, name = out.repartition(parts, "copy", end), name.repartition(parts, "copy", end)
        out = out.join(name, ["copy", end], "left").withColumn(end, F.coalesce("__to", end)).drop("__to")
    return out.where("src <> dst").groupBy("copy", F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).agg(F.sum("w").alias("w"))


def rename_load(edges: DataFrame, parts: int) -> DataFrame:
    """For each end: edges that the renaming sends to the fullest of ``parts`` tasks, and to one on average."""
    one = lambda end: edges.groupBy((F.pmod(F.xxhash64(end), F.lit(parts))).alias("part")).agg(F.count(F.lit(1)).alias("n")).agg(F.lit(end).alias("side"), F.max("n").alias("most"), (F.sum("n") / parts).alias("mean"))
    return one("src").unionByName(one("dst")).withColumn("ratio", F.col("most") / F.col("mean"))


def _cut(table: pa.Table) -> pa.Table:
    table = table.sort_by([("src", "ascending"), ("dst", "ascending")])
    value, side = exact_min_cut(np.asarray(table["src"]), np.asarray(table["dst"]), np.asarray(table["w"]))
    copy = table["copy"][0].as_py()
    return pa.table({"copy": pa.array([copy] * len(side), pa.int32()), "value": pa.array([value] * len(side), pa.int64()), "component": pa.array(side, pa.int64())})


def _cuts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        yield from _cut(pa.Table.from_batches([batch])).to_batches()


def cut_copies(edges: DataFrame, n: int, copies: int, target: int, seed: int = 0, search: str = "forest", fanout: int = 8, budget: Budget | None = None, parts: int | None = None, ledger: Ledger | None = None) -> tuple[DataFrame, DataFrame]:
    """(copy, value) of the exact cut of each contracted copy, and (copy, id) of its side."""
    budget, ledger = budget or Budget(), ledger if ledger is not None else Ledger("cut")
    edges = edges.select("src", "dst", "w")

    def exact(df: DataFrame) -> DataFrame:
        schema = "copy int, value long, component long"
        # a copy's edges are a batch where they were made
        cuts = map_batches(df, _cuts, schema) if is_made(df) else df.groupBy("copy").applyInArrow(lambda t: _cut(t), schema)
        with arrow_batches(df.sparkSession, 8) if is_made(df) else nullcontext():
            return stage(cuts, "cuts")

    if n <= target:
        found = exact(copies_of(edges, 1))
        return found.select("copy", "value").distinct(), found.select("copy", F.col("component").alias("id"))
    labelled = label_copies(edges, copies, seed)
    forest = copy_forests(edges, n, copies, seed, budget, ledger)
    thresholds = find_threshold_forest(forest, n, target) if search == "forest" else find_threshold_search(labelled, n, target, fanout, budget, ledger)
    thresholds = stage(thresholds, "thresholds")
    under = forest.join(thresholds, "copy").where("label <= threshold").select("copy", "src", "dst")
    components = stage(merged_vertices(under, budget), "renamed")
    # a copy's new names fit a task, or both sides are joined
    small = contract_copies(edges, components, n, copies, budget) if n <= budget.eta else contract(copies_of(edges, copies), components, parts)
    found = exact(small)
    ledger.add(0, "contract", rounds=4, parts=parts or 0)
    sides = found.join(components, ["copy", "component"], "left").select("copy", F.coalesce("id", "component").alias("id"))
    unstage(forest, thresholds)
    return found.select("copy", "value").distinct(), sides


def minimum_cut(edges: DataFrame, vertices: DataFrame | None = None, params: CutParams | None = None, eps: float = 0.5, seed: int = 0, copies: int | None = None, target: int | None = None, search: str = "forest", budget: Budget | None = None, ledger: Ledger | None = None) -> DataFrame:
    """(copy, value, id): the best copy's cut, a row for each vertex of one side; a graph in several parts has value 0.

    ``params`` gives the exponents of copies and contracted size; ``copies`` and
    ``target`` override them. ``search`` is ``forest`` (labels of the forest) or
    ``levels`` (candidate thresholds counted level by level). No edges and at most
    one vertex give no rows.
    """
    from edgesieve.operators.forest import connected_components, shrink_in_place

    budget = budget or Budget()
    edges = stage(edges.select("src", "dst", "w"), "cut-edges")
    # each partition's forest connects what its edges connect, so only forests are dealt
    found = stage(connected_components(shrink_in_place(edges), vertices, budget), "components")
    row = found.agg(F.count(F.lit(1)).alias("n"), F.count_distinct("component").alias("parts")).first()
    n = row["n"]
    if row["parts"] > 1:
        least = found.groupBy("component").agg(F.count(F.lit(1)).alias("n")).orderBy("n", "component").limit(1)
        return found.join(F.broadcast(least), "component").select(F.lit(0).alias("copy"), F.lit(0).cast("long").alias("value"), "id")
    m = edges.count()
    sizes = (params or CutParams.from_eps(density(n, m), eps)).resolve(max(n, 2))
    copies = copies or sizes["copies"]
    # as many renaming parts as the exponents give, as far as each has rows enough
    parts = max(1, min(sizes["parts"] * copies, math.ceil(m * copies / 200_000)))
    values, sides = cut_copies(edges, n, copies, target or sizes["target"], seed, search, sizes["candidates"], budget, parts, ledger)
    best = values.agg(F.min_by(F.struct("copy", "value"), F.struct("value", "copy")).alias("b")).select("b.*")
    return sides.join(F.broadcast(best), "copy").select("copy", "value", "id")
