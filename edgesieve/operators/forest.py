"""Minimum and maximum spanning forests: drop heaviest edges of cycles in parts, then solve what is left."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgesieve.budget import Budget
from edgesieve.hashing import edge_rank
from edgesieve.kernels import compact, local_forest
from edgesieve.ledger import Ledger
from edgesieve.loop import Shrunk, deal, shrink_until
from edgesieve.runtime import map_batches, stage


def forest_of(table: pa.Table) -> pa.Table:
    """The forest of one part; rows are ordered by the weight given, then by their ends."""
    order = np.lexsort((np.asarray(table["dst"]), np.asarray(table["src"]), np.asarray(table["w"])))
    table = table.take(pa.array(order))
    return table.take(pa.array(local_forest(np.asarray(table["src"]), np.asarray(table["dst"]))[0]))


#: Rows that a task gathers before it reduces what it holds to a forest: as many as it kept, within these.
LEAST_GATHERED, GATHERED = 250_000, 1_000_000


#: Shares of a forest's edges, from the lightest on, whose components are looked up for rows that come later.
SHARES = (1.0, 0.875, 0.5)


class Reach:
    """What the lightest edges of a forest connect: a heavier edge between two vertices of a component is the last of a cycle.

    Ids that lie close together are looked up in an array, others by binary search.
    """

    def __init__(self, table: pa.Table):
        """``table`` is a forest in ascending order, without weight last."""
        w = np.asarray(table["w"])
        self.names, u, v = compact(np.asarray(table["src"]), np.asarray(table["dst"]))
        n, self.levels, self.places = len(self.names), [], None
        span = int(self.names[-1]) - int(self.names[0]) + 1
        if span <= 16 * n:
            self.places = np.full(span + 1, n, dtype=np.int32)
            self.places[self.names - self.names[0]] = np.arange(n)
        known = len(w) - int(np.isnan(w).sum()) if w.dtype.kind == "f" else len(w)
        for most in sorted({int(share * known) for share in SHARES} - {0}, reverse=True):
            _, inside, least = local_forest(u[:most], v[:most])
            # a vertex outside is a component by itself; one that the forest lacks is none
            part = np.arange(n + 1, dtype=np.int32)
            part[inside] = least
            self.levels.append((w[most - 1], part))

    def _places(self, ids: np.ndarray) -> np.ndarray:
        n = len(self.names)
        if self.places is not None:
            inside = (ids >= self.names[0]) & (ids <= self.names[-1])
            return self.places[np.where(inside, ids - self.names[0], len(self.places) - 1)]
        at = np.minimum(np.searchsorted(self.names, ids), n - 1)
        return np.where(self.names[at] == ids, at, n)

    def left(self, table: pa.Table) -> pa.Table:
        """The rows that may yet be in the forest."""
        w, live = np.asarray(table["w"]), None
        if not self.levels or not (w > self.levels[-1][0]).any():
            return table
        u, v = (self._places(np.asarray(table[c])) for c in ("src", "dst"))
        for most, part in self.levels:
            dropped = (w > most) & (part[u] == part[v]) & (u < len(self.names))
            live, here = (np.flatnonzero(~dropped), ~dropped) if live is None else (live[~dropped], ~dropped)
            u, v, w = u[here], v[here], w[here]
        return table.take(pa.array(live)) if len(live) < len(table) else table


class ForestFold:
    """The forest of rows that come in batches: what is gathered is reduced whenever it has grown by as many rows as were kept.

    It may grow by ``LEAST_GATHERED`` rows in any case, and by ``most`` at most. An
    edge dropped on the way is the last of a cycle, so the forest is that of all
    rows; memory is the forest and the rows gathered since. Rows that the forest
    held already tells to be last of a cycle are not gathered.
    """

    def __init__(self, most: int = GATHERED):
        self.most, self.held, self.rows, self.kept, self.reach = most, [], 0, 0, None

    def add(self, table: pa.Table) -> None:
        table = self.reach.left(table) if self.reach else table
        self.held.append(table)
        self.rows += len(table)
        if self.rows > self.kept + min(self.most, max(LEAST_GATHERED, self.kept)):
            self.held = [self.done()]
            self.rows = self.kept = len(self.held[0])
            self.reach = Reach(self.held[0]) if self.rows else None

    def done(self) -> pa.Table | None:
        return forest_of(pa.concat_tables(self.held)) if self.held else None


def _fold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    fold = ForestFold()
    for batch in batches:
        fold.add(pa.Table.from_batches([batch]))
    if fold.held:
        yield from fold.done().to_batches()


def forest_of_parts(dealt: DataFrame) -> DataFrame:
    """The forest of each part (column ``__part``), gathered batch by batch."""

    def fold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return _fold(batches)

    fold.__annotations__ = {"batches": Iterator[pa.RecordBatch], "return": Iterator[pa.RecordBatch]}
    return dealt.groupBy("__part").applyInArrow(fold, dealt.schema).drop("__part")


def forest_in_one_task(edges: DataFrame) -> DataFrame:
    """The forest of all edges, in one task that holds no more than it must."""
    return edges.repartition(1).mapInArrow(lambda batches: _fold(batches), edges.schema)


def shrink_in_place(edges: DataFrame) -> DataFrame:
    """The forest of each partition as it lies: no shuffle, no answer edge is lost."""
    return map_batches(edges, _fold, edges.schema)


def shrink_once(edges: DataFrame, parts: int, seed: int = 0) -> DataFrame:
    """Forest of each part of the edges: one shuffle, no answer edge is lost."""
    dealt = edges.withColumn("__part", (edge_rank(seed + 11) % parts).cast("int"))
    return forest_of_parts(dealt)


def _shrunk(edges: DataFrame, budget: Budget, seed: int, ledger: Ledger | None, max_passes: int | None) -> Shrunk:
    """Forests of parts of at most the budget, over and over; each keeps n - 1 edges at most."""
    # the bound of survivors needs the vertices, which only a caller's ledger shows
    n = edges.select(F.explode(F.array("src", "dst")).alias("id")).agg(F.count_distinct("id")).first()[0] if ledger is not None else 0

    def step(state: DataFrame, live: int, turn: int) -> tuple[DataFrame, dict]:
        parts = budget.parts(live)
        dealt, facts = deal(state, edge_rank(seed + turn + 11) % parts, parts, budget.eta, edge_rank(seed + turn + 10_007))
        after = stage(forest_of_parts(dealt), "forest")
        return after, facts | {"rounds": 1, "bound": min(live, facts["parts"] * max(n - 1, 0))}

    return shrink_until(stage(edges, "forest"), budget, step, ledger, max_passes)


def minimum_spanning_forest(edges: DataFrame, budget: Budget | None = None, seed: int = 0, order: str = "min", max_passes: int | None = None, ledger: Ledger | None = None) -> DataFrame:
    """The unique forest under (w, src, dst); ``order='max'`` turns the weights round.

    Edges are dealt to parts of at most the budget, each part keeps its forest,
    and the union goes on until it fits in one task. Where it does not (a pass
    hardly shrinks the graph, or the passes allowed are done) rounds of joins
    finish the forest instead. No edges give no rows.
    """
    budget = budget or Budget()
    sign = -1 if order == "max" else 1
    done = _shrunk(edges.select("src", "dst", (F.col("w") * sign).alias("w")), budget, seed, ledger, max_passes)
    ledger = ledger if ledger is not None else Ledger("forest")
    if done.fits:
        ledger.add(done.passes, "solve", rounds=1, edges_in=done.live, max_part_edges=done.live)
        out = forest_in_one_task(done.edges)
    else:
        from edgesieve.operators.baselines import boruvka_forest

        ledger.add(done.passes, "distributed finish", edges_in=done.live)
        out = boruvka_forest(done.edges)
    return out.withColumn("w", F.col("w") * sign)


def _labels(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held = list(batches)
    if held:
        table = pa.Table.from_batches(held)
        _, names, least = local_forest(np.asarray(table["src"]), np.asarray(table["dst"]))
        yield pa.RecordBatch.from_arrays([pa.array(names), pa.array(least)], names=["id", "component"])


def connected_components(edges: DataFrame, vertices: DataFrame | None = None, budget: Budget | None = None, seed: int = 0, ledger: Ledger | None = None) -> DataFrame:
    """(id, component): the smallest id reached; ``vertices`` adds those without edges.

    The same shrinking as for forests with any weights; the labels come from one
    task where the forest fits in it, else from rounds of joins on the forest.
    """
    budget = budget or Budget()
    done = _shrunk(edges.select("src", "dst", F.lit(1).cast("long").alias("w")), budget, seed, ledger, None)
    ledger = ledger if ledger is not None else Ledger("components")
    if done.fits:
        ledger.add(done.passes, "solve", rounds=1, edges_in=done.live, max_part_edges=done.live)
        out = done.edges.select("src", "dst").repartition(1).mapInArrow(_labels, "id long, component long")
    else:
        from edgesieve.operators.components import star_components

        ledger.add(done.passes, "distributed finish", edges_in=done.live)
        out = star_components(done.edges)
    if vertices is not None:
        out = vertices.select("id").distinct().join(out, "id", "left").select("id", F.coalesce("component", "id").alias("component"))
    return out


def count_components(edges: DataFrame, n: int, budget: Budget | None = None) -> int:
    """n less the number of forest edges."""
    return n - minimum_spanning_forest(edges.select("src", "dst", F.lit(1).cast("long").alias("w")), budget).count()


def _nearest_tree(table: pa.Table) -> pa.Table:
    """The forest of all pairs of one task's vectors, grown from one vector; distances are never stored."""
    table = table.sort_by("id")
    ids = np.asarray(table["id"]).copy()
    q = np.asarray(table["q"].combine_chunks().flatten()).reshape(len(ids), -1).copy()
    if 4 * q.shape[1] * int(np.abs(q).max(initial=0)) ** 2 < 1 << 53:
        q = q.astype(np.float64)  # every sum is a whole number that a double holds
    square = (q * q).sum(axis=1)
    here, length, name = q[0].copy(), square[0], ids[0]
    # those outside the tree stand in front
    q, square, ids, left = q[1:], square[1:], ids[1:], len(ids) - 1
    near, parent = np.full(left, np.inf if q.dtype == np.float64 else np.iinfo(np.int64).max), np.full(left, name)
    src, dst, w = [], [], []
    while left:
        step, old = square[:left] + length - 2 * (q[:left] @ here), near[:left]
        better = step < old
        # of equal distances the edge that comes first: the order of edges is (w, src, dst)
        for x in np.flatnonzero(step == old):
            better[x] = sorted((ids[x], name)) < sorted((ids[x], parent[x]))
        old[better], parent[:left][better] = step[better], name
        first = np.flatnonzero(old == old.min())
        at = int(min(first, key=lambda x: sorted((ids[x], parent[x]))))
        a, b = sorted((int(ids[at]), int(parent[at])))
        src.append(a)
        dst.append(b)
        w.append(int(old[at]))
        here, length, name = q[at].copy(), square[at], ids[at]
        left -= 1
        for column in (q, square, ids, near, parent):
            column[at] = column[left]
    return pa.table({"src": pa.array(src, pa.int64()), "dst": pa.array(dst, pa.int64()), "w": pa.array(w, pa.int64())})


def vector_forest(vectors: DataFrame, block: int = 2_000, budget: Budget | None = None, together: int = 2_000) -> DataFrame:
    """The minimum forest of all pairs of ``vectors`` (id, q: array of long) by squared distance, without the pairs.

    Vectors are dealt to blocks, and blocks of ``together`` vectors make a group;
    each pair of groups is one task, which computes its distances row by row and
    keeps a forest of them. What is shuffled is each vector once for every group,
    then an edge less than its vectors for every pair.
    Ids are unique; vectors have one length and no nulls.
    """
    n = vectors.count()
    each, blocks = max(1, together // block), max(1, -(-n // block))
    dealt, blocks = F.pmod(F.xxhash64("id"), F.lit(blocks)), -(-blocks // each)
    one = vectors.select("id", "q", F.floor(dealt / each).cast("int").alias("b")).withColumn("o", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    # a group alone is a task only where there is one group: pairs hold it otherwise
    dealt = one.where((F.col("b") != F.col("o")) | F.lit(blocks == 1)).select("id", "q", F.least("b", "o").alias("low"), F.greatest("b", "o").alias("high"))
    union = dealt.repartition(max(1, blocks * (blocks - 1) // 2), "low", "high").groupBy("low", "high").applyInArrow(lambda t: _nearest_tree(t), "src long, dst long, w long")
    return minimum_spanning_forest(union.distinct(), budget)
