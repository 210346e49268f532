"""What the methods are compared with: one-task streams, rounds of joins, partial schemes, exact optima."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edgesieve.hashing import RANK_LIMIT, edge_rank
from edgesieve.kernels import bipartite_cover, exact_min_cut
from edgesieve.operators.forest import forest_of_parts, minimum_spanning_forest
from edgesieve.operators.matching import drop_conflicts, ends_of, match_in_one_task, match_table, ranked, take_free
from edgesieve.operators.mincut import cut_copies
from edgesieve.runtime import stage, unstage


def stream_matching(edges: DataFrame, order: str = "rank", seed: int = 0) -> DataFrame:
    """One pass of one task over all edges, in rank order or as they come (``arrival``: no shuffle, no sort)."""
    rows = ranked(edges, seed)
    rows = rows.repartition(1).sortWithinPartitions("rank", "src", "dst") if order == "rank" else rows.coalesce(1)
    return rows.mapInArrow(take_free, rows.schema)


def stream_weight_classes(edges: DataFrame, base: float = 2, seed: int = 0) -> DataFrame:
    """One-task weighted matching: classes of doubling weights from heavy to light, in rank order inside."""
    from edgesieve.operators.weighted import classed

    rows = classed(edges, base, seed).repartition(1).sortWithinPartitions(F.col("wclass").desc(), "rank", "src", "dst")
    return rows.mapInArrow(take_free, rows.schema)


def heaviest_first(edges: DataFrame) -> DataFrame:
    """Greedy by weight: at least half of the heaviest matching."""
    rows = edges.select("src", "dst", "w").repartition(1).sortWithinPartitions(F.col("w").desc(), "src", "dst")
    return rows.mapInArrow(take_free, rows.schema)


def partitioned_matching(edges: DataFrame, parts: int, seed: int = 0) -> DataFrame:
    """Match each part, then the union of the parts' matchings: two rounds, no guarantee."""
    rows = ranked(edges, seed).withColumn("part", (edge_rank(seed + 11) % parts).cast("int"))
    local = rows.groupBy("part").applyInArrow(lambda t: match_table(t), rows.schema).drop("part")
    return match_in_one_task(local)


def sampled_matching(edges: DataFrame, p: float, seed: int = 0) -> DataFrame:
    """Match a sample and stop: not maximal."""
    return match_in_one_task(ranked(edges, seed).where(F.col("rank") <= int(p * RANK_LIMIT)))


def sequential_forest(edges: DataFrame) -> DataFrame:
    """Sort and union-find in one task."""
    from edgesieve.budget import Budget

    return minimum_spanning_forest(edges, Budget(eta=1 << 62))


def vertex_pair_forest(edges: DataFrame, k: int, seed: int = 0) -> DataFrame:
    """A stand-in for heavier round-model forests: a part for each pair of vertex blocks, then one task."""
    block = lambda c: F.pmod(F.xxhash64(F.lit(seed), c), F.lit(k))
    a, b = block(F.col("src")), block(F.col("dst"))
    # an edge inside one block is assigned to one of its pairs
    dealt = edges.select("src", "dst", "w").withColumn("__part", F.struct(F.least(a, b).alias("a"), F.when(a == b, F.pmod(a + 1, F.lit(k))).otherwise(F.greatest(a, b)).alias("b")))
    union = forest_of_parts(dealt)
    return sequential_forest(union)


class NotSettled(RuntimeError):
    """Rounds of joins reached their cap; what they hold is no answer."""


def label_propagation(edges: DataFrame, vertices: DataFrame, most_rounds: int = 10_000) -> tuple[DataFrame, int]:
    """Each vertex takes the smallest label around it until none changes: rounds up to the longest path."""
    both = stage(edges.select("src", "dst").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))), "both")
    labels = stage(vertices.select("id", F.col("id").alias("component")), "labels")
    for rounds in range(1, most_rounds + 1):
        around = both.join(labels, both["src"] == labels["id"]).groupBy(F.col("dst").alias("id")).agg(F.min("component").alias("__m"))
        after = stage(labels.join(around, "id", "left").select("id", F.least("component", F.coalesce("__m", "component")).alias("component"), (F.col("__m") < F.col("component")).alias("__moved")), "labels")
        moved = after.where("__moved").limit(1).count()
        unstage(labels)
        if not moved:
            unstage(both)
            return after.drop("__moved"), rounds
        labels = stage(after.drop("__moved"), "labels")
        unstage(after)
    raise NotSettled(f"labels still move after {most_rounds} rounds")


def boruvka_forest(edges: DataFrame, most_rounds: int = 64) -> DataFrame:
    """Every component takes its lightest edge out, until none is left: rounds of joins, no size limit.

    Components halve in each round, so 64 rounds serve any number of vertices.
    """
    from edgesieve.operators.components import star_components

    state = stage(edges.select("src", "dst", "w", F.col("src").alias("u"), F.col("dst").alias("v")).where("src <> dst"), "boruvka")
    out = edges.select("src", "dst", "w").limit(0)
    for _ in range(most_rounds):
        ends = state.select(F.explode(F.array("u", "v")).alias("c"), F.struct("w", "src", "dst", "u", "v").alias("e"))
        pick = stage(ends.groupBy("c").agg(F.min("e").alias("e")).select("e.*").distinct(), "picked")
        if not pick.limit(1).count():
            unstage(state, pick)
            return out
        out = out.unionByName(pick.select("src", "dst", "w"))
        names = stage(star_components(pick.select(F.col("u").alias("src"), F.col("v").alias("dst"))), "names")
        after = state
        for end in ("u", "v"):
            after = after.join(names.select(F.col("id").alias(end), F.col("component").alias("__to")), end, "left").withColumn(end, F.coalesce("__to", end)).drop("__to")
        after = stage(after.where("u <> v").select("src", "dst", "w", "u", "v"), "boruvka")
        unstage(state, names)
        state = after
    raise NotSettled(f"a forest is not done after {most_rounds} rounds")


def local_minimum_matching(edges: DataFrame, order: tuple[str, ...] = ("rank", "src", "dst"), by: tuple[str, ...] = (), most_rounds: int = 1_000) -> DataFrame:
    """Edges first at both ends are taken, their neighbours dropped: the greedy matching in ``order``, by rounds.

    ``by`` names columns that tell graphs apart; a minus before a name of
    ``order`` turns it round. Every round takes the first edge of all, so the
    rounds end; for orders by hash they are about the logarithm of the edges.
    """
    keys = [-F.col(c[1:]) if c.startswith("-") else F.col(c) for c in order if c.lstrip("-") not in ("src", "dst")]
    state, out = stage(edges, "live"), edges.limit(0)
    for _ in range(most_rounds):
        ends = state.select(*by, F.explode(F.array("src", "dst")).alias("id"), F.struct(*[k.alias(f"k{i}") for i, k in enumerate(keys)], "src", "dst").alias("e"))
        first = ends.groupBy(*by, "id").agg(F.min("e").alias("e"))
        both = first.groupBy(*by, "e").agg(F.count(F.lit(1)).alias("n")).where("n = 2").select(*by, "e.src", "e.dst")
        taken = stage(state.join(both, [*by, "src", "dst"], "left_semi").select(*edges.columns), "taken")
        n = taken.count()
        if not n:
            unstage(state, taken)
            return out
        out = out.unionByName(taken)
        after = stage(drop_conflicts(state, ends_of(taken, *by), 2 * n, by), "live")
        unstage(state)
        state = after
    raise NotSettled(f"a matching is not done after {most_rounds} rounds")


def repeated_contraction(edges: DataFrame, n: int, trials: int, seed: int = 0) -> DataFrame:
    """Random contraction to two vertices, ``trials`` times: (copy, value)."""
    return cut_copies(edges, n, trials, 2, seed)[0]


def min_degree_cut(edges: DataFrame) -> DataFrame:
    """The vertex of smallest weighted degree: an upper bound of the cut."""
    degree = edges.select(F.explode(F.array("src", "dst")).alias("id"), "w").groupBy("id").agg(F.sum("w").alias("d"))
    return degree.agg(F.min("d").alias("value"), F.min_by("id", F.struct("d", "id")).alias("id"))


def exact_cut(edges: DataFrame) -> DataFrame:
    """(value, id): a minimum cut of the whole graph and the vertices of one side, in one task (test scale)."""

    def cut(table: pa.Table) -> pa.Table:
        value, side = exact_min_cut(*(np.asarray(table[c]) for c in ("src", "dst", "w")))
        return pa.table({"value": pa.array([value] * len(side), pa.int64()), "id": pa.array(side, pa.int64())})

    return edges.select("src", "dst", "w").groupBy(F.lit(0).alias("__one")).applyInArrow(lambda t: cut(t), "value long, id long")


def two_sides(edges: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """The edges of a bipartite graph turned so that each vertex stands always left or always right."""
    around: dict[int, list[int]] = {}
    for u, v, _ in edges:
        around.setdefault(u, []).append(v)
        around.setdefault(v, []).append(u)
    side: dict[int, bool] = {}
    for root in around:
        queue = [root] if root not in side else []
        side.setdefault(root, True)
        for u in queue:
            for v in around[u]:
                if v not in side:
                    side[v] = not side[u]
                    queue.append(v)
                elif side[v] == side[u]:
                    raise ValueError("the graph is not bipartite")
    return [(u, v, w) if side[u] else (v, u, w) for u, v, w in edges]


def exact_matching(edges: DataFrame, kind: str = "bipartite") -> int:
    """The best size (``bipartite``), weight (``assignment``: bipartite; ``any``: 16 vertices; both test scale) over all matchings."""
    if kind == "bipartite":
        return least_cover(turned(edges)).count()
    rows = [tuple(r) for r in edges.select("src", "dst", "w").collect()]
    if kind != "any":
        rows = two_sides(rows)
    return exact_assignment_weight(rows) if kind == "assignment" else exact_matching_weight(rows)


def turned(edges: DataFrame, left: Callable[[Column], Column] | None = None) -> DataFrame:
    """(src, dst) of a bipartite graph with each vertex always left (src) or always right (dst).

    ``left`` tells the side of an id. Without it sides come from components of
    twice the graph: (u, 0) and (v, 1) are joined, and (u, 1) and (v, 0).
    """
    edges = edges.select("src", "dst")
    if left is not None:
        sides = edges.withColumns({"__a": left(F.col("src")), "__b": left(F.col("dst"))})
    else:
        from edgesieve.operators.forest import connected_components

        a, b = F.col("src") * 2, F.col("dst") * 2
        twice = edges.select(F.explode(F.array(F.struct(a.alias("src"), (b + 1).alias("dst")), F.struct((a + 1).alias("src"), b.alias("dst")))).alias("e")).select("e.*")
        names = stage(connected_components(twice), "sides").where("id % 2 = 0").select(F.expr("id DIV 2").alias("id"), (F.col("component") % 2 == 0).alias("side"))
        # an odd cycle joins both of its vertices' copies, so the ends of its edges get one component
        sides = edges
        for end, side in (("src", "__a"), ("dst", "__b")):
            sides = sides.join(names.select(F.col("id").alias(end), F.col("side").alias(side)), end)
    sides = stage(sides, "sides")
    if sides.where("__a = __b").limit(1).count():
        raise ValueError("the graph is not bipartite")
    return sides.select(F.when(F.col("__a"), F.col("src")).otherwise(F.col("dst")).alias("src"), F.when(F.col("__a"), F.col("dst")).otherwise(F.col("src")).alias("dst"))


def _cover(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held = [(b.column("src").to_numpy(), b.column("dst").to_numpy()) for b in batches if b.num_rows]
    if held:
        left, right = bipartite_cover(*(np.concatenate(x) for x in zip(*held, strict=True)))
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate((left, right)))], names=["id"])


def least_cover(sides: DataFrame, eta: int = 1_000_000) -> DataFrame:
    """(id): a least vertex cover of a bipartite graph (src left, dst right), as large as its largest matching.

    One task solves a sample of ``eta`` edges. Edges that the sample's cover leaves
    untouched join the sample, ``eta`` at a time, until none is left: then the cover
    holds for the whole graph, and as the sample's matching is as large, both are
    best. The task holds the edges that took part, in the worst case all.
    """
    rank = edge_rank(5)
    part = lambda df, m: df if m <= eta else df.where(rank <= int(eta / m * RANK_LIMIT))
    held = stage(part(sides, sides.count()), "held")
    while True:
        cover = stage(held.repartition(1).mapInArrow(_cover, "id long"), "cover")
        open_edges = stage(drop_conflicts(sides, cover, cover.count()), "open")
        m = open_edges.count()
        if not m:
            unstage(held, open_edges)
            return cover
        more = stage(part(open_edges, m), "more")
        # a sample may be empty only where few edges are open; then all of them are few
        after = stage(held.unionByName(more if m <= eta or more.limit(1).count() else open_edges), "held")
        unstage(held, cover, open_edges, more)
        held = after


def exact_cover_sizes(edges: DataFrame, left: Callable[[Column], Column] | None = None) -> DataFrame:
    """One row for a bipartite graph: the largest matching, the least vertex cover (as large) and edge cover (vertices less matching)."""
    best = least_cover(turned(edges, left)).count()
    return ends_of(edges).agg((F.count_distinct("id")).alias("vertices")).select("vertices", F.lit(best).cast("long").alias("matching"), F.lit(best).cast("long").alias("vertex_cover"), (F.col("vertices") - best).alias("edge_cover"))


def exact_assignment_weight(edges: list[tuple[int, int, int]]) -> int:
    """Heaviest matching of a bipartite graph (src against dst): shortest augmenting paths over potentials."""
    left, right = sorted({e[0] for e in edges}), sorted({e[1] for e in edges})
    if not edges:
        return 0
    weight = np.zeros((len(left), len(right)), dtype=np.int64)
    at = {x: i for i, x in enumerate(left)}, {x: i for i, x in enumerate(right)}
    for u, v, w in edges:
        weight[at[0][u], at[1][v]] = max(weight[at[0][u], at[1][v]], w)
    if len(left) > len(right):
        weight = weight.T
    cost = int(weight.max()) - weight  # an absent edge weighs nothing
    rows, columns = cost.shape
    far = np.iinfo(np.int64).max // 4
    row_price, column_price = np.zeros(rows + 1, dtype=np.int64), np.zeros(columns + 1, dtype=np.int64)
    owner = np.zeros(columns + 1, dtype=np.int64)  # row of each column; column 0 starts a path
    for row in range(1, rows + 1):
        owner[0], here = row, 0
        least, came, used = np.full(columns + 1, far), np.zeros(columns + 1, dtype=np.int64), np.zeros(columns + 1, dtype=bool)
        while owner[here]:
            used[here] = True
            i = owner[here]
            reach = cost[i - 1] - row_price[i] - column_price[1:]
            closer = ~used[1:] & (reach < least[1:])
            least[1:][closer], came[1:][closer] = reach[closer], here
            after = int(np.argmin(np.where(used, far, least)[1:])) + 1
            step = least[after]
            row_price[owner[used]] += step
            column_price[used] -= step
            least[~used] -= step
            here = after
        while here:
            before = came[here]
            owner[here] = owner[before]
            here = before
    return int(sum(weight[owner[j] - 1, j - 1] for j in range(1, columns + 1) if owner[j]))


def exact_matching_size(pairs: list[tuple[int, int]]) -> int:
    """Largest matching of a bipartite graph by augmenting paths (test scale)."""
    around: dict[int, list[int]] = {}
    for u, v in pairs:
        around.setdefault(u, []).append(v)
    left, right = {}, {}
    for root in around:
        queue, came, end = [root], {}, None
        for u in queue:
            for v in around[u]:
                if v not in came:
                    came[v] = u
                    if v not in right:
                        end = v
                        break
                    queue.append(right[v])
            if end is not None:
                break
        while end is not None:
            u = came[end]
            left[u], right[end], end = end, u, left.get(u)
    return len(right)


def exact_matching_weight(edges: list[tuple[int, int, int]]) -> int:
    """Heaviest matching of a graph of at most 16 vertices, over subsets."""
    names = sorted({x for e in edges for x in e[:2]})
    at = {x: i for i, x in enumerate(names)}
    best = [0] * (1 << len(names))
    for mask in range(1, len(best)):
        top = mask.bit_length() - 1
        best[mask] = best[mask ^ (1 << top)]
        for u, v, w in edges:
            pair = (1 << at[u]) | (1 << at[v])
            if pair >> top & 1 and mask & pair == pair:
                best[mask] = max(best[mask], best[mask ^ pair] + w)
    return best[-1]


