"""Maximal matchings: match a sample in one task, drop what it blocks, and go on until the rest fits."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edgesieve.budget import Budget
from edgesieve.hashing import RANK_LIMIT, edge_rank
from edgesieve.kernels import greedy_matching
from edgesieve.ledger import Ledger
from edgesieve.loop import shrink_until
from edgesieve.runtime import is_staged, stage, unstage

#: Matched vertices up to which their set is broadcast (8 bytes each).
MOST_BROADCAST = 1_000_000


class SampleOverflow(MemoryError):
    """A sample of more edges than the budget."""


class _Taken:
    """The vertices matched so far: a bitmap for small ids, sorted runs for others."""

    SMALL = 1 << 28

    def __init__(self):
        self.map, self.runs = np.zeros(1 << 16, dtype=bool), []

    def __call__(self, ids: np.ndarray) -> np.ndarray:
        out = np.zeros(len(ids), dtype=bool)
        small = (ids >= 0) & (ids < len(self.map))
        out[small] = self.map[ids[small]]
        large = np.flatnonzero((ids < 0) | (ids >= self.SMALL))
        for run in self.runs if len(large) else ():
            at = np.minimum(np.searchsorted(run, ids[large]), len(run) - 1)
            out[large] |= run[at] == ids[large]
        return out

    def add(self, ids: np.ndarray) -> None:
        small = ids[(ids >= 0) & (ids < self.SMALL)]
        if len(small) and small.max() >= len(self.map):
            grown = np.zeros(min(self.SMALL, 2 * (int(small.max()) + 1)), dtype=bool)
            grown[: len(self.map)] = self.map
            self.map = grown
        self.map[small] = True
        fresh = np.sort(ids[(ids < 0) | (ids >= self.SMALL)])
        while len(fresh) and self.runs and len(self.runs[-1]) <= 2 * len(fresh):
            fresh = np.sort(np.concatenate((self.runs.pop(), fresh)))
        if len(fresh):
            self.runs.append(fresh)


def take_free(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Take each edge whose ends are free, one after the other; memory is the matched vertices."""
    taken = _Taken()
    for batch in batches:
        src, dst = batch.column("src").to_numpy(), batch.column("dst").to_numpy()
        live = np.flatnonzero(~(taken(src) | taken(dst)))
        picked = live[greedy_matching(src[live], dst[live])]
        taken.add(np.concatenate((src[picked], dst[picked])))
        yield batch.take(pa.array(picked))


def match_table(table: pa.Table) -> pa.Table:
    order = np.lexsort((np.asarray(table["dst"]), np.asarray(table["src"]), np.asarray(table["rank"])))
    table = table.take(pa.array(order))
    return table.take(pa.array(greedy_matching(np.asarray(table["src"]), np.asarray(table["dst"]))))


def match_in_one_task(edges: DataFrame) -> DataFrame:
    """Greedy in rank order over all edges, on one executor: Spark sorts, with its disk, and Python holds the matched vertices."""
    return edges.repartition(1).sortWithinPartitions("rank", "src", "dst").mapInArrow(lambda batches: take_free(batches), edges.schema)


def _keep_by_ends(edges: DataFrame, ids: DataFrame, how: str, small: bool, by: tuple[str, ...] = ()) -> DataFrame:
    side = F.broadcast(ids) if small else ids
    out = edges
    for end in ("src", "dst"):
        out = out.join(side.withColumnRenamed("id", end), [*by, end], how)
    return out.select(*edges.columns)


def drop_conflicts(edges: DataFrame, matched: DataFrame, n_matched: int | None = None, by: tuple[str, ...] = ()) -> DataFrame:
    """Edges with both ends free; ``matched`` has the columns ``by`` and id."""
    return _keep_by_ends(edges, matched, "left_anti", n_matched is not None and n_matched <= MOST_BROADCAST, by)


def keep_if_all_endpoints(edges: DataFrame, flags: DataFrame, predicate: Column | None = None, n_flags: int | None = None) -> DataFrame:
    """Edges both of whose ends have a row in ``flags`` (id, ...) that meets ``predicate``."""
    chosen = (flags if predicate is None else flags.where(predicate)).select("id")
    return _keep_by_ends(edges, chosen, "left_semi", n_flags is not None and n_flags <= MOST_BROADCAST)


def ends_of(matching: DataFrame, *others: str) -> DataFrame:
    return matching.select(*others, F.explode(F.array("src", "dst")).alias("id"))


def ranked(edges: DataFrame, seed: int = 0) -> DataFrame:
    return edges.select("src", "dst", *(c for c in edges.columns if c not in ("src", "dst", "rank")), edge_rank(seed).alias("rank"))


def maximal_matching(edges: DataFrame, budget: Budget | None = None, mode: str = "rank_prefix", seed: int = 0, on_overflow: str = "retry", ledger: Ledger | None = None) -> DataFrame:
    """(src, dst, w, rank) of a maximal matching.

    ``rank_prefix`` samples by a growing threshold on one fixed rank of each edge,
    which has the law of independent samples and gives the greedy matching in
    rank order for any budget; ``resample`` draws a fresh sample each pass. A
    sample over the budget fails (``fail``), is drawn again (``retry``) or is
    matched by rounds of joins (``split``). A rank prefix has only one sample, so
    there ``retry`` takes half the share instead.
    """
    from edgesieve.operators.baselines import local_minimum_matching

    if mode not in ("rank_prefix", "resample") or on_overflow not in ("fail", "retry", "split"):
        raise ValueError("mode is rank_prefix or resample; on_overflow is fail, retry or split")
    budget, counted = budget or Budget(), ledger is not None
    ledger = ledger if counted else Ledger("matching")
    found: list[DataFrame] = []
    # the bound of survivors needs the vertices, which only a caller's ledger shows
    n = ends_of(edges).agg(F.approx_count_distinct("id")).first()[0] if counted else 0
    reached, draw = 0, 0

    def step(state: DataFrame, live: int, turn: int) -> tuple[DataFrame, dict]:
        nonlocal reached, draw
        share = budget.sample_probability(live)
        while True:
            if mode == "rank_prefix":
                upto = reached + int(share * (RANK_LIMIT - reached))
                sample = state.where(F.col("rank") <= F.lit(upto))
            else:
                upto = 0
                sample = state.where(F.pmod(F.xxhash64(F.lit(seed), F.lit(draw), "src", "dst"), F.lit(1 << 40)) < F.lit(int(share * (1 << 40))))
                draw += 1
            sample = stage(sample, "sample")
            size = sample.count()
            failed = size > budget.eta
            if failed and on_overflow == "fail":
                raise SampleOverflow(f"a sample of {size} edges exceeds the budget of {budget.eta}")
            if not failed or on_overflow == "split" or (mode == "rank_prefix" and upto <= reached + 1):
                break
            ledger.add(turn, "retry", sampled=size, p=share, failed=True)
            share = share / 2 if mode == "rank_prefix" else share
            unstage(sample)
        picked = stage(local_minimum_matching(sample) if failed else match_in_one_task(sample), "matched")
        taken = picked.count()
        left = state.where(F.col("rank") > F.lit(upto)) if mode == "rank_prefix" else state
        after = stage(drop_conflicts(left, ends_of(picked), 2 * taken), "live")
        reached = upto
        unstage(sample)
        found.append(picked)
        return after, {"rounds": 3, "sampled": size, "p": share, "max_part_edges": size, "failed": failed, "bound": min(live, int(2 * n / max(share, 1e-12)))}

    done = shrink_until(_live(edges, seed), budget, step, ledger)
    ledger.add(done.passes, "solve" if done.fits else "distributed finish", rounds=1, edges_in=done.live, max_part_edges=done.live if done.fits else 0)
    rest = match_in_one_task(done.edges) if done.fits else local_minimum_matching(done.edges)
    for picked in found:
        rest = rest.unionByName(picked)
    return rest


def matching_of_prefixes(part: Callable[[int, int, DataFrame | None], DataFrame], budget: Budget, seed: int = 0) -> DataFrame:
    """The greedy matching in rank order of a graph that is never stored.

    ``part(over, upto, without)`` makes the edges of ranks in that range with no
    end in ``without``. The first range is the narrowest; each next one is eight
    times as wide, as matched vertices leave fewer edges. A range over the budget
    is matched by the passes of :func:`maximal_matching`, with the same answer.
    """
    found, used, over, width = None, None, -1, RANK_LIMIT >> 13
    while over < RANK_LIMIT:
        upto = min(RANK_LIMIT, over + width)
        edges = stage(part(over, upto, used), "prefix")
        picked = stage(maximal_matching(edges, budget, seed=seed), "matched")
        found = picked if found is None else found.unionByName(picked)
        before, used = used, stage(ends_of(found), "used")
        unstage(edges, *([before] if before is not None else []))
        over, width = upto, width * 8
    return found


def _live(edges: DataFrame, seed: int) -> DataFrame:
    """The ranked edges; ranks are hashes, so those of a staged table are computed again sooner than written."""
    return ranked(edges, seed) if is_staged(edges) else stage(ranked(edges, seed), "live")


def three_phase_matching(edges: DataFrame, p: float | str, seed: int = 0, ledger: Ledger | None = None) -> DataFrame:
    """Match a sample of probability ``p``, drop its conflicts, match the rest: three rounds, no loop.

    p = 1 sends all to one task; p = 'auto' makes the two one-task inputs about equal.
    """
    if p == "auto":
        p = balanced_share(edges)
    live = _live(edges, seed)
    if p >= 1:
        if ledger is not None:
            m = live.count()
            ledger.add(0, "solve", rounds=1, edges_in=m, sampled=m, p=1.0, max_part_edges=m)
        return match_in_one_task(live)
    upto = F.lit(int(p * RANK_LIMIT))
    sample = live.where(F.col("rank") <= upto)
    picked = stage(match_in_one_task(sample), "matched")
    left = drop_conflicts(live.where(F.col("rank") > upto), ends_of(picked), 2 * picked.count())
    if ledger is not None:
        left = stage(left, "live")
        m, size, survivors = live.count(), sample.count(), left.count()
        n = ends_of(live).agg(F.count_distinct("id")).first()[0]
        ledger.add(0, "shrink", rounds=2, edges_in=m, edges_out=survivors, sampled=size, p=p, max_part_edges=size, bound=min(m, int(2 * n / p)))
        ledger.add(1, "solve", rounds=1, edges_in=survivors, max_part_edges=survivors)
    return match_in_one_task(left).unionByName(picked)


def prefix_matchings(edges: DataFrame, bounds: Iterable[int], seed: int = 0) -> Iterator[tuple[int, int]]:
    """For each of the rising ``bounds``: pairs of the greedy matching with a rank up to it, and edges over it with both ends free.

    One task matches only the edges between two bounds that the pairs so far
    leave; what they leave in turn is stored for the next bound.
    """
    live, pairs = _live(edges, seed), 0
    for upto in bounds:
        picked = stage(match_in_one_task(live.where(F.col("rank") <= F.lit(upto))), "matched")
        taken = picked.count()
        # ranks are computed again sooner than written
        after = stage(drop_conflicts(live.where(F.col("rank") > F.lit(upto)), ends_of(picked), 2 * taken).select("src", "dst"), "live")
        unstage(live, picked)
        live, pairs = ranked(after, seed), pairs + taken
        live._edgesieve_path = after._edgesieve_path
        yield pairs, after.count()
    unstage(live)


def balanced_share(edges: DataFrame) -> float:
    """The sampling probability at which the sample, p m, is as large as what it is expected to leave.

    A vertex of a random graph stays free with probability about 1 / (1 + p d)
    after a greedy matching of the sample (d is the mean degree), so about
    m / (1 + p d) ** 2 edges are left.
    """
    row = edges.agg(F.count(F.lit(1)).alias("m")).first()
    n = ends_of(edges).agg(F.approx_count_distinct("id")).first()[0]
    if not row["m"] or not n:
        return 1.0
    degree, low, high = 2 * row["m"] / n, 0.0, 1.0
    for _ in range(40):
        p = (low + high) / 2
        low, high = (p, high) if p * (1 + p * degree) ** 2 < 1 else (low, p)
    return high
