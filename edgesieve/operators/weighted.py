"""Weighted matching by classes of weights that double: match each class, then combine from heavy to light."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edgesieve.budget import Budget
from edgesieve.hashing import RANK_LIMIT
from edgesieve.kernels import greedy_matching
from edgesieve.ledger import Ledger
from edgesieve.operators.matching import SampleOverflow, drop_conflicts, ends_of, match_table, ranked
from edgesieve.runtime import stage, unstage


def lightest(edges: DataFrame) -> int:
    """What weights are divided by; kept as an integer so that class bounds compare exactly."""
    return edges.agg(F.min("w").alias("w")).first()["w"] or 1


def normalise(edges: DataFrame) -> tuple[DataFrame, int]:
    """The edges with ``relative``, their weight over the lightest one, and that one."""
    least = lightest(edges)
    return edges.withColumn("relative", F.col("w") / F.lit(least)), least


def weight_class(w: Column, least: int, base: float = 2, most: int = 80) -> Column:
    """1 for weights up to ``base`` times the least, then a class for each further factor."""
    bounds = [least * base**i for i in range(1, most)]
    bounds = [int(b) if float(b).is_integer() else b for b in bounds if b < 2**62]
    return F.size(F.filter(F.array(*[F.lit(float(b)) for b in bounds]), lambda b: b < w)) + 1


def classed(edges: DataFrame, base: float = 2, seed: int = 0) -> DataFrame:
    """The edges with their rank and weight class."""
    return ranked(edges, seed).withColumn("wclass", weight_class(F.col("w"), lightest(edges), base))


def _combine(table: pa.Table) -> pa.Table:
    order = np.lexsort((np.asarray(table["dst"]), np.asarray(table["src"]), np.asarray(table["rank"]), -np.asarray(table["wclass"]).astype(np.int64)))
    table = table.take(pa.array(order))
    return table.take(pa.array(greedy_matching(np.asarray(table["src"]), np.asarray(table["dst"]))))


def class_matchings(edges: DataFrame, budget: Budget | None = None, base: float = 2, seed: int = 0, ledger: Ledger | None = None, on_overflow: str = "split") -> DataFrame:
    """A maximal matching of each class; all classes advance in one job a pass, each at its own sampling rate.

    A class whose sample exceeds the budget fails (``fail``) or is matched by
    rounds of joins (``split``), as is one that still exceeds it after the last
    pass. At most 80 classes exist, so their sizes fit the driver.
    """
    from edgesieve.operators.baselines import local_minimum_matching

    budget, ledger = budget or Budget(), ledger if ledger is not None else Ledger("weighted")
    state = stage(classed(edges, base, seed), "classes")
    counts = lambda df: {r["wclass"]: r["n"] for r in df.groupBy("wclass").agg(F.count(F.lit(1)).alias("n")).collect()}
    by = ("wclass",)

    def matched(part: DataFrame, sizes: dict[int, int]) -> DataFrame:
        """Each class in a task where it fits, else by rounds of joins over all that don't."""
        over = [c for c, n in sizes.items() if n > budget.eta]
        if over and on_overflow == "fail":
            raise SampleOverflow(f"classes {over} exceed the budget of {budget.eta} edges")
        small = part.where(~F.col("wclass").isin(over)) if over else part
        out = small.groupBy("wclass").applyInArrow(lambda t: match_table(t), part.schema)
        return out.unionByName(local_minimum_matching(part.where(F.col("wclass").isin(over)), by=by)) if over else out

    reached: dict[int, int] = {}
    found: list[DataFrame] = []
    sizes = counts(state)
    for turn in range(budget.max_passes):
        if all(n <= budget.eta for n in sizes.values()):
            break
        for c, n in sizes.items():
            before = reached.get(c, 0)
            reached[c] = RANK_LIMIT if n <= budget.eta else before + int(budget.sample_probability(n) * (RANK_LIMIT - before))
        limit = F.lit(0).cast("long")
        for c, r in reached.items():
            limit = F.when(F.col("wclass") == c, F.lit(r)).otherwise(limit)
        sample = stage(state.where(F.col("rank") <= limit), "sample")
        drawn = counts(sample)
        picked = stage(matched(sample, drawn), "matched")
        after = stage(drop_conflicts(state.where(F.col("rank") > limit), ends_of(picked, *by), 2 * picked.count(), by), "classes")
        unstage(state, sample)
        found.append(picked)
        live, state = sum(sizes.values()), after
        sizes = counts(state)
        ledger.add(turn, "shrink", rounds=3, edges_in=live, edges_out=sum(sizes.values()), sampled=sum(drawn.values()), parts=len(drawn), max_part_edges=max(drawn.values(), default=0), failed=any(n > budget.eta for n in drawn.values()))
    ledger.add(len(found), "solve", rounds=1, edges_in=sum(sizes.values()), parts=len(sizes), max_part_edges=max(sizes.values(), default=0))
    rest = matched(state, sizes)
    for picked in found:
        rest = rest.unionByName(picked)
    return rest


def combine_classes(matchings: DataFrame, budget: Budget | None = None, ledger: Ledger | None = None) -> DataFrame:
    """Take the classes' edges from heavy to light, in rank order within a class.

    They are at most n / 2 edges for each class: in one task where they fit the
    budget, else by rounds of joins with the same answer.
    """
    from edgesieve.operators.baselines import local_minimum_matching

    budget = budget or Budget()
    matchings = stage(matchings, "class-matchings")
    live = matchings.count()
    if ledger is not None:
        ledger.add(0, "combine", rounds=1, edges_in=live, max_part_edges=min(live, budget.eta))
    if live > budget.eta:
        return local_minimum_matching(matchings, order=("-wclass", "rank", "src", "dst"))
    return matchings.groupBy(F.lit(0).alias("__one")).applyInArrow(lambda t: _combine(t), matchings.schema)


def weighted_matching(edges: DataFrame, budget: Budget | None = None, base: float = 2, seed: int = 0, ledger: Ledger | None = None) -> DataFrame:
    """(src, dst, w, rank, wclass): at least an eighth of the heaviest matching's weight for ``base`` 2."""
    return combine_classes(class_matchings(edges, budget, base, seed, ledger), budget, ledger)
