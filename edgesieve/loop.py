"""The loop that the methods share: drop edges in parallel until what is left fits in one task."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edgesieve.budget import Budget
from edgesieve.ledger import Ledger
from edgesieve.runtime import unstage

#: A pass that keeps more than this share of the edges is not worth another one.
STALLED = 0.9


@dataclass
class Shrunk:
    """What a loop ended with: the staged edges, their number, the passes done, and whether they fit."""

    edges: DataFrame
    live: int
    passes: int
    fits: bool


def shrink_until(state: DataFrame, budget: Budget, step: Callable[[DataFrame, int, int], tuple[DataFrame, dict]], ledger: Ledger | None = None, max_passes: int | None = None, stalled: float = STALLED) -> Shrunk:
    """Run ``step(edges, live, turn) -> (staged edges, facts for the ledger)`` until at most ``eta`` edges are left.

    The loop also ends after ``max_passes``, or when a pass hardly shrinks the
    graph; ``fits`` then tells the caller to finish by rounds of joins. Tables of
    finished passes are deleted.
    """
    live, turn = state.count(), 0
    most = budget.max_passes if max_passes is None else max_passes
    while live > budget.eta and turn < most:
        after, facts = step(state, live, turn)
        left = after.count()
        if ledger is not None:
            ledger.add(turn, facts.pop("step", "shrink"), edges_in=live, edges_out=left, **facts)
        unstage(state)
        hardly = left > stalled * live
        state, live, turn = after, left, turn + 1
        if hardly:
            break
    return Shrunk(state, live, turn, live <= budget.eta)


def deal(edges: DataFrame, part: Column, parts: int, eta: int, again: Column) -> tuple[DataFrame, dict]:
    """``edges`` with a column ``__part``, and the measured sizes of the parts.

    A part over the budget is dealt once more by ``again``, a second hash, into
    twice as many parts as an even deal needs. One narrow count of the parts
    gives the sizes; there are 2 m / eta parts, so the heavy ones fit the driver.
    """
    dealt = edges.withColumn("__part", part.cast("long"))
    sizes = dealt.groupBy("__part").agg(F.count(F.lit(1)).alias("n"))
    heavy = {r["__part"]: -(-2 * r["n"] // max(eta, 1)) for r in sizes.where(F.col("n") > eta).collect()}
    if heavy:
        over = F.coalesce(F.try_element_at(F.create_map(*[F.lit(x) for p, n in heavy.items() for x in (p, int(n))]), F.col("__part")), F.lit(1))
        dealt = dealt.withColumn("__part", F.col("__part") + F.lit(parts) * F.pmod(again, over))
        sizes = dealt.groupBy("__part").agg(F.count(F.lit(1)).alias("n"))
    row = sizes.agg(F.count(F.lit(1)).alias("parts"), F.max("n").alias("most")).first()
    return dealt, {"parts": row["parts"], "max_part_edges": row["most"] or 0}
