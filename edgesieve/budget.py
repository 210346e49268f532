"""Memory budgets, and what the round model predicts for each problem."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession


@dataclass(frozen=True)
class Budget:
    """``eta`` edges fit in one task."""

    eta: int = 2_000_000
    max_passes: int = 40

    @classmethod
    def exponent(cls, n: int, eps: float) -> Budget:
        return cls(max(2, math.ceil(n ** (1 + eps))))

    @classmethod
    def three_round(cls, n: int, m: int) -> Budget:
        """The size at which matching ends after one sampling pass."""
        return cls(max(2, math.ceil(n ** (1 + 2 * density(n, m) / 3))))

    @classmethod
    def linear(cls, n: int) -> Budget:
        return cls(40 * n)

    def parts(self, edges: int) -> int:
        """Twice as many as an even deal needs, so that no part exceeds the budget."""
        return max(1, math.ceil(2 * edges / self.eta))

    def sample_probability(self, live: int) -> float:
        return min(1.0, self.eta / (10 * max(live, 1)))

    def check_weighted(self, n: int, spread: float) -> tuple[bool, int]:
        """Do the budgets of all weight classes fit, and the least that would."""
        need = max(2 * n * math.log2(max(n, 2)) ** 2, n * math.ceil(math.log2(max(spread, 2)) ** 2))
        return self.eta >= need, math.ceil(need)


def density(n: int, m: int) -> float:
    """c in m = n ** (1 + c)."""
    return math.log(m) / math.log(n) - 1 if n > 1 and m > 0 else 0.0


def _passes(m: int, shrink, eta: int, most: int = 60) -> int:
    done = 0
    while m > eta and done < most:
        after = shrink(m)
        if after >= m:
            return -1  # no progress at this budget: the distributed finish is needed
        m, done = after, done + 1
    return done


@dataclass(frozen=True)
class CutParams:
    """Exponents of the number of copies, the search fan-out, the contracted size and the renaming parts."""

    copies: float
    fanout: float
    target: float
    rename: float

    @classmethod
    def from_eps(cls, c: float, eps: float) -> CutParams:
        return cls(1 - eps / 2, eps, (1 + eps) / 2, c)

    def resolve(self, n: int) -> dict:
        copies, target = math.ceil(n**self.copies), max(2, math.ceil(n**self.target))
        one = min(1.0, n ** (2 * self.target - 2))
        return {"copies": copies, "candidates": max(2, math.ceil(n**self.fanout)), "target": target, "parts": max(1, math.ceil(n**self.rename)), "success": 1 - (1 - one) ** copies}


def exponents(n: int, m: int, eta: int) -> tuple[float, float]:
    """c of the graph and eps of the budget: m = n ** (1 + c), eta = n ** (1 + eps), eps between 0 and 1."""
    eps = math.log(max(eta, 1)) / math.log(n) - 1 if n > 1 else 0.0
    return density(n, m), min(1.0, max(0.0, eps))


#: Rounds of a pass, and those after the last one.
ROUNDS = {"forest": (1, 1), "components": (1, 1), "matching": (3, 1), "vertex_cover": (3, 1), "weighted_matching": (3, 2), "edge_cover": (3, 2)}


def predict(problem: str, n: int, m: int, eta: int, spread: float = 2.0) -> dict:
    """One row of predictions: passes, rounds, machines, the memory of one in edges, and whether the one-task finish is possible.

    ``spread`` is the heaviest weight over the lightest; for the cut, ``passes``
    are the levels of the threshold search and ``success`` is the probability of
    the minimum, which the other methods reach surely.
    """
    c, eps = exponents(n, m, eta)
    row = {"problem": problem, "n": n, "m": m, "eta": eta}
    if problem == "minimum_cut":
        d = CutParams.from_eps(c, eps)
        sizes = d.resolve(max(n, 2))
        memory = max(n ** (2 * d.target), n ** (1 + c - d.rename), n ** (1 + eps))
        machines = n**d.copies * (n ** (d.fanout + c - eps) + n**d.rename)
        levels = math.ceil((1 + c) / max(d.fanout, 1e-9)) if d.fanout > 0 else -1
        return row | {"passes": levels, "rounds": 2 * levels + 6 if levels > 0 else -1, "parts": math.ceil(machines), "one_task_finish": n ** (2 * d.target) <= 2 * eta, "memory": math.ceil(memory), "success": round(sizes["success"], 6)}
    if problem not in ROUNDS:
        raise ValueError(f"{problem} is none of {', '.join(ROUNDS)}, minimum_cut")
    shrink = (lambda x: min(x, math.ceil(2 * x / eta) * (n - 1))) if problem in ("forest", "components") else (lambda x: min(x, int(20 * n * x / eta)))
    passes = _passes(m, shrink, eta)
    a_pass, after = ROUNDS[problem]
    memory = eta if problem != "weighted_matching" else Budget(eta).check_weighted(n, spread)[1]
    return row | {"passes": passes, "rounds": a_pass * passes + after if passes >= 0 else -1, "parts": max(1, math.ceil(2 * m / eta)), "one_task_finish": passes >= 0, "memory": memory, "success": 1.0}


def round_model(total_edges: int, eta: int, eps: float, moved: int | None = None, rounds: int | None = None) -> dict:
    """Is the budget sublinear in the input, is what one round moves within the model's bound, are the rounds known to be few?"""
    moved = total_edges if moved is None else moved
    return {"memory_ok": eta <= total_edges ** (1 - eps), "total_ok": moved <= total_edges ** (2 - 2 * eps), "rounds_ok": rounds is None or rounds >= 0}


PROBLEMS = (*ROUNDS, "minimum_cut")
PLAN = "problem string, n long, m long, eta long, passes int, rounds int, parts long, one_task_finish boolean, memory long, success double, memory_ok boolean, total_ok boolean, rounds_ok boolean"


def plan(spark: SparkSession, n: int, m: int, eta: int, eps: float = 0.05) -> DataFrame:
    """A row for each problem: its predictions, and the round model's bounds for an exponent ``eps``."""
    rows = [predict(p, n, m, eta) for p in PROBLEMS]
    return spark.createDataFrame([tuple((r | round_model(m, r["memory"], eps, m, r["rounds"])).values()) for r in rows], PLAN)


def explain_plan(problem: str, n: int, m: int, budget: Budget | None = None) -> str:
    """The predictions for one problem as lines of text."""
    budget = budget or Budget()
    row = predict(problem, n, m, budget.eta)
    how = "one task at the end" if row["one_task_finish"] else "rounds of joins at the end, as the graph does not shrink below the budget"
    return "\n".join([f"{problem}: {n} vertices, {m} edges, {budget.eta} edges a task", f"  passes {row['passes']}, rounds {row['rounds']}, tasks a pass {row['parts']}, memory of one {row['memory']} edges", f"  {how}; probability of the stated quality {row['success']}"])
