"""The workloads: each runs named methods over a grid and returns one row for each configuration.

Columns are the grid, then what the ledger counted, then sizes, weights and, where
it can be had, the exact optimum. ``seconds`` is wall time of the call.
"""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgesieve.budget import Budget, CutParams, density, predict
from edgesieve.hashing import RANK_LIMIT
from edgesieve.ledger import Ledger
from edgesieve.operators import baselines, certify, covers, forest, matching, metrics, mincut, weighted
from edgesieve.runtime import stage, unstage
from edgesieve.sources import graphs

SHARES = (0.001, 0.003, 0.01, 0.03, 0.1, 0.3, 1.0)
#: Edges up to which an exact optimum is computed: that is done in one process.
MOST_EXACT = 100_000


def graph(spark: SparkSession, d: str, name: str) -> DataFrame:
    """A graph as a staged table: of the given tables, or ``random:<n>:<m>`` and ``path:<n>``."""
    kind, *sizes = name.split(":")
    if kind == "random":
        return stage(graphs.random_edges(spark, int(sizes[0]), int(sizes[1])), "workload")
    if kind == "path":
        return stage(graphs.path(spark, int(sizes[0])), "workload")
    if kind == "planted":
        return stage(graphs.planted_cut(spark, int(sizes[0]), int(sizes[1])), "workload")
    return stage(getattr(graphs, name)(spark, d), "workload")


def _timed(make: Callable[[], DataFrame]) -> tuple[DataFrame, int, float]:
    began = time.time()
    out = stage(make(), "answer")
    n = out.count()
    return out, n, round(time.time() - began, 3)


def _rows(spark: SparkSession, schema: str, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def sampling_sweep(spark: SparkSession, d: str, name: str = "part_copurchase", shares: tuple[float, ...] = SHARES, stream: bool = True) -> DataFrame:
    """Three-phase matching for each sampling probability, and the one-task stream (p = 0) beside it.

    All samples are prefixes of one rank, so a larger share goes on from the
    matching and the edges that the smaller one left: the counts are those of
    ``three_phase_matching``, whose third phase the later shares do piece by
    piece. ``largest_task`` is the larger one-task input of the method alone, and
    ``seconds`` is the time from the smallest share to the end of this one;
    ``bench.py`` times the method for each share from the start.
    """
    edges, rows = graph(spark, d, name), []
    if stream:
        _, size, seconds = _timed(lambda: baselines.stream_matching(edges, order="arrival"))
        rows.append((name, 0.0, 0, 0, size, edges.count(), 0, seconds))
    upto = {p: int(p * RANK_LIMIT) if p < 1 else RANK_LIMIT for p in sorted(shares)}
    sizes = matching.ranked(edges).agg(F.count(F.lit(1)).alias("m"), *[F.count_if(F.col("rank") <= F.lit(u)).alias(f"n{i}") for i, u in enumerate(upto.values())]).first()
    n, m = matching.ends_of(edges).distinct().count(), sizes["m"]
    began, pairs, counted = time.time(), 0, []
    for pairs, left in matching.prefix_matchings(edges, [*upto.values(), RANK_LIMIT]):  # noqa: B007
        counted.append((left, round(time.time() - began, 3)))
    place = {p: i for i, p in enumerate(upto)}
    for p in shares:
        size, (left, seconds) = sizes[f"n{place[p]}"], counted[place[p]]
        rows.append((name, p, size, left, pairs, max(size, left), min(m, int(2 * n / p)) if p < 1 else 0, seconds))
    return _rows(spark, "graph string, p double, sample long, survivors long, matching long, largest_task long, bound long, seconds double", rows)


def budget_sweep(spark: SparkSession, d: str, names: tuple[str, ...] = ("part_copurchase", "supplier_coorder")) -> DataFrame:
    """Passes, rounds and the largest task of the matching under each budget, beside the prediction."""
    rows = []
    for name in names:
        edges = graph(spark, d, name)
        n, m = matching.ends_of(edges).distinct().count(), edges.count()
        budgets = {"linear": Budget.linear(n), "three rounds": Budget.three_round(n, m), "eps 0.1": Budget.exponent(n, 0.1), "eps 0.3": Budget.exponent(n, 0.3), "n": Budget(n)}
        for kind, budget in budgets.items():
            ledger = Ledger()
            _, size, seconds = _timed(lambda budget=budget, ledger=ledger: matching.maximal_matching(edges, budget, ledger=ledger))
            shrinks = [r for r in ledger.rows if r.step == "shrink"]
            # the lemma's factor a pass: 20 n / eta of what the pass began with
            kept = all(r.edges_out <= 20 * n * r.edges_in / budget.eta for r in shrinks)
            rows.append((name, kind, n, m, budget.eta, ledger.passes, predict("matching", n, m, budget.eta)["passes"], ledger.rounds, ledger.largest_task, kept, sum(r.failed for r in ledger.rows), size, seconds))
    return _rows(spark, "graph string, budget string, n long, m long, eta long, passes int, predicted int, rounds int, largest_task long, within_bound boolean, overflows int, matching long, seconds double", rows)


def forests(spark: SparkSession, d: str, name: str = "supplier_coorder", parts: tuple[int, ...] = (2, 8, 32)) -> DataFrame:
    """One pass over several numbers of parts against its bound, and the other forests."""
    edges, rows = graph(spark, d, name), []
    m = edges.count()
    for count in parts:
        ledger = Ledger()
        tree, _, seconds = _timed(lambda count=count, ledger=ledger: forest.minimum_spanning_forest(edges, Budget(eta=max(2, -(-2 * m // count))), ledger=ledger))
        first = ledger.rows[0]
        rows.append((name, f"parts {count}", first.edges_out, first.bound, first.max_part_edges, ledger.passes, tree.agg(F.sum("w")).first()[0], seconds))
    for kind, make in {"sequential": baselines.sequential_forest, "rounds of joins": baselines.boruvka_forest, "vertex pairs": lambda e: baselines.vertex_pair_forest(e, 4)}.items():
        tree, _, seconds = _timed(lambda make=make: make(edges))
        rows.append((name, kind, 0, 0, 0, 0, tree.agg(F.sum("w")).first()[0], seconds))
    return _rows(spark, "graph string, method string, survivors long, bound long, largest_part long, passes int, weight long, seconds double", rows)


def component_rounds(spark: SparkSession, d: str, names: tuple[str, ...] = ("page_links", "turn_chain", "region_nation", "path:100")) -> DataFrame:
    """Rounds of label propagation, which follow the longest path, against the passes of the shrinking method."""
    rows = []
    for name in names:
        edges = graph(spark, d, name)
        ids = stage(matching.ends_of(edges).distinct(), "ids")
        ledger = Ledger()
        budget = Budget(eta=max(4, ids.count()))
        found = stage(forest.connected_components(edges, budget=budget, ledger=ledger), "answer")
        _, rounds = baselines.label_propagation(edges, ids)
        rows.append((name, ids.count(), found.select("component").distinct().count(), rounds, ledger.passes))
    return _rows(spark, "graph string, n long, components long, propagation_rounds int, passes int", rows)


def cover_ratios(spark: SparkSession, d: str, names: tuple[str, ...] = ("part_supplier", "customer_supplier", "customer_part")) -> DataFrame:
    """Matching, vertex cover and edge cover against the exact sizes of bipartite graphs."""
    rows = []
    for name in names:
        edges = graph(spark, d, name)
        size = matching.maximal_matching(edges).count()
        best = baselines.exact_cover_sizes(edges).first().asDict() if edges.count() <= MOST_EXACT else {}
        rows.append((name, size, best.get("matching"), covers.vertex_cover(edges).count(), best.get("vertex_cover"), covers.edge_cover(edges).count(), best.get("edge_cover")))
    return _rows(spark, "graph string, matching long, best_matching long, vertex_cover long, best_vertex_cover long, edge_cover long, best_edge_cover long", rows)


def weight_ratios(spark: SparkSession, d: str, names: tuple[str, ...] = ("customer_supplier", "part_supplier")) -> DataFrame:
    """Weights of the class method for several bases and of its baselines, against the heaviest assignment."""
    rows = []
    for name in names:
        edges = graph(spark, d, name)
        best = baselines.exact_matching(edges, "assignment") if edges.count() <= MOST_EXACT else None
        makers = {f"classes of {b:g}": (lambda b=b: weighted.weighted_matching(edges, base=b)) for b in (1.5, 2, 4)}
        makers |= {"stream by class": lambda: baselines.stream_weight_classes(edges), "heaviest first": lambda: baselines.heaviest_first(edges)}
        for kind, make in makers.items():
            found, _, seconds = _timed(make)
            total = found.agg(F.sum("w")).first()[0]
            rows.append((name, kind, total, best, best / total if best else None, seconds))
    return _rows(spark, "graph string, method string, weight long, best long, ratio double, seconds double", rows)


def tight_ratios(spark: SparkSession, d: str, top: int = 4, sizes: tuple[int, ...] = (4, 8, 12)) -> DataFrame:
    """The family on which the combined classes lose nearly a factor of 8: the ratio grows with its size."""
    rows = []
    for size in sizes:
        got = weighted.weighted_matching(stage(graphs.tight(spark, top, size), "tight")).agg(F.sum("w")).first()[0]
        best = 2 * size * (2 ** (top + 2) - 4)  # weights are scaled by 2
        rows.append((top, size, got, best, best / got, 8 - 2.0 ** (3 - top)))
    return _rows(spark, "top int, size int, weight long, best_at_least long, ratio double, limit double", rows)


def cut_success(spark: SparkSession, d: str, names: tuple[str, ...] = ("planted:60:4", "nation_trade"), seeds: int = 40, eps: float = 0.5) -> DataFrame:
    """The share of copies that reach the minimum, for the method's target and for contraction to two vertices."""
    rows = []
    for name in names:
        edges = graph(spark, d, name)
        best = baselines.exact_cut(edges).first()["value"]
        n = matching.ends_of(edges).distinct().count()
        degree = baselines.min_degree_cut(edges).first()["value"]
        params = CutParams.from_eps(density(n, edges.count()), eps).resolve(n)
        for target in (params["target"], 2):
            values = mincut.cut_copies(edges, n, seeds, target, seed=11)[0]
            hits = values.where(F.col("value") == best).count()
            rows.append((name, n, best, degree, target, seeds, hits, hits / seeds, target * (target - 1) / (n * (n - 1)), params["copies"], params["success"]))
    return _rows(spark, "graph string, n long, best long, smallest_degree long, target int, copies int, hits long, share double, guaranteed double, copies_of_method int, success_of_method double", rows)


def search_levels(spark: SparkSession, d: str, names: tuple[str, ...] = ("planted:60:4", "nation_trade"), copies: int = 8, fanouts: tuple[int, ...] = (2, 4, 8)) -> DataFrame:
    """Levels of the threshold search by its number of candidates, and whether it meets the forest's answer."""
    rows = []
    for name in names:
        edges = graph(spark, d, name)
        n = matching.ends_of(edges).distinct().count()
        target = max(2, n // 3)
        labelled = stage(mincut.label_copies(edges, copies), "labelled")
        trees = mincut.label_forest(labelled)
        exact = stage(mincut.find_threshold_forest(trees, n, target).withColumnRenamed("threshold", "exact"), "exact")
        for fanout in fanouts:
            ledger = Ledger()
            found = stage(mincut.find_threshold_search(labelled, n, target, fanout, ledger=ledger), "found")
            under = trees.join(found, "copy").where("label <= threshold").groupBy("copy").agg(F.count(F.lit(1)).alias("n"))
            same = under.join(trees.join(exact, "copy").where("label <= exact").groupBy("copy").agg(F.count(F.lit(1)).alias("m")), "copy").where("n = m").count()
            rows.append((name, n, fanout, sum(r.step == "search level" for r in ledger.rows), same, copies))
    return _rows(spark, "graph string, n long, fanout int, levels int, copies_that_agree long, copies int", rows)


def rename_loads(spark: SparkSession, d: str, names: tuple[str, ...] = ("supplier_coorder", "part_copurchase", "part_supplier")) -> DataFrame:
    """The fullest task of the renaming against the mean, with n ** c tasks."""
    rows = []
    for name in names:
        edges = graph(spark, d, name)
        n = matching.ends_of(edges).distinct().count()
        parts = CutParams.from_eps(density(n, edges.count()), 0.5).resolve(n)["parts"]
        rows += [(name, n, parts, r["side"], r["most"], r["ratio"]) for r in mincut.rename_load(edges, parts).collect()]
    return _rows(spark, "graph string, n long, parts int, side string, most long, ratio double", rows)


def overflow_share(spark: SparkSession, d: str, name: str = "part_copurchase", seeds: int = 50, shares: tuple[float, ...] = (0.1, 0.9, 1.0, 1.1)) -> DataFrame:
    """The share of seeds whose sample exceeds the budget, when the expected sample is ``share`` of it; the method takes 0.1."""
    edges = graph(spark, d, name)
    m = edges.count()
    eta = max(10, m // 20)
    drawn = edges.select("src", "dst", F.explode(F.sequence(F.lit(0), F.lit(seeds - 1))).alias("seed"))
    u = F.pmod(F.xxhash64("seed", F.lit(77), "src", "dst"), F.lit(1 << 40)) / float(1 << 40)
    sizes = drawn.withColumn("u", u).groupBy("seed").agg(*[F.sum((F.col("u") < s * eta / m).cast("long")).alias(f"n{i}") for i, s in enumerate(shares)])
    row = sizes.agg(*[F.avg((F.col(f"n{i}") > eta).cast("double")).alias(f"f{i}") for i in range(len(shares))], *[F.max(f"n{i}").alias(f"m{i}") for i in range(len(shares))]).first()
    return _rows(spark, "graph string, eta long, expected_share double, seeds int, overflow_share double, largest_sample long", [(name, eta, s, seeds, row[f"f{i}"], row[f"m{i}"]) for i, s in enumerate(shares)])


def weak_schemes(spark: SparkSession, d: str, name: str = "part_supplier", parts: int = 8, p: float = 0.05) -> DataFrame:
    """Sizes and edges left free by partition-only and sample-only matchings, beside the whole method."""
    edges, rows = graph(spark, d, name), []
    for kind, make in {"maximal": lambda: matching.maximal_matching(edges), "parts only": lambda: baselines.partitioned_matching(edges, parts), "sample only": lambda: baselines.sampled_matching(edges, p)}.items():
        found, size, _ = _timed(make)
        rows.append((kind, size, certify.matching(edges, found).first()["free_edges"]))
        unstage(found)
    return _rows(spark, "method string, pairs long, free_edges long", rows)


def partition_trap(spark: SparkSession, d: str, size: int = 200, parts: int = 8) -> DataFrame:
    """A graph on which parts alone do badly: a few hubs joined to everything hide a perfect matching.

    Every part's matching is drawn to the hubs' edges, which are most of the graph.
    """
    hubs = max(2, size // 10)
    pairs = spark.range(size).select(F.col("id").alias("src"), (F.col("id") + size).alias("dst"), F.lit(1).cast("long").alias("w"))
    around = spark.range(hubs * 2 * size).select(F.expr(f"id % {2 * size}").alias("src"), (F.expr(f"id DIV {2 * size}") + 2 * size).alias("dst"), F.lit(1).cast("long").alias("w"))
    edges = stage(pairs.unionByName(around), "trap")
    rows = []
    for kind, found in {"maximal": matching.maximal_matching(edges), "parts only": baselines.partitioned_matching(edges, parts), "sample only": baselines.sampled_matching(edges, 0.05)}.items():
        found = stage(found, "answer")
        rows.append((kind, size + hubs // 2, found.count(), certify.matching(edges, found).first()["free_edges"]))
    return _rows(spark, "method string, best_at_least int, pairs long, free_edges long", rows)


def densities(spark: SparkSession, d: str, names: tuple[str, ...] = ("part_supplier", "customer_supplier", "customer_part", "part_copurchase", "supplier_coorder", "nation_trade", "user_cooccurrence")) -> DataFrame:
    """n, m and the density exponent of each graph."""
    out = None
    for name in names:
        row = metrics.density_exponent(getattr(graphs, name)(spark, d)).select(F.lit(name).alias("graph"), "n", "m", "c")
        out = row if out is None else out.unionByName(row)
    return out


ALL = {f.__name__: f for f in (sampling_sweep, budget_sweep, forests, component_rounds, cover_ratios, weight_ratios, tight_ratios, cut_success, search_levels, rename_loads, overflow_share, weak_schemes, partition_trap, densities)}
