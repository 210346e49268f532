"""Headline workloads: one JSON line of seconds for the driver, with what the event log counted for each.

BENCH_SF_DIR, BENCH_CPUS and BENCH_EDGES (edges of the generated graph, 0 for none) set the size.
"""

from __future__ import annotations

import json
import os
import shutil
import tempfile
import time

from pyspark.sql import SparkSession

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
EDGES = int(os.environ.get("BENCH_EDGES", "10000000"))
SWEEP = (0.001, 0.003, 0.01, 0.03, 0.1, 0.3, 1.0)


def main() -> None:
    from edgesieve.budget import Budget
    from edgesieve.ledger import from_event_log, work_efficiency
    from edgesieve.operators import baselines, covers, forest, matching, mincut, weighted
    from edgesieve.runtime import stage
    from edgesieve.sources import graphs

    log = tempfile.mkdtemp(prefix="bench-")
    config = {"spark.sql.shuffle.partitions": CPUS, "spark.driver.memory": "12g", "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false", "spark.sql.session.timeZone": "UTC", "spark.eventLog.enabled": "true", "spark.eventLog.dir": f"file://{log}", "spark.eventLog.compress": "false", "spark.eventLog.rolling.enabled": "false"}
    spark = SparkSession.builder.master(f"local[{CPUS}]").config(map=config).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    sizes: dict[str, int] = {}
    spans: dict[str, tuple[float, float]] = {}

    def timed(name: str, make) -> None:
        began = time.time()
        sizes[name] = make().count()
        spans[name] = (began, time.time())
        seconds[name] = round(spans[name][1] - began, 3)

    # code is compiled and Python workers are started before the clock runs
    small = stage(graphs.random_edges(spark, 2_000, 40_000), "warm-up")
    for make in (lambda: baselines.stream_matching(small, order="arrival"), lambda: baselines.stream_matching(small), lambda: matching.three_phase_matching(small, 0.1), lambda: weighted.weighted_matching(small), lambda: forest.minimum_spanning_forest(small, Budget(eta=9_000)), lambda: covers.edge_cover(small)):
        make().count()

    parts = stage(graphs.part_copurchase(spark, SF_DIR), "bench")
    edges = {"part_copurchase": parts.count()}
    timed("stream_matching", lambda: baselines.stream_matching(parts, order="arrival"))
    timed("stream_matching_by_rank", lambda: baselines.stream_matching(parts))
    for p in (*SWEEP, "auto"):
        timed(f"three_phase_p{p}", lambda p=p: matching.three_phase_matching(parts, p))
    timed("maximal_matching", lambda: matching.maximal_matching(parts, Budget(eta=200_000)))
    timed("maximal_matching_linear", lambda: matching.maximal_matching(parts, Budget.linear(20_000)))
    timed("vertex_cover", lambda: covers.vertex_cover(parts, Budget(eta=200_000)))
    trade = stage(graphs.customer_supplier(spark, SF_DIR), "bench")
    timed("weighted_matching", lambda: weighted.weighted_matching(trade, Budget(eta=100_000)))
    timed("heaviest_first", lambda: baselines.heaviest_first(trade))
    timed("edge_cover", lambda: covers.edge_cover(trade, Budget(eta=100_000)))
    dense = stage(graphs.supplier_coorder(spark, SF_DIR), "bench")
    edges["supplier_coorder"] = dense.count()
    for count in (8, 32):
        timed(f"forest_parts{count}", lambda n=count: forest.minimum_spanning_forest(dense, Budget(eta=2 * edges["supplier_coorder"] // n)))
    timed("sequential_forest", lambda: baselines.sequential_forest(dense))
    timed("components", lambda: forest.connected_components(dense))
    timed("minimum_cut", lambda: mincut.minimum_cut(dense, copies=4, target=178))
    timed("minimum_cut_all_copies", lambda: mincut.minimum_cut(dense))
    if EDGES:
        big = stage(graphs.random_edges(spark, max(2, EDGES // 50), EDGES), "bench")
        edges["random"] = big.count()
        timed("random_stream", lambda: baselines.stream_matching(big, order="arrival"))
        for p in (0.01, 0.03, 0.1, 1.0):
            timed(f"random_three_phase_p{p}", lambda p=p: matching.three_phase_matching(big, p))
        timed("random_maximal_matching", lambda: matching.maximal_matching(big))
        timed("random_forest", lambda: forest.minimum_spanning_forest(big))
        timed("random_sequential_forest", lambda: baselines.sequential_forest(big))
    spark.stop()
    measures = from_event_log(log, spans)
    shutil.rmtree(log, ignore_errors=True)
    efficiency = {name: work_efficiency(measures, name, base) for name, base in (("three_phase_p0.03", "stream_matching"), ("maximal_matching", "stream_matching"), ("forest_parts8", "sequential_forest"), ("random_three_phase_p0.03", "random_stream"), ("random_forest", "random_sequential_forest")) if name in measures and base in measures}
    print(json.dumps({"metric": "total_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "rows": sizes, "edges": edges, "measures": measures, "work_efficiency": efficiency, "sf": SF_DIR.rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
