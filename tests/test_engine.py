import datetime
import json
import random
import time

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F
from pyspark.sql.utils import StreamingQueryException

from edgesieve import ledger as measures
from edgesieve import workloads
from edgesieve.budget import PROBLEMS, Budget, explain_plan, predict, round_model
from edgesieve.functions import udfs
from edgesieve.operators import certify, forest, matching, metrics
from edgesieve.runtime import release, stage, unstage
from edgesieve.sources import graphs, readers
from edgesieve.streaming import incremental

SF = "/root/testdata/sf0.001"
EDGES = "src long, dst long, w long"


def rows_of(df):
    return sorted(tuple(r) for r in df.select("src", "dst", "w").collect())


def arrivals(spark, path, first, n=3, per=40):
    """Files of edges, one for each micro-batch."""
    draw, out = random.Random(first), []
    for k in range(first, first + n):
        edges = [(u, v, draw.randrange(1, 99)) for u, v in (sorted(draw.sample(range(30), 2)) for _ in range(per))]
        spark.createDataFrame(edges, EDGES).coalesce(1).write.mode("append").parquet(f"{path}/in")
        out += edges
    return out


def run(spark, keeper, path):
    stream = spark.readStream.schema(EDGES).option("maxFilesPerTrigger", 1).parquet(f"{path}/in")
    incremental.follow(stream, keeper, f"{path}/checkpoint").awaitTermination()


def test_a_forest_of_a_stream_survives_restarts_and_replays(spark, tmp_path):
    path, state = str(tmp_path), f"{tmp_path}/state"
    seen = arrivals(spark, path, 0)
    run(spark, incremental.IncrementalForest(spark, state, Budget(eta=50)), path)
    seen += arrivals(spark, path, 10)
    # another process: nothing but the folder is left of the first one
    keeper = incremental.IncrementalForest(spark, state, Budget(eta=50))
    run(spark, keeper, path)
    whole = rows_of(forest.minimum_spanning_forest(graphs.canonical_edges(spark.createDataFrame(seen, EDGES), "min", w="w")))
    assert rows_of(keeper.state()) == whole and len(keeper.batches()) == 2
    last = keeper.batches()[-1]
    again = spark.createDataFrame(seen[-40:], EDGES)
    keeper(again, last)
    assert rows_of(keeper.state()) == whole and keeper.batches()[-1] == last


def test_a_matching_of_a_stream_is_maximal_and_its_replay_is_the_same(spark, tmp_path):
    path, state = str(tmp_path), f"{tmp_path}/state"
    seen = arrivals(spark, path, 20)
    run(spark, incremental.IncrementalMatching(spark, state), path)
    seen += arrivals(spark, path, 30, n=1)
    keeper = incremental.IncrementalMatching(spark, state)
    run(spark, keeper, path)
    edges = graphs.canonical_edges(spark.createDataFrame(seen, EDGES))
    held = stage(keeper.state(), "held")
    assert tuple(certify.matching(edges, held).first())[2:] == (0, 0, 0)
    keeper(spark.createDataFrame(seen[-40:], EDGES), keeper.batches()[-1])
    assert rows_of(keeper.state()) == rows_of(held)


def test_deletions_are_refused(spark, tmp_path):
    spark.createDataFrame([(1, 2, -1)], EDGES).write.parquet(f"{tmp_path}/in")
    with pytest.raises(StreamingQueryException):
        run(spark, incremental.IncrementalForest(spark, f"{tmp_path}/state"), str(tmp_path))


EVENTS = "event_id long, ts timestamp, user_id long, event_type string"


def events(spark, path, batches):
    at = datetime.datetime(2024, 1, 1)
    for rows in batches:
        spark.createDataFrame([(i, at + datetime.timedelta(seconds=s), u, k) for i, s, u, k in rows], EVENTS).coalesce(1).write.mode("append").parquet(path)
        time.sleep(1.1)  # files are taken in the order of their times
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(path), spark.read.parquet(path)


def drained(df, name, mode="append"):
    df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return df.sparkSession.table(name)


def test_windows_of_a_stream_are_those_of_the_table_but_for_late_rows(spark, tmp_path):
    hour = 3600
    stream, _ = events(spark, f"{tmp_path}/e", [[(1, 0, 1, "a"), (2, 10, 2, "a")], [(3, 90 * hour, 3, "a")], [(6, 90 * hour + 1, 6, "a")], [(4, 20, 4, "a"), (5, 200 * hour, 5, "a")]])
    got = drained(incremental.windowed_edges(stream, "1 hour"), "windows").select("n", "users").collect()
    # the fourth event is three days late and dropped; the last window is still open
    assert sorted(map(tuple, got)) == [(2, 3), (2, 9)]
    batch = incremental.windowed_edges(spark.read.parquet(f"{tmp_path}/e"), "1 hour").select("n", "users").collect()
    assert sorted(map(tuple, batch)) == [(1, 5), (2, 9), (3, 7)]
    sessions = drained(incremental.session_edges(stream, "1 hour"), "sessions").select("user_id", "n").collect()
    assert {(1, 1), (2, 1)} <= set(map(tuple, sessions))


def test_streams_join_within_an_interval_and_drop_repeats(spark, tmp_path):
    draw = random.Random(2)
    rows = [(i, draw.randrange(4000), draw.randrange(5), draw.choice("ab")) for i in range(120)]
    stream, table = events(spark, f"{tmp_path}/e", [rows[:60], rows[60:]])
    pairs = {(a, b) for a, s, u, k in rows for b, t, v, q in rows if k == q and u != v and 0 < t - s <= 300}
    assert {(r["a"], r["b"]) for r in incremental.interval_pairs(table, table).collect()} == pairs
    assert {(r["a"], r["b"]) for r in drained(incremental.interval_pairs(stream, stream), "pairs").collect()} == pairs
    twice, both = events(spark, f"{tmp_path}/f", [rows[:30], rows[:40]])
    assert drained(incremental.first_sightings(twice), "once").count() == incremental.first_sightings(both).count() == 40


def test_edge_lists_of_all_kinds(spark, tmp_path):
    want = [(1, 2, 5), (2, 3, 7)]
    frame = spark.createDataFrame([*want, (3, 3, 1), (2, 1, 9), (None, 1, 1)], EDGES)
    for kind in ("parquet", "json", "csv"):
        writer = frame.write.option("header", True)
        getattr(writer, kind)(f"{tmp_path}/{kind}")
        assert rows_of(readers.read_edges(spark, f"{tmp_path}/{kind}", kind, "min", "w")) == want
    (tmp_path / "edges.txt").write_text("# src dst w\n1 2 5\n\n2   1\t9\n3 2 7\n4 4 1\nnot an edge\n")
    assert rows_of(readers.read_edges(spark, str(tmp_path / "edges.txt"), "text", "min", "w")) == want
    assert rows_of(readers.read_edges(spark, str(tmp_path / "edges.txt"), "text")) == [(1, 2, 1), (2, 3, 1)]
    parts = readers.read_edges(spark, f"{tmp_path}/parquet", "parquet", "min", "w").withColumn("part", F.col("src") % 2)
    readers.write_edges(parts, f"{tmp_path}/parts", "part")
    assert spark.read.parquet(f"{tmp_path}/parts").where("part = 1").select("src").collect()[0][0] == 1
    with pytest.raises(Exception, match="already exists"):
        readers.write_edges(parts, f"{tmp_path}/parts")
    readers.run_only(parts)


def test_bucketed_edges_join_without_an_exchange(spark):
    spark.sql("DROP TABLE IF EXISTS bucketed_edges")
    held = readers.save_bucketed(graphs.random_edges(spark, 50, 300), "bucketed_edges", 4)
    degrees = held.hint("merge").groupBy("src").count()
    plan = degrees._jdf.queryExecution().executedPlan().toString()
    spark.sql("DROP TABLE bucketed_edges")
    assert "Exchange" not in plan


def test_filters_and_columns_reach_the_scan(spark):
    frame = spark.read.parquet(f"{SF}/lineitem.parquet")
    plan = frame.where("l_quantity >= 40").select("l_partkey", "l_suppkey")._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThanOrEqual(l_quantity,40.0)]" in plan and "l_comment" not in plan.split("ReadSchema")[1]
    # the sample is a range of ranks over the staged table, and no Python runs before it
    live = stage(matching.ranked(graphs.part_supplier(spark, SF)), "live")
    plan = live.where("rank <= 1000")._jdf.queryExecution().executedPlan().toString()
    assert "LessThanOrEqual(rank,1000)" in plan and "Python" not in plan


def test_the_event_log_is_read_by_spans(tmp_path):
    def task(stage_id, at, ms, written, read):
        shuffle = {"Total Records Read": read, "Remote Bytes Read": 0, "Local Bytes Read": 8 * read}
        m = {"Executor Run Time": ms, "Shuffle Write Metrics": {"Shuffle Bytes Written": written}, "Shuffle Read Metrics": shuffle, "Input Metrics": {"Records Read": 0, "Bytes Read": 0}}
        return json.dumps({"Event": "SparkListenerTaskEnd", "Stage ID": stage_id, "Task Info": {"Launch Time": at * 1000, "Accumulables": []}, "Task Metrics": m})

    (tmp_path / "log").write_text("\n".join([task(0, 1, 100, 500, 0), task(0, 1, 50, 300, 0), task(1, 2, 30, 100, 12), task(2, 3, 10, 0, 5), task(3, 9, 40, 9, 1), '{"Event":"SparkListenerJobEnd"}']))
    got = measures.from_event_log(str(tmp_path), {"a": (0, 5), "b": (8, 10)})
    assert got["a"] == {"rounds": 2, "tasks": 4, "work_ms": 190, "shuffled_bytes": 900, "most_shuffled": 800, "largest_task_rows": 12, "largest_task_bytes": 96, "python_tasks": 0}
    assert got["b"]["work_ms"] == 40 and measures.work_efficiency(got, "a", "b") == 4.75


def test_plans_are_told_and_checked():
    text = explain_plan("matching", 2_000, 115_729, Budget(eta=100_000))
    assert "passes 1, rounds 4" in text and "one task" in text
    assert "rounds of joins" in explain_plan("forest", 10_000, 20_000, Budget(eta=500))
    for problem in PROBLEMS:
        row = predict(problem, 2_000, 115_729, 100_000)
        assert row["rounds"] > 0 and row["memory"] > 0 and 0 < row["success"] <= 1
    with pytest.raises(ValueError):
        predict("colouring", 10, 10, 10)
    assert round_model(10**6, 10**5, 0.1) == {"memory_ok": True, "total_ok": True, "rounds_ok": True}
    assert round_model(10**6, 10**6, 0.1, rounds=-1) == {"memory_ok": False, "total_ok": True, "rounds_ok": False}
    assert Budget(eta=10**9).check_weighted(1000, 64.0)[0] and not Budget(eta=10).check_weighted(1000, 64.0)[0]


def test_table_functions_know_empty_and_single_inputs(spark):
    udfs.register(spark)
    one = spark.createDataFrame([(1, 2, 5)], EDGES)
    assert [tuple(r) for r in spark.sql("SELECT * FROM exact_cut(TABLE({e}) WITH SINGLE PARTITION)", e=one).collect()] in ([(5, 1)], [(5, 2)])
    assert spark.sql("SELECT * FROM partition_forest(TABLE({e}) WITH SINGLE PARTITION)", e=one.limit(0)).count() == 0
    path = graphs.path(spark, 2_000).select("src", "dst", F.col("src").alias("rank"))
    assert spark.sql("SELECT * FROM greedy_match(TABLE({e}) WITH SINGLE PARTITION)", e=path).count() == 1_000


def test_triangles_and_staged_tables(spark):
    assert metrics.triangles(graphs.clique(spark, 8)).first()[0] == 56 and metrics.triangles(graphs.path(spark, 8)).first()[0] == 0
    held = stage(graphs.path(spark, 4), "gone")
    unstage(held, graphs.path(spark, 4))
    with pytest.raises(Exception, match="(?i)not.*exist"):
        spark.read.parquet(held._edgesieve_path).count()


def test_workloads_show_the_proved_bounds(spark):
    sweep = {r["p"]: r for r in workloads.sampling_sweep(spark, SF, "part_copurchase", (0.01, 0.1, 1.0)).collect()}
    assert len({r["matching"] for p, r in sweep.items() if p}) == 1 and sweep[0.01]["survivors"] > sweep[0.1]["survivors"] > 0
    assert all(r["survivors"] <= r["bound"] for p, r in sweep.items() if 0 < p < 1) and sweep[1.0]["largest_task"] == sweep[0.0]["largest_task"]
    for r in workloads.forests(spark, "/root/testdata/sf0.01").collect():
        assert r["survivors"] <= r["bound"] and r["weight"] == 61_705
    trap = {r["method"]: r for r in workloads.partition_trap(spark, SF).collect()}
    assert trap["maximal"]["free_edges"] == 0 < trap["parts only"]["free_edges"] < trap["sample only"]["free_edges"]
    for r in workloads.cut_success(spark, SF, ("planted:60:4",), seeds=30).collect():
        assert r["share"] >= r["guaranteed"] and r["best"] == 4 < r["smallest_degree"]
    assert all(r["levels"] <= 14 and r["copies_that_agree"] == r["copies"] for r in workloads.search_levels(spark, SF, ("planted:60:4",), 4, (4,)).collect())
    overflow = {r["expected_share"]: r["overflow_share"] for r in workloads.overflow_share(spark, SF).collect()}
    assert overflow[0.1] == 0 < overflow[1.1]
    assert all(r["ratio"] <= 10 for r in workloads.rename_loads(spark, "/root/testdata/sf0.01").collect())


def test_release_drops_the_shuffle_of_the_query_before_it(spark):
    shuffles = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().mapOutputTracker()
    release(spark)
    held = shuffles.shuffleStatuses().size()
    made = stage(spark.range(1_000).groupBy(F.col("id") % 7).count(), "counted")
    assert shuffles.shuffleStatuses().size() > held
    release(spark)
    deadline = time.time() + 20  # the cleaner is a thread of its own
    while shuffles.shuffleStatuses().size() > held and time.time() < deadline:
        time.sleep(0.1)
    assert shuffles.shuffleStatuses().size() <= held and made.count() == 7


def test_the_sweep_matches_each_edge_in_one_task_once(spark, monkeypatch):
    seen, alone = [], matching.match_in_one_task
    monkeypatch.setattr(matching, "match_in_one_task", lambda edges: seen.append(edges.count()) or alone(edges))
    shares = (0.01, 0.1, 1.0)
    got = {r["p"]: r for r in workloads.sampling_sweep(spark, SF, "part_copurchase", shares, stream=False).collect()}
    edges = stage(graphs.part_copurchase(spark, SF), "graph")
    assert sum(seen) < edges.count() // 10
    for p in shares:
        ledger = measures.Ledger()
        size = matching.three_phase_matching(edges, p, ledger=ledger).count()
        first = ledger.rows[0]
        assert (got[p]["sample"], got[p]["survivors"], got[p]["matching"], got[p]["largest_task"], got[p]["bound"]) == (first.sampled, first.edges_out, size, ledger.largest_task, first.bound)


def test_a_fold_of_a_small_forest_gathers_few_rows():
    draw, fold = np.random.default_rng(1), forest.ForestFold()
    most = 0
    for _ in range(60):
        ends = draw.integers(0, 500, (2, 10_000))
        fold.add(pa.table({"src": ends.min(axis=0), "dst": ends.max(axis=0), "w": draw.integers(0, 1_000, 10_000)}))
        most = max(most, fold.rows)
    assert most <= 260_000 and len(fold.done()) == 499
