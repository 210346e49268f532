import random

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from edgesieve.budget import Budget, CutParams, density, predict
from edgesieve.functions import udfs
from edgesieve.hashing import rank_sql
from edgesieve.kernels import exact_min_cut, id_hash
from edgesieve.ledger import Ledger
from edgesieve.model import canonical_edges
from edgesieve.operators import baselines, certify, covers, forest, matching, metrics, mincut, weighted
from edgesieve.operators.components import star_components
from edgesieve.plans import queries
from edgesieve.runtime import stage
from edgesieve.sources import graphs

EDGES = "src long, dst long, w long"


def kruskal(rows):
    parent, out = {}, []

    def find(x):
        while parent.setdefault(x, x) != x:
            x = parent[x]
        return x

    for w, u, v in sorted((w, u, v) for u, v, w in rows):
        a, b = find(u), find(v)
        if a != b:
            parent[a] = b
            out.append((u, v, w))
    return sorted(out)


def greedy(rows):
    used, out = set(), []
    for r, u, v in sorted((r, u, v) for u, v, r in rows):
        if u not in used and v not in used:
            used |= {u, v}
            out.append((u, v))
    return sorted(out)


@pytest.fixture(scope="module")
def dense(spark):
    return stage(graphs.random_edges(spark, 80, 1500, 3), "dense")


@pytest.mark.parametrize("eta", [100, 300, 700, 10_000])
def test_forest_is_kruskals_for_any_budget(dense, eta):
    ledger = Ledger()
    got = sorted(map(tuple, forest.minimum_spanning_forest(dense, Budget(eta=eta), ledger=ledger).select("src", "dst", "w").collect()))
    assert got == kruskal(map(tuple, dense.collect()))
    for row in ledger.rows:
        if row.step == "shrink":
            assert row.edges_out <= row.parts * 79


def test_maximum_forest_and_baselines(dense):
    rows = [tuple(r) for r in dense.collect()]
    best = kruskal([(u, v, -w) for u, v, w in rows])
    assert sorted((u, v, -w) for u, v, w in best) == sorted(map(tuple, forest.minimum_spanning_forest(dense, Budget(eta=300), order="max").select("src", "dst", "w").collect()))
    for other in (baselines.boruvka_forest(dense), baselines.vertex_pair_forest(dense, 3)):
        assert sorted(map(tuple, other.select("src", "dst", "w").collect())) == kruskal(rows)


def test_components_of_shapes(spark):
    parts = graphs.path(spark, 40).unionByName(graphs.cycle(spark, 5).select((F.col("src") + 100).alias("src"), (F.col("dst") + 100).alias("dst"), "w"))
    alone = spark.createDataFrame([(500,), (0,)], "id long")
    for got in (forest.connected_components(parts, alone, Budget(eta=20)), forest.connected_components(parts, alone)):
        found = {r["id"]: r["component"] for r in got.collect()}
        assert found[500] == 500 and found[0] == 0 and 39 not in found
    stars = {r["id"]: r["component"] for r in star_components(parts).collect()}
    assert stars == {**{i: 0 for i in range(40)}, **{100 + i: 100 for i in range(5)}}
    assert forest.count_components(parts, 45) == 2
    ids = spark.createDataFrame([(i,) for i in range(40)], "id long")
    labels, rounds = baselines.label_propagation(graphs.path(spark, 40), ids)
    assert {r["component"] for r in labels.collect()} == {0} and rounds >= 39


def test_empty_inputs(spark):
    none = spark.createDataFrame([], EDGES)
    assert forest.minimum_spanning_forest(none).count() == 0
    assert matching.maximal_matching(none).count() == 0
    assert star_components(none).count() == 0
    assert covers.vertex_cover(none).count() == 0
    messy = spark.createDataFrame([(1, 1, 5), (2, 1, 4), (1, 2, 3), (None, 2, 1)], EDGES)
    assert [tuple(r) for r in canonical_edges(messy, "min", w="w").collect()] == [(1, 2, 3)]


@pytest.mark.parametrize("eta", [60, 200, 5000])
def test_matching_is_greedy_in_rank_order(dense, eta):
    rows = [tuple(r) for r in dense.selectExpr("src", "dst", f"{rank_sql()} AS r").collect()]
    got = sorted(tuple(r) for r in matching.maximal_matching(dense, Budget(eta=eta)).select("src", "dst").collect())
    assert got == greedy(rows)
    assert got == sorted(tuple(r) for r in baselines.stream_matching(dense).select("src", "dst").collect())
    assert got == sorted(tuple(r) for r in matching.three_phase_matching(dense, 0.1).select("src", "dst").collect())


def test_resampled_matching_is_maximal(dense):
    found = stage(matching.maximal_matching(dense, Budget(eta=200), mode="resample"), "found")
    assert tuple(certify.matching(dense, found).first())[2:] == (0, 0, 0)


def test_a_sample_over_the_budget_fails_or_is_split(dense):
    share = int(1 / (10 * dense.count()) * (1 << 40))
    seeds = dense.select("src", "dst", F.explode(F.sequence(F.lit(0), F.lit(4000))).alias("s"))
    drawn = seeds.where(F.pmod(F.xxhash64(F.col("s"), F.lit(0), "src", "dst"), F.lit(1 << 40)) < share)
    many = drawn.groupBy("s").count().where("count > 1").agg(F.min("s")).first()[0]
    with pytest.raises(MemoryError):
        matching.maximal_matching(dense, Budget(eta=1, max_passes=1), mode="resample", seed=many, on_overflow="fail")
    ledger = Ledger()
    split = stage(matching.maximal_matching(dense, Budget(eta=1, max_passes=1), mode="resample", seed=many, on_overflow="split", ledger=ledger), "split")
    assert ledger.rows[0].failed and tuple(certify.matching(dense, split).first())[2:] == (0, 0, 0)


def test_cover_ratios(spark):
    rows = [(u, 100 + v, 1) for u in range(30) for v in range(30) if (u * 7 + v * 3) % 11 < 2]
    edges = stage(spark.createDataFrame(rows, EDGES), "bipartite")
    best = baselines.exact_matching_size([(u, v) for u, v, _ in rows])
    pairs = matching.maximal_matching(edges, Budget(eta=50)).count()
    assert pairs * 2 >= best >= pairs
    cover = covers.vertex_cover(edges, Budget(eta=50))
    assert certify.vertex_cover(edges, cover).first()["untouched_edges"] == 0 and cover.count() <= 2 * best
    named = len({x for r in rows for x in r[:2]})
    chosen = covers.edge_cover(edges, Budget(eta=50))
    assert certify.edge_cover(edges, chosen).first()["uncovered_vertices"] == 0
    assert chosen.count() == named - pairs and 2 * chosen.count() <= 3 * (named - best)


def test_weighted_matching_ratio(spark):
    draw = random.Random(5)
    for _ in range(3):
        rows = [(u, v, draw.randint(1, 500)) for u in range(10) for v in range(u + 1, 10) if draw.random() < 0.6]
        edges = stage(spark.createDataFrame(rows, EDGES), "weights")
        got = weighted.weighted_matching(edges, Budget(eta=12)).agg(F.sum("w")).first()[0]
        assert 8 * got >= baselines.exact_matching_weight(rows) >= got


def test_tight_family_approaches_eight(spark):
    ratios = []
    for size in (4, 12):
        edges = stage(graphs.tight(spark, 4, size), "tight")
        got = weighted.weighted_matching(edges).agg(F.sum("w")).first()[0]
        ratios.append(2 * size * (2**6 - 4) / got)
    assert ratios[0] < ratios[1] <= 8


def test_minimum_cuts(spark):
    planted = stage(graphs.planted_cut(spark, 60, 4), "planted")
    rows = [tuple(r) for r in planted.collect()]
    import numpy as np

    src, dst, w = (np.array(c) for c in zip(*rows, strict=True))
    exact = exact_min_cut(src, dst, w)[0]
    best = stage(mincut.minimum_cut(planted, copies=30, target=16), "best")
    assert {r["value"] for r in best.collect()} == {exact} and exact <= 4
    assert certify.cut_value(planted, best.select("id")).first()[0] == exact
    assert certify.cut_value(planted, baselines.exact_cut(planted).select("id")).first()[0] == exact
    assert mincut.minimum_cut(graphs.cycle(spark, 12), copies=4, target=4).first()["value"] == 2
    two = graphs.path(spark, 3).unionByName(graphs.path(spark, 3).selectExpr("src + 10 AS src", "dst + 10 AS dst", "w"))
    apart = mincut.minimum_cut(two).collect()
    assert {r["value"] for r in apart} == {0} and len(apart) == 3


@pytest.mark.parametrize(("eta", "search"), [(200, "forest"), (70, "levels"), (30, "forest"), (30, "levels")])
def test_cuts_within_a_budget(spark, eta, search):
    planted = stage(graphs.planted_cut(spark, 60, 4), "planted")
    exact = baselines.exact_cut(planted).first()["value"]
    ledger = Ledger()
    best = mincut.minimum_cut(planted, copies=30, target=16, search=search, budget=Budget(eta=eta), ledger=ledger)
    assert best.first()["value"] == exact
    parts = [r for r in ledger.rows if r.step == "label forests"]
    assert parts and all(r.max_part_edges <= eta for r in parts)


def test_threshold_search_meets_the_forest(spark):
    edges = stage(graphs.planted_cut(spark, 40, 3), "planted")
    labelled = stage(mincut.label_copies(edges, 3, 7), "labelled")
    tree = mincut.label_forest(labelled)
    ledger = Ledger()
    exact = {r["copy"]: r["threshold"] for r in mincut.find_threshold_forest(tree, 40, 10).collect()}
    found = {r["copy"]: r["threshold"] for r in mincut.find_threshold_search(labelled, 40, 10, ledger=ledger).collect()}
    late = {r["copy"]: r["threshold"] for r in mincut.find_threshold_search(labelled, 40, 10, most_levels=1).collect()}
    assert set(late) == set(found) == set(exact) and sum(r.step == "search level" for r in ledger.rows) <= 12
    for copy, t in found.items():
        assert tree.where(f"copy = {copy}").where(F.col("label") <= t).count() == tree.where(f"copy = {copy}").where(F.col("label") <= exact[copy]).count() == tree.where(f"copy = {copy}").where(F.col("label") <= late[copy]).count() == 30


def test_predictions():
    assert predict("forest", 1000, 900_000, 100_000)["passes"] >= 1
    assert predict("matching", 1000, 900, 1000)["passes"] == 0
    assert abs(density(50_767_223, 2_669_502_959) - 0.223) < 0.001
    assert CutParams.from_eps(0.5, 0.5).resolve(100)["target"] == 32
    assert Budget.linear(10).eta == 400 and Budget.exponent(100, 0.5).eta == 1000


def test_vector_forest_spans_the_whole_table(spark):
    d = "/root/testdata/sf0.01"
    q = np.round(np.array([r["embedding"] for r in spark.read.parquet(f"{d}/embeddings.parquet").orderBy("vec_id").collect()], dtype=np.float64) * 10_000).astype(np.int64)
    near, total = ((q - q[0]) ** 2).sum(axis=1), 0
    inside = np.arange(len(q)) == 0
    for _ in range(len(q) - 1):
        v = int(np.argmin(np.where(inside, np.iinfo(np.int64).max, near)))
        total, inside[v] = total + int(near[v]), True
        near = np.minimum(near, ((q - q[v]) ** 2).sum(axis=1))
    got = queries.queries()["mst_vector_pairs"](spark, d).collect()
    assert len(got) == len(q) - 1 and sum(r["w"] for r in got) == total


def test_nation_cuts_are_those_of_the_whole_graph(spark):
    d, named = "/root/testdata/sf0.01", queries.queries()
    src, dst, w = (np.array(x) for x in zip(*((r["src"], r["dst"], r["w"]) for r in graphs.nation_trade(spark, d).collect()), strict=True))
    exact = exact_min_cut(src, dst, w)[0]
    assert {named[k](spark, d).first()["value"] for k in ("mincut_nation_trade", "mincut_search")} == {exact}
    assert min(r["value"] for r in named["baseline_repeated_contraction"](spark, d).collect()) == exact


def test_copies_of_the_supplier_cut_follow_its_size(spark, monkeypatch):
    d, seen, cut = "/root/testdata/sf0.01", [], mincut.cut_copies
    monkeypatch.setattr(mincut, "cut_copies", lambda edges, n, copies, target, *rest: seen.append((n, copies)) or cut(edges, n, copies, target, *rest))
    value = mincut.minimum_cut(graphs.supplier_coorder(spark, d)).first()["value"]
    edges = graphs.supplier_coorder(spark, d)
    own = CutParams.from_eps(density(seen[0][0], edges.count()), 0.5).resolve(seen[0][0])
    assert seen[0][1] == own["copies"] > 16 and own["success"] > 0.9
    assert value == exact_min_cut(*(np.array(x) for x in zip(*edges.select("src", "dst", "w").collect(), strict=True)))[0]


def test_exact_optima(spark):
    draw = random.Random(9)
    for k in range(12):
        rows = [(u, 20 + v, draw.randint(1, 90)) if draw.random() < 0.5 else (20 + v, u, draw.randint(1, 90)) for u in range(6) for v in range(5 + k % 4) if draw.random() < 0.5]
        turned = baselines.two_sides(rows)
        assert not {r[0] for r in turned} & {r[1] for r in turned}
        assert baselines.exact_assignment_weight(turned) == baselines.exact_matching_weight(rows)
        assert baselines.exact_matching_size([r[:2] for r in turned]) == baselines.exact_matching_weight([(u, v, 1) for u, v, _ in rows])
    with pytest.raises(ValueError):
        baselines.two_sides([(1, 2, 1), (2, 3, 1), (1, 3, 1)])
    edges = spark.createDataFrame([(1, 10, 1), (2, 10, 1), (2, 11, 1), (3, 11, 1)], EDGES)
    assert tuple(baselines.exact_cover_sizes(edges).first()) == (5, 2, 2, 3)
    assert baselines.exact_matching(edges) == 2 and baselines.exact_matching(edges, "any") == 2 and baselines.exact_matching(edges, "assignment") == 2


def test_rounds_of_joins_say_when_they_are_not_done(spark):
    path = graphs.path(spark, 30)
    with pytest.raises(baselines.NotSettled):
        baselines.label_propagation(path, spark.range(30), most_rounds=3)
    with pytest.raises(baselines.NotSettled):
        baselines.boruvka_forest(path, most_rounds=1)
    with pytest.raises(baselines.NotSettled):
        baselines.local_minimum_matching(path.withColumn("rank", F.col("src")), most_rounds=2)


def test_heavy_parts_are_dealt_again(spark):
    from edgesieve.loop import deal

    edges = graphs.path(spark, 1001).select("src", "dst")
    dealt, facts = deal(edges, F.when(F.col("src") < 900, 0).otherwise(F.col("src") % 4), 4, 300, F.xxhash64("src"))
    assert facts["max_part_edges"] <= 300 and facts["parts"] >= 6 and dealt.count() == 1000


def test_weighted_classes_over_the_budget_have_the_same_answer(dense):
    want = sorted(tuple(r) for r in weighted.weighted_matching(dense).select("src", "dst", "w").collect())
    ledger = Ledger()
    got = sorted(tuple(r) for r in weighted.weighted_matching(dense, Budget(eta=5, max_passes=1), ledger=ledger).select("src", "dst", "w").collect())
    assert got == want and any(r.step == "solve" and r.max_part_edges > 5 for r in ledger.rows)
    with pytest.raises(matching.SampleOverflow):
        weighted.class_matchings(dense, Budget(eta=5, max_passes=0), on_overflow="fail")
    assert weighted.normalise(dense)[0].agg(F.min("relative")).first()[0] == 1


def test_streams_of_edges_take_the_greedy_matching(spark):
    rows = [(u, v, 1) for u in range(40) for v in range(u + 1, 40) if (u * v) % 3]
    far = [(u + (1 << 40), v - (1 << 50) if v % 2 else v, 1) for u, v, _ in rows]
    for edges in (rows, far):
        frame = spark.createDataFrame(edges, EDGES).coalesce(1)
        used, want = set(), []
        for u, v, _ in edges:
            if u not in used and v not in used:
                used |= {u, v}
                want.append((u, v))
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
        try:
            got = [tuple(r) for r in baselines.stream_matching(frame, order="arrival").select("src", "dst").collect()]
        finally:
            spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
        assert sorted(got) == sorted(want)


def test_a_share_that_balances_both_inputs(dense):
    ledger = Ledger()
    found = stage(matching.three_phase_matching(dense, "auto", ledger=ledger), "found")
    assert tuple(certify.matching(dense, found).first())[2:] == (0, 0, 0)
    assert ledger.largest_task < dense.count() / 2


def test_vertices_kept_by_a_predicate(spark):
    flags = spark.createDataFrame([(0, True), (1, True), (2, False)], "id long, good boolean")
    assert [tuple(r)[:2] for r in matching.keep_if_all_endpoints(graphs.path(spark, 5), flags, F.col("good")).collect()] == [(0, 1)]


@pytest.mark.parametrize("block", [1000, 13, 4])
def test_a_forest_of_vectors_without_their_pairs(spark, block):
    draw = random.Random(block)
    points = [(i * 3, [draw.randrange(6) for _ in range(3)]) for i in range(40)]
    rows = [(a, b, sum((x - y) ** 2 for x, y in zip(p, q, strict=True))) for i, (a, p) in enumerate(points) for b, q in points[i + 1 :]]
    frame = spark.createDataFrame(points, "id long, q array<long>")
    assert sorted(tuple(r) for r in forest.vector_forest(frame, block).collect()) == kruskal(rows)
    assert forest.vector_forest(frame.limit(0), block).count() == 0 and forest.vector_forest(frame.limit(1), block).count() == 0


@pytest.mark.parametrize("eta", [100_000, 400])
def test_blocks_of_copies_give_what_each_copy_gives(dense, eta):
    budget, n, copies = Budget(eta=eta), 80, 7
    labelled = mincut.label_copies(dense, copies, 3)
    by_hash = {(r["copy"], r["src"], r["dst"]): r["label"] for r in labelled.collect()}
    src, dst, w = (np.array(c) for c in zip(*dense.select("src", "dst", "w").collect(), strict=True))
    for copy in range(copies):
        mine = mincut.label_array(src, dst, w, 3, copy)
        assert all(by_hash[copy, u, v] == pytest.approx(x, rel=1e-12) for u, v, x in zip(src.tolist(), dst.tolist(), mine.tolist(), strict=True))
    forests = stage(mincut.copy_forests(dense, n, copies, 3, budget), "forests")
    assert sorted(r[:3] for r in forests.collect()) == sorted(r[:3] for r in mincut.label_forest(labelled, budget).collect())
    under = forests.join(mincut.find_threshold_forest(forests, n, 12), "copy").where("label <= threshold").select("copy", "src", "dst")
    names = stage(mincut.merged_vertices(under, budget), "names")
    one = sorted(map(tuple, mincut.contract_copies(dense, names, n, copies, budget).select("copy", "src", "dst", "w").collect()))
    assert one == sorted(map(tuple, mincut.contract(mincut.copies_of(dense, copies), names, 3).select("copy", "src", "dst", "w").collect()))


def test_copies_of_a_cut_shuffle_no_edges(dense, monkeypatch):
    n = matching.ends_of(dense).distinct().count()
    want, made, plans = None, mincut.map_batches, []
    for chunk, read in ((50_000, 64), (100, 64), (100, 0)):
        monkeypatch.setattr(mincut, "CHUNK", chunk)
        monkeypatch.setattr(mincut, "_chunks", lambda e, most, own=mincut._chunks, read=read, chunk=chunk: (own(e, min(most, chunk))[0], 1) if read else (own(e, min(most, chunk))[0].repartition(3), 3))
        monkeypatch.setattr(mincut, "map_batches", lambda df, *given: plans.append(df._jdf.queryExecution().executedPlan().toString()) or made(df, *given))
        values = sorted(map(tuple, mincut.cut_copies(dense, n, 6, 12, 3, budget=Budget(eta=400))[0].collect()))
        want = want or values
        assert values == want and len(values) == 6
        monkeypatch.undo()
    assert all("CartesianProduct" in plan for plan in plans[::2])
    # a copy and an edge are no row of any table but a forest's
    forests = mincut.copy_forests(dense, n, 6, 3, Budget(eta=400))
    assert forests.count() == 6 * (n - 1)


def test_exact_cover_sizes_never_take_the_edges_to_the_driver(spark, monkeypatch):
    draw = random.Random(3)
    for k in range(4):
        rows = sorted({(u, 100 + v) for u in range(30) for v in range(40) if draw.random() < 0.03 * (k + 1)})
        edges = spark.createDataFrame([(u, v, 1) if draw.random() < 0.5 else (v, u, 1) for u, v in rows], EDGES)
        best = baselines.exact_matching_size(rows)
        monkeypatch.setattr(type(edges), "collect", lambda self, own=type(edges).collect: own(self) if len(self.columns) < 2 or self.columns[:2] != ["src", "dst"] else pytest.fail("edges on the driver"))
        for left in (None, lambda c: c < 100):
            found = baselines.exact_cover_sizes(edges, left).first()
            assert found["matching"] == found["vertex_cover"] == best
        sides = baselines.turned(edges, lambda c: c < 100)
        cover = baselines.least_cover(sides, eta=10)  # samples of ten edges: the cover is mended in rounds
        assert cover.count() == best and not matching.drop_conflicts(sides, cover).count()
        monkeypatch.undo()
    with pytest.raises(ValueError):
        baselines.exact_matching(spark.createDataFrame([(1, 2, 1), (2, 3, 1), (1, 3, 1)], EDGES))
    assert baselines.exact_matching(spark.createDataFrame([], EDGES)) == 0


def test_triangles_by_blocks_make_no_wedges(spark, monkeypatch):
    draw = random.Random(4)
    for share, kept in ((0.4, 60), (0.02, 60), (1.0, 12)):
        rows = [(u, v, 1) for u in range(kept) for v in range(u) if draw.random() < share]
        edges = spark.createDataFrame([(v, u, w) for u, v, w in rows], EDGES)
        pairs = {(u, v) for u, v, _ in rows}
        around = {u: {v for x, v in pairs if x == u} for u in range(kept)}
        brute = sum(len(around[u] & around[v]) for u, v in pairs)
        for blocks in (1, 2, 5):
            assert metrics.block_triangles(edges, blocks).first()[0] == brute
        assert metrics.wedge_triangles(edges).first()[0] == metrics.triangles(edges).first()[0] == brute
    monkeypatch.setattr(metrics, "wedge_triangles", lambda e: pytest.fail("wedges of a dense graph"))
    assert metrics.triangles(graphs.clique(spark, 30)).first()[0] == 4060
    monkeypatch.undo()
    assert metrics.triangles(spark.createDataFrame([], EDGES)).first()[0] == 0


def test_forest_of_one_task_reduces_what_it_gathers(spark):
    draw = random.Random(5)
    rows = [(u, v, draw.randint(1, 50)) for u in range(25) for v in range(u + 1, 25)]
    want = kruskal(rows)
    fold, most = forest.ForestFold(most=30), 0
    for at in range(0, len(rows), 7):
        fold.add(pa.table(dict(zip(("src", "dst", "w"), map(list, zip(*rows[at : at + 7], strict=True)), strict=True))))
        most = max(most, fold.rows)
    assert most <= 24 + 30 + 7 < len(rows)
    assert sorted(zip(*fold.done().to_pydict().values(), strict=True)) == sorted(want)
    edges = spark.createDataFrame(rows, EDGES)
    assert sorted(tuple(r) for r in baselines.sequential_forest(edges).collect()) == sorted(want)


def test_sql_forest_reduces_what_it_gathers():
    draw = random.Random(6)
    rows = [(u, v, draw.randint(1, 50)) for u in range(25) for v in range(u + 1, 25)]
    one = udfs.PartitionForest.func()
    one.most, most = 30, 0
    for at in range(0, len(rows), 7):
        list(one.eval(pa.RecordBatch.from_pydict(dict(zip(("src", "dst", "w"), map(list, zip(*rows[at : at + 7], strict=True)), strict=True)))))
        most = max(most, sum(len(part[0]) for part in one.held))
    assert most <= 24 + 30 + 7 < len(rows)
    (table,) = one.terminate()
    assert sorted(zip(*table.to_pydict().values(), strict=True)) == sorted(kruskal(rows))


def test_udaf_forest_weight_gets_the_edges_that_matter(spark):
    draw = random.Random(7)
    rows = [(u, v, draw.randint(1, 50)) for u in range(25) for v in range(u + 1, 25)]
    edges = spark.createDataFrame(rows, EDGES).coalesce(2)
    assert forest.shrink_in_place(edges).count() <= 48 < len(rows)
    query = queries._METHODS["udaf_forest_weight"][1](edges)
    assert query.first()[0] == sum(w for _, _, w in kruskal(rows))
    assert "MapInArrow" in query._jdf.queryExecution().toString()


def test_one_task_takes_edges_in_batches(spark):
    draw = random.Random(8)
    rows = [(u, v, draw.randint(1, 9)) for u in range(40) for v in range(u + 1, 40)]
    edges = matching.ranked(spark.createDataFrame(rows, EDGES))
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "50")
    try:
        found = matching.match_in_one_task(edges)
        got = sorted((r["src"], r["dst"]) for r in found.collect())
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert got == greedy([(r["src"], r["dst"], r["rank"]) for r in edges.collect()])
    plan = found._jdf.queryExecution().toString()
    assert "MapInArrow" in plan and "FlatMapGroupsInArrow" not in plan


def test_planted_cut_is_made_of_given_tables(spark, tmp_path):
    spark.range(40).select(F.col("id").alias("c_custkey")).write.parquet(str(tmp_path / "customer.parquet"))
    spark.range(400).select(F.col("id").alias("o_orderkey")).write.parquet(str(tmp_path / "orders.parquet"))
    spark.range(25).select(F.col("id").cast("int").alias("n_nationkey")).write.parquet(str(tmp_path / "nation.parquet"))
    edges = [tuple(r) for r in queries._SINGLE["gen_planted_cut"][0](spark, str(tmp_path)).collect()]
    assert len(edges) == len(set(edges)) and {x for e in edges for x in e[:2]} == set(range(40))
    assert sorted(e[:2] for e in edges if e[0] < 20 <= e[1]) == [(k, k + 20) for k in range(6)]
    assert exact_min_cut(*(np.array(x) for x in zip(*edges, strict=True)))[0] == 6


def test_plan_is_of_a_given_table(spark, tmp_path):
    # ten orders of three parts each, without a part in common
    spark.range(30).select((F.col("id") % 10).alias("l_orderkey"), F.col("id").alias("l_partkey")).write.parquet(str(tmp_path / "lineitem.parquet"))
    rows = queries._SINGLE["plan_methods"][0](spark, str(tmp_path)).collect()
    assert {(r["n"], r["m"]) for r in rows} == {(30, 30)} and len(rows) == 7


def test_vector_pairs_are_products_of_groups(spark, tmp_path, monkeypatch):
    draw = random.Random(11)
    rows = [(k * 3, [draw.randint(-9, 9) / 10 for _ in range(3)]) for k in range(40)] + [(200, None), (201, [0.1, None, 0.2]), (202, [0.5]), (None, [0.1, 0.2, 0.3])]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").write.parquet(str(tmp_path / "embeddings.parquet"))
    scaled = {k: v and [None if x is None else round(x * 10_000) for x in v] for k, v in rows if k is not None}
    apart = lambda a, b: sum((x - y) ** 2 for x, y in zip(a, b, strict=True)) if a and b and len(a) == len(b) and None not in a + b else None
    want = {(a, b): apart(scaled[a], scaled[b]) for a in scaled for b in scaled if a < b}
    for size in (1_000, 7):
        monkeypatch.setattr(graphs, "GROUP", size)
        pairs = graphs.vector_pairs(spark, str(tmp_path))
        got = [tuple(r) for r in pairs.collect()]
        assert len(got) == len(want) and {r[:2]: r[2] for r in got} == want
        assert "NestedLoop" not in pairs._jdf.queryExecution().toString()


def test_forest_of_vector_pairs_stores_no_pairs(spark, tmp_path, monkeypatch):
    draw = random.Random(12)
    spark.createDataFrame([(k, [draw.random(), draw.random()]) for k in range(60)], "vec_id long, embedding array<float>").coalesce(1).write.parquet(str(tmp_path / "embeddings.parquet"))
    pairs = [tuple(r) for r in graphs.vector_pairs(spark, str(tmp_path)).collect()]
    sizes = []
    for place in (forest, queries):
        monkeypatch.setattr(place, "stage", lambda df, name, own=place.stage: sizes.append(df.count()) or own(df, name))
    got = sorted(tuple(r) for r in queries.queries()["mst_vector_pairs"](spark, str(tmp_path)).collect())
    assert got == kruskal(pairs) and max(sizes) == 59 < len(pairs)


def test_triangles_store_no_meetings(spark, tmp_path, monkeypatch):
    draw = random.Random(17)
    rows = [(draw.choice(["a", "b", None]), draw.choice([None, *range(30)]), draw.randrange(0, 3_000)) for _ in range(150)] + [("a", 31, None)]
    spark.createDataFrame(rows, "event_type string, user_id long, s long").selectExpr("event_type", "user_id * 1000000007 AS user_id", "CAST(timestamp_seconds(s) AS TIMESTAMP_NTZ) AS ts").write.parquet(str(tmp_path / "events.parquet"))
    want = {}
    for kind, u, s in rows:
        for other, v, t in rows:
            if None not in (kind, u, v, s, t) and kind == other and u < v and abs(s - t) < 600:
                want[u * 1000000007, v * 1000000007] = want.get((u * 1000000007, v * 1000000007), 0) + 1
    around = {u: {b for a, b in want if a == u} for u, _ in want}
    brute = sum(len(around[u] & around.get(v, set())) for u, v in want)
    assert brute > 0
    sizes = []
    monkeypatch.setattr(metrics, "stage", lambda df, name, own=metrics.stage: sizes.append((name, df.columns)) or own(df, name))
    for users, most, block, sent in ((1_500, 1_000_000, 1_500, 256), (8, 7, 8, 256), (8, 1_000_000, 4, 0.0005)):
        monkeypatch.setattr(graphs, "USERS", users)
        monkeypatch.setattr(graphs, "MEETINGS", most)
        monkeypatch.setattr(metrics, "BLOCK", block)
        monkeypatch.setattr(metrics, "SENT_MB", sent)
        edges = graphs.user_cooccurrence(spark, str(tmp_path))
        assert {(r["src"], r["dst"]): r["w"] for r in edges.collect()} == want and edges.count() == len(want)
        assert "Exchange" not in edges._jdf.queryExecution().executedPlan().toString()
        assert [tuple(r) for r in metrics.triangles(edges).collect()] == [(brute,)]
    assert {name for name, _ in sizes} == {"bits"}
    # few meetings are joined
    monkeypatch.setattr(graphs, "USERS", 0.001)
    few = graphs.user_cooccurrence(spark, str(tmp_path))
    assert {(r["src"], r["dst"]): r["w"] for r in few.collect()} == want and "Exchange" in few._jdf.queryExecution().toString()


def test_id_hash_is_that_of_spark(spark):
    ids = np.array([0, 1, -5, 10**15, -(2**62), 12345678901])
    got = spark.createDataFrame([(int(x),) for x in ids], "id long").select("id", F.xxhash64("id").alias("h")).collect()
    assert {r["id"]: r["h"] for r in got} == dict(zip(ids.tolist(), id_hash(ids).tolist(), strict=True))


def test_vector_pairs_copy_no_vector(spark, tmp_path, monkeypatch):
    draw = random.Random(14)
    spark.createDataFrame([(k, [draw.random(), draw.random()]) for k in range(60)], "vec_id long, embedding array<float>").write.parquet(str(tmp_path / "embeddings.parquet"))
    monkeypatch.setattr(graphs, "GROUP", 6)
    stored, own = [], graphs.stage
    monkeypatch.setattr(graphs, "stage", lambda df, name: stored.append(own(df, name)) or stored[-1])
    pairs = graphs.vector_pairs(spark, str(tmp_path))
    assert pairs.count() == 60 * 59 // 2
    # each vector is stored once, in its group's row, and no shuffle follows
    assert sum(len(r["ids"]) // 8 for r in stored[0].collect()) == 60 and stored[0].count() <= 10
    plan = pairs._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" in plan and "Exchange" not in plan and "Generate" not in plan


def test_vector_pairs_are_folded_where_they_are_made(spark, tmp_path, monkeypatch):
    draw = random.Random(15)
    spark.createDataFrame([(k * 10**12, [draw.randint(0, 3) / 10, draw.randint(0, 3) / 10]) for k in range(60)] + [(7, None)], "vec_id long, embedding array<float>").write.parquet(str(tmp_path / "embeddings.parquet"))
    monkeypatch.setattr(graphs, "GROUP", 6)
    pairs = graphs.vector_pairs(spark, str(tmp_path))
    left = forest.shrink_in_place(pairs)
    assert left._jdf.queryExecution().executedPlan().toString().count("MapInArrow") == 1
    rows = [tuple(r) for r in pairs.where("w IS NOT NULL").collect()]
    assert len(rows) == 60 * 59 // 2 and kruskal([tuple(r) for r in left.where("w IS NOT NULL").collect()]) == kruskal(rows)
    # other frames are folded after they are made
    assert sorted(tuple(r) for r in forest.shrink_in_place(pairs.where("w > 0").coalesce(1)).where("w IS NOT NULL").collect()) == kruskal([r for r in rows if r[2] > 0])


@pytest.mark.parametrize("apart", [1, 10**12])
def test_fold_gathers_no_row_that_its_forest_closes(monkeypatch, apart):
    monkeypatch.setattr(forest, "LEAST_GATHERED", 50)
    draw, rows = np.random.default_rng(16), []
    for a, b in ((a, b) for a in range(40) for b in range(a + 1, 40)):
        rows.append((a * apart, b * apart, None if (a + b) % 29 == 0 else int(draw.integers(1, 9))))
    rows += [(-5, 40 * apart, 9), (-5, 0, 9), (3, 40 * apart, 1)]
    order = draw.permutation(len(rows))
    fold, gathered = forest.ForestFold(), 0
    for at in range(0, len(order), 20):
        before = 0 if fold.reach is None else fold.rows
        src, dst, w = zip(*(rows[k] for k in order[at : at + 20]), strict=True)
        table = pa.table({"src": pa.array(src, pa.int64()), "dst": pa.array(dst, pa.int64()), "w": pa.array(w, pa.int64())})
        gathered += len(table) if fold.reach is None else len(fold.reach.left(table))
        fold.add(table)
    heavy = 100
    want = kruskal([(a, b, heavy if w is None else w) for a, b, w in rows])
    assert sorted((a, b, heavy if w is None else int(w)) for a, b, w in zip(*(fold.done()[c].to_pylist() for c in ("src", "dst", "w")), strict=True)) == want
    assert gathered < len(rows) * 3 // 4


def test_vector_forest_deals_groups_of_blocks(spark):
    draw = random.Random(13)
    vectors = [(k * 7 % 61, [draw.randint(-3, 3) for _ in range(2)]) for k in range(61)]  # many equal distances
    pairs = [(a, b, sum((x - y) ** 2 for x, y in zip(p, q, strict=True))) for a, p in vectors for b, q in vectors if a < b]
    rows = spark.createDataFrame(vectors, "id long, q array<long>")
    wide = spark.createDataFrame([(k, [x << 26 for x in q]) for k, q in vectors], "id long, q array<long>")
    for block, together in ((4, 4), (4, 20), (4, 2_000), (16, 1)):
        assert sorted(tuple(r) for r in forest.vector_forest(rows, block, together=together).collect()) == kruskal(pairs)
    assert sorted(tuple(r) for r in forest.vector_forest(wide, 4, together=20).collect()) == sorted((a, b, w << 52) for a, b, w in kruskal(pairs))
    # 16 blocks of 4 are four groups of 20 at most: a vector goes to the three pairs of its group and not to 15
    sent = []
    dealt = type(rows).groupBy
    try:
        type(rows).groupBy = lambda self, *by: (sent.append(self) if by == ("low", "high") else None) or dealt(self, *by)
        forest.vector_forest(rows, 4, together=20)
    finally:
        type(rows).groupBy = dealt
    assert sent[0].count() == 61 * 3


def test_minimum_cut_finds_components_from_forests(spark, monkeypatch):
    edges = stage(graphs.clique(spark, 30).unionByName(graphs.clique(spark, 30).select((F.col("src") + 100).alias("src"), (F.col("dst") + 100).alias("dst"), "w")).coalesce(1), "apart")
    sizes, own = [], forest.connected_components
    monkeypatch.setattr(forest, "connected_components", lambda e, *given: sizes.append(e.count()) or own(e, *given))
    cut = mincut.minimum_cut(edges, budget=Budget(eta=20)).collect()
    assert sizes[0] <= 4 * 58 < edges.count() == 870
    assert {r["value"] for r in cut} == {0} and {r["id"] for r in cut} in ({*range(30)}, {*range(100, 130)})


def test_matching_of_prefixes_never_asks_for_all_edges(spark):
    edges = stage(graphs.clique(spark, 60), "clique")
    asked = []

    def part(over, upto, without):
        out = matching.ranked(edges).where(f"rank > {over} AND rank <= {upto}").select("src", "dst", "w")
        out = out if without is None else matching.drop_conflicts(out, without)
        asked.append(out.count())
        return out

    got = sorted((r["src"], r["dst"]) for r in matching.matching_of_prefixes(part, Budget(eta=200)).collect())
    assert got == greedy([(r["src"], r["dst"], r["rank"]) for r in matching.ranked(edges).collect()])
    assert sum(asked) < edges.count() / 2
