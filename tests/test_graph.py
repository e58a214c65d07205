import math

import pytest
from pyspark.sql import functions as F

from hubwalk.functions import cost, topology, udfs
from hubwalk.model import check_args, checked, normalize
from hubwalk.operators import bfs, buffers, degrees, index, meter, paths, placement, ranks, relational, validate
from hubwalk.plans import catalog, tune
from hubwalk.sources import files
from hubwalk.sources.kron import edge_at, kron_edges
from hubwalk.store import fresh_path


def edges(spark, pairs):
    return spark.createDataFrame(pairs, "src bigint, tgt bigint")


def tree_of(df):
    return {r["v"]: (r["parent"], r["level"]) for r in df.collect()}


@pytest.fixture(scope="module")
def skewed(spark):
    """Hub 0 with 60 leaves, a cycle among leaves, a tail, a loop, parallel edges and a component apart."""
    pairs = [(0, k) for k in range(1, 61)] + [(k, k + 1) for k in range(1, 60)] + [(60, 100), (100, 101), (101, 102), (7, 7), (0, 1), (0, 1), (500, 501)]
    return normalize(edges(spark, pairs)).cache()


@pytest.mark.parametrize("method", bfs.METHODS)
@pytest.mark.parametrize("n", [1, 3, 8])
def test_methods_give_the_sequential_tree(skewed, method, n):
    assert tree_of(bfs.bfs(skewed, 0, method, n, 8)) == bfs.bfs_local(skewed, 0)


@pytest.mark.parametrize("sigma", [0, 1, 4, 62, math.inf])
def test_threshold_does_not_change_the_tree(skewed, sigma):
    assert tree_of(bfs.bfs(skewed, 102, "hybrid", 4, sigma)) == bfs.bfs_local(skewed, 102)


def test_root_must_exist(skewed):
    with pytest.raises(ValueError):
        bfs.bfs(skewed, 999)


def test_directed_and_k_hop(spark):
    e = edges(spark, [(0, 1), (1, 2), (2, 0), (2, 3), (4, 0)])
    assert tree_of(bfs.bfs(e, 0)) == {0: (0, 0), 1: (0, 1), 2: (1, 2), 3: (2, 3)}
    path = normalize(edges(spark, [(k, k + 1) for k in range(5)]))
    assert {(r["v"], r["level"]) for r in bfs.k_hop(path, 0, 2).collect()} == {(0, 0), (1, 1), (2, 2)}


@pytest.mark.parametrize("method", bfs.METHODS)
def test_edges_without_their_reverse(spark, method):
    ring = edges(spark, [(0, 1), (1, 2), (2, 0)])
    assert not bfs.is_symmetric(ring) and tree_of(bfs.bfs(ring, 0, method, 4, 1)) == {0: (0, 0), 1: (0, 1), 2: (1, 2)}
    whole = normalize(edges(spark, [(k, k * k % 41) for k in range(1, 120)] + [(k, k + 1) for k in range(60)]))
    assert bfs.is_symmetric(whole) and bfs.is_symmetric(whole.limit(0))
    sample = tune.tuning_graph(whole, 1, 2, "source").cache()
    root = degrees.hub_root(degrees.degrees(sample))
    assert not bfs.is_symmetric(sample) and tree_of(bfs.bfs(sample, root, method, 4, 3)) == bfs.bfs_local(sample, root)
    assert not bfs.is_symmetric(edges(spark, [(1, 2), (1, 2), (2, 1), (3, 4), (4, 3), (4, 3)]))


@pytest.mark.parametrize("method", bfs.METHODS)
def test_frontiers_too_large_to_broadcast(skewed, spark, method, monkeypatch):
    from hubwalk import store

    monkeypatch.setattr(bfs, "BROADCAST_ROWS", 3)
    monkeypatch.setattr(store, "BROADCAST_ROWS", 3)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        assert tree_of(bfs.bfs(skewed, 0, method, 4, 8)) == bfs.bfs_local(skewed, 0)
        out = bfs.bfs_many(skewed, bfs.roots_of(spark, [0, 102, 30]), method, 4, 3).collect()
        for run, root in enumerate((0, 102, 30)):
            assert {r["v"]: (r["parent"], r["level"]) for r in out if r["run"] == run} == bfs.bfs_local(skewed, root)
        placed = bfs.build(skewed, method, 4, 8)
        front = spark.range(200).select(F.lit(0).alias("run"), F.col("id").alias("v"))
        steps = [bfs.expand_light(placed.light, front, 200)] if placed.light is not None else []
        steps += [bfs.expand_heavy(placed.heavy, front, 200, placed.parts, F.min)] if placed.heavy is not None else []
        for step in steps:
            step.collect()
            plan = step._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[0]
            scan = next(k for k, x in enumerate(plan.split("\n")) if "InMemoryTableScan" in x)
            above = plan.split("\n")[:scan]
            joins = [k for k, x in enumerate(above) if "Join" in x]
            assert joins and not any("Exchange" in x for x in above[joins[-1] : scan])  # edges go into the join as they lie
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_edges_in_bucketed_tables(skewed):
    for method in bfs.METHODS:
        assert tree_of(bfs.bfs(skewed, 0, method, 4, 8, layout="hubwalk_test")) == bfs.bfs_local(skewed, 0)


@pytest.mark.parametrize("method", bfs.METHODS)
def test_search_over_the_index(skewed, method, monkeypatch):
    monkeypatch.setattr(bfs, "CHUNK", 4)
    want = bfs.bfs_local(skewed, 0)
    assert tree_of(bfs.bfs(skewed, 0, method, 4, 8, indexed=True)) == want
    monkeypatch.setattr(bfs, "BITMAP_BLOCKS", 0)
    assert tree_of(bfs.bfs(skewed, 0, method, 4, 8, indexed=True)) == want
    placed = bfs.build(skewed, method, 4, 8, indexed=True)
    for part in (placed.light, placed.heavy):
        assert part is None or part.agg(F.max(F.size("targets"))).first()[0] <= 4
    assert (placed.bits is not None) == (method == "hybrid")


def test_one_job_of_placement_and_index(skewed, spark):
    path = fresh_path(spark, "test")
    index.place_and_index(skewed, 4, 8, path)
    got = index.load_index(spark, path)
    want = placement.place_degree(skewed, 4, 8).select("src", "tgt", "heavy", "cn")
    assert got.exceptAll(want).count() == 0 and got.count() == want.count()
    one = got.filter("cn = 2").select("src").collect()
    assert [r["src"] for r in one] == sorted(r["src"] for r in one) and one
    assert "PartitionFilters: [isnotnull(cn" in got.filter("cn = 2")._jdf.queryExecution().executedPlan().toString()


def test_places_without_a_sort_of_the_group(spark):
    rows = spark.createDataFrame([(k % 3, (k * 7919) % 500_000, k % 5) for k in range(400)], "g int, x bigint, w bigint").cache()
    plain = sorted((r["g"], r["x"], r["w"]) for r in rows.collect())
    got = {(r["g"], r["x"]): r["n"] for r in ranks.place_in(rows, ["g"], "x", "n").collect()}
    upto = {(r["g"], r["x"]): r["n"] for r in ranks.running_sum(rows, ["g"], "x", F.col("w"), "n").collect()}
    for g in range(3):
        own = [(x, w) for a, x, w in plain if a == g]
        assert [got[(g, x)] for x, _ in own] == list(range(len(own)))
        assert [upto[(g, x)] for x, _ in own] == [sum(w for _, w in own[:k]) for k in range(len(own))]


def test_blocks_follow_the_size(skewed):
    placed = placement.place_degree(skewed, 4, 8)
    assert index.csr_blocks(placed, 16).count() == 4
    small = index.csr_blocks(placed, 4, 20)
    assert small.count() > 8 and index.csr_expand(small).exceptAll(placed.select("cn", "src", "tgt")).count() == 0


def test_two_hop_splits_hubs(skewed):
    whole = {tuple(r) for r in relational.two_hop(skewed).collect()}
    assert whole == {tuple(r) for r in relational.two_hop(skewed, heavy=3, split=4).collect()} and (1, 60) in whole


def test_climb_stops_after_the_peak():
    gains = {8: 1.0, 16: 3.0, 32: 2.0, 64: 2.5, 128: 9.0}
    assert tune.climb(list(gains), gains.__getitem__) == [(8, 1.0, False), (16, 3.0, True), (32, 2.0, False), (64, 2.5, False)]


def test_measured_rows(skewed, spark):
    from hubwalk.plans import experiments

    before = spark.conf.get("spark.sql.shuffle.partitions")
    rows = experiments.measure(skewed, degrees.degrees(skewed), [0, 102], 3, 8)
    assert spark.conf.get("spark.sql.shuffle.partitions") == before
    assert len(rows) == 6 and {r[4] for r in rows} == {skewed.filter("src < 500").count() // 2}
    out = {r["method"]: r for r in experiments.medians(spark, rows).collect()}
    assert set(out) == set(bfs.METHODS) and out["hybrid"]["speedup"] == 1.0 and all(r["teps"] > 0 for r in out.values())


def test_shared_folder_is_asked_for(spark, monkeypatch):
    from hubwalk import store

    class Context:
        master = "spark://somewhere"

        def getConf(self):
            return {}

        def getCheckpointDir(self):
            return None

    class Session:
        sparkContext = Context()

    with pytest.raises(RuntimeError, match="checkpoint"):
        store.shared_dir(Session())


def test_negative_ids_and_single_loop(spark):
    e = normalize(edges(spark, [(-3, -2), (-2, 5)]))
    assert tree_of(bfs.bfs(e, -3, "hybrid", 4, 1)) == {-3: (-3, 0), -2: (-3, 1), 5: (-2, 2)}
    assert tree_of(bfs.bfs(normalize(edges(spark, [(9, 9)])), 9)) == {9: (9, 0)}


def test_many_roots_repeat(skewed, spark):
    out = bfs.bfs_many(skewed, bfs.roots_of(spark, [0, 102, 0]), n=4, sigma=8).collect()
    runs = {k: {r["v"]: (r["parent"], r["level"]) for r in out if r["run"] == k} for k in range(3)}
    assert runs[0] == runs[2] == bfs.bfs_local(skewed, 0) and runs[1] == bfs.bfs_local(skewed, 102)


def test_arguments(spark):
    for n, sigma in ((0, 1), (2, -1)):
        with pytest.raises(ValueError):
            check_args(n, sigma)
    with pytest.raises(ValueError):
        normalize(edges(spark, []), kind="other")
    with pytest.raises(Exception, match="null"):
        checked(edges(spark, [(1, None)])).collect()


def test_kinds_of_graph(spark):
    e = edges(spark, [(1, 2), (2, 1), (3, 3)])
    assert normalize(e).count() == 6 and normalize(e, loops="once").count() == 5 and normalize(e, loops="drop").count() == 4
    assert normalize(e, "multi").count() == 4 and normalize(e, "simple").count() == 2 and normalize(e, directed=True).count() == 3


def test_validator_finds_each_fault(skewed):
    tree = bfs.bfs(skewed, 0, n=4, sigma=8).cache()
    found = lambda t: {r["rule"]: r["violations"] for r in validate.validate_tree(skewed, t, 0).collect()}
    assert set(found(tree).values()) == {0}
    assert found(tree.filter("v <> 0"))["root"] > 0
    assert found(tree.withColumn("parent", F.when(F.col("v") == 102, 0).otherwise(F.col("parent"))))["parent_level"] == 1
    assert found(tree.withColumn("parent", F.when(F.col("v") == 101, 3).otherwise(F.col("parent"))))["tree_edge"] == 1
    assert found(tree.withColumn("level", F.when(F.col("v") == 102, 9).otherwise(F.col("level"))))["span"] == 2
    assert found(tree.filter("v <> 102"))["component"] == 2


def test_worked_example(spark):
    e = catalog.worked_example(spark)
    deg = degrees.degrees(e)
    tree = bfs.bfs(e, 0, "hybrid", 2, 2).cache()
    assert tree_of(tree) == {0: (0, 0), 1: (0, 1), 2: (0, 1), 3: (0, 1)}
    total = lambda s: tuple(meter.totals(meter.meter_messages(e, tree, deg, 2, s)).first())
    assert total(math.inf) == (5, 4, 0) and total(0) == (0, 0, 4) and total(2) == (1, 1, 2)
    owned = {(r["cn"], r["placed_by"]): r["edges"] for r in placement.owned_edges(placement.place_degree(e, 2, 2)).collect()}
    assert owned == {(0, "source"): "2>0", (0, "target"): "0>2 1>0 1>2", (1, "source"): "3>2", (1, "target"): "0>1 0>3 1>3"}
    assert sorted(r["v"] for r in degrees.heavy_vertices(deg, 2).collect()) == [0, 1]


def test_sweep_agrees_with_single_counts(skewed):
    deg, tree = degrees.degrees(skewed).cache(), bfs.bfs(skewed, 0, n=4, sigma=8).cache()
    swept = {r["sigma"]: r for r in meter.sweep_messages(skewed, tree, deg, 4, [1, 3, 8, 1000]).collect()}
    for sigma, r in swept.items():
        assert tuple(meter.totals(meter.meter_messages(skewed, tree, deg, 4, sigma)).first()) == (r["fwd_raw"], r["fwd_dedup"], r["bc"])
        work = meter.meter_work(skewed, tree, deg, 4, sigma).agg(F.sum("vertices"), F.sum("edges")).first()
        assert work[0] + work[1] == r["work"]


def test_placement_keeps_every_edge(skewed):
    for sigma in (0, 4, math.inf):
        placed = placement.place_degree(skewed, 4, sigma)
        assert placed.select("src", "tgt").exceptAll(skewed).count() == 0 and placed.count() == skewed.count()
        assert placed.filter("cn <> CASE WHEN heavy THEN tgt % 4 ELSE src % 4 END").count() == 0


def test_index_holds_the_edges(skewed):
    placed = placement.place_degree(skewed, 4, 8)
    back = index.csr_expand(index.csr_blocks(placed, 16))
    want = placed.select("cn", "src", "tgt")
    assert back.exceptAll(want).count() == 0 and back.count() == want.count()
    assert index.build_adjacency(placed, 16).filter(F.size("targets") > 16).count() == 0
    deg = degrees.degrees(skewed)
    bits = index.heavy_bitmap(deg, 8)
    assert udfs.bit_test(bits, deg).exceptAll(index.bit_test(bits, deg).select("v", "heavy")).count() == 0


def test_paths(skewed):
    tree = bfs.bfs(skewed, 0, n=4, sigma=8).cache()
    assert [r["v"] for r in paths.path_to(tree, 102).orderBy("pos").collect()] == [0, 60, 100, 101, 102]
    assert paths.path_to(tree, 500).count() == 0
    many = {r["target"]: r["path"] for r in paths.paths_to(tree, tree.filter("v IN (0, 102)")).collect()}
    assert many == {0: [0], 102: [0, 60, 100, 101, 102]}


def test_model_is_least_at_n(skewed):
    deg = degrees.degrees(skewed)
    for n in (2, 8, 32):
        assert cost.bound_check(deg, n).first()["ok"]
        rows = {r["sigma"]: r["comm"] for r in cost.model_sweep(deg, n, [1, n, 4 * n, 1 << 40]).collect()}
        assert min(rows.values()) == rows[n]


def test_buffers_keep_bytes(skewed):
    deg, tree = degrees.degrees(skewed), bfs.bfs(skewed, 0, n=4, sigma=8)
    m = meter.meter_messages(skewed, tree, deg, 4, 8).cache()
    sent = m.agg(F.sum(F.col("fwd_dedup") + F.col("bc")) * 16).first()[0]
    assert buffers.buffers_flex(m).agg(F.sum("bytes")).first()[0] == sent
    assert all(r["ok"] for r in buffers.dup_bound(m, deg.count(), 4).collect())
    assert buffers.protocol_mix(m, 64, 32).agg(F.sum("bytes")).first()[0] == sent


def test_generator_matches_plain_python(spark):
    assert [tuple(r) for r in kron_edges(spark, 6, 2).collect()] == [edge_at(i, 6) for i in range(128)]
    s = degrees.graph_stats(normalize(kron_edges(spark, 10))).first()
    assert (s["v"], s["max_d"], s["loop_copies"]) == (827, 1350, 198)


def test_topologies(spark):
    s = {r["kind"]: r for r in topology.topology_stats(spark, 16).collect()}
    assert s["mesh"]["links"] == 120 and s["mesh"]["diameter"] == 1 and s["hypercube"]["diameter"] == 4
    with pytest.raises(ValueError):
        topology.topology(spark, 12, "hypercube")


def test_tuning_outcomes(spark, data):
    run = catalog.Run(spark, data, "kron10")
    picks = {}
    for n in (4, 16):
        rows = tune.tune_trace(run.edges, n, deg=run.deg, tree=run.tree).collect()
        assert sum(r["chosen"] for r in rows) == 1
        picks[n] = next(r["sigma"] for r in rows if r["chosen"])
        assert picks[n] >= min(rows, key=lambda r: (r["messages"], r["sigma"]))["sigma"]
    assert picks[16] >= picks[4]
    assert tune.fit_sigma_rule(spark.createDataFrame([(4, 256), (8, 512)], "n int, sigma bigint")).first()["factor"] == 64.0
    assert tune.sigma_rule(4) == 256


def test_hybrid_sends_least_at_every_density(spark, data):
    for ef in (4, 16):
        run = catalog.Run(spark, data, f"kron8x{ef}")
        m = {r["sigma"]: r["fwd_raw"] + r["bc"] for r in meter.sweep_messages(run.edges, run.tree, run.deg, 16, [0, 16, 1 << 40]).collect()}
        assert m[16] <= min(m[0], m[1 << 40])


def test_files_round_trip(spark):
    e = edges(spark, [(1, -2), (3, 1 << 45)])
    for fmt in files.FORMATS:
        path = fresh_path(spark, "test")
        files.write_edges(e, path, fmt)
        assert sorted(map(tuple, files.read_edges(spark, path, fmt).collect())) == [(1, -2), (3, 1 << 45)]


def test_relational_edges(spark):
    left = spark.createDataFrame([(1, 10), (1, 5), (2, 7)], "k int, t int")
    right = spark.createDataFrame([(1, 5, "a"), (1, 9, "b")], "k int, t int, x string")
    assert {(r["k"], r["t"], r["x"]) for r in relational.asof(left, right, "t", ["k"], "x").collect()} == {(1, 10, "b"), (1, 5, "a"), (2, 7, None)}
    words = spark.createDataFrame([("b",), ("a",), ("b",), (None,)], "w string")
    assert sorted(r["id"] for r in relational.string_ids(words, "w").collect()) == [0, 1]


def test_empty_edge_list(spark):
    none = edges(spark, [])
    assert degrees.degrees(none).count() == 0 and placement.place_degree(none, 4, 8).count() == 0
    with pytest.raises(ValueError):
        bfs.bfs(none, 0)


@pytest.mark.parametrize("n", [0, 1, 2, 99, 100, 101, 30000])
def test_percentile_degrees_are_those_of_the_sorted_list(spark, n):
    deg = spark.range(n).selectExpr("id AS v", "1 + id * 7919 % 30011 AS d")
    own, got = sorted(1 + k * 7919 % 30011 for k in range(n)), degrees.percentile_degrees(deg, 99, 10000).first()
    place, off = -(-99 * n // 100), -(-n // 10000)
    at = lambda k: own[min(max(k, 1), n) - 1] if n else None
    assert tuple(got) == (at(place - off), at(place), at(place + off))


@pytest.fixture(scope="module")
def deep(spark):
    """A path with a cycle, two ladders' rungs, leaves and a shortcut on it, loops and parallel edges, a circle apart, and ids out of order."""
    pairs = [(k, k + 1) for k in range(90)] + [(30, 200), (40, 240)] + [(200 + k, 201 + k) for k in range(40)] + [(20, 25), (60, 300), (60, 301), (70, 400), (71, 401), (72, 402)]
    pairs += [(400, 401), (401, 402), (402, 403), (403, 404), (5, 5), (45, 45), (50, 51), (90, 500)] + [(600 + k, 600 + (k + 1) % 30) for k in range(30)]
    mixed = lambda v: v * 389 % 1009
    return [(mixed(s), mixed(t)) for s, t in pairs]


def test_paths_take_few_levels(spark, monkeypatch):
    written = []
    monkeypatch.setattr(bfs, "saved_counts", lambda df, tag, f=bfs.saved_counts, **kw: written.append(tag) or f(df, tag, **kw))
    path = normalize(edges(spark, [(k * 389 % 1009, (k + 1) * 389 % 1009) for k in range(150)])).cache()
    assert tree_of(bfs.bfs(path, 0, "hybrid", 4, 64)) == bfs.bfs_local(path, 0)
    assert written.count("level") <= bfs.DEEP + 2


@pytest.mark.parametrize("method", bfs.METHODS)
def test_chains_give_the_sequential_tree(deep, spark, method, monkeypatch):
    monkeypatch.setattr(bfs, "DEEP", 2)
    e = normalize(edges(spark, deep)).cache()
    want = bfs.bfs_local(e, 0)
    assert max(x for _, x in want.values()) > 50 and tree_of(bfs.bfs(e, 0, method, 4, 3, indexed=method == "hybrid")) == want
    if method != "src":
        return
    assert tree_of(bfs.bfs(e, 0, method, 4, 3, max_level=40)) == {v: x for v, x in want.items() if x[1] <= 40}
    one_way = edges(spark, deep + [(t, s) for s, t in deep[20:60]]).cache()
    assert tree_of(bfs.bfs(one_way, 0, method, 4, 3)) == bfs.bfs_local(one_way, 0)


def test_chains_of_many_roots(deep, spark, monkeypatch):
    from hubwalk import store

    monkeypatch.setattr(bfs, "DEEP", 1)
    monkeypatch.setattr(store, "BROADCAST_ROWS", 3)
    e = normalize(edges(spark, deep)).cache()
    roots = [k * 389 % 1009 for k in (0, 35, 220, 90, 0, 605)]
    out = bfs.bfs_many(e, bfs.roots_of(spark, roots), n=4, sigma=3).collect()
    for run, root in enumerate(roots):
        assert {r["v"]: (r["parent"], r["level"]) for r in out if r["run"] == run} == bfs.bfs_local(e, root)
