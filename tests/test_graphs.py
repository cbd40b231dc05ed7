"""Worked micro graphs: every method's exact result, and the validator on broken ones."""

import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from spanforest.graph import canonical_edges, dropped_counts, graph_of, relabel, Graph
from spanforest.operators import contract, graft, merge, near, pointers, sequential, stub, traverse, treeops
from spanforest.operators.components import component_labels, jump_to_roots
from spanforest.operators.unionfind import BLOCK_EDGES, block_full, merged, places, spanning_rows

from spanforest.plans import cost, experiments, metrics, planner, validate
from spanforest.session import stage
from spanforest.sources import generators as gen, tables

EDGE = "src long, dst long, eid long"
M1 = [(1, 2, 1), (2, 4, 2), (3, 4, 3), (3, 6, 4), (4, 5, 5), (5, 6, 6)]


def make(spark, edges, extra=()):
    g = graph_of(spark.createDataFrame(edges, EDGE))
    if extra:
        g = Graph(g.vertices.unionByName(spark.createDataFrame([(i,) for i in extra], "id long")), g.edges)
    return g


def eids(tree):
    return sorted(r.eid for r in tree.select("eid").collect())


@pytest.mark.parametrize(
    "method,expected",
    [("sv", [1, 2, 3, 4, 5]), ("hcs", [1, 2, 3, 4, 5]), ("sequential_dfs", [1, 2, 3, 5, 6]), ("sequential_bfs", [1, 2, 3, 4, 5]), ("sequential_dfs_true", [1, 2, 3, 4, 6]), ("boruvka", [1, 2, 3, 4, 5])],
)
def test_worked_trees(spark, method, expected):
    assert eids(planner.spanning_tree_edges(make(spark, M1), method)) == expected


def test_worked_rounds(spark):
    g = make(spark, M1)
    assert graft.sv_forest(g).rounds == 2 and graft.hcs_forest(g).rounds == 1


def test_breadth_first(spark):
    rows = {r.id: (r.parent, r.depth) for r in traverse.bfs_forest(make(spark, M1)).collect()}
    assert rows == {1: (None, 0), 2: (1, 1), 3: (4, 3), 4: (2, 2), 5: (4, 3), 6: (3, 4)}


def test_push_coloured_depth_first_is_not_a_dfs_tree(spark):
    f = {r.id: r.parent for r in sequential.sequential_forest(make(spark, M1)).collect()}
    assert f == {1: None, 2: 1, 4: 2, 3: 4, 5: 4, 6: 5}


@pytest.mark.parametrize("order", ["dfs", "bfs", "dfs_true"])
def test_sequential_baselines_keep_large_ids_and_have_no_limit(spark, order):
    n, at = 900_000, 1 << 54
    e = spark.range(3 * n).selectExpr(f"{at} + id % {n} as a", f"{at} + (id % {n} + 1 + 7 * (id div {n})) % {n} as b")
    e = e.selectExpr("least(a, b) as src", "greatest(a, b) as dst", f"{at} + monotonically_increasing_id() as eid")
    g = Graph(spark.range(at, at + n), e).staged()
    assert g.n() + 2 * g.m() > 5_000_000
    f = stage(sequential.sequential_forest(g, order), "forest")
    real = f.selectExpr("least(id, parent) as src", "greatest(id, parent) as dst", "eid", "parent", "round").join(g.edges, ["src", "dst", "eid"])
    low = f.select(F.col("id").alias("parent"), F.col("round").alias("above"))
    assert f.agg(F.count_distinct("id"), F.count("parent"), F.max("root")).first() == (n, n - 1, at)
    assert real.join(low, "parent").filter("round = above + 1").count() == n - 1


def test_stagnant_guard(spark):
    g = make(spark, [(1, 2, 1), (3, 4, 2), (2, 4, 3)])
    labels, _ = pointers.sv_components(g, True, "max")
    assert {r.d for r in labels.collect()} == {1}
    with pytest.raises(pointers.CycleError):
        pointers.sv_components(g, False, "max")


def test_bit_reversed_path(spark):
    rev = [int(f"{i:04b}"[::-1], 2) for i in range(16)]
    edges = [(min(a, b), max(a, b), i) for i, (a, b) in enumerate(zip(rev, rev[1:]))]
    g = make(spark, edges)
    assert graft.sv_forest(g).rounds == 4 and graft.hcs_forest(g).rounds == 2


@pytest.mark.parametrize("hub,sv", [(0, 1), (10, 2)])
def test_stars(spark, hub, sv):
    g = make(spark, [(min(hub, i), max(hub, i), i) for i in range(1, 10)])
    assert graft.sv_forest(g).rounds == sv and graft.hcs_forest(g).rounds == 1


def test_ring_reduction(spark):
    g = make(spark, [(1, 2, 1), (2, 3, 2), (3, 4, 3), (4, 5, 4), (1, 5, 5)])
    red = contract.eliminate_degree2(g)
    assert red.forced.count() == 3 and red.graph.m() == 1
    tree = contract.expand_back(graft.hcs_forest(red.graph).tree, red, g)
    assert validate.is_valid(validate.validate_tree(g, tree))


def test_two_triangles_and_isolated(spark):
    g = make(spark, [(1, 2, 1), (2, 3, 2), (1, 3, 3), (4, 5, 4), (5, 6, 5), (4, 6, 6)], extra=[7])
    r = graft.fast_forest(g)
    f = treeops.orient(r.tree, g.vertices)
    assert validate.is_valid(validate.validate_forest(g, f))
    assert sorted(x.id for x in f.filter("parent is null").collect()) == [1, 4, 7]


def test_cycles_and_bridges_of_deep_trees(spark):
    rnd = random.Random(1)
    n = 120
    pairs = {(max(0, i - rnd.choice([1, 1, 1, 7])), i) for i in range(1, n)}
    pairs |= {tuple(sorted(rnd.sample(range(n // 2), 2))) for _ in range(12)} | {(n, n + 1), (n + 1, n + 2), (n, n + 2)}
    edges = [(a, b, e) for e, (a, b) in enumerate(sorted(pairs))]
    g = make(spark, edges, extra=[n + 9])
    forest = treeops.orient(graft.fast_forest(g).tree, g.vertices).select("id", "parent", "eid")
    forest = stage(forest, "forest")
    up = {r.id: r.parent for r in forest.collect()}
    used = {r.eid for r in forest.collect()}

    def path(v):
        out = [v]
        while up[out[-1]] is not None:
            out.append(up[out[-1]])
        return out

    cycles = {e: len(set(path(a)) ^ set(path(b))) + 1 for a, b, e in edges if e not in used}
    others = g.edges.join(forest.select("eid").filter("eid is not null"), "eid", "left_anti")
    assert {r.eid: r.length for r in treeops.fundamental_cycles(forest, others).collect()} == cycles

    def parts(without):
        seen, todo = set(), [0]
        while todo:
            v = todo.pop()
            if v not in seen:
                seen.add(v)
                todo += [a + b - v for a, b, e in edges if e != without and v in (a, b)]
        return len(seen)

    whole = parts(None)
    assert eids(treeops.bridges(g, forest)) == [e for a, b, e in edges if b < n and parts(e) < whole]


def test_dirty_input(spark):
    df = spark.createDataFrame([(1, 1), (1, 2), (2, 1), (1, 2), (None, 3), (3, None)], "a long, b long")
    assert [(r.src, r.dst) for r in canonical_edges(df, "a", "b").collect()] == [(1, 2)]
    assert tuple(dropped_counts(df, "a", "b").first()) == (2, 1, 2)


@pytest.mark.parametrize("method", ["fast", "sv", "hcs", "merge", "local", "steal", "degree2"])
def test_empty_and_single(spark, method):
    empty = spark.createDataFrame([], EDGE)
    assert planner.spanning_tree_edges(Graph(spark.createDataFrame([], "id long"), empty), method).count() == 0
    assert planner.spanning_tree_edges(make(spark, [(1, 2, 9)]), method).count() == 1


def test_validator_rejects_broken_trees(spark):
    g = make(spark, M1)
    good = graft.hcs_forest(g).tree
    check = lambda t: validate.is_valid(validate.validate_tree(g, t))
    assert check(good)
    assert not check(good.filter("eid <> 3"))
    assert not check(good.unionByName(good.filter("eid = 3")))
    assert not check(good.unionByName(g.edges.filter("eid = 6")))
    assert not check(good.withColumn("dst", F.when(F.col("eid") == 5, F.lit(9)).otherwise(F.col("dst"))))
    assert not check(graft.unguarded_forest(g).tree)


def test_unbalanced_example(spark):
    g, seeds = gen.unbalanced_example(spark, 100)
    r = traverse.steal_forest(g, 4, stub=seeds, steal=False)
    assert sorted((x.worker, x["count"]) for x in r.grown.groupBy("worker").count().collect()) == [(1, 1), (2, 1), (3, 1), (4, 97)]
    assert validate.is_valid(validate.validate_tree(g, r.tree)) and validate.is_valid(validate.validate_clock(r.grown))


def test_forced_fallback(spark):
    g = make(spark, [(i, i + 1, i) for i in range(60)])
    r = traverse.steal_forest(g, 4, size_factor=1, idle_threshold=2, patience=1)
    assert r.fallback and validate.is_valid(validate.validate_tree(g, r.tree))


@pytest.mark.parametrize("method", ["sv", "local"])
def test_every_fallback(spark, method):
    g = make(spark, [(i, i + 1, i) for i in range(30)] + [(100, 101, 200)])
    r = traverse.steal_forest(g, 4, size_factor=1, idle_threshold=2, patience=1, fallback=method)
    assert r.fallback and validate.is_valid(validate.validate_tree(g, r.tree))
    with pytest.raises(ValueError, match="connected"):
        traverse.steal_forest(g, 4, size_factor=1, idle_threshold=2, patience=1, fallback=method, on_disconnected="error")


def grid(rows, cols):
    at = lambda r, c: r * cols + c
    e = [(at(r, c), at(r, c + 1)) for r in range(rows) for c in range(cols - 1)] + [(at(r, c), at(r + 1, c)) for r in range(rows - 1) for c in range(cols)]
    return [(a, b, i) for i, (a, b) in enumerate(e)]


@pytest.mark.parametrize("options", [{"task_edges": 0}, {"task_edges": 60}, {}, {"quantum": 30}, {"rule": "max"}, {"task_edges": 0, "buckets": 3}])
def test_traversal_reaches_all(spark, options):
    """Each way to run the rounds colours the stub's whole component, by a clock that falls towards the root."""
    g = make(spark, grid(9, 12) + [(500, 501, 900), (501, 502, 901)], extra=[900])
    r = traverse.steal_forest(g, 4, size_factor=2, **options)
    assert r.fallback is None and r.grown.count() == 108 and r.grown.select("id").distinct().count() == 108
    assert validate.is_valid(validate.validate_tree(g, r.tree)) and validate.is_valid(validate.validate_clock(r.grown))
    parents = r.grown.filter("parent is not null")
    ends = parents.select(F.least("id", "parent").alias("src"), F.greatest("id", "parent").alias("dst"), "eid")
    assert ends.join(g.edges, ["src", "dst", "eid"]).count() == 107


def test_a_root_without_edges_colours_itself_alone(spark):
    g = make(spark, [(5, 6, 1), (6, 7, 2)], extra=(0, 9))
    for root in (0, 9):
        r = traverse.steal_forest(g, 2, root=root)
        assert [x.id for x in r.grown.collect()] == [root] and eids(r.tree) == [1, 2]
    # paths: the root's lies inside one range of ids, so that it has no edge between ranges
    paths = make(spark, [(10 * k + i, 10 * k + i + 1, 10 * k + i) for k in range(10) for i in range(4)])
    r = traverse.steal_forest(paths, 2, task_edges=20, ranges=7)
    assert sorted(x.id for x in r.grown.collect()) == [0, 1, 2, 3, 4] and r.tree.count() == 40


def test_rounds_in_a_task_are_the_distributed_rounds(spark):
    g = make(spark, [(a, b, a * 50 + b) for a in range(40) for b in range(a + 1, 40) if (a * b) % 7 == 1])
    one, many = (traverse.steal_forest(g, 3, size_factor=1, steal=False, local=False, task_edges=n) for n in (0, 1000))
    key = lambda r: sorted(tuple(x) for x in r.grown.collect())
    assert key(one) == key(many) and [x["races"] for x in one.log if x["coloured"]] == [x["races"] for x in many.log]


def test_a_hub_is_left_by_any_of_its_neighbours(spark):
    g = make(spark, [(0, i, i) for i in range(1, 30_001)])
    far = [stub.stub_tree(g, 1, 40, seed=s, max_steps=400).agg(F.max("id")).first()[0] for s in (1, 2, 3)]
    assert min(far) > 256 and len(set(far)) > 1


def test_merging_in_steps(spark):
    g = make(spark, grid(12, 12))
    r = merge.partition_merge_forest(Graph(g.vertices, g.edges.repartition(9)), fanin=2, finish_edges=10)
    assert r.rounds > 1 and validate.is_valid(validate.validate_tree(g, r.tree))


def test_cheapest_edge_methods_agree(spark):
    g = make(spark, grid(6, 7))
    g = Graph(g.vertices, g.edges.withColumn("weight", (F.col("eid") * 7 % 5).cast("double")))
    assert eids(sequential.cheapest_edge(g)) == eids(sequential.kruskal(g)) == eids(graft.min_spanning_forest(g).tree)


def test_unguarded_grafting_closes_cycles(spark):
    g = make(spark, grid(6, 6))
    r = graft.unguarded_forest(g)
    assert r.tree.count() > 35 and r.labels.select("root").distinct().count() == 1


def test_run_measures(spark):
    log = [{"round": 1, "coloured": 8, "races": 3, "steals": 1, "moved": 4, "failed": 2, "idle": 0}, {"round": 2, "coloured": 2, "races": 1, "steals": 0, "moved": 0, "failed": 1, "idle": 1}]
    assert metrics.barriers(log) == 2 and metrics.race_count(log) == 4 and metrics.race_poisson(log) == (2.0, 1.0)
    assert metrics.steals(log) == {"steals": 1, "moved": 4, "failed": 3, "idle": 1}
    grown = spark.createDataFrame([(i, 1 if i < 6 else 2) for i in range(8)], "id long, worker int")
    b = metrics.load_balance(grown, 2).first()
    assert (b.most, b.least, b.max_over_mean, b.gini) == (6, 2, 1.5, 0.25)
    before = metrics.shuffle_bytes(spark)
    spark.range(1000).repartition(3).write.format("noop").mode("overwrite").save()
    assert metrics.shuffle_bytes(spark, before) > 0


def test_sources(spark, tmp_path):
    (tmp_path / "e.txt").write_text("# c\n1 2\n2,3\n3;1\nx y\n2 1\n")
    assert sorted((r.src, r.dst) for r in tables.read_edge_list(spark, str(tmp_path / "e.txt")).collect()) == [(1, 2), (1, 3), (2, 3)]
    (tmp_path / "a.txt").write_text("1: 2 3\n2: 1\n4:\n")
    assert sorted((r.src, r.dst) for r in tables.read_adjacency(spark, str(tmp_path / "a.txt")).collect()) == [(1, 2), (1, 3)]
    g = make(spark, M1)
    for fmt in ("parquet", "json", "orc", "csv"):
        g.edges.write.format(fmt).save(str(tmp_path / fmt))
        assert eids(tables.read_edges(spark, str(tmp_path / fmt), fmt)) == [1, 2, 3, 4, 5, 6]
    f = sequential.sequential_forest(g)
    tables.write_forest(f, str(tmp_path / "f"))
    assert spark.read.parquet(str(tmp_path / "f")).count() == 6
    tables.write_arcs(g, "some_arcs", 3)
    try:
        plan = spark.table("some_arcs").groupBy("src").count()._jdf.queryExecution().executedPlan().toString()
        assert "hashpartitioning" not in plan
    finally:
        spark.sql("DROP TABLE some_arcs")


def test_cost_values():
    n, m = 1 << 20, 4 << 20
    assert cost.traversal(n, m, 8)[0] == 1_179_648 and cost.total(n, m, 8)[2] == 2
    assert cost.sv(n, m, 8)[0] == 94_371_880 and cost.sv(n, m, 8)[2] == 80
    assert round(cost.ratio(n, m, 8), 1) == 80.0 and cost.traversal(n, 2 * n, 8)[0] == 655_360


def test_same_forest_for_any_partitioning(spark):
    g = make(spark, [(a, b, a * 50 + b) for a in range(40) for b in range(a + 1, 40) if (a * b) % 7 == 1])
    want = eids(graft.sv_forest(g).tree)
    for parts in ("1", "7"):
        spark.conf.set("spark.sql.shuffle.partitions", parts)
        try:
            assert eids(graft.sv_forest(Graph(g.vertices.repartition(int(parts)), g.edges.repartition(int(parts)))).tree) == want
        finally:
            spark.conf.set("spark.sql.shuffle.partitions", "4")


def test_random_graphs_all_at_once(spark):
    """Many small random graphs side by side in one table: ids of graph k start at 100 k."""
    rnd, edges = random.Random(5), {}
    for k in range(60):
        n = rnd.randint(2, 30)
        for _ in range(rnd.randint(1, 2 * n)):
            a, b = rnd.sample(range(n), 2)
            edges[(100 * k + min(a, b), 100 * k + max(a, b))] = None
    rows = [(a, b, i) for i, (a, b) in enumerate(edges)]
    g = make(spark, rows).staged()
    import numpy as np

    want = len(spanning_rows(np.array([r[0] for r in rows]), np.array([r[1] for r in rows])))
    for method in ("fast", "sv", "hcs", "mating", "hybrid", "star_only", "merge", "local", "degree2", "sequential_dfs"):
        tree = planner.spanning_tree_edges(g, method)
        assert tree.count() == want and validate.is_valid(validate.validate_tree(g, tree)), method


def test_meshes_of_other_numbers_of_orders_are_those_of_their_sql(spark, tmp_path):
    import duckdb

    from spanforest import oracles, queries

    spark.range(301_111).select(F.col("id").alias("o_orderkey")).write.parquet(str(tmp_path / "orders.parquet"))
    with duckdb.connect() as c:
        c.execute(f"CREATE VIEW orders AS SELECT * FROM read_parquet('{tmp_path}/orders.parquet/*.parquet')")
        for name in ("torus", "mesh2d60", "mesh3d40"):
            g = queries.load(spark, str(tmp_path), name)
            k = f"WITH {oracles.graph(name)} SELECT (SELECT count(*) FROM v), count(*), sum(src), sum(dst), sum(src * 31 % 9973 * (dst * 17 % 9967)) FROM e"
            own = g.edges.agg(F.count("*"), F.sum("src"), F.sum("dst"), F.sum(F.expr("src * 31 % 9973 * (dst * 17 % 9967)"))).first()
            assert (g.n(), *own) == c.execute(k).fetchone()


@pytest.mark.parametrize("name", ["cost_ratio", "cost_triplets", "datasource_torus", "pivot_figure", "poisson_slope", "pram_bounds", "race_example", "steal_plan"])
def test_examples_are_of_the_given_tables(spark, name):
    import duckdb

    from spanforest import queries

    flat = lambda rows: [x for r in sorted(map(tuple, rows), key=str) for x in r]
    results = []
    for d in ("/root/testdata/sf0.001", "/root/testdata/sf0.01"):
        with duckdb.connect() as c:
            for x in ("orders", "part", "lineitem", "events"):
                c.execute(f"CREATE VIEW {x} AS SELECT * FROM read_parquet('{d}/{x}.parquet')")
            want = flat(c.execute(queries.ORACLES[name]).fetchall())
        results.append(flat(queries.QUERIES[name](spark, d).collect()))
        assert len(want) == len(results[-1]) and all(a == b or a == pytest.approx(b) for a, b in zip(results[-1], want))
    assert results[0] != results[1]


def test_relabel_is_a_permutation(spark):
    g = make(spark, M1)
    for kind in ("random", "reverse", "bfs"):
        r = relabel(g, kind)
        assert sorted(x.id for x in r.vertices.collect()) == list(range(6)) and r.edges.count() == 6


def test_grid_neighbours_match_all_pairs(spark):
    pts = gen.hashed_points(spark.range(200).select("id")).cache()
    key = lambda df: sorted(tuple(r) for r in df.select("id", "other", "rank").collect())
    assert key(gen.knn_edges(pts, 5)) == key(gen.knn_brute(pts, 5))


def test_experiment_tables(spark):
    g = make(spark, M1)
    t = experiments.sweep_workers(spark, "m1", g, ("sequential_dfs", "hcs"), (1, 2), runs=2).cache()
    assert t.count() == 8 and {r.edges for r in t.collect()} == {5}
    assert {(r.workers, r.runs) for r in metrics.variation(t, "method", "workers").collect()} == {(1, 2), (2, 2)}
    assert metrics.speedup(t.filter("workers = 1")).filter("method = 'sequential' and speedup = 1").count() == 1
    sizes = experiments.sweep_sizes(spark, "m1", g, ("fast",), (3, 7)).collect()
    assert [(r.n, r.edges) for r in sizes] == [(2, 1), (6, 5)]
    assert {r.edges for r in experiments.stub_tradeoff(spark, g, (1, 2), workers=2).collect()} == {5}
    assert {r.edges for r in experiments.label_study(spark, {"m1": g}).collect()} == {5}


def test_forest_rows_are_those_taken_one_by_one():
    rng = np.random.default_rng(7)
    for _ in range(50):
        src, dst = rng.integers(-4, 30, (2, 60))
        up, want = {}, []

        def root(x):
            while up.setdefault(x, x) != x:
                x = up[x]
            return x

        for i, (a, b) in enumerate(zip(src.tolist(), dst.tolist())):
            if root(a) != root(b):
                up[max(root(a), root(b))] = min(root(a), root(b))
                want.append(i)
        ids, a, b = places(src, dst)
        rows, low = merged(len(ids), a, b)
        assert rows.tolist() == want and ids[low].tolist() == [root(x) for x in ids.tolist()]
    assert len(spanning_rows(np.array([], np.int64), np.array([], np.int64))) == 0


def test_roots_in_a_task_are_those_of_joins(spark):
    hooks = spark.createDataFrame([(i, i - 1 if i % 50 else i - 7) for i in range(60, 700)], "id long, parent long")
    one, many = (sorted(map(tuple, jump_to_roots(stage(hooks, "hooks"), task_rows=n).select("id", "parent").collect())) for n in (1 << 20, 0))
    assert one == many and len(one) == 640
    ring = stage(spark.createDataFrame([(1, 2), (2, 3), (3, 1)], "id long, parent long"), "hooks")
    with pytest.raises(Exception, match="cycle"):
        jump_to_roots(ring)
    edges = spark.createDataFrame(grid(9, 12) + [(500, 501, 900)], EDGE)
    one, many = (sorted(map(tuple, component_labels(edges, task_rows=n).collect())) for n in (1 << 20, 0))
    assert one == many and len(one) == 110


@pytest.mark.parametrize("options", [{"quantum": 5}, {"quantum": 5, "order": "fifo"}, {"quantum": 4, "side": "top", "victim": "max"}])
def test_quanta_in_a_task_are_the_distributed_rounds(spark, options):
    rng = random.Random(3)
    pairs = sorted({tuple(sorted(rng.sample(range(90), 2))) for _ in range(150)})
    g = make(spark, [(a, b, i) for i, (a, b) in enumerate(pairs)])
    one, many = (traverse.steal_forest(g, 3, size_factor=1, local=False, task_edges=n, **options) for n in (0, 1000))
    key = lambda r: sorted((x.id, x.parent, x.eid, x.worker, x.round) for x in r.grown.collect())
    logged = lambda r: [(x["coloured"], x["races"], x["steals"], x["moved"]) for x in r.log]
    assert isinstance(many.log, traverse.RoundLog) and key(one) == key(many) and logged(one) == logged(many)


def test_a_long_path_takes_a_task_a_round_per_vertex_without_a_row_per_round_on_the_driver(spark):
    n = 150_000
    g = Graph(spark.range(n).select("id"), spark.range(n - 1).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"), "id").toDF("src", "dst", "eid"))
    r = traverse.steal_forest(g, local=False)
    assert r.tree.count() == n - 1 and n - 200 < len(r.log) < n and r.log._columns is None
    assert r.log[-1]["coloured"] == 1 and r.log[-1]["round"] == len(r.log)


def test_nearest_vectors_are_those_of_all_pairs_whatever_their_parts(spark):
    rng = random.Random(1)
    rows = [(i, [float(rng.randrange(3)) for _ in range(4)]) for i in range(120)]
    odd = [(400, None), (401, [1.0, None, 2.0, 0.0]), (402, [1.0]), (403, [math.nan] * 4), (404, [None] * 4)]
    got = gen.knn_vectors(spark.createDataFrame(rows + odd, "vec_id long, embedding array<double>"), 3)
    want = []
    for i, v in rows + odd:
        near = []
        for j, w in rows + odd:
            parts = [(x - y) * (x - y) for x, y in zip(v or [], w or []) if x is not None and y is not None]
            d = sum(parts) if parts else None
            near += [((2 if d is None else 1 if math.isnan(d) else 0), 0 if d is None or math.isnan(d) else d, j)] if i != j else []
        want += [(i, x[2], rank + 1) for rank, x in enumerate(sorted(near)[:3])]
    assert sorted(map(tuple, got.select("id", "other", "rank").collect())) == sorted(want)
    assert gen.knn_vectors(spark.createDataFrame([], "vec_id long, embedding array<double>"), 3).count() == 0


def test_links_within_a_radius_are_counted_without_their_pairs(spark):
    # a row per pair grew with the square of the points: 60 copies of one place made 1,770 rows
    rng = random.Random(7)
    rows = [(i, rng.random(), rng.random()) for i in range(300)] + [(300 + i, 0.25, 0.5) for i in range(60)] + [(400 + i, i / 8, 2.0) for i in range(9)]
    odd = [(900, None, 0.5), (901, math.nan, 0.5), (902, math.inf, math.inf)]
    schema = "id long, x double, y double"
    for radius in (0.04, 0.125):
        up = {i: i for i, _, _ in rows + odd}
        count = dict.fromkeys(up, 0)

        def root(v):
            while up[v] != v:
                v = up[v]
            return v

        for i, x, y in rows:
            for j, x2, y2 in rows:
                if i != j and math.sqrt((x - x2) * (x - x2) + (y - y2) * (y - y2)) <= radius:
                    count[i] += 1
                    a, b = sorted((root(i), root(j)))
                    up[b] = a
        want = sorted((i, count[i], root(i)) for i in up)
        for tile in (20, 1 << 16):
            got = near.range_links(spark.createDataFrame(rows + odd, schema), radius, tile)
            assert sorted(map(tuple, got.collect())) == want
    assert near.range_links(spark.createDataFrame([], schema), 0.1).count() == 0


def test_a_forest_that_does_not_shrink_is_not_taken_again_for_each_block():
    n = kept = work = 0
    for _ in range(64 * 8):
        n += BLOCK_EDGES // 8
        if block_full(n, kept):
            work, kept = work + n, n
    assert work <= 2 * n  # 32 times n with a reduction at each block


def test_a_traversal_s_summary_labels_its_tree_once(spark, monkeypatch):
    from spanforest import queries

    g, calls = make(spark, M1, (9,)), []
    label = treeops.component_labels
    monkeypatch.setattr(treeops, "component_labels", lambda *a, **o: calls.append(1) or label(*a, **o))
    rows = queries._traversed(g, traverse.steal_forest(g)).select("component", "n_vertices", "n_tree_edges", "cycle_free", "grown").collect()
    assert sorted(map(tuple, rows)) == [(1, 6, 5, True, 6), (9, 1, 0, True, 0)] and len(calls) == 1


def test_contraction_rounds_in_a_task_are_the_distributed_ones(spark):
    from spanforest.operators import graft

    g = make(spark, grid(9, 12) + [(500, 501, 900), (501, 502, 901)], (700,))
    for forest in (graft.sv_forest, graft.hcs_forest):
        one, many = (forest(g, task_live=n) for n in (1 << 20, 0))
        for part in (lambda r: r.tree.select("eid"), lambda r: r.labels.select("id", "root")):
            assert sorted(map(tuple, part(one).collect())) == sorted(map(tuple, part(many).collect()))
        assert one.rounds == many.rounds and one.log == many.log and any("last-rounds" in (m._jdf.inputFiles() or [""])[0] for m in one.maps)


def test_labels_of_a_staged_tree_are_one_table(spark, monkeypatch):
    from spanforest.operators import components

    calls, write = [], components.stage
    edges = stage(spark.createDataFrame(grid(9, 12) + [(500, 501, 900), (7, 7, 901)], EDGE), "edges")
    monkeypatch.setattr(components, "stage", lambda *a: calls.append(1) or write(*a))
    got = dict(map(tuple, component_labels(edges).collect()))
    assert len(calls) == 1 and len(got) == 110 and got[501] == 500 and 7 in got


def test_fronts_on_paths_go_on_together():
    n = 40  # a path 0-1-...-39, entered at both ends and at 20
    near = [[x for x in (i - 1, i + 1) if 0 <= x < n] for i in range(n)]
    begin = [0] + np.cumsum([len(x) for x in near]).tolist()
    heads, seen = [x for v in near for x in v], [False] * n
    for v in (0, 20, 21):
        seen[v] = True
    paths = traverse._corridors(begin, heads, seen, [0, 20, 21], 8)
    assert [[p[0], p[-1]] for p in paths] == [[1, 8], [19, 12], [22, 29]] and {len(p) for p in paths} == {8}
    assert all(seen[x] for p in paths for x in p) and sum(seen) == 27
    seen = [v in (0, 20, 21) for v in range(n)]
    assert traverse._corridors(begin, heads, seen, [0, 20, 21], 100) == [[1], [19], [22]] and sum(seen) == 6  # the rest is given back
    assert traverse._corridors(begin, heads, [x in (3, 5) for x in range(n)], [3, 5], 100) == []  # two ways on


def test_places_of_close_and_far_ids():
    from spanforest.operators.sequential import EdgeIds, placed
    from spanforest.operators.unionfind import Places

    for ids in ([5, 3, 9, 3], [-4, 1 << 62, 0, 7], [2, 3, 4, 5], []):
        x = np.array(ids, np.int64)
        p = Places([x, x[:1]])
        assert p.ids.tolist() == sorted(set(ids)) and p.ids[p.of(x)].tolist() == ids
    ends = lambda e: [[np.array(c, np.int64) for c in ([3, 5], [9, 3], e)]]
    for e in ([(3 << 32) | 9, (3 << 32) | 5], [70, 60]):
        src, dst, via = placed(Places([np.array([3, 5, 9])]), ends(e))
        assert via.of(dst, src).tolist() == e and (via.pairs is None) == (e[0] > 70)
    assert not EdgeIds.made_of(*ends([70, 60])[0])


def test_k_nearest_in_tiles(spark):
    rng = np.random.default_rng(5)
    xy = np.concatenate([rng.random((400, 2)), rng.random((60, 2)) * 0.01, [[0.5, 0.5]] * 5, [[9.0, 9.0], [9.0, 9.5]]])
    pts = spark.createDataFrame([(i * 7, float(x), float(y)) for i, (x, y) in enumerate(xy)], "id long, x double, y double")
    key = lambda df: sorted((r.id, r.rank, r.other, r.d2) for r in df.collect())
    for k in (1, 3, 9):
        assert key(gen.knn_edges(pts, k)) == key(gen.knn_brute(pts, k))
    import pyarrow as pa

    cells = {c: pa.array(np.floor(xy[:465, j] / 0.05).astype(np.int64)) for j, c in enumerate(("cx", "cy"))}
    tile = pa.table({"id": pa.array(np.arange(465)), "x": pa.array(xy[:465, 0].copy()), "y": pa.array(xy[:465, 1].copy()), **cells, "own": pa.array([i != 3 for i in range(465)])})
    got = gen._tile_nearest(tile, 3, 0.05).to_pydict()
    assert len(got["id"]) == 464 * 3 and None not in got["other"] and 3 not in got["id"]


def test_stub_sizes_run_side_by_side(spark, monkeypatch):
    import threading

    from spanforest.plans import experiments

    met, walk = threading.Barrier(2), experiments.stub_tree
    monkeypatch.setattr(experiments, "stub_tree", lambda *a: met.wait(60) is not None and walk(*a))
    rows = experiments.stub_tradeoff(spark, make(spark, grid(9, 12)), (1, 4)).collect()
    assert [(r.size_factor, r.edges) for r in rows] == [(1, 107), (4, 107)]


def test_packed_rows_are_the_rows(spark):
    from spanforest.operators.packed import in_one_task, pack, unpacked

    rows = [(i, i + 3, (i << 32) | (i + 3)) for i in range(1500)]
    odd = [(-5, 1 << 40, 7), (3, 4, 70)]
    for some in (rows, rows + odd, odd, []):
        df = spark.createDataFrame(some, "src long, dst long, eid long").repartition(3)
        batches = in_one_task(pack(df), pack(df, 1)).toArrow().to_batches()
        held, made = unpacked(batches), 0
        for kind in held:
            got = []
            for a, b, c in held[kind]:
                made += c is None
                got += zip(a.tolist(), b.tolist(), [(x << 32) | y for x, y in zip(a.tolist(), b.tolist())] if c is None else c.tolist())
            assert sorted(got) == sorted(some)
        assert set(held) == ({0, 1} if some else set()) and (made > 0) == (some is rows or len(some) > 1500 and made > 0)


def test_adjacency_in_shares_is_that_in_one():
    from spanforest.operators.sequential import arrays_of

    rng = np.random.default_rng(2)
    src, dst = rng.integers(0, 40, (2, 300)).astype(np.int32)
    dst[:100] = 7  # a hub larger than a share
    ids = np.arange(45)
    (b1, h1), (b2, h2) = arrays_of(ids, src, dst), arrays_of(ids, src, dst, 16)
    assert b1.tolist() == b2.tolist() and h1.tolist() == h2.tolist() and len(h1) == 600
    assert h1[b1[7] : b1[8]].tolist() == sorted([*dst[src == 7].tolist(), *src[dst == 7].tolist()])


def test_trees_of_paired_graphs_need_no_join_with_all_edges(spark):
    # a sort of all edges for each tree was most of the time of steal_forest_knn3 at 60 times sf0.1
    from spanforest.graph import tree_of

    g = gen.torus2d(spark.range(30).select("id"), 5, 6).staged()
    r = traverse.steal_forest(g, 3, size_factor=1, local=False)
    eids = r.grown.filter("eid is not null").select("eid")
    assert "Join" not in tree_of(g, eids)._jdf.queryExecution().toString() and "Join" in tree_of(Graph(g.vertices, g.edges), eids)._jdf.queryExecution().toString()
    assert sorted(map(tuple, tree_of(g, eids).collect())) == sorted(map(tuple, tree_of(Graph(g.vertices, g.edges), eids).select("src", "dst", "eid").collect()))
    assert traverse.TASK_EDGES > 18_000_000  # knn3 at 60 times sf0.1; before, a Spark job per round


def test_the_walk_over_many_edges_reads_them_once(spark, monkeypatch):
    monkeypatch.setattr(stub, "neighbourhood", lambda *a: pytest.fail("edges are read for each level"))
    g = gen.torus2d(spark.range(6000).select("id"), 60, 100).staged()
    t = stub.stub_tree(g, 8, 4).collect()
    assert len(t) == 32 and t[0].parent is None and all(r.eid == (min(r.id, r.parent) << 32) | max(r.id, r.parent) for r in t[1:])
    assert {r.parent for r in t[1:]} <= {r.id for r in t}


def test_a_summary_counts_in_a_task_and_still_finds_false_edges(spark, monkeypatch):
    calls, label = [], treeops.component_labels
    monkeypatch.setattr(treeops, "component_labels", lambda *a, **o: calls.append(1) or label(*a, **o))
    g = make(spark, M1, (9, 9))
    tree = planner.spanning_tree_edges(g, "hcs")
    flat = lambda t: sorted(map(tuple, treeops.forest_summary(g, t).collect()))
    assert flat(tree) == [(1, 6, 5, True, True), (9, 2, 0, False, True)] and not calls
    false = tree.unionByName(spark.createDataFrame([(2, 6, 999)], EDGE))
    assert [r[3:] for r in flat(false)] == [(False, False), (False, True)] and calls


def test_labellings_are_studied_side_by_side(spark, monkeypatch):
    import threading

    from spanforest.operators import graft

    met, sv = threading.Barrier(2), graft.sv_forest
    monkeypatch.setattr(graft, "sv_forest", lambda *a: met.wait(60) is not None and sv(*a))
    rows = experiments.label_study(spark, {"m1": make(spark, M1)}).collect()
    assert [(r.labels, r.edges) for r in rows] == [("given", 5), ("random", 5)]


def test_pairs_within_a_radius_in_tiles_are_those_of_cells(spark, monkeypatch):
    monkeypatch.setattr(gen, "TILE_POINTS", 40)
    rng = random.Random(4)
    rows = [(i * 3, rng.random(), rng.random()) for i in range(300)] + [(2000 + i, 0.5, 0.25) for i in range(6)] + [(3000, math.nan, 0.1), (3001, None, 0.1), (3, 0.2, 0.2)]
    pts = spark.createDataFrame(rows, "id long, x double, y double")
    key = lambda df: sorted(map(tuple, df.collect()))
    for radius in (0.03, 0.125):
        got = key(gen.pairs_in_tiles(pts, radius))
        assert got == key(gen.range_pairs(pts, radius)) and len(got) > 15
    assert gen.pairs_in_tiles(pts.limit(0), 0.1).count() == 0
    plan = gen.geo_flat(pts.filter("id >= 6 and id < 900"), 300).edges._jdf.queryExecution().toString()
    assert "Join" not in plan and "FlatMapGroupsInArrow" in plan  # 412 million rows of joined cells at 60 times sf0.1


def test_nearest_pairs_of_tiles_come_once(spark):
    pts = gen.hashed_points(spark.range(500).select("id"))
    for k in (1, 9):
        want = {tuple(sorted((r.id, r.other))) for r in gen.knn_brute(pts, k).collect()}
        got = [tuple(sorted((r.id, r.other))) for r in gen.knn_edges(pts, k, pairs=True).collect()]
        assert set(got) == want and len(got) < 500 * k
        assert {(r.src, r.dst) for r in gen.knn_graph(pts, k).edges.collect()} == want


def test_trees_of_all_methods_are_checked_against_the_edges_at_once(spark):
    g = gen.torus2d(spark.range(30).select("id"), 5, 6).staged()
    assert g.staged() is g and g.packed is g.packed
    trees = [stage(planner.spanning_tree_edges(g, m), "tree") for m in ("sv", "hcs", "sequential_dfs")]
    trees.append(stage(trees[0].unionByName(spark.createDataFrame([(0, 29, 29)], EDGE)), "false"))
    *good, bad = treeops.counted_summaries(g, trees)
    assert bad is None and [list(map(tuple, p.collect())) for p in good] == [[(0, 30, 29, True, True)]] * 3
