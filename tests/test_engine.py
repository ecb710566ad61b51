"""The engine on hand graphs, random graphs and the given tables; queries against their SQL."""

from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from elimpart import catalog
from elimpart.operators import cut, metrics, order as orders, tree as trees
from elimpart.plans.partition import partition_edges, partition_prepared, partition_vertices, prepare
from elimpart.sources import edges as files
from elimpart.sources.tables import GRAPHS, canonical_edges

DATA = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def graph_of(spark, rows):
    return spark.createDataFrame(rows, "src long, dst long")


def parents(tree):
    return {r["vid"]: r["parent"] for r in tree.collect()}


@pytest.fixture(scope="module")
def duck():
    import duckdb

    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{DATA}/{t}.parquet'")
    return con


def same(spark, duck, name):
    df = catalog.queries()[name](spark, DATA)
    got = duck.execute(catalog.oracle_sql()[name])
    names = [c[0] for c in got.description]
    assert sorted(df.columns) == sorted(names)
    value = lambda v: round(v, 6) if isinstance(v, float) else str(v).lower() if isinstance(v, bool) else v
    a = Counter(tuple(str(value(r[n])) for n in sorted(names)) for r in df.collect())
    b = Counter(tuple(str(value(r[names.index(n)])) for n in sorted(names)) for r in got.fetchall())
    assert a == b


#: Methods that no other test here runs; the driver's comparison runs them all.
METHODS = [n for n in catalog.entries() if n.startswith(("wrong_", "cut_", "pack", "piece", "greedy", "stream_vertex", "stream_edge", "bound", "objective", "tree_parent", "tree_file"))] + [
    "order_random", "order_kcore", "order_betweenness", "order_boundary_last", "order_totality", "order_min_degree_toy", "order_sequential_toy", "fill_stats", "partition_page_link", "partition_natural", "partition_by_vertices",
    "vertex_to_edge_parts", "split_profile", "predicted_cost", "compared_runs", "edge_files", "run_records", "edge_records", "forest_sizes", "replica_map", "stream_sliding", "stream_sessions", "volume_by_k_page_link", "w13_tree_sizes",
]


@pytest.mark.parametrize("name", METHODS)
def test_method_equals_sql(spark, duck, name):
    same(spark, duck, name)


SQL = ["edges_user_prop", "edges_doc_line", "edges_user_transition", "tree_page_link", "tree_rewrite_page_link", "tree_hybrid_doc_line", "tree_msf_user_prop", "tree_incremental_doc_line", "tree_sizes_doubling_doc_line", "attack_curve_page_link", "hub_split", "sorted_chunks", "triangle_count", "ancestor_pairs", "toy7_tree", "toy7_attack", "toy7_parts", "degree_rank"]


@pytest.mark.parametrize("name", SQL)
def test_query_equals_sql(spark, duck, name):
    same(spark, duck, name)


def test_every_oracle_has_a_query():
    assert set(catalog.oracle_sql()) <= set(catalog.queries())


@pytest.mark.parametrize("rows, depth", [([(a, b) for a in range(5) for b in range(a + 1, 5)], 5), ([(0, k) for k in range(1, 6)], 2), ([(k, k + 1) for k in range(1, 7)], 6)])
def test_depth_of_clique_star_path(spark, rows, depth):
    assert trees.tree_depth(prepare(graph_of(spark, rows)).annotated).head()[0] == depth


def test_order_decides_the_depth_of_a_path(spark):
    g = graph_of(spark, [(k, k + 1) for k in range(1, 7)])
    place = {v: i for i, v in enumerate((1, 3, 5, 7, 2, 6, 4))}
    o = spark.createDataFrame(list(place.items()), "vid long, measure long")
    assert trees.tree_depth(prepare(g, o).annotated).head()[0] == 3
    assert trees.tree_depth(prepare(g, "natural").annotated).head()[0] == 7


def test_loops_repeats_and_reversed_edges_do_not_count(spark):
    df = spark.createDataFrame([(1, 2), (2, 1), (2, 2), (1, 2), (2, 3), (None, 3)], "a long, b long")
    assert sorted(map(tuple, canonical_edges(df, F.col("a"), F.col("b")).collect())) == [(1, 2), (2, 3)]


def test_empty_and_single(spark):
    empty = graph_of(spark, [])
    p = partition_edges(empty, 2)
    assert p.parts.count() == 0 and metrics.edge_volume(p.parts).head()[0] == 0
    lone = prepare(empty, vertices=spark.createDataFrame([(7,)], "vid long"))
    assert parents(lone.annotated) == {7: None}


def test_two_disjoint_edges_split_for_nothing(spark):
    p = partition_edges(graph_of(spark, [(1, 2), (3, 4)]), 2)
    parts = p.parts.collect()
    assert len({r["part"] for r in parts}) == 2 and metrics.edge_volume(p.parts).head()[0] == 0


def test_two_vertex_line_as_vertex_partition(spark):
    g = graph_of(spark, [(1, 2)])
    assert metrics.vertex_volume(g, spark.createDataFrame([(1, 0), (2, 1)], "vid long, part int")).head()[0] == 2


@pytest.mark.parametrize("seed", range(3))
def test_strategies_and_annotations_agree(spark, seed):
    r = np.random.default_rng(seed)
    pairs = {(int(min(a, b)), int(max(a, b))) for a, b in r.integers(0, 40, (90, 2)) if a != b}
    g = graph_of(spark, sorted(pairs))
    o = orders.degree_order(g)
    base = parents(trees.elimination_tree(g, o, w=1))
    assert parents(trees.elimination_game(g, o)[0]) == base
    for options in ({"strategy": "rewrite"}, {"strategy": "msf"}, {"strategy": "hybrid"}, {"w": 5, "fan_in": 2, "split": "contiguous"}, {"w": 3, "split": "by_lower"}):
        assert parents(trees.elimination_tree(g, o, **options)) == base
    e = orders.orient(g, o)
    t = trees.elimination_tree(g, o, w=1)
    key = lambda df: {r["vid"]: (r["supr"], r["subt"], r["subtree_weight"], r["root"]) for r in df.collect()}
    kernel, doubling = trees.annotate(t, e), trees.annotate(t, e, "doubling")
    assert key(kernel) == key(doubling)
    assert trees.check_elimination(kernel, g).count() == 0 == trees.check_elimination(doubling, g).count()
    assert trees.check_order(t, o).count() == 0
    z = kernel.orderBy(F.desc("subt")).head()["vid"]
    assert trees.check_separator(kernel, g, z).count() == 0


def test_hybrid_reaches_its_fixpoint_without_a_last_task(spark):
    g, o = catalog.toy(spark)
    rows = trees._hybrid(orders.orient(g, o), 3, single=0).collect()
    assert {r["lo"]: r["hi"] for r in rows} == {1: 6, 2: 6, 3: 4, 4: 5, 5: 7, 6: 7}


def test_measures_and_bound(spark):
    for name in ("page_link", "doc_line"):
        g = GRAPHS[name](spark, DATA)
        p = prepare(g)
        for k in (2, 5):
            q = partition_prepared(p, k)
            volume = metrics.edge_volume(q.parts).head()[0]
            assert volume == metrics.volume_by_part(q.parts).agg(F.sum("separators")).head()[0]
            assert volume <= metrics.volume_bound(q.pieces).head()[0]
            assert q.parts.count() == p.edges
            assert metrics.edge_volume(partition_prepared(p, k, cut_strategy="skeleton").parts).head()[0] == volume


def test_tree_beats_hashing_and_sorting(spark):
    from elimpart.operators import baselines

    g = GRAPHS["doc_line"](spark, "/root/testdata/sf0.01")
    p = prepare(g)
    tree = metrics.edge_volume(partition_prepared(p, 4).parts).head()[0]
    assert tree < metrics.edge_volume(baselines.sorted_chunks(p.oriented, p.order, 4)).head()[0] < metrics.edge_volume(baselines.hash_edges(g, 4, 1)).head()[0]


def test_vertex_partitions(spark):
    g = GRAPHS["page_link"](spark, DATA)
    for method in ("multilevel", "knapsack"):
        parts = partition_vertices(g, 3, method=method).parts
        assert parts.count() == parts.select("vid").distinct().count() == orders.endpoints(g).distinct().count()


def test_pack_exact_reports_its_balance(spark):
    t = spark.createDataFrame([(1, 10), (2, 1), (3, 1)], "piece long, weight long")
    parts, b = cut.pack_exact(t, 2, 0.0)
    assert parts.count() == 3 and b == pytest.approx(10 / 6 - 1)


def test_orders_are_total(spark):
    g = GRAPHS["page_link"](spark, DATA)
    every = orders.endpoints(g).distinct()
    for name, make in orders.ORDERS.items():
        if name != "sequential_betweenness":
            orders.assert_total(make(g), every)
    orders.assert_total(orders.order_from_partition(g, catalog._mod(g)), every)
    with pytest.raises(ValueError):
        orders.assert_total(spark.createDataFrame([(1, 1), (1, 2)], "vid long, measure long"))


def test_sequential_betweenness_takes_a_path_apart_in_the_middle(spark):
    o = {r["vid"]: r["measure"] for r in orders.sequential_betweenness_order(graph_of(spark, [(k, k + 1) for k in range(6)])).collect()}
    assert max(o, key=o.get) == 3


def test_files_round_trip(spark, tmp_path):
    g = graph_of(spark, [(1, 2), (2, (1 << 48) - 1)])
    written = files.write_packed_edges(g, f"file://{tmp_path}/packed")
    assert sorted(map(tuple, files.read_packed_edges(spark, [r["path"] for r in written.filter("edges > 0").collect()]).collect())) == [(1, 2), (2, (1 << 48) - 1)]
    with pytest.raises(ValueError):
        files.pack(np.array([1]), np.array([1 << 48]))
    (tmp_path / "e.txt").write_text("# a comment\n1 2\n2 1\n3\t4\n")
    assert sorted(map(tuple, files.read_edges(spark, str(tmp_path / "e.txt"), "text").collect())) == [(1, 2), (3, 4)]
    (tmp_path / "e.csv").write_text("src,dst\n5,6\n")
    assert files.read_edges(spark, str(tmp_path / "e.csv"), "csv").count() == 1
    files.write_parts(g.withColumn("part", F.lit(1)), str(tmp_path / "parts"))
    assert spark.read.parquet(str(tmp_path / "parts")).filter("part = 1").count() == 2
    t = prepare(g).annotated
    files.write_tree(t, str(tmp_path / "tree"))
    assert files.read_tree(spark, str(tmp_path / "tree")).count() == 3


def test_sql_functions(spark):
    from elimpart.functions.sqlapi import register

    register(spark)
    graph_of(spark, catalog.TOY).createOrReplaceTempView("toy_edges")
    rows = spark.sql("SELECT * FROM partition_edges(TABLE(toy_edges) WITH SINGLE PARTITION, 2)").collect()
    assert len(rows) == 8 and {r["part"] for r in rows} <= {0, 1}


def test_streams(spark):
    from elimpart.operators.order import degree_order
    from elimpart.sources.tables import edges_user_prop
    from elimpart.streaming import edges as st

    live = lambda: st.read_event_edges_stream(spark, DATA)
    batch = st.event_edges(spark.read.parquet(f"{DATA}/events.parquet"))
    o = degree_order(edges_user_prop(spark, DATA))
    from elimpart.storage import shared_folder

    place = shared_folder(spark)
    q, state = st.stream_tree(live(), o, place)
    q.awaitTermination()
    again, after = st.stream_tree(live(), o, place)  # restarted: nothing new, the tree is still there
    again.awaitTermination()
    assert metrics.split_invariance(state["tree"], after["tree"]).head()[0] == 0 and after["tree"].filter("parent is not null").count() > 0
    assert metrics.split_invariance(state["tree"], trees.elimination_tree(edges_user_prop(spark, DATA), o)).head()[0] == 0
    assert sum(r["edges"] for r in st.drain(st.windowed_edges(live()), "complete")) == batch.count()
    assert {r["vid"]: r["degree"] for r in st.drain(st.stream_degrees(live()), "complete")} == {r["vid"]: r["degree"] for r in st.stream_degrees(batch).collect()}
    assert len(st.drain(st.dedup_edges(st.with_edge_watermark(live(), "100 days")))) == batch.select("src", "dst").distinct().count()
    placed = st.drain(st.stream_greedy(live(), 3, 2))
    assert len(placed) == batch.count() and {r["part"] for r in placed} <= {0, 1, 2}
    pairs = st.drain(st.interval_pairs(st.with_edge_watermark(live()), "click", "purchase"))
    assert len(pairs) == st.interval_pairs(batch, "click", "purchase").count()
    assert len(st.drain(st.keyed_edges(live(), o))) == batch.count()


def test_late_rows_go_to_their_own_sink(spark, tmp_path):
    from pathlib import Path

    from elimpart.streaming.edges import split_late

    rows = [("2024-01-02 00:00:00", 1), ("2024-01-01 12:00:00", 2)], [("2024-01-01 00:00:00", 3), ("2024-01-02 01:00:00", 4)]
    for k, part in enumerate(rows):
        spark.createDataFrame(part, "t string, id long").select(F.to_timestamp("t").alias("ts"), "id").coalesce(1).write.parquet(str(tmp_path / "raw" / str(k)))
        source = next((tmp_path / "raw" / str(k)).glob("part-*.parquet"))
        (tmp_path / "in").mkdir(exist_ok=True)
        Path(source).rename(tmp_path / "in" / f"{k}.parquet")
    good, late = [], []
    live = spark.readStream.schema("ts timestamp, id long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    split_late(live, "1 hour", lambda d: good.extend(r["id"] for r in d.collect()), lambda d: late.extend(r["id"] for r in d.collect())).awaitTermination()
    assert sorted(good + late) == [1, 2, 3, 4] and (late == [3] or late == [2])


@pytest.mark.parametrize("block", [2000, 90])
def test_knn_graph_equals_brute_force(spark, block):
    from elimpart.sources.tables import edges_embedding_knn

    at = "/root/testdata/sf0.01"
    rows = spark.read.parquet(f"{at}/embeddings.parquet").orderBy("vec_id").collect()
    ids = np.array([r["vec_id"] for r in rows])
    e = np.array([r["embedding"] for r in rows], float)
    e /= np.linalg.norm(e, axis=1)[:, None]
    s = np.round(e @ e.T, 6)
    np.fill_diagonal(s, -np.inf)
    want = {tuple(sorted((int(ids[i]), int(ids[j])))) for i in range(len(ids)) for j in np.argsort(-s[i], kind="stable")[:3]}
    assert {(r["src"], r["dst"]) for r in edges_embedding_knn(spark, at, block=block).collect()} == want


def test_core_numbers(spark):
    cores = lambda rows, **o: {r["vid"]: r["measure"] >> 32 for r in orders.kcore_order(graph_of(spark, rows), **o).collect()}
    path = [(i, i + 1) for i in range(1000)]
    assert set(cores(path).values()) == {1} and len(cores(path)) == 1001
    star = [(0, i) for i in range(1, 9)]
    clique = [(i, j) for i in range(20, 26) for j in range(i + 1, 26)]
    tail = [(25, 30), (30, 31), (31, 32), (30, 32)]
    want = dict.fromkeys(range(9), 1) | dict.fromkeys(range(20, 26), 5) | dict.fromkeys((30, 31, 32), 2)
    assert cores(star + clique + tail) == want
    assert cores(star + clique + tail, kernel_edges=0) == want
    assert cores(path[:50], kernel_edges=10) == dict.fromkeys(range(51), 1)


@pytest.mark.parametrize("name", ["page_link", "doc_line", "user_prop", "part_supp", "cust_part"])
def test_partitions_keep_their_balance(spark, name):
    p = prepare(GRAPHS[name](spark, "/root/testdata/sf0.01"))
    for k in (2, 5, 10, 30):
        assert metrics.balance(partition_prepared(p, k).parts, k).head()[0] <= 0.03


@pytest.mark.parametrize("strategy", ["kernel", "doubling"])
def test_far_ids_do_not_lose_bits(spark, strategy):
    far = (1 << 62) + 1
    g, o = catalog.toy(spark)
    g, o = g.select((F.col("src") + far).alias("src"), (F.col("dst") + far).alias("dst")), o.select((F.col("vid") + far).alias("vid"), "measure")
    t = trees.elimination_tree(g, o)
    a = {r["vid"] - far: (r["parent"] and r["parent"] - far, r["supr"], r["subt"], r["root"] - far) for r in trees.annotate(t, strategy=strategy).collect()}
    assert a == {1: (6, 3, 1, 7), 2: (6, 3, 1, 7), 3: (4, 4, 1, 7), 4: (5, 3, 2, 7), 5: (7, 2, 3, 7), 6: (7, 2, 3, 7), 7: (None, 1, 7, 7)}


def test_no_forest_is_an_error(spark):
    from elimpart.functions import kernels

    for kernel in (kernels.root_paths, kernels.roots, lambda p: kernels.preorder(p, np.ones(2, np.int64)), lambda p: kernels.cut_forest(p, np.ones(2, np.int64), 1)):
        with pytest.raises(ValueError):
            kernel(np.array([1, 0]))
    loose = spark.createDataFrame([(1, 1, 2), (2, 2, 9)], "vid long, measure long, parent long")
    with pytest.raises(Exception, match="no vertex of the tree"):
        trees.annotate(loose).collect()


def test_blocks_of_a_merge_lie_in_partitions_of_their_own(spark):
    splits = spark.createDataFrame([(s, s, s, s + 100, s + 100) for s in range(64)], trees.EDGES)
    block = F.floor(F.col("split") / 8).cast("int")
    counts = splits.repartitionById(8, block).select(F.spark_partition_id().alias("p"), block.alias("b")).distinct().collect()
    assert sorted((r["p"], r["b"]) for r in counts) == [(i, i) for i in range(8)]
    assert trees.merge_trees(splits, 64).count() == 64


@pytest.mark.parametrize("most", [1, 7, 10_000])
def test_working_sets_in_a_task_give_the_same_tree(spark, most):
    g = GRAPHS["page_link"](spark, DATA)
    o = orders.degree_order(g)
    assert parents(trees.elimination_tree(g, o, w=2, max_edges_per_task=most)) == parents(trees.elimination_tree(g, o, strategy="rewrite"))


def test_strategies_for_graphs_beyond_a_task(spark):
    g = GRAPHS["doc_line"](spark, DATA)
    o = orders.degree_order(g)
    e = orders.orient(g, o)
    small, big = (trees.annotate(trees.elimination_tree(g, o, oriented=e, single=n), e, single=n) for n in (10**9, 5))
    assert {tuple(r) for r in small.select("vid", "parent", "supr", "subt", "subtree_weight", "root").collect()} == {tuple(r) for r in big.select("vid", "parent", "supr", "subt", "subtree_weight", "root").collect()}
    assert {r["pre"] for r in big.collect()} == set(range(small.count()))


def test_many_pieces_are_packed_in_groups(spark):
    t = spark.range(5000).select(F.col("id").alias("piece"), (F.col("id") % 7 + 1).alias("weight")).unionByName(spark.createDataFrame([(9000, 4000), (9001, 3000)], "piece long, weight long"))
    packed = cut.pack(t, 5, 0.03, most=100).join(t, "piece")
    load = {r["part"]: r["n"] for r in packed.groupBy("part").agg(F.sum("weight").alias("n")).collect()}
    assert packed.count() == 5002 and len(load) == 5 and max(load.values()) <= 1.03 * sum(load.values()) / 5


@pytest.mark.parametrize("mode", ["higher", "vertex"])
def test_objectives_equal_search(spark, mode):
    """On small trees the exact cut costs what trying every set of cuts finds, and its volume keeps under the cost."""
    from itertools import product

    from elimpart.functions import kernels

    r = np.random.default_rng(7)
    for n in (5, 8, 11):
        parent = np.array([int(r.integers(i + 1, min(n, i + 4))) if i + 1 < n else -1 for i in range(n)])
        subt, supr = kernels.subtree_sums(parent, np.ones(n, np.int64)), kernels.root_paths(parent)
        weight = r.integers(0, 4, n) if mode == "higher" else np.ones(n, np.int64)
        cost, limit = cut.OBJECTIVES[mode](supr, subt), max(4, int(weight.sum() // 2))
        total, top = kernels.tree_knapsack(parent, cost, limit, weight)
        best = np.inf
        for cuts in product((False, True), repeat=n - 1):
            at = np.arange(n)
            for v in range(n - 2, -1, -1):
                at[v] = v if cuts[v] else at[parent[v]]
            if np.bincount(at, weights=weight, minlength=n).max() <= limit:
                best = min(best, sum(cost[v] for v in range(n - 1) if cuts[v]))
        assert total == best and np.bincount(top, weights=weight, minlength=n).max() <= limit


def test_a_cluster_without_a_shared_folder_is_an_error():
    from types import SimpleNamespace

    from elimpart.storage import shared_folder

    none = SimpleNamespace(get=lambda *a: None)
    session = lambda master: SimpleNamespace(conf=none, sparkContext=SimpleNamespace(getConf=lambda: none, master=master))
    for master in ("yarn", "spark://h:7077", "k8s://h", "local-cluster[2,1,1024]"):
        with pytest.raises(RuntimeError):
            shared_folder(session(master))
    assert shared_folder(session("local[2]")) and shared_folder(session("local"))


def test_better_orders_make_better_trees(spark):
    """What the sequential betweenness order is for: shallower trees, and a faster falling attack curve, than by degree."""
    g = GRAPHS["page_link"](spark, "/root/testdata/sf0.01")
    depth, area = {}, {}
    for o in ("degree", "sequential_betweenness", "random"):
        a = prepare(g, o).annotated
        depth[o], area[o] = trees.tree_depth(a).head()[0], trees.attack_curve(a).agg(F.avg("largest")).head()[0]
    assert depth["sequential_betweenness"] < depth["degree"] < depth["random"] and area["sequential_betweenness"] < area["degree"] < area["random"]


def test_levels_by_joins(spark, monkeypatch):
    from elimpart.operators import baselines

    g = GRAPHS["doc_line"](spark, "/root/testdata/sf0.01")
    monkeypatch.setattr(baselines, "CORE", 150)
    parts = baselines.multilevel(g, 4, strategy="spread")
    n = orders.endpoints(g).distinct().count()
    assert parts.count() == parts.select("vid").distinct().count() == n
    assert metrics.balance(parts, 4).head()[0] <= 0.2
    spread, one = (metrics.edge_cut(g, p).head()[0] for p in (parts, baselines.multilevel(g, 4)))
    mod = metrics.edge_cut(g, parts.select("vid", F.pmod("vid", F.lit(4)).cast("int").alias("part"))).head()[0]
    assert spread <= max(3 * one, 0.3 * mod)
