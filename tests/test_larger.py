"""What larger tables showed: results that the driver need not hold, whole jobs beyond former limits, the same rows from faster kernels."""

import pytest
from elimpart import catalog

DATA = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["stream_dedup", "stream_keyed"])
def test_rows_of_a_stream_lie_in_files(spark, name):
    df = catalog.queries()[name](spark, DATA)
    assert df.inputFiles() and df.count() > 0


@pytest.mark.parametrize("within", ["1 hour", "7 minutes", "3 days", "1 month"])
def test_pairs_within_a_time_do_not_compare_all_of_a_source(spark, within):
    """All events of one source: the pairs by brute force, and a plan that joins by more than the source."""
    from datetime import datetime, timedelta

    from elimpart.streaming.edges import interval_pairs

    at = [datetime(1969, 12, 30) + timedelta(minutes=37 * i) for i in range(120)]
    rows = [(at[i], i, "click" if i % 3 else "purchase", 1, 2) for i in range(120)]
    pairs = interval_pairs(spark.createDataFrame(rows, "ts timestamp, event_id long, event_type string, src long, dst long"), "click", "purchase", within)
    most = {"1 hour": 60, "7 minutes": 7, "3 days": 4320, "1 month": 31 * 1440}[within]
    assert sorted(map(tuple, pairs.collect())) == sorted((a, b) for a in range(120) if a % 3 for b in range(0, 120, 3) if 0 <= 37 * (b - a) <= most)
    keys = next(x for x in pairs._jdf.queryExecution().executedPlan().toString().splitlines() if "Join" in x)
    assert "a_span" in keys


@pytest.mark.parametrize("name", ["order_min_degree_toy", "run_records", "toy7_tree", "toy7_attack"])
def test_jobs_follow_their_table(spark, tmp_path, name):
    """The rows equal SQL over a table that has changed."""
    import shutil

    import duckdb

    for f in ("pages", "events", "lineitem"):
        shutil.copyfile(f"{DATA}/{f}.parquet", tmp_path / f"{f}.parquet")
    duckdb.sql(f"COPY (SELECT * FROM '{DATA}/pages.parquet' WHERE page_id % 3 > 0) TO '{tmp_path}/pages.parquet'")
    duckdb.sql(f"COPY (SELECT * FROM '{DATA}/events.parquet' WHERE event_id % 3 > 0) TO '{tmp_path}/events.parquet'")
    assert not set(catalog.queries()[name](spark, DATA).collect()) == set(catalog.queries()[name](spark, str(tmp_path)).collect())
    con = duckdb.connect()
    for f in ("pages", "events", "lineitem"):
        con.execute(f"CREATE VIEW {f} AS SELECT * FROM '{tmp_path}/{f}.parquet'")
    df = catalog.queries()[name](spark, str(tmp_path))
    got = con.execute(catalog.oracle_sql()[name])
    names = [c[0] for c in got.description]
    assert sorted(map(str, (tuple(r[n] for n in names) for r in df.collect()))) == sorted(map(str, got.fetchall()))
    assert df.count() > 0


def test_min_degree_of_a_star_with_a_tail(spark):
    """Leaves before the hub, whatever the ids."""
    from elimpart.operators import order

    o = order.min_degree_order(spark.createDataFrame([(1, 2), (1, 3), (1, 4), (1, 5), (5, 6)], "src long, dst long"))
    assert {r["vid"]: r["measure"] for r in o.collect()} == {2: 0, 3: 1, 4: 2, 1: 3, 5: 4, 6: 5}


def test_tree_and_attack_curve_of_the_hand_fixture(spark):
    from elimpart.operators import order, tree

    g, o = catalog.toy(spark)
    t = tree.elimination_tree(g, o, w=2)
    assert {r["vid"]: r["parent"] for r in t.collect()} == {1: 6, 2: 6, 3: 4, 4: 5, 5: 7, 6: 7, 7: None}
    curve = tree.attack_curve(tree.annotate(t, order.orient(g, o)))
    assert [r["largest"] for r in curve.orderBy("kept").collect()] == [1, 1, 1, 2, 3, 3, 7]


@pytest.mark.parametrize("name", ["volume_by_k_page_link", "w11_volume_by_stream"])
def test_as_many_grains_as_sql(spark, tmp_path, name):
    """Links that need finer pieces than SQL tries, or swaps: the rows are SQL's."""
    import duckdb

    hosts = ", ".join(f"({h}, 'http://h{h}.x/', '" + "".join(f'<a href="/u{(h * h + 7 * j * (h % 5 + 1)) % 61}">' for j in range(3 + h % 9 * 2)) + "')" for h in range(40))
    duckdb.sql(f"COPY (SELECT * FROM (VALUES {hosts}) AS x(page_id, url, html)) TO '{tmp_path}/pages.parquet'")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW pages AS SELECT * FROM '{tmp_path}/pages.parquet'")
    df = catalog.queries()[name](spark, str(tmp_path))
    got = con.execute(catalog.oracle_sql()[name])
    names = [c[0] for c in got.description]
    rows = [tuple(round(v, 6) if isinstance(v, float) else v for v in r) for r in got.fetchall()]
    assert sorted(tuple(r[n] for n in names) for r in df.collect()) == sorted(rows)
    assert any(isinstance(v, float) and v > 0.03 for r in rows for v in r)


def test_levels_of_many_stars_take_no_square_of_time():
    """Hubs match one leaf a round, so the core stays as large as the graph."""
    import time

    import numpy as np
    from elimpart.functions import baselines

    hubs, leaves = 300, 60_000
    u, v = np.arange(leaves) % hubs, hubs + np.arange(leaves)
    at = time.process_time()
    part = baselines.multilevel(u, v, hubs + leaves, 4)
    assert time.process_time() - at < 15 and np.bincount(part).max() <= 1.03 * len(part) / 4


@pytest.mark.parametrize("k", [2, 7, 30])
def test_one_pass_kernels_equal_full_scores(k):
    """The parts that the scores of all k parts give, and the lightest part among equals."""
    import numpy as np
    from elimpart.functions import baselines
    from elimpart.functions.kernels import adjacency

    rng = np.random.default_rng(k)
    e = np.unique(np.sort(rng.integers(0, 80, (400, 2)), axis=1), axis=0)
    e = e[e[:, 0] < e[:, 1]]
    u, v, n, m = e[:, 0], e[:, 1], 80, len(e)
    here, load, want = np.zeros((n, k), bool), np.zeros(k), []
    for x, y in e.tolist():
        score = here[x].astype(float) + here[y] - np.sqrt(k) * 2 / m**0.5 * 1.5 * (load / max(1, m / k)) ** 0.5
        score[load + 1 > max(1.0, np.ceil(1.03 * m / k))] = -np.inf
        p = min(np.flatnonzero(score == score.max()), key=lambda j: (load[j], j))
        want.append(p)
        load[p] += 1
        here[x, p] = here[y, p] = True
    assert baselines.stream_edges(u, v, n, k).tolist() == want
    offsets, near = adjacency(u, v, n)
    for objective in ("cut", "volume"):
        part, load, touches = np.full(n, -1), np.zeros(k), np.zeros((n, k), bool)
        alpha, cap = (np.sqrt(k) * m / n**1.5, 1.1 * n / k) if objective == "cut" else (np.sqrt(k) * n / m**1.5, 1.1 * 2 * m / k)
        for x in range(n):
            around = near[offsets[x] : offsets[x + 1]]
            seen = part[around][part[around] >= 0]
            fresh = (~touches[around]).sum(0) + len(set(seen.tolist())) - np.isin(np.arange(k), seen)
            w = 1 if objective == "cut" else len(around)
            score = (np.bincount(seen, minlength=k) if objective == "cut" else -fresh.astype(float)) - alpha * 1.5 * load**0.5
            score = np.where(load + w > cap, -np.inf, score)
            p = part[x] = min(np.flatnonzero(score == score.max()), key=lambda j: (load[j], j))
            load[p] += w
            touches[around, p] = touches[x, p] = True
        assert baselines.stream_vertices(offsets, near, k, np.arange(n), objective=objective).tolist() == part.tolist()


def test_betweenness_beyond_the_former_limit(spark, monkeypatch):
    """Rounds spread over tasks give the order that the driver gives; graphs over 5000 vertices are no error if they are allowed."""
    from elimpart.operators import order
    from elimpart.sources.tables import graph
    from elimpart.storage import keep

    g = keep(graph(spark, DATA, "doc_line"))
    rows = lambda o: {r["vid"]: r["measure"] for r in o.collect()}
    alone = rows(order.sequential_betweenness_order(g, 40, 10_000))
    monkeypatch.setattr(order, "ROUND", 100)
    assert rows(order.sequential_betweenness_order(g, 40, 10_000)) == alone
    pairs = spark.range(2600).selectExpr("2 * id AS src", "2 * id + 1 AS dst")
    assert set(rows(order.betweenness_order(pairs, 6000)).values()) == {0}


def test_early_vertices_go_all_at_once(monkeypatch):
    """The same forest as by the construction with fill and the same sums as by walks, and the loops see only what is left."""
    import numpy as np
    from elimpart.functions import kernels

    seen, loop = [], kernels._eliminate
    monkeypatch.setattr(kernels, "_eliminate", lambda lo, hi, n: seen.append(n) or loop(lo, hi, n))
    rng = np.random.default_rng(11)
    for n, hubs, m in ((2, 1, 1), (30, 3, 60), (50, 50, 120), (300, 20, 900), (12, 1, 11)):
        a, b = rng.integers(0, n, m), n - 1 - rng.integers(0, hubs, m)
        lo, hi = np.minimum(a, b)[a != b], np.maximum(a, b)[a != b]
        seen.clear()
        parent = kernels.eliminate(lo, hi, n)
        assert parent.tolist() == kernels.elimination_game(lo, hi, n)[0].tolist()
        assert max(seen, default=0) <= (n if hubs == n else 2 * hubs)
        paths = [[x] for x in range(n)]
        for path in paths:
            while parent[path[-1]] >= 0:
                path.append(int(parent[path[-1]]))
        value = rng.integers(0, 9, n)
        below = [[y for y in range(n) if x in paths[y]] for x in range(n)]
        assert kernels.root_paths(parent).tolist() == [len(p) for p in paths] and kernels.roots(parent).tolist() == [p[-1] for p in paths]
        assert kernels.subtree_sums(parent, value).tolist() == [int(value[y].sum()) for y in below]
        walk, pre = [], kernels.preorder(parent, kernels.subtree_sums(parent, np.ones(n, np.int64)))
        for r in [x for x in range(n) if parent[x] < 0]:
            stack = [r]
            while stack:
                x = stack.pop()
                walk.append(pre[x] - pre[r])
                assert pre[x] == pre[r] + len(walk) - 1
                stack += [y for y in range(n - 1, -1, -1) if parent[y] == x]
            walk.clear()


def test_runtime_vs_k_leaves_the_edges_where_they_lie(spark, monkeypatch):
    """The baselines know the number of vertices, as in w8_bipartition, and what a run stored goes when it is timed."""
    from elimpart.plans import workloads

    known, gone, translate, forget = [], [], workloads.cut.vertex_to_edge_parts, workloads.forget
    monkeypatch.setattr(workloads.cut, "vertex_to_edge_parts", lambda *a, vertices=None, **b: known.append(vertices) or translate(*a, vertices=vertices, **b))
    monkeypatch.setattr(workloads, "forget", lambda *frames: gone.append(len(frames)) or forget(*frames))
    rows = workloads.runtime_vs_k(spark, DATA, names=("page_link",), ks=(2, 3), algos=("vertex_stream", "multilevel_cut")).collect()
    assert len(known) == 4 and all(known) and len(gone) == 7
    assert [(r["algo"], r["k"]) for r in rows] == [("tree", 0), *((a, k) for k in (2, 3) for a in ("tree", "vertex_stream", "multilevel_cut"))]


def test_edges_of_vertices_are_counted_once_for_all_splits(spark, monkeypatch):
    """The annotation of every run takes the stored counts, and their seconds stand in it."""
    from elimpart.plans import workloads

    made, count = [], workloads.trees.counted
    monkeypatch.setattr(workloads.trees, "counted", lambda *a: made.append(a) or count(*a))
    workloads.phase_breakdown(spark, DATA, names=("page_link",), workers=(1, 3))
    assert len(made) == 1


@pytest.mark.parametrize("copies", [False, True])
def test_betweenness_by_blocks_equals_all_searches(spark, copies):
    """Blocks, what hangs on them and classes of equal neighbours give the sums of a search from every vertex, also spread over tasks."""
    import numpy as np
    from elimpart.functions import centrality, kernels
    from elimpart.operators import order

    rng = np.random.default_rng(9)
    for n in (3, 8, 20, 60):
        e = rng.integers(0, n, (n + n // 4, 2))
        if copies:  # documents that hold the same lines
            lines = rng.integers(0, 2, (4, n))
            e = np.array([(i, n + j) for j in range(n) for i in np.flatnonzero(lines[j % 4])])
        e = np.unique(np.sort(e, axis=1), axis=0)
        e = e[e[:, 0] < e[:, 1]]
        size = int(e.max()) + 1
        near, want = order._neighbours(e[:, 0], e[:, 1], size), kernels.betweenness(*kernels.adjacency(e[:, 0], e[:, 1], size), range(size))
        for x in range(size):
            for many, run in ((1 << 62, None), (1, order._spread_searches(spark))):
                got = centrality.betweenness(near, x, run, many)
                assert np.allclose([want[y] for y in got], list(got.values()))


@pytest.mark.parametrize("batch", [1, 7])
def test_sequential_betweenness_equals_the_plain_attack(spark, batch):
    """The vertices of highest betweenness go, all is computed anew, and so on."""
    import numpy as np
    from elimpart.functions import kernels
    from elimpart.operators import order

    rng = np.random.default_rng(4)
    e = np.unique(np.sort(rng.integers(0, 70, (90, 2)), axis=1), axis=0)
    e = e[e[:, 0] < e[:, 1]]
    ids, at = np.unique(e, return_inverse=True)
    at, n = at.reshape(-1, 2), len(ids)
    got = {r["vid"]: r["measure"] for r in order.sequential_betweenness_order(spark.createDataFrame([tuple(x) for x in e.tolist()], "src long, dst long"), batch).collect()}
    alive, gone, want = np.ones(n, bool), 0, {}
    while gone < n:
        left = at[alive[at].all(1)]
        degree = np.bincount(left.ravel(), minlength=n)
        score = np.round(kernels.betweenness(*kernels.adjacency(left[:, 0], left[:, 1], n), range(n)), 6)
        pick = sorted(np.flatnonzero(degree if len(left) else alive).tolist(), key=lambda x: (-score[x], -degree[x], -x))[: batch if len(left) else n]
        for x in pick:
            want[int(ids[x])], gone, alive[x] = n - gone, gone + 1, False
    assert got == want


def test_better_orders_take_one_vertex_a_step_whatever_the_size(spark, monkeypatch):
    """No switch by size: a graph of over 500 vertices is attacked one vertex at a time too."""
    from elimpart.plans import workloads

    steps, attack = [], workloads.orders.sequential_betweenness_order
    monkeypatch.setattr(workloads.orders, "sequential_betweenness_order", lambda g, batch=1, limit=5000: steps.append((batch, limit)) or attack(g, batch, limit))
    rows = workloads.better_orders(spark, "/root/testdata/sf0.01", names=("doc_line",), ks=(2,)).collect()
    assert len(steps) == 1 and steps[0][0] == 1 and steps[0][1] > 500
    assert [(r["algo"], r["phase"]) for r in rows] == [(o, p) for o in ("degree", "betweenness", "approx_betweenness", "kcore", "random", "sequential_betweenness") for p in ("depth", "attack_area", "volume")] + [("multilevel", "volume")]


@pytest.mark.parametrize("folder", [False, True])
def test_streamed_events_may_be_a_folder_of_files(spark, tmp_path, folder):
    """Tables of more than one file are folders; none of their rows may be missed."""
    import duckdb
    from elimpart.streaming.edges import read_event_edges_stream, stored

    at = tmp_path / "events.parquet"
    if folder:
        at.mkdir()
        for i in range(3):
            duckdb.sql(f"COPY (SELECT * FROM '{DATA}/events.parquet' WHERE event_id % 3 = {i}) TO '{at}/part-{i}.parquet'")
    else:
        duckdb.sql(f"COPY (SELECT * FROM '{DATA}/events.parquet') TO '{at}'")
    rows = stored(read_event_edges_stream(spark, str(tmp_path)).select("event_id")).collect()
    assert sorted(r[0] for r in rows) == sorted(r[0] for r in stored(read_event_edges_stream(spark, DATA).select("event_id")).collect()) and rows


def test_free_places_are_found_in_order():
    """The k-th free place over several levels of counts, against a plain list."""
    import numpy as np
    from elimpart.functions.baselines import _Free

    rng = np.random.default_rng(5)
    for n in (1, 63, 64, 65, 5000, (1 << 18) + 70):
        free, left = _Free(n), list(range(n))
        for x in rng.permutation(n)[: min(n - 1, 700)].tolist():
            free.take(x)
            left.remove(x)
            assert free.n == len(left)
        for k in {0, len(left) - 1, *rng.integers(0, len(left), 50).tolist()}:
            assert free.nth(k) == left[k]


def test_refining_looks_at_the_border_only(monkeypatch):
    """One table of ties a pass, of the vertices with a neighbour elsewhere: two long paths joined by an edge have few."""
    import numpy as np
    from elimpart.functions import baselines

    n = 20_000
    u = np.arange(n - 1)
    part = (np.arange(n) >= n // 2).astype(np.int64)
    part[[10, n - 10]] = 1 - part[[10, n - 10]]
    sizes, zeros = [], np.zeros
    monkeypatch.setattr(baselines.np, "zeros", lambda shape, *a: sizes.append(int(np.prod(shape))) or zeros(shape, *a))
    for objective in ("cut", "volume"):
        out = baselines._refine(u, u + 1, np.ones(n - 1, np.int64), np.ones(n, np.int64), part, 2, 0.6 * n, objective, 6)
        assert (out == (np.arange(n) >= n // 2)).all()
    assert sizes and max(sizes) < 100


def test_objectives_share_one_tree(spark, monkeypatch):
    """The three objectives of a graph go on from one preparation."""
    from elimpart.plans import partition, workloads

    made, prepare = [], partition.prepare
    for module in (partition, workloads):
        monkeypatch.setattr(module, "prepare", lambda *a, **b: made.append(a) or prepare(*a, **b))
    rows = workloads.objectives(spark, DATA, names=("page_link",), k=3).collect()
    assert len(made) == 1
    assert [(r["algo"], r["phase"]) for r in rows] == [(m, p) for m in ("lower", "higher", "vertex") for p in ("volume", "bound", "imbalance")]
    assert all(r["imbalance"] <= 0.03 for r in [{"imbalance": r["value"]} for r in rows if r["phase"] == "imbalance" and r["algo"] == "lower"])


def test_phases_before_the_split_run_once(spark, monkeypatch):
    """The graph is oriented once however many splits and fan-ins follow, mapped once a number of splits, and every run has all its rows."""
    from collections import Counter

    from elimpart.plans import workloads

    calls = Counter()
    for module, name in ((workloads.orders, "orient"), (workloads.trees, "map_trees"), (workloads.trees, "merge_trees"), (workloads.cut, "cut_and_pack")):
        f = getattr(module, name)
        monkeypatch.setattr(module, name, lambda *a, f=f, name=name, **b: calls.update([name]) or f(*a, **b))
    rows = workloads.phase_breakdown(spark, DATA, names=("page_link",), workers=(1, 3), fan_ins=(2, 4)).collect()
    assert calls == {"orient": 1, "map_trees": 2, "merge_trees": 4, "cut_and_pack": 4}
    per = Counter((r["algo"], r["w"]) for r in rows)
    assert per == {(f"tree/{f}", w): 7 for f in (2, 4) for w in (1, 3)} | {("tree", 1): 1, ("tree", 3): 1}


@pytest.mark.parametrize("name", ["w9_volume_vs_k", "w6_runtime_vs_k"])
def test_degrees_are_counted_once_for_all_parts(spark, monkeypatch, name):
    """The baselines of every number of parts take the degrees of the preparation."""
    from elimpart.plans import workloads

    made, count = [], workloads.orders.degree_order
    monkeypatch.setattr(workloads.orders, "degree_order", lambda *a, **b: made.append(a) or count(*a, **b))
    if name.startswith("w9"):
        rows = workloads.volume_vs_k(spark, DATA, name="page_link", ks=(2, 3), algos=("vertex_stream",)).count()
    else:
        rows = workloads.runtime_vs_k(spark, DATA, names=("page_link",), ks=(2, 3), algos=("vertex_stream",)).count()
    assert len(made) == 1 and rows in (8, 5)


def test_pairs_of_an_order_need_no_join(spark, tmp_path):
    """Keys of one order pair up once, nulls and repeats do not count, and the lines do not meet themselves in a join."""
    from elimpart.sources.tables import edges_copurchase

    rows = [(1, 5), (1, 3), (1, 5), (1, 9), (2, 3), (2, 5), (3, 7), (None, 1), (None, 2), (4, None), (4, 8), (4, 6)]
    spark.createDataFrame(rows, "l_orderkey long, l_partkey long").write.parquet(str(tmp_path / "lineitem.parquet"))
    edges = edges_copurchase(spark, str(tmp_path))
    assert sorted(map(tuple, edges.collect())) == [(24, 40), (24, 72), (40, 72), (48, 64)]
    assert "Join" not in edges._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("order", ["natural", "random", "degree", "reverse_degree"])
@pytest.mark.parametrize("far", [1, 1 << 40])
def test_streams_into_several_parts_read_the_graph_once(spark, order, far):
    """The same parts as a stream for each number of parts by full scores, whatever the blocks, for dense and for far ids."""
    import numpy as np
    from elimpart.functions import baselines as kernels
    from elimpart.operators import baselines

    rng = np.random.default_rng(5)
    e = np.unique(np.sort(rng.integers(0, 300, (1500, 2)), axis=1), axis=0)
    e = e[e[:, 0] < e[:, 1]] * far
    ids, at = np.unique(e, return_inverse=True)
    at = at.reshape(-1, 2)
    n, m, ks = len(ids), len(e), (2, 5, 30)
    g = spark.createDataFrame([tuple(x) for x in e.tolist()], "src long, dst long")
    got = {}
    for r in baselines.stream_vertices_many(g, ks, order).collect():
        got[r["k"], r["vid"]] = r["part"]
    sequence = baselines._sequence(ids, np.bincount(at.ravel(), minlength=n), order, 1)
    turn = np.argsort(sequence)
    places = turn[at]
    codes = np.sort(places.max(1) << 32 | places.min(1))
    for k in ks:
        part, load = np.full(n, -1), np.zeros(k)
        for x in sequence.tolist():
            near = np.concatenate([at[at[:, 0] == x, 1], at[at[:, 1] == x, 0]])
            score = np.bincount(part[near][part[near] >= 0], minlength=k) - np.sqrt(k) * m / n**1.5 * 1.5 * load**0.5
            score = np.where(load + 1 > 1.1 * n / k, -np.inf, score)
            part[x] = min(np.flatnonzero(score == score.max()), key=lambda j: (load[j], j))
            load[part[x]] += 1
        assert [got[k, i] for i in ids.tolist()] == part.tolist()
        assert kernels.stream_cut(codes, n, (k,), block=7, most=3)[0][0].tolist() == part[sequence].tolist()


def test_ingest_share_streams_once(spark, monkeypatch):
    """All numbers of parts from one reading of the graph, and the seconds of that reading apart from theirs."""
    from elimpart.operators import baselines
    from elimpart.plans import workloads

    many, calls = baselines.stream_vertices_many, []
    monkeypatch.setattr(baselines, "stream_vertices_many", lambda *a, **o: calls.append(a) or many(*a, **o))
    rows = [tuple(r)[1:5] for r in workloads.ingest_share(spark, DATA, ks=(2, 5)).collect()]
    assert len(calls) == 1 and calls[0][1] == (2, 5)
    assert sorted(rows) == sorted([("both", 0, 0, "ingest"), ("tree", 0, 0, "prepare"), ("vertex_stream", 0, 0, "prepare")] + [(a, k, 0, "seconds") for a in ("tree", "vertex_stream") for k in (2, 5)])


def test_ranks_by_table_equal_ranks_by_sorting():
    """Dense ids, far ids, and an id with two measures."""
    import numpy as np
    from elimpart.functions.kernels import local_ranks

    rng = np.random.default_rng(2)
    vid = rng.integers(-50, 50, 400)
    for v, m in ((vid, vid % 7), (vid << 50, vid % 7), (vid, rng.integers(0, 3, 400))):
        pairs = sorted(set(zip(m.tolist(), v.tolist(), strict=True)))
        ids, measure, rank = local_ranks(v, m)
        assert list(zip(measure.tolist(), ids.tolist(), strict=True)) == pairs
        assert [pairs[r] for r in rank.tolist()] == list(zip(m.tolist(), v.tolist(), strict=True))


def test_growing_looks_at_one_block_a_step():
    """The vertex most tied to the part, the first of equal ones, against a look at all vertices; weights, ties and several parts."""
    import numpy as np
    from elimpart.functions import baselines

    for seed in range(30):
        rng = np.random.default_rng(seed)
        n, k = int(rng.integers(2, 300)), int(rng.integers(2, 6))
        e = np.unique(np.sort(rng.integers(0, n, (3 * n, 2)), axis=1), axis=0)
        e = e[e[:, 0] < e[:, 1]]
        u, v, ew, vw = e[:, 0], e[:, 1], rng.integers(0, 4, len(e)), rng.integers(1, 5, n)
        tie = np.zeros((n, n), np.int64)
        tie[u, v] = tie[v, u] = ew
        part, left, draw = np.full(n, -1), int(vw.sum()), np.random.default_rng(seed)
        for p in range(k - 1):
            target, load = left / (k - p), 0
            while load < target and (part < 0).any():
                free = np.flatnonzero(part < 0)
                pull = tie[free][:, part == p].sum(1)
                x = free[pull.argmax()] if pull.max() > 0 else free[int(draw.integers(0, len(free)))]
                if load and load + vw[x] > 1.1 * target:
                    break
                part[x] = p
                load += int(vw[x])
                left -= int(vw[x])
        part[part < 0] = k - 1
        assert baselines._grow(*baselines._tied(u, v, ew, n), vw, n, k, np.random.default_rng(seed)).tolist() == part.tolist()


def test_bipartition_counts_degrees_once_a_graph(spark, monkeypatch):
    """Degrees, tables of the vertices and volumes of the three partitions of a graph come from one preparation."""
    from elimpart.operators import order
    from elimpart.plans import workloads

    counted, calls = order.degree_order, []
    monkeypatch.setattr(order, "degree_order", lambda *a, **o: calls.append(a) or counted(*a, **o))
    rows = [tuple(r) for r in workloads.bipartition(spark, DATA, ("page_link", "user_prop")).collect()]
    assert len(calls) == 2
    assert [r[:2] + (r[4],) for r in rows] == [(g, a, m) for g in ("page_link", "user_prop") for a in ("tree", "multilevel_cut", "vertex_stream") for m in ("seconds", "volume", "edges")]
    assert all(len({r[5] for r in rows if r[0] == g and r[4] == "edges"}) == 1 for g in ("page_link", "user_prop"))
