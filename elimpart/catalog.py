"""Queries by name over the given tables, and the SQL that computes the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .catalog_methods import KS, entries
from .operators import baselines, metrics
from .operators import order as orders
from .operators import tree as trees
from .plans import more_oracle, oracle
from .plans.partition import measures, partition_edges, partition_prepared, prepare
from .plans.workloads import WORKLOADS, dataset_table
from .sources.edges import adjacency_rows
from .sources.tables import GRAPHS, graph, load_table
from .storage import keep

Query = Callable[[SparkSession, str], DataFrame]

TREES = ("geo_tree", "page_link", "doc_line", "user_prop", "user_transition", "part_supp")
#: The hand fixture: seven vertices, order by id.
TOY = [(1, 6), (2, 6), (2, 7), (3, 4), (4, 5), (3, 7), (5, 7), (6, 7)]


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures(partition_edges(graph(spark, sf_dir, "part_supp"), 4), 4)


def toy(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    return spark.createDataFrame(TOY, "src long, dst long"), spark.createDataFrame([(v, v) for v in range(1, 8)], "vid long, measure long")


def _g(name: str) -> Query:
    return lambda s, d: graph(s, d, name)


def _tree(name: str, **options) -> Query:
    def run(s, d):
        g = keep(graph(s, d, name))
        return trees.elimination_tree(g, keep(orders.degree_order(g)), **options)
    return run


def _annotated(name: str, then: Callable[[DataFrame], DataFrame], strategy: str = "kernel") -> Query:
    def run(s, d):
        g = keep(graph(s, d, name))
        o = keep(orders.degree_order(g))
        e = keep(orders.orient(g, o))
        return then(keep(trees.annotate(trees.elimination_tree(g, o, oriented=e), e, strategy)))
    return run


def _hashed(name: str, then: Callable[[DataFrame], DataFrame]) -> Query:
    return lambda s, d: then(baselines.hash_edges(graph(s, d, name), 8))


def _mod(g: DataFrame) -> DataFrame:
    return orders.endpoints(g).distinct().select("vid", F.pmod(F.floor(F.col("vid") / 8), F.lit(4)).cast("int").alias("part"))


def _hub(s, d):
    g = keep(graph(s, d, "part_supp"))
    return baselines.hub_split(orders.orient(g, orders.degree_order(g)), 8, 40)


def _chunks(s, d):
    g = keep(graph(s, d, "user_prop"))
    o = keep(orders.degree_order(g))
    return baselines.sorted_chunks(orders.orient(g, o), o, 8)


def _game(s, d):
    g = keep(graph(s, d, "page_link"))
    return trees.elimination_game(g, keep(orders.degree_order(g)))[0]


def _incremental(s, d):
    g = keep(graph(s, d, "doc_line"))
    o = keep(orders.degree_order(g))
    half = F.pmod(F.xxhash64("src", "dst"), F.lit(2)) == 0
    return trees.extend_tree(keep(trees.elimination_tree(g.filter(half), o)), g.filter(~half), o)


def _violations(name: str, check: Callable) -> Query:
    def run(s, d):
        p = prepare(graph(s, d, name))
        return check(p).agg(F.count("*").alias("violations"))
    return run


def _within_bound(s, d):
    p = partition_edges(graph(s, d, "page_link"), 4)
    v = metrics.edge_volume(p.parts).join(F.broadcast(metrics.volume_bound(p.pieces)), F.lit(True))
    return v.select((F.col("volume") <= F.col("bound")).cast("int").alias("holds"))


def _promises(name: str, k: int) -> Query:
    """A large partition's edges, and whether it keeps its balance and its bound."""
    def run(s, d):
        p = partition_edges(graph(s, d, name), k)
        m = measures(p, k).select((F.col("imbalance") <= 0.03).alias("balanced"), (F.col("volume") <= F.col("bound")).alias("bounded"))
        return m.withColumn("edges", F.lit(p.parts.distinct().count()))
    return run


def _weight_sum(s, d):
    p = partition_edges(graph(s, d, "user_prop"), 5)
    return p.pieces.agg(F.sum("weight").alias("edges"))


def _two_forms(s, d):
    parts = keep(partition_edges(graph(s, d, "doc_line"), 6).parts)
    a, b = metrics.edge_volume(parts), metrics.volume_by_part(parts).agg(F.sum("separators").alias("s"))
    return a.join(F.broadcast(b), F.lit(True)).select((F.col("volume") - F.col("s")).alias("difference"))


def _kept_edges(s, d):
    """Every edge has one part: the flagship's rows less the graph's."""
    g = keep(graph(s, d, "part_supp"))
    return metrics.split_invariance(g.select(F.col("src").alias("vid"), F.col("dst").alias("parent")), partition_edges(g, 7).parts.select(F.col("src").alias("vid"), F.col("dst").alias("parent")))


def _invariance(s, d):
    g = keep(graph(s, d, "page_link"))
    o = keep(orders.degree_order(g))
    base = keep(trees.elimination_tree(g, o, w=1))
    out = [metrics.split_invariance(base, trees.elimination_tree(g, o, w=w, fan_in=f, split=p)).withColumn("w", F.lit(w)) for w, f, p in ((2, 2, "random"), (7, 3, "contiguous"), (16, 8, "by_lower"))]
    return out[0].unionByName(out[1]).unionByName(out[2])


def _by_id(s, d):
    """A graph in the order of its ids, as the hand fixture is."""
    g = keep(graph(s, d, "page_link"))
    return g, keep(orders.natural_order(g))


def _toy_tree(s, d):
    return trees.elimination_tree(*_by_id(s, d), w=2)


def _toy_attack(s, d):
    g, o = _by_id(s, d)
    e = orders.orient(g, o)
    return trees.attack_curve(keep(trees.annotate(trees.elimination_tree(g, o), e)))


def _toy_parts(s, d):
    g, o = toy(s)
    p = partition_prepared(prepare(g, o), 2, b=0.0, grain=1)
    home = p.parts.filter("src = 1 and dst = 6").select(F.col("part").alias("home"))  # parts are numbered by weight: name the one of this edge 0
    return p.parts.join(F.broadcast(home), F.lit(True)).select("src", "dst", (F.col("part") != F.col("home")).cast("int").alias("part"))


def _complete(name: str, k: int, make: Callable) -> Query:
    """Whether a partition whose parts hang on Spark's own hash holds every edge once, in k parts."""
    def run(s, d):
        g = keep(graph(s, d, name))
        parts = keep(make(g, k))
        return parts.join(g, ["src", "dst"], "left_semi").distinct().agg(F.count("*").alias("edges"), F.count_distinct("part").alias("parts"))
    return run


# --- relational operators around the methods

def _top_hubs(s, d):
    return orders.degree_order(graph(s, d, "part_supp")).orderBy(F.desc("measure"), "vid").limit(20)


def _degree_bucket(s, d):
    n = orders.with_dense_rank(orders.degree_order(graph(s, d, "user_prop")))
    return n.withColumn("bucket", F.floor(F.col("rank") / 50)).groupBy("bucket").agg(F.count("*").alias("vertices"), F.sum("measure").alias("degrees"))


def _quantiles(s, d):
    return orders.degree_order(graph(s, d, "part_supp")).agg(*[F.percentile("measure", q).alias(f"p{int(q * 100)}") for q in (0.5, 0.9, 0.99)])


def _isolated(s, d):
    parts = load_table(s, d, "part").select((F.col("p_partkey") * 8).alias("vid"), "p_partkey")
    return parts.join(orders.endpoints(graph(s, d, "part_supp")), "vid", "left_anti").select("p_partkey")


def _above_mean(s, d):
    deg = orders.degree_order(graph(s, d, "user_prop"))
    return deg.join(F.broadcast(deg.agg(F.avg("measure").alias("mean"))), F.col("measure") > F.col("mean")).select("vid", "measure")


def _triangles(s, d):
    """Common later neighbours of the ends of every edge, by degree order: no vertex has many later ones, so the lists that move stay short."""
    g = keep(graph(s, d, "part_copurchase"))
    e = orders.orient(g, orders.degree_order(g)).select("lo", "hi")
    later = keep(e.groupBy("lo").agg(F.collect_list("hi").alias("later")))
    ends = later.select(F.explode("later").alias("hi"), "later").join(later.select(F.col("lo").alias("hi"), F.col("later").alias("further")), "hi")
    return ends.agg(F.sum(F.size(F.array_intersect("later", "further"))).alias("triangles"))


def _rollup(s, d):
    parts = baselines.hash_edges(graph(s, d, "part_supp"), 4)
    kinds = metrics.incidences(parts).select("part", F.pmod("vid", F.lit(8)).cast("int").alias("kind"))
    return kinds.rollup("part", "kind").agg(F.count("*").alias("instances"))


def _geo_cube(s, d):
    t = load_table(s, d, "supplier").join(F.broadcast(load_table(s, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(load_table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return t.cube("r_name", "n_name").agg(F.count("*").alias("suppliers"))


def _asof(s, d):
    ev = load_table(s, d, "events").select("event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return ev.withColumn("last_click", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), True).over(w)).select("event_id", "last_click")


def _sessions(s, d):
    ev = load_table(s, d, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"), "event_id")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    gap = F.col("ts") > F.lag("ts").over(w) + F.expr("interval 1 hour")
    n = ev.withColumn("session", F.sum(F.coalesce(gap, F.lit(True)).cast("int")).over(w))
    return n.groupBy("user_id").agg(F.max("session").cast("long").alias("sessions"), F.count("*").alias("events"))


def _ancestors(s, d):
    g = keep(graph(s, d, "geo_tree"))
    o = keep(orders.degree_order(g))
    a = keep(trees.annotate(trees.elimination_tree(g, o), orders.orient(g, o)))
    low, high = a.select("vid", "pre"), a.select(F.col("vid").alias("anc"), F.col("pre").alias("from"), (F.col("pre") + F.col("subt") - 1).alias("to")).filter("to > from")
    return low.join(F.broadcast(high), F.col("pre").between(F.col("from"), F.col("to"))).filter("vid <> anc").select("vid", "anc")


def _adjacency(s, d):
    return adjacency_rows(graph(s, d, "page_link")).select("vid", F.size("neighbors").cast("long").alias("degree"), F.col("neighbors")[0].alias("first"))


def _pivot(s, d):
    g = keep(graph(s, d, "user_prop"))
    runs = None
    for k in (2, 4, 8):
        one = metrics.edge_volume(baselines.hash_edges(g, k)).select(F.lit("hash").alias("algo"), F.lit(k).alias("k"), "volume").unionByName(metrics.edge_volume(baselines.hash_vertices(g, k)).select(F.lit("hash_vertices").alias("algo"), F.lit(k).alias("k"), "volume"))
        runs = one if runs is None else runs.unionByName(one)
    return runs.groupBy("k").pivot("algo", ["hash", "hash_vertices"]).agg(F.first("volume"))


def _top_neighbors(s, d):
    """The three neighbours of highest degree of every property vertex."""
    g = keep(graph(s, d, "user_prop"))
    deg = orders.degree_order(g).select(F.col("vid").alias("o"), "measure")
    both = g.select(F.col("src").alias("v"), F.col("dst").alias("o")).unionByName(g.select(F.col("dst").alias("v"), F.col("src").alias("o"))).filter(F.pmod("v", F.lit(8)) == 5)
    top = Window.partitionBy("v").orderBy(F.desc("measure"), "o")
    return both.join(deg, "o").withColumn("r", F.row_number().over(top)).filter("r <= 3").select("v", "o", "r")


def _approx_endpoints(s, d):
    """Distinct ends, and whether the sketch's estimate of them is within a tenth."""
    close = lambda c: (F.abs(F.approx_count_distinct(c) - F.count_distinct(c)) <= 0.1 * F.count_distinct(c)).alias(f"{c}_close")
    return graph(s, d, "part_supp").agg(F.count_distinct("src").alias("src"), F.count_distinct("dst").alias("dst"), close("src"), close("dst"))


def _sampled_tree(s, d):
    """The tree of half the edges, drawn by hash: its depth bounds the whole tree's from below."""
    g = keep(graph(s, d, "doc_line"))
    half = keep(g.filter(F.pmod(orders.arithmetic_hash(F.concat_ws(":", "src", "dst")), F.lit(2)) == 0))
    o = keep(orders.degree_order(half))
    return trees.tree_depth(trees.annotate(trees.elimination_tree(half, o)))


def _depth_sql(s, d):
    """Path lengths by a recursive query over the tree."""
    g = keep(graph(s, d, "page_link"))
    keep(trees.elimination_tree(g, keep(orders.degree_order(g)))).createOrReplaceTempView("tree_rows")
    return s.sql("WITH RECURSIVE down(vid, supr) AS (SELECT vid, 1L FROM tree_rows WHERE parent IS NULL UNION ALL SELECT t.vid, d.supr + 1 FROM down d JOIN tree_rows t ON t.parent = d.vid) SELECT max(supr) AS depth FROM down")


def _date_slice(s, d):
    li = load_table(s, d, "lineitem").filter((F.col("l_shipdate") >= F.lit("1995-01-01").cast("timestamp_ntz")) & (F.col("l_shipdate") < F.lit("1996-01-01").cast("timestamp_ntz")))
    from .sources.tables import PART, SUPPLIER, canonical_edges, vertex

    return canonical_edges(li, vertex(F.col("l_partkey"), PART), vertex(F.col("l_suppkey"), SUPPLIER))


def _udtf(s, d):
    from .functions.sqlapi import register

    register(s)
    keep(graph(s, d, "page_link")).createOrReplaceTempView("udtf_edges")
    return s.sql("SELECT * FROM elimination_tree(TABLE(udtf_edges) WITH SINGLE PARTITION)")


def _stream_windows(s, d):
    from .streaming.edges import read_event_edges_stream, stored, windowed_edges

    return stored(windowed_edges(read_event_edges_stream(s, d)).select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "edges"), "complete")


def _stream_tree(s, d):
    from .streaming.edges import read_event_edges_stream, stream_tree

    q, state = stream_tree(read_event_edges_stream(s, d), keep(orders.degree_order(graph(s, d, "user_prop"))))
    q.awaitTermination()
    return state["tree"]


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {f"edges_{n}": _g(n) for n in GRAPHS}
    out |= {f"tree_{n}": _tree(n) for n in TREES}
    out |= {
        "tree_rewrite_page_link": _tree("page_link", strategy="rewrite"),
        "tree_hybrid_doc_line": _tree("doc_line", strategy="hybrid"),
        "tree_msf_user_prop": _tree("user_prop", strategy="msf"),
        "tree_game_page_link": _game,
        "tree_splits_part_supp": _tree("part_supp", w=7, fan_in=2, split="random"),
        "tree_incremental_doc_line": _incremental,
        "tree_udtf_page_link": _udtf,
        "tree_stream_user_prop": _stream_tree,
    }
    for n in ("page_link", "doc_line", "user_prop", "geo_tree"):
        out[f"tree_depth_{n}"] = _annotated(n, trees.tree_depth)
        out[f"tree_sizes_{n}"] = _annotated(n, lambda a: a.select("vid", "supr", "subt"))
    for n in ("page_link", "doc_line"):
        out[f"level_histogram_{n}"] = _annotated(n, trees.level_histogram)
        out[f"attack_curve_{n}"] = _annotated(n, trees.attack_curve)
        out[f"components_{n}"] = _annotated(n, lambda a: metrics.tree_stats(a).select("vertices", "trees"))
        out[f"subtree_weights_{n}"] = _annotated(n, lambda a: a.select("vid", "weight", "subtree_weight"))
    out["tree_sizes_doubling_doc_line"] = _annotated("doc_line", lambda a: a.select("vid", "supr", "subt"), "doubling")
    out |= {
        "hash_edges": _hashed("part_supp", lambda p: p),
        "edge_volume_hash": _hashed("part_supp", metrics.edge_volume),
        "volume_by_part_hash": _hashed("part_supp", metrics.volume_by_part),
        "balance_hash": _hashed("part_supp", lambda p: metrics.balance(p, 8)),
        "replication_hash": _hashed("part_supp", metrics.replication_factor),
        "edge_volume_norm_hash": _hashed("part_supp", metrics.edge_volume_norm),
        "hash_vertices": lambda s, d: baselines.hash_vertices(graph(s, d, "part_supp"), 8),
        "hub_split": _hub,
        "sorted_chunks": _chunks,
        "edge_cut_mod": lambda s, d: metrics.edge_cut(graph(s, d, "part_supp"), _mod(graph(s, d, "part_supp"))),
        "vertex_volume_mod": lambda s, d: metrics.vertex_volume(graph(s, d, "part_supp"), _mod(graph(s, d, "part_supp"))),
        "degree_table": lambda s, d: orders.degree_order(graph(s, d, "cust_part")),
        "degree_rank": lambda s, d: orders.with_dense_rank(orders.degree_order(graph(s, d, "user_prop"))),
        "degree_quantiles": _quantiles,
        "degree_bucket": _degree_bucket,
        "top_hubs": _top_hubs,
        "isolated_parts": _isolated,
        "above_mean_degree": _above_mean,
        "triangle_count": _triangles,
        "volume_rollup": _rollup,
        "geo_cube": _geo_cube,
        "asof_prev_event": _asof,
        "user_sessions": _sessions,
        "top_neighbors": _top_neighbors,
        "approx_endpoints": _approx_endpoints,
        "sampled_tree": _sampled_tree,
        "tree_depth_recursive_sql": _depth_sql,
        "ancestor_pairs": _ancestors,
        "adjacency": _adjacency,
        "volume_pivot": _pivot,
        "edges_date_slice": _date_slice,
        "tables_stats": lambda s, d: dataset_table(s, d, STATS),
        "stream_windows": _stream_windows,
        "split_invariance": _invariance,
        "partition_keeps_edges": _kept_edges,
        "partition_weight_sum": _weight_sum,
        "volume_two_forms": _two_forms,
        "edge_volume_le_bound": _within_bound,
        "elimination_violations": _violations("part_supp", lambda p: trees.check_elimination(p.annotated, p.graph)),
        "sibling_violations": _violations("doc_line", lambda p: trees.check_siblings(p.annotated, p.graph)),
        "order_violations": _violations("user_prop", lambda p: trees.check_order(p.annotated, p.order)),
        "toy7_tree": _toy_tree,
        "toy7_attack": _toy_attack,
        "toy7_parts": _toy_parts,
    }
    out["partition_order_part"] = _promises("order_part", 10)
    out["baseline_greedy_streams"] = _complete("doc_line", 4, lambda g, k: baselines.greedy_ingress(g, k, streams=4))
    out["baseline_random_hash"] = _complete("doc_line", 4, lambda g, k: baselines.hash_edges(g, k, 1))
    return out | WORKLOADS | {name: query for name, (query, _) in entries().items()}


#: Graphs of the dataset table: all that SQL derives.
STATS = list(oracle.EDGES)


def oracle_sql() -> dict[str, str]:
    q = oracle
    out = {f"edges_{n}": sql for n, sql in q.EDGES.items()}
    out |= {f"tree_{n}": q.tree(n) for n in TREES}
    out |= {
        "tree_rewrite_page_link": q.tree("page_link"),
        "tree_hybrid_doc_line": q.tree("doc_line"),
        "tree_msf_user_prop": q.tree("user_prop"),
        "tree_game_page_link": q.tree("page_link"),
        "tree_splits_part_supp": q.tree("part_supp"),
        "tree_incremental_doc_line": q.tree("doc_line"),
        "tree_udtf_page_link": q.tree("page_link"),
        "tree_stream_user_prop": q.tree("user_prop"),
    }
    for n in ("page_link", "doc_line", "user_prop", "geo_tree"):
        out[f"tree_depth_{n}"], out[f"tree_sizes_{n}"] = q.depth(n), q.sizes(n)
    for n in ("page_link", "doc_line"):
        out |= {
            f"level_histogram_{n}": q.levels(n),
            f"attack_curve_{n}": q.attack(n),
            f"components_{n}": q.roots(n),
            f"subtree_weights_{n}": q.weights(n),
        }
    ps, up = q.EDGES["part_supp"], q.EDGES["user_prop"]
    zero = "SELECT 0::BIGINT AS violations"
    out |= {
        "tree_sizes_doubling_doc_line": q.sizes("doc_line"),
        "hash_edges": q.hash_parts("part_supp"),
        "edge_volume_hash": q.hash_volume("part_supp"),
        "volume_by_part_hash": q.hash_by_part("part_supp"),
        "balance_hash": q.hash_balance("part_supp"),
        "replication_hash": q.hash_replication("part_supp"),
        "edge_volume_norm_hash": q.hash_norm("part_supp"),
        "hash_vertices": q.vertex_parts("part_supp"),
        "hub_split": q.hub_parts("part_supp", 40),
        "sorted_chunks": q.chunk_parts("user_prop", 8),
        "edge_cut_mod": q.mod_cut("part_supp"),
        "vertex_volume_mod": q.mod_volume("part_supp"),
        "degree_table": q.degrees("cust_part"),
        "degree_rank": q.ranks("user_prop"),
        "degree_quantiles": f"SELECT quantile_cont(measure, 0.5)::DOUBLE AS p50, quantile_cont(measure, 0.9)::DOUBLE AS p90, quantile_cont(measure, 0.99)::DOUBLE AS p99 FROM ({q.degrees('part_supp')})",
        "degree_bucket": f"SELECT rank // 50 AS bucket, count(*) AS vertices, sum(measure)::BIGINT AS degrees FROM ({q.ranks('user_prop')}) GROUP BY 1",
        "top_hubs": f"SELECT vid, measure FROM ({q.degrees('part_supp')}) ORDER BY measure DESC, vid LIMIT 20",
        "isolated_parts": "SELECT p_partkey FROM part WHERE p_partkey NOT IN (SELECT l_partkey FROM lineitem)",
        "above_mean_degree": f"WITH d AS ({q.degrees('user_prop')}) SELECT vid, measure FROM d WHERE measure > (SELECT avg(measure) FROM d)",
        "triangle_count": f"WITH e AS ({q.EDGES['part_copurchase']}) SELECT count(*) AS triangles FROM e a JOIN e b ON a.dst = b.src JOIN e c ON c.src = a.src AND c.dst = b.dst",
        "volume_rollup": f"WITH e AS ({ps}), p AS (SELECT src, dst, ({q.EDGE_HASH} % 4)::INTEGER AS part FROM e), i AS (SELECT DISTINCT part, vid FROM (SELECT part, src AS vid FROM p UNION ALL SELECT part, dst FROM p)) SELECT part, kind, count(*) AS instances FROM (SELECT part, (vid % 8)::INTEGER AS kind FROM i) GROUP BY ROLLUP (part, kind)",
        "geo_cube": "SELECT r_name, n_name, count(*) AS suppliers FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY CUBE (r_name, n_name)",
        "asof_prev_event": "SELECT event_id, last_value(CASE WHEN event_type = 'click' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_click FROM events",
        "user_sessions": "SELECT user_id, sum(fresh)::BIGINT AS sessions, count(*) AS events FROM (SELECT user_id, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 1 HOUR THEN 0 ELSE 1 END AS fresh FROM events) GROUP BY user_id",
        "ancestor_pairs": q.tree_ctes("geo_tree") + q._UP + " SELECT a.vid, b.vid AS anc FROM up JOIN t a ON a.k = up.x JOIN t b ON b.k = up.z WHERE up.x <> up.z",
        "adjacency": f"WITH e AS ({q.EDGES['page_link']}) SELECT vid, count(*) AS degree, min(o) AS first FROM (SELECT src AS vid, dst AS o FROM e UNION ALL SELECT dst, src FROM e) GROUP BY vid",
        "tree_depth_recursive_sql": q.depth("page_link"),
        "top_neighbors": f"WITH e AS ({up}), d AS ({q.degrees('user_prop')}), b AS (SELECT src AS v, dst AS o FROM e UNION ALL SELECT dst, src FROM e) SELECT v, o, r FROM (SELECT v, o, row_number() OVER (PARTITION BY v ORDER BY measure DESC, o)::INTEGER AS r FROM b JOIN d ON o = vid WHERE v % 8 = 5) WHERE r <= 3",
        "volume_pivot": f"WITH e AS ({up}), r AS (" + " UNION ALL ".join(f"SELECT {k}::INTEGER AS k, '{a}' AS algo, vid, {x} % {k} AS part FROM e, LATERAL (SELECT unnest([src, dst]) AS vid)" for k in (2, 4, 8) for a, x in (("hash", q.EDGE_HASH), ("hash_vertices", q.VERTEX_HASH))) + "), v AS (SELECT k, algo, count(DISTINCT (vid, part)) - count(DISTINCT vid) AS volume FROM r GROUP BY k, algo) SELECT k, max(volume) FILTER (WHERE algo = 'hash') AS hash, max(volume) FILTER (WHERE algo = 'hash_vertices') AS hash_vertices FROM v GROUP BY k",
        "edges_date_slice": q._pair("l_partkey * 8", "l_suppkey * 8 + 1", "lineitem WHERE l_shipdate >= '1995-01-01' AND l_shipdate < '1996-01-01'"),
        "tables_stats": q.stats(STATS),
        "stream_windows": "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS edges FROM events WHERE props IS NOT NULL AND user_id IS NOT NULL AND ts IS NOT NULL GROUP BY 1",
        "split_invariance": "SELECT 0::BIGINT AS differences, w::INTEGER AS w FROM (VALUES (2), (7), (16)) AS x(w)",
        "partition_keeps_edges": "SELECT 0::BIGINT AS differences",
        "partition_weight_sum": f"SELECT count(*) AS edges FROM ({up})",
        "volume_two_forms": "SELECT 0::BIGINT AS difference",
        "edge_volume_le_bound": "SELECT 1::INTEGER AS holds",
        "elimination_violations": zero,
        "sibling_violations": zero,
        "order_violations": zero,
        "toy7_tree": q.tree("page_link", "0"),
        "toy7_attack": q.attack("page_link", "0"),
        "toy7_parts": "SELECT src::BIGINT AS src, dst::BIGINT AS dst, part::INTEGER AS part FROM (VALUES (1, 6, 0), (2, 6, 0), (2, 7, 0), (6, 7, 0), (3, 4, 1), (3, 7, 1), (4, 5, 1), (5, 7, 1)) AS x(src, dst, part)",
    }
    out |= {
        "approx_endpoints": f"SELECT count(DISTINCT src) AS src, count(DISTINCT dst) AS dst, true AS src_close, true AS dst_close FROM ({ps})",
        "sampled_tree": more_oracle.half_depth("doc_line"),
        "partition_order_part": f"SELECT count(*) AS edges, true AS balanced, true AS bounded FROM ({q.EDGES['order_part']})",
        "w9_volume_vs_k": more_oracle.volume_by_algo("doc_line", KS),
        "w14_balance": more_oracle.volume_by_algo("page_link", (3, 10)),
    }
    for name in ("baseline_greedy_streams", "baseline_random_hash"):
        out[name] = f"SELECT count(*) AS edges, 4::BIGINT AS parts FROM ({q.EDGES['doc_line']})"
    return out | {name: sql for name, (_, sql) in entries().items()}
