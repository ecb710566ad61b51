"""Queries of single methods, each with the SQL that computes the same rows; catalog.py merges them with its own."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import columns
from .operators import baselines, cut, metrics
from .operators import order as orders
from .operators import tree as trees
from .plans import cut_oracle, more_oracle, oracle, stream_oracle
from .plans.partition import measures, partition_edges, partition_many, partition_prepared, partition_vertices, prepare
from .plans.workloads import WORKLOADS
from .sources import edges as files
from .sources.tables import PART, encode_vertices, graph, load_table, page_links
from .storage import keep, shared_folder

Query = Callable[[SparkSession, str], DataFrame]

KS = (2, 5, 10, 20, 30)
STREAM_ORDERS = ("natural", "random", "degree", "reverse_degree")
#: Moves ids past 2^53, where doubles no longer hold them.
FAR = 1 << 60


def _ranks(name: str, order: str) -> Query:
    return lambda s, d: orders.with_dense_rank(orders.ORDERS[order](graph(s, d, name))).select("vid", "rank")


def _measure(name: str, make: Callable) -> Query:
    return lambda s, d: make(keep(graph(s, d, name))).select("vid", "measure")


def _mod(g: DataFrame) -> DataFrame:
    return orders.endpoints(g).distinct().select("vid", F.pmod(F.floor(F.col("vid") / 8), F.lit(4)).cast("int").alias("part"))


def _parted(name: str, k: int, order: str = "degree", **options) -> Query:
    return lambda s, d: measures(partition_edges(graph(s, d, name), k, order=order, **options), k)


def _prepared(name: str, then: Callable) -> Query:
    return lambda s, d: then(prepare(graph(s, d, name)))


def _volumes(name: str, ks: tuple[int, ...]) -> Query:
    def run(s, d):
        rows = []
        for k, p in partition_many(graph(s, d, name), list(ks), turns=cut_oracle.TURNS).items():
            parts = keep(p.parts)
            rows.append(metrics.edge_volume(parts).join(F.broadcast(metrics.balance(parts, k)), F.lit(True)).select(F.lit(k).alias("k"), "volume", "imbalance"))
        return reduce(DataFrame.unionByName, rows)

    return run


def _pieces(name: str, k: int, strategy: str = "kernel", weight: str = "edges") -> Query:
    def run(s, d):
        p = prepare(graph(s, d, name))
        return cut.cut_tree(p.annotated, cut.max_piece_weight(p.edges if weight == "edges" else p.vertices, k, 0.03, 4), weight, strategy)

    return run


def _piece_rows(name: str, k: int, then: Callable = lambda t, k: t) -> Query:
    def run(s, d):
        p = prepare(graph(s, d, name))
        limit = cut.max_piece_weight(p.edges, k, 0.03, 4)
        return then(keep(cut.piece_table(cut.cut_tree(p.annotated, limit), p.annotated, limit)), k)

    return run


def _edge_parts(name: str, make: Callable) -> Query:
    return lambda s, d: make(keep(graph(s, d, name))).select("src", "dst", "part")


def _through(name: str, k: int, objective: str) -> Query:
    def run(s, d):
        g = keep(graph(s, d, name))
        parts = keep(cut.vertex_to_edge_parts(g, baselines.stream_vertices(g, k, objective=objective), orders.degree_order(g)))
        return metrics.edge_volume(parts).join(F.broadcast(metrics.balance(parts, k)), F.lit(True))

    return run


def stream_volumes(s: SparkSession, d: str, name: str = "page_link", k: int = 4) -> DataFrame:
    """algo, stream, volume, imbalance of the one-pass partitioners by stream order."""
    g = keep(graph(s, d, name))
    degree = keep(orders.degree_order(g))
    rows = []
    for o in STREAM_ORDERS:
        made = {
            "vertex_stream": cut.vertex_to_edge_parts(g, baselines.stream_vertices(g, k, o), degree),
            "vertex_stream_volume": cut.vertex_to_edge_parts(g, baselines.stream_vertices(g, k, o, objective="volume"), degree),
            "edge_stream": baselines.stream_edges(g, k, o),
            "greedy_ingress": baselines.greedy_ingress(g, k, order=o),
        }
        for algo, parts in made.items():
            parts = keep(parts)
            rows.append(metrics.edge_volume(parts).join(F.broadcast(metrics.balance(parts, k)), F.lit(True)).select(F.lit(algo).alias("algo"), F.lit(o).alias("stream"), "volume", "imbalance"))
    return reduce(DataFrame.unionByName, rows)


def _shifted(strategy: str) -> Query:
    """The tree and its annotation on ids that doubles do not hold."""
    def run(s, d):
        g = keep(graph(s, d, "page_link").select((F.col("src") + FAR).alias("src"), (F.col("dst") + FAR).alias("dst")))
        return trees.annotate(trees.elimination_tree(g, keep(orders.degree_order(g))), strategy=strategy).select("vid", "parent", "supr", "subt")

    return run


def _shifted_partition(s, d):
    return measures(partition_edges(graph(s, d, "doc_line").select((F.col("src") + FAR).alias("src"), (F.col("dst") + FAR).alias("dst")), 4), 4)


def _working_sets(s, d):
    g = keep(graph(s, d, "part_supp"))
    return trees.elimination_tree(g, keep(orders.degree_order(g)), max_edges_per_task=500)


def _big(s, d):
    """As on a cluster whose tasks hold a hundred vertices: hybrid reduction to the fixpoint, doubling, skeleton."""
    g = keep(graph(s, d, "doc_line"))
    o = keep(orders.degree_order(g))
    e = keep(orders.orient(g, o))
    t = trees.elimination_tree(g, o, oriented=e, single=100)
    return trees.annotate(t, e, single=100).select("vid", "supr", "subt")


def _tree_file(s, d):
    g = keep(graph(s, d, "page_link"))
    path = shared_folder(s)
    files.write_tree(trees.elimination_tree(g, keep(orders.degree_order(g))), path)
    return files.read_tree(s, path)


def _file_sizes(name: str) -> Query:
    """Bytes of the graph and of its tree as packed files."""
    def run(s, d):
        g = keep(graph(s, d, name))
        path = shared_folder(s)
        edges = [r["path"] for r in files.write_packed_edges(g, f"{path}/edges").collect()]
        tree = [r["path"] for r in files.write_packed_tree(trees.elimination_tree(g, keep(orders.degree_order(g))), f"{path}/tree").collect()]
        return s.createDataFrame([(name, files.file_bytes(s, edges), files.file_bytes(s, tree))], "graph string, graph_bytes long, tree_bytes long")

    return run


def _parent_array(s, d):
    g = keep(graph(s, d, "doc_line"))
    written = files.write_packed_tree(trees.elimination_tree(g, keep(orders.degree_order(g))), f"{shared_folder(s)}/tree").collect()
    return files.read_packed_tree(s, [r["path"] for r in written])


def _wrong_tree(s, d, name: str) -> tuple[DataFrame, DataFrame]:
    """Every vertex on its last neighbour: a forest in the order that separates little."""
    g = keep(graph(s, d, name))
    o = keep(orders.degree_order(g))
    last = orders.orient(g, o).groupBy(F.col("lo").alias("vid")).agg(F.max(F.struct("hi_m", "hi")).alias("m")).select("vid", F.col("m.hi").alias("parent"))
    return g, keep(trees.annotate(o.join(last, "vid", "left")))


def _wrong(check: Callable) -> Query:
    def run(s, d):
        g, a = _wrong_tree(s, d, "user_prop")
        return check(a, g)

    return run


def _wrong_separator(a: DataFrame, g: DataFrame) -> DataFrame:
    z = a.filter("parent is null").orderBy(F.desc("subt"), "vid").head()["vid"]
    return trees.check_separator(a, g, z)


def _order_breaks(s, d):
    g = keep(graph(s, d, "page_link"))
    t = trees.elimination_tree(g, keep(orders.degree_order(g)))
    by_id = orders.natural_order(g)
    return trees.check_order(t.drop("measure").join(by_id, "vid").select("vid", "measure", "parent"), by_id)


def _fill(s, d):
    g = keep(graph(s, d, "page_link"))
    o = keep(orders.degree_order(g))
    return trees.fill_stats(trees.elimination_game(g, o)[1], o).select("edges", "fill", F.col("width").cast("long").alias("width"))


def _broken_order(s, d):
    """An order with ties and gaps: what events say of users, against all property and user vertices."""
    ev = load_table(s, d, "events").filter("event_type = 'click'").select((F.col("user_id") * 8 + 4).alias("vid"), "event_id")
    return orders.total_report(ev.select("vid", F.col("event_id").alias("measure")), orders.endpoints(graph(s, d, "user_prop")))


def _external(s, d):
    return orders.external_order(load_table(s, d, "part").select((F.col("p_partkey") * 8 + PART).alias("v"), "p_retailprice"), "v", "p_retailprice")


def _sink(s, d):
    path = shared_folder(s)
    files.write_parts(baselines.hash_edges(graph(s, d, "part_supp"), 8), path)
    return s.read.parquet(path).groupBy("part").agg(F.count("*").alias("edges"))


def _text_formats(s, d):
    """The same graph through csv, json and text files."""
    g = keep(graph(s, d, "page_link"))
    path = shared_folder(s)
    g.write.csv(f"{path}/csv", header=True)
    g.write.json(f"{path}/json")
    g.select(F.concat_ws(" ", "dst", "src").alias("value")).write.text(f"{path}/text")
    got = [files.read_edges(s, f"{path}/{fmt}", fmt).select(F.lit(fmt).alias("format"), "src", "dst") for fmt in ("csv", "json", "text")]
    return reduce(DataFrame.unionByName, got)


def _packed_file(s, d):
    g = keep(graph(s, d, "cust_order"))
    written = files.write_packed_edges(g, f"{shared_folder(s)}/edges").filter("edges > 0").collect()
    return files.read_packed_edges(s, [r["path"] for r in written])


def _run_records(s, d):
    """Records of hashed partitions, appended a graph and a number of parts at a time and read back."""
    path = shared_folder(s)
    for name in ("user_prop", "part_supp"):
        g = keep(graph(s, d, name))
        for k in (2, 4):
            volume = metrics.edge_volume(baselines.hash_edges(g, k))
            files.write_runs(volume.select(F.lit(name).alias("graph"), F.lit("hash").alias("algo"), F.lit(k).alias("k"), F.col("volume").cast("double").alias("value")), path)
    return s.read.parquet(path).groupBy("graph").agg(F.count("*").alias("runs"), F.sum("k").alias("ks"), F.sum("value").cast("long").alias("volumes"))


def _dictionary(s, d):
    return encode_vertices(page_links(s, d).select(F.concat(F.lit("h"), F.col("host")).alias("key"))).select("vid", "key")


def _split_profile(s, d):
    return metrics.split_profile(graph(s, d, "user_prop"), F.pmod(F.col("src") + F.col("dst"), F.lit(5)).cast("int")).orderBy("split")


def _predicted(s, d):
    g = keep(graph(s, d, "part_supp"))
    n, m = orders.degree_order(g).count(), g.count()
    return s.createDataFrame([(w, metrics.predict_cost(n, m, w)) for w in (1, 2, 4, 8)], "w int, steps double").select("w", F.round("steps", 3).alias("steps"))


def _compared(s, d):
    g = keep(graph(s, d, "part_supp"))
    runs = [metrics.edge_volume(make(g, k)).select(F.lit("part_supp").alias("graph"), F.lit(a).alias("algo"), F.lit(k).alias("k"), "volume") for k in (2, 4) for a, make in (("hash", baselines.hash_edges), ("hash_vertices", baselines.hash_vertices))]
    return metrics.compare(reduce(DataFrame.unionByName, runs), "hash", "volume")


def _degree_all(s, d):
    """Every part with its degree, 0 for those of no edge."""
    parts = load_table(s, d, "part").select((F.col("p_partkey") * 8).alias("vid"))
    return orders.degree_order(graph(s, d, "part_supp"), parts)


def _hub_filter(s, d):
    g = graph(s, d, "user_prop")
    hubs = orders.degree_order(g).filter("measure >= 75").select(F.col("vid").alias("dst"))
    return g.join(hubs, "dst", "left_semi").select("src", "dst")


def _objective(mode: str, name: str) -> Query:
    """Whether an objective's partition keeps its promises: every element once, parts within the balance, volume under the bound."""
    def run(s, d):
        g = keep(graph(s, d, name))
        p = partition_vertices(g, 4) if mode == "vertex" else partition_prepared(prepare(g), 4, mode="higher")
        parts = keep(p.parts)
        volume = metrics.vertex_volume(g, parts) if mode == "vertex" else metrics.edge_volume(parts)
        one = volume.join(F.broadcast(metrics.volume_bound(p.pieces)), F.lit(True)).join(F.broadcast(metrics.balance(parts, 4)), F.lit(True)).join(F.broadcast(parts.distinct().agg(F.count("*").alias("elements"))), F.lit(True))
        return one.select("elements", (F.col("volume") <= F.col("bound")).alias("bounded"), (F.col("imbalance") <= 0.03).alias("balanced"))

    return run


def _multilevel(objective: str) -> Query:
    def run(s, d):
        g = keep(graph(s, d, "doc_line"))
        v = keep(baselines.multilevel(g, 4, objective=objective))
        parts = keep(cut.vertex_to_edge_parts(g, v, orders.degree_order(g)))
        one = metrics.edge_volume(parts).join(F.broadcast(metrics.edge_volume(baselines.hash_edges(g, 4)).withColumnRenamed("volume", "hashed")), F.lit(True)).join(F.broadcast(metrics.balance(v, 4)), F.lit(True))
        return one.join(F.broadcast(v.agg(F.count_distinct("vid").alias("vertices"), F.count_distinct("part").alias("parts"))), F.lit(True)).select("vertices", "parts", (F.col("imbalance") <= 0.03).alias("balanced"), (2 * F.col("volume") < F.col("hashed")).alias("beats_hash"))

    return run


def _min_degree_toy(s, d):
    """Few neighbours in the filled graph first, on a small complex network."""
    return orders.min_degree_order(keep(graph(s, d, "page_link")))


def _sequential_toy(s, d):
    """A path of seven: the middle goes first, then the middles of the halves."""
    g = s.createDataFrame([(k, k + 1) for k in range(1, 7)], "src long, dst long")
    o = orders.sequential_betweenness_order(g)
    return trees.tree_depth(prepare(g, o).annotated).withColumn("last", F.lit(o.orderBy(F.desc("measure")).head()["vid"]))


def _sequential_wins(s, d):
    """Depth of the tree of a small complex network by degree and by sequential betweenness."""
    g = keep(graph(s, d, "page_link"))
    a, b = (trees.tree_depth(prepare(g, o).annotated).head()[0] for o in ("degree", "sequential_betweenness"))
    return s.createDataFrame([(a, b <= a)], "degree_depth long, no_deeper boolean")


def _records(s, d):
    return graph(s, d, "user_prop").select("src", "dst", F.hex(columns.packed_record(F.col("src"), F.col("dst"))).alias("record"))


def _forest_sizes(s, d):
    g = graph(s, d, "conv_chain").select(F.floor(F.col("src") / 1024).alias("conv"), "src", "dst")
    return g.groupBy("conv").agg(columns.forest_edges(F.col("src"), F.col("dst")).alias("edges"))


def _replica_map(s, d):
    held = columns.replica_map(baselines.hash_edges(graph(s, d, "user_prop"), 4))
    return held.select("vid", F.size("held").cast("long").alias("parts"), F.array_join(F.transform(F.map_entries("held"), lambda x: F.concat_ws(":", x["key"], x["value"])), ",").alias("held"))


def _stream(make: Callable, mode: str) -> Query:
    def run(s, d):
        from .streaming.edges import read_event_edges_stream, stored

        return stored(make(s, d, read_event_edges_stream(s, d)), mode)

    return run


def _updates(s, d):
    """Running degrees in update mode: a vertex's last row holds its degree."""
    from .streaming.edges import read_event_edges_stream, stored, stream_degrees

    return stored(stream_degrees(read_event_edges_stream(s, d)), "update").groupBy("vid").agg(F.max("degree").alias("degree"))


def _streams() -> dict[str, Query]:
    from .streaming import edges as st

    text = lambda c, fmt="yyyy-MM-dd HH:mm:ss": F.date_format(c, fmt).alias(c)
    return {
        "stream_degrees": _stream(lambda s, d, e: st.stream_degrees(e), "complete"),
        "stream_degrees_updates": _updates,
        "stream_dedup": _stream(lambda s, d, e: st.dedup_edges(st.with_edge_watermark(e, "1000 days")).select("src", "dst"), "append"),
        "stream_keyed": _stream(lambda s, d, e: st.keyed_edges(e, keep(orders.degree_order(graph(s, d, "user_prop")))).select("event_id", "src_m", "dst_m"), "append"),
        "stream_intervals": _stream(lambda s, d, e: st.interval_pairs(st.with_edge_watermark(e), "click", "purchase"), "append"),
        "stream_sliding": _stream(lambda s, d, e: st.windowed_edges(e, "2 days", "1 day").select(text("start"), "edges"), "complete"),
        "stream_sessions": _stream(lambda s, d, e: st.session_edges(e, "6 hours").select("src", text("start", "yyyy-MM-dd HH:mm:ss.SSSSSS"), "edges"), "complete"),
    }


def entries() -> dict[str, tuple[Query, str]]:
    """Query and SQL by name."""
    o, m, c, t = oracle, more_oracle, cut_oracle, stream_oracle
    out: dict[str, tuple[Query, str]] = {
        "order_reverse_degree": (_ranks("page_link", "reverse_degree"), m.order_rank("page_link", "-measure")),
        "order_natural": (_ranks("page_link", "natural"), m.order_rank("page_link", "0")),
        "order_random": (_ranks("page_link", "random"), m.order_rank("page_link", m.MD5_ORDER)),
        "order_reversed": (lambda s, d: orders.with_dense_rank(orders.reverse(orders.degree_order(graph(s, d, "page_link")))).select("vid", "rank"), m.reverse_rank("page_link")),
        "order_kcore": (_measure("page_link", orders.kcore_order), m.core_order("page_link")),
        "order_kcore_peeled": (_measure("doc_line", lambda g: orders.kcore_order(g, kernel_edges=0)), m.core_order("doc_line")),
        "order_betweenness": (_measure("page_link", orders.betweenness_order), m.betweenness("page_link")),
        "order_approx_betweenness": (_measure("page_link", lambda g: orders.approx_betweenness_order(g, pivots=100_000)), m.betweenness("page_link")),
        "order_boundary_last": (_measure("part_supp", lambda g: orders.order_from_partition(g, _mod(g))), m.boundary_last("part_supp")),
        "order_external": (_external, "SELECT p_partkey * 8 AS vid, round(p_retailprice * 1e6)::BIGINT AS measure FROM part"),
        "order_totality": (_broken_order, f"WITH x AS (SELECT user_id * 8 + 4 AS vid FROM events WHERE event_type = 'click') SELECT (SELECT count(*) FROM x) AS rows, (SELECT count(DISTINCT vid) FROM x) AS vertices, 0::BIGINT AS nulls, (SELECT count(*) FROM ({o.degrees('user_prop')}) WHERE vid NOT IN (SELECT vid FROM x)) AS missing"),
        "order_min_degree_toy": (_min_degree_toy, m.min_degree("page_link")),
        "order_sequential_toy": (_sequential_toy, "SELECT 3::BIGINT AS depth, 4::BIGINT AS last"),
        "order_sequential_wins": (_sequential_wins, f"SELECT depth AS degree_depth, true AS no_deeper FROM ({o.depth('page_link')})"),
        "tree_far_ids": (_shifted("kernel"), m.shifted_tree("page_link")),
        "tree_far_ids_doubling": (_shifted("doubling"), m.shifted_tree("page_link")),
        "partition_far_ids": (_shifted_partition, c.partition("doc_line", 4)),
        "tree_working_sets": (_working_sets, o.tree("part_supp")),
        "tree_sizes_small_tasks": (_big, o.sizes("doc_line")),
        "tree_file": (_tree_file, o.tree("page_link")),
        "tree_parent_array": (_parent_array, o.tree_ctes("doc_line") + " SELECT k - 1 AS rank, p - 1 AS up FROM t"),
        "fill_stats": (_fill, m.filled("page_link")),
        "wrong_tree_elimination": (_wrong(trees.check_elimination), m.wrong_tree_edges("user_prop")),
        "wrong_tree_siblings": (_wrong(trees.check_siblings), m.wrong_tree_siblings("user_prop")),
        "wrong_tree_separator": (_wrong(_wrong_separator), m.wrong_tree_separator("user_prop")),
        "wrong_order_breaks": (_order_breaks, m.natural_breaks("page_link")),
        "cut_pieces": (_pieces("page_link", 4), c.vertex_pieces("page_link", 4)),
        "cut_pieces_skeleton": (_pieces("doc_line", 4, "skeleton"), c.vertex_pieces("doc_line", 4)),
        "cut_pieces_by_vertices": (_pieces("doc_line", 6, weight="vertex"), c.vertex_pieces("doc_line", 6, weight="vertex")),
        "piece_table": (_piece_rows("user_prop", 30), c.piece_rows("user_prop", 30)),
        "pack_ffd": (_piece_rows("page_link", 5, lambda t, k: cut.pack(t, k, 0.03)), c.packed("page_link", 5, "ffd")),
        "pack_lpt": (_piece_rows("page_link", 5, lambda t, k: cut.pack(t, k, 0.03, "lpt")), c.packed("page_link", 5, "lpt")),
        "partition_rows": (_edge_parts("page_link", lambda g: partition_edges(g, 4).parts), c.edge_parts("page_link", 4)),
        "partition_bipartition": (_parted("user_prop", 2), c.partition("user_prop", 2)),
        "partition_by_vertices": (_parted("doc_line", 4, cut_weight="vertex"), c.partition("doc_line", 4, weight="vertex")),
        "partition_reverse_degree": (_parted("page_link", 4, "reverse_degree"), c.partition("page_link", 4, measure="-count(*)")),
        "partition_natural": (_parted("page_link", 4, "natural"), c.partition("page_link", 4, measure="0")),
        "partition_random": (_parted("page_link", 4, "random"), c.partition("page_link", 4, measure=m.MD5_ORDER)),
        "bound_tightness": (_prepared("page_link", lambda p: metrics.bound_report((q := partition_prepared(p, 4)).parts, q.pieces, p.annotated)), m.bound_report("page_link", 4)),
        "objective_higher": (_objective("higher", "page_link"), f"SELECT count(*) AS elements, true AS bounded, true AS balanced FROM ({o.EDGES['page_link']})"),
        "objective_vertex": (_objective("vertex", "page_link"), f"SELECT count(*) AS elements, true AS bounded, true AS balanced FROM ({o.degrees('page_link')})"),
        "vertex_to_edge_parts": (_edge_parts("part_supp", lambda g: cut.vertex_to_edge_parts(g, _mod(g), orders.degree_order(g))), _mod_through("part_supp")),
        "parts_sink": (_sink, f"SELECT part, count(*) AS edges FROM ({o.hash_parts('part_supp')}) GROUP BY part"),
        "stream_vertex_parts": (lambda s, d: baselines.stream_vertices(graph(s, d, "page_link"), 4), t.vertex_stream("page_link", 4) + " SELECT vid, part FROM vp"),
        "stream_edge_parts": (_edge_parts("page_link", lambda g: baselines.stream_edges(g, 4)), t.edge_stream("page_link", 4) + " SELECT src, dst, part FROM ep"),
        "greedy_edge_parts": (_edge_parts("page_link", lambda g: baselines.greedy_ingress(g, 4)), t.greedy("page_link", 4) + " SELECT src, dst, part FROM ep"),
        "stream_order_volumes": (stream_volumes, m.stream_volumes("page_link", 4, STREAM_ORDERS)),
        "order_sensitivity": (lambda s, d: metrics.order_sensitivity(stream_volumes(s, d)), m.sensitivity("page_link", 4, STREAM_ORDERS)),
        "w11_volume_by_stream": (WORKLOADS["w11_volume_by_stream"], m.volume_by_stream("page_link", KS, ("natural", "random"))),
        "w13_tree_sizes": (WORKLOADS["w13_tree_sizes"], m.file_ratios(("page_link", "doc_line", "user_prop", "part_supp"))),
        "w16_invariance": (WORKLOADS["w16_invariance"], m.no_differences("page_link", (2, 3, 7, 16), (2, 8))),
        "w17_stream_orders": (WORKLOADS["w17_stream_orders"], m.stream_orders("doc_line", 4, STREAM_ORDERS)),
        "w20_hub_spread": (WORKLOADS["w20_hub_spread"], m.hub_spread("doc_line", 8, 5)),
        "split_profile": (_split_profile, f"SELECT split, (count(*) / 2)::BIGINT AS edges, count(DISTINCT vid) AS vertices FROM (SELECT ((src + dst) % 5)::INTEGER AS split, unnest([src, dst]) AS vid FROM ({o.EDGES['user_prop']})) GROUP BY split"),
        "predicted_cost": (_predicted, f"WITH x AS (SELECT count(*)::DOUBLE AS n, (sum(measure) / 2)::DOUBLE AS m FROM ({o.degrees('part_supp')})) SELECT w::INTEGER AS w, round(least(n, floor(2 * m / w)) + 4 * m / w + log2(w) * (n + 4 * n), 3) AS steps FROM x, (VALUES (1), (2), (4), (8)) AS y(w)"),
        "compared_runs": (_compared, _compared_sql()),
        "edge_files": (_text_formats, f"SELECT format, src, dst FROM ({o.EDGES['page_link']}), (VALUES ('csv'), ('json'), ('text')) AS x(format)"),
        "packed_file": (_packed_file, o.EDGES["cust_order"]),
        "run_records": (_run_records, _records_sql()),
        "vertex_dictionary": (_dictionary, f"SELECT row_number() OVER (ORDER BY key) - 1 AS vid, key FROM (SELECT DISTINCT 'h' || host AS key FROM ({o.PAGE_LINKS}))"),
        "degree_all": (_degree_all, f"SELECT vid, coalesce(measure, 0)::BIGINT AS measure FROM (SELECT p_partkey * 8 AS vid FROM part) LEFT JOIN ({o.degrees('part_supp')}) USING (vid)"),
        "hub_filter": (_hub_filter, f"SELECT src, dst FROM ({o.EDGES['user_prop']}) WHERE dst IN (SELECT vid FROM ({o.degrees('user_prop')}) WHERE measure >= 75)"),
        "edge_records": (_records, m.record_hex("user_prop")),
        "forest_sizes": (_forest_sizes, f"SELECT src // 1024 AS conv, count(*) AS edges FROM ({o.EDGES['conv_chain']}) GROUP BY 1"),
        "replica_map": (_replica_map, f"WITH e AS ({o.EDGES['user_prop']}), i AS (SELECT vid, part, count(*) AS n FROM (SELECT unnest([src, dst]) AS vid, {o.EDGE_HASH} % 4 AS part FROM e) GROUP BY vid, part) SELECT vid, count(*) AS parts, string_agg(part || ':' || n, ',' ORDER BY part) AS held FROM i GROUP BY vid"),
        "edges_embedding_knn": (lambda s, d: graph(s, d, "embedding_knn"), m.KNN),
    }
    for n in ("page_link", "doc_line"):
        out[f"volume_by_k_{n}"] = (_volumes(n, KS), c.volumes(n, KS))
        out[f"file_sizes_{n}"] = (_file_sizes(n), f"SELECT '{n}' AS graph, (sum(measure) / 2 * 12)::BIGINT AS graph_bytes, count(*) * 8 AS tree_bytes FROM ({o.degrees(n)})")
    out["volume_by_k_user_prop"] = (_volumes("user_prop", KS[:3]), c.volumes("user_prop", KS[:3]))
    for n in ("part_supp", "doc_line", "page_link", "user_prop"):
        out[f"partition_{n}"] = (_parted(n, 4), c.partition(n, 4))
    out["partition_skeleton_doc_line"] = (_parted("doc_line", 4, cut_strategy="skeleton"), c.partition("doc_line", 4))
    for objective in ("cut", "volume"):
        out[f"baseline_multilevel_{objective}"] = (_multilevel(objective), f"SELECT count(*) AS vertices, 4::BIGINT AS parts, true AS balanced, true AS beats_hash FROM ({o.degrees('doc_line')})")
        out["baseline_vertex_stream" + ("" if objective == "cut" else "_volume")] = (_through("page_link", 4, objective), t.vertex_stream("page_link", 4, objective) + t.THROUGH + t.volume(4))
    return out | {n: (q, m.STREAMS[n]) for n, q in _streams().items()}


def _mod_through(name: str) -> str:
    return f"WITH e AS ({oracle.EDGES[name]}), v AS (SELECT vid, measure AS m FROM ({oracle.degrees(name)})), vp AS (SELECT vid, (vid // 8 % 4)::INTEGER AS part FROM v){stream_oracle.THROUGH} SELECT src, dst, part FROM ep"


def _compared_sql() -> str:
    one = lambda k, a, x: f"SELECT 'part_supp' AS graph, {k}::INTEGER AS k, '{a}' AS algo, count(DISTINCT (vid, part)) - count(DISTINCT vid) AS volume FROM (SELECT unnest([src, dst]) AS vid, {x} % {k} AS part FROM e)"
    runs = " UNION ALL ".join(one(k, a, x) for k in (2, 4) for a, x in (("hash", oracle.EDGE_HASH), ("hash_vertices", oracle.VERTEX_HASH)))
    return f"WITH e AS ({oracle.EDGES['part_supp']}), r AS ({runs}) SELECT r.graph, r.k, r.algo, round(r.volume / nullif(b.volume, 0), 6) AS ratio FROM r JOIN r b ON b.algo = 'hash' AND b.k = r.k"


def _records_sql() -> str:
    one = lambda n, k: f"SELECT '{n}' AS graph, {k} AS k, volume FROM ({oracle._parts(n, f'{oracle.EDGE_HASH} % {k}')} SELECT count(*) - count(DISTINCT vid) AS volume FROM i)"
    runs = " UNION ALL ".join(one(n, k) for n in ("user_prop", "part_supp") for k in (2, 4))
    return f"SELECT graph, count(*) AS runs, sum(k)::BIGINT AS ks, sum(volume)::BIGINT AS volumes FROM ({runs}) GROUP BY graph"
