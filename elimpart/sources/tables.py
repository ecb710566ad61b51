"""The given tables, and the graphs derived from them.

A graph is `src: long, dst: long` with src < dst, distinct, no loops. Vertices of numeric kinds have arithmetic ids,
KINDS * key + kind, so that deriving a graph needs no dictionary; vertices named by text get dense ids from
`encode_vertices`.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.order import ranked
from ..storage import keep

#: Kinds of vertices in arithmetic ids: part, supplier, customer, order, user, property, nation, region.
KINDS = 8
PART, SUPPLIER, CUSTOMER, ORDER, USER, PROPERTY, NATION, REGION = range(8)
LINE_LENGTH = 20


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def vertex(key: Column, kind: int) -> Column:
    return key.cast("long") * KINDS + kind


def canonical_edges(df: DataFrame, a: Column, b: Column) -> DataFrame:
    """Undirected simple edges: smaller id first, no loops, no nulls, no repeats."""
    return df.select(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst")).filter(a.isNotNull() & b.isNotNull() & F.col("src").isNotNull()).filter("src < dst").distinct()


def encode_vertices(names: DataFrame) -> DataFrame:
    """vid, key: dense ids of the distinct values of column `key`, in bytewise order. Ranges and offsets, no single task."""
    return ranked(names.select("key").filter("key is not null").distinct(), ["key"], "vid")


def _named_edges(pairs: DataFrame) -> DataFrame:
    """Edges between two text columns a, b. The pairs are stored, as ids and edges are made from them several times."""
    pairs = keep(pairs)
    ids = encode_vertices(pairs.select(F.col("a").alias("key")).unionByName(pairs.select(F.col("b").alias("key"))))
    out = pairs.join(ids.select(F.col("key").alias("a"), F.col("vid").alias("va")), "a").join(ids.select(F.col("key").alias("b"), F.col("vid").alias("vb")), "b")
    return canonical_edges(out, F.col("va"), F.col("vb"))


def edges_part_supp(spark: SparkSession, sf_dir: str) -> DataFrame:
    return canonical_edges(load_table(spark, sf_dir, "lineitem"), vertex(F.col("l_partkey"), PART), vertex(F.col("l_suppkey"), SUPPLIER))


def _ordered_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    return lines.join(load_table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")


def edges_cust_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return canonical_edges(_ordered_lines(spark, sf_dir), vertex(F.col("o_custkey"), CUSTOMER), vertex(F.col("l_partkey"), PART))


def edges_cust_supp(spark: SparkSession, sf_dir: str) -> DataFrame:
    return canonical_edges(_ordered_lines(spark, sf_dir), vertex(F.col("o_custkey"), CUSTOMER), vertex(F.col("l_suppkey"), SUPPLIER))


def edges_order_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return canonical_edges(load_table(spark, sf_dir, "lineitem"), vertex(F.col("l_orderkey"), ORDER), vertex(F.col("l_partkey"), PART))


def _pairs_within(lines: DataFrame, group: str, key: str, kind: int) -> DataFrame:
    """Pairs of keys of one order. Orders have few lines, so their pairs stay linear in the lines, which are shuffled and sorted once."""
    one = lines.select(group, key).filter(F.col(group).isNotNull() & F.col(key).isNotNull()).repartition(F.col(group))
    keys = one.groupBy(group).agg(F.sort_array(F.collect_set(key)).alias("keys")).filter(F.size("keys") > 1)
    first = keys.select("keys", F.posexplode("keys").alias("at", "a"))
    pairs = first.select("a", F.explode(F.slice("keys", F.col("at") + 2, F.size("keys"))).alias("b"))
    return canonical_edges(pairs, vertex(F.col("a"), kind), vertex(F.col("b"), kind))


def edges_copurchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pairs_within(load_table(spark, sf_dir, "lineitem"), "l_orderkey", "l_partkey", PART)


def edges_coship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pairs_within(load_table(spark, sf_dir, "lineitem"), "l_orderkey", "l_suppkey", SUPPLIER)


def edges_cust_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    return canonical_edges(load_table(spark, sf_dir, "orders"), vertex(F.col("o_custkey"), CUSTOMER), vertex(F.col("o_orderkey"), ORDER))


def edges_user_prop(spark: SparkSession, sf_dir: str) -> DataFrame:
    k = F.get_json_object("props", "$.k").try_cast("long")
    return canonical_edges(load_table(spark, sf_dir, "events"), vertex(F.col("user_id"), USER), vertex(k, PROPERTY))


def edges_user_transition(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Consecutive users of the whole event stream. One order over all events is the definition; days make it distributed:
    within a day a window, between days the last user before each day's first event."""
    ev = load_table(spark, sf_dir, "events").select(F.col("ts").cast("timestamp").alias("ts"), "event_id", "user_id").withColumn("day", F.to_date("ts"))
    inside = ev.withColumn("next", F.lead("user_id").over(Window.partitionBy("day").orderBy("ts", "event_id")))
    days = ev.groupBy("day").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("head"), F.max_by("user_id", F.struct("ts", "event_id")).alias("tail"))
    between = days.select(F.col("tail").alias("user_id"), F.lead("head").over(Window.orderBy("day")).alias("next"))
    return canonical_edges(inside.select("user_id", "next").unionByName(between), vertex(F.col("user_id"), USER), vertex(F.col("next"), USER))


def edges_geo_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = lambda n: load_table(spark, sf_dir, n)
    nation = t("nation").select(vertex(F.col("n_regionkey"), REGION).alias("a"), vertex(F.col("n_nationkey"), NATION).alias("b"))
    cust = t("customer").select(vertex(F.col("c_nationkey"), NATION).alias("a"), vertex(F.col("c_custkey"), CUSTOMER).alias("b"))
    supp = t("supplier").select(vertex(F.col("s_nationkey"), NATION).alias("a"), vertex(F.col("s_suppkey"), SUPPLIER).alias("b"))
    return canonical_edges(nation.unionByName(cust).unionByName(supp), F.col("a"), F.col("b"))


def doc_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Document and line of every trimmed line of LINE_LENGTH characters that stands in two documents or more."""
    trimmed = F.transform(F.split("text", "\n"), lambda x: F.trim(x))
    lines = load_table(spark, sf_dir, "documents").select("doc_id", F.explode(F.array_distinct(trimmed)).alias("line")).filter(F.length("line") >= LINE_LENGTH)
    several = (F.min("doc_id") < F.max("doc_id")) | (F.max("doc_id").isNotNull() & F.bool_or(F.col("doc_id").isNull()))
    shared = lines.groupBy("line").agg(several.alias("several")).filter("several").select("line")
    return lines.join(shared, "line").select("doc_id", "line").distinct()


def edges_doc_line(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _named_edges(doc_lines(spark, sf_dir).select(F.concat(F.lit("d"), F.col("doc_id").cast("string")).alias("a"), F.concat(F.lit("l"), F.col("line")).alias("b")))


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Host of a page's url and path of each of its links, query and fragment cut."""
    pages = load_table(spark, sf_dir, "pages").select(F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("host"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("link"))
    return pages.select("host", F.regexp_extract("link", "^([^?#]*)", 1).alias("path")).filter("host <> '' and path <> ''").distinct()


def edges_page_link(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _named_edges(page_links(spark, sf_dir).select(F.concat(F.lit("h"), F.col("host")).alias("a"), F.concat(F.lit("u"), F.col("path")).alias("b")))


def edges_conv_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Consecutive turns of a conversation: vertices conv_id * 1024 + turn."""
    c = load_table(spark, sf_dir, "conversations").select("conv_id", "turn")
    one = c.select((F.col("conv_id") * 1024 + F.col("turn")).alias("a"), "conv_id", (F.col("turn") + 1).alias("turn"))
    return canonical_edges(one.join(c, ["conv_id", "turn"]), F.col("a"), F.col("conv_id") * 1024 + F.col("turn"))


def _nearest_in_blocks(k: int):
    """For two blocks of vectors, the k nearest in the other block (in its own, for a block with itself) of every vector."""

    def run(t: pa.Table) -> pa.Table:
        t = t.sort_by("vec_id")  # argmax then takes the least id of equal ones
        ids, block, side = t.column("vec_id").to_numpy(), t.column("block").to_numpy(), t.column("low").to_numpy()
        e = np.stack(t.column("e").to_numpy())
        low = np.flatnonzero(block == side)
        high = np.flatnonzero(block != side)
        out = []
        for x, y in ((low, high), (high, low)) if t.column("high")[0].as_py() != side[0] else ((low, low),):
            if not len(x) or not len(y):
                continue
            s = np.round(e[x] @ e[y].T, 6)
            s[ids[x][:, None] == ids[y][None, :]] = -np.inf
            for _ in range(min(k, len(y))):
                best = s.argmax(1)
                value = s[np.arange(len(x)), best]
                ok = value > -np.inf
                out.append((ids[x][ok], ids[y][best[ok]], value[ok]))
                s[np.arange(len(x)), best] = -np.inf
        a, b, v = (np.concatenate(c) for c in zip(*out, strict=True)) if out else (np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))
        return pa.table({"vec_id": pa.array(a, pa.int64()), "other": pa.array(b, pa.int64()), "s": pa.array(v, pa.float64())})

    return run


def edges_embedding_knn(spark: SparkSession, sf_dir: str, k: int = 3, block: int = 2000) -> DataFrame:
    """Pairs of vectors one of which has the other among its k nearest by cosine (rounded to 6 places, then by id).

    Exact: vectors are dealt into blocks of about `block`, and every two blocks meet in a group of their own.
    """
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda s, x: s + x)
    raw = load_table(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("vec_id"), "embedding")
    v = raw.withColumn("norm", F.sqrt(dot(F.col("embedding"), F.col("embedding")))).filter("norm > 0").select("vec_id", F.transform("embedding", lambda x: x.cast("double") / F.col("norm")).alias("e"))
    blocks = max(1, -(-v.count() // block))
    own = v.withColumn("block", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int")).withColumn("with", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    own = own.select("vec_id", "e", "block", F.least("block", "with").alias("low"), F.greatest("block", "with").alias("high"))
    pairs = own.groupBy("low", "high").applyInArrow(_nearest_in_blocks(k), "vec_id long, other long, s double")
    best = Window.partitionBy("vec_id").orderBy(F.desc("s"), "other")
    return canonical_edges(pairs.withColumn("r", F.row_number().over(best)).filter(F.col("r") <= k), F.col("vec_id"), F.col("other"))


#: Derived graphs by name.
GRAPHS = {
    "part_supp": edges_part_supp, "cust_part": edges_cust_part, "cust_supp": edges_cust_supp, "order_part": edges_order_part, "part_copurchase": edges_copurchase,
    "supp_coship": edges_coship, "cust_order": edges_cust_order, "user_prop": edges_user_prop, "user_transition": edges_user_transition, "geo_tree": edges_geo_tree,
    "doc_line": edges_doc_line, "page_link": edges_page_link, "conv_chain": edges_conv_chain, "embedding_knn": edges_embedding_knn,
}


def graph(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return GRAPHS[name](spark, sf_dir)
