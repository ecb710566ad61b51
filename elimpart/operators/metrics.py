"""Cost and balance measures of edge partitions (src, dst, part) and vertex partitions (vid, part). Each is a one-row table unless said."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def incidences(edge_parts: DataFrame) -> DataFrame:
    """Distinct (vid, part): where a vertex has an edge. Repeats meet before the shuffle."""
    return edge_parts.select(F.explode(F.array("src", "dst")).alias("vid"), "part").distinct()


def edge_volume(edge_parts: DataFrame) -> DataFrame:
    """Communication volume: over vertices with edges, the parts that touch them less one."""
    n = incidences(edge_parts).groupBy("vid").agg(F.count("*").alias("n"))
    return n.agg(F.coalesce(F.sum(F.col("n") - 1), F.lit(0)).alias("volume"))


def volume_by_part(edge_parts: DataFrame) -> DataFrame:
    """part, separators: vertices that touch the part and a later one too; the sum is the volume."""
    i = incidences(edge_parts)
    last = i.groupBy("vid").agg(F.max("part").alias("last"))
    return i.join(last, "vid").groupBy("part").agg(F.count_if(F.col("part") < F.col("last")).alias("separators"))


def replicas(edge_parts: DataFrame) -> DataFrame:
    """vid, replicas: parts that hold an instance of each vertex."""
    return incidences(edge_parts).groupBy("vid").agg(F.count("*").alias("replicas"))


def replication_factor(edge_parts: DataFrame) -> DataFrame:
    return replicas(edge_parts).agg(F.round(F.avg("replicas"), 6).alias("replication_factor"))


def edge_volume_norm(edge_parts: DataFrame) -> DataFrame:
    """Volume over the number of edges."""
    m = edge_parts.agg(F.count("*").alias("m"))
    return edge_volume(edge_parts).join(F.broadcast(m), F.lit(True)).select(F.round(F.col("volume") / F.col("m"), 6).alias("volume_per_edge"))


def vertex_volume(graph: DataFrame, parts: DataFrame) -> DataFrame:
    """Volume of a vertex partition: distinct parts over a vertex and its neighbours, less one, summed."""
    both = graph.select("src", "dst").unionByName(graph.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    near = both.join(parts.select(F.col("vid").alias("dst"), "part"), "dst").select(F.col("src").alias("vid"), "part")
    n = near.unionByName(parts.select("vid", "part")).distinct().groupBy("vid").agg(F.count("*").alias("n"))
    return n.agg(F.coalesce(F.sum(F.col("n") - 1), F.lit(0)).alias("volume"))


def edge_cut(graph: DataFrame, parts: DataFrame) -> DataFrame:
    a, b = (parts.select(F.col("vid").alias(v), F.col("part").alias(f"p_{v}")) for v in ("src", "dst"))
    return graph.join(a, "src").join(b, "dst").agg(F.count_if(F.col("p_src") != F.col("p_dst")).alias("cut"))


def balance(parts: DataFrame, k: int) -> DataFrame:
    """Largest part over the mean part, less one; empty parts count."""
    n = parts.groupBy("part").agg(F.count("*").alias("n"))
    return n.agg(F.round(F.max("n") * k / F.sum("n") - 1, 6).alias("imbalance"))


def part_sizes(parts: DataFrame, k: int) -> DataFrame:
    """part, n of all k parts."""
    every = parts.sparkSession.range(k).select(F.col("id").cast("int").alias("part"))
    return every.join(parts.groupBy("part").agg(F.count("*").alias("n")), "part", "left").select("part", F.coalesce("n", F.lit(0)).alias("n"))


def volume_bound(pieces_table: DataFrame) -> DataFrame:
    """Upper bound of the volume: path lengths above the cut tree edges, summed."""
    return pieces_table.agg(F.coalesce(F.sum("cost"), F.lit(0)).alias("bound"))


def piece_stats(pieces_table: DataFrame) -> DataFrame:
    return pieces_table.agg(F.count("*").alias("pieces"), F.count_if("oversized").alias("oversized"), F.max("weight").alias("heaviest"))


def tree_stats(annotated: DataFrame) -> DataFrame:
    return annotated.agg(F.count("*").alias("vertices"), F.count_if(F.col("parent").isNull()).alias("trees"), F.max("supr").alias("depth"))


def split_profile(edges: DataFrame, split=None) -> DataFrame:
    """split, edges, vertices of every split: a column, or the partitions of the edge table."""
    e = edges.withColumn("split", F.spark_partition_id() if split is None else split)
    return e.select("split", F.explode(F.array("src", "dst")).alias("vid")).groupBy("split").agg((F.count("*") / 2).cast("long").alias("edges"), F.count_distinct("vid").alias("vertices"))


def size_ratio(graph: DataFrame, tree: DataFrame) -> DataFrame:
    """Rows and bytes (96 bits an edge, a 64-bit parent a vertex) of graph and tree."""
    m, n = graph.agg(F.count("*").alias("edges")), tree.agg(F.count("*").alias("vertices"))
    return m.join(F.broadcast(n), F.lit(True)).select("edges", "vertices", (F.col("edges") * 12).alias("graph_bytes"), (F.col("vertices") * 8).alias("tree_bytes"), F.round(F.col("edges") * 12 / (F.col("vertices") * 8), 6).alias("ratio"))


def predict_cost(n: int, m: int, w: int, n_split: int | None = None, alpha: float = 4.0) -> float:
    """Steps of the reduction on w workers: a split's vertices and edges, then log w merges of forests of n."""
    n_split = min(n, 2 * m // w) if n_split is None else n_split
    return n_split + alpha * m / w + math.log2(max(w, 1)) * (n + alpha * n)


def bound_report(edge_parts: DataFrame, pieces_table: DataFrame, annotated: DataFrame) -> DataFrame:
    """volume, bound, their ratio (tightness), and the coarse bound pieces * depth."""
    one = edge_volume(edge_parts)
    for other in (volume_bound(pieces_table), piece_stats(pieces_table).select("pieces"), annotated.agg(F.max("supr").alias("depth"))):
        one = one.join(F.broadcast(other), F.lit(True))
    return one.select("volume", "bound", F.round(F.col("volume") / F.greatest("bound", F.lit(1)), 6).alias("tightness"), (F.col("pieces") * F.col("depth")).alias("coarse"))


def split_invariance(one: DataFrame, other: DataFrame) -> DataFrame:
    """Rows in which two trees differ, counted both ways."""
    a, b = one.select("vid", "parent"), other.select("vid", "parent")
    return a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count("*").alias("differences"))


def order_sensitivity(runs: DataFrame) -> DataFrame:
    """algo, least, largest, spread of `volume` over the orders of a run table."""
    return runs.groupBy("algo").agg(F.min("volume").alias("least"), F.max("volume").alias("largest"), F.round(F.stddev_pop("volume"), 3).alias("spread"))


def compare(runs: DataFrame, baseline: str, measure: str) -> DataFrame:
    """Each run's measure over that of the baseline with the same graph and k; null where that is 0."""
    base = runs.filter(F.col("algo") == baseline).select("graph", "k", F.col(measure).alias("base"))
    return runs.join(base, ["graph", "k"]).select("graph", "k", "algo", F.round(F.try_divide(F.col(measure), F.col("base")), 6).alias("ratio"))
