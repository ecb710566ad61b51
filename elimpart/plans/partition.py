"""From a graph to parts: order, tree, cut, pack, translate."""

from __future__ import annotations

import time
from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import cut, metrics, order as orders, tree as trees
from ..storage import forget, keep

#: Pieces a part, on average: finer pieces pack within the balance.
GRAIN = 4


@dataclass
class Prepared:
    """A graph with its order, oriented edges and annotated tree; serves any number of parts."""

    graph: DataFrame
    order: DataFrame
    oriented: DataFrame
    annotated: DataFrame
    vertices: int
    seconds: dict = field(default_factory=dict)

    @cached_property
    def edges(self) -> int:
        return self.oriented.count()

    def close(self) -> None:
        """Deletes the stored tables of the preparation; partitions from it that are not stored yet go with them."""
        forget(self.order, self.oriented, self.annotated)


@dataclass
class Partition:
    """parts: src, dst, part (or vid, part); pieces: piece, weight, vertices, cost, oversized; vertices: vid, piece, part."""

    parts: DataFrame
    pieces: DataFrame
    prepared: Prepared
    vertices: DataFrame
    seconds: dict = field(default_factory=dict)


def prepare(graph: DataFrame, order: str | DataFrame = "degree", vertices: DataFrame | None = None, strategy: str = "auto", w: int | None = None, annotation: str = "auto", **options) -> Prepared:
    """The part of the work that does not depend on the number of parts. Phases are cut by tables in the shared folder, and timed;
    "tree" is map, reduce and annotation in one job."""
    seconds, at = {}, time.perf_counter()

    def lap(name: str) -> None:
        nonlocal at
        seconds[name], at = time.perf_counter() - at, time.perf_counter()

    g = graph if hasattr(graph, "_kept_at") else keep(graph)  # a stored graph is not stored again
    lap("load")
    o = keep(orders.degree_order(g, vertices) if order == "degree" else orders.ORDERS[order](g) if isinstance(order, str) else order)
    lap("sort")
    n = o.count()
    e = keep(orders.orient(g, o, n))
    lap("orient")
    one_task = annotation == "kernel" or (annotation == "auto" and n <= trees.SINGLE_TASK_VERTICES)
    rows = trees.reduced(g, o, w=w, strategy=strategy, oriented=e, vertices=n, merged=not one_task, **options)
    a = keep(trees.annotate_reduced(rows, o, e) if one_task else trees.annotate(trees.finished(rows, o), e, "doubling"))
    lap("tree")
    return Prepared(g, o, e, a, n, seconds)


def partition_prepared(p: Prepared, k: int, b: float = 0.03, grain: int = GRAIN, method: str = "ffd", mode: str = "lower", cut_strategy: str = "auto", cut_weight: str = "edges", turns: int | None = None) -> Partition:
    """Edge partition in k parts from a prepared tree.

    mode "lower": an edge goes with its earlier end, pieces are cut as late as their weight allows; "higher": with its later end,
    which needs cuts for costs that rise toward the root. cut_strategy auto: the whole tree in a task for up to
    SINGLE_TASK_VERTICES, else its skeleton; either makes pieces finer until the parts keep within (1 + b) times their share.
    turns: only so many grains, packed by `method` alone, as SQL does; the parts may then miss their balance.
    """
    at = time.perf_counter()
    if cut_strategy == "auto":
        cut_strategy = "kernel" if p.vertices <= trees.SINGLE_TASK_VERTICES else "skeleton"
    if mode == "higher":
        later = trees.edge_weights(p.annotated.drop("weight"), p.oriented, "hi")
        done = keep(cut.objective_cut(later, k, b, "higher", method if method in ("knapsack", "multilevel") else "auto", grain, p.vertices))
    elif cut_strategy == "kernel":
        done = keep(cut.cut_and_pack(p.annotated, k, b, grain, method, cut_weight, turns))
    else:
        done = _by_skeleton(p, k, b, grain, method, cut_weight, turns or 7)
    parts = cut.translate_edges(p.oriented, done.select("vid", "part"), mode, p.vertices)
    return Partition(parts, cut.pieces_from_cut(done), p, done.select("vid", "piece", "part"), {"cut": time.perf_counter() - at})


def _by_skeleton(p: Prepared, k: int, b: float, grain: int, method: str, weight: str, finer: int = 7) -> DataFrame:
    """As cut_and_pack, for trees that no task holds: cut by skeleton, pieces packed by the driver."""
    total, best = p.edges if weight == "edges" else p.vertices, None
    a = p.annotated if weight == "edges" else p.annotated.withColumn("weight", F.lit(1).cast("long"))
    for turn in range(finer if k > 1 else 1):
        limit = cut.max_piece_weight(total, k, b, grain << turn if k > 1 else 1)
        pieces = keep(cut.cut_tree(p.annotated, limit, weight, "skeleton"))
        table = keep(cut.piece_table(pieces, a, limit))
        packed = keep(cut.pack(table, k, b, method))
        load = table.join(packed, "piece").groupBy("part").agg(F.sum("weight").alias("n")).agg(F.coalesce(F.max("n"), F.lit(0))).head()[0]
        if best is None or load < best[0]:
            forget(*(best[1:] if best else ()))
            best = load, pieces, table, packed
        else:
            forget(pieces, table, packed)
        if load <= (1 + b) * total / k:
            break
    _, pieces, table, packed = best
    tops = table.join(packed, "piece").select(F.col("piece").alias("vid"), "part", "weight", "vertices", "cost", "oversized")
    parts = cut.vertex_parts(pieces, packed).withColumnRenamed("part", "of")
    done = keep(pieces.join(parts, "vid").join(tops.drop("part"), "vid", "left").select("vid", "piece", F.col("of").alias("part"), "weight", "vertices", "cost", "oversized"))
    forget(pieces, table, packed)
    return done


def partition_edges(graph: DataFrame, k: int, b: float = 0.03, order: str | DataFrame = "degree", **options) -> Partition:
    """The flagship: every edge to one of k parts of at most (1 + b) times their share, unless one vertex's edges weigh more."""
    own = {n: options.pop(n) for n in ("grain", "method", "mode", "cut_strategy", "cut_weight") if n in options}
    return partition_prepared(prepare(graph, order, **options), k, b, **own)


def partition_many(graph: DataFrame, ks: list[int], turns: int | None = None, **options) -> dict[int, Partition]:
    """Several numbers of parts from one tree."""
    p = prepare(graph, **options)
    return {k: partition_prepared(p, k, turns=turns) for k in ks}


def partition_vertices(graph: DataFrame, k: int, b: float = 0.03, order: str | DataFrame = "degree", method: str = "auto", **options) -> Partition:
    """Every vertex to one of k parts: the tree cut at the least cost of |subt| + |supr| a cut, exactly or by levels."""
    return partition_vertices_prepared(prepare(graph, order, **options), k, b, method)


def partition_vertices_prepared(p: Prepared, k: int, b: float = 0.03, method: str = "auto") -> Partition:
    """Vertex partition in k parts from a prepared tree."""
    done = keep(cut.objective_cut(p.annotated.withColumn("weight", F.lit(1).cast("long")), k, b, "vertex", method, vertices=p.vertices))
    return Partition(cut.translate_vertices(done), cut.pieces_from_cut(done), p, done.select("vid", "piece", "part"))


def measures(p: Partition, k: int) -> DataFrame:
    """volume, bound, imbalance, pieces, depth of an edge partition."""
    parts = keep(p.parts)
    one = metrics.edge_volume(parts)
    for other in (metrics.volume_bound(p.pieces), metrics.balance(parts, k), metrics.piece_stats(p.pieces).select("pieces"), trees.tree_depth(p.prepared.annotated)):
        one = one.join(F.broadcast(other), F.lit(True))
    return one
