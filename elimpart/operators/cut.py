"""Cutting an annotated tree into pieces of bounded weight, packing the pieces, and carrying parts back to the graph."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import baselines, kernels
from ..storage import forget, keep
from .order import arithmetic_hash, beside
from .tree import arrays, in_one_task

PIECES = "vid long, piece long"
#: What the cut of a whole tree gives: the last three columns on the row of a piece's top vertex, of the piece.
CUT = "vid long, piece long, part int, weight long, vertices long, cost long, oversized boolean"
_CUT = [c.split()[0] for c in CUT.split(", ")]
#: Pieces that the driver packs; beyond, light pieces are first dealt into GROUPS groups a part.
MAX_PIECES, GROUPS = 1_000_000, 1000
#: Vertices of trees that are cut exactly for costs of any shape; vertices of trees that one task partitions by levels.
KNAPSACK_VERTICES, MULTILEVEL_VERTICES = 5000, 5_000_000


def max_piece_weight(total: int, k: int, b: float, grain: int = 1) -> float:
    """The most that a piece may weigh: a part's share with its slack, divided by the grain."""
    return (1 + b) * total / k / grain


def _weighed(annotated: DataFrame, weight: str) -> DataFrame:
    return annotated if weight == "edges" else annotated.withColumn("weight", F.lit(1).cast("long")).withColumn("subtree_weight", F.col("subt"))


def _cut_table(vid, parent, top, part, weight, cost, limit) -> pa.Table:
    """CUT rows: sums of the pieces on their top vertices' rows; cost is that of the tree edge over the top."""
    n = len(vid)
    is_top = top == np.arange(n)
    heavy = np.bincount(top, weights=weight, minlength=n).astype(np.int64)
    only = lambda x: pa.array(x, mask=~is_top)
    return pa.table([pa.array(vid), pa.array(vid[top]), pa.array(part.astype(np.int32)), only(heavy), only(np.bincount(top, minlength=n).astype(np.int64)), only(np.where(parent >= 0, cost, 0).astype(np.int64)), only(heavy > limit)], names=_CUT)


def cut_and_pack(annotated: DataFrame, k: int, b: float, grain: int = 4, method: str = "ffd", weight: str = "edges", turns: int | None = None) -> DataFrame:
    """The cheapest cut of a tree into light pieces, and the pieces' parts, in one task: CUT rows.

    Pieces become finer until the parts weigh (1 + b) times their share at most; with `turns`, so many grains are tried, by
    `method` alone.
    """

    search = {} if turns is None else {"finer": turns, "then": ()}

    def work(table: pa.Table) -> pa.Table:
        vid, parent, w, supr = arrays(table, "weight", "supr")
        top, tops, part, limit = kernels.cut_and_pack(vid, parent, w, k, b, grain, method, **search)
        at = np.zeros(len(vid), np.int64)
        at[tops] = part
        return _cut_table(vid, parent, top, at[top], w, supr - 1, limit)

    return in_one_task(_weighed(annotated, weight).select("vid", "measure", "parent", "weight", "supr"), work, CUT)


def cut_tree(annotated: DataFrame, limit: float, weight: str = "edges", strategy: str = "kernel") -> DataFrame:
    """vid, piece: the top vertex of each vertex's piece. weight "vertex" counts vertices instead of edges.

    kernel: the whole tree in one task; skeleton: only vertices whose subtree is heavier than the limit go to that task
    (no piece begins inside a lighter one but at its top), the rest take their piece from there by pointer doubling.
    """
    t = _weighed(annotated, weight)

    def work(table: pa.Table) -> pa.Table:
        vid, parent, w = arrays(table, "weight")
        return pa.table([vid, vid[kernels.cut_forest(parent, w, limit)]], names=["vid", "piece"])

    if strategy == "kernel":
        return in_one_task(t.select("vid", "measure", "parent", "weight"), work, PIECES)
    heavy = keep(t.filter(F.col("subtree_weight") > limit).select("vid", "measure", "parent", "weight"))
    top_of = heavy.select(F.col("vid").alias("parent"))
    light = t.filter(F.col("subtree_weight") <= limit)
    fringe = keep(light.join(top_of, "parent", "left_semi").select("vid", "measure", "parent", F.col("subtree_weight").alias("weight")))
    skeleton = in_one_task(heavy.unionByName(fringe), work, PIECES)
    roots = light.filter("parent is null").select("vid", F.col("vid").alias("piece"))
    known = keep(skeleton.unionByName(roots))
    walk = keep(light.select("vid", "parent").join(known, "vid", "left").select("vid", F.when(F.col("piece").isNull(), F.col("parent")).alias("up"), "piece"))
    while True:
        live = walk.filter("piece is null")
        if live.isEmpty():
            break
        far = walk.select(F.col("vid").alias("up"), F.col("up").alias("further"), F.col("piece").alias("found"))
        later = keep(walk.filter("piece is not null").unionByName(live.join(far, "up").select("vid", F.when(F.col("found").isNull(), F.col("further")).alias("up"), F.col("found").alias("piece"))))
        forget(walk)
        walk = later
    return known.join(heavy, "vid", "left_semi").unionByName(walk.select("vid", "piece"))


def piece_table(pieces: DataFrame, annotated: DataFrame, limit: float | None = None) -> DataFrame:
    """piece, weight, vertices, cost (length of the path from the vertex it hangs on, 0 for a root's piece), oversized."""
    own = annotated.select("vid", "weight", "parent", "supr")
    top = own.select(F.col("vid").alias("piece"), F.when(F.col("parent").isNull(), 0).otherwise(F.col("supr") - 1).cast("long").alias("cost"))
    out = pieces.join(own.select("vid", "weight"), "vid").groupBy("piece").agg(F.sum("weight").alias("weight"), F.count("*").alias("vertices")).join(top, "piece")
    return out.withColumn("oversized", F.lit(False) if limit is None else F.col("weight") > limit)


def pieces_from_cut(cut: DataFrame) -> DataFrame:
    """piece_table of CUT rows."""
    return cut.filter(F.col("weight").isNotNull()).select("piece", "weight", "vertices", "cost", "oversized")


def _sized(table: DataFrame, size: str) -> tuple[np.ndarray, np.ndarray]:
    t = table.select("piece", size).toArrow()
    piece, w = (t.column(c).to_numpy() for c in ("piece", size))
    order = np.argsort(piece, kind="stable")
    return piece[order], w[order]


def _packed(spark, piece: np.ndarray, part: np.ndarray) -> DataFrame:
    return spark.createDataFrame(pa.table([pa.array(piece, pa.int64()), pa.array(part.astype(np.int32))], names=["piece", "part"])) if len(piece) else spark.createDataFrame([], "piece long, part int")


def pack(table: DataFrame, k: int, b: float, method: str = "ffd", size: str = "weight", most: int = MAX_PIECES) -> DataFrame:
    """piece, part: pieces in k bins of (1 + b) times their share; what fits nowhere goes to the lightest bin.

    The driver packs up to `most` pieces. Of more, those of a GROUPS-th of a part's share or less are dealt by hash into
    GROUPS * k groups, and the groups are packed with the others: no more than 2 * GROUPS * k rows, however many pieces.
    """
    spark = table.sparkSession
    total, n = table.agg(F.coalesce(F.sum(size), F.lit(0)), F.count("*")).head()
    limit = (1 + b) * total / k
    if n <= most:
        piece, w = _sized(table, size)
        return _packed(spark, piece, kernels.pack(w, k, limit, method))
    light = F.col(size) <= total / k / GROUPS
    group = F.pmod(F.xxhash64("piece"), F.lit(GROUPS * k))
    sums = table.filter(light).groupBy(group.alias("group")).agg(F.sum(size).alias(size)).toArrow()
    piece, w = _sized(table.filter(~light), size)
    names, many = (sums.column(c).to_numpy() for c in ("group", size))
    part = kernels.pack(np.concatenate([w, many]), k, limit, method)
    of = _packed(spark, names, part[len(piece) :]).withColumnRenamed("piece", "group")
    dealt = table.filter(light).select("piece", group.alias("group")).join(F.broadcast(of), "group").select("piece", "part")
    return _packed(spark, piece, part[: len(piece)]).unionByName(dealt)


def pack_exact(table: DataFrame, k: int, b: float, rounds: int = 20, size: str = "weight") -> tuple[DataFrame, float]:
    """pack with b raised until every piece fits without going over; the parts and the b that it took."""
    n = table.count()
    if n > MAX_PIECES:
        raise ValueError(f"{n} pieces are too many to pack exactly")
    piece, w = _sized(table, size)
    share = w.sum() / k
    for _ in range(rounds):
        part = kernels.pack(w, k, (1 + b) * share)
        load = np.bincount(part, weights=w, minlength=k)
        if load.max() <= (1 + b) * share:
            break
        b = load.max() / share - 1
    return _packed(table.sparkSession, piece, part), b


def vertex_parts(pieces: DataFrame, packed: DataFrame) -> DataFrame:
    """vid, part of the tree's vertices."""
    return pieces.join(packed, "piece").select("vid", "part")


#: Cost of cutting the tree edge over a vertex, and what a vertex weighs, by objective.
OBJECTIVES = {
    "lower": lambda supr, subt: supr - 1,
    "higher": lambda supr, subt: subt,
    "vertex": lambda supr, subt: subt + supr - 1,
}


def objective_cut(annotated: DataFrame, k: int, b: float, objective: str, method: str = "auto", grain: int = 4, vertices: int | None = None) -> DataFrame:
    """CUT rows for costs that do not fall toward the root, in one task.

    objective "vertex": vertices in parts, a cut edge (x, z) costs |subt(x)| + |supr(z)|; "higher": edges with their later
    ends, |subt(x)|; the column `weight` holds the vertices' weights. method "knapsack": the cheapest cut into pieces of a
    part's share or, where they do not pack, finer ones (up to KNAPSACK_VERTICES); "multilevel": the tree as a weighted
    graph, coarsened and refined (up to MULTILEVEL_VERTICES). auto takes the cheaper of those that the size allows,
    among the balanced ones if there are any.
    """
    n = annotated.count() if vertices is None else vertices
    if n > (KNAPSACK_VERTICES if method == "knapsack" else MULTILEVEL_VERTICES):
        raise ValueError(f"{n} vertices are too many for this objective; partition by the lower endpoint")
    which = [method] if method != "auto" else ["multilevel"] + ["knapsack"] * (n <= KNAPSACK_VERTICES)

    def work(table: pa.Table) -> pa.Table:
        vid, parent, w, supr, subt = arrays(table, "weight", "supr", "subt")
        cost = np.where(parent >= 0, OBJECTIVES[objective](supr, subt), 0)
        found = []
        for m in which:
            if m == "knapsack":
                top, part = _knapsack_parts(vid, parent, w, cost, k, b, grain)
            else:
                kid = np.flatnonzero(parent >= 0)
                part = baselines.multilevel(kid, parent[kid], len(vid), k, b, "cut", w, cost=cost[kid])
                top = kernels.pieces_of(parent, part)
            over = np.bincount(part, weights=w, minlength=k).max() > max((1 + b) * w.sum() / k, w.max())
            found.append((bool(over), float(cost[top == np.arange(len(top))].sum()), len(found), top, part))
        _, _, _, top, part = min(found)
        return _cut_table(vid, parent, top, part, w, cost, (1 + b) * w.sum() / k)

    return in_one_task(annotated.select("vid", "measure", "parent", "weight", "supr", "subt"), work, CUT)


def _knapsack_parts(vid, parent, w, cost, k, b, grain) -> tuple[np.ndarray, np.ndarray]:
    """Tops and parts of the vertices by the cheapest cut, its pieces made finer until they pack."""
    share, best = w.sum() / k, None
    for g in range(grain if k > 1 else 1):
        limit = max(1, int((1 + b) * share / (1 << g)))
        _, top = kernels.tree_knapsack(parent, cost, limit, w)
        tops = np.flatnonzero(top == np.arange(len(vid)))
        tops = tops[np.argsort(vid[tops], kind="stable")]
        heavy = np.bincount(top, weights=w, minlength=len(vid)).astype(np.int64)[tops]
        bins = kernels.pack(heavy, k, (1 + b) * share)
        load = np.bincount(bins, weights=heavy, minlength=k).max()
        if best is None or load < best[0]:
            at = np.zeros(len(vid), np.int64)
            at[tops] = bins
            best = load, top, at[top]
        if load <= (1 + b) * share:
            break
    return best[1:]


def translate_edges(oriented: DataFrame, parts: DataFrame, mode: str = "lower", vertices: int | None = None) -> DataFrame:
    """src, dst, part: an edge goes to the part of its earlier endpoint ("lower") or of its later ("higher")."""
    end = "lo" if mode == "lower" else "hi"
    return oriented.join(beside(parts.withColumnRenamed("vid", end), vertices), end).select(F.least("lo", "hi").alias("src"), F.greatest("lo", "hi").alias("dst"), "part")


def translate_vertices(parts: DataFrame) -> DataFrame:
    """vid, part: a vertex of the graph goes where it stands in the tree."""
    return parts.select("vid", "part")


def vertex_to_edge_parts(graph: DataFrame, parts: DataFrame, order: DataFrame, seed: int = 1, vertices: int | None = None) -> DataFrame:
    """A vertex partition's edges: each to one end's part, drawn by a hash, the end of lower degree the likelier.

    vertices: their number, where it is known; the parts are then stored first, as a copied table must not wait for their making.
    """
    d = order.select("vid", F.abs("measure").cast("double").alias("d")).join(parts, "vid")
    if vertices is not None:
        d = beside(keep(d), vertices)
    a, b = (d.select(F.col("vid").alias(v), F.col("d").alias(f"d_{v}"), F.col("part").alias(f"p_{v}")) for v in ("src", "dst"))
    r = F.pmod(arithmetic_hash(F.concat_ws(":", F.lit(seed), "src", "dst")), F.lit(1_000_003)).cast("double") / 1_000_003.0
    return graph.join(a, "src").join(b, "dst").select("src", "dst", F.when(r < F.col("d_dst") / (F.col("d_src") + F.col("d_dst")), F.col("p_src")).otherwise(F.col("p_dst")).alias("part"))


def knapsack_cut(annotated: DataFrame, limit: int, mode: str = "vertex") -> tuple[DataFrame, float]:
    """The cheapest cut into pieces of weight `limit` for costs that do not fall toward the root, up to KNAPSACK_VERTICES; vid and piece, and the cost."""
    n = annotated.count()
    if n > KNAPSACK_VERTICES:
        raise ValueError(f"{n} vertices are too many for the exact cut")
    vid, parent, w, supr, subt = arrays(annotated.toArrow(), "weight", "supr", "subt")
    total, top = kernels.tree_knapsack(parent, OBJECTIVES[mode](supr, subt), limit, np.ones_like(w) if mode == "vertex" else w)
    return annotated.sparkSession.createDataFrame(pd.DataFrame({"vid": vid, "piece": vid[top]}), PIECES), total
