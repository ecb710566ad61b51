"""Elimination trees: construction by distributed reduction, annotation, checks.

A tree is `vid: long, measure: long, parent: long`, parent null at roots; a vertex without edges is a root.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import kernels
from ..storage import forget, keep
from .order import orient, running_before

#: Edges in a task's memory at once; rows that one last task may merge; vertices that one task may annotate and cut;
#: vertices of graphs that the construction with fill takes.
MAX_EDGES_PER_TASK = 4_000_000
SINGLE_TASK_ROWS = 20_000_000
SINGLE_TASK_VERTICES = 20_000_000
GAME_VERTICES = 20_000

EDGES = "split int, lo long, lo_m long, hi long, hi_m long"
_NAMES = ["split", "lo", "lo_m", "hi", "hi_m"]


def _forest(table: pa.Table) -> pa.Table:
    """The forest of some edges, as edges from child to parent with their measures."""
    lo, lo_m, hi, hi_m = (table.column(c).to_numpy() for c in _NAMES[1:])
    n = len(lo)
    vid, m, rank = kernels.local_ranks(np.concatenate([lo, hi]), np.concatenate([lo_m, hi_m]))
    parent = kernels.eliminate(rank[:n], rank[n:], len(vid))
    child = np.flatnonzero(parent >= 0)
    up = parent[child]
    return pa.table([pa.array(vid[child]), pa.array(m[child]), pa.array(vid[up]), pa.array(m[up])], names=_NAMES[1:])


def _reducer(limit: int):
    """One forest of a task's edges. Working sets of `limit` edges are reduced one after another, each with the forest so far."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n, most = [], 0, limit
        for batch in batches:
            if batch.num_rows:
                held.append(pa.Table.from_batches([batch]).select(_NAMES[1:]))
                n += batch.num_rows
            if n >= most:
                held = [_forest(pa.concat_tables(held))]
                n = held[0].num_rows
                most = max(limit, 2 * n)
        if not n:
            return
        out = _forest(pa.concat_tables(held))
        split = TaskContext.get().partitionId()
        for batch in out.to_batches(1 << 16):
            yield pa.RecordBatch.from_arrays([pa.array(np.full(batch.num_rows, split, np.int32)), *batch.columns], names=_NAMES)

    return run


def map_trees(edges: DataFrame, max_edges_per_task: int = MAX_EDGES_PER_TASK) -> DataFrame:
    """One forest a partition of oriented edges; the partitions are the splits of the graph, however large they are."""
    return edges.select(F.lit(0).alias("split"), *_NAMES[1:]).mapInArrow(_reducer(max_edges_per_task), EDGES)


def merge_trees(trees: DataFrame, splits: int, fan_in: int = 8, max_edges_per_task: int = MAX_EDGES_PER_TASK, down_to: int = 1) -> DataFrame:
    """Rounds of joint reduction of `fan_in` splits each, down to one (or to `down_to`): block b of a round is its partition b."""
    while splits > down_to:
        block = F.floor(F.col("split") / fan_in).cast("int")
        splits = -(-splits // fan_in)
        trees = trees.repartitionById(splits, block).mapInArrow(_reducer(max_edges_per_task), EDGES)
    return trees


def split_edges(edges: DataFrame, w: int, split: str = "random") -> DataFrame:
    """Oriented edges in w splits: "random" (round robin), "contiguous" (ranges of the earlier endpoint), "by_lower" (hashed by it)."""
    if split == "contiguous":
        return edges.repartitionByRange(w, "lo", "hi")
    if split == "by_lower":
        return edges.repartition(w, "lo")
    if split == "random":
        return edges.repartition(w, F.xxhash64("lo", "hi"))
    raise ValueError(split)


def finished(rows: DataFrame, order: DataFrame) -> DataFrame:
    """The tree of merged forest rows, with the vertices that have no parent."""
    return order.select("vid", "measure").join(rows.select(F.col("lo").alias("vid"), F.col("hi").alias("parent")), "vid", "left")


def elimination_tree(
    graph: DataFrame, order: DataFrame, w: int | None = None, fan_in: int = 8, strategy: str = "auto", split: str | None = None, max_edges_per_task: int = MAX_EDGES_PER_TASK,
    oriented: DataFrame | None = None, vertices: int | None = None, single: int = SINGLE_TASK_ROWS,
) -> DataFrame:
    """The elimination tree of graph in the order: `reduced` rows, and the vertices without a parent."""
    return finished(reduced(graph, order, w, fan_in, strategy, split, max_edges_per_task, oriented, vertices, single), order)


def reduced(
    graph: DataFrame, order: DataFrame, w: int | None = None, fan_in: int = 8, strategy: str = "auto", split: str | None = None, max_edges_per_task: int = MAX_EDGES_PER_TASK,
    oriented: DataFrame | None = None, vertices: int | None = None, single: int = SINGLE_TASK_ROWS, merged: bool = True,
) -> DataFrame:
    """The tree's edges (lo, its parent hi, with measures), by one of four ways to the same tree.

    Without `merged`, the kernel's last round is left to annotate_reduced: the rows are those of up to fan_in forests.

    kernel: a forest a split, merged in rounds to one task; hybrid: hashed by earlier endpoint and reduced again, to the
    fixpoint if need be; rewrite: relational rounds, no kernel at all; msf: Boruvka rounds to a spanning forest first.
    auto: kernel where the last merge has `single` rows at most, which the number of vertices bounds, else hybrid.
    With w None the splits are the partitions as they lie; a task holds about max_edges_per_task edges at once.
    """
    edges = keep(orient(graph, order)) if oriented is None else oriented
    if strategy == "rewrite":
        return _rewrite(edges)
    if strategy == "msf":
        edges = spanning_edges(edges)
    if strategy == "auto":
        n = order.count() if vertices is None else vertices
        strategy = "kernel" if fan_in * n <= single else "hybrid"
    if strategy == "hybrid":
        return _hybrid(edges, w, single, max_edges_per_task)
    if split or w:
        edges = split_edges(edges, w or max(1, -(-edges.count() // max_edges_per_task)), split or "random")
    trees = map_trees(edges, max_edges_per_task)
    n = w or max(1, trees.rdd.getNumPartitions())
    return merge_trees(trees, n, fan_in, max_edges_per_task, 1 if merged else fan_in)


def _hybrid(edges: DataFrame, w: int | None, single: int = SINGLE_TASK_ROWS, max_edges_per_task: int = MAX_EDGES_PER_TASK, max_rounds: int = 1000) -> DataFrame:
    """A round by earlier endpoint leaves each such vertex one edge and hands the others upward; rows = distinct earlier endpoints means it is the tree."""
    w = w or max(8, -(-edges.count() // max_edges_per_task))
    rows = keep(map_trees(edges.repartition(w, "lo"), max_edges_per_task))
    for r in range(max_rounds):
        n, lower = rows.agg(F.count("*"), F.count_distinct("lo")).head()
        if n == lower:
            return rows
        if n <= single:
            return merge_trees(rows, w, max_edges_per_task=max_edges_per_task)
        later = keep(rows.repartition(w, "lo" if r % 2 == 0 else "hi").mapInArrow(_reducer(max_edges_per_task), EDGES))
        forget(rows)
        rows = later
    raise RuntimeError("the reduction did not reach its fixpoint")


def _rewrite(edges: DataFrame, max_rounds: int = 100_000) -> DataFrame:
    """Each vertex keeps the edge to its earliest later neighbour and hands its other edges to that neighbour, until all have one."""
    e = keep(edges.distinct())
    hi = F.struct(F.col("hi_m"), F.col("hi"))
    for _ in range(max_rounds):
        least = e.groupBy("lo").agg(F.min(hi).alias("p"), F.count("*").alias("n"))
        if least.filter("n > 1").isEmpty():
            return e
        both = e.join(least.select("lo", "p"), "lo")
        stay = (F.col("hi") == F.col("p.hi")) & (F.col("hi_m") == F.col("p.hi_m"))
        later = keep(both.select(F.when(stay, F.col("lo")).otherwise(F.col("p.hi")).alias("lo"), F.when(stay, F.col("lo_m")).otherwise(F.col("p.hi_m")).alias("lo_m"), "hi", "hi_m").distinct())
        forget(e)
        e = later
    raise RuntimeError("the rewriting did not end")


def spanning_edges(edges: DataFrame, rounds: int = 3) -> DataFrame:
    """Edges that Boruvka rounds leave: those chosen, and those that still join different groups."""
    e = keep(edges.withColumn("a", F.col("lo")).withColumn("b", F.col("hi")))
    chosen = None  # tables of the rounds hold what was chosen, so they stay
    weight = F.struct("hi_m", "hi", "lo_m", "lo")
    for _ in range(rounds):
        ends = e.select(F.col("a").alias("g"), weight.alias("w"), F.col("b").alias("o")).unionByName(e.select(F.col("b").alias("g"), weight.alias("w"), F.col("a").alias("o")))
        best = keep(ends.groupBy("g").agg(F.min(F.struct("w", "o")).alias("m")).select("g", "m.w.*", F.col("m.o").alias("o")))
        pick = best.select("lo", "lo_m", "hi", "hi_m").distinct()
        chosen = pick if chosen is None else chosen.unionByName(pick)
        hook = keep(best.join(best.select(F.col("g").alias("o"), F.col("o").alias("oo")), "o").select("g", F.when((F.col("oo") == F.col("g")) & (F.col("g") < F.col("o")), F.col("g")).otherwise(F.col("o")).alias("up")))
        while True:
            more = keep(hook.join(hook.select(F.col("g").alias("up"), F.col("up").alias("top")), "up").select("g", F.col("top").alias("up"), (F.col("top") != F.col("up")).alias("moved")))
            forget(hook)
            hook = more
            if more.filter("moved").isEmpty():
                break
        e = keep(e.join(hook.select(F.col("g").alias("a"), F.col("up").alias("ta")), "a").join(hook.select(F.col("g").alias("b"), F.col("up").alias("tb")), "b").filter("ta <> tb").select("lo", "lo_m", "hi", "hi_m", F.col("ta").alias("a"), F.col("tb").alias("b")))
        if e.isEmpty():
            break
    return chosen.unionByName(e.select("lo", "lo_m", "hi", "hi_m")).distinct()


def extend_tree(tree: DataFrame, new_edges: DataFrame, order: DataFrame, **options) -> DataFrame:
    """The tree of the old graph and the new edges, from the old tree and the new edges alone; the order is the same."""
    old = tree.filter("parent is not null").select(F.least("vid", "parent").alias("src"), F.greatest("vid", "parent").alias("dst"))
    return elimination_tree(old.unionByName(new_edges.select("src", "dst")).distinct(), order, **options)


def elimination_game(graph: DataFrame, order: DataFrame) -> tuple[DataFrame, DataFrame, int]:
    """Tree, filled graph (src, dst, is_fill) and largest later neighbourhood, by the construction with fill; up to GAME_VERTICES."""
    spark = graph.sparkSession
    n = order.count()
    if n > GAME_VERTICES:
        raise ValueError(f"{n} vertices are too many for the construction with fill")
    pdf = orient(graph, order).toPandas()
    o = order.toPandas()
    vid, m, rank = kernels.local_ranks(o["vid"].to_numpy(np.int64), o["measure"].to_numpy(np.int64))
    of = dict(zip(vid.tolist(), range(len(vid)), strict=True))
    lo, hi = (np.array([of[x] for x in pdf[c]], np.int64) for c in ("lo", "hi"))
    parent, fill, width = kernels.elimination_game(lo, hi, len(vid))
    tree = spark.createDataFrame([(int(v), int(x), int(vid[p]) if p >= 0 else None) for v, x, p in zip(vid, m, parent, strict=True)], "vid long, measure long, parent long")
    rows = [(int(min(vid[a], vid[b])), int(max(vid[a], vid[b])), False) for a, b in zip(lo, hi, strict=True)] + [(int(min(vid[a], vid[b])), int(max(vid[a], vid[b])), True) for a, b in fill]
    return tree, spark.createDataFrame(rows, "src long, dst long, is_fill boolean"), width


# --- annotation

ANNOTATED = "vid long, measure long, parent long, weight long, supr long, subt long, subtree_weight long, root long, pre long"


def counted(oriented: DataFrame, end: str = "lo") -> DataFrame:
    """vid, weight of the vertices with edges to later ones (with end "hi": to earlier ones): how many."""
    return oriented.groupBy(F.col(end).alias("vid")).agg(F.count("*").alias("weight"))


def edge_weights(tree: DataFrame, oriented: DataFrame | None, end: str = "lo", weights: DataFrame | None = None) -> DataFrame:
    """tree with weight, a vertex's number of edges to later vertices (with end "hi": to earlier ones); the sum is the number of edges.
    weights: `counted`, where it is stored already."""
    return tree.join(counted(oriented, end) if weights is None else weights, "vid", "left").withColumn("weight", F.coalesce("weight", F.lit(0)).cast("long"))


def _finder(vid: np.ndarray):
    """A function from ids to their places in vid, -1 where they have none: a table where ids lie dense, else by search."""
    if not len(vid):
        return lambda ids: np.full(len(ids), -1)
    low, high = int(vid.min()), int(vid.max())
    if high - low <= 8 * len(vid) + (1 << 20):
        table = np.full(high - low + 1, -1, np.int32)
        table[vid - low] = np.arange(len(vid))
        return lambda ids: np.where((ids >= low) & (ids <= high), table[np.clip(ids, low, high) - low], -1).astype(np.int64)
    by = np.argsort(vid)
    known = vid[by]

    def find(ids: np.ndarray) -> np.ndarray:
        at = np.minimum(np.searchsorted(known, ids), len(known) - 1)
        return np.where(known[at] == ids, by[at], -1)

    return find


def arrays(table: pa.Table, *more: str) -> tuple[np.ndarray, ...]:
    """vid, parent ranks (-1 at roots) and further columns in rank order. Ids stay 64-bit integers throughout."""
    vid, m = (table.column(c).to_numpy() for c in ("vid", "measure"))
    order = np.lexsort((vid, m))
    vid = vid[order]
    up = table.column("parent").combine_chunks().take(pa.array(order))
    none, up = up.is_null().to_numpy(zero_copy_only=False), up.fill_null(0).to_numpy()
    parent = _finder(vid)(up)
    if (parent[~none] < 0).any():
        raise ValueError("a parent is no vertex of the tree")
    parent[none] = -1
    kernels.ascending(parent)
    return (vid, parent, *[table.column(c).to_numpy()[order] for c in more])


def in_one_task(df: DataFrame, work, schema: str) -> DataFrame:
    """work(table) -> table over all rows of df in one task; no rows give none."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [b for b in batches if b.num_rows]
        if parts:
            yield from work(pa.Table.from_batches(parts)).to_batches(1 << 16)

    return df.repartition(1).mapInArrow(run, schema)


def annotate(tree: DataFrame, oriented: DataFrame | None = None, strategy: str = "auto", vertices: int | None = None, single: int = SINGLE_TASK_VERTICES, weights: DataFrame | None = None) -> DataFrame:
    """weight, supr (vertices to the root), subt (vertices below), subtree_weight, root and pre (walk number) of every vertex.

    kernel: one pass over parent arrays in one task; doubling: about log(depth) joins, any size; auto: kernel for up to
    `single` vertices. weights: `counted`, where it is stored already.
    """
    if strategy == "auto":
        strategy = "kernel" if (tree.count() if vertices is None else vertices) <= single else "doubling"
    t = edge_weights(tree, oriented, weights=weights) if oriented is not None else tree.withColumn("weight", F.lit(0).cast("long"))
    if strategy == "doubling":
        return _doubling(keep(t))

    return in_one_task(t.select("vid", "measure", "parent", "weight"), _annotated, ANNOTATED)


_ANNOTATED = [c.split()[0] for c in ANNOTATED.split(", ")]


def _annotated(table: pa.Table) -> pa.Table:
    vid, parent, m, weight = arrays(table, "measure", "weight")
    peeled = kernels.peel(parent)
    subt = kernels.subtree_sums(parent, np.ones(len(vid), np.int64), peeled)
    up = pa.array(vid[parent], mask=parent < 0)
    return pa.table([vid, m, up, weight, kernels.root_paths(parent, peeled), subt, kernels.subtree_sums(parent, weight, peeled), vid[kernels.roots(parent, peeled)], kernels.preorder(parent, subt, peeled)], names=_ANNOTATED)


def annotate_reduced(rows: DataFrame, order: DataFrame, oriented: DataFrame) -> DataFrame:
    """annotate of `reduced` rows (also of several forests) for trees of one task: order, forests and weights meet there, not in joins."""
    part = lambda kind, df, vid, x: df.select(F.lit(kind).alias("kind"), F.col(vid).alias("vid"), F.col(x).cast("long").alias("x"))
    weights = oriented.groupBy("lo").agg(F.count("*").alias("n"))
    every = part(0, order, "vid", "measure").unionByName(part(1, rows, "lo", "hi")).unionByName(part(2, weights, "lo", "n"))

    def work(table: pa.Table) -> pa.Table:
        kind, v, x = (table.column(c).to_numpy() for c in ("kind", "vid", "x"))
        vid, m = v[kind == 0], x[kind == 0]
        place = np.lexsort((vid, m))
        vid, m = vid[place], m[place]
        find = _finder(vid)

        def rank(ids: np.ndarray) -> np.ndarray:
            at = find(ids)
            if (at < 0).any():
                raise ValueError("an edge's end has no place in the order")
            return at

        parent = kernels.eliminate(rank(v[kind == 1]), rank(x[kind == 1]), len(vid))
        weight = np.zeros(len(vid), np.int64)
        weight[rank(v[kind == 2])] = x[kind == 2]
        return _annotated(pa.table([pa.array(vid), pa.array(m), pa.array(vid[parent], mask=parent < 0) if len(vid) else pa.array([], pa.int64()), pa.array(weight)], names=["vid", "measure", "parent", "weight"]))

    return in_one_task(every, work, ANNOTATED)


def _doubling(tree: DataFrame) -> DataFrame:
    """Pointers jump twice as far each round; sums travel along to the ancestors they reach. Vertices that have arrived move no more."""
    jump = keep(tree.select("vid", F.col("parent").alias("up"), F.lit(1).cast("long").alias("supr"), F.col("vid").alias("root")))
    sums = keep(tree.select("vid", F.lit(1).cast("long").alias("subt"), F.col("weight").alias("subtree_weight")))
    while True:
        live = jump.filter("up is not null")
        if live.isEmpty():
            break
        lift = live.select("vid", F.col("up").alias("to")).join(sums, "vid").groupBy("to").agg(F.sum("subt").alias("s"), F.sum("subtree_weight").alias("w"))
        more = keep(sums.join(lift, sums["vid"] == lift["to"], "left").select("vid", (F.col("subt") + F.coalesce("s", F.lit(0))).alias("subt"), (F.col("subtree_weight") + F.coalesce("w", F.lit(0))).alias("subtree_weight")))
        far = jump.select(F.col("vid").alias("up"), F.col("up").alias("further"), F.col("supr").alias("more"), F.col("root").alias("top"))
        moved = live.join(far, "up").select("vid", F.col("further").alias("up"), (F.col("supr") + F.col("more")).alias("supr"), F.col("top").alias("root"))
        later = keep(jump.filter("up is null").unionByName(moved))
        forget(sums, jump)
        sums, jump = more, later
    both = keep(tree.join(jump.select("vid", "supr", "root"), "vid").join(sums, "vid"))
    forget(sums, jump)
    # a vertex's walk number is its parent's, one more, and the sizes of the siblings before it
    steps = running_before(both.select("vid", F.col("parent").alias("up"), "measure", "subt"), ["up"], ["measure", "vid"], "subt", "earlier")
    walk = keep(steps.select("vid", "up", (F.col("earlier") + F.when(F.col("up").isNull(), 0).otherwise(1)).alias("pre")))
    while True:
        live = walk.filter("up is not null")
        if live.isEmpty():
            break
        far = walk.select(F.col("vid").alias("up"), F.col("up").alias("further"), F.col("pre").alias("more"))
        later = keep(walk.filter("up is null").unionByName(live.join(far, "up").select("vid", F.col("further").alias("up"), (F.col("pre") + F.col("more")).alias("pre"))))
        forget(walk)
        walk = later
    return both.join(walk.select("vid", "pre"), "vid").select(*_ANNOTATED)


def tree_depth(annotated: DataFrame) -> DataFrame:
    return annotated.agg(F.max("supr").alias("depth"))


def level_histogram(annotated: DataFrame) -> DataFrame:
    """Vertices at each depth: independent sets of the graph."""
    return annotated.groupBy("supr").agg(F.count("*").alias("vertices"))


def attack_curve(annotated: DataFrame) -> DataFrame:
    """removed, largest: size of the largest component when all but the first r vertices in elimination order are deleted.

    A vertex's component among those up to it is its subtree, so the curve is a running maximum: of ranges, then within them.
    """
    from .order import ranked

    r = ranked(annotated.select("vid", "measure", "subt"), ["measure", "vid"], "rank").withColumn("block", F.floor(F.col("rank") / 100_000))
    tops = r.groupBy("block").agg(F.max("subt").alias("top"))
    before = tops.select("block", F.coalesce(F.max("top").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    inside = F.max("subt").over(Window.partitionBy("block").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0))
    return r.withColumn("inside", inside).join(F.broadcast(before), "block").select((F.col("rank") + 1).alias("kept"), F.greatest("inside", "before").alias("largest"))


# --- checks: each returns the violations

def check_elimination(annotated: DataFrame, graph: DataFrame) -> DataFrame:
    """Edges whose ends are not ancestor and descendant, by walk numbers."""
    t = annotated.select("vid", "pre", "subt")
    a, b = (t.select(*[F.col(c).alias(f"{c}_{x}") for c in ("vid", "pre", "subt")]) for x in "ab")
    e = graph.join(a, F.col("src") == F.col("vid_a")).join(b, F.col("dst") == F.col("vid_b"))
    under = F.col("pre_b").between(F.col("pre_a"), F.col("pre_a") + F.col("subt_a") - 1) | F.col("pre_a").between(F.col("pre_b"), F.col("pre_b") + F.col("subt_b") - 1)
    return e.filter(~under).select("src", "dst")


def check_siblings(annotated: DataFrame, graph: DataFrame) -> DataFrame:
    """src, dst, z of the edges that join the subtrees of two children of one vertex z, the lowest that both ends hang on."""
    bad = check_elimination(annotated, graph)
    t = annotated.select("vid", "pre", "root")
    ends = bad.join(t.select(F.col("vid").alias("src"), F.col("pre").alias("a"), F.col("root").alias("ra")), "src").join(t.select(F.col("vid").alias("dst"), F.col("pre").alias("b"), F.col("root").alias("rb")), "dst").filter("ra = rb")
    over = annotated.select(F.col("vid").alias("z"), F.col("root").alias("ra"), F.col("pre").alias("from"), (F.col("pre") + F.col("subt")).alias("to"), "supr")
    both = (F.col("a") >= F.col("from")) & (F.col("a") < F.col("to")) & (F.col("b") >= F.col("from")) & (F.col("b") < F.col("to"))
    return ends.join(over, "ra").filter(both).groupBy("src", "dst").agg(F.max_by("z", "supr").alias("z"))


def check_order(tree: DataFrame, order: DataFrame) -> DataFrame:
    """Vertices that do not come before their parents."""
    o = order.select(F.col("vid").alias("parent"), F.col("measure").alias("up"))
    return tree.filter("parent is not null").join(o, "parent").filter(~((F.col("measure") < F.col("up")) | ((F.col("measure") == F.col("up")) & (F.col("vid") < F.col("parent"))))).select("vid", "parent")


def check_separator(annotated: DataFrame, graph: DataFrame, z: int) -> DataFrame:
    """Edges that still join the subtrees of different children of z after the path from z to its root is deleted."""
    row = annotated.filter(F.col("vid") == z).select("pre", "subt").head()
    below = annotated.filter((F.col("pre") > row["pre"]) & (F.col("pre") < row["pre"] + row["subt"])).select("vid", "pre")
    kids = annotated.filter(F.col("parent") == z).select(F.col("vid").alias("kid"), F.col("pre").alias("from"), (F.col("pre") + F.col("subt") - 1).alias("to"))
    owner = below.join(kids, F.col("pre").between(F.col("from"), F.col("to"))).select("vid", "kid")
    a, b = owner.select(F.col("vid").alias("src"), F.col("kid").alias("ka")), owner.select(F.col("vid").alias("dst"), F.col("kid").alias("kb"))
    return graph.join(a, "src").join(b, "dst").filter("ka <> kb").select("src", "dst")


def fill_stats(filled: DataFrame, order: DataFrame) -> DataFrame:
    """Edges of the filled graph, how many are fill, and the largest later neighbourhood."""
    later = orient(filled.select("src", "dst"), order).groupBy("lo").agg(F.count("*").alias("n"))
    return filled.agg(F.count("*").alias("edges"), F.count_if("is_fill").alias("fill")).join(F.broadcast(later.agg(F.max("n").alias("width"))), F.lit(True))
