"""Vertex orders: `vid: long, measure: long`, compared as (measure, vid). Early vertices are eliminated first.

An order is a key that later steps compare by, never a physical sort of the graph.
"""

from __future__ import annotations

import heapq
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import centrality, kernels
from ..storage import forget, keep

#: Vertices up to which the orders that need the whole graph in a task (betweenness, minimum degree) are computed exactly.
SMALL_GRAPH = 5000
#: Classes of vertices beyond which the searches of exact betweenness are spread over tasks.
ROUND = 1000
#: Edges up to which a task peels what is left of a graph.
KERNEL_EDGES = 1_000_000
#: Vertices up to which a table of them (some 60 bytes each in memory) is copied to the executors to be joined with edges.
COPIED = 2_000_000


def ranked(df: DataFrame, by: list[str], name: str) -> DataFrame:
    """df with a dense rank from 0 in the order of `by` (distinct): a range partition, ranks within it, offsets of the partitions."""
    part = keep(df.repartitionByRange(*by).withColumn("__part", F.spark_partition_id()))
    counts = part.groupBy("__part").agg(F.count("*").alias("__n"))
    offsets = counts.select("__part", F.coalesce(F.sum("__n").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__offset"))
    inside = F.row_number().over(Window.partitionBy("__part").orderBy(*by)) - 1
    return part.withColumn("__in", inside).join(F.broadcast(offsets), "__part").withColumn(name, (F.col("__offset") + F.col("__in")).cast("long")).drop("__part", "__in", "__offset")


def running_before(df: DataFrame, by: list[str], order: list[str], value: str, name: str) -> DataFrame:
    """df with the sum of `value` over the rows of the same group `by` that come earlier in the order (distinct within a group).

    Ranges of (by, order), sums within each, and the sums of a group's earlier ranges: a group may span any number of them.
    """
    part = keep(df.repartitionByRange(*by, *order).withColumn("__range", F.spark_partition_id()))
    before = Window.partitionBy(*by).orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)
    sums = part.groupBy(*by, "__range").agg(F.sum(value).alias("__sum"))
    names = [f"__by{i}" for i in range(len(by))]
    spans = sums.select(F.col("__range").alias("__of"), *[F.col(c).alias(n) for c, n in zip(by, names, strict=True)], F.sum("__sum").over(before).alias("__offset")).filter("__offset is not null")
    inside = F.coalesce(F.sum(value).over(Window.partitionBy("__range", *by).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    match = F.col("__range") == F.col("__of")
    for c, n in zip(by, names, strict=True):
        match = match & F.col(c).eqNullSafe(F.col(n))
    return part.withColumn("__inside", inside).join(spans, match, "left").withColumn(name, F.col("__inside") + F.coalesce("__offset", F.lit(0))).drop("__range", "__of", "__inside", "__offset", *names)


def endpoints(graph: DataFrame) -> DataFrame:
    return graph.select(F.explode(F.array("src", "dst")).alias("vid"))


def _all(order: DataFrame, vertices: DataFrame | None) -> DataFrame:
    """The order with the vertices that have no edge, at measure 0."""
    if vertices is None:
        return order
    return vertices.select("vid").distinct().join(order, "vid", "left").select("vid", F.coalesce("measure", F.lit(0)).cast("long").alias("measure"))


def degree_order(graph: DataFrame, vertices: DataFrame | None = None, descending: bool = False) -> DataFrame:
    """Few neighbours first, so hubs come to stand near the root. Partial counts meet in one shuffle."""
    n = F.count("*").cast("long")
    return _all(endpoints(graph).groupBy("vid").agg((-n if descending else n).alias("measure")), vertices)


def natural_order(graph: DataFrame, vertices: DataFrame | None = None) -> DataFrame:
    return _all(endpoints(graph).distinct().select("vid", F.lit(0).cast("long").alias("measure")), vertices)


def arithmetic_hash(text: Column) -> Column:
    """60 bits of a text's md5 as a number: a hash that any SQL engine has."""
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 15), 16, 10).cast("long")


def random_order(graph: DataFrame, seed: int = 1, vertices: DataFrame | None = None) -> DataFrame:
    every = vertices.select("vid").distinct() if vertices is not None else endpoints(graph).distinct()
    return every.select("vid", arithmetic_hash(F.concat_ws(":", F.lit(seed), "vid")).alias("measure"))


def reverse(order: DataFrame) -> DataFrame:
    """The attack order of an elimination order and back; ties turn too."""
    top = ranked(order, ["measure", "vid"], "rank")
    return top.select("vid", (-F.col("rank")).alias("measure"))


def with_dense_rank(order: DataFrame) -> DataFrame:
    return ranked(order, ["measure", "vid"], "rank")


def order_key(measure: Column, vid: Column) -> Column:
    return F.struct(measure.alias("measure"), vid.alias("vid"))


def external_order(df: DataFrame, vid: str, measure: str) -> DataFrame:
    """An order from elsewhere, such as an earlier analytic; doubles keep their order as integers. Raises where it has ties in vid or nulls."""
    m = F.col(measure)
    if dict(df.dtypes)[measure] in ("double", "float"):
        m = F.round(m * 1e6)
    out = df.select(F.col(vid).cast("long").alias("vid"), m.cast("long").alias("measure"))
    assert_total(out)
    return out


def total_report(order: DataFrame, vertices: DataFrame | None = None) -> DataFrame:
    """One row: rows and distinct vertices of an order, rows with nulls, and how many of `vertices` it lacks."""
    counts = order.agg(F.count("*").alias("rows"), F.count_distinct("vid").alias("vertices"), F.count_if(F.col("vid").isNull() | F.col("measure").isNull()).alias("nulls"))
    if vertices is None:
        return counts.withColumn("missing", F.lit(0).cast("long"))
    return counts.join(F.broadcast(vertices.select("vid").distinct().join(order.select("vid"), "vid", "left_anti").agg(F.count("*").alias("missing"))), F.lit(True))


def assert_total(order: DataFrame, vertices: DataFrame | None = None) -> None:
    """Raises unless every vertex has one place."""
    r = total_report(order, vertices).head()
    if r["rows"] != r["vertices"] or r["nulls"]:
        raise ValueError(f"{r['rows']} rows for {r['vertices']} vertices, {r['nulls']} of them null: no total order")
    if r["missing"]:
        raise ValueError("vertices are missing from the order")


def beside(df: DataFrame, vertices: int | None) -> DataFrame:
    """A table of one row a vertex, to be joined with edges: copied to all executors for up to COPIED vertices, so that the edges stay where they lie."""
    return F.broadcast(df) if vertices is not None and vertices <= COPIED else df


def orient(graph: DataFrame, order: DataFrame, vertices: int | None = None) -> DataFrame:
    """Edges from the earlier to the later endpoint, with both measures: lo, lo_m, hi, hi_m. vertices: their number, where it is known."""
    order = beside(order, vertices)
    a = order.select(F.col("vid").alias("src"), F.col("measure").alias("ms"))
    b = order.select(F.col("vid").alias("dst"), F.col("measure").alias("md"))
    e = graph.join(a, "src").join(b, "dst")
    first = (F.col("ms") < F.col("md")) | ((F.col("ms") == F.col("md")) & (F.col("src") < F.col("dst")))
    pick = lambda x, y: F.when(first, F.col(x)).otherwise(F.col(y))
    return e.select(pick("src", "dst").alias("lo"), pick("ms", "md").alias("lo_m"), pick("dst", "src").alias("hi"), pick("md", "ms").alias("hi_m"))


def _small(graph: DataFrame, limit: int = SMALL_GRAPH) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ids and local edges of a graph that is known to be small; raises where it is not."""
    n = endpoints(graph).distinct().count()
    if n > limit:
        raise ValueError(f"{n} vertices are too many for an exact order; use an approximate one")
    pdf = graph.select("src", "dst").toPandas()
    ids, at = np.unique(np.concatenate([pdf["src"].to_numpy(np.int64), pdf["dst"].to_numpy(np.int64)]), return_inverse=True)
    return ids, at[: len(pdf)], at[len(pdf) :]


def _by_source(graph: DataFrame, ids: np.ndarray, u: np.ndarray, v: np.ndarray, sources: np.ndarray) -> np.ndarray:
    """Dependencies summed over the sources, which are spread over tasks; the adjacency goes along once a worker."""
    spark = graph.sparkSession
    shared = spark.sparkContext.broadcast(kernels.adjacency(u, v, len(ids)))
    n = len(ids)

    def run(batches):
        total = np.zeros(n)
        for pdf in batches:
            total += kernels.betweenness(*shared.value, pdf["id"].tolist())
        yield pd.DataFrame({"v": np.arange(n), "b": total})

    part = spark.createDataFrame(pd.DataFrame({"id": sources})).repartition(max(1, min(len(sources) // 50, 64))).mapInPandas(run, "v long, b double")
    out = np.zeros(n)
    for r in part.groupBy("v").agg(F.sum("b").alias("b")).collect():
        out[r["v"]] = r["b"]
    return out


def _measured(graph: DataFrame, ids: np.ndarray, measure: np.ndarray) -> DataFrame:
    return graph.sparkSession.createDataFrame(pd.DataFrame({"vid": ids.astype(np.int64), "measure": measure.astype(np.int64)}))


def _thousandths(score: np.ndarray) -> np.ndarray:
    """Whole thousandths, so that sums that differ in their last bits only give equal measures."""
    return np.floor(score * 1e3 + 1e-3)


def _neighbours(u: np.ndarray, v: np.ndarray, n: int) -> list[set[int]]:
    near: list[set[int]] = [set() for _ in range(n)]
    for x, y in zip(u.tolist(), v.tolist(), strict=True):
        near[x].add(y)
        near[y].add(x)
    return near


def _spread_searches(spark):
    """centrality.dependencies with the sources dealt to tasks; their sums meet in the tasks' order."""

    def run(*net):
        *net, sources = net
        tasks = max(1, min(2 * spark.sparkContext.defaultParallelism, len(sources) // 50))
        shared = spark.sparkContext.broadcast(net)
        parts = spark.sparkContext.parallelize([sources[t::tasks] for t in range(tasks)], tasks).map(lambda own: centrality.dependencies(*shared.value, own)).collect()
        shared.destroy()
        return sum(parts)

    return run


def betweenness_order(graph: DataFrame, limit: int = SMALL_GRAPH) -> DataFrame:
    """Few shortest paths through a vertex first. Exact, whatever `limit` of vertices is allowed."""
    ids, u, v = _small(graph, limit)
    near, score, left = _neighbours(u, v, len(ids)), np.zeros(len(ids)), np.ones(len(ids), bool)
    for x in range(len(ids)):
        if left[x]:
            own = centrality.betweenness(near, x, _spread_searches(graph.sparkSession), ROUND)
            at = list(own)
            score[at], left[at] = list(own.values()), False
    return _measured(graph, ids, _thousandths(score))


def approx_betweenness_order(graph: DataFrame, pivots: int = 64, seed: int = 1, limit: int = 1_000_000) -> DataFrame:
    """As betweenness_order, from a seeded sample of sources."""
    ids, u, v = _small(graph, limit)
    pick = np.random.default_rng(seed).choice(len(ids), min(pivots, len(ids)), replace=False)
    return _measured(graph, ids, _thousandths(_by_source(graph, ids, u, v, np.sort(pick))))


def sequential_betweenness_order(graph: DataFrame, batch: int = 1, limit: int = SMALL_GRAPH) -> DataFrame:
    """Attack: the vertices of highest betweenness go, it is computed anew, and so on; the first gone is eliminated last.

    Of equal ones the vertex of more edges goes first, then the later id. Only connected parts that lost a vertex are computed
    anew; the others wait in a heap, each with the first `batch` of its vertices.
    """
    ids, u, v = _small(graph, limit)
    n = len(ids)
    near, place, gone = _neighbours(u, v, n), [0] * n, 0
    searches, parts, waiting, number = _spread_searches(graph.sparkSession), {}, [], 0

    def enter(members) -> None:
        nonlocal number
        seen = set()
        for x in members:
            if near[x] and x not in seen:
                score = centrality.betweenness(near, x, searches, ROUND)
                seen.update(score)
                keys = ((-round(s, 6), -len(near[y]), -y) for y, s in score.items())
                parts[number] = [min(keys)] if batch == 1 else heapq.nsmallest(batch, keys), list(score)
                heapq.heappush(waiting, (parts[number][0][0], number, 0))
                number += 1

    enter(range(n))
    while parts:
        lost, of = [], set()
        while waiting and len(lost) < batch:
            key, part, at = heapq.heappop(waiting)
            if part in parts:
                lost.append(-key[2])
                of.add(part)
                if at + 1 < len(parts[part][0]):
                    heapq.heappush(waiting, (parts[part][0][at + 1], part, at + 1))
        for x in lost:
            place[x], gone = n - gone, gone + 1
            for y in near[x]:
                near[y].discard(x)
            near[x] = set()
        for part in sorted(of):
            enter(parts.pop(part)[1])
    for x in reversed(range(n)):  # what is left has no edges: by id, later ids gone first
        if not place[x]:
            place[x], gone = n - gone, gone + 1
    return _measured(graph, ids, np.array(place, np.int64))


def _core_in_task(edges: DataFrame, core: int) -> DataFrame:
    """vid and core of what is left of a graph when all vertices of a core number under `core` are gone, in one task."""

    def run(batches):
        parts = [b for b in batches if b.num_rows]
        if not parts:
            return
        t = pa.Table.from_batches(parts)
        a, b = t.column("src").to_numpy(), t.column("dst").to_numpy()
        ids, at = np.unique(np.concatenate([a, b]), return_inverse=True)
        got = kernels.core_numbers(*kernels.adjacency(at[: len(a)], at[len(a) :], len(ids)))
        yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(np.maximum(got, core).astype(np.int32))], names=["vid", "core"])

    return edges.coalesce(1).mapInArrow(run, "vid long, core int")


def kcore_order(graph: DataFrame, kernel_edges: int = KERNEL_EDGES) -> DataFrame:
    """By core number, then degree: peel all vertices under the present core until none is, raise the core.

    Rounds go on until no edge is left; once at most `kernel_edges` are, a task does the rest.
    """
    edges = keep(graph.select("src", "dst"))
    degree = keep(degree_order(edges).withColumnRenamed("measure", "degree"))
    left, core, done = edges, 1, []
    while True:
        n = left.count()
        if n <= kernel_edges:
            done.append(_core_in_task(left, core))
            break
        here = keep(degree_order(left))
        core = max(core, here.agg(F.min("measure")).head()[0])
        peel = keep(here.filter(F.col("measure") <= core).select("vid"))
        later = keep(left.join(peel.withColumnRenamed("vid", "src"), "src", "left_anti").join(peel.withColumnRenamed("vid", "dst"), "dst", "left_anti").select("src", "dst"))
        # vertices without an edge left, peeled or with all neighbours peeled, are of this core
        done.append(keep(here.join(endpoints(later).distinct(), "vid", "left_anti").select("vid", F.lit(core).alias("core"))))
        if len(done) == 20:
            done = [keep(reduce(DataFrame.unionByName, done))]
        forget(here, peel, *([left] if left is not edges else []))
        left = later
    return degree.join(reduce(DataFrame.unionByName, done), "vid").select("vid", (F.col("core").cast("long") * (1 << 32) + F.col("degree")).alias("measure"))


def order_from_partition(graph: DataFrame, parts: DataFrame) -> DataFrame:
    """Boundary vertices of a vertex partition last, so that they stand as separators over the parts; then by degree."""
    a, b = parts.select(F.col("vid").alias("src"), F.col("part").alias("pa")), parts.select(F.col("vid").alias("dst"), F.col("part").alias("pb"))
    crossing = graph.join(a, "src").join(b, "dst").withColumn("x", (F.col("pa") != F.col("pb")).cast("long"))
    edge = endpoints(crossing.filter("x = 1")).distinct().withColumn("edge", F.lit(1))
    return degree_order(graph).join(edge, "vid", "left").select("vid", (F.coalesce("edge", F.lit(0)).cast("long") * (1 << 40) + F.col("measure")).alias("measure"))


def min_degree_order(graph: DataFrame) -> DataFrame:
    """The fill-graph heuristic for width, on small graphs, for comparison."""
    ids, u, v = _small(graph)
    taken = kernels.min_degree(u, v, len(ids))
    place = np.empty(len(ids), np.int64)
    place[taken] = np.arange(len(ids))
    return _measured(graph, ids, place)


#: Orders by name, each from a graph alone.
ORDERS = {
    "degree": degree_order, "reverse_degree": lambda g: degree_order(g, descending=True), "natural": natural_order, "random": random_order, "betweenness": betweenness_order,
    "sequential_betweenness": sequential_betweenness_order, "approx_betweenness": approx_betweenness_order, "kcore": kcore_order, "min_degree": min_degree_order,
}
