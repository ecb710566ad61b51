"""Connected components of a link table by repeated contraction, without a driver or single-task step over all links."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import forget, keep


#: Links that a task holds at once; tasks that share the links of one node.
HELD, SHARED = 1 << 21, 64


def _stars(batches):
    """The links of a task, HELD at a time, replaced by one from each node to the least node that they reach among them."""
    held, n = [], 0
    for b in batches:
        if b.num_rows:
            held.append(b)
            n += b.num_rows
        if n >= HELD:
            yield _star(pa.Table.from_batches(held))
            held, n = [], 0
    if held:
        yield _star(pa.Table.from_batches(held))


def _star(t: pa.Table) -> pa.RecordBatch:
    a, b = t.column("a").to_numpy(), t.column("b").to_numpy()
    name, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    u, v = at[: len(a)], at[len(a) :]
    top = np.arange(len(name))
    while True:  # least label of the neighbours, then labels of labels, until nothing changes
        new = top.copy()
        np.minimum.at(new, u, top[v])
        np.minimum.at(new, v, top[u])
        new = np.minimum(new, new[new])
        if (new == top).all():
            break
        np.minimum.at(new, top, new)
        top = new
    ok = top != np.arange(len(name))
    return pa.RecordBatch.from_arrays([pa.array(name[top[ok]]), pa.array(name[ok])], names=["a", "b"])


def components(links: DataFrame) -> DataFrame:
    """node and root (the least node of its component) of every node in `links` (columns a, b).

    Links first shrink to stars within tasks, dealt by either end; the links of one node go to up to SHARED tasks. What
    is left is contracted by `contract`.
    """
    links = links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).filter("a < b")
    for end, other in (("b", "a"), ("a", "b")):
        links = links.repartition(F.col(end), F.pmod(F.xxhash64(other), F.lit(SHARED))).mapInArrow(_stars, "a long, b long")
    return contract(links)


def contract(links: DataFrame) -> DataFrame:
    """node and root of every node in `links` (a < b), however the links lie in tasks.

    Each round every node hangs on its least smaller neighbour, the trees of that shrink to their tops by doubling, and
    every link moves to the tops of both its ends, so no link is lost. A top without a tree of its own has a smaller
    neighbour in the next round; so two rounds halve the nodes that still have links.
    """
    edges = keep(links.distinct())
    nodes = keep(edges.select(F.col("a").alias("node")).unionByName(edges.select(F.col("b").alias("node"))).distinct().select("node", F.col("node").alias("root")))
    while not edges.isEmpty():
        up = keep(edges.groupBy(F.col("b").alias("child")).agg(F.min("a").alias("top")))
        while True:
            further = up.select(F.col("child").alias("top"), F.col("top").alias("further"))
            if up.join(further, "top", "left_semi").isEmpty():
                break
            nearer = keep(up.join(further, "top", "left").select("child", F.coalesce("further", "top").alias("top")))
            forget(up)
            up = nearer
        top = lambda end: up.select(F.col("child").alias(end), F.col("top").alias(f"{end}_top"))  # noqa: B023, E731
        a, b = F.coalesce("a_top", "a"), F.col("b_top")
        moved = edges.join(top("b"), "b").join(top("a"), "a", "left").select(F.least(a, b).alias("a"), F.greatest(a, b).alias("b"))
        later = keep(moved.filter("a < b").distinct())
        nodes_later = keep(nodes.join(top("root"), "root", "left").select("node", F.coalesce("root_top", "root").alias("root")))
        forget(edges, nodes, up)
        edges, nodes = later, nodes_later
    return nodes
