"""Partitioners to compare with. Stateless ones are expressions; one-pass and multilevel ones are serial kernels in one task."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import baselines as kernels
from ..functions.kernels import adjacency
from ..storage import forget, keep
from .order import ORDERS, arithmetic_hash, endpoints, running_before

EDGE_PARTS = "src long, dst long, part int"
#: Edges of graphs that one task partitions by levels; vertices of the core that the joins leave to it.
ONE_TASK_EDGES, CORE = 40_000_000, 30_000


def _whole(batches: Iterator[pd.DataFrame]) -> pd.DataFrame | None:
    parts = [p for p in batches if len(p)]
    return pd.concat(parts, ignore_index=True) if parts else None


#: Modulus of the arithmetic hashes: ids that share a factor with the number of parts still spread.
PRIME = 1_000_003


def _spread(x):
    return F.pmod(x, F.lit(PRIME))


def hash_edges(graph: DataFrame, k: int, seed: int | None = None) -> DataFrame:
    """Edges by hash; without a seed by an arithmetic one that any SQL engine has."""
    h = F.pmod(_spread(F.pmod("src", F.lit(PRIME)) * 7919 + F.pmod("dst", F.lit(PRIME)) * 104729), F.lit(k)) if seed is None else F.pmod(F.xxhash64("src", "dst", F.lit(seed)), F.lit(k))
    return graph.select("src", "dst", h.cast("int").alias("part"))


def hash_vertices(graph: DataFrame, k: int) -> DataFrame:
    """Edges by the hash of the smaller id."""
    return graph.select("src", "dst", F.pmod(_spread(F.pmod("src", F.lit(PRIME)) * 7919), F.lit(k)).cast("int").alias("part"))


def hub_split(oriented: DataFrame, k: int, threshold: int) -> DataFrame:
    """A vertex under the threshold keeps its edges together; the edges between hubs scatter by their other end."""
    h = lambda c: F.pmod(_spread(F.pmod(c, F.lit(PRIME)) * 7919), F.lit(k)).cast("int")
    return oriented.select(F.least("lo", "hi").alias("src"), F.greatest("lo", "hi").alias("dst"), F.when(F.col("lo_m") < threshold, h("lo")).otherwise(h("hi")).alias("part"))


def sorted_chunks(oriented: DataFrame, order: DataFrame, k: int) -> DataFrame:
    """Vertices in order, cut where the running number of their edges to later ones passes a k-th: what a tree is on dense graphs."""
    w = keep(order.join(oriented.groupBy(F.col("lo").alias("vid")).agg(F.count("*").alias("w")), "vid"))
    total = w.agg(F.coalesce(F.sum("w"), F.lit(0))).head()[0]
    running = running_before(w, [], ["measure", "vid"], "w", "before")
    parts = running.select(F.col("vid").alias("lo"), F.floor(F.col("before") * k / F.lit(max(total, 1))).cast("int").alias("part"))
    return oriented.join(parts, "lo").select(F.least("lo", "hi").alias("src"), F.greatest("lo", "hi").alias("dst"), "part")


def _in_order(graph: DataFrame, order: str, seed: int = 1) -> DataFrame:
    """Edges with their place in the stream, from the order of their ends."""
    if order == "natural":
        return graph.select("src", "dst", F.struct(F.lit(0).cast("long"), F.col("src"), F.col("dst")).alias("seq"))
    if order == "random":
        return graph.select("src", "dst", F.struct(arithmetic_hash(F.concat_ws(":", F.lit(seed), "src", "dst")), F.col("src"), F.col("dst")).alias("seq"))
    o = ORDERS[order](graph).select(F.col("vid").alias("src"), "measure")
    return graph.join(o, "src").select("src", "dst", F.struct("measure", "src", "dst").alias("seq"))


def _local(pdf: pd.DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    ids, place = _places([(pdf["src"].to_numpy(np.int64), pdf["dst"].to_numpy(np.int64))])
    return ids, place(pdf["src"].to_numpy(np.int64)), place(pdf["dst"].to_numpy(np.int64))


def _places(chunks: list[tuple[np.ndarray, np.ndarray]]):
    """The distinct ids of edges, ascending, and a function from ids to their places: a table where they lie dense, else by search."""
    m = sum(len(u) for u, _ in chunks)
    if not m:
        return np.zeros(0, np.int64), lambda x: x
    low, high = min(int(x.min()) for c in chunks for x in c), max(int(x.max()) for c in chunks for x in c)
    if high - low > 8 * m + (1 << 20):
        ids = np.unique(np.concatenate([np.unique(np.concatenate(c)) for c in chunks])).astype(np.int64)
        return ids, lambda x: np.searchsorted(ids, x)
    there = np.zeros(high - low + 1, bool)
    for c in chunks:
        for x in c:
            there[x - low] = True
    table = np.cumsum(there) - 1
    return np.flatnonzero(there) + low, lambda x: table[x - low]


def _chunks(batches: Iterator[pa.RecordBatch], most: int = 1 << 20) -> list[tuple[np.ndarray, np.ndarray]]:
    """src and dst of a task's edges, about `most` edges a chunk, in 32 bits where the ids allow it."""
    out, held, n = [], [], 0

    def close() -> None:
        nonlocal held, n
        pair = tuple(np.concatenate([b.column(c).to_numpy() for b in held]) for c in (0, 1))
        small = all(-(1 << 31) <= int(x.min()) and int(x.max()) < 1 << 31 for x in pair)
        out.append(tuple(x.astype(np.int32) for x in pair) if small else pair)
        held, n = [], 0

    for batch in batches:
        if batch.num_rows:
            held.append(batch)
            n += batch.num_rows
        if n >= most:
            close()
    if n:
        close()
    return out


def _one_task(graph: DataFrame, order: str, seed: int) -> DataFrame:
    return _in_order(graph, order, seed).coalesce(1).sortWithinPartitions("seq").select("src", "dst")


def _sequence(ids: np.ndarray, degree: np.ndarray, order: str, seed: int) -> np.ndarray:
    """The vertices in stream order."""
    n = len(ids)
    if order == "natural":
        return np.arange(n)
    if order == "random":
        return np.lexsort((np.arange(n), [int(hashlib.md5(f"{seed}:{x}".encode()).hexdigest()[:15], 16) for x in ids.tolist()]))
    return np.lexsort((np.arange(n), {"degree": degree, "reverse_degree": -degree}[order]))


def stream_vertices_many(graph: DataFrame, ks: tuple[int, ...], order: str = "natural", gamma: float = 1.5, slack: float = 0.1, seed: int = 1) -> DataFrame:
    """k, vid, part, seconds: stream_vertices of objective "cut" for several numbers of parts from one reading of the graph.

    seconds: of the stream into k parts alone, the same in all its rows. The one task holds eight bytes an edge.
    """
    def run(batches):
        chunks = _chunks(batches)
        if not chunks:
            return
        ids, place = _places(chunks)
        n, m = len(ids), sum(len(u) for u, _ in chunks)
        degree = np.zeros(n, np.int64)
        if order in ("degree", "reverse_degree"):
            for c in chunks:
                for x in c:
                    degree += np.bincount(place(x), minlength=n)
        sequence = _sequence(ids, degree, order, seed)
        turn = np.empty(n, np.int64)
        turn[sequence] = np.arange(n)
        codes, at = np.empty(m, np.int64), 0
        while chunks:
            u, v = (turn[place(x)] for x in chunks.pop())
            codes[at : at + len(u)] = np.maximum(u, v) << 32 | np.minimum(u, v)
            at += len(u)
        codes.sort()
        vid = ids[sequence]
        for k, (part, seconds) in zip(ks, kernels.stream_cut(codes, n, ks, gamma, slack), strict=True):
            out = pa.table([pa.array(np.full(n, k, np.int32)), pa.array(vid), pa.array(part), pa.array(np.full(n, seconds))], names=["k", "vid", "part", "seconds"])
            yield from out.to_batches(1 << 16)

    return graph.select("src", "dst").coalesce(1).mapInArrow(run, "k int, vid long, part int, seconds double")


def stream_vertices(graph: DataFrame, k: int, order: str = "natural", gamma: float = 1.5, slack: float = 0.1, objective: str = "cut", seed: int = 1) -> DataFrame:
    """vid, part by one pass over the vertices in an order. Serial: one task holds the graph."""
    if objective == "cut":
        return stream_vertices_many(graph, (k,), order, gamma, slack, seed).select("vid", "part")

    def run(batches):
        pdf = _whole(batches)
        if pdf is None:
            return
        ids, u, v = _local(pdf)
        n = len(ids)
        sequence = _sequence(ids, np.bincount(np.concatenate([u, v]), minlength=n), order, seed)
        part = kernels.stream_vertices(*adjacency(u, v, n), k, sequence, gamma, slack, objective)
        yield pd.DataFrame({"vid": ids, "part": part.astype(np.int32)})

    return graph.select("src", "dst").coalesce(1).mapInPandas(run, "vid long, part int")  # the kernel's rows of neighbours are sorted


def stream_edges(graph: DataFrame, k: int, order: str = "natural", b: float = 0.03, seed: int = 1) -> DataFrame:
    """src, dst, part by one pass over the edges in an order. Serial."""
    def run(batches):
        pdf = _whole(batches)
        if pdf is None:
            return
        ids, u, v = _local(pdf)
        yield pdf.assign(part=kernels.stream_edges(u, v, len(ids), k, b).astype(np.int32))

    return _one_task(graph, order, seed).mapInPandas(run, EDGE_PARTS)


def greedy_ingress(graph: DataFrame, k: int, streams: int = 1, order: str = "natural", seed: int = 1) -> DataFrame:
    """src, dst, part by the loader's case rule; several streams keep states of their own, one is exact and serial."""
    def run(batches):
        pdf = _whole(batches)
        if pdf is None:
            return
        ids, u, v = _local(pdf)
        yield pdf.assign(part=kernels.greedy_ingress(u, v, np.bincount(np.concatenate([u, v]), minlength=len(ids)), k).astype(np.int32))

    rows = _in_order(graph, order, seed)
    rows = rows.coalesce(1) if streams == 1 else rows.repartition(streams, F.xxhash64("src", "dst"))
    return rows.sortWithinPartitions("seq").select("src", "dst").mapInPandas(run, EDGE_PARTS)


def multilevel(graph: DataFrame, k: int, b: float = 0.03, objective: str = "cut", seed: int = 3, weights: DataFrame | None = None, strategy: str = "auto") -> DataFrame:
    """vid, part by coarsening, partitioning the core and refining. weights: vid, weight (1 if missing).

    task: one task holds the graph; spread: matching rounds and moves are joins, only the core goes to one task; auto:
    task for up to ONE_TASK_EDGES edges.
    """
    if strategy == "auto":
        strategy = "task" if graph.count() <= ONE_TASK_EDGES else "spread"
    if strategy == "spread":
        return _spread_levels(graph, k, b, objective, seed, weights)
    if weights is None:
        def plain(batches):
            chunks = _chunks(batches)
            if not chunks:
                return
            ids, place = _places(chunks)
            codes, at = np.empty(sum(len(u) for u, _ in chunks), np.int64), 0
            while chunks:
                u, v = (place(x) for x in chunks.pop())
                codes[at : at + len(u)] = u << 32 | v
                at += len(u)
            codes.sort()  # the kernel draws by the edges' places
            u, v = codes >> 32, codes & 0xFFFFFFFF
            del codes
            part = kernels.multilevel(u, v, len(ids), k, b, objective, None, seed)
            yield from pa.table([pa.array(ids), pa.array(part.astype(np.int32))], names=["vid", "part"]).to_batches(1 << 16)

        return graph.select("src", "dst").coalesce(1).mapInArrow(plain, "vid long, part int")
    rows = graph.select("src", "dst", F.lit(None).cast("long").alias("weight"))  # the weights travel as rows of their own
    rows = rows.unionByName(weights.select(F.col("vid").alias("src"), F.col("vid").alias("dst"), F.col("weight").cast("long")))

    def run(batches):
        pdf = _whole(batches)
        if pdf is None:
            return
        heavy, pdf = pdf[pdf["weight"].notna()], pdf[pdf["weight"].isna()]
        if not len(pdf):
            return
        ids, u, v = _local(pdf)
        place = np.lexsort((v, u))  # the kernel draws by the edges' places
        u, v = u[place], v[place]
        w = np.ones(len(ids), np.int64)
        at = np.searchsorted(ids, heavy["src"].to_numpy(np.int64))
        known = np.flatnonzero(at < len(ids))
        known = known[ids[at[known]] == heavy["src"].to_numpy(np.int64)[known]]
        w[at[known]] = heavy["weight"].to_numpy(np.int64)[known]
        part = kernels.multilevel(u, v, len(ids), k, b, objective, w, seed)
        yield pd.DataFrame({"vid": ids, "part": part.astype(np.int32)})

    return rows.coalesce(1).mapInPandas(run, "vid long, part int")


def _both_ways(edges: DataFrame) -> DataFrame:
    return edges.select("a", "b", "w").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"), "w"))


def _matched(edges: DataFrame, nodes: DataFrame, most: float, turn: int) -> DataFrame:
    """vid, lead of vertices that are each other's heaviest neighbour and together weigh `most` at most; the smaller id leads."""
    noise = F.xxhash64(F.least("a", "b"), F.greatest("a", "b"), F.lit(turn))
    best = _both_ways(edges).groupBy("a").agg(F.max(F.struct("w", noise.alias("x"), "b")).alias("m")).select("a", F.col("m.b").alias("b"))
    back = best.select(F.col("a").alias("b"), F.col("b").alias("back"))
    pairs = best.join(back, "b").filter((F.col("back") == F.col("a")) & (F.col("a") < F.col("b"))).select("a", "b")
    weight = lambda c: nodes.select(F.col("vid").alias(c), F.col("weight").alias(f"w_{c}"))
    pairs = pairs.join(weight("a"), "a").join(weight("b"), "b").filter(F.col("w_a") + F.col("w_b") <= most)
    return pairs.select(F.col("b").alias("vid"), F.col("a").alias("lead"))


def _moved(edges: DataFrame, parts: DataFrame, k: int, cap: float, turn: int) -> DataFrame:
    """parts (vid, weight, part) after vertices went where more of their edges lead, highest gain first while the part has room.

    Moves go to higher parts in even turns and to lower in odd ones, so that neighbours do not change places.
    """
    near = _both_ways(edges).join(parts.select(F.col("vid").alias("b"), F.col("part").alias("to")), "b").groupBy(F.col("a").alias("vid"), "to").agg(F.sum("w").alias("tie"))
    own = near.join(parts, "vid")
    at_home = own.filter("to = part").select("vid", F.col("tie").alias("home"))
    away = own.filter(F.col("to") > F.col("part") if turn % 2 == 0 else F.col("to") < F.col("part")).groupBy("vid", "weight", "part").agg(F.max(F.struct("tie", -F.col("to"))).alias("m"))
    moves = away.join(at_home, "vid", "left").select("vid", "weight", (-F.col("m.col2")).alias("to"), (F.coalesce("home", F.lit(0)) - F.col("m.tie")).alias("loss")).filter("loss < 0")
    load = parts.groupBy(F.col("part").alias("to")).agg(F.sum("weight").alias("load"))
    queued = running_before(moves, ["to"], ["loss", "vid"], "weight", "before").join(F.broadcast(load), "to", "left")
    go = queued.filter(F.coalesce("load", F.lit(0)) + F.col("before") + F.col("weight") <= cap).select("vid", "to")
    return parts.join(go, "vid", "left").select("vid", "weight", F.coalesce("to", "part").cast("int").alias("part"))


def _spread_levels(graph: DataFrame, k: int, b: float, objective: str, seed: int, weights: DataFrame | None, core: int | None = None, rounds: int = 40, passes: int = 4) -> DataFrame:
    """Matching rounds until the core fits a task, its parts, and moves while the levels are undone."""
    core = CORE if core is None else core
    edges = keep(graph.select(F.col("src").alias("a"), F.col("dst").alias("b"), F.lit(1).cast("long").alias("w")))
    every = endpoints(graph).distinct()
    nodes = every.withColumn("weight", F.lit(1).cast("long")) if weights is None else every.join(weights.select("vid", F.col("weight").cast("long")), "vid", "left").select("vid", F.coalesce("weight", F.lit(1)).alias("weight"))
    nodes = keep(nodes)
    n, total = nodes.agg(F.count("*"), F.coalesce(F.sum("weight"), F.lit(0))).head()
    levels = []
    for turn in range(rounds):
        if n <= max(core, 8 * k):
            break
        pairs = keep(_matched(edges, nodes, total / (4 * k), turn))
        up = lambda df, c: df.join(pairs.select(F.col("vid").alias(c), "lead"), c, "left").withColumn(c, F.coalesce("lead", c)).drop("lead")  # noqa: B023, E731
        met = up(up(edges, "a"), "b").filter("a <> b").select(F.least("a", "b").alias("x"), F.greatest("a", "b").alias("y"), "w")
        levels.append((edges, nodes, pairs))
        edges, nodes = keep(met.groupBy(F.col("x").alias("a"), F.col("y").alias("b")).agg(F.sum("w").alias("w"))), keep(up(nodes, "vid").groupBy("vid").agg(F.sum("weight").alias("weight")))
        before, n = n, nodes.count()
        if n > 0.95 * before:
            break
    cap = max((1 + b) * total / k, nodes.agg(F.coalesce(F.max("weight"), F.lit(0))).head()[0])
    rows = edges.select("a", "b", "w", F.lit(True).alias("edge")).unionByName(nodes.select(F.col("vid").alias("a"), F.col("vid").alias("b"), F.col("weight").alias("w"), F.lit(False).alias("edge")))

    def run(batches):
        pdf = _whole(batches)
        if pdf is None:
            return
        pdf = pdf.sort_values(["a", "b"], ignore_index=True)
        own, e = pdf[~pdf["edge"]], pdf[pdf["edge"]]
        ids = own["a"].to_numpy(np.int64)
        u, v = (np.searchsorted(ids, e[c].to_numpy(np.int64)) for c in ("a", "b"))
        part = kernels.multilevel(u, v, len(ids), k, b, objective, own["w"].to_numpy(np.int64), seed, cost=e["w"].to_numpy(np.int64))
        yield pd.DataFrame({"vid": ids, "weight": own["w"].to_numpy(np.int64), "part": part.astype(np.int32)})

    parts = keep(rows.repartition(1).mapInPandas(run, "vid long, weight long, part int"))
    for edges, nodes, pairs in reversed(levels):
        home = nodes.join(pairs, "vid", "left").select("vid", "weight", F.coalesce("lead", "vid").alias("lead"))
        parts = keep(home.join(parts.select(F.col("vid").alias("lead"), "part"), "lead").select("vid", "weight", "part"))
        for turn in range(passes):
            later = keep(_moved(edges, parts, k, cap, turn))
            forget(parts)
            parts = later
        forget(edges, nodes, pairs)
    return parts.select("vid", "part")
