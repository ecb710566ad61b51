"""N-gram Jaccard join by universe partition: near copies whose shingle sets overlap by a share of their union.

Two sets of n1 <= n2 shingles link when 100 |A and B| >= T |A or B|, which is the same as a symmetric difference of at
most (n1 + n2)(100 - T) / (100 + T). Sizes are grouped into bands. In a band the universe of shingles is hashed to M
segments; a difference of at most h leaves at least M - h segments in which the two sets agree exactly.

Candidates. Every set gives a key for each of its non-empty segments (the hash of the band, the segment and what it
holds of the set). For a set that may differ in h places, an allocation of h + 1 units over its segments decides what is
looked up: one unit looks for the same segment, two units for the segment with at most one shingle more or less (its
one-deletion neighbourhood). Cost falls with the segment's size, as small segments are shared by chance: units go to the
largest segments first, empty ones get none, and what M and the band's slack leave over is not looked up. Sets with too
few non-empty segments for their units take a second unit on the largest; the few still short look up empty segments.
The index holds one-deletion keys and empty keys only of those segments that some set looks up so.

Verification. Linking all pairs of a bucket would be quadratic in a group of near copies, and is not needed for groups:
first every set is compared with one partner, the bucket head that it shares most buckets with; where large buckets
still hold several groups, rounds follow in which each set is compared with the nearest of another group; then all pairs
of a bucket that lie in different groups so far are compared. A pair's sizes and counts of shingles in 64 bins
rule out most false pairs (the bins' differences add up to at most the symmetric difference); the rest is compared
exactly, set against set. Equal sets are one node throughout, named by a 64-bit hash of the set; shingles are 64-bit
hashes of their words.

Defined cases: null, empty and wordless texts have an empty set and link with nothing; with fewer than 4 words the whole
sequence is the one shingle; equal texts link; of repeated rows each is answered; a null doc_id takes part but never
names a component unless all its documents have none; an empty table gives no rows. Other columns are not read by `join`
and may be of any type and name in `one_of_each`.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .components import components
from .storage import forget, keep, plus
from .textbytes import NONSPACE, Texts, chunks, mix, runs

#: Words in a shingle; least percentage of the union that linked sets share.
SHINGLE, PERCENT = 4, 85
#: Ratio of a band's largest to its smallest size; bins of the filter, and how many they are summed to for a first look; bytes of text worked on at a time.
RATIO, BINS, COARSE, PART = 1.5, 256, 64, 2 << 20
#: Rows of a bucket that are compared at once; squared bucket sizes that are compared without further rounds; such rounds.
BLOCK, FEW_PAIRS, ROUNDS = 4096, 2_000_000, 3
#: Pairs of rows looked at in one step of a task.
PAIRS = 1 << 18

SETS = "doc_id long, n long, node long, twin long, bins binary"


def allowed(n1: int, n2: int, percent: int = PERCENT) -> int:
    """Largest symmetric difference of linked sets of these sizes."""
    return (n1 + n2) * (100 - percent) // (100 + percent)


@lru_cache(maxsize=8)
def _bands(largest: int, percent: int, ratio: float) -> tuple[np.ndarray, np.ndarray]:
    """First size of each band, and its number of segments."""
    starts = [1]
    while starts[-1] <= largest:
        starts.append(max(starts[-1] + 1, int(starts[-1] * ratio)))
    m = []
    for a, b in zip(starts[:-1], starts[1:], strict=True):
        top = b - 1
        need = allowed(top, top * 100 // percent, percent) + 1
        empty = need * np.exp(-a / need) if need > 1 else 0
        m.append(need + (int(np.ceil(empty / 2 + np.sqrt(empty))) + 1 if need > 1 else 0))
    return np.array(starts[:-1]), np.array(m)


def bands(largest: int, percent: int = PERCENT) -> tuple[np.ndarray, np.ndarray]:
    return _bands(1 << max(4, int(largest).bit_length()), percent, RATIO)


class Sets:
    """Distinct shingles of some texts, ascending within each: value[first[i]:first[i + 1]]."""

    def __init__(self, texts: Texts, k: int = SHINGLE):
        w = texts.words(NONSPACE)
        n, h = w.counts, w.hashes()
        whole = runs(h, k)
        owner = w.owner()
        ok = np.zeros(len(h), bool)
        if len(h) >= k:
            ok[: len(h) - k + 1] = owner[k - 1 :] == owner[: len(h) - k + 1]
        value, text = whole[ok], owner[ok]
        short = np.flatnonzero((n > 0) & (n < k))
        if len(short):
            own = [runs(h[w.first[i] : w.first[i] + n[i]], int(n[i]))[0] ^ np.uint64(n[i]) for i in short]
            value, text = np.concatenate([value, np.array(own, np.uint64)]), np.concatenate([text, short])
        order = np.lexsort((value, text))
        value, text = value[order], text[order]
        new = np.ones(len(value), bool)
        new[1:] = (value[1:] != value[:-1]) | (text[1:] != text[:-1])
        self.value, self.text = value[new], text[new]
        self.first = np.searchsorted(self.text, np.arange(texts.n + 1))
        self.size = np.diff(self.first)

    def sums(self, v: np.ndarray) -> np.ndarray:
        c = np.concatenate([np.zeros(1, np.uint64), np.cumsum(v, dtype=np.uint64)])
        return c[self.first[1:]] - c[self.first[:-1]]

    def names(self) -> tuple[np.ndarray, np.ndarray]:
        """Two 64-bit hashes of each set."""
        size = self.size.astype(np.uint64)
        node = mix(self.sums(mix(self.value)) + size * np.uint64(0x9E3779B97F4A7C15))
        return node.view(np.int64), mix(self.sums(mix(self.value ^ np.uint64(0xA5A5A5A5DEADBEEF))) + size).view(np.int64)

    def bins(self) -> np.ndarray:
        """Counts of shingles by bin, a row a set; counts over 255 stay there, which only lessens differences."""
        at = self.text * BINS + (self.value >> np.uint64(56)).astype(np.int64)
        return np.minimum(np.bincount(at, minlength=len(self.size) * BINS), 255).reshape(-1, BINS).astype(np.uint8)

    def members(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Sets and the bands they take part in (a set is in its own band, and in those of the smaller partners it may have), with the units each needs."""
        n = self.size
        starts, _ = bands(int(n.max()) if len(n) else 1)
        own = np.searchsorted(starts, n, "right") - 1
        low = np.searchsorted(starts, -(-n * PERCENT // 100), "right") - 1
        has = np.flatnonzero(n > 0)
        count = own[has] - low[has] + 1
        who = np.repeat(has, count)
        band = low[who] + np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
        top = np.append(starts[1:], np.iinfo(np.int64).max)[band] - 1
        partner = np.where(band == own[who], n[who] * 100 // PERCENT, top)
        return who, band, (n[who] + partner) * (100 - PERCENT) // (100 + PERCENT) + 1


class Allocation:
    """The segments of some sets in their bands, and the units laid on them."""

    def __init__(self, sets: Sets):
        self.sets = sets
        self.who, self.band, self.need = sets.members()
        _, m = bands(int(sets.size.max()) if len(sets.size) else 1)
        self.m = m[self.band] if len(self.band) else np.zeros(0, np.int64)
        self.base = np.concatenate([[0], np.cumsum(self.m)]).astype(np.int64)
        size = sets.size[self.who]
        part = np.repeat(np.arange(len(self.who)), size)
        at = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size) + np.repeat(sets.first[self.who], size)
        v = sets.value[at]
        seg = (mix(v + self.band[part].astype(np.uint64) * np.uint64(0xD1B54A32D192ED03)) % self.m[part].astype(np.uint64)).astype(np.int64)
        self.slot, self.v = self.base[part] + seg, mix(v ^ np.uint64(0x5851F42D4C957F2D))
        n = int(self.base[-1])
        self.count = np.bincount(self.slot, minlength=n)
        self.held = np.zeros(n, np.uint64)
        np.add.at(self.held, self.slot, self.v)
        self.owner = np.repeat(np.arange(len(self.who)), self.m)
        self.seg = np.arange(n) - self.base[self.owner] if n else np.zeros(0, np.int64)
        order = np.lexsort((self.seg, -self.count, self.owner))
        rank = np.empty(n, np.int64)
        rank[order] = np.arange(n) - self.base[self.owner[order]]
        full = np.bincount(self.owner[self.count > 0], minlength=len(self.who))
        need = self.need[self.owner]
        self.units = ((rank < need) & (self.count > 0)).astype(np.int8)
        short = np.maximum(self.need - full, 0)
        self.units[(rank < np.minimum(short, full)[self.owner]) & (self.count > 0)] = 2
        still = np.maximum(short - full, 0)[self.owner]
        self.units[(self.count == 0) & (rank - full[self.owner] < still)] = 1

    def place(self) -> np.ndarray:
        """Band and segment of every slot as one number."""
        return self.band[self.owner] << 40 | self.seg

    def key(self, slot: np.ndarray, held: np.ndarray) -> np.ndarray:
        return mix(held + mix(self.place()[slot].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))).view(np.int64)

    def wide(self) -> np.ndarray:
        """Places that some set looks up with two units (even numbers) or empty (odd numbers)."""
        place = self.place() * 2
        return np.unique(np.concatenate([place[self.units == 2], place[(self.units == 1) & (self.count == 0)] + 1]))

    def rows(self, wide: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Keys, the set of each, and whether it is looked up (else only indexed)."""
        full = np.flatnonzero((self.count > 0) | (self.units > 0))
        keys, who, looks = [self.key(full, self.held[full])], [self.owner[full]], [self.units[full] > 0]
        if len(wide):
            place = self.place() * 2
            empty = np.flatnonzero((self.count == 0) & (self.units == 0) & np.isin(place + 1, wide))
            keys.append(self.key(empty, self.held[empty]))
            who.append(self.owner[empty])
            looks.append(np.zeros(len(empty), bool))
            near = np.flatnonzero(np.isin(place, wide)[self.slot])
            slot = self.slot[near]
            keys.append(self.key(slot, self.held[slot] - self.v[near]))
            who.append(self.owner[slot])
            looks.append(self.units[slot] == 2)
        return np.concatenate(keys), self.who[np.concatenate(who)], np.concatenate(looks)


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def describe(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Of each text: size, two names and bins of its set; and the places looked up widely. Both from one pass."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rows, texts in chunks(batch, "text", PART):
                sets = Sets(texts)
                node, twin = sets.names()
                wide = Allocation(sets).wide()
                small = sets.bins()
                yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(sets.size, pa.int64()), pa.array(node), pa.array(twin), pa.array([b.tobytes() for b in small], pa.binary()), pa.array([wide.tobytes()] + [None] * (texts.n - 1), pa.binary())], names=["doc_id", "n", "node", "twin", "bins", "wide"])

    all_rows = keep(_texts(docs).mapInArrow(run, f"{SETS}, wide binary"))
    return all_rows.drop("wide"), all_rows.filter("octet_length(wide) > 0").select("wide")


def _wide_places(rows: DataFrame) -> np.ndarray:
    """The distinct places; there are at most two for each segment of each band, however many texts."""

    def split(batches):
        for batch in batches:
            for b in batch.column(0).to_pylist():
                yield pa.RecordBatch.from_arrays([pa.array(np.frombuffer(b, np.int64))], names=["place"])

    return np.array(sorted(r[0] for r in rows.mapInArrow(split, "place long").distinct().collect()), np.int64)


def signatures(docs: DataFrame, wide: np.ndarray) -> DataFrame:
    """key, node and looks (whether the set looks the key up) of every text; equal sets of a task give their rows once."""
    shared = docs.sparkSession.sparkContext.broadcast(wide)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()  # a node a text of the task at most
        for batch in batches:
            for _, texts in chunks(batch, "text", PART):
                sets = Sets(texts)
                node, _ = sets.names()
                one = np.zeros(len(node), bool)
                for i in np.unique(node, return_index=True)[1].tolist():
                    one[i] = int(node[i]) not in seen
                seen.update(node[one].tolist())
                if not one.any():
                    continue
                key, who, looks = Allocation(sets).rows(shared.value)
                ok = one[who]
                yield pa.RecordBatch.from_arrays([pa.array(key[ok]), pa.array(node[who[ok]]), pa.array(looks[ok])], names=["key", "node", "looks"])

    return _texts(docs).mapInArrow(run, "key long, node long, looks boolean")


def buckets(keys: DataFrame) -> DataFrame:
    """key, node, looks and head (least node) of the rows of all keys with two nodes or more. One shuffle; nothing is gathered."""
    from pyspark.sql import Window

    by = Window.partitionBy("key").orderBy("node")
    running = by.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    rows = keys.select("key", "node", "looks", F.first("node").over(running).alias("head"), F.lag("node").over(by).alias("before"), F.lead("node").over(by).alias("after"))
    fresh = F.col("before").isNull() | (F.col("before") != F.col("node"))
    return rows.filter((F.col("head") != F.col("node")) | (F.col("after") != F.col("node"))).filter(fresh | F.col("looks")).select("key", "node", "looks", "head")


def _possible(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (a, b) that sizes and bins do not rule out."""
    one = sets.select("node", "n", "bins")
    both = pairs.join(one.select(F.col("node").alias("a"), F.col("n").alias("na"), F.col("bins").alias("ba")), "a").join(one.select(F.col("node").alias("b"), F.col("n").alias("nb"), F.col("bins").alias("bb")), "b")
    both = both.filter((F.least("na", "nb") * 100 >= F.greatest("na", "nb") * PERCENT)).select("a", "b", "na", "nb", "ba", "bb")

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            na, nb = (batch.column(i).to_numpy() for i in (2, 3))
            x, y = (np.frombuffer(b"".join(batch.column(i).to_pylist()), np.uint8).reshape(-1, BINS).astype(np.int16) for i in (4, 5))
            ok = np.abs(x - y).sum(1) <= (na + nb) * (100 - PERCENT) // (100 + PERCENT)
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(ok)), batch.column(1).filter(pa.array(ok))], names=["a", "b"])

    return both.mapInArrow(run, "a long, b long")


def _built(nodes: DataFrame, sets: DataFrame, docs: DataFrame) -> DataFrame:
    """node, values: the sets of the nodes, built anew from the text of one document each. The one place where texts move."""
    ids = nodes.join(sets.select("node", "rep"), "node").select(F.col("rep").alias("wanted")).distinct()
    texts = _texts(docs)
    texts = texts.join(ids.hint("merge"), texts["doc_id"].eqNullSafe(F.col("wanted")), "left_semi")

    def build(batches):
        for batch in batches:
            for _, t in chunks(batch, "text", PART):
                s = Sets(t)
                node, _ = s.names()
                _, lead = np.unique(node, return_index=True)
                lead = lead[s.size[lead] > 0]
                yield pa.RecordBatch.from_arrays([pa.array(node[lead]), pa.array([s.value[s.first[i] : s.first[i + 1]].tobytes() for i in lead], pa.binary())], names=["node", "values"])

    return texts.mapInArrow(build, "node long, values binary").join(nodes, "node", "left_semi").groupBy("node").agg(F.first("values").alias("values"))


def _verified(pairs: DataFrame, built: DataFrame) -> DataFrame:
    """The pairs whose sets link."""
    pairs = pairs.join(built.select(F.col("node").alias("b"), F.col("values").alias("vb")), "b").join(built.select(F.col("node").alias("a"), F.col("values").alias("va")), "a").select("a", "b", "va", "vb")

    def compare(batches):
        for batch in batches:
            ok = np.zeros(batch.num_rows, bool)
            for k in range(batch.num_rows):
                x, y = (np.frombuffer(batch.column(i)[k].as_buffer(), np.uint64) for i in (2, 3))
                common = len(x) + len(y) - len(np.union1d(x, y))
                ok[k] = 100 * common >= PERCENT * (len(x) + len(y) - common)
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(ok)), batch.column(1).filter(pa.array(ok))], names=["a", "b"])

    return pairs.mapInArrow(compare, "a long, b long")


_ROW = ["node", "looks", "n", "root", "bins", "side"]


class _Rows:
    """Rows of some whole buckets: those of bucket g are first[g]:first[g + 1]."""

    def __init__(self, t: pa.Table, keys: int):
        get = lambda c: t.column(c).combine_chunks()
        cols = [t.column(i).to_numpy() for i in range(keys)]
        edge = np.flatnonzero(np.any([c[1:] != c[:-1] for c in cols], axis=0)) + 1
        self.first = np.concatenate([[0], edge, [t.num_rows]])
        self.group = np.repeat(np.arange(len(self.first) - 1), np.diff(self.first))
        self.node, self.n, self.root = (get(c).to_numpy() for c in ("node", "n", "root"))
        self.looks, self.side = get("looks").to_numpy(zero_copy_only=False), get("side").to_numpy()
        bins = get("bins")
        self.bins = np.frombuffer(bins.buffers()[2], np.uint8)[bins.offset * BINS : (bins.offset + len(bins)) * BINS].reshape(-1, BINS)
        self.few = self.bins.reshape(len(self.bins), COARSE, -1).sum(2, dtype=np.int16)
        # of two rows of different roots, one at least is not of its bucket's most frequent root
        order = np.lexsort((self.root, self.group))
        g, r = self.group[order], self.root[order]
        lead = np.flatnonzero(np.concatenate([[True], (g[1:] != g[:-1]) | (r[1:] != r[:-1])]))
        size = np.diff(np.append(lead, len(g)))
        top = np.lexsort((-size, g[lead]))
        top = top[np.concatenate([[True], np.diff(g[lead][top]) > 0])]
        self.asks = self.root != r[lead[top]][self.group]

    def pairs(self) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Asking rows, other rows of their buckets, and the bins' differences of the pairs that sizes, roots, sides, looks and bins leave possible."""
        rows = np.flatnonzero(self.asks)
        many = np.diff(self.first)[self.group[rows]]
        upto = np.cumsum(many)
        at = 0
        while at < len(rows):
            to = max(at + 1, int(np.searchsorted(upto, (upto[at - 1] if at else 0) + PAIRS, "right")))
            x = np.repeat(rows[at:to], many[at:to])
            start = np.concatenate([[0], np.cumsum(many[at:to])[:-1]])
            y = np.arange(len(x)) - np.repeat(start, many[at:to]) + self.first[self.group[x]]
            yield self._possible(x, y)
            at = to

    def _possible(self, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        ok = (self.root[x] != self.root[y]) & (~self.asks[y] | (x < y))
        x, y = x[ok], y[ok]
        nx, ny = self.n[x], self.n[y]
        ok = (self.looks[x] | self.looks[y]) & ((self.side[x] != self.side[y]) | (self.side[x] == 0)) & (np.minimum(nx, ny) * 100 >= np.maximum(nx, ny) * PERCENT)
        x, y = x[ok], y[ok]
        most = (self.n[x] + self.n[y]) * (100 - PERCENT) // (100 + PERCENT)
        got = []
        for a in range(0, len(x), 1 << 13):
            u, v, w = (c[a : a + (1 << 13)] for c in (x, y, most))
            near = np.abs(self.few[u] - self.few[v]).sum(1, dtype=np.int32) <= w
            u, v, w = u[near], v[near], w[near]
            p, q = self.bins[u], self.bins[v]
            d = (np.maximum(p, q) - np.minimum(p, q)).sum(1, dtype=np.int32)
            near = d <= w
            got.append((u[near], v[near], d[near]))
        return tuple(np.concatenate(c) for c in zip(*got)) if got else (x, y, np.zeros(0, np.int32))


def _whole_buckets(batches: Iterator[pa.RecordBatch], keys: int) -> Iterator[_Rows]:
    """Sorted batches as rows of whole buckets, named by the first `keys` columns."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        cols = [batch.column(i).to_numpy() for i in range(keys)]
        edge = np.flatnonzero(np.any([c[1:] != c[:-1] for c in cols], axis=0)) + 1
        if held and any(held[-1].column(i)[0].as_py() != cols[i][0] for i in range(keys)):
            yield _Rows(pa.Table.from_batches(held), keys)
            held = []
        if len(edge):
            yield _Rows(pa.Table.from_batches([*held, batch.slice(0, int(edge[-1]))]), keys)
            held = [batch.slice(int(edge[-1]))]
        else:
            held.append(batch)
    if held:
        yield _Rows(pa.Table.from_batches(held), keys)


def _nearest(rows: DataFrame, turn: int) -> DataFrame:
    """a, b: of every node the row of another group so far that its bins are nearest to, sought in blocks of its buckets."""
    block = F.pmod(F.xxhash64("node", F.lit(turn)), F.greatest(F.lit(1), F.ceil(F.col("rows") / BLOCK)))
    sorted_rows = rows.withColumn("block", block.cast("int")).withColumn("side", F.lit(0)).select("key", "block", *_ROW).repartition("key", "block").sortWithinPartitions("key", "block")

    def run(batches):
        for g in _whole_buckets(batches, 2):
            for x, y, d in g.pairs():
                both = g.asks[y]
                node, other, far = np.concatenate([g.node[x], g.node[y[both]]]), np.concatenate([g.node[y], g.node[x[both]]]), np.concatenate([d, d[both]])
                order = np.lexsort((other, far, node))
                node, other, far = node[order], other[order], far[order]
                lead = np.concatenate([[True], node[1:] != node[:-1]]) if len(node) else np.zeros(0, bool)
                yield pa.RecordBatch.from_arrays([pa.array(node[lead]), pa.array(other[lead]), pa.array(far[lead], pa.int32())], names=["node", "other", "d"])

    near = sorted_rows.mapInArrow(run, "node long, other long, d int").groupBy("node").agg(F.min(F.struct("d", "other")).alias("m"))
    return near.select(F.least("node", "m.other").alias("a"), F.greatest("node", "m.other").alias("b")).distinct()


def _every_pair(rows: DataFrame) -> DataFrame:
    """a, b: all pairs of a bucket in different groups so far that sizes and bins leave possible. Buckets of many rows are
    cut into blocks, and each two blocks meet in a group of their own."""
    blocks = F.greatest(F.lit(1), F.ceil(F.col("rows") / BLOCK)).cast("int")
    own = rows.withColumn("block", F.pmod(F.xxhash64("node"), blocks).cast("int")).withColumn("with", F.explode(F.sequence(F.lit(0), blocks - 1)))
    own = own.select("key", F.least("block", "with").alias("low"), F.greatest("block", "with").alias("high"), *_ROW[:-1], F.when(F.col("block") == F.col("with"), 0).when(F.col("block") < F.col("with"), 1).otherwise(2).alias("side"))

    def run(batches):
        for g in _whole_buckets(batches, 3):
            for x, y, _ in g.pairs():
                a, b = g.node[x], g.node[y]
                pair = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)]), axis=1)
                yield pa.RecordBatch.from_arrays([pa.array(pair[0]), pa.array(pair[1])], names=["a", "b"])

    return own.repartition("key", "low", "high").sortWithinPartitions("key", "low", "high").mapInArrow(run, "a long, b long").distinct()


def _mixed(found: DataFrame, sets: DataFrame, nodes: DataFrame) -> DataFrame:
    """The rows of the buckets that hold nodes of different groups so far, with those groups' roots and the bucket's rows."""
    rows = found.select("key", "node", "looks").join(nodes, "node", "left").withColumn("root", F.coalesce("root", "node"))
    keys = rows.groupBy("key").agg(F.min("root").alias("low"), F.max("root").alias("high"), F.count("*").alias("rows")).filter("low <> high").select("key", "rows")
    return rows.join(keys, "key").join(sets.select("node", "n", "bins"), "node")


def groups(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """doc_id, n, node of every text, and node, root of the nodes that link with another node."""
    every, wide = describe(docs)
    sets = keep(every.filter("n > 0").groupBy("node").agg(F.first("n").alias("n"), F.first("bins").alias("bins"), F.min("doc_id").alias("rep")))
    found = keep(buckets(signatures(docs, _wide_places(wide))))
    built = keep(_built(found.select("node").distinct(), sets, docs))
    best = found.filter("head <> node").groupBy("node", "head").agg(F.count("*").alias("shared")).groupBy("node").agg(F.max(F.struct("shared", F.col("head"))).alias("m"))
    links = keep(_verified(_possible(best.select(F.col("m.head").alias("a"), F.col("node").alias("b")), sets), built))
    nodes = components(links)
    mixed = keep(_mixed(found, sets, nodes))
    for turn in range(ROUNDS):
        # pairs that comparing all of every bucket would take
        cost = mixed.select("key", "rows").distinct().agg(F.sum(F.col("rows") * F.col("rows"))).head()[0] or 0
        if cost <= FEW_PAIRS:
            break
        near = keep(_nearest(mixed, turn))
        more = keep(_verified(near, built))
        links = links.unionByName(more)
        nodes = components(links)
        mixed = keep(_mixed(found, sets, nodes))
        if 2 * more.count() < near.count():
            break
    more = keep(_verified(_every_pair(mixed), built))
    if not more.isEmpty():
        nodes = components(links.unionByName(more))
    forget(sets, found, built, mixed, more)
    return every, nodes


def join(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles and component_id (least doc_id that links reach) of every row of docs."""
    every, nodes = groups(docs)
    rooted = every.filter("n > 0").join(nodes, "node", "left").select("doc_id", "n", F.coalesce("root", "node").alias("root"))
    least = keep(rooted.groupBy("root").agg(F.min("doc_id").alias("component_id")))  # stored, so that the join may split a large group's rows
    out = rooted.join(least, "root").select("doc_id", F.col("n").alias("n_shingles"), "component_id")
    return out.unionByName(every.filter("n = 0").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id")))


def one_of_each(docs: DataFrame) -> DataFrame:
    """docs with one document of each component (that of least doc_id), all columns unchanged.

    Null doc_ids come last; of rows with one doc_id the one of least text stays, and any one of those with equal texts.
    Rows without a set pass by themselves; only rows in groups are gathered, in partial aggregates.
    """
    every, nodes = groups(docs)
    rooted = every.filter("n > 0").join(nodes, "node", "left").select("doc_id", "node", F.coalesce("root", "node").alias("root"))
    sizes = keep(rooted.groupBy("root").agg(F.min("doc_id").alias("least"), F.count("*").alias("rows")).filter("rows > 1"))
    names = docs.columns
    taken = {c.lower() for c in names}
    node, root, least, spread = (next(n for n in (f"{base}_{k}" for k in range(len(names) + 1)) if n not in taken) for base in ("node", "root", "least", "spread"))
    doubled = keep(rooted.select("node", "root").distinct().join(sizes.select("root", "least"), "root").select(F.col("node").alias(node), F.col("root").alias(root), F.col("least").alias(least), F.lit(-1).alias(spread)))

    def tag(batches):
        at = 0
        for batch in batches:
            for rows, texts in chunks(batch, "text", PART):
                s = Sets(texts)
                none = s.size == 0  # rows without a set meet no group, and do not all share one key
                name, where = np.where(none, 0, s.names()[0]), np.where(none, at + np.arange(texts.n), -1).astype(np.int32)
                at = (at + texts.n) % (1 << 30)
                yield pa.RecordBatch.from_arrays([*rows.columns, pa.array(name), pa.array(where)], names=[*rows.schema.names, node, spread])

    tagged = docs.mapInArrow(tag, plus(docs, **{node: T.LongType(), spread: T.IntegerType()}))
    both = tagged.join(doubled.hint("merge"), [node, spread], "left")
    whole = [F.col(f"`{c}`") for c in names]
    alone = both.filter(F.col(root).isNull()).select(*whole)
    heads = both.filter(F.col(root).isNotNull() & F.col("doc_id").cast("long").eqNullSafe(F.col(least)))
    kept = heads.groupBy(root).agg(F.min_by(F.struct(*whole), F.struct(F.col("text").cast("string"))).alias("row")).select(*[F.col("row").getField(c).alias(c) for c in names])
    return alone.unionByName(kept)
