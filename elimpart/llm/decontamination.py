"""Benchmark decontamination by a distributed positional inverted index.

The index is partitioned by documents: each segment (a few MB of text) is a row that holds the sorted terms of its
documents and, for each term, the ascending word positions where it stands. A search needs no shuffle: within each
segment the positions of a phrase's rarest term, less its offset in the phrase, are the candidate starts, and each
further term, rarest first, keeps the candidates for which its own position list holds start + offset.

Proximity. An item's NEAR_TERMS rarest terms (by their postings in all documents, then by place in the item) make a
proximity query: documents in which all of them stand, in any order, within NEAR_SPAN consecutive words. It finds items
whose words were moved or changed here and there. Items with fewer terms that any document has make no such query.

The windows of the benchmark are cut into blocks of about BLOCK bytes of text. A task builds the table of a block; one
table at a time travels to the executors and is searched for, so neither driver nor executors hold a whole large benchmark.

Terms are 64-bit hashes of the lower-cased (A-Z) words. A false phrase needs a collision of a given term with the very
word that stands in a place where all other terms agree.

Defined cases: a null or empty text has no words and is never hit; an item without words is never found; repeated rows
are answered each; an empty documents table gives no rows, an empty benchmark gives no hits. Other columns of either
table are not read.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import keep
from .textbytes import ALNUM, Texts, chunks, within

#: Words in a window; terms of a proximity query, and the words within which they must stand.
WINDOW = 10
NEAR_TERMS, NEAR_SPAN = 5, 20
#: Bytes of text in a segment.
SEGMENT = 4 << 20
#: Bytes of benchmark text that are searched for at once, about: its windows take some 60 bytes for each of its bytes' words.
BLOCK = 8 << 20

INDEX = "segment string, doc_ids binary, first binary, terms binary, lists binary, positions binary"
FOUND = "segment string, doc_ix int, doc_id long, n_words long, items array<long>, starts array<int>, stops array<int>, near array<long>"


class Segment:
    """Terms, positions and document bounds of some documents; positions count the segment's words."""

    def __init__(self, terms, lists, positions, first):
        self.terms, self.lists, self.positions, self.first = terms, lists, positions, first

    @classmethod
    def of(cls, texts: Texts) -> "Segment":
        words = texts.words(ALNUM)
        h = words.hashes()
        order = np.argsort(h, kind="stable")
        h = h[order]
        lead = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]])) if len(h) else np.zeros(0, np.int64)
        return cls(h[lead], np.append(lead, len(h)).astype(np.int64), order.astype(np.uint32), words.first.astype(np.int64))

    def phrases(self, q: "Phrases") -> tuple[np.ndarray, np.ndarray]:
        """Every occurrence of every phrase inside one document: phrase number and position of its first word."""
        none = np.zeros(0, np.int64), np.zeros(0, np.int64)
        if not len(self.positions) or not q.n:
            return none
        at = within(self.terms, q.terms)
        size = np.where(at >= 0, self.lists[at + 1] - self.lists[at], 0)
        here = size > 0
        alive = np.flatnonzero(here[q.term_of[:, 0]])  # windows all of whose terms the segment has
        for j in range(1, q.width):
            alive = alive[here[q.term_of[alive, j]] | (j >= q.length[alive])]
        if not len(alive):
            return none
        inside = np.arange(q.width) < q.length[alive, None]
        rare = np.argsort(np.where(inside, size[q.term_of[alive]], np.iinfo(np.int64).max), axis=1, kind="stable")
        lead = rare[:, 0]
        term = at[q.term_of[alive, lead]]
        n = self.lists[term + 1] - self.lists[term]
        phrase, which = np.repeat(alive, n), np.repeat(np.arange(len(alive)), n)
        reach = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(self.lists[term], n)
        start = self.positions[reach].astype(np.int64) - np.repeat(lead, n)
        ok = (start >= 0) & (start + q.length[phrase] <= len(self.positions))
        phrase, which, start = phrase[ok], which[ok], start[ok]
        flat = self._flat()
        for j in range(1, q.width):
            if not len(phrase):
                return none
            place = rare[which, j]
            t = at[q.term_of[phrase, place]]
            found = within(flat, (t.astype(np.uint64) << np.uint64(32)) | (start + place).astype(np.uint64)) >= 0
            ok = found | (place >= q.length[phrase])
            phrase, which, start = phrase[ok], which[ok], start[ok]
        doc = np.searchsorted(self.first, start, "right") - 1
        ok = start + q.length[phrase] <= self.first[doc + 1]
        return phrase[ok], start[ok]

    def _flat(self) -> np.ndarray:
        """Ascending (term, position) pairs as single values."""
        term = np.repeat(np.arange(len(self.terms), dtype=np.uint64), np.diff(self.lists))
        return (term << np.uint64(32)) | self.positions.astype(np.uint64)

    def near(self, terms: np.ndarray, span: int) -> list[tuple[int, int]]:
        """Documents with all terms, in any order, within `span` consecutive words: document and smallest width."""
        at = within(self.terms, np.unique(terms))
        return self._near(at, span) if len(at) and (at >= 0).all() else []

    def _near(self, at: np.ndarray, span: int) -> list[tuple[int, int]]:
        """As near, for terms by their numbers in this segment."""
        at = at[np.argsort(self.lists[at + 1] - self.lists[at], kind="stable")]
        docs = None
        for t in at:  # the rarest term's documents, then those of each further one
            d = np.unique(np.searchsorted(self.first, self.positions[self.lists[t] : self.lists[t + 1]], "right") - 1)
            docs = d if docs is None else np.intersect1d(docs, d, assume_unique=True)
            if not len(docs):
                return []
        out = []
        for d in docs:
            low, high = self.first[d], self.first[d + 1]
            own = []
            for t in at:
                p = self.positions[self.lists[t] : self.lists[t + 1]]  # ascending within a term
                a, b = np.searchsorted(p, (low, high))
                own.append(p[a:b].astype(np.int64))
            place = np.concatenate(own)
            kind = np.repeat(np.arange(len(own)), [len(p) for p in own])
            order = np.argsort(place, kind="stable")
            last, best = [-1] * len(own), None
            for p, k in zip(place[order].tolist(), kind[order].tolist(), strict=True):
                last[k] = p
                first = min(last)
                if first >= 0 and (best is None or p - first + 1 < best):
                    best = p - first + 1
            if best is not None and best <= span:
                out.append((int(d), int(best)))
        return out

    def near_items(self, q: "Phrases", span: int) -> dict[int, list[int]]:
        """Items whose proximity query each document answers."""
        found: dict[int, list[int]] = {}
        if not len(q.close) or not len(self.terms):
            return found
        at = within(self.terms, q.terms[q.close].ravel()).reshape(q.close.shape)
        for i in np.flatnonzero((at >= 0).all(1)).tolist():
            for d, _ in self._near(at[i], span):
                found.setdefault(d, []).append(int(q.close_ids[i]))
        return found

    def postings(self, terms: np.ndarray) -> np.ndarray:
        """Places of each term in this segment."""
        at = within(self.terms, terms)
        return np.where(at >= 0, self.lists[at + 1] - self.lists[at], 0) if len(self.terms) else np.zeros(len(terms), np.int64)

    def row(self, name: str, doc_ids: np.ndarray) -> list:
        return [name, doc_ids.tobytes(), self.first.tobytes(), self.terms.tobytes(), self.lists.astype(np.uint32).tobytes(), self.positions.tobytes()]

    @classmethod
    def read(cls, row: dict) -> tuple["Segment", np.ndarray]:
        whole = lambda k, t: np.frombuffer(row[k], t)
        return cls(whole("terms", np.uint64), whole("lists", np.uint32).astype(np.int64), whole("positions", np.uint32), whole("first", np.int64)), whole("doc_ids", np.int64)


class Phrases:
    """Windows of items, equal ones once: term numbers by window and place, and the items of window i in items[first[i]:first[i + 1]]."""

    def __init__(self, ids: np.ndarray, hashes: list[np.ndarray], window: int = WINDOW):
        """The windows of items with these ids and word hashes."""
        size = np.array([len(h) for h in hashes], np.int64)
        start = np.cumsum(size) - size
        many = np.where(size > 0, np.maximum(1, size - window + 1), 0)
        owner = np.repeat(np.arange(len(size)), many)
        at = start[owner] + np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many)
        length = np.minimum(size, window)[owner]
        self.width = int(length.max()) if len(length) else 0
        words = np.concatenate([*hashes, np.zeros(window, np.uint64)]) if len(hashes) else np.zeros(window, np.uint64)
        self.terms, of = np.unique(words, return_inverse=True)
        of = of.astype(np.int32)
        table = np.zeros((len(at), self.width + 1), np.int32)
        for j in range(self.width):
            table[:, j] = np.where(j < length, of[at + j], 0)
        table[:, -1] = length
        rows = np.ascontiguousarray(table).view(np.dtype((np.void, table.dtype.itemsize * (self.width + 1)))).ravel()
        _, lead, group = np.unique(rows, return_index=True, return_inverse=True)
        self.term_of, self.length, self.n = table[lead, :-1], length[lead], len(lead)
        pair = np.unique(np.stack([group.ravel(), owner]), axis=1) if len(owner) else np.zeros((2, 0), np.int64)
        self.items = np.asarray(ids, np.int64)[pair[1]]
        self.first = np.searchsorted(pair[0], np.arange(self.n + 1))
        self.ids, self.words, self.ends = np.asarray(ids, np.int64), of[: int(size.sum())], np.cumsum(size)
        self.close, self.close_ids = np.zeros((0, NEAR_TERMS), np.int64), np.zeros(0, np.int64)

    def choose(self, count: np.ndarray, terms: int = NEAR_TERMS) -> "Phrases":
        """The proximity queries, from the places that each term has in all documents."""
        owner = np.repeat(np.arange(len(self.ids)), np.diff(self.ends, prepend=0))
        pair, place = np.unique(np.stack([owner, self.words]), axis=1, return_index=True)
        item, term = pair[0], pair[1]
        known = count[term] > 0
        item, term, place = item[known], term[known], place[known]
        order = np.lexsort((place, count[term], item))
        item, term = item[order], term[order]
        many = np.bincount(item, minlength=len(self.ids))
        first = np.cumsum(many) - many
        have = np.flatnonzero(many >= terms)
        self.close, self.close_ids = term[first[have][:, None] + np.arange(terms)], self.ids[have]
        return self

    def pack(self) -> bytes:
        return pickle.dumps(self, protocol=5)


def build_index(docs: DataFrame, segment: int = SEGMENT) -> DataFrame:
    """Postings of every word of every text; a row a segment. A null doc_id is stored as the least long."""
    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import uuid

        for batch in batches:
            for rows, texts in chunks(batch, "text", segment):
                ids = np.array(rows.column(0).fill_null(np.iinfo(np.int64).min).to_numpy(zero_copy_only=False), np.int64)
                row = Segment.of(texts).row(uuid.uuid4().hex, ids)
                yield pa.RecordBatch.from_arrays([pa.array([v]) for v in row], names=["segment", "doc_ids", "first", "terms", "lists", "positions"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(build, INDEX)


def item_words(items: DataFrame) -> DataFrame:
    """item_id and its word hashes."""
    def words(batches):
        for batch in batches:
            for rows, texts in chunks(batch, "text"):
                w = texts.words(ALNUM)
                h = w.hashes()
                yield pa.RecordBatch.from_arrays([rows.column(0), pa.array([h[a:b].tobytes() for a, b in zip(w.first[:-1], w.first[1:], strict=True)], pa.binary())], names=["item_id", "words"])

    return items.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).mapInArrow(words, "item_id long, words binary")


def query_blocks(items: DataFrame, window: int = WINDOW, block: int = BLOCK) -> tuple[int, Iterator[Phrases]]:
    """The number of blocks of the items' windows, about `block` bytes of text each, and one block after another, each built in a task."""
    rows = items.filter(F.col("item_id").isNotNull() & F.col("text").isNotNull()).select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).distinct()
    total = rows.agg(F.sum(F.octet_length("text"))).head()[0] or 0
    n = int(total // block) + 1
    dealt = item_words(rows).withColumn("block", F.pmod(F.xxhash64("item_id", "words"), F.lit(n)).cast("int"))
    if n > 1:
        dealt = keep(dealt)

    def build(batches):
        whole = [b for b in batches if b.num_rows]
        if whole:
            t = pa.Table.from_batches(whole)
            hashes = [np.frombuffer(x, np.uint64) for x in t.column("words").to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array([Phrases(t.column("item_id").to_numpy(), hashes, window).pack()], pa.binary())], names=["phrases"])

    def blocks() -> Iterator[Phrases]:
        for k in range(n):
            for row in dealt.filter(F.col("block") == k).coalesce(1).mapInArrow(build, "phrases binary").collect():
                yield pickle.loads(row[0])

    return n, blocks()


def _ranges(seg: Segment, q: Phrases) -> dict[int, tuple[list, list, list]]:
    """Of each hit document: items, first words and ends of the hit stretches, in words of the document."""
    phrase, start = seg.phrases(q)
    if not len(phrase):
        return {}
    many = np.diff(q.first)[phrase]
    item = q.items[np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many) + np.repeat(q.first[phrase], many)]
    start = np.repeat(start, many)
    stop = start + np.repeat(q.length[phrase], many)
    doc = np.searchsorted(seg.first, start, "right") - 1
    order = np.lexsort((start, item, doc))
    item, start, stop, doc = item[order], start[order], stop[order], doc[order]
    join = (doc[1:] == doc[:-1]) & (item[1:] == item[:-1]) & (start[1:] <= stop[:-1])
    lead = np.flatnonzero(np.concatenate([[True], ~join]))
    last = np.append(lead[1:], len(doc)) - 1
    out: dict[int, tuple[list, list, list]] = {}
    for d, i, a, b in zip(doc[lead].tolist(), item[lead].tolist(), start[lead].tolist(), np.maximum.reduceat(stop, lead).tolist() if len(last) else [], strict=True):
        got = out.setdefault(d, ([], [], []))
        got[0].append(i)
        got[1].append(a - int(seg.first[d]))
        got[2].append(b - int(seg.first[d]))
    return out


def _counts(index: DataFrame, q: Phrases) -> np.ndarray:
    """Places of each of a block's terms in all documents."""
    shared = index.sparkSession.sparkContext.broadcast(q.terms)

    def count(batches):
        total = np.zeros(len(shared.value), np.int64)
        for batch in batches:
            for k in range(batch.num_rows):
                seg, _ = Segment.read({n: batch.column(i)[k].as_py() for i, n in enumerate(batch.schema.names)})
                total += seg.postings(shared.value)
        some = np.flatnonzero(total)
        if len(some):
            yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(total[some])], names=["term", "n"])

    out = np.zeros(len(q.terms), np.int64)
    got = index.mapInArrow(count, "term long, n long").groupBy("term").agg(F.sum("n").alias("n")).toArrow()
    out[got.column("term").to_numpy()] = got.column("n").to_numpy()
    return out


def _found(index: DataFrame, q: Phrases | None, hits_only: bool) -> DataFrame:
    """Stretches and proximity matches of the items of one block in every document of the index, or only in those that have some."""
    shared = index.sparkSession.sparkContext.broadcast(None if q is None else q.choose(_counts(index, q)))

    def find(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                row = {n: batch.column(i)[k].as_py() for i, n in enumerate(batch.schema.names)}
                seg, ids = Segment.read(row)
                hit, near = ({}, {}) if shared.value is None else (_ranges(seg, shared.value), seg.near_items(shared.value, NEAR_SPAN))
                at = np.array(sorted({*hit, *near}) if hits_only else range(len(ids)), np.int64)
                got = [hit.get(d, ([], [], [])) for d in at.tolist()]
                arrays = [pa.array([row["segment"]] * len(at), pa.string()), pa.array(at.astype(np.int32)), pa.array(ids[at], mask=ids[at] == np.iinfo(np.int64).min), pa.array(np.diff(seg.first)[at])]
                arrays += [pa.array([g[j] for g in got], pa.list_(pa.int64() if j == 0 else pa.int32())) for j in range(3)]
                arrays.append(pa.array([near.get(d, []) for d in at.tolist()], pa.list_(pa.int64())))
                yield pa.RecordBatch.from_arrays(arrays, names=["segment", "doc_ix", "doc_id", "n_words", "items", "starts", "stops", "near"])

    return index.mapInArrow(find, FOUND)


def search(index: DataFrame, n: int, blocks: Iterator[Phrases]) -> DataFrame:
    """Hit stretches and proximity matches of every document of the index, documents without any included. Each of several blocks
    is a pass whose hits are kept."""
    if not hasattr(index, "_kept_at"):
        index = keep(index)  # segments must have the same names in every pass
    if n == 1:
        return _found(index, next(blocks, None), False)
    out = _found(index, None, False)
    for q in blocks:
        out = out.unionByName(keep(_found(index, q, True)))
    join = lambda c: F.flatten(F.collect_list(c)).alias(c)
    return out.groupBy("segment", "doc_ix").agg(F.first("doc_id").alias("doc_id"), F.first("n_words").alias("n_words"), join("items"), join("starts"), join("stops"), join("near"))


def report(found: DataFrame) -> DataFrame:
    """The digest columns of the stretches: words hit (each once), items found and their sha-256, items near."""
    pairs = F.array_sort(F.arrays_zip(F.col("starts").alias("s"), F.col("stops").alias("e")))
    start = F.struct(F.lit(0).cast("long").alias("hit"), F.lit(0).alias("to"))
    covered = F.aggregate(pairs, start, lambda a, x: F.struct((a["hit"] + F.greatest(F.lit(0), x["e"] - F.greatest(a["to"], x["s"]))).alias("hit"), F.greatest(a["to"], x["e"]).alias("to")))["hit"]
    items = F.array_sort(F.transform(F.array_distinct("items"), lambda x: x.cast("string")))
    return found.select("doc_id", "n_words", covered.alias("n_hit"), F.size(items).cast("long").alias("n_items"), F.sha2(F.concat_ws(",", items), 256).alias("items_sha256"), F.size(F.array_distinct("near")).cast("long").alias("n_near")).withColumn("contaminated", F.col("n_hit") > 0)


def contamination(docs: DataFrame, items: DataFrame, window: int = WINDOW) -> DataFrame:
    """Index all documents in the shared folder, search it for all windows, and report on every document."""
    return report(search(keep(build_index(docs)), *query_blocks(items, window)))


def proximity(index: DataFrame, words: list[str], span: int) -> DataFrame:
    """Documents of the index in which all words stand, in any order, within `span` consecutive words."""
    t = Texts(pa.array([" ".join(words)]))
    terms = t.words(ALNUM).hashes()

    def find(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                row = {n: batch.column(i)[k].as_py() for i, n in enumerate(batch.schema.names)}
                seg, ids = Segment.read(row)
                got = seg.near(terms, span)
                at = np.array([d for d, _ in got], np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(ids[at], pa.int64()), pa.array([w for _, w in got], pa.int64())], names=["doc_id", "width"])

    return index.mapInArrow(find, "doc_id long, width long")


def decontaminate(docs: DataFrame, items: DataFrame, window: int = WINDOW) -> DataFrame:
    """docs less the rows that hold a window of an item, all columns unchanged. Each chunk's segment lives in memory only.

    Several query blocks take a pass each over what the passes before it left.
    """
    n, blocks = query_blocks(items, window)

    def cleaned(rows: DataFrame, q: Phrases) -> DataFrame:
        shared = rows.sparkSession.sparkContext.broadcast(q)

        def clean(batches):
            for batch in batches:
                for part, texts in chunks(batch, "text", SEGMENT):
                    seg = Segment.of(texts)
                    hit = np.zeros(texts.n, bool)
                    _, start = seg.phrases(shared.value)
                    hit[np.searchsorted(seg.first, start, "right") - 1] = True
                    yield part.filter(pa.array(~hit))

        return rows.mapInArrow(clean, rows.schema)

    for q in blocks:
        docs = cleaned(docs, q) if n == 1 else keep(cleaned(docs, q))
    return docs
