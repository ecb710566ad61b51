"""Vectorised work on the UTF-8 bytes of an Arrow string column: word bounds, word hashes, sums by word or line.

Texts are taken whole. A batch is cut between rows into chunks of about CHUNK bytes, so that memory follows the chunk
(or one text, where that is longer), not the batch.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

CHUNK = 1 << 20

_BYTE = np.arange(256)
#: Bytes of words without Unicode knowledge: ASCII digits, ASCII letters, every byte of a non-ASCII character.
ALNUM = (_BYTE >= 0x80) | ((_BYTE >= 0x30) & (_BYTE <= 0x39)) | ((_BYTE >= 0x41) & (_BYTE <= 0x5A)) | ((_BYTE >= 0x61) & (_BYTE <= 0x7A))
#: Every byte but space, tab, newline, vertical tab, form feed, carriage return.
NONSPACE = ~((_BYTE == 0x20) | ((_BYTE >= 0x09) & (_BYTE <= 0x0D)))
#: Bytes that begin a code point.
LEAD = (_BYTE & 0xC0) != 0x80

_LOWER = np.where((_BYTE >= 0x41) & (_BYTE <= 0x5A), _BYTE + 32, _BYTE)
_ODD = np.uint64(0x9E3779B97F4A7C15)
_INVERSE = np.uint64(pow(int(_ODD), -1, 1 << 64))
_POWERS = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _table(seed: int) -> np.ndarray:
    return np.random.default_rng(seed).integers(1, 1 << 63, 256, dtype=np.uint64)[_LOWER]


_TABLES = {0: _table(11), 1: _table(23)}
_CASED = {s: np.random.default_rng(37 + s).integers(1, 1 << 63, 256, dtype=np.uint64) for s in (0, 1)}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS[0]) < n:
        size = max(n, CHUNK + 1)
        for k, base in ((0, _ODD), (1, _INVERSE)):
            p = np.full(size, base, np.uint64)
            p[0] = 1
            _POWERS[k] = np.multiply.accumulate(p)
    return _POWERS[0][:n], _POWERS[1][:n]


def mix(h: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values whose every output bit depends on all input bits."""
    h = h.astype(np.uint64, copy=True)
    h ^= h >> np.uint64(33)
    h *= np.uint64(0xFF51AFD7ED558CCD)
    h ^= h >> np.uint64(33)
    h *= np.uint64(0xC4CEB9FE1A85EC53)
    h ^= h >> np.uint64(33)
    return h


class Texts:
    """Some whole texts as one byte array. A null text is an empty one whose `valid` is false."""

    def __init__(self, column: pa.Array):
        self.valid = np.ones(len(column), bool)
        if column.null_count:
            self.valid = column.is_valid().to_numpy(zero_copy_only=False)
            column = column.fill_null("")
        wide = pa.types.is_large_string(column.type)
        _, offsets, data = column.buffers()
        off = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
        raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
        self.bytes = raw[off[0] : off[-1]] if len(off) else raw[:0]
        self.off = off - off[0]
        self.n = len(column)

    def words(self, table: np.ndarray) -> "Words":
        return Words(self, table)

    def lines(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Start and end byte of every newline-split line (an empty text has one empty line), and each text's first line."""
        newline = np.flatnonzero(self.bytes == 0x0A)
        starts = np.concatenate([self.off[:-1], newline + 1])
        ends = np.concatenate([self.off[1:], newline])
        owner = np.concatenate([np.arange(self.n), np.searchsorted(self.off[1:], newline, "right")])
        starts = starts[np.lexsort((starts, owner))]
        ends = ends[np.lexsort((ends, owner))]
        first = np.concatenate([[0], np.cumsum(np.bincount(owner, minlength=self.n))]).astype(np.int64)
        return starts, ends, first

    def total(self, flags: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Sum of one value a byte over the ranges [start, end)."""
        c = np.concatenate([[0], np.cumsum(flags, dtype=np.int64)])
        return c[ends] - c[starts]

    def hashes(self, starts: np.ndarray, ends: np.ndarray, seed: int = 0, cased: bool = False) -> np.ndarray:
        """64-bit hashes of byte ranges; A-Z count as a-z unless cased."""
        power, inverse = _powers(len(self.bytes) + 1)
        v = (_CASED if cased else _TABLES)[seed][self.bytes]
        v *= power[: len(v)]
        c = np.zeros(len(v) + 1, np.uint64)
        np.cumsum(v, out=c[1:])
        h = (c[ends] - c[starts]) * inverse[starts]
        h += (ends - starts).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)
        return mix(h)


class Words:
    """Maximal runs of bytes of a class inside each text; first[i]:first[i + 1] are the words of text i."""

    def __init__(self, texts: Texts, table: np.ndarray):
        inside = table[texts.bytes]
        edge = np.zeros(len(inside) + 1, bool)
        edge[texts.off] = True
        before = np.concatenate([[False], inside[:-1]]) if len(inside) else inside
        after = np.concatenate([inside[1:], [False]]) if len(inside) else inside
        self.texts = texts
        self.starts = np.flatnonzero(inside & (~before | edge[:-1]))
        self.ends = np.flatnonzero(inside & (~after | edge[1:])) + 1
        self.first = np.searchsorted(self.starts, texts.off)

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def owner(self) -> np.ndarray:
        return np.repeat(np.arange(self.texts.n), self.counts)

    def hashes(self, seed: int = 0, cased: bool = False) -> np.ndarray:
        return self.texts.hashes(self.starts, self.ends, seed, cased)


def runs(h: np.ndarray, k: int) -> np.ndarray:
    """Hash of the k words from each word on; the last k - 1 positions of the result have no meaning."""
    out = np.zeros(len(h), np.uint64)
    for j in range(min(k, len(h))):
        out[: len(h) - j] += h[j:] * np.uint64(pow(int(_ODD), j + 1, 1 << 64))
    return mix(out)


def chunks(batch: pa.RecordBatch, column: str, limit: int = CHUNK) -> Iterator[tuple[pa.RecordBatch, Texts]]:
    """Row slices of a batch whose texts hold about `limit` bytes, at least a row each."""
    if not batch.num_rows:
        return
    col = batch.column(batch.schema.get_field_index(column))
    if not (pa.types.is_string(col.type) or pa.types.is_large_string(col.type)):
        col = col.cast(pa.string())
    whole = Texts(col)
    at = 0
    while at < batch.num_rows:
        to = max(at + 1, int(np.searchsorted(whole.off, whole.off[at] + limit, "right")) - 1)
        yield batch.slice(at, to - at), Texts(col.slice(at, to - at))
        at = to


def within(sorted_values: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Index in sorted_values of each wanted value, -1 where it is missing."""
    if not len(sorted_values):
        return np.full(len(wanted), -1, np.int64)
    at = np.searchsorted(sorted_values, wanted)
    at[at == len(sorted_values)] = 0
    return np.where(sorted_values[at] == wanted, at, -1)
