"""Language identification by a byte convolutional network, trained and applied in numpy.

Bytes are embedded, filters of several widths slide over fixed-length windows, each filter keeps its maximum, and a
softmax over the maxima gives the language. The windows tile the whole text; their log-probabilities, weighted by
length, are averaged. Training takes a bounded sample of labelled texts (SAMPLE, shared evenly by all languages of the
labelled rows), whole; prediction reads all bytes of all texts.

Defined cases: a null text and a text without a letter give `und` with score 0; ties go to the language first in
alphabetical order; repeated rows are answered each; without labelled texts everything is `und`; an empty table gives
no rows. Columns other than doc_id, text and (in training) lang are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .sampling import unit
from .storage import plus
from .textbytes import Texts, chunks

#: Labelled texts that training reads, of all languages together (LEAST of a language at least).
SAMPLE, LEAST = 3000, 20
#: Bytes in a window, dimensions of a byte, filter widths, filters of each width.
LENGTH, DIM, WIDTHS, FILTERS = 256, 8, (2, 3, 4), 12
EPOCHS, BATCH, RATE = 4, 64, 0.01

_BYTE = np.arange(256)
_ASCII_LETTER = ((_BYTE >= 0x41) & (_BYTE <= 0x5A)) | ((_BYTE >= 0x61) & (_BYTE <= 0x7A))
_FOLD = np.where((_BYTE >= 0x41) & (_BYTE <= 0x5A), _BYTE + 32, _BYTE).astype(np.int16)


class ByteNet:
    """Embedding, filters padded to the largest width, softmax weights. Byte 256 pads a short window."""

    def __init__(self, labels: list[str], seed: int = 5):
        r = np.random.default_rng(seed)
        wide, n = max(WIDTHS), FILTERS * len(WIDTHS)
        self.labels = labels
        self.embed = r.normal(0, 0.5, (257, DIM)).astype(np.float32)
        self.mask = np.zeros((wide, DIM, n), np.float32)
        for k, w in enumerate(WIDTHS):
            self.mask[:w, :, k * FILTERS : (k + 1) * FILTERS] = 1
        self.filters = (r.normal(0, 0.3, (wide, DIM, n)) * self.mask).astype(np.float32)
        self.bias = np.zeros(n, np.float32)
        self.out = r.normal(0, 0.1, (n, len(labels))).astype(np.float32)
        self.shift = np.zeros(len(labels), np.float32)

    def maxima(self, windows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Each filter's maximum over a window, and the place of it."""
        wide = self.filters.shape[0]
        x = self.embed[windows].reshape(len(windows), -1)
        n = windows.shape[1] - wide + 1
        view = np.lib.stride_tricks.as_strided(x, (len(windows), n, wide * DIM), (x.strides[0], DIM * 4, 4))
        y = view.reshape(-1, wide * DIM) @ self.filters.reshape(wide * DIM, -1)
        return y.reshape(len(windows), n, -1)

    def logits(self, windows: np.ndarray) -> np.ndarray:
        return np.maximum(self.maxima(windows).max(1) + self.bias, 0) @ self.out + self.shift

    def train(self, windows: np.ndarray, y: np.ndarray, seed: int = 6) -> "ByteNet":
        names = ("embed", "filters", "bias", "out", "shift")
        m1 = {k: np.zeros_like(getattr(self, k)) for k in names}
        m2 = {k: np.zeros_like(getattr(self, k)) for k in names}
        r, step, wide = np.random.default_rng(seed), 0, self.filters.shape[0]
        for _ in range(EPOCHS):
            order = r.permutation(len(windows))
            for at in range(0, len(order), BATCH):
                pick = order[at : at + BATCH]
                w = windows[pick]
                conv = self.maxima(w)
                arg = conv.argmax(1)
                h = np.take_along_axis(conv, arg[:, None], 1)[:, 0] + self.bias
                a = np.maximum(h, 0)
                z = a @ self.out + self.shift
                p = np.exp(z - z.max(1, keepdims=True))
                p /= p.sum(1, keepdims=True)
                p[np.arange(len(pick)), y[pick]] -= 1
                p /= len(pick)
                dh = (p @ self.out.T) * (h > 0)
                g = {"out": a.T @ p, "shift": p.sum(0), "bias": dh.sum(0)}
                g["filters"], g["embed"] = np.zeros_like(self.filters), np.zeros_like(self.embed)
                rows = np.arange(len(pick))[:, None]
                for j in range(wide):
                    b = w[rows, arg + j]
                    g["filters"][j] = np.einsum("nfd,nf->df", self.embed[b], dh)
                    np.add.at(g["embed"], b, dh[:, :, None] * self.filters[j].T[None])
                g["filters"] *= self.mask
                step += 1
                for k in names:
                    m1[k] = 0.9 * m1[k] + 0.1 * g[k]
                    m2[k] = 0.999 * m2[k] + 0.001 * g[k] ** 2
                    setattr(self, k, (getattr(self, k) - RATE * (m1[k] / (1 - 0.9**step)) / (np.sqrt(m2[k] / (1 - 0.999**step)) + 1e-8)).astype(np.float32))
        return self


def tile(texts: Texts) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Fixed-length windows over all bytes (A-Z as a-z), the text of each and its bytes; an empty text has none."""
    size = np.diff(texts.off)
    n = -(-size // LENGTH)
    owner = np.repeat(np.arange(texts.n), n)
    nth = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    start = texts.off[owner] + nth * LENGTH
    held = np.minimum(LENGTH, texts.off[owner + 1] - start)
    padded = np.concatenate([_FOLD[texts.bytes], np.full(LENGTH, 256, np.int16)])
    windows = padded[start[:, None] + np.arange(LENGTH)]
    windows[np.arange(LENGTH) >= held[:, None]] = 256
    return windows, owner, held


def lettered(texts: Texts) -> np.ndarray:
    """Texts with a letter of any script."""
    out = texts.total(_ASCII_LETTER[texts.bytes], texts.off[:-1], texts.off[1:]) > 0
    for i in np.flatnonzero(~out & (np.diff(texts.off) > 0)):
        out[i] = any(c.isalpha() for c in texts.bytes[texts.off[i] : texts.off[i + 1]].tobytes().decode("utf-8", "replace"))
    return out & texts.valid


def fit(docs: DataFrame, learn: Column, sample: int = SAMPLE) -> ByteNet | None:
    """A network for all languages of the rows where `learn` holds, from about sample / languages whole texts of each.

    The texts are those whose hashed doc_id and text lie under the language's share; equal rows count once.
    """
    rows = docs.filter(learn & F.col("lang").isNotNull() & F.col("text").isNotNull()).select(F.col("doc_id").cast("string").alias("doc_id"), F.col("lang").cast("string").alias("lang"), F.col("text").cast("string").alias("text"))
    many = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not many:
        return None
    labels = sorted(many)
    quota = max(LEAST, sample // len(labels))
    shares = docs.sparkSession.createDataFrame([(k, quota / n) for k, n in many.items()], "lang string, share double")
    picked = rows.join(F.broadcast(shares), "lang").filter(unit(F.col("doc_id"), F.octet_length("text"), F.lit(3)) < F.col("share")).select("doc_id", "lang", "text").distinct()
    got = sorted(map(tuple, picked.collect()), key=lambda r: (r[0] or "", r[1], r[2]))
    windows, owner, held = tile(Texts(pa.array([r[2] for r in got], pa.string())))
    y = np.array([labels.index(r[1]) for r in got], np.int64)[owner]
    return ByteNet(labels).train(windows[held >= 16], y[held >= 16])


def predict(docs: DataFrame, net: ByteNet | None) -> DataFrame:
    """doc_id, lang_pred and score of every row of docs."""
    shared = docs.sparkSession.sparkContext.broadcast(net)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for batch in batches:
            for rows, texts in chunks(batch, "text", 1 << 18):
                lang, score = np.full(texts.n, "und", object), np.zeros(texts.n)
                known = lettered(texts)
                if model is not None and known.any():
                    windows, owner, held = tile(texts)
                    z = np.concatenate([model.logits(windows[a : a + 1024]) for a in range(0, len(windows), 1024)])
                    z -= z.max(1, keepdims=True)
                    logp = z - np.log(np.exp(z).sum(1, keepdims=True))
                    weight = held / np.maximum(np.bincount(owner, weights=held, minlength=texts.n), 1)[owner]
                    mean = np.stack([np.bincount(owner, weights=logp[:, k] * weight, minlength=texts.n) for k in range(len(model.labels))], 1)
                    p = np.exp(mean - mean.max(1, keepdims=True))
                    p /= p.sum(1, keepdims=True)
                    lang[known] = np.array(model.labels, object)[p.argmax(1)][known]
                    score[known] = p.max(1)[known]
                yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(lang, pa.string()), pa.array(score)], names=["doc_id", "lang_pred", "score"])

    return docs.select("doc_id", F.col("text").cast("string").alias("text")).mapInArrow(run, plus(docs.select("doc_id"), lang_pred=T.StringType(), score=T.DoubleType()))
