"""Document quality from a linear-chain conditional random field over lines.

Every line is good or bad. A line's potentials come from features of itself and of its two neighbours, the chain's from
a 2 x 2 transition table; forward-backward marginals, weighted by line length, are averaged to a document's share of
good text, which a logistic curve fitted on the training documents turns into the probability of label 1.

Labels exist for documents only. Lines first take their document's label; after each round, lines of bad documents that
the model holds for good are relabelled (at least one line of a bad document stays bad).

Training takes a bounded sample of labelled documents (SAMPLE), all lines of each; only line features reach the driver.
There, chains of more than PIECE lines are cut into several (every line counts, with its neighbours' features); scores
always come from whole chains.

Defined cases: a null or empty text is one empty line and gets that line's score; repeated rows are scored each; with no
labels of both kinds every score is 0.5; an empty table gives no rows. Other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .sampling import labelled
from .storage import plus
from .textbytes import NONSPACE, Texts, chunks

#: Labelled documents of each label that training reads; lines of a chain in training.
SAMPLE = 2000
PIECE = 256
ROUNDS, STEPS, RATE, L2 = 2, 60, 0.1, 1e-3
#: From here on a score means label 1.
THRESHOLD = 0.3

_BYTE = np.arange(256)
_UPPER = (_BYTE >= 0x41) & (_BYTE <= 0x5A)
_LOWER = (_BYTE >= 0x61) & (_BYTE <= 0x7A)
_DIGIT = (_BYTE >= 0x30) & (_BYTE <= 0x39)
_SYMBOL = np.isin(_BYTE, np.frombuffer(b"#*$%&<>{}[]=+~^\\@_", np.uint8))
_PIPE = np.isin(_BYTE, np.frombuffer(b"|\t", np.uint8))
_BANG = np.isin(_BYTE, np.frombuffer(b"!?", np.uint8))
_STOP = np.isin(_BYTE, np.frombuffer(b".!?:", np.uint8))


def line_features(texts: Texts) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Features of every line with its neighbours', lengths in bytes, and each text's first line."""
    t = texts
    starts, ends, first = t.lines()
    size = ends - starts
    of = lambda table: t.total(table[t.bytes], starts, ends)
    upper, lower = of(_UPPER), of(_LOWER)
    w = t.words(NONSPACE)
    line = np.searchsorted(starts, w.starts, "right") - 1 if len(w.starts) else np.zeros(0, np.int64)
    # empty lines may begin where the next line of the same text does not: starts ascend strictly but for empty texts
    line = np.maximum(line, 0)
    n = np.bincount(line, minlength=len(starts)).astype(np.float64)
    h = w.hashes()
    again = np.zeros(len(h), bool)
    for back in (1, 2):
        again[back:] |= (h[back:] == h[:-back]) & (line[back:] == line[:-back])
    same = np.bincount(line[again], minlength=len(starts))
    per = np.maximum(n, 1)
    last = np.where(size > 0, t.bytes[np.maximum(ends - 1, 0)] if len(t.bytes) else 0, 0)
    own = np.stack([
        upper / np.maximum(upper + lower, 1), np.minimum(of(_SYMBOL) / per, 1), np.minimum(of(_PIPE) / per, 1), np.minimum(of(_BANG) / per, 1), same / per, of(_DIGIT) / np.maximum(size, 1),
    ], 1)
    alone = np.stack([np.ones(len(starts)), np.minimum(n, 40) / 40, size == 0, np.minimum(size / per, 20) / 20, _STOP[last], np.minimum(same, 10) / 10], 1)
    before, after = np.zeros_like(own), np.zeros_like(own)
    before[1:], after[:-1] = own[:-1], own[1:]
    before[first[:-1]] = 0
    after[first[1:] - 1] = 0
    return np.concatenate([alone, own, before, after], 1).astype(np.float32), size, first


def marginals(emit: np.ndarray, trans: np.ndarray, first: np.ndarray, pairs: bool = False):
    """P(bad) of every line; emit: log-potential of bad against good, trans[i, j]: of j after i. With pairs, also the summed P(i, j)."""
    size = np.diff(first)
    order = np.argsort(-size, kind="stable")
    head, size = first[:-1][order], size[order]
    e = np.stack([np.zeros(len(emit)), emit], 1)
    alpha, beta = np.zeros_like(e), np.zeros_like(e)
    if not len(size):
        return (np.zeros(0), np.zeros((2, 2))) if pairs else np.zeros(0)
    lead = np.searchsorted(-size, -np.arange(1, size[0] + 1), "right")
    alpha[head] = e[head]
    for t in range(1, size[0]):
        at = head[: lead[t]] + t
        alpha[at] = np.logaddexp(alpha[at - 1, :1] + trans[0], alpha[at - 1, 1:] + trans[1]) + e[at]
    for t in range(size[0] - 1, 0, -1):
        at = head[: lead[t]] + t
        x = beta[at] + e[at]
        beta[at - 1] = np.logaddexp(x[:, :1] + trans[:, 0], x[:, 1:] + trans[:, 1])
    z = alpha + beta
    logz = np.logaddexp(z[:, 0], z[:, 1])
    p = np.exp(z[:, 1] - logz)
    if not pairs:
        return p
    later = np.setdiff1d(np.arange(len(emit)), first[:-1])
    joint = alpha[later - 1][:, :, None] + trans[None] + (beta[later] + e[later])[:, None, :] - logz[later][:, None, None]
    return p, np.exp(joint).sum(0)


class LineField:
    def __init__(self, n: int):
        self.w, self.trans = np.zeros(n), np.zeros((2, 2))
        self.slope, self.shift = 1.0, 0.0

    def _step(self, x, y, weight, first, state):
        bad, joint = marginals(x @ self.w, self.trans, first, True)
        later = np.setdiff1d(np.arange(len(y)), first[:-1])
        seen = np.zeros((2, 2))
        np.add.at(seen, (y[later - 1], y[later]), 1)
        g = np.concatenate([x.T @ ((bad - y) * weight) / weight.sum() + L2 * self.w, ((joint - seen) / len(y) + L2 * self.trans).ravel()])
        state["n"] += 1
        state["a"] = 0.9 * state["a"] + 0.1 * g
        state["b"] = 0.99 * state["b"] + 0.01 * g**2
        d = RATE * state["a"] / (1 - 0.9 ** state["n"]) / (np.sqrt(state["b"] / (1 - 0.99 ** state["n"])) + 1e-8)
        self.w -= d[:-4]
        self.trans -= d[-4:].reshape(2, 2)

    def fit(self, x: np.ndarray, size: np.ndarray, first: np.ndarray, good: np.ndarray) -> "LineField":
        owner = np.repeat(np.arange(len(good)), np.diff(first))
        y = 1 - good[owner]
        n = np.diff(first)
        chains = np.unique(np.concatenate([first, np.concatenate([np.arange(a, b, PIECE) for a, b in zip(first[:-1], first[1:], strict=True)])]))
        for k in range(ROUNDS):
            state = {"n": 0, "a": np.zeros(len(self.w) + 4), "b": np.zeros(len(self.w) + 4)}
            weight = np.ones(len(y))
            weight /= np.sqrt(n)[owner]
            for _ in range(STEPS):
                self._step(x, y, weight, chains, state)
            if k + 1 < ROUNDS:
                p = marginals(x @ self.w, self.trans, first)
                worst = np.maximum.reduceat(p, first[:-1])
                y = ((good[owner] == 0) & ((p >= 0.5) | (p >= worst[owner]))).astype(np.int64)
        q = self.share(x, size, first)
        self._calibrate(np.log(np.clip(q, 1e-4, 1 - 1e-4) / (1 - np.clip(q, 1e-4, 1 - 1e-4))), good)
        return self

    def _calibrate(self, z: np.ndarray, good: np.ndarray) -> None:
        """The likeliest logistic curve of those that meet THRESHOLD at the cut with the fewest errors, both labels weighing the same."""
        order = np.argsort(z, kind="stable")
        zs, g = z[order], good[order]
        lost = np.concatenate([[0], np.cumsum(g)]) / max(1, g.sum())
        passed = 1 - np.concatenate([[0], np.cumsum(1 - g)]) / max(1, (1 - g).sum())
        err = lost + passed
        best = np.flatnonzero(err <= err.min() + 1e-12)
        k = int(best[len(best) // 2])
        cut = zs[0] - 1 if k == 0 else zs[-1] + 1 if k == len(zs) else (zs[k - 1] + zs[k]) / 2
        level, weight = np.log(THRESHOLD / (1 - THRESHOLD)), np.where(good == 1, 0.5 / max(1, good.sum()), 0.5 / max(1, (1 - good).sum()))
        slope = 1.0
        for _ in range(50):  # Newton's method on the slope, its logarithm drawn towards 0
            p = 1 / (1 + np.exp(-np.clip(slope * (z - cut) + level, -40, 40)))
            g = (weight * (good - p) * (z - cut)).sum() - 0.01 * np.log(slope) / slope
            h = (weight * p * (1 - p) * (z - cut) ** 2).sum() + 0.01 / slope**2
            slope = float(np.clip(slope + g / h, slope / 2, slope * 2))
        self.slope, self.shift = slope, float(level - slope * cut)

    def share(self, x, size, first) -> np.ndarray:
        """Length-weighted probability of good lines; the plain mean where all lines are empty."""
        good = 1 - marginals(x @ self.w, self.trans, first)
        weight = size.astype(np.float64)
        total = np.add.reduceat(weight, first[:-1])
        owner = np.repeat(np.arange(len(first) - 1), np.diff(first))
        weight = np.where(total[owner] > 0, weight, 1.0)
        return np.add.reduceat(good * weight, first[:-1]) / np.add.reduceat(weight, first[:-1])

    def score(self, x, size, first) -> np.ndarray:
        q = np.clip(self.share(x, size, first), 1e-4, 1 - 1e-4)
        return 1 / (1 + np.exp(-(self.slope * np.log(q / (1 - q)) + self.shift)))


def fit(docs: DataFrame, labels: DataFrame, learn: Column | None, sample: int = SAMPLE) -> LineField | None:
    """A field for the labelled documents among which `learn` holds."""

    def gather(batches):
        for batch in batches:
            for rows, texts in chunks(batch, "text"):
                x, size, first = line_features(texts)
                part = [slice(a, b) for a, b in zip(first[:-1], first[1:], strict=True)]
                yield pa.RecordBatch.from_arrays([rows.column(0), rows.column(1), pa.array([x[p].tobytes() for p in part], pa.binary()), pa.array([size[p].tobytes() for p in part], pa.binary())], names=["doc_id", "y", "x", "size"])

    texts = labelled(docs, labels.filter(F.col("quality") < 2), "quality", sample, 5, learn).select(F.col("doc_id").cast("string").alias("doc_id"), "y", "text")
    rows = sorted(texts.mapInArrow(gather, "doc_id string, y int, x binary, size binary").collect(), key=lambda r: r["doc_id"])
    if len({r["y"] for r in rows}) < 2:
        return None
    width = line_features(Texts(pa.array(["a"])))[0].shape[1]
    xs = [np.frombuffer(r["x"], np.float32).reshape(-1, width) for r in rows]
    first = np.concatenate([[0], np.cumsum([len(x) for x in xs])])
    return LineField(width).fit(np.concatenate(xs).astype(np.float64), np.concatenate([np.frombuffer(r["size"], np.int64) for r in rows]), first, np.array([r["y"] for r in rows]))


def score(docs: DataFrame, field: LineField | None) -> DataFrame:
    """doc_id and score (0 to 1, higher: label 1 likelier) of every row of docs."""
    shared = docs.sparkSession.sparkContext.broadcast(field)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for batch in batches:
            for rows, texts in chunks(batch, "text"):
                s = np.full(texts.n, 0.5) if model is None else model.score(*line_features(texts))
                yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(s)], names=["doc_id", "score"])

    return docs.select("doc_id", F.col("text").cast("string").alias("text")).mapInArrow(run, plus(docs.select("doc_id"), score=T.DoubleType()))
