"""Toxicity grades by cumulative-link (proportional odds) ordinal regression on hashed word features.

P(grade > k) = 1 / (1 + exp(-(w x - t_k))) for ascending thresholds t_0 < t_1 < ...: one weight vector serves them all.
The severity is the expected grade, the sum of these probabilities; a document is rejected when P(grade > 0) >= 0.5.

Labels are grades from 0 (clean) up. Where they have only the values 0 and 1, as labels.toxic does, toxic documents are
first graded 1 to GRADES - 1 by which quantile of a two-grade fit's w x they fall in, and all grades are fitted anew.

Features are the words and the word beginnings of PREFIXES bytes present in the whole text (hashed to BUCKETS; the
beginnings let inflected forms that training never saw count), those kept being the KEEP of largest chi-square
against the label on the sample, if over CHI (chance gives less in so many buckets). The sample is bounded (about SAMPLE
documents of each label).

Defined cases: a null or empty text has no features and gets the intercept's severity; repeated rows are graded each;
without labels of both kinds nothing is rejected and the severity is 0; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .sampling import labelled
from .storage import plus, without
from .textbytes import ALNUM, Texts, chunks

SAMPLE = 3000
BUCKETS = 1 << 18
KEEP = 512
PREFIXES = (4, 5)
CHI = 20.0
GRADES = 4
STEPS, RATE, L2 = 300, 0.1, 3e-4


def features(texts: Texts) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (text, feature bucket) pairs, ascending."""
    w = texts.words(ALNUM)
    owner = w.owner().astype(np.int64) * BUCKETS
    pairs = [owner + (w.hashes() % np.uint64(BUCKETS)).astype(np.int64)]
    for n in PREFIXES:
        long = w.ends - w.starts > n
        h = texts.hashes(w.starts[long], w.starts[long] + n, 1)
        pairs.append(owner[long] + (h % np.uint64(BUCKETS)).astype(np.int64))
    pair = np.unique(np.concatenate(pairs))
    return pair // BUCKETS, pair % BUCKETS


class OrdinalModel:
    """weights: bucket -> weight, zero for those not kept; thresholds ascend."""

    def __init__(self):
        self.weights, self.thresholds = np.zeros(BUCKETS), np.zeros(1)

    def fit(self, row: np.ndarray, bucket: np.ndarray, labels: np.ndarray, grades: int = GRADES) -> "OrdinalModel":
        toxic = (labels > 0).astype(np.int64)
        n = len(toxic)
        both = np.bincount(bucket, minlength=BUCKETS).astype(np.float64)
        hits = np.bincount(bucket, weights=toxic[row].astype(np.float64), minlength=BUCKETS)
        share = toxic.mean()
        chi = (hits - both * share) ** 2 / np.maximum(both * share * (1 - share) * (1 - both / n), 1e-9)
        chi[both < 3] = 0
        kept = np.argsort(-chi, kind="stable")[:KEEP]
        kept = np.sort(kept[chi[kept] > CHI])
        place = np.full(BUCKETS, -1)
        place[kept] = np.arange(len(kept))
        ok = place[bucket] >= 0
        row, col = row[ok], place[bucket[ok]]
        grade = np.unique(labels, return_inverse=True)[1]
        if grade.max() == 1:
            w, t = self._descend(row, col, toxic, len(kept), 1)
            z = np.bincount(row, weights=w[col], minlength=n)
            cuts = np.quantile(z[toxic == 1], np.arange(1, grades - 1) / (grades - 1))
            grade[toxic == 1] = 1 + np.searchsorted(cuts, z[toxic == 1], "right")
            grade = np.unique(grade, return_inverse=True)[1]
        w, t = self._descend(row, col, grade, len(kept), int(grade.max()))
        self.weights[kept] = w
        self.thresholds = t
        return self

    @staticmethod
    def _descend(row, col, grade, width, k) -> tuple[np.ndarray, np.ndarray]:
        """Maximum likelihood with an L2 penalty; thresholds are t_0 and the exponentials of their steps."""
        n = len(grade)
        p = np.zeros(width + k)
        p[width] = 1.0
        a, b = np.zeros_like(p), np.zeros_like(p)
        mass = np.bincount(grade, minlength=k + 1).astype(np.float64)
        weight = (n / ((k + 1) * np.maximum(mass, 1)))[grade] if k == 1 else np.where(grade == 0, n / (2 * max(mass[0], 1)), n / (2 * max(n - mass[0], 1)))
        up = lambda z: 1 / (1 + np.exp(-np.clip(z, -40, 40)))
        for s in range(1, STEPS + 1):
            steps = np.exp(p[width + 1 :])
            t = p[width] + np.concatenate([[0], np.cumsum(steps)])
            z = np.bincount(row, weights=p[col], minlength=n)
            low = np.where(grade > 0, up(z - t[np.maximum(grade - 1, 0)]), 1.0)
            high = np.where(grade < k, up(z - t[np.minimum(grade, k - 1)]), 0.0)
            q = np.maximum(low - high, 1e-12)
            dl, dh = low * (1 - low) * (grade > 0), high * (1 - high) * (grade < k)
            gz = -(dl - dh) / q * weight / n
            gt = np.zeros(k)
            np.add.at(gt, np.maximum(grade - 1, 0), dl / q * weight / n)
            np.add.at(gt, np.minimum(grade, k - 1), -dh / q * weight / n)
            g = np.concatenate([np.bincount(col, weights=gz[row], minlength=width) + L2 * p[:width], [gt.sum()], np.cumsum(gt[::-1])[::-1][1:] * steps])
            a, b = 0.9 * a + 0.1 * g, 0.99 * b + 0.01 * g**2
            p = p - RATE * (a / (1 - 0.9**s)) / (np.sqrt(b / (1 - 0.99**s)) + 1e-8)
        return p[:width], p[width] + np.concatenate([[0], np.cumsum(np.exp(p[width + 1 :]))])

    def grade(self, texts: Texts) -> np.ndarray:
        """P(grade > k) of every text, a column for each k."""
        row, bucket = features(texts)
        z = np.bincount(row, weights=self.weights[bucket], minlength=texts.n)
        return 1 / (1 + np.exp(-np.clip(z[:, None] - self.thresholds, -40, 40)))


def fit(docs: DataFrame, labels: DataFrame, learn: Column | None = None, sample: int = SAMPLE) -> OrdinalModel | None:
    """A model of the grades in labels.toxic, from the documents among which `learn` holds."""
    texts = labelled(docs, labels, "toxic", sample, 9, learn).select(F.col("doc_id").cast("string").alias("doc_id"), "y", "text")

    def gather(batches):
        for batch in batches:
            for rows, t in chunks(batch, "text"):
                row, bucket = features(t)
                at = np.searchsorted(row, np.arange(t.n + 1))
                yield pa.RecordBatch.from_arrays([rows.column(0), rows.column(1), pa.array([bucket[a:b].astype(np.int32).tobytes() for a, b in zip(at[:-1], at[1:], strict=True)], pa.binary())], names=["doc_id", "y", "x"])

    rows = sorted(texts.mapInArrow(gather, "doc_id string, y int, x binary").collect(), key=lambda r: r["doc_id"])
    if len({r["y"] for r in rows}) < 2 or all(r["y"] > 0 for r in rows):
        return None
    xs = [np.frombuffer(r["x"], np.int32) for r in rows]
    return OrdinalModel().fit(np.repeat(np.arange(len(xs)), [len(x) for x in xs]), np.concatenate(xs).astype(np.int64), np.array([r["y"] for r in rows]))


def grade(docs: DataFrame, model: OrdinalModel | None) -> DataFrame:
    """docs with severity, grade (the likeliest count of thresholds passed) and rejected; equal names are replaced."""
    base = without(docs, "severity", "grade", "rejected")
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rows, texts in chunks(batch, "text"):
                p = np.zeros((texts.n, 1)) if shared.value is None else shared.value.grade(texts)
                yield pa.RecordBatch.from_arrays([*rows.columns, pa.array(p.sum(1)), pa.array((p >= 0.5).sum(1).astype(np.int32)), pa.array(p[:, 0] >= 0.5)], names=[*rows.schema.names, "severity", "grade", "rejected"])

    return base.mapInArrow(run, plus(base, severity=T.DoubleType(), grade=T.IntegerType(), rejected=T.BooleanType()))


def keep_clean(docs: DataFrame, model: OrdinalModel | None) -> DataFrame:
    """docs less the rejected rows, all columns unchanged."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in batches:
            for rows, texts in chunks(batch, "text"):
                yield rows if shared.value is None else rows.filter(pa.array(shared.value.grade(texts)[:, 0] < 0.5))

    return docs.mapInArrow(run, docs.schema)
