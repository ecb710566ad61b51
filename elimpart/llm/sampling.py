"""Bounded samples by hash thresholds: no partition sends more than its share, nothing is sorted, the same rows every time."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Label values that a model may learn from: 0 to LABELS - 1.
LABELS = 10


def unit(*cols: Column) -> Column:
    """A uniform number in [0, 1) from a hash."""
    return F.shiftrightunsigned(F.xxhash64(*cols), 11).cast("double") / float(1 << 53)


def labelled(docs: DataFrame, labels: DataFrame, column: str, sample: int, seed: int, learn: Column | None = None) -> DataFrame:
    """doc_id, y, text of about `sample` labelled documents of each value of labels[column]; whole texts.

    The documents are those whose hashed doc_id lies under sample / (documents of that label), so that their number is
    `sample` give or take a few per cent however many there are, and all where there are fewer. Of several labels of a
    document the largest counts, of several texts the least; rows without doc_id or label are not learned from.
    """
    marked = labels.filter(F.col(column).isin(*range(LABELS)) & F.col("doc_id").isNotNull()).select("doc_id", F.col(column).cast("int").alias("y"))
    if learn is not None:
        marked = marked.filter(learn)
    n = {r["y"]: r["n"] for r in marked.groupBy("y").agg(F.approx_count_distinct("doc_id").alias("n")).collect()}
    part = F.lit(0.0)
    for y, many in n.items():
        part = F.when(F.col("y") == y, F.lit(min(1.0, sample / max(many, 1)))).otherwise(part)
    picked = marked.filter(unit(F.col("doc_id").cast("string"), F.lit(seed)) < part).groupBy("doc_id").agg(F.max("y").alias("y"))
    texts = docs.select("doc_id", F.col("text").cast("string").alias("text")).join(F.broadcast(picked), "doc_id")
    return texts.groupBy("doc_id", "y").agg(F.min("text").alias("text"))
