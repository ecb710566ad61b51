"""Column functions of the engine in Arrow batches: packed edge records, and aggregates over a group's edges."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import kernels


def packed_record(src: Column, dst: Column) -> Column:
    """The 12-byte record of an edge."""

    @F.pandas_udf("binary")
    def pack(a: pd.Series, b: pd.Series) -> pd.Series:
        raw = np.stack([a.to_numpy(np.int64), b.to_numpy(np.int64)], 1).astype("<u8").view(np.uint8).reshape(-1, 2, 8)[:, :, :6]
        return pd.Series([r.tobytes() for r in raw.reshape(-1, 12)])

    return pack(src, dst)


def forest_edges(src: Column, dst: Column) -> Column:
    """Aggregate: edges of the elimination forest of a group's edges, in id order; the group must fit a task."""

    @F.pandas_udf("long")
    def count(a: pd.Series, b: pd.Series) -> int:
        ids, at = np.unique(np.concatenate([a.to_numpy(np.int64), b.to_numpy(np.int64)]), return_inverse=True)
        u, v = at[: len(a)], at[len(a) :]
        return int((kernels.eliminate(np.minimum(u, v), np.maximum(u, v), len(ids)) >= 0).sum())

    return count(src, dst)


def replica_map(edge_parts: DataFrame) -> DataFrame:
    """vid, held: a map from each part that holds a vertex to the vertex's edges there."""
    n = edge_parts.select(F.explode(F.array("src", "dst")).alias("vid"), "part").groupBy("vid", "part").agg(F.count("*").alias("n"))
    return n.groupBy("vid").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("part", "n")))).alias("held"))
