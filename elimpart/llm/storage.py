"""Shared-folder tables (see elimpart.storage), and columns added to tables that may have columns of the same names."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T

from ..storage import forget, keep, shared_folder

__all__ = ["forget", "keep", "plus", "shared_folder", "without"]


def without(df: DataFrame, *names: str) -> DataFrame:
    """df less the columns of these names in any case: an operator's own columns replace an input's of equal name."""
    mine = {n.lower() for n in names}
    return df.select(*[f"`{c}`" for c in df.columns if c.lower() not in mine])


def plus(df: DataFrame, **columns: T.DataType) -> T.StructType:
    """The schema of df with further columns."""
    return T.StructType([*df.schema.fields, *[T.StructField(n, t) for n, t in columns.items()]])
