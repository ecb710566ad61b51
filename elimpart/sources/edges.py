"""Edge lists in files, and sinks.

The packed format is one record of 96 bits an edge: two 48-bit little-endian ids.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.order import ranked
from .tables import canonical_edges

RECORD = 12


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", a: str = "src", b: str = "dst", sep: str = r"\s+", comment: str = "#") -> DataFrame:
    """Canonical edges of a parquet, json or csv table with columns a, b, or of text lines of two numbers. Comment lines are skipped."""
    if fmt == "text":
        t = spark.read.text(path).filter(~F.col("value").startswith(comment) & (F.trim("value") != ""))
        p = F.split(F.trim("value"), sep)
        return canonical_edges(t.select(F.try_element_at(p, F.lit(1)).try_cast("long").alias("x"), F.try_element_at(p, F.lit(2)).try_cast("long").alias("y")), F.col("x"), F.col("y"))
    if fmt == "csv":
        df = spark.read.csv(path, schema=f"{a} long, {b} long", header=True, comment=comment)
    elif fmt == "json":
        df = spark.read.schema(f"{a} long, {b} long").json(path)
    else:
        df = spark.read.format(fmt).load(path)
    return canonical_edges(df, F.col(a).cast("long"), F.col(b).cast("long"))


def pack(src: np.ndarray, dst: np.ndarray) -> bytes:
    raw = np.stack([src, dst], 1).astype("<u8").view(np.uint8).reshape(-1, 2, 8)
    if raw[:, :, 6:].any():
        raise ValueError("ids need more than 48 bits")
    return raw[:, :, :6].tobytes()


def unpack(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    if len(data) % RECORD:
        raise ValueError("the file ends within a record")
    raw = np.zeros((len(data) // RECORD, 2, 8), np.uint8)
    raw[:, :, :6] = np.frombuffer(data, np.uint8).reshape(-1, 2, 6)
    ids = raw.view("<u8").reshape(-1, 2).astype(np.int64)
    return ids[:, 0], ids[:, 1]


def write_packed_edges(graph: DataFrame, path: str) -> DataFrame:
    """Packed files, one a partition, through the file system of the path's URI; the paths written."""
    def put(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import uuid

        from pyarrow import fs

        system, root = fs.FileSystem.from_uri(path)
        system.create_dir(root, recursive=True)
        name, n = f"{uuid.uuid4().hex}.edges", 0
        with system.open_output_stream(f"{root}/{name}") as out:
            for b in batches:
                out.write(pack(b.column(0).to_numpy(), b.column(1).to_numpy()))
                n += b.num_rows
        yield pa.RecordBatch.from_arrays([pa.array([f"{path}/{name}"]), pa.array([n])], names=["path", "edges"])

    return graph.select("src", "dst").mapInArrow(put, "path string, edges long")


def read_packed_edges(spark: SparkSession, paths: str | list[str]) -> DataFrame:
    """Canonical edges of packed files. A file is a row: keep files to a few hundred MB."""
    files = spark.read.format("binaryFile").load(paths).select("content")

    def get(batches):
        for b in batches:
            for data in b.column(0):
                u, v = unpack(data.as_py())
                for a in range(0, len(u), 1 << 16):
                    yield pa.RecordBatch.from_arrays([pa.array(u[a : a + (1 << 16)]), pa.array(v[a : a + (1 << 16)])], names=["a", "b"])

    return canonical_edges(files.mapInArrow(get, "a long, b long"), F.col("a"), F.col("b"))


def write_packed_tree(tree: DataFrame, path: str) -> DataFrame:
    """A tree as an array of parents: 8 bytes a vertex in rank order, the parent's rank or -1; path, first rank and vertices of each file."""
    place = ranked(tree.select("vid", "measure", "parent"), ["measure", "vid"], "rank")
    up = place.select(F.col("vid").alias("parent"), F.col("rank").alias("up"))
    rows = place.join(up, "parent", "left").select("rank", F.coalesce("up", F.lit(-1)).cast("long").alias("up"))

    def put(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow import fs

        held = [b for b in batches if b.num_rows]
        if not held:
            return
        t = pa.Table.from_batches(held)
        system, root = fs.FileSystem.from_uri(path)
        system.create_dir(root, recursive=True)
        first = t.column("rank")[0].as_py()
        name = f"{first:015d}.parents"  # the same name when a task is run again
        with system.open_output_stream(f"{root}/{name}") as out:
            out.write(t.column("up").to_numpy().astype("<i8").tobytes())
        yield pa.RecordBatch.from_arrays([pa.array([f"{path}/{name}"]), pa.array([first]), pa.array([t.num_rows])], names=["path", "first", "vertices"])

    return rows.repartitionByRange("rank").sortWithinPartitions("rank").mapInArrow(put, "path string, first long, vertices long")


def read_packed_tree(spark: SparkSession, paths: list[str]) -> DataFrame:
    """rank, up of packed parent arrays; up is null at roots."""
    files = spark.read.format("binaryFile").load(paths).select("path", "content")

    def get(batches):
        for b in batches:
            for name, data in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                up = np.frombuffer(data.as_py(), "<i8")
                first = int(name.rsplit("/", 1)[-1].split(".")[0])
                yield pa.RecordBatch.from_arrays([pa.array(first + np.arange(len(up))), pa.array(up, mask=up < 0)], names=["rank", "up"])

    return files.mapInArrow(get, "rank long, up long")


def file_bytes(spark: SparkSession, paths: list[str]) -> int:
    """Bytes of some files, as the file system tells."""
    return spark.read.format("binaryFile").load(paths).select(F.sum("length")).head()[0] or 0


def write_bucketed(graph: DataFrame, table: str, buckets: int = 64) -> None:
    """A table hashed and sorted by the earlier id, for joins on it without a shuffle."""
    graph.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src", "dst").saveAsTable(table)


def write_runs(runs: DataFrame, path: str) -> None:
    """Appends run records, a directory a graph."""
    runs.write.mode("append").partitionBy("graph").parquet(path)


def write_parts(parts: DataFrame, path: str) -> None:
    """A directory a part."""
    parts.repartition("part").write.mode("overwrite").partitionBy("part").parquet(path)


def write_tree(tree: DataFrame, path: str) -> None:
    tree.select("vid", "measure", "parent").write.mode("overwrite").parquet(path)


def read_tree(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("vid long, measure long, parent long").parquet(path)


def adjacency_rows(graph: DataFrame) -> DataFrame:
    """vid, neighbors: compressed rows. A hub's row is as long as its degree."""
    both = graph.select("src", "dst").unionByName(graph.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    return both.groupBy(F.col("src").alias("vid")).agg(F.array_sort(F.collect_list("dst")).alias("neighbors"))
