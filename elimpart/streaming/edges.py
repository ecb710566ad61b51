"""Edges as streams: windows, sessions, repeats, late rows, joins, running degrees, incremental trees, greedy placement."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import tree as trees
from ..sources.tables import PROPERTY, USER, vertex
from ..storage import forget, keep, shared_folder

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_event_edges_stream(spark: SparkSession, sf_dir: str, file: str = "events.parquet") -> DataFrame:
    """ts, event_id, event_type, src, dst of the user-property edges of the events, as a stream; ts a timestamp with zone.

    The table may be a file or a folder of files: a pattern finds either, a stream's path by itself must be a folder.
    """
    raw = spark.readStream.schema(EVENTS).parquet(f"{sf_dir}/[{file[0]}]{file[1:]}")
    return event_edges(raw)


def event_edges(events: DataFrame) -> DataFrame:
    k = F.get_json_object("props", "$.k").try_cast("long")
    a, b = vertex(F.col("user_id"), USER), vertex(k, PROPERTY)
    return events.filter("ts is not null").select(F.col("ts").cast("timestamp").alias("ts"), "event_id", "event_type", F.least(a, b).alias("src"), F.greatest(a, b).alias("dst")).filter("src < dst")


def with_edge_watermark(edges: DataFrame, delay: str = "1 hour") -> DataFrame:
    return edges.withWatermark("ts", delay)


def windowed_edges(edges: DataFrame, size: str = "1 day", slide: str | None = None) -> DataFrame:
    """Edges a window, tumbling or sliding."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return edges.groupBy(w).agg(F.count("*").alias("edges"), F.approx_count_distinct("src").alias("sources")).select(F.col("window.start").alias("start"), "edges", "sources")


def session_edges(edges: DataFrame, gap: str = "1 hour") -> DataFrame:
    """Edges of each source's sessions."""
    return edges.groupBy(F.session_window("ts", gap), "src").agg(F.count("*").alias("edges")).select("src", F.col("session_window.start").alias("start"), "edges")


def dedup_edges(edges: DataFrame) -> DataFrame:
    """Each edge once within the watermark."""
    return edges.dropDuplicatesWithinWatermark(["src", "dst"])


def stream_degrees(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("vid")).groupBy("vid").agg(F.count("*").alias("degree"))


def keyed_edges(edges: DataFrame, order: DataFrame) -> DataFrame:
    """Stream edges with their ends' measures from a static order."""
    a, b = (order.select(F.col("vid").alias(v), F.col("measure").alias(f"{v}_m")) for v in ("src", "dst"))
    return edges.join(a, "src").join(b, "dst")


def interval_pairs(edges: DataFrame, first: str, then: str, within: str = "1 hour") -> DataFrame:
    """Events `then` of a source within a time after its events `first`: a join of two streams, bounded by watermarks.

    Time is cut into spans as long as `within`; an event `first` is dealt to every span that its time reaches, and source and
    span are the key, so that a source of many events is neither one task nor all pairs of its events.
    """
    reach = F.expr(f"interval {within}")
    length = F.greatest(F.unix_micros(F.timestamp_micros(F.lit(0).cast("long")) + reach), F.lit(1).cast("long"))
    span = lambda ts: F.floor(F.unix_micros(ts) / length)
    a = edges.filter(F.col("event_type") == first).select(F.col("src").alias("a_src"), F.col("ts").alias("a_ts"), F.col("event_id").alias("a_id"))
    b = edges.filter(F.col("event_type") == then).select(F.col("src").alias("b_src"), F.col("ts").alias("b_ts"), F.col("event_id").alias("b_id"))
    a = a.withColumn("a_span", F.explode(F.sequence(span(F.col("a_ts")), span(F.col("a_ts") + reach))))
    b = b.withColumn("b_span", span(F.col("b_ts")))
    near = (F.col("a_src") == F.col("b_src")) & (F.col("a_span") == F.col("b_span"))
    return a.join(b, near & (F.col("b_ts") >= F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + reach)).select("a_id", "b_id")


class _Kept:
    """One table a batch under a stream's checkpoint: what a restarted query goes on from."""

    def __init__(self, spark: SparkSession, checkpoint: str, name: str):
        self.spark, self.at = spark, f"{checkpoint.rstrip('/')}/{name}"
        self._path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.at).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    def numbers(self) -> list[int]:
        root = self._path(self.at)
        names = [f.getPath().getName() for f in self._fs.listStatus(root)] if self._fs.exists(root) else []
        return sorted(int(n) for n in names if n.isdigit() and self._fs.exists(self._path(f"{self.at}/{n}/_SUCCESS")))

    def before(self, number: int) -> DataFrame | None:
        """The state after the last batch before this one; none at the start."""
        known = [n for n in self.numbers() if n < number]
        return self.spark.read.parquet(f"{self.at}/{known[-1]}") if known else None

    def put(self, number: int, df: DataFrame) -> DataFrame:
        """Keeps df as the state after a batch (again, if the batch is run again) and drops states that no restart needs."""
        df.write.mode("overwrite").parquet(f"{self.at}/{number}")
        for old in self.numbers()[:-3]:
            self._fs.delete(self._path(f"{self.at}/{old}"), True)
        return self.spark.read.parquet(f"{self.at}/{number}")


def split_late(edges: DataFrame, delay: str, on_time: Callable[[DataFrame], None], late: Callable[[DataFrame], None], checkpoint: str | None = None):
    """Rows older than the largest time of earlier batches less the delay go to `late`, the others to `on_time`; none is dropped.

    The largest time lies under the checkpoint, so that a restarted query goes on with it.
    """
    spark = edges.sparkSession
    checkpoint = checkpoint or shared_folder(spark)
    state = _Kept(spark, checkpoint, "seen")

    def step(batch: DataFrame, number: int) -> None:
        rows = keep(batch)
        held = state.before(number)
        seen = held.head()[0] if held is not None else None
        old = F.lit(False) if seen is None else F.col("ts") < F.lit(seen) - F.expr(f"interval {delay}")
        on_time(rows.filter(~old))
        late(rows.filter(old))
        top = rows.agg(F.max("ts").cast("timestamp").alias("seen"))
        state.put(number, top if held is None else top.unionByName(held).agg(F.max("seen").alias("seen")))
        forget(rows)

    return edges.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def drain(df: DataFrame, mode: str = "append") -> list:
    """The rows of a stream over what is there now, on the driver (tests and small results)."""
    return stored(df, mode).collect()


def stored(df: DataFrame, mode: str = "append") -> DataFrame:
    """The rows of a stream over what is there now, in the shared folder: all batches' rows, of mode "complete" the last batch's.

    Each batch writes a table of its own (again, if it is run again), so the driver holds no rows however many there are.
    """
    spark, place = df.sparkSession, shared_folder(df.sparkSession)

    def step(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{place}/rows/{number}")

    q = df.writeStream.foreachBatch(step).option("checkpointLocation", f"{place}/checkpoint").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    batches = _Kept(spark, place, "rows").numbers()
    if not batches:
        return spark.createDataFrame([], df.schema)
    return spark.read.schema(df.schema).parquet(*[f"{place}/rows/{n}" for n in (batches[-1:] if mode == "complete" else batches)])


def stream_tree(edges: DataFrame, order: DataFrame, checkpoint: str | None = None, on_tree: Callable[[DataFrame, int], None] | None = None, **options):
    """Keeps the elimination tree of all edges so far, in a frozen order. Each batch reduces the old tree with the new edges.

    Trees lie under the checkpoint, one a batch: a restarted query goes on from the last, and a batch that is run again
    gives the same tree, as reduction is idempotent. Returns the query and a dict whose "tree" is the latest.
    """
    spark = edges.sparkSession
    checkpoint = checkpoint or shared_folder(spark)
    kept = _Kept(spark, checkpoint, "tree")
    bare = order.select("vid", "measure", F.lit(None).cast("long").alias("parent"))
    last = kept.numbers()
    state: dict = {"tree": kept.before(last[-1] + 1) if last else bare}

    def step(batch: DataFrame, number: int) -> None:
        old = kept.before(number)
        state["tree"] = kept.put(number, trees.extend_tree(bare if old is None else old, batch.select("src", "dst").distinct(), order, **options))
        if on_tree:
            on_tree(state["tree"], number)

    q = edges.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    return q, state


def degree_drift(old: DataFrame, now: DataFrame) -> float:
    """Share of vertices whose degree has at least doubled since the order was frozen: over a threshold, rank anew and rebuild."""
    a = old.select("vid", F.col("measure").alias("old")).join(now.select("vid", F.col("degree").alias("now")), "vid", "right")
    n, moved = a.agg(F.count("*"), F.count_if(F.col("now") >= 2 * F.greatest(F.coalesce("old", F.lit(0)), F.lit(1)))).head()
    return moved / n if n else 0.0


def stream_greedy(edges: DataFrame, k: int, shards: int = 4) -> DataFrame:
    """Greedy placement with a state a shard: replica sets and loads live in the state store; shards do not know each other."""
    def place(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        import json

        held = json.loads(state.get[0]) if state.exists else {"load": [0] * k, "at": {}}
        load, at = held["load"], held["at"]
        for pdf in batches:
            parts = []
            for x, y in zip(pdf["src"].astype(str), pdf["dst"].astype(str), strict=True):
                a, b = set(at.get(x, ())), set(at.get(y, ()))
                p = min(a & b or a | b or range(k), key=lambda j: (load[j], j))
                load[p] += 1
                at[x], at[y] = sorted(a | {p}), sorted(b | {p})
                parts.append(p)
            yield pd.DataFrame({"src": pdf["src"], "dst": pdf["dst"], "part": pd.Series(parts, dtype="int32")})
        state.update((json.dumps(held),))

    keyed = edges.select("src", "dst", F.pmod(F.xxhash64("src", "dst"), F.lit(shards)).alias("shard"))
    return keyed.groupBy("shard").applyInPandasWithState(place, "src long, dst long, part int", "held string", "append", "NoTimeout")
