"""Streams of events on the graph: windowed counts, late rows, duplicates, one-hop matches, pairs and per-user chains."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from pathlake.store import base_dir, stored

SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def stream_table(spark: SparkSession, folder: str, schema: str = SCHEMA, files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(folder)


def live_edge_counts(stream: DataFrame, delay: str = "1 hour", window: str = "1 day", slide: str | None = None) -> DataFrame:
    """(start, event_type, events) of tumbling or sliding windows; rows later than the delay are dropped by the watermark."""
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return stream.withWatermark("ts", delay).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("events")).select(F.col("w.start").alias("start"), "event_type", "events")


def session_counts(stream: DataFrame, gap: str = "2 hours", delay: str = "1 hour") -> DataFrame:
    """(user_id, start, end, events) of sessions."""
    s = F.session_window("ts", gap)
    return stream.withWatermark("ts", delay).groupBy("user_id", s.alias("s")).agg(F.count(F.lit(1)).alias("events")).select("user_id", "s.start", "s.end", "events")


def dedup_stream(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def continuous_match(stream: DataFrame, customers: DataFrame, nations: DataFrame) -> DataFrame:
    """Event - customer - nation: a static hop for each new event."""
    hop = customers.select(F.col("c_custkey").alias("user_id"), F.col("c_nationkey").alias("n_nationkey"))
    return stream.join(hop, "user_id").join(F.broadcast(nations.select("n_nationkey", "n_name")), "n_nationkey")


def pair_events(first: DataFrame, second: DataFrame, gap: str = "1 hour", delay: str = "1 hour") -> DataFrame:
    """(user_id, a, b): an event of the second stream within the gap after one of the first."""
    a = first.withWatermark("ts", delay).select(F.col("user_id").alias("u"), F.col("event_id").alias("a"), F.col("ts").alias("ta"))
    b = second.withWatermark("ts", delay).select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("tb"))
    return a.join(b, F.expr(f"u = user_id and tb >= ta and tb <= ta + interval {gap}")).select("user_id", "a", "b")


def next_event_stateful(stream: DataFrame) -> DataFrame:
    """(user_id, src, dst): edges between consecutive events of a user, the last one kept as state. Within a batch events go by time."""

    def chain(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        ids = rows["event_id"].tolist()
        before = [state.get[0]] if state.exists else []
        state.update((ids[-1],))
        chained = before + ids
        yield pd.DataFrame({"user_id": key[0], "src": chained[:-1], "dst": chained[1:]})

    return stream.groupBy("user_id").applyInPandasWithState(chain, "user_id long, src long, dst long", "last long", "append", GroupStateTimeout.NoTimeout)


def run_to_table(stream: DataFrame, name: str, mode: str = "append", on_batch: Callable[[DataFrame, int], None] | None = None) -> DataFrame:
    """Runs a stream over all that is there and returns what it wrote; the sink and its log are in the shared folder."""
    spark = stream.sparkSession
    base = f"{base_dir(spark)}/streams/{name}"
    writer = stream.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{base}/log").outputMode(mode)
    if on_batch:
        writer.foreachBatch(on_batch).start().awaitTermination()
        return None
    if mode == "append":
        writer.format("parquet").option("path", f"{base}/rows").start().awaitTermination()
        return spark.read.parquet(f"{base}/rows")
    done: list[int] = []

    def whole(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/rows-{batch_id}")
        done.append(batch_id)

    writer.foreachBatch(whole).start().awaitTermination()  # each batch writes all rows anew; the last one stays
    return spark.read.parquet(f"{base}/rows-{done[-1]}") if done else spark.createDataFrame([], stream.schema)


def extend_closure(reached: DataFrame, edges: DataFrame, added: DataFrame) -> DataFrame:
    """(start, node) pairs after new edges: only what the new edges reach from pairs known before is walked, until nothing is new.

    reached holds all pairs over the old edges, starts included; edges (src, dst) holds old and new ones.
    """
    rounds = [reached.select("start", "node")]
    step = lambda front, over: front.join(over, F.col("node") == F.col("src")).select("start", F.col("dst").alias("node")).distinct()
    front, over = rounds[0], added.select("src", "dst")
    while True:
        front = stored(step(front, over).join(reduce(DataFrame.unionByName, rounds), ["start", "node"], "left_anti"), "closure")
        if front.isEmpty():
            return reduce(DataFrame.unionByName, rounds)
        rounds.append(front)
        over = edges.select("src", "dst")


def merge_counts(path: str) -> Callable[[DataFrame, int], None]:
    """A batch function that adds counts by event type to a stored table; a batch that is repeated replaces itself."""

    def on_batch(batch: DataFrame, batch_id: int) -> None:
        batch.groupBy("event_type").agg(F.count(F.lit(1)).alias("events")).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return on_batch
