"""Connected components of an edge table by alternating large-star and small-star rounds.

What has few edges is closed by one task instead, as rounds of jobs would take longer than the work.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathlake.llm.common import materialise, release_memory

LOCAL_EDGES = 250_000  # counted before: so many pairs of ids at most meet in one task, some 10 MB


def least_reached(u: np.ndarray, v: np.ndarray, n: int) -> np.ndarray:
    """The smallest of nodes 0..n-1 that each one reaches: least neighbours and pointer jumps until nothing moves."""
    label = np.arange(n)
    while True:
        before = label.copy()
        low = np.minimum(label[u], label[v])
        for ends in (label[u], label[v], u, v):
            np.minimum.at(label, ends, low)
        label = label[label]
        if np.array_equal(label, before):
            return label


def _close(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    parts = [b for b in batches if b.num_rows]
    if parts:
        u, v = (pa.concat_arrays([b.column(k) for b in parts]) for k in (0, 1))
        nodes = pa.concat_arrays([u, v]).unique()
        nodes = nodes.take(pc.sort_indices(nodes))
        a, b = (pc.index_in(x, nodes).to_numpy(zero_copy_only=False) for x in (u, v))
        yield pa.RecordBatch.from_arrays([nodes, nodes.take(pa.array(least_reached(a, b, len(nodes))))], names=["node", "label"])
    release_memory()


def components(edges: DataFrame, a: str = "a", b: str = "b", rounds: int | None = None, local_edges: int = LOCAL_EDGES) -> DataFrame:
    """(node, label): the smallest node that each node of an edge reaches; nodes without edges are not listed.

    Every round points nodes at smaller neighbours and is stored in the shared folder. Each step groups
    by min() and joins back, so a hub's edges are pre-aggregated and its join can be split. With a number
    of rounds the search ends after them: a label is then some node that its node reaches.
    """

    def star(e: DataFrame, small: bool) -> DataFrame:
        """Large: every larger neighbour of a node points at the node's least neighbour; small: every smaller one and the node itself."""
        if small:
            own = e.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
        else:
            own = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = own.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
        least = materialise(least, "least")
        met = own.join(least, "u")
        if small:
            out = met.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v")))
        else:
            out = met.where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        return materialise(out.where("u <> v").distinct(), "star")

    def settled(e: DataFrame) -> bool:
        """No node points at two others, and none is both pointed at and pointing."""
        ends = e.select(F.col("u").alias("x"), F.lit(1).alias("out"), F.lit(0).alias("into")).unionByName(e.select(F.col("v").alias("x"), F.lit(0).alias("out"), F.lit(1).alias("into")))
        return ends.groupBy("x").agg(F.sum("out").alias("out"), F.max("into").alias("into")).where("out > 1 or (out > 0 and into > 0)").isEmpty()

    def roots(e: DataFrame) -> DataFrame:
        """Nodes that are pointed at only, as their own label."""
        return e.select(F.col("v").alias("node")).distinct().join(e.select(F.col("u").alias("node")).distinct(), "node", "left_anti").withColumn("label", F.col("node"))

    current = materialise(edges.select(F.col(a).alias("u"), F.col(b).alias("v")).where("u <> v").distinct(), "edges")
    if current.count() <= local_edges:
        kind = current.schema["u"].dataType.simpleString()
        return materialise(current.coalesce(1).mapInArrow(_close, f"node {kind}, label {kind}"), "components")
    done = 0
    while True:
        current, done = star(star(current, small=False), small=True), done + 1
        if done == rounds or (rounds is None and settled(current)):
            return current.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("label")).unionByName(roots(current))
