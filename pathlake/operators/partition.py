"""Partitioning schemes, remote edges, the directory and the quality of a partitioning."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pathlake.sources.graph import PropertyGraph
from pathlake.store import stored

Rule = Callable[[Column | str], Column]


def _col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def by_hash(parts: int) -> Rule:
    """The default: a fast hash of the id."""
    return lambda c: F.pmod(F.xxhash64(_col(c)), F.lit(parts)).cast("int")


def by_md5(parts: int) -> Rule:
    """A hash that other engines share: the first eight hex digits of the id's md5."""
    return lambda c: F.pmod(F.conv(F.substring(F.md5(_col(c)), 1, 8), 16, 10).cast("long"), F.lit(parts)).cast("int")


def by_key(parts: int) -> Rule:
    """The number after the id's prefix, modulo: keys that count up are spread evenly."""
    return lambda c: F.pmod(F.split(_col(c), ":")[1].cast("long"), F.lit(parts)).cast("int")


def by_type(prefixes: list[str]) -> Rule:
    """A partition for each node type."""
    return lambda c: F.coalesce(*[F.when(_col(c).startswith(p), F.lit(k)) for k, p in enumerate(prefixes)], F.lit(len(prefixes)))


def by_range(parts: int, highest: int) -> Rule:
    """Neighbouring keys together."""
    return lambda c: F.least(F.floor(F.split(_col(c), ":")[1].cast("long") * parts / (highest + 1)), F.lit(parts - 1)).cast("int")


def label_propagation(nodes: DataFrame, edges: DataFrame, parts: int, rounds: int = 3) -> DataFrame:
    """directory(id, part): nodes move to the partition most of their neighbours are in; ties to the least. Each round is stored."""
    both = edges.select("src", "dst").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    labels = nodes.select("id", by_hash(parts)("id").alias("part"))
    for _ in range(rounds):
        votes = both.join(labels, F.col("dst") == F.col("id")).groupBy("src", "part").agg(F.count(F.lit(1)).alias("n"))
        best = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("n"), "part"))
        moved = votes.withColumn("r", best).where("r = 1").select(F.col("src").alias("id"), F.col("part").alias("to"))
        labels = stored(labels.join(moved, "id", "left").select("id", F.coalesce("to", "part").alias("part")), "labels")
    return labels


class Directory:
    """Where a node lives: a rule, or a table (id, part) for schemes that aren't a rule."""

    def __init__(self, rule: Rule | None = None, table: DataFrame | None = None):
        self.rule, self.table = rule, table

    def locate(self, df: DataFrame, column: str, name: str) -> DataFrame:
        if self.rule:
            return df.withColumn(name, self.rule(column))
        found = self.table.select(F.col("id").alias("_id"), F.col("part").alias(name))
        return df.join(found, df[column] == found["_id"], "left").drop("_id")


def partition_report(g: PropertyGraph, rule: Rule) -> DataFrame:
    """(part, nodes, edges_out, remote_out) of a rule."""
    nodes = g.all_nodes().groupBy(rule("id").alias("part")).agg(F.count(F.lit(1)).alias("nodes"))
    edges = g.all_edges().groupBy(rule("src").alias("part")).agg(F.count(F.lit(1)).alias("edges_out"), F.sum((rule("src") != rule("dst")).cast("long")).alias("remote_out"))
    return nodes.join(edges, "part", "full").na.fill(0)


def edge_cut(g: PropertyGraph, rule: Rule) -> DataFrame:
    """(etype, edges, remote): how many edges of each type cross partitions."""
    return g.all_edges().groupBy("etype").agg(F.count(F.lit(1)).alias("edges"), F.sum((rule("src") != rule("dst")).cast("long")).alias("remote"))


def place_join(loads: DataFrame) -> DataFrame:
    """The partition with the least load of (part, load) rows; ties to the least number."""
    return loads.orderBy("load", "part").limit(1)
