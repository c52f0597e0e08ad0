"""Reading and writing graphs and results."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pathlake.sources.graph import EdgeTable, NodeTable, PropertyGraph
from pathlake.store import fresh_path

EDGE_SCHEMA = "eid string, src string, dst string, etype string, directed boolean"


def read_edges(spark: SparkSession, path: str, fmt: str, schema: str = EDGE_SCHEMA) -> DataFrame:
    """Edge or node lists as csv, json or parquet with a fixed schema; a broken csv or json row stops the read."""
    reader = spark.read.schema(schema)
    if fmt == "csv":
        reader = reader.option("header", True)
    return (reader.option("mode", "FAILFAST") if fmt in ("csv", "json") else reader).format(fmt).load(path)


def store_graph(g: PropertyGraph, folder: str | None = None, indexes: Sequence[tuple[str, str]] = ()) -> PropertyGraph:
    """Writes every type once and returns the graph over the files: nodes clustered by id, edges in two copies clustered by either end.

    Rows are ranged and sorted by the column they are looked up by, so a test of it reads the row groups
    and pages that may hold it; a Bloom filter stands beside each. Nothing is computed again by queries:
    derived ids and edges are plain columns of the files. indexes names (node type, attribute) pairs that get
    a secondary index, a table of (value, id) clustered by value. The folder defaults to one in the shared folder.
    """
    folder = folder or fresh_path(g.spark, "graph")

    def put(df: DataFrame, key: str, name: str) -> DataFrame:
        rows = df.repartitionByRange(key).sortWithinPartitions(key)
        rows.write.option(f"parquet.bloom.filter.enabled#{key}", "true").parquet(f"{folder}/{name}")
        return g.spark.read.schema(df.schema).parquet(f"{folder}/{name}")

    nodes = {}
    for n, t in g.nodes.items():
        own = {a: put(t.df.select(F.col(a).alias("value"), "id"), "value", f"index/{n}.{a}") for kind, a in indexes if kind == n}
        nodes[n] = NodeTable(n, put(t.df, "id", f"nodes/{n}"), t.prefix, t.key, t.indexed | {"id"} | set(own), own)
    edges = {}
    for n, e in g.edges.items():
        out = put(e.df, "src", f"out/{n}")  # the second copy is made from the first, so what an edge is derived from is read once
        edges[n] = EdgeTable(n, e.src, e.dst, out, e.directed, put(out, "dst", f"in/{n}"))
    return PropertyGraph(nodes, edges, g.counts)


def write_graph(g: PropertyGraph, database: str, buckets: int = 8) -> dict[str, str]:
    """Two copies of the edges, bucketed and sorted by either end, so that a hop needs no shuffle of edges; returns table names."""
    g.spark.sql(f"create database if not exists {database}")
    edges = g.all_edges()
    for end in ("src", "dst"):
        (edges.write.mode("overwrite").partitionBy("etype").bucketBy(buckets, end).sortBy(end)
         .option(f"parquet.bloom.filter.enabled#{end}", "true").saveAsTable(f"{database}.edges_{end}"))
    g.all_nodes().write.mode("overwrite").partitionBy("ntype").bucketBy(buckets, "id").sortBy("id").saveAsTable(f"{database}.nodes")
    return {"out": f"{database}.edges_src", "in": f"{database}.edges_dst", "nodes": f"{database}.nodes"}


def write_paths(df: DataFrame, path: str | None, fmt: str = "parquet", mode: str = "error") -> None:
    """Results as parquet, csv, json, or noop, which runs the query and keeps nothing."""
    writer = df.write.format(fmt).mode("overwrite" if fmt == "noop" else mode)
    if fmt == "noop":
        writer.save()
    elif fmt == "csv":
        writer.option("header", True).save(path)
    else:
        writer.save(path)


def next_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges between events that follow each other for a user, by time."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    after = F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return e.withColumn("to", after).where("to is not null").select(F.concat(F.lit("NextEvent:"), F.col("event_id").cast("string")).alias("eid"), F.concat(F.lit("E:"), F.col("event_id").cast("string")).alias("src"), F.concat(F.lit("E:"), F.col("to").cast("string")).alias("dst"))


def next_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges between the turns of a conversation."""
    c = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn")
    after = F.lead("turn").over(Window.partitionBy("conv_id").orderBy("turn"))
    name = lambda t: F.concat_ws(":", F.lit("T"), F.col("conv_id").cast("string"), t.cast("string"))
    return c.withColumn("to", after).where("to is not null").select(F.concat(F.lit("NextTurn:"), name(F.col("turn"))).alias("eid"), name(F.col("turn")).alias("src"), name(F.col("to")).alias("dst"))


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src, dst): a row for each href of each page."""
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    href = F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1)))
    return pages.select(F.concat(F.lit("G:"), F.col("page_id").cast("string")).alias("src"), href.alias("dst"))
