"""Synthetic graphs: scale-free, uniform, and skewed types and attributes. Every value comes from md5 of its key, so any engine makes the same."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from pathlake.sources.graph import EdgeTable, NodeTable, PropertyGraph

SIZES = {"0.5M": 1_000, "1M": 2_000, "2M": 4_000, "4M": 8_000, "1024M": 2_048_000}  # nodes, the published sizes over 500

# the synthetic schema: types from the most to the least frequent; shares fall as 1 / rank
NODE_TYPES = {"LineItem": "L:", "Order": "O:", "Customer": "C:", "Event": "E:", "Part": "P:", "Supplier": "S:", "Nation": "N:", "Region": "R:"}
EDGE_TYPES = [
    ("Contains", "Order", "LineItem"), ("ShippedBy", "LineItem", "Supplier"), ("OfPart", "LineItem", "Part"), ("Placed", "Customer", "Order"), ("Did", "Customer", "Event"),
    ("Friend", "Customer", "Customer"), ("Supplies", "Supplier", "Part"), ("LivesIn", "Customer", "Nation"), ("BasedIn", "Supplier", "Nation"), ("InRegion", "Nation", "Region"),
]


def draw(*key: Column | str | int) -> Column:
    """A 32-bit integer from the key's parts joined by colons."""
    parts = [k.cast("string") if isinstance(k, Column) else F.lit(str(k)) if isinstance(k, int) else F.col(k).cast("string") for k in key]
    return F.conv(F.substring(F.md5(F.concat_ws(":", *parts)), 1, 8), 16, 10).cast("long")


RMAT = (0.57, 0.19, 0.19)  # shares of the first three quadrants


def rmat(spark: SparkSession, scale: int, edge_factor: int = 5, a: float = RMAT[0], b: float = RMAT[1], c: float = RMAT[2], seed: int = 42, partitions: int | None = None) -> DataFrame:
    """(eid, src, dst) of edge_factor * 2**scale edges over 2**scale nodes; each bit of both ends is drawn by quadrant. No shuffle."""
    n = edge_factor << scale
    return rmat_edges(spark.range(0, n, 1, partitions) if partitions else spark.range(n), scale, a, b, c, seed)


def rmat_edges(numbers: DataFrame, scale: int, a: float = RMAT[0], b: float = RMAT[1], c: float = RMAT[2], seed: int = 42) -> DataFrame:
    """(eid, src, dst): the edge of each number in the column id, over 2**scale nodes."""
    cuts = [int(x * 2**32) for x in (a, a + b, a + b + c)]
    drawn = F.transform(F.sequence(F.lit(0), F.lit(scale - 1)), lambda i: draw(F.col("id"), i, F.lit(seed)))
    low = lambda v: ((v >= cuts[0]) & (v < cuts[1])) | (v >= cuts[2])
    bits = lambda test: F.aggregate("drawn", F.lit(0).cast("long"), lambda acc, v: acc * 2 + test(v).cast("long"))
    return numbers.select("id", drawn.alias("drawn")).select(F.col("id").alias("eid"), bits(lambda v: v >= cuts[1]).alias("src"), bits(low).alias("dst"))


def numbers_of(table: DataFrame, key: str) -> tuple[DataFrame, int]:
    """A table's keys, which count from 0, as the column id, and the greatest of them. A row without a key has no number."""
    rows = table.select(F.col(key).alias("id")).where("id is not null")
    return rows, rows.agg(F.max("id")).first()[0] or 0


def scale_for(most: int, edge_factor: int = 5) -> int:
    """The least scale (1 at least) of a graph whose edges are numbered up to most."""
    return max(1, (most // edge_factor).bit_length())


def rmat_edges_sql(table: str, key: str, seed: int = 42) -> str:
    """In DuckDB, rmat_edges() of a table's keys at their scale."""
    return f"""with g as (select cast(greatest(1, length(bin(max({key}) // 5))) as integer) as scale from {table}),
d as (select {key} as e, scale, {_drawn_sql(key, seed)} as v from {table}, g where {key} is not null)
select e as eid, {_bits_sql('src')} as src, {_bits_sql('dst')} as dst from d"""


def rmat_between_sql(table: str, key: str, seed: int = 42) -> str:
    """In DuckDB, rmat() over as many nodes as a table's keys need, kept where both ends are keys."""
    return f"""with g as (select cast(greatest(1, length(bin(max({key})))) as integer) as scale from {table}),
n as (select unnest(range(5 * (1::bigint << scale))) as e, scale from g),
d as (select e, scale, {_drawn_sql('e', seed)} as v from n),
r as (select e as eid, {_bits_sql('src')} as src, {_bits_sql('dst')} as dst from d)
select * from r where src in (select {key} from {table}) and dst in (select {key} from {table})"""


def _drawn_sql(number: str, seed: int) -> str:
    return f"[cast(concat('0x', substr(md5(concat({number}, ':', i, ':', {seed})), 1, 8)) as bigint) for i in range(scale)]"


def _bits_sql(end: str) -> str:
    a, b, c = (int(sum(RMAT[:k]) * 2**32) for k in (1, 2, 3))
    test = f"v[i + 1] >= {b}" if end == "src" else f"(v[i + 1] >= {a} and v[i + 1] < {b}) or v[i + 1] >= {c}"
    return f"cast(list_sum([case when {test} then 1::bigint << (scale - 1 - i) else 0 end for i in range(scale)]) as bigint)"


def uniform_graph(spark: SparkSession, n: int, degree: int = 5, seed: int = 42) -> DataFrame:
    """(eid, src, dst): degree edges from every node to nodes drawn evenly."""
    return uniform_edges(spark.range(n * degree), n, degree, seed)


def uniform_edges(numbers: DataFrame, n: int, degree: int = 5, seed: int = 42) -> DataFrame:
    """(eid, src, dst): the edge of each number in the column id, over n nodes."""
    e = F.col("id")
    return numbers.select(e.alias("eid"), F.expr(f"id div {degree}").alias("src"), F.pmod(draw(e, seed), F.lit(n)).alias("dst"))


def uniform_sql(table: str, key: str, degree: int = 5, seed: int = 42) -> str:
    """In DuckDB, uniform_edges() of a table's keys over as many nodes as they need."""
    return f"select {key} as eid, {key} // {degree} as src, cast(concat('0x', substr(md5(concat({key}, ':', {seed})), 1, 8)) as bigint) % (select max({key}) // {degree} + 1 from {table}) as dst from {table} where {key} is not null"


def zipf_cuts(ranks: int, s: float = 1.0) -> list[int]:
    """Upper bounds in 32 bits of each rank's share, 1 / rank**s."""
    total = sum(1 / (r + 1) ** s for r in range(ranks))
    out, held = [], 0.0
    for r in range(ranks):
        held += 1 / (r + 1) ** s / total
        out.append(int(held * 2**32))
    return out[:-1]


def zipf_assign(df: DataFrame, column: str, name: str, ranks: int, s: float = 1.0, seed: int = 42) -> DataFrame:
    """Adds a rank from 0, the most frequent, drawn from the key in a column."""
    v = draw(F.col(column), seed)
    rank = sum(((v >= cut).cast("int") for cut in zipf_cuts(ranks, s)), F.lit(0))
    return df.withColumn(name, rank)


class RmatSource(DataSource):
    """spark.read.format("rmat").option("scale", 10).load(): the generator as a source, a range of edges for each task."""

    @classmethod
    def name(cls) -> str:
        return "rmat"

    def schema(self) -> str:
        return "eid long, src long, dst long"

    def reader(self, schema) -> DataSourceReader:
        return RmatReader({k: v for k, v in self.options.items()})


class RmatReader(DataSourceReader):
    def __init__(self, options: dict):
        self.scale, self.factor = int(options.get("scale", 10)), int(options.get("edge_factor", options.get("edgefactor", 5)))
        self.seed, self.parts = int(options.get("seed", 42)), int(options.get("partitions", 8))

    def partitions(self) -> list[InputPartition]:
        n = self.factor << self.scale
        return [InputPartition((n * k // self.parts, n * (k + 1) // self.parts)) for k in range(self.parts)]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        import hashlib

        cuts = [int(x * 2**32) for x in (0.57, 0.76, 0.95)]
        for low in range(*partition.value, 10_000):
            ids = range(low, min(low + 10_000, partition.value[1]))
            v = np.array([[int(hashlib.md5(f"{e}:{i}:{self.seed}".encode()).hexdigest()[:8], 16) for i in range(self.scale)] for e in ids])
            weight = 1 << np.arange(self.scale - 1, -1, -1, dtype=np.int64)
            src = ((v >= cuts[1]) * weight).sum(axis=1)
            dst = ((((v >= cuts[0]) & (v < cuts[1])) | (v >= cuts[2])) * weight).sum(axis=1)
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(src, pa.int64()), pa.array(dst, pa.int64())], names=["eid", "src", "dst"])


def zipf_shares(n: int, total: int) -> list[int]:
    weights = [1 / (r + 1) for r in range(n)]
    return [max(1, round(total * w / sum(weights))) for w in weights]


def quick_rmat(spark: SparkSession, n: int, src_nodes: int, dst_nodes: int, tag: int, levels: int = 20, seed: int = 42) -> DataFrame:
    """(id, src, dst) of n edges between two numbered node sets: scale-free like rmat(), with both ends scaled to their sets.

    A level's quadrant is drawn from six bits of a 64-bit hash, so its probabilities are 64ths of 1: 36,
    13, 12 and 3. All levels are one flat expression of generated code.
    """
    hashes = [F.xxhash64("id", F.lit(tag), F.lit(seed), F.lit(k)).alias(f"w{k}") for k in range(-(-levels // 10))]
    src = dst = F.lit(0).cast("long")
    reaches = lambda v, least: F.shiftright(v + (64 - least), 6)  # noqa: E731  1 from least to 63, else 0
    for i in range(levels):
        v = F.shiftrightunsigned(f"w{i // 10}", 6 * (i % 10)).bitwiseAND(F.lit(63))
        src = src + F.shiftleft(reaches(v, 49), levels - 1 - i)
        dst = dst + F.shiftleft(reaches(v, 36) - reaches(v, 49) + reaches(v, 61), levels - 1 - i)
    fit = lambda c, size: F.shiftright(c * F.lit(size), levels)
    return spark.range(n).select("id", *hashes).select("id", fit(src, src_nodes).alias("src"), fit(dst, dst_nodes).alias("dst"))


def _oid(kind: str, column: str) -> Column:
    return F.concat(F.lit(NODE_TYPES[kind]), F.col(column).cast("string"))


def dealt(numbers: DataFrame, count: int) -> Callable[[str], DataFrame]:
    """Deals numbers below count (column id) to the node types by their shares, the last type taking what is left; each type's count from 0."""
    ends = list(accumulate(zipf_shares(len(NODE_TYPES), count)))[:-1]
    spans = dict(zip(NODE_TYPES, zip([None, *ends], [*ends, None], strict=True), strict=True))

    def of(kind: str) -> DataFrame:
        low, high = spans[kind]
        rows = numbers if low is None else numbers.where(F.col("id") >= low)
        return (rows if high is None else rows.where(F.col("id") < high)).select((F.col("id") - (low or 0)).alias("id"))

    return of


def dealt_sql(table: str, key: str) -> str:
    """In DuckDB, the number of a table's keys that each type is dealt."""
    ranks = ", ".join(f"('{kind}', {r})" for r, kind in enumerate(NODE_TYPES, 1))
    total = sum(1 / r for r in range(1, len(NODE_TYPES) + 1))
    return f"""with s as (select ntype, r, sum(greatest(1, cast(round_even(((select max({key}) + 1 from {table})::double * (1.0::double / r)) / {total!r}::double, 0) as bigint))) over (order by r) as high from (values {ranks}) v(ntype, r)),
b as (select ntype, lag(high) over (order by r) as low, case when r < {len(NODE_TYPES)} then high end as high from s)
select ntype, count(*) as n from {table} join b on (low is null or {key} >= low) and (high is null or {key} < high) where {key} is not null group by ntype"""


def synthetic_nodes(numbers: Callable[[str], DataFrame], seed: int = 42) -> dict[str, NodeTable]:
    """The node tables of the synthetic schema; numbers gives those of a type, from 0, as the column id."""
    tables = {}
    for kind, prefix in NODE_TYPES.items():
        score = F.pmod(F.xxhash64(F.lit(kind), F.lit(seed), "id"), F.lit(1_000_000)) / 100.0
        rows = zipf_quick(numbers(kind), "group", 5, seed)
        rows = rows.select(_oid(kind, "id").alias("id"), F.col("id").alias("key"), F.concat(F.lit("g"), F.col("group").cast("string")).alias("name"), score.alias("score"))
        tables[kind] = NodeTable(kind, rows, prefix)
    return tables


def synthetic_graph(spark: SparkSession, nodes: int, degree: int = 5, uniform: bool = False, seed: int = 42) -> PropertyGraph:
    """A property graph of about nodes nodes and degree edges a node: types, attributes and edge types are Zipf-distributed, ends scale-free.

    It has the node and edge types of the relational graph, so the workloads run on it; Manages is a tree
    in which everyone leads four, which keeps closures finite. uniform draws both ends evenly instead.
    Every value is a function of its number and the seed; nothing is shuffled or read.
    """
    sizes = dict(zip(NODE_TYPES, zipf_shares(len(NODE_TYPES), nodes), strict=True))
    spread = lambda tag, n: F.pmod(F.xxhash64(F.lit(tag), F.lit(seed), "id"), F.lit(n))
    tables = synthetic_nodes(lambda kind: spark.range(sizes[kind]), seed)
    edges = {}
    for tag, ((name, a, b), n) in enumerate(zip(EDGE_TYPES, zipf_shares(len(EDGE_TYPES), max(1, degree * nodes - sizes["Customer"])), strict=True)):
        if uniform:
            rows = spark.range(n).select("id", spread(f"src {name}", sizes[a]).alias("src"), spread(f"dst {name}", sizes[b]).alias("dst"))
        else:
            rows = quick_rmat(spark, n, sizes[a], sizes[b], tag, seed=seed)
        rows = zipf_quick(rows, "weight", 10, seed)
        rows = rows.select(F.concat(F.lit(f"{name}:"), F.col("id").cast("string")).alias("eid"), _oid(a, "src").alias("src"), _oid(b, "dst").alias("dst"), "weight")
        edges[name] = EdgeTable(name, a, b, rows, directed=name != "Friend")
    boss = spark.range(1, sizes["Customer"]).select(F.concat(F.lit("Manages:"), F.col("id").cast("string")).alias("eid"), F.concat(F.lit("C:"), F.expr("(id - 1) div 4").cast("string")).alias("src"), _oid("Customer", "id").alias("dst"), F.lit(1).alias("weight"))
    edges["Manages"] = EdgeTable("Manages", "Customer", "Customer", boss)
    return PropertyGraph(tables, edges)


def zipf_quick(df: DataFrame, name: str, ranks: int, seed: int = 42) -> DataFrame:
    """zipf_assign() by a fast hash of the column id."""
    v = F.shiftrightunsigned(F.xxhash64(F.lit(name), F.lit(seed), "id"), 32)
    return df.withColumn(name, sum(((v >= cut).cast("int") for cut in zipf_cuts(ranks)), F.lit(0)))
