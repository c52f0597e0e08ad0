"""Property graphs as typed tables, and the graph over the given relational tables."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pathlake.lang.ast import And, AnyType, Attr, Cmp, IdIs, Lit, Not, Or, Pred, TypeIs
from pathlake.lang.parser import QueryError


@dataclass
class NodeTable:
    """df: id, and attributes; prefix begins every id; key is the attribute whose value follows it, if one does."""

    name: str
    df: DataFrame
    prefix: str
    key: str | None = "key"
    indexed: frozenset[str] = frozenset()
    indexes: dict[str, DataFrame] = field(default_factory=dict)  # attribute -> (value, id), clustered by value

    @cached_property
    def attrs(self) -> set[str]:
        return set(self.df.columns)


@dataclass
class EdgeTable:
    """df: eid, src, dst, and attributes. back is a second copy, clustered by dst, where a stored graph has one."""

    name: str
    src: str
    dst: str
    df: DataFrame
    directed: bool = True
    back: DataFrame | None = None

    @cached_property
    def attrs(self) -> set[str]:
        return set(self.df.columns) - {"src", "dst"}


@dataclass
class PropertyGraph:
    nodes: dict[str, NodeTable]
    edges: dict[str, EdgeTable]
    counts: dict[str, int] = field(default_factory=dict)

    def node_types(self, pred: Pred) -> set[str]:
        return types_of(pred, {n: t.attrs for n, t in self.nodes.items()}, {t.prefix: n for n, t in self.nodes.items()})

    def edge_types(self, pred: Pred) -> set[str]:
        return types_of(pred, {n: t.attrs for n, t in self.edges.items()}, {f"{n}:": n for n in self.edges})

    @property
    def spark(self) -> SparkSession:
        return next(iter(self.nodes.values())).df.sparkSession

    def select_nodes(self, pred: Pred, columns: tuple[str, ...] = ()) -> DataFrame:
        """id (and columns) of the nodes that match; the test reaches the scan of each type's table."""
        parts = []
        for name in sorted(self.node_types(pred)):
            table = self.nodes[name]
            keep = [F.col(c) if c in table.attrs else F.lit(None).alias(c) for c in columns]
            test = compile_test(pred, name, table.attrs, table)
            rows = table.df if test is True else table.df.where(F.lit(False) if test is False or test is None else test)
            if (found := indexed_test(pred, table)) is not None:
                attribute, cmp = found
                hits = table.indexes[attribute].where(compile_test(Cmp(cmp.op, Attr("value"), cmp.right), name, {"value", "id"}, None)).select("id")
                alone = not keep and all(isinstance(p, TypeIs) or p is cmp for p in (pred.parts if isinstance(pred, And) else (pred,)))
                rows = hits if alone else rows.join(hits, "id", "left_semi")
            parts.append(rows.select("id", *keep))
        return _union(parts) if parts else self.spark.createDataFrame([], "id string" + "".join(f", {c} string" for c in columns))

    def all_nodes(self) -> DataFrame:
        return _union([t.df.select("id", F.lit(n).alias("ntype")) for n, t in sorted(self.nodes.items())])

    def all_edges(self) -> DataFrame:
        return _union([t.df.select("eid", "src", "dst", F.lit(n).alias("etype"), F.lit(t.directed).alias("directed")) for n, t in sorted(self.edges.items())])

    def hops(self, pred: Pred, direction: str, from_types: set[str], to_types: set[str]) -> list[tuple[str, str, str, str]]:
        """(edge type, orientation, from type, to type) that an edge test allows between two sets of node types."""
        out = []
        for name in sorted(self.edge_types(pred)):
            e = self.edges[name]
            ways = {("out", e.src, e.dst), ("in", e.dst, e.src)} if not e.directed or direction == "any" else {("out", e.src, e.dst)} if direction == "out" else {("in", e.dst, e.src)}
            for orient, a, b in sorted(ways):
                if a in from_types and b in to_types:
                    out.append((name, orient, a, b))
        return out

    def adjacency(self, pred: Pred, hops: list[tuple[str, str, str, str]], frm: list[str] | None = None, to: list[str] | None = None) -> DataFrame:
        """(frm, eid, to, to_type) over the given hops. An undirected edge is seen from both ends, a self-loop once.

        Each hop reads the copy that is clustered by the end it comes from, or, if only the other end's
        ids are given, by that one; ids given for an end reach the file scan as a test of its column.
        """
        parts = []
        for name, orient, _, to_type in hops:
            e = self.edges[name]
            test = compile_test(pred, name, e.attrs, None)
            a, b = ("src", "dst") if orient == "out" else ("dst", "src")
            near = b if frm is None and to is not None else a
            rows = e.back if near == "dst" and e.back is not None else e.df
            rows = rows if test is True else rows.where(F.lit(False) if test is False or test is None else test)
            for end, ids in ((a, frm), (b, to)):
                if ids is not None:
                    rows = rows.where(F.col(end).isin(ids) if ids else F.lit(False))
            if orient == "in" and (name, "out", to_type, to_type) in hops:
                rows = rows.where("src <> dst")
            parts.append(rows.select(F.col(a).alias("frm"), "eid", F.col(b).alias("to"), F.lit(to_type).alias("to_type")))
        return _union(parts) if parts else self.spark.createDataFrame([], "frm string, eid string, to string, to_type string")


def indexed_test(pred: Pred, table: NodeTable) -> tuple[str, Cmp] | None:
    """A test of an indexed attribute against a value that must hold for the predicate to hold."""
    for p in pred.parts if isinstance(pred, And) else (pred,):
        if isinstance(p, Cmp) and isinstance(p.left, Attr) and isinstance(p.right, Lit) and p.left.name in table.indexes and p.op != "isnull":
            return p.left.name, p
    return None


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def types_of(pred: Pred, attrs: dict[str, set[str]], prefixes: dict[str, str]) -> set[str]:
    """Types for which a predicate may hold."""
    every = set(attrs)
    match pred:
        case TypeIs(name):
            if name not in every:
                raise QueryError(f"no type {name}; there are {', '.join(sorted(every))}")
            return {name}
        case IdIs(node_id):
            return {t for p, t in prefixes.items() if node_id.startswith(p)}
        case And(parts):
            out = every
            for p in parts:
                out = out & types_of(p, {t: a for t, a in attrs.items()}, prefixes)
            return out
        case Or(parts):
            return set().union(*(types_of(p, attrs, prefixes) for p in parts))
        case Not(TypeIs(name)):
            return every - {name}
        case Cmp(_, left, right):
            used = {x.name for x in (left, right) if isinstance(x, Attr)}
            found = {t for t, a in attrs.items() if used <= a | {"id"}}
            if not found:
                raise QueryError(f"no type has {', '.join(sorted(used))}")
            return found
        case _:
            return every


def compile_test(pred: Pred, name: str, attrs: set[str], table: NodeTable | None) -> Column | bool | None:
    """A predicate for one type: True, False, None (unknown: an attribute is missing) or a Column."""
    match pred:
        case AnyType():
            return True
        case TypeIs(wanted):
            return wanted == name
        case IdIs(wanted):
            own = F.col("eid" if table is None else "id") == wanted
            if table is not None and table.key and wanted.startswith(table.prefix):
                digits = wanted[len(table.prefix) :].split(":")[0]
                if digits.isdigit():  # a plain column test that reaches the file scan
                    own = (F.col(table.key) == int(digits)) & own
            return own
        case Not(part):
            inner = compile_test(part, name, attrs, table)
            return None if inner is None else not inner if isinstance(inner, bool) else ~inner
        case And(parts) | Or(parts):
            stop = isinstance(pred, Or)
            out: Column | bool | None = not stop
            for p in parts:
                c = compile_test(p, name, attrs, table)
                if c is stop or out is stop:
                    out = stop
                elif out is (not stop):
                    out = c
                elif c is not (not stop):
                    x, y = (F.lit(None).cast("boolean") if v is None else v for v in (out, c))
                    out = None if out is None and c is None else (x | y) if stop else (x & y)
            return out
        case Cmp(op, left, right):
            used = [x.name for x in (left, right) if isinstance(x, Attr)]
            if not set(used) <= attrs | {"id"}:
                return None
            key = table.key if table is not None else None
            text = any(isinstance(x, Lit) and isinstance(x.value, str) for x in (left, right))
            side = lambda x: F.lit(x.value) if isinstance(x, Lit) else F.col(key if x.name == "id" and key and not text else x.name)
            if op == "in":
                return side(left).isin(*right.value)
            if op == "between":
                return side(left).between(*right.value)
            if op == "isnull":
                return side(left).isNull()
            a, b = side(left), side(right)
            return {"=": a == b, "!=": a != b, "<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b, "like": a.like(right.value) if isinstance(right, Lit) and op == "like" else a == b}[op]
    raise TypeError(pred)


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


LINE_ORDER = ["l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]


def core_graph(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Eight node types and eleven edge types over the relational tables. Nothing is read until a query runs."""
    t: Callable[[str], DataFrame] = lambda name: read_table(spark, sf_dir, name)
    oid = lambda prefix, c: F.concat(F.lit(prefix), F.col(c).cast("string"))

    def nodes(name: str, table: str, prefix: str, key: str, indexed=()) -> NodeTable:
        lead = table[0] + "_"
        df = t(table)
        df = df.select(oid(prefix, key).alias("id"), F.col(key).cast("long").alias("key"), *[F.col(c).alias(c.removeprefix(lead)) for c in df.columns if c != key])
        return NodeTable(name, df, prefix, indexed=frozenset(indexed))

    nth = F.row_number().over(Window.partitionBy("l_orderkey", "l_linenumber").orderBy(*LINE_ORDER))
    lines = t("lineitem").withColumn("rn", nth)
    lines = lines.withColumn("id", F.concat_ws(":", F.lit("L"), "l_orderkey", "l_linenumber", "rn"))
    line_nodes = lines.select("id", F.col("l_orderkey").alias("key"), *[F.col(c).alias(c[2:]) for c in t("lineitem").columns if c != "l_orderkey"])
    events = t("events").select(oid("E:", "event_id").alias("id"), F.col("event_id").alias("key"), "ts", "event_type", "value", F.get_json_object("props", "$.k").cast("int").alias("k"), "user_id")
    tables = [
        nodes("Region", "region", "R:", "r_regionkey"),
        nodes("Nation", "nation", "N:", "n_nationkey"),
        nodes("Customer", "customer", "C:", "c_custkey"),
        nodes("Supplier", "supplier", "S:", "s_suppkey"),
        nodes("Part", "part", "P:", "p_partkey"),
        nodes("Order", "orders", "O:", "o_orderkey"),
        NodeTable("LineItem", line_nodes, "L:"),
        NodeTable("Event", events.drop("user_id"), "E:"),
    ]

    def edge(name: str, src: str, dst: str, df: DataFrame, tag: Column, a: Column, b: Column, *more: Column, directed: bool = True) -> EdgeTable:
        return EdgeTable(name, src, dst, df.select(F.concat(F.lit(f"{name}:"), tag.cast("string")).alias("eid"), a.alias("src"), b.alias("dst"), *more), directed)

    c, own, li = F.col, t("customer"), lines
    bought = t("lineitem").join(t("orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).select("o_custkey", "l_partkey", "l_suppkey").distinct()
    friends = bought.alias("x").join(bought.alias("y"), (F.col("x.l_partkey") == F.col("y.l_partkey")) & (F.col("x.l_suppkey") == F.col("y.l_suppkey")) & (F.col("x.o_custkey") < F.col("y.o_custkey")))
    friends = friends.select(F.col("x.o_custkey").alias("a"), F.col("y.o_custkey").alias("b")).distinct()
    supplies = t("lineitem").groupBy("l_suppkey", "l_partkey").agg(F.count(F.lit(1)).alias("weight"))
    managed = own.where("c_custkey > 0").withColumn("boss", F.expr("(c_custkey - 1) div 4"))
    edges = [
        edge("InRegion", "Nation", "Region", t("nation"), c("n_nationkey"), oid("N:", "n_nationkey"), oid("R:", "n_regionkey")),
        edge("LivesIn", "Customer", "Nation", own, c("c_custkey"), oid("C:", "c_custkey"), oid("N:", "c_nationkey")),
        edge("BasedIn", "Supplier", "Nation", t("supplier"), c("s_suppkey"), oid("S:", "s_suppkey"), oid("N:", "s_nationkey")),
        edge("Placed", "Customer", "Order", t("orders"), c("o_orderkey"), oid("C:", "o_custkey"), oid("O:", "o_orderkey"), c("o_orderdate").alias("ts")),
        edge("Contains", "Order", "LineItem", li, c("id"), oid("O:", "l_orderkey"), c("id"), c("l_quantity").alias("quantity")),
        edge("OfPart", "LineItem", "Part", li, c("id"), c("id"), oid("P:", "l_partkey")),
        edge("ShippedBy", "LineItem", "Supplier", li, c("id"), c("id"), oid("S:", "l_suppkey"), c("l_shipdate").alias("ts")),
        edge("Supplies", "Supplier", "Part", supplies, F.concat_ws(":", "l_suppkey", "l_partkey"), oid("S:", "l_suppkey"), oid("P:", "l_partkey"), c("weight")),
        edge("Manages", "Customer", "Customer", managed, c("c_custkey"), oid("C:", "boss"), oid("C:", "c_custkey")),
        edge("Friend", "Customer", "Customer", friends, F.concat_ws(":", "a", "b"), oid("C:", "a"), oid("C:", "b"), directed=False),
        edge("Did", "Customer", "Event", events, c("key"), oid("C:", "user_id"), c("id"), c("ts")),
    ]
    return PropertyGraph({n.name: n for n in tables}, {e.name: e for e in edges})
