"""Named queries over the given tables, and the SQL that gives the same rows on DuckDB."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pathlake import metrics, workloads
from pathlake.baselines.sqltext import LINES, EDGES, NODES, flat_sql, node_sql, recursive_sql
from pathlake.baselines.superstep import closure_program, run_program
from pathlake.functions import relational as rel
from pathlake.lang.ast import TypeIs
from pathlake.lang.parser import parse
from pathlake.operators import partition
from pathlake.operators.engine import Engine
from pathlake.operators.walk import access_path, join_paths, participants, select_start
from pathlake.plans import optimize as opt
from pathlake.plans.cost import CostInputs, Join, Leaf, inputs_for
from pathlake.plans.stats import Histogram, collect_stats, degrees_for, edges_by_partition, hop_rows
from pathlake.sources import generators
from pathlake.sources.graph import PropertyGraph, core_graph, read_table
from pathlake.sources.storage import store_graph

Build = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Build] = {}
ORACLES: dict[str, str] = {}
AT = "/sf0.01"  # the scale that oracles are compared at


def query(name: str, sql: str | None = None) -> Callable[[Build], Build]:
    def put(f: Build) -> Build:
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return put


_engines: dict[tuple[str, str], Engine] = {}


def engine(spark: SparkSession, sf_dir: str) -> Engine:
    """One engine over a stored graph for each application and folder, so that edges are derived and statistics collected once."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _engines:
        _engines[key] = Engine(store_graph(core_graph(spark, sf_dir), indexes=[("Part", "brand"), ("Order", "orderstatus")]))
    return _engines[key]


def graph(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    return engine(spark, sf_dir).graph


# workloads, each planned and in fixed orders
def _workload(name: str, strategy: str) -> Build:
    return lambda spark, sf_dir: engine(spark, sf_dir).run(workloads.text(name, sf_dir), strategy)


for _name in workloads.NAMES:
    _text = workloads.text(_name, AT)
    _closed = parse(_text).paths[0].closed
    _sql = recursive_sql(_text) if _closed else flat_sql(_text)
    for _suffix, _strategy in (("", "dp"), ("_fwd", "forward"), ("_rev", "reverse")):
        query(_name + _suffix, _sql)(_workload(_name, _strategy))
for _name in ("w1_short", "w3b_two_filters", "w3c_recursive"):
    for _strategy in ("linear", "one_split", "naive", "plain"):
        query(f"{_name}_{_strategy}", flat_sql(workloads.text(_name, AT)))(_workload(_name, _strategy))

# the query language, construct by construct
LANGUAGE = {
    "q_id": "(#'C:14')",
    "q_type": "(Nation)",
    "q_any_node": "(#'O:400')-[any]->(any)",
    "q_any_edge": "(#'C:14')-[any]-(Order)",
    "q_attr": "(Part: size > 40)",
    "q_attr_conj": "(Part: size > 40, retailprice > 910, brand like '%1%')",
    "q_attr_between_in": "(Part: size between 10 and 12, size in (10, 12))",
    "q_attr_null": "(Nation: name is null)",
    "q_attr_vs_attr": "(#'O:400')-[Contains]->(LineItem: discount > tax)",
    "q_not_node": "(Customer & !(Customer: mktsegment = 'BUILDING'))",
    "q_and_node": "(Order & totalprice > 449708 & orderstatus = 'F')",
    "q_or_node": "(Region | Nation | Customer: acctbal > 9900)",
    "q_not_edge": "(#'C:14')-[!Friend & !Did]-(any)",
    "q_and_edge": "(Customer: id < 40)-[Placed & ts >= date '1996-01-01']->(Order)",
    "q_or_edge": "(#'C:14')-[Placed | LivesIn]->(any)",
    "q_edge_attr": "(#'S:6')-[Supplies: weight > 1]->(Part)",
    "q_dir_out": "(Nation)-[InRegion]->(Region)",
    "q_dir_in": "(#'N:3')<-[LivesIn]-(Customer)",
    "q_undirected": "(#'C:14')-[Friend]-(Customer)",
}
for _name, _text in LANGUAGE.items():
    query(_name, flat_sql(_text))(lambda spark, sf_dir, t=_text: engine(spark, sf_dir).run(t, "forward"))
for _name, _text in {"q_star_right": "(#'C:1'){ -[Manages]->(Customer) }*", "q_plus_right": "(#'C:1'){ -[Manages]->(Customer) }+", "q_star_then_hop": "(#'C:3'){ -[Manages]->(Customer) }*-[LivesIn]->(Nation: id < 5)"}.items():
    query(_name, recursive_sql(_text))(lambda spark, sf_dir, t=_text: engine(spark, sf_dir).run(t, "forward"))
    query(_name + "_rev", recursive_sql(_text))(lambda spark, sf_dir, t=_text: engine(spark, sf_dir).run(t, "reverse"))

BOSS = "cast(floor((c_custkey - 1) / 4) as bigint)"
UP = f"with recursive up as (select 'C:400' as path, cast(400 as bigint) as cur, 0 as hops union all select concat('C:', {BOSS}, '>', path), {BOSS}, hops + 1 from up join customer on c_custkey = cur where cur > 0)"


@query("q_star_left", f"{UP} select concat('C:', cur) as start, 'C:400' as \"end\", hops, path from up")
def _(spark, sf_dir):
    return engine(spark, sf_dir).run("{ (Customer)-[Manages]-> }* (#'C:400')", "reverse")


@query("q_plus_left", f"{UP} select concat('C:', cur) as start, 'C:400' as \"end\", hops, path from up where hops > 0")
def _(spark, sf_dir):
    e = engine(spark, sf_dir)
    return e.run("{ (Customer)-[Manages]-> }+ (#'C:400') || { (Customer)-[Manages]-> }+ (#'C:400')", "reverse")


@query("q_alt", f"select 'C:14' as start, t as \"end\", 1 as hops, concat('C:14>', t) as path from (select concat('O:', o_orderkey) as t from orders where o_custkey = 14 union all select concat('N:', c_nationkey) from customer where c_custkey = 14)")
def _(spark, sf_dir):
    return engine(spark, sf_dir).run("(#'C:14')-[Placed]->(Order) || (#'C:14')-[LivesIn]->(Nation) || (#'C:14')-[Placed]->(any)", "forward")


@query("q_star_block2", f"with recursive w as (select cast(1 as bigint) as cur, 0 as h union all select b.c_custkey, h + 1 from w join customer a on a.c_custkey > 0 and cast(floor((a.c_custkey - 1) / 4) as bigint) = cur join customer b on b.c_custkey > 0 and cast(floor((b.c_custkey - 1) / 4) as bigint) = a.c_custkey) select 'C:1' as n1, concat('C:', cur) as n2, h as h2 from w")
def _(spark, sf_dir):
    return engine(spark, sf_dir).run("(#'C:1'){ -[Manages]->(Customer)-[Manages]->(Customer) }*", "forward")


# the graph
PREFIXES = {"Region": "R:", "Nation": "N:", "Customer": "C:", "Supplier": "S:", "Part": "P:", "Order": "O:", "LineItem": "L:", "Event": "E:"}
QUOTED = {n: node_sql(n) for n in NODES}
ALL_NODES = " union all ".join(f"select id, '{n}' as ntype from ({s})" for n, s in QUOTED.items())
ALL_EDGES = " union all ".join(f"select eid, src, dst, '{n}' as etype, {str(e[2]).lower()} as directed from ({e[3]})" for n, e in EDGES.items())
MD5_PART = "cast(concat('0x', substr(md5({c}), 1, 8)) as bigint) % 8"


@query("nodes_by_type", f"with lines as ({LINES}) select ntype, count(*) as n from ({ALL_NODES}) group by ntype")
def _(spark, sf_dir):
    return graph(spark, sf_dir).all_nodes().groupBy("ntype").agg(F.count(F.lit(1)).alias("n"))


@query("edges_by_type", f"with lines as ({LINES}) select etype, count(*) as n from ({ALL_EDGES}) group by etype")
def _(spark, sf_dir):
    return graph(spark, sf_dir).all_edges().groupBy("etype").agg(F.count(F.lit(1)).alias("n"))


@query("adjacency_both", f"with lines as ({LINES}), e as ({ALL_EDGES}) select etype, orient, count(*) as n from (select etype, 'out' as orient from e union all select etype, 'in' from e where directed or src <> dst) group by etype, orient")
def _(spark, sf_dir):
    g, parts = graph(spark, sf_dir), []
    for name, e in sorted(g.edges.items()):
        for orient, a, b in (("out", e.src, e.dst), ("in", e.dst, e.src)):
            seen = g.adjacency(TypeIs(name), [(name, orient, a, b)])
            parts.append(seen.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("etype"), F.lit(orient).alias("orient"), "n"))
    return reduce(DataFrame.unionByName, parts)


@query("parallel_edges", "select count(*) as pairs, max(n) as most from (select l_orderkey, l_partkey, count(*) as n from lineitem group by l_orderkey, l_partkey having count(*) > 1)")
def _(spark, sf_dir):
    bought = read_table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("src"), F.col("l_partkey").alias("dst"))
    return rel.parallel_edges(bought).agg(F.count(F.lit(1)).alias("pairs"), F.max("n").alias("most"))


@query("lineitem_ids", f"with lines as ({LINES}) select id, l_orderkey as key, l_partkey as partkey from lines")
def _(spark, sf_dir):
    return graph(spark, sf_dir).nodes["LineItem"].df.select("id", "key", "partkey")


@query("partition_balance", f"with lines as ({LINES}) select cast({MD5_PART.format(c='id')} as integer) as part, count(*) as nodes from ({ALL_NODES}) group by 1")
def _(spark, sf_dir):
    return graph(spark, sf_dir).all_nodes().groupBy(partition.by_md5(8)("id").alias("part")).agg(F.count(F.lit(1)).alias("nodes"))


@query("edge_cut", f"with lines as ({LINES}) select etype, count(*) as edges, cast(sum(case when {MD5_PART.format(c='src')} <> {MD5_PART.format(c='dst')} then 1 else 0 end) as bigint) as remote from ({ALL_EDGES}) group by etype")
def _(spark, sf_dir):
    return partition.edge_cut(graph(spark, sf_dir), partition.by_md5(8))


@query("remote_prob", f"with lines as ({LINES}) select etype, round(avg(case when {MD5_PART.format(c='src')} <> {MD5_PART.format(c='dst')} then 1.0 else 0.0 end), 6) as remote from ({ALL_EDGES}) group by etype")
def _(spark, sf_dir):
    return hop_rows(graph(spark, sf_dir), partition.by_md5(8)).select("etype", F.round("remote", 6).alias("remote"))


@query("partition_types", f"with lines as ({LINES}), n as (select ntype, count(*) as nodes from ({ALL_NODES}) group by ntype), e as (select ntype, count(*) as edges_out, sum(case when substr(src, 1, 2) <> substr(dst, 1, 2) then 1 else 0 end)::bigint as remote_out from (select *, case substr(src, 1, 2) {' '.join(f"when '{p}' then '{t}'" for t, p in PREFIXES.items())} end as ntype from ({ALL_EDGES})) group by ntype) select n.ntype, nodes, coalesce(edges_out, 0) as edges_out, coalesce(remote_out, 0) as remote_out from n left join e using (ntype)")
def _(spark, sf_dir):
    g = graph(spark, sf_dir)
    kinds = sorted(g.nodes)
    found = partition.partition_report(g, partition.by_type([g.nodes[t].prefix for t in kinds]))
    return found.select(F.element_at(F.array(*[F.lit(t) for t in kinds]), F.col("part") + 1).alias("ntype"), "nodes", "edges_out", "remote_out")


@query("partition_label_propagation")
def _(spark, sf_dir):
    g = graph(spark, sf_dir)
    people, friends = g.nodes["Customer"].df.select("id"), g.edges["Friend"].df
    found = partition.label_propagation(people, friends, 4)
    return found.groupBy("part").agg(F.count(F.lit(1)).alias("nodes"))


# select, traverse, join
for _name, _text in {"select_pk": "(#'O:400')", "select_type": "(Supplier)", "select_secondary": "(Part: brand = 'Brand#11')", "select_scan": "(Order: totalprice > 100)"}.items():
    query(_name, flat_sql(_text))(lambda spark, sf_dir, t=_text: select_start(graph(spark, sf_dir), parse(t).paths[0].nodes[0]))


@query("select_participants", f"select distinct cast({MD5_PART.format(c="concat('P:', p_partkey)")} as integer) as part from part where p_size > 49")
def _(spark, sf_dir):
    start = select_start(graph(spark, sf_dir), parse("(Part: size > 49)").paths[0].nodes[0])
    return participants(start, partition.by_md5(8))


TWO_HOPS = "(Customer: acctbal > 9000)-[Placed]->(Order: totalprice > 449708)-[Contains]->(LineItem)"
LEVELS = """with c as (select c_custkey from customer where c_acctbal > 9000), o as (select o_orderkey, o_totalprice from orders join c on o_custkey = c_custkey),
k as (select * from o where o_totalprice > 449708), l as (select 1 from lineitem join k on l_orderkey = o_orderkey)
select 0 as level, (select count(*) from c) as candidates, (select count(*) from c) as extended, cast(0 as bigint) as dropped
union all select 1, (select count(*) from o), (select count(*) from k), (select count(*) from o) - (select count(*) from k)
union all select 2, (select count(*) from l), (select count(*) from l), 0"""


@query("traverse_levels", LEVELS)
def _(spark, sf_dir):
    return metrics.level_counts(graph(spark, sf_dir), parse(TWO_HOPS).paths[0], Leaf(1, 3))


@query("traverse_dropped", f"select level, dropped from ({LEVELS})")
def _(spark, sf_dir):
    return metrics.level_counts(graph(spark, sf_dir), parse(TWO_HOPS).paths[0], Leaf(1, 3)).select("level", "dropped")


FRIENDS = "(#'C:14'){ -[Friend]-(Customer) }*"


@query("traverse_endpoints", recursive_sql(FRIENDS, endpoints=True))
def _(spark, sf_dir):
    return engine(spark, sf_dir).run(FRIENDS, "forward", mode="endpoints").select("n1", "n2")


@query("traverse_exists", "select true as found, false as missing")
def _(spark, sf_dir):
    e = engine(spark, sf_dir)
    found, missing = e.exists("(#'C:1'){ -[Manages]->(Customer) }*-[Placed]->(Order)", "forward"), e.exists("(#'C:14')-[Placed]->(#'O:999999999')", "forward")
    return spark.createDataFrame([(found, missing)], "found boolean, missing boolean")


REPORT_HALF = "(#'C:14')-[Placed]->(Order)-[Contains]->(LineItem)"


@query("join_paths", flat_sql(REPORT_HALF))
def _(spark, sf_dir):
    e, path = engine(spark, sf_dir), parse(REPORT_HALF).paths[0]
    left, right = e.leaf(path, Leaf(1, 2)), e.leaf(path, Leaf(3, 2))
    return join_paths(left, right, "n2", "merge").select("n1", "n2", "n3")


WORK = "r * log2(r) + s * log2(s) + r + s"


@query("join_work_w3b", f"select r, s, round({WORK}, 6) as work from (select (select count(*)::double from lineitem where l_orderkey = 390) as r, (select count(*)::double from lineitem where l_orderkey = 390 and l_quantity > 10) as s)")
def _(spark, sf_dir):
    e, path = engine(spark, sf_dir), parse("(#'O:390')-[Contains]->(LineItem)<-[Contains]-(#'O:390')").paths[0]
    narrow = parse("(#'O:390')-[Contains]->(LineItem: quantity > 10)").paths[0]
    left, right = e.leaf(path, Leaf(1, 2)), e.leaf(narrow, Leaf(1, 2))
    return metrics.join_report(left, right).withColumn("work", F.round("work", 6))


@query("traverse_bound_w1", "select (select count(*)::double from customer) as starts, (select count(*) from customer) * 2 * ((select count(*)::double from orders) / (select count(*) from customer) + (select count(*)::double from lineitem) / (select count(*) from orders)) / 2 as bound")
def _(spark, sf_dir):
    path, st = parse("(Customer)-[Placed]->(Order)-[Contains]->(LineItem)").paths[0], engine(spark, sf_dir).statistics()
    x = inputs_for(path, st)
    return spark.createDataFrame([(float(x.S[0]), metrics.traverse_bound(x.S[0], 2, sum(x.G_right) / 2))], "starts double, bound double")


PAIR = f"select {MD5_PART.format(c="concat('C:', o_custkey)")} as a, {MD5_PART.format(c="concat('O:', o_orderkey)")} as b from orders"


@query("level_messages", f"select 1 as level, count(*) as messages, cast(sum(n) as bigint) as paths from (select a, b, count(*) as n from ({PAIR}) where a <> b group by a, b)")
def _(spark, sf_dir):
    return metrics.data_messages(graph(spark, sf_dir), parse("(Customer)-[Placed]->(Order)").paths[0], Leaf(1, 2), partition.by_md5(8))


PARTS_OF = lambda select: f"select count(distinct {MD5_PART.format(c='id')}) from ({select})"
AT_LEVEL = ["select concat('C:', c_custkey) as id from customer where c_acctbal > 9000", "select concat('O:', o_orderkey) as id from orders join customer on o_custkey = c_custkey where c_acctbal > 9000 and o_totalprice > 449708"]


@query("control_messages", f"select 0 as level, 8 as asked, ({PARTS_OF(AT_LEVEL[0])}) as participants, 16 as messages union all select 1, 0, ({PARTS_OF(AT_LEVEL[0])}), 2 * ({PARTS_OF(AT_LEVEL[0])}) union all select 2, 0, ({PARTS_OF(AT_LEVEL[1])}), 2 * ({PARTS_OF(AT_LEVEL[1])})")
def _(spark, sf_dir):
    return metrics.control_report(graph(spark, sf_dir), parse(TWO_HOPS).paths[0], Leaf(1, 3), partition.by_md5(8), 8)


PAIRS_AT = ["select concat('C:', o_custkey) as a, concat('O:', o_orderkey) as b from orders join customer on o_custkey = c_custkey where c_acctbal > 9000", "select concat('O:', l_orderkey) as a, id as b from lines join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey where c_acctbal > 9000 and o_totalprice > 449708"]
RECORD = "select {k} as level, count(distinct pa) as participants, count(*) as candidates, count(distinct case when pa <> pb then pa * 8 + pb end) as messages, count(case when pa <> pb then 1 end) as remote, cast(coalesce(sum(case when pa <> pb then strlen(a) + strlen(b) end), 0) as bigint) as bytes from (select a, b, {pa} as pa, {pb} as pb from ({pairs}))"


@query("level_record", f"with lines as ({LINES}) " + " union all ".join(RECORD.format(k=k, pa=MD5_PART.format(c="a"), pb=MD5_PART.format(c="b"), pairs=p) for k, p in enumerate(PAIRS_AT, 1)))
def _(spark, sf_dir):
    return metrics.level_record(graph(spark, sf_dir), parse(TWO_HOPS).paths[0], Leaf(1, 3), partition.by_md5(8))


@query("select_by_index", "select concat('O:', o_orderkey) as n1 from orders where o_orderstatus = 'P'")
def _(spark, sf_dir):
    return select_start(graph(spark, sf_dir), parse("(Order: orderstatus = 'P')").paths[0].nodes[0])


@query("access_paths", "select * from (values ('id', 'pk'), ('type', 'type'), ('indexed', 'secondary'), ('not indexed', 'scan')) t(test, access)")
def _(spark, sf_dir):
    e, out = engine(spark, sf_dir), []
    for name, text in {"id": "(#'O:400')", "type": "(Supplier)", "indexed": "(Part: brand = 'Brand#11')", "not indexed": "(Part: size > 0)"}.items():
        path = parse(text).paths[0]
        out.append((name, access_path(e.graph, path.nodes[0], e.statistics_for(path))))
    return spark.createDataFrame(out, "test string, access string")


# statistics
@query("stat_s_t", "select 'Part' as what, 200.0 * n / 2000 as s, n * 1.0 as t from (select count(*)::double as n from part) union all select 'id', 1.0, 1.0")
def _(spark, sf_dir):
    st = collect_stats(graph(spark, sf_dir))
    scan, own = parse("(Part: retailprice > 1000)").paths[0].nodes[0], parse("(#'P:7')").paths[0].nodes[0]
    return spark.createDataFrame([("Part", st.S(scan), st.T(scan)), ("id", st.S(own), st.T(own))], "what string, s double, t double")


@query("stat_f_g", "select round((select count(*) from orders)::double / (select count(*) from customer), 6) as g_placed, round((select count(*) from lineitem)::double / (select count(*) from supplier), 6) as g_shipped_back, round(0.1 * (select count(*) from orders)::double / (select count(*) from customer), 6) as f_placed")
def _(spark, sf_dir):
    st = collect_stats(graph(spark, sf_dir))
    a, b = parse("(Customer)-[Placed]->(Order: orderstatus = 'F')").paths[0], parse("(Supplier)<-[ShippedBy]-(LineItem)").paths[0]
    g1, f1 = st.G(a.nodes[0], a.links[0], a.nodes[1]), st.F(a.nodes[0], a.links[0], a.nodes[1])
    rows = [(g1, st.G(b.nodes[0], b.links[0], b.nodes[1]), f1)]
    return spark.createDataFrame(rows, "g_placed double, g_shipped_back double, f_placed double").select(*[F.round(c, 6).alias(c) for c in ("g_placed", "g_shipped_back", "f_placed")])


@query("stat_degree_id", "select o_custkey, count(*) as degree from orders where o_custkey in (1, 2, 3) group by o_custkey")
def _(spark, sf_dir):
    g, found = graph(spark, sf_dir), {}
    for k in (1, 2, 3):
        found |= degrees_for(g, parse(f"(#'C:{k}')-[Placed]->(Order)").paths[0], found)
    return spark.createDataFrame([(int(i[2:]), int(n)) for (i, _, _), n in found.items() if n], "o_custkey long, degree long")


@query("stat_histogram", "select o_orderstatus as value, count(*) as n from orders group by o_orderstatus")
def _(spark, sf_dir):
    h = Histogram.build(read_table(spark, sf_dir, "orders"), "o_orderstatus", "values")
    return spark.createDataFrame(list(h.values.items()), "value string, n long")


@query("stat_by_partition", f"select cast({MD5_PART.format(c="concat('C:', o_custkey)")} as integer) as part, count(*) as edges from orders group by 1")
def _(spark, sf_dir):
    return edges_by_partition(graph(spark, sf_dir), partition.by_md5(8)).where("etype = 'Placed'").select("part", "edges")


EXACT = """with c as (select count(*)::double as c from customer), o as (select count(*)::double as o, sum(case when o_orderstatus = 'F' then 1 else 0 end)::double as f from orders),
l as (select count(*)::double as l, sum(case when o_orderstatus = 'F' then 1 else 0 end)::double as lf from lineitem join orders on l_orderkey = o_orderkey),
r as (select 'S1' as what, c as estimate, c as actual from c union all select 'S2', f, f from o union all select 'S3', l, l from l
union all select 'F1', o / c * (f / o), f / c from c, o union all select 'F2', l / o, lf / f from o, l)
select what, round(estimate, 6) as estimate, round(actual, 6) as actual, round(greatest(greatest(estimate, 1) / greatest(actual, 1), greatest(actual, 1) / greatest(estimate, 1)), 6) as q_error from r"""


@query("stat_exact_vs_est", EXACT)
def _(spark, sf_dir):
    g = graph(spark, sf_dir)
    rows = metrics.estimate_report(g, parse("(Customer)-[Placed]->(Order: orderstatus = 'F')-[Contains]->(LineItem)").paths[0], collect_stats(g, histograms=(("Order", "orderstatus"),)))
    found = spark.createDataFrame([(r["what"], float(r["estimate"]), r["actual"], float(r["q_error"])) for r in rows], "what string, estimate double, actual double, q_error double")
    return found.select("what", *[F.round(c, 6).alias(c) for c in ("estimate", "actual", "q_error")])


@query("regret_w1", "select 1.0::double as regret")
def _(spark, sf_dir):
    """The planned order visits no more than any simple plan really does."""
    g, st = graph(spark, sf_dir), engine(spark, sf_dir).statistics()
    path = parse(workloads.text("w1_short", sf_dir)).paths[0]
    return spark.createDataFrame([(float(metrics.regret(g, path, opt.plan_path(path, st)[0], opt.enumerate_simple(path.k), st)),)], "regret double")


# optimizers: worked costs and choices on the graph; WORKED are given statistics (fixed values) for tests
WORKED = {
    "two ids": CostInputs([1, 1e6, 1], [1, 1e6, 1], [50, 2], [50, 2], [50, 2], [50, 2]),
    "one id": CostInputs([1e6, 1e6, 1], [1e6, 1e6, 1], [3, 150], [3, 150], [20, 10], [20, 10]),
    "four nodes": CostInputs([1, 1e6, 1e6, 1], [1, 1e6, 1e6, 1], [50, 3, 150], [50, 3, 150], [50, 20, 10], [50, 20, 10]),
}


# the same shapes on the given tables; a and b are the expected matches of an id of a supplier and of a line, in the planner's arithmetic
SHAPES = {
    "two ids": "(#'S:6')-[Supplies]->(Part)<-[OfPart]-(#'L:400:1:1')",
    "one id": "(Order)-[Contains]->(LineItem)-[ShippedBy]->(#'S:6')",
    "four nodes": "(#'C:14')-[Placed]->(Order)-[Contains]->(LineItem)-[ShippedBy]->(#'S:6')",
}
COUNTED = """with t as (select (select count(*)::double from customer) as c, (select count(*)::double from orders) as o, (select count(*)::double from lineitem) as l,
 (select count(*)::double from supplier) as s, (select count(*)::double from part) as p, (select count(*)::double from (select distinct l_suppkey, l_partkey from lineitem)) as sp),
w as (select *, s * (1 / s) as a, l * (1 / l) as b from t) """


@query("worked_costs", COUNTED + """, v as (select *, c * (1 / c) * (o / c) as placed, a * (l / s) as shipped from w)
select 'two ids' as query, 'forward' as plan, 1 + a * (sp / s) + a * (sp / s) * (l / p) as cost from v
union all select 'two ids', 'reverse', 1 + b + b * (sp / p) from v
union all select 'two ids', 'split 2', (1 + a * (sp / s)) + (1 + b) + a * (sp / s) * b from v
union all select 'one id', 'forward', o + o * (l / o) + o * (l / o) from v
union all select 'one id', 'reverse', 1 + shipped + shipped from v
union all select 'one id', 'split 2', (o + o * (l / o)) + (1 + shipped) + o * (l / o) * shipped from v
union all select 'four nodes', 'forward', 1 + placed + placed * (l / o) + placed * (l / o) from v
union all select 'four nodes', 'reverse', 1 + shipped + shipped + shipped from v
union all select 'four nodes', 'split 2', (1 + placed) + (1 + shipped + shipped) + placed * shipped from v
union all select 'four nodes', 'split 3', (1 + placed + placed * (l / o)) + (1 + shipped) + placed * (l / o) * shipped from v""")
def _(spark, sf_dir):
    st, rows = collect_stats(graph(spark, sf_dir)), []
    for name, text in SHAPES.items():
        x = inputs_for(parse(text).paths[0], st)
        for k, plan in zip(["forward", "reverse", *(f"split {i}" for i in range(2, x.k))], opt.enumerate_simple(x.k), strict=True):
            rows.append((name, k, float(x.cost(plan))))
    return spark.createDataFrame(rows, "query string, plan string, cost double")


@query("opt_linear_arrays", COUNTED + """select 1 as node, a as paths_right, 1.0::double as cost_right, b * (sp / p * (1 / s)) as paths_left, 1 + b + b * (sp / p) as cost_left from w
union all select 2, a * (sp / s), 1 + a * (sp / s), b, 1 + b from w
union all select 3, a * (sp / s) * (l / p * (1 / l)), 1 + a * (sp / s) + a * (sp / s) * (l / p), b, 1.0::double from w""")
def _(spark, sf_dir):
    r = opt.optimize_linear(inputs_for(parse(SHAPES["two ids"]).paths[0], collect_stats(graph(spark, sf_dir))))
    rows = [(i + 1, float(a), float(b), float(c), float(d)) for i, (a, b, c, d) in enumerate(zip(r.paths_right, r.cost_right, r.paths_left, r.cost_left, strict=True))]
    return spark.createDataFrame(rows, "node int, paths_right double, cost_right double, paths_left double, cost_left double")


C_O_L = "(select count(*)::double as c from customer), (select count(*)::double as o from orders), (select count(*)::double as l from lineitem)"


@query("opt_all_plans_w1", f"select plan, round(cost, 3) as cost from (select '(1->3)' as plan, c + c * (o / c) + c * (o / c) / o * (l / o) as cost from {C_O_L} union all select '(3->1)', l + l * 1.0 + l / o * 1.0 from {C_O_L} union all select '[(1->2) *2 (3->2)]', c + o + l + l + 1.0 * (l / o) from {C_O_L} union all select '[(2->1) *2 (2->3)]', 1 + 1 + 1 + l / o + 1.0 * (l / o) from {C_O_L})")
def _(spark, sf_dir):
    st = collect_stats(graph(spark, sf_dir))
    x = inputs_for(parse(workloads.text("w1_short", sf_dir)).paths[0], st)
    plans = [*opt.enumerate_simple(3), Join(2, Leaf(2, 1), Leaf(2, 3))]
    return spark.createDataFrame([(str(p), x.cost(p)) for p in plans], "plan string, cost double").withColumn("cost", F.round("cost", 3))


W3C = """with t as (select (select count(*)::double from orders) as o, (select count(*)::double from lineitem) as l, (select count(*)::double from supplier) as s,
 (select count(*)::double from nation) as n, (select count(*)::double from part) as p, (select count(*)::double from (select distinct l_suppkey, l_partkey from lineitem)) as sp)
select 'forward' as strategy, round(o + l + 1 + 1 + s / n + s / n * (sp / s) + s / n * (sp / s) * (l / p), 3) as cost from t
union all select 'reverse', round(1 + 1 + sp / p + sp / p + sp / p * (s / n) + sp / p * (s / n) * (l / s) + sp / p * (s / n) / s, 3) from t
union all select 'dp', round((1 + 1) + (1 + 1 + 1) + (1 + 1 + sp / p + sp / p) + sp / p + sp / p / n, 3) from t"""


@query("opt_dp_w3c", W3C)
def _(spark, sf_dir):
    st = collect_stats(graph(spark, sf_dir))
    x = inputs_for(parse(workloads.text("w3c_recursive", sf_dir)).paths[0], st)
    found = {"dp": opt.optimize_dp(x), "one_split": opt.optimize_one_split(x), "naive": opt.optimize_naive(x), "forward": (Leaf(1, x.k), x.walk(1, x.k)), "reverse": (Leaf(x.k, 1), x.walk(x.k, 1))}
    found = {n: c for n, (_, c) in found.items() if n in ("dp", "forward", "reverse")}
    return spark.createDataFrame([(n, float(c)) for n, c in found.items()], "strategy string, cost double").withColumn("cost", F.round("cost", 3))


# forward over 0..3 rounds of the block: people found in each round, and the orders of the last ones; the start is looked at once
TOTAL = """with t as (select (select count(*)::double from customer) as c, (select count(*)::double from orders) as o),
m as (select (c - 1) / c as g, o / c as p from t)
select '(1->3)' as plan, true as same, round(1 + (p) + (g + g * p) + (g + g * g + g * g * p) + (g + g * g + g * g * g + g * g * g * p), 4) as total from m"""


@query("opt_closure_totalcost", TOTAL)
def _(spark, sf_dir):
    st = collect_stats(graph(spark, sf_dir))
    choice = opt.optimize_closure(parse(workloads.text("w4_closure", sf_dir)).paths[0], st)
    return spark.createDataFrame([(str(choice.plan), choice.same, round(float(choice.total), 4))], "plan string, same boolean, total double")


REMOTE = f"(select avg(case when {MD5_PART.format(c="concat('C:', o_custkey)")} <> {MD5_PART.format(c="concat('O:', o_orderkey)")} then 1.0 else 0.0 end)::double as p from orders)"


@query("opt_comm_weighted", f"select c, round(g * (c * p + 1 - p), 6) as g from (select (select count(*)::double from orders) / (select count(*) from customer) as g), {REMOTE}, (values (1.0::double), (2.0), (10.0), (100.0)) t(c)")
def _(spark, sf_dir):
    """Visits of a hop as the planner prices them when remote edges cost c times local ones."""
    path, out = parse("(Customer)-[Placed]->(Order)").paths[0], []
    st = collect_stats(graph(spark, sf_dir), partition.by_md5(8))
    for c in (1.0, 2.0, 10.0, 100.0):
        own = Engine(graph(spark, sf_dir), st.with_remote_cost(c))
        out.append((c, inputs_for(path, own.statistics()).G_right[0]))
    return spark.createDataFrame(out, "c double, g double").withColumn("g", F.round("g", 6))


@query("visits_actual_w1_fwd", "select (select count(*) from customer) + (select count(*) from orders) + (select count(*) from lineitem where l_orderkey = 400) as visits")
def _(spark, sf_dir):
    g = graph(spark, sf_dir)
    path = parse(workloads.text("w1_short", sf_dir)).paths[0]
    return spark.createDataFrame([(metrics.visited(g, path, Leaf(1, 3), collect_stats(g)),)], "visits long")


@query("visits_actual_w1_dp", "select 2 + (select count(*) from orders where o_orderkey = 400) + (select count(*) from lineitem where l_orderkey = 400) as visits")
def _(spark, sf_dir):
    g = graph(spark, sf_dir)
    path, st = parse(workloads.text("w1_short", sf_dir)).paths[0], collect_stats(g)
    return spark.createDataFrame([(metrics.visited(g, path, opt.plan_path(path, st)[0], st),)], "visits long")


# generators
@query("rmat_edges", generators.rmat_edges_sql("orders", "o_orderkey"))
def _(spark, sf_dir):
    """An edge for each order, drawn from its key; five edges a node."""
    numbers, most = generators.numbers_of(read_table(spark, sf_dir, "orders"), "o_orderkey")
    return generators.rmat_edges(numbers, generators.scale_for(most))


@query("uniform_edges", generators.uniform_sql("orders", "o_orderkey"))
def _(spark, sf_dir):
    """An edge for each order, its target drawn from its key; five edges a node."""
    numbers, most = generators.numbers_of(read_table(spark, sf_dir, "orders"), "o_orderkey")
    return generators.uniform_edges(numbers, most // 5 + 1)


@query("zipf_types", "with d as (select i, cast(concat('0x', substr(md5(concat(i, ':', 42)), 1, 8)) as bigint) as v from range(10000) t(i)) select rank, count(*) as n from (select i, " + " + ".join(f"(case when v >= {c} then 1 else 0 end)" for c in generators.zipf_cuts(8)) + " as rank from d) group by rank")
def _(spark, sf_dir):
    return generators.zipf_assign(spark.range(10_000), "id", "rank", 8).groupBy("rank").agg(F.count(F.lit(1)).alias("n"))


@query("rmat_source", generators.rmat_between_sql("customer", "c_custkey"))
def _(spark, sf_dir):
    """The generator as a source: five edges a node over as many nodes as the customers' keys need, kept where both ends are customers."""
    spark.dataSource.register(generators.RmatSource)
    people, most = generators.numbers_of(read_table(spark, sf_dir, "customer"), "c_custkey")
    scale = generators.scale_for(most, 1)
    edges = spark.read.format("rmat").options(scale=scale, partitions=max(8, (5 << scale) // 100_000)).load()
    for end in ("src", "dst"):
        edges = edges.join(people.withColumnRenamed("id", end), end, "left_semi")
    return edges.select("eid", "src", "dst")


# baselines
for _key, _name in {"bsp_w1": "w1_short", "bsp_w2": "w2_selective", "bsp_w3": "w3_report"}.items():
    _text = workloads.text(_name, AT)

    def _plain(spark, sf_dir, name=_name):
        path = parse(workloads.text(name, sf_dir)).paths[0]
        return run_program(graph(spark, sf_dir), path, Leaf(1, path.k))[0].select(*[f"n{i}" for i in range(1, path.k + 1)])

    def _guided(spark, sf_dir, name=_name):
        g = graph(spark, sf_dir)
        path = parse(workloads.text(name, sf_dir)).paths[0]
        return run_program(g, path, opt.plan_path(path, collect_stats(g), "one_split")[0])[0].select(*[f"n{i}" for i in range(1, path.k + 1)])

    query(_key, flat_sql(_text))(_plain)
    query(_key.replace("bsp_", "bsp_guided_"), flat_sql(_text))(_guided)


@query("bsp_w4", f"with recursive w as (select cast(1 as bigint) as cur, 0 as superstep union all select c_custkey, superstep + 1 from w join customer on c_custkey > 0 and {BOSS} = cur) select concat('C:', cur) as id, superstep from w")
def _(spark, sf_dir):
    return closure_program(graph(spark, sf_dir), "C:1", "Manages")[0]


def _views(spark, sf_dir):
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events"):
        read_table(spark, sf_dir, t).createOrReplaceTempView(t)


@query("recursive_sql_w4", ORACLES["w4_closure"])
def _(spark, sf_dir):
    _views(spark, sf_dir)
    return spark.sql(recursive_sql(workloads.text("w4_closure", sf_dir)))


for _name in ("w1_short", "w5_shared"):
    def _flat(spark, sf_dir, name=_name):
        _views(spark, sf_dir)
        return spark.sql(flat_sql(workloads.text(name, sf_dir)))

    query(f"flat_sql_{_name}", ORACLES[_name])(_flat)


# operators around paths
@query("path_agg", "select concat('N:', c_nationkey) as nation, count(*) as orders, count(distinct o_custkey) as people from customer join orders on c_custkey = o_custkey group by c_nationkey")
def _(spark, sf_dir):
    rows = engine(spark, sf_dir).run("(Nation)<-[LivesIn]-(Customer)-[Placed]->(Order)", "forward")
    return rel.aggregate_paths(rows.withColumnRenamed("n1", "nation"), ["nation"], F.count(F.lit(1)).alias("orders"), F.count_distinct("n2").alias("people"))


@query("path_topk", "select concat('O:', o_orderkey) as n2, o_totalprice as price from orders where o_custkey < 100 order by o_totalprice desc, o_orderkey limit 10")
def _(spark, sf_dir):
    g = graph(spark, sf_dir)
    rows = Engine(g).run("(Customer: id < 100)-[Placed]->(Order)", "forward")
    priced = rel.project_path(rows, g.nodes["Order"].df, "n2", ["totalprice"])
    return rel.top_paths(priced.withColumn("k", rel.id_key("n2")), 10, F.desc("n2_totalprice"), "k").select("n2", F.col("n2_totalprice").alias("price"))


@query("path_window", "select src, dst, weight, rank from (select l_suppkey as src, l_partkey as dst, count(*) as weight, row_number() over (partition by l_suppkey order by count(*) desc, concat('P:', l_partkey)) as rank from lineitem group by 1, 2) where rank <= 3")
def _(spark, sf_dir):
    top = rel.top_neighbours(graph(spark, sf_dir).edges["Supplies"].df, 3)
    return top.select(rel.id_key("src").alias("src"), rel.id_key("dst").alias("dst"), "weight", "rank")


@query("path_rollup", "select c_mktsegment as segment, o_orderstatus as status, count(*) as n from customer join orders on c_custkey = o_custkey group by rollup (c_mktsegment, o_orderstatus)")
def _(spark, sf_dir):
    g = graph(spark, sf_dir)
    rows = engine(spark, sf_dir).run("(Customer)-[Placed]->(Order)", "forward")
    rows = rel.project_path(rel.project_path(rows, g.nodes["Customer"].df, "n1", ["mktsegment"]), g.nodes["Order"].df, "n2", ["orderstatus"])
    return rel.rollup_paths(rows.select(F.col("n1_mktsegment").alias("segment"), F.col("n2_orderstatus").alias("status")), ["segment", "status"], F.count(F.lit(1)).alias("n"))


@query("path_set_ops", "with a as (select distinct l_partkey as p from lineitem where l_suppkey = 0), b as (select distinct l_partkey as p from lineitem where l_suppkey = 12) select 'union' as op, count(*) as n from (select p from a union select p from b) union all select 'intersect', count(*) from (select p from a intersect select p from b) union all select 'except', count(*) from (select p from a except select p from b)")
def _(spark, sf_dir):
    g = graph(spark, sf_dir).edges["Supplies"].df
    a, b = (g.where(F.col("src") == s).select("dst") for s in ("S:0", "S:12"))
    found = rel.set_operations(a, b)
    out = None
    for name in ("union", "intersect", "except"):
        one = found[name].agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("op"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@query("asof_event_order", "select e.event_id, p.event_id as purchase from events e asof left join (select * from events where event_type = 'purchase') p on e.user_id = p.user_id and e.ts >= p.ts")
def _(spark, sf_dir):
    e = read_table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    bought = e.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("bought"), F.col("event_id").alias("purchase"))
    return rel.asof_join(e.select("event_id", "user_id", "ts"), bought, "user_id", "ts", "bought", ["purchase"]).select("event_id", "purchase")


@query("interval_event_order", "select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and b.ts >= a.ts and b.ts <= a.ts + interval 1 hour and a.event_type = 'view' and b.event_type = 'purchase'")
def _(spark, sf_dir):
    e = read_table(spark, sf_dir, "events")
    a = e.where("event_type = 'view'").select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("ta"))
    b = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("tb"))
    return rel.interval_join(a, b, ["user_id"], "ta", "tb", 3600).select("a", "b")


@query("json_props", "select cast(json_extract_string(props, '$.k') as integer) as k, count(*) as n from events group by 1")
def _(spark, sf_dir):
    return read_table(spark, sf_dir, "events").groupBy(rel.prop("props", "$.k", "int").alias("k")).agg(F.count(F.lit(1)).alias("n"))


@query("semi_anti", "select count(*) as without from customer where c_custkey not in (select o_custkey from orders)")
def _(spark, sf_dir):
    orders = read_table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("c_custkey"))
    return rel.join_on(read_table(spark, sf_dir, "customer"), orders, ["c_custkey"], "left_anti").agg(F.count(F.lit(1)).alias("without"))


@query("salted_expansion", "select l_suppkey, count(*) as n from lineitem join supplier on l_suppkey = s_suppkey group by l_suppkey")
def _(spark, sf_dir):
    lines = read_table(spark, sf_dir, "lineitem").select("l_suppkey")
    return rel.salted_join(lines, read_table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey")), "l_suppkey").groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n"))


@query("degree_distribution", f"select degree, count(*) as nodes from (select src, count(*) as degree from ({EDGES['Friend'][3]}) group by src) group by degree")
def _(spark, sf_dir):
    return rel.degree_hist(graph(spark, sf_dir).edges["Friend"].df)


@query("event_windows", "select event_id, lead(event_id) over (partition by user_id order by ts, event_id) as next_id, sum(value) over (partition by user_id order by ts range between interval 1 hour preceding and current row) as hour_value from events")
def _(spark, sf_dir):
    e = read_table(spark, sf_dir, "events")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    hour = Window.partitionBy("user_id").orderBy(F.col("ts").cast("timestamp").cast("double")).rangeBetween(-3600, 0)
    return e.select("event_id", F.lead("event_id").over(w).alias("next_id"), F.sum("value").over(hour).alias("hour_value"))


@query("stream_edge_counts", "select date_trunc('day', ts) as start, event_type, count(*) as events from events group by 1, 2")
def _(spark, sf_dir):
    import uuid

    from pathlake.store import base_dir
    from pathlake.streaming import events as live

    folder = f"{base_dir(spark)}/stream-in/{uuid.uuid4().hex}"
    read_table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", "value", "props").repartitionByRange(3, "ts").write.parquet(folder)
    counts = live.live_edge_counts(live.stream_table(spark, folder, files_per_batch=10), "40 days")
    return live.run_to_table(counts, f"counts_{uuid.uuid4().hex}", "complete")


@query("next_event_edges", "select event_id as src, dst from (select event_id, lead(event_id) over (partition by user_id order by ts, event_id) as dst from events) where dst is not null")
def _(spark, sf_dir):
    from pathlake.sources.storage import next_events

    return next_events(spark, sf_dir).select(rel.id_key("src").alias("src"), rel.id_key("dst").alias("dst"))


# more operators around paths
@query("collect_neighbours", "select concat('S:', s) as src, part, count(*) as degree, md5(string_agg(d, ',' order by d)) as digest from (select s, d, (row_number() over (partition by s order by d) - 1) // 100 as part from (select distinct l_suppkey as s, concat('P:', l_partkey) as d from lineitem)) group by s, part")
def _(spark, sf_dir):
    lists = rel.collect_neighbours(graph(spark, sf_dir).edges["Supplies"].df, 100)
    return lists.select("src", F.col("part").cast("long").alias("part"), "degree", F.md5(F.array_join("neighbours", ",")).alias("digest"))


@query("path_page", "select concat('C:', o_custkey) as n1, concat('O:', o_orderkey) as n2 from orders where o_custkey < 100 order by o_custkey, o_orderkey limit 20 offset 30")
def _(spark, sf_dir):
    rows = engine(spark, sf_dir).run("(Customer: id < 100)-[Placed]->(Order)", "forward")
    keyed = rows.select("n1", "n2", rel.id_key("n1").alias("a"), rel.id_key("n2").alias("b"))
    return rel.page_of_paths(keyed, 20, 30, "a", "b").select("n1", "n2")


@query("path_order", "select concat('O:', o_orderkey) as n2, row_number() over (order by o_totalprice desc, o_orderkey) as place from orders where o_custkey < 20")
def _(spark, sf_dir):
    g = graph(spark, sf_dir)
    rows = rel.project_path(engine(spark, sf_dir).run("(Customer: id < 20)-[Placed]->(Order)", "forward"), g.nodes["Order"].df, "n2", ["totalprice"])
    ordered = rel.order_paths(rows.withColumn("k", rel.id_key("n2")), F.desc("n2_totalprice"), "k")
    return spark.createDataFrame([(r["n2"], n) for n, r in enumerate(ordered.toLocalIterator(), 1)], "n2 string, place long")


@query("open_attributes", "select concat('P:', p_partkey) as id, p_brand as brand, cast(p_size as bigint) as size, 2 as entries from part")
def _(spark, sf_dir):
    rows = rel.open_attributes(graph(spark, sf_dir).nodes["Part"].df.select("id", "brand", "size"), ["brand", "size"])
    return rows.select("id", rel.attribute("extra", "brand").alias("brand"), rel.attribute("extra", "size", "long").alias("size"), F.size(F.map_keys("extra")).alias("entries"))


@query("variant_props", "select cast(json_extract_string(props, '$.k') as integer) as k, count(*) as n from events group by 1")
def _(spark, sf_dir):
    return read_table(spark, sf_dir, "events").groupBy(rel.variant_prop("props", "$.k", "int").alias("k")).agg(F.count(F.lit(1)).alias("n"))


@query("type_matrix_and_back", f"with lines as ({LINES}) select directed, etype, count(*) as count from ({ALL_EDGES}) group by directed, etype")
def _(spark, sf_dir):
    return rel.type_rows(rel.type_matrix(graph(spark, sf_dir).all_edges()))


@query("approx_endpoints", "select true as near")
def _(spark, sf_dir):
    rows = engine(spark, sf_dir).run(workloads.text("w4_closure", sf_dir), "forward")
    exact = rows.agg(F.count_distinct("n3").alias("n"))
    both = rel.approx_endpoints(rows, "n3").crossJoin(exact)  # one row each
    return both.select((F.abs(F.col("endpoints") - F.col("n")) <= 0.1 * F.col("n")).alias("near"))


@query("rank_paths", "select concat('S:', l_suppkey) as src, concat('P:', l_partkey) as dst, row_number() over w as row_number, rank() over (partition by l_suppkey order by count(*) desc) as rank, dense_rank() over (partition by l_suppkey order by count(*) desc) as dense_rank from lineitem group by l_suppkey, l_partkey window w as (partition by l_suppkey order by count(*) desc, concat('P:', l_partkey))")
def _(spark, sf_dir):
    edges = graph(spark, sf_dir).edges["Supplies"].df
    total = rel.rank_paths(edges, ["src"], F.desc("weight"), "dst").select("eid", "row_number")
    tied = rel.rank_paths(edges, ["src"], F.desc("weight")).select("eid", "src", "dst", "rank", "dense_rank")
    return total.join(tied, "eid").select("src", "dst", "row_number", "rank", "dense_rank")


@query("running_rows", "select event_id, sum(value) over (partition by user_id order by event_id rows between 2 preceding and current row) as running from events")
def _(spark, sf_dir):
    return rel.running_sum(read_table(spark, sf_dir, "events"), ["user_id"], "event_id", "value", before=2).select("event_id", "running")


@query("theta_path", "select concat('C:', a.c_custkey) as n1, concat('C:', b.c_custkey) as n2 from customer b join customer a on b.c_custkey > 0 and cast(floor((b.c_custkey - 1) / 4) as bigint) = a.c_custkey where b.c_acctbal > a.c_acctbal")
def _(spark, sf_dir):
    people = graph(spark, sf_dir).nodes["Customer"].df
    rows = engine(spark, sf_dir).run("(Customer)-[Manages]->(Customer)", "forward")
    rows = rel.project_path(rel.project_path(rows, people, "n1", ["acctbal"]), people, "n2", ["acctbal"])
    return rel.where_path(rows, F.col("n2_acctbal") > F.col("n1_acctbal")).select("n1", "n2")


@query("nested_loop_small", "select r_name, count(*) as n from region join nation on n_nationkey % 5 >= r_regionkey group by r_name")
def _(spark, sf_dir):
    pairs = rel.loop_join(read_table(spark, sf_dir, "nation"), read_table(spark, sf_dir, "region"), F.pmod("n_nationkey", F.lit(5)) >= F.col("r_regionkey"))
    return pairs.groupBy("r_name").agg(F.count(F.lit(1)).alias("n"))


for _how in ("left", "right", "full"):
    def _outer(spark, sf_dir, how=_how):
        orders = read_table(spark, sf_dir, "orders").where("o_orderkey % 2 = 0").select(F.col("o_custkey").alias("c_custkey"), "o_orderkey")
        return rel.join_on(read_table(spark, sf_dir, "customer").where("c_custkey % 3 <> 0").select("c_custkey", "c_nationkey"), orders, ["c_custkey"], how).select("c_custkey", "c_nationkey", "o_orderkey")

    query(f"outer_join_{_how}", f"select c_custkey, c_nationkey, o_orderkey from (select c_custkey, c_nationkey from customer where c_custkey % 3 <> 0) {_how} join (select o_custkey as c_custkey, o_orderkey from orders where o_orderkey % 2 = 0) using (c_custkey)")(_outer)

for _kind, _sql in {"cube": "cube (c_mktsegment, o_orderstatus)", "sets": "grouping sets (c_mktsegment, o_orderstatus)"}.items():
    def _grouped(spark, sf_dir, kind=_kind):
        both = rel.join_on(read_table(spark, sf_dir, "customer"), read_table(spark, sf_dir, "orders").withColumnRenamed("o_custkey", "c_custkey"), ["c_custkey"], strategy="hash")
        return rel.rollup_paths(both.select(F.col("c_mktsegment").alias("segment"), F.col("o_orderstatus").alias("status")), ["segment", "status"], F.count(F.lit(1)).alias("n"), kind=kind)

    query(f"path_{_kind}", f"select c_mktsegment as segment, o_orderstatus as status, count(*) as n from customer join orders on c_custkey = o_custkey group by {_sql}")(_grouped)

# the language: groups, nested closures, left closures after an edge; endpoints by automaton
GROUPED = "(#'C:14'){ -[Placed]->(Order) || -[Friend]-(Customer)-[Placed]->(Order) }"
FRIENDS_OF = f"select case when src = 'C:14' then dst else src end as f from ({EDGES['Friend'][3]}) where src = 'C:14' or dst = 'C:14'"


@query("q_group", f"select 'C:14' as n1, concat('O:', o_orderkey) as n2 from orders where o_custkey = 14 union select 'C:14', concat('O:', o_orderkey) from orders join ({FRIENDS_OF}) on f = concat('C:', o_custkey)")
def _(spark, sf_dir):
    return engine(spark, sf_dir).run(GROUPED, mode="endpoints").select(F.col("start").alias("n1"), F.col("end").alias("n2"))


@query("q_group_reach", f"select 'C:14' as n1, n2, min(h) as hops from (select concat('O:', o_orderkey) as n2, 1 as h from orders where o_custkey = 14 union all select concat('O:', o_orderkey), 2 from orders join ({FRIENDS_OF}) on f = concat('C:', o_custkey)) group by n2")
def _(spark, sf_dir):
    return engine(spark, sf_dir).reach(GROUPED)


DOWN = "with recursive w as (select cast({k} as bigint) as cur, 0 as h union all select c_custkey, h + 1 from w join customer on c_custkey > 0 and cast(floor((c_custkey - 1) / 4) as bigint) = cur)"


@query("q_nested_closure", f"{DOWN.format(k=1)} select 'C:1' as n1, concat('N:', c_nationkey) as n2, min(h) + 1 as hops from w join customer on c_custkey = cur where h > 0 group by c_nationkey")
def _(spark, sf_dir):
    return engine(spark, sf_dir).reach("(#'C:1'){ -[Manages]->(Customer){ -[Manages]->(Customer) }* }+-[LivesIn]->(Nation)")


@query("q_left_after_edge", f"{UP.replace('400', '300')} select distinct 'N:' || c.c_nationkey as start, 'C:300' as \"end\" from up join customer c on c.c_custkey = up.cur")
def _(spark, sf_dir):
    rows = engine(spark, sf_dir).run("(Nation)<-[LivesIn]-{ (Customer)-[Manages]-> }* (#'C:300')", "reverse", mode="endpoints")
    return rows.select("start", "end").distinct()


@query("q_classes", "select * from (values ('w1_short', 'short'), ('w2_selective', 'selective'), ('w3_report', 'report'), ('w4_closure', 'closure')) t(query, kind)")
def _(spark, sf_dir):
    e = engine(spark, sf_dir)
    return spark.createDataFrame([(n, e.classify(workloads.text(n, sf_dir))) for n in ("w1_short", "w2_selective", "w3_report", "w4_closure")], "query string, kind string")


@query("synthetic_types", generators.dealt_sql("orders", "o_orderkey"))
def _(spark, sf_dir):
    """The orders' numbers as nodes of the synthetic schema."""
    numbers, most = generators.numbers_of(read_table(spark, sf_dir, "orders"), "o_orderkey")
    nodes = generators.synthetic_nodes(generators.dealt(numbers, most + 1))
    return PropertyGraph(nodes, {}).all_nodes().groupBy("ntype").agg(F.count(F.lit(1)).alias("n"))


@query("synthetic_w1")
def _(spark, sf_dir):
    """The short workload on a generated graph; tests hold it against every other plan."""
    e = Engine(store_graph(generators.synthetic_graph(spark, 2_000)))
    return e.run("(Customer)-[Placed]->(#'O:100')-[Contains]->(LineItem)")
