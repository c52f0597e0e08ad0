"""Queries against DuckDB at the smallest scale, generators, partitioning, messages, streams, storage and measures."""

import uuid

import duckdb
import pytest

from pathlake import metrics, queries
from pathlake.functions import relational as rel
from pathlake.lang.parser import parse
from pathlake.operators import partition
from pathlake.plans.cost import Leaf
from pathlake.sources import generators, storage
from pathlake.sources.graph import core_graph
from pathlake.store import shared_dir
from pathlake.streaming import events as live

SF = "/root/testdata/sf0.001"
SOME = ["adjacency_both", "edge_cut", "level_messages", "path_agg", "asof_event_order", "interval_event_order", "rmat_edges", "uniform_edges", "zipf_types", "q_not_edge", "q_or_node", "q_star_block2", "stat_f_g", "traverse_levels", "opt_all_plans_w1"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events"):
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


@pytest.fixture(scope="module")
def graph(spark):
    return core_graph(spark, SF)


@pytest.mark.parametrize("name", SOME)
def test_queries_equal_sql(spark, duck, name):
    wanted = duck.execute(queries.ORACLES[name])
    columns = [d[0] for d in wanted.description]
    got = queries.QUERIES[name](spark, SF).select(*[f"`{c}`" for c in columns]).collect()
    plain = lambda rows: sorted(str(tuple(float(v) if isinstance(v, (int, float)) and not isinstance(v, bool) else v for v in r)) for r in rows)
    assert plain(got) == plain(wanted.fetchall())


def test_graph_counts(graph):
    assert {r["ntype"]: r["count"] for r in graph.all_nodes().groupBy("ntype").count().collect()}["LineItem"] == 6000
    counts = {r["etype"]: r["count"] for r in graph.all_edges().groupBy("etype").count().collect()}
    assert counts["Friend"] == 5704 and counts["Supplies"] == 1905 and counts["Manages"] == 149 and len(counts) == 11


def test_message_bounds(graph):
    path, parts = parse("(Customer)-[Placed]->(Order)-[Contains]->(LineItem)").paths[0], 6
    rows = metrics.data_messages(graph, path, Leaf(1, 3), partition.by_hash(parts)).collect()
    assert len(rows) == 2 and all(r["messages"] <= parts * (parts - 1) for r in rows)
    assert metrics.control_messages(2, parts, 1) == {"select": 12, "traverse": 24, "join": 6}


@pytest.mark.parametrize("rule", [partition.by_hash(4), partition.by_md5(4), partition.by_key(4), partition.by_range(4, 1500)])
def test_partition_rules_cover_all_nodes(graph, rule):
    report = partition.partition_report(graph, rule).collect()
    assert sum(r["nodes"] for r in report) == 8890 and all(0 <= r["part"] < 4 for r in report)


def test_directory_by_table(spark):
    nodes = spark.createDataFrame([("a",), ("b",)], "id string")
    table = spark.createDataFrame([("a", 1), ("b", 2)], "id string, part int")
    assert {r["id"]: r["p"] for r in partition.Directory(table=table).locate(nodes, "id", "p").collect()} == {"a": 1, "b": 2}
    assert partition.place_join(spark.createDataFrame([(0, 5), (1, 2), (2, 2)], "part int, load int")).first()["part"] == 1


def test_rmat_is_skewed_and_uniform_is_not(spark):
    edges = generators.rmat(spark, 10)
    top = edges.groupBy("src").count().orderBy("count", ascending=False).limit(10).agg({"count": "sum"}).first()[0]
    flat = generators.uniform_graph(spark, 1024)
    even = flat.groupBy("dst").count().orderBy("count", ascending=False).limit(10).agg({"count": "sum"}).first()[0]
    assert edges.count() == flat.count() == 5120 and top > 3 * even
    ranks = [r["count"] for r in generators.zipf_assign(spark.range(20000), "id", "r", 4).groupBy("r").count().orderBy("r").collect()]
    assert ranks[0] / ranks[1] == pytest.approx(2, rel=0.15) and ranks[0] / ranks[3] == pytest.approx(4, rel=0.2)


def test_storage_round_trip(spark, graph, tmp_path):
    edges = graph.edges["Manages"].df
    for fmt in ("csv", "json", "parquet"):
        storage.write_paths(edges, str(tmp_path / fmt), fmt)
        assert storage.read_edges(spark, str(tmp_path / fmt), fmt, "eid string, src string, dst string").count() == 149
    storage.write_paths(edges, None, "noop")
    assert storage.next_turns(spark, SF).count() > 0 and storage.page_links(spark, SF).count() > 0


def test_streams_end_with_the_batch_result(spark):
    source = spark.read.parquet(f"{SF}/events.parquet").select("event_id", "ts", "user_id", "event_type", "value", "props").withColumn("ts", __import__("pyspark.sql.functions", fromlist=["col"]).col("ts").cast("timestamp"))
    folder = f"{shared_dir(spark)}/in/{uuid.uuid4().hex}"
    for k in range(2):
        source.where(f"event_id % 2 = {k}").write.mode("append").parquet(folder)
    stream = live.stream_table(spark, folder, files_per_batch=100)
    name = lambda: f"t{uuid.uuid4().hex}"
    assert live.run_to_table(live.dedup_stream(stream.union(stream), "60 days"), name()).count() == 1000
    counts = live.run_to_table(live.live_edge_counts(stream, "60 days"), name(), "complete")
    assert counts.agg({"events": "sum"}).first()[0] == 1000
    customers, nations = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("customer", "nation"))
    assert live.run_to_table(live.continuous_match(stream, customers, nations), name()).count() == 1000
    chain = live.run_to_table(live.next_event_stateful(stream), name())
    assert chain.count() == 1000 - source.select("user_id").distinct().count()


def test_joins_around(spark):
    left = spark.createDataFrame([(1, "a"), (1, "b"), (2, "c")], "k int, x string")
    right = spark.createDataFrame([(1, 10), (3, 30)], "k int, y int")
    for strategy in ("hash", "merge", "broadcast", None):
        assert rel.join_on(left, right, ["k"], strategy=strategy).count() == 2
    assert rel.join_on(left, right, ["k"], "full").count() == 4 and rel.salted_join(left, right, "k").count() == 2
    sets = rel.set_operations(left.select("k"), right.select("k"))
    assert {n: d.count() for n, d in sets.items()} == {"union_all": 5, "union": 3, "intersect": 1, "intersect_all": 1, "except": 1, "except_all": 2}


def test_measures(spark, graph):
    assert metrics.q_error(4, 1) == 4 and metrics.join_work(1, 1) == 2
    report = metrics.usability_report({"w": "(A)-[x]->(B)"}, {"w": "send a\nsend b"})
    assert report[0]["sends"] == 2 and report[0]["program_lines"] == 2
    assert metrics.timed(lambda: spark.range(10), 1) > 0
    assert {r["etype"] for r in metrics.footprint(graph).collect()} >= {"Friend", "Placed"}


def test_entry_points():
    import __spark_entry__ as entry

    assert {"w1_short", "w4_closure"} <= set(entry.queries()) and set(entry.oracle_sql()) <= set(entry.queries())


def events_in_files(spark, rows, name):
    """A folder of one file for each list of rows (event_id, seconds, user_id, event_type), in the order in which they come."""
    import time

    folder = f"{shared_dir(spark)}/in/{name}-{uuid.uuid4().hex}"
    for part in rows:
        df = spark.createDataFrame([(e, s, u, t) for e, s, u, t in part], "event_id long, s long, user_id long, event_type string")
        df.selectExpr("event_id", "timestamp_seconds(s) as ts", "user_id", "event_type", "1.0D as value", "'{}' as props").coalesce(1).write.mode("append").parquet(folder)
        time.sleep(1.1)  # files are read by the time they were written
    return folder


def test_late_rows_are_dropped_and_windows_slide(spark):
    hour = 3600
    folder = events_in_files(spark, [[(1, 0, 1, "a"), (2, 50 * hour, 1, "a")], [(4, 51 * hour, 1, "a")], [(3, 1, 1, "a")], [(5, 200 * hour, 1, "a")]], "late")
    stream = live.stream_table(spark, folder)  # a file for each batch
    counts = live.run_to_table(live.live_edge_counts(stream, "1 hour"), f"t{uuid.uuid4().hex}")
    got = sorted((int(r["start"].timestamp()) // (24 * hour), r["events"]) for r in counts.collect())
    assert got == [(0, 1), (2, 2)]  # event 3 came after its day was closed; the last day is still open
    sliding = live.run_to_table(live.live_edge_counts(stream, "1 hour", "1 day", "12 hours"), f"t{uuid.uuid4().hex}", "complete")
    assert sliding.agg({"events": "sum"}).first()[0] >= 8  # every row is in two windows
    sessions = live.run_to_table(live.session_counts(stream, "2 hours", "1 hour"), f"t{uuid.uuid4().hex}")
    assert sorted(r["events"] for r in sessions.collect()) == [1, 2]  # event 1, and events 2 and 4; that of event 5 is still open


def test_stream_pairs_and_counts_by_batch(spark, tmp_path):
    folder = events_in_files(spark, [[(1, 500_000, 7, "view"), (2, 501_000, 7, "purchase"), (3, 509_000, 7, "purchase"), (4, 500_100, 8, "view")]], "pairs")
    first, second = (live.stream_table(spark, folder).where(f"event_type = '{t}'") for t in ("view", "purchase"))
    pairs = live.run_to_table(live.pair_events(first, second), f"t{uuid.uuid4().hex}")
    assert [(r["user_id"], r["a"], r["b"]) for r in pairs.collect()] == [(7, 1, 2)]
    live.run_to_table(live.stream_table(spark, folder), f"t{uuid.uuid4().hex}", on_batch=live.merge_counts(str(tmp_path / "counts")))
    assert {r["event_type"]: r["events"] for r in spark.read.parquet(str(tmp_path / "counts")).collect()} == {"view": 2, "purchase": 2}


def test_closure_grows_with_new_edges(spark):
    old, new = [(1, 2), (2, 3), (3, 1), (5, 6)], [(3, 4), (4, 5), (6, 9), (9, 9)]
    table = lambda rows: spark.createDataFrame(rows, "src long, dst long")

    def plain(edges):
        pairs = {(n, n) for n in range(1, 10)}
        while True:
            more = pairs | {(a, d) for a, b in pairs for s, d in edges if s == b}
            if more == pairs:
                return pairs
            pairs = more

    before = spark.createDataFrame(sorted(plain(old)), "start long, node long")
    after = live.extend_closure(before, table(old + new), table(new)).collect()
    assert {tuple(r) for r in after} == plain(old + new) and len(after) == len(plain(old + new))


def test_synthetic_graph_gives_the_same_by_every_plan(spark):
    from pathlake import experiments
    from pathlake.operators.engine import Engine

    for uniform in (False, True):
        g = generators.synthetic_graph(spark, 3000, uniform=uniform)
        engine = Engine(storage.store_graph(g))
        st = engine.statistics()
        assert sum(st.nodes.values()) == pytest.approx(3000, abs=10) and sum(n for (_, o, _, _), (n, _) in st.hops.items() if o == "out") == pytest.approx(15_000, abs=20)
        for name, text in experiments.synthetic_texts(engine).items():
            rows = {s: sorted(map(str, engine.run(text, s).select("n1", "n2").collect())) for s in ("dp", "forward", "reverse")}
            assert rows["dp"] == rows["forward"] == rows["reverse"], name
            assert rows["dp"] or name == "w3_report"
    found = experiments.compare(engine, {"w": "(#'C:1')-[Placed]->(Order)"}, rounds=1)
    assert experiments.speedup_table(found)[0]["query"] == "w" and found["w"]["visits"]["dp"] > 0
    assert all(r["program_tokens"] > 5 * r["query_tokens"] for r in experiments.usability())


def test_planner_inputs(spark, graph):
    from pathlake.operators.engine import Engine
    from pathlake.plans.cost import inputs_for
    from pathlake.plans.stats import GraphStats

    engine = Engine(graph, rule=partition.by_md5(4), remote_cost=10.0)
    path = parse("(#'C:14')-[Placed]->(Order: orderstatus = 'F')").paths[0]
    st = engine.statistics_for(path)
    orders = spark.read.parquet(f"{SF}/orders.parquet")
    own, share = orders.where("o_custkey = 14").count(), orders.where("o_orderstatus = 'F'").count() / orders.count()
    remote = st.P(path.nodes[0], path.links[0], path.nodes[1])
    x = inputs_for(path, st)
    assert 0.6 < remote < 0.9 and x.G_right[0] == pytest.approx(own * (10 * remote + 1 - remote)) and x.F_right[0] == pytest.approx(own * share)
    given = GraphStats.from_rows(graph, {"Customer": 10, "Order": 30}, [("Placed", "out", "Customer", "Order", 30, 0.25)])
    assert given.with_remote_cost(10).G(*[parse("(Customer)-[Placed]->(Order)").paths[0].nodes[0], path.links[0], parse("(Order)").paths[0].nodes[0]]) == 3 * (10 * 0.25 + 0.75)


def test_total_cost_of_a_closure_by_hand(graph):
    """A chain node - node, a loop, and two more hops; the walk before the loop counts once over all unrollings."""
    from pathlake.plans.optimize import optimize_closure, total_cost
    from pathlake.plans.stats import GraphStats

    path = parse("(#'O:1')<-[Placed]-(Customer){ -[Manages]->(Customer) }*-[LivesIn]->(Nation)-[InRegion]->(Region)").paths[0]
    st = GraphStats.from_rows(graph, {"Order": 100, "Customer": 50, "Nation": 10, "Region": 2}, [("Placed", "in", "Order", "Customer", 100, 0), ("Manages", "out", "Customer", "Customer", 100, 0), ("LivesIn", "out", "Customer", "Nation", 50, 0), ("InRegion", "out", "Nation", "Region", 10, 0), ("Placed", "out", "Customer", "Order", 100, 0), ("Manages", "in", "Customer", "Customer", 100, 0), ("LivesIn", "in", "Nation", "Customer", 50, 0), ("InRegion", "in", "Region", "Nation", 10, 0)])
    # one order, one customer of it, then 2**r people after r rounds, each with a nation and its region
    for levels in (3, 4):
        scost = [1 + 1 + sum(2**j for j in range(1, r + 1)) + 2**r + 2**r for r in range(levels)]
        assert total_cost(path, Leaf(1, 5), st, levels) == sum(scost) - (levels - 1) * 2
    choice = optimize_closure(path, st)
    assert choice.plan == Leaf(1, 5) and choice.total == total_cost(path, Leaf(1, 5), st, 4)
    assert optimize_closure(path, st, levels=4, total_levels=3).total == total_cost(path, Leaf(1, 5), st, 3)


def test_time_split_reads_an_event_log(tmp_path):
    import json

    task = {"Event": "SparkListenerTaskEnd", "Task Info": {"Launch Time": 5000}, "Task Metrics": {"Executor Run Time": 900, "Shuffle Read Metrics": {"Fetch Wait Time": 200}, "Shuffle Write Metrics": {"Shuffle Write Time": 100_000_000, "Shuffle Bytes Written": 64}}}
    (tmp_path / "log").write_text(json.dumps(task) + "\n" + json.dumps({"Event": "Other"}))
    found = metrics.time_split(str(tmp_path / "log"))
    assert found == {"compute_s": pytest.approx(0.6), "communication_s": pytest.approx(0.3), "share": pytest.approx(1 / 3), "exchanged_bytes": 64}
    assert metrics.time_split(str(tmp_path / "log"), 6.0)["exchanged_bytes"] == 0


def test_secondary_index_and_buckets(spark, graph):
    from pathlake.operators.engine import Engine

    small = storage.store_graph(graph, indexes=[("Part", "brand")])
    both = Engine(small), Engine(graph)
    for text in ("(Part: brand = 'Brand#11')", "(Part: brand in ('Brand#11', 'Brand#12'), size > 10)", "(Part & brand > 'Brand#5')", "(Part: brand = 'Brand#11')<-[OfPart]-(LineItem)"):
        kept, plain = (sorted(r["n1"] for r in e.run(text, "forward").select("n1").collect()) for e in both)
        assert kept == plain and kept, text
    plan = both[0].run("(Part: brand = 'Brand#11')", "forward")._jdf.queryExecution().executedPlan().toString()
    assert "EqualTo(value,Brand#11)" in plan and "ReadSchema: struct<value:string,id:string>" in plan and "retailprice" not in plan
    both[0].register("(Part: brand = 'Brand#11')", "chosen")
    assert spark.sql("select count(*) from chosen").first()[0] > 0
    text = both[0].explain("(Customer)-[Placed]->(#'O:400')-[Contains]->(LineItem)")
    assert "plan [(2->1) *2 (2->3)]" in text and "n2: S=1.0 T=1.0" in text

    tables = storage.write_graph(small, "buckets", 4)
    starts = spark.range(50).selectExpr("concat('C:', id) as id")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        hop = spark.table(tables["out"]).where("etype = 'Placed'").join(starts, spark.table(tables["out"])["src"] == starts["id"])
        assert hop._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning") == 1  # of the frontier only
        assert hop.count() == spark.read.parquet(f"{SF}/orders.parquet").where("o_custkey < 50").count()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_selectivities_compose_and_samples_are_near(graph):
    from pathlake.plans.stats import collect_stats

    st = collect_stats(graph)
    share = lambda text, kind: st.selectivity(parse(text).paths[0].nodes[0], kind)
    assert share("(Order: totalprice > 1, orderstatus = 'F')", "Order") == pytest.approx(0.01)
    assert share("(Order & !(Order: totalprice > 1))", "Order") == pytest.approx(0.9)
    assert share("(Order & (totalprice > 1 | orderstatus = 'F'))", "Order") == pytest.approx(0.19)
    both = parse("(Customer | Supplier)").paths[0].nodes[0]
    assert st.S(both) == 160 and st.T(both) == 160
    wide, hop = parse("(Customer | Supplier)-[LivesIn | BasedIn]->(Nation)").paths[0], 1.0
    assert st.G(wide.nodes[0], wide.links[0], wide.nodes[1]) == pytest.approx(hop)
    part = collect_stats(graph, sample=0.5)
    assert part.hops["Contains", "out", "Order", "LineItem"][0] == pytest.approx(6000, rel=0.1)


def same_rows(spark, duck, name, folder=SF):
    wanted = duck.execute(queries.ORACLES[name])
    columns = [d[0] for d in wanted.description]
    got = [tuple(r) for r in queries.QUERIES[name](spark, folder).select(*columns).collect()]
    expected = sorted(wanted.fetchall())
    assert len(got) == len(expected)
    for x, y in zip(sorted(got), expected, strict=True):
        assert all(v == (pytest.approx(w) if isinstance(w, float) else w) for v, w in zip(x, y, strict=True))
    return got


def test_linear_arrays_come_from_the_tables(spark, duck):
    rows = {r[0]: r[1:] for r in same_rows(spark, duck, "opt_linear_arrays")}
    assert rows[2] == pytest.approx((190.5, 191.5, 1, 2))  # 1905 pairs of a supplier and a part, 10 suppliers
    assert rows[3][1] == pytest.approx(191.5 + 190.5 * 30) and rows[1][3] == pytest.approx(2 + 9.525)  # 6000 lines, 200 parts


def test_worked_costs_come_from_the_tables(spark, duck):
    cost = {r[:2]: r[2] for r in same_rows(spark, duck, "worked_costs")}
    assert cost["two ids", "reverse"] == pytest.approx(11.525) and cost["two ids", "split 2"] == pytest.approx(191.5 + 2 + 190.5)
    assert cost["one id", "reverse"] == pytest.approx(1201) and cost["four nodes", "forward"] == pytest.approx(91)  # 600 lines a supplier; 10 orders a customer, 4 lines each
    assert cost["four nodes", "split 3"] == pytest.approx(51 + 601 + 40 * 600) and len(cost) == 10


def few(spark, tmp_path, **tables):
    """A folder of small tables of keys, and DuckDB over it."""
    con = duckdb.connect()
    for name, (key, keys) in tables.items():
        spark.createDataFrame([(k,) for k in keys], f"{key} long").write.parquet(f"{tmp_path}/{name}.parquet")
        con.execute(f"create view {name} as select * from '{tmp_path}/{name}.parquet/*.parquet'")
    return str(tmp_path), con


@pytest.mark.parametrize("keys", [[0], [4, 5, 9, None, 9], list(range(300, 100, -7)), []])
def test_rmat_edges_are_drawn_from_the_orders(spark, tmp_path, keys):
    folder, con = few(spark, tmp_path, orders=("o_orderkey", keys))
    got = same_rows(spark, con, "rmat_edges", folder)
    assert sorted(r[0] for r in got) == sorted(k for k in keys if k is not None)
    same = {tuple(r) for r in generators.rmat(spark, generators.scale_for(max([k or 0 for k in keys], default=0))).collect()}
    assert set(got) <= same  # the generated graph's own edges of these numbers


@pytest.mark.parametrize("keys", [[0], [0, 1, 2, 5, 40, None], list(range(150)), []])
def test_rmat_source_joins_customers(spark, tmp_path, keys):
    folder, con = few(spark, tmp_path, customer=("c_custkey", keys))
    got = same_rows(spark, con, "rmat_source", folder)
    graph = generators.rmat(spark, generators.scale_for(max([k or 0 for k in keys], default=0), 1)).collect()
    assert sorted(got) == sorted(tuple(r) for r in graph if r["src"] in keys and r["dst"] in keys)


@pytest.mark.parametrize("keys", [[0], [4, 5, 9, None, 9], list(range(300, 100, -7)), []])
def test_uniform_edges_are_drawn_from_the_orders(spark, tmp_path, keys):
    folder, con = few(spark, tmp_path, orders=("o_orderkey", keys))
    got = same_rows(spark, con, "uniform_edges", folder)
    assert sorted(r[0] for r in got) == sorted(k for k in keys if k is not None)
    assert set(got) <= {tuple(r) for r in generators.uniform_graph(spark, max([k or 0 for k in keys], default=0) // 5 + 1).collect()}


@pytest.mark.parametrize("keys", [[0], [4, 5, 9, None, 9], list(range(999, -1, -1)), list(range(12)), []])
def test_synthetic_types_are_dealt_to_the_orders(spark, tmp_path, keys):
    folder, con = few(spark, tmp_path, orders=("o_orderkey", keys))
    got = dict(same_rows(spark, con, "synthetic_types", folder))
    assert sum(got.values()) == sum(k is not None for k in keys)
    if len(keys) == 1000:  # rounded shares come to 1001, so the last type has one less than its share
        assert got == {"LineItem": 368, "Order": 184, "Customer": 123, "Event": 92, "Part": 74, "Supplier": 61, "Nation": 53, "Region": 45}
