"""Every plan and strategy against plain enumeration on a graph with parallel edges, cycles and a self-loop."""

import pytest

from pathlake.baselines.brute import brute_paths, brute_reach
from pathlake.baselines.superstep import run_program
from pathlake.lang.parser import QueryError, parse, parse_regular
from pathlake.operators.engine import Engine
from pathlake.operators.walk import TooDeep, access_path
from pathlake.plans.cost import Join, Leaf
from pathlake.plans.optimize import enumerate_simple, optimize_closure
from pathlake.plans.stats import Histogram, collect_stats, degree_of
from pathlake.sources.graph import EdgeTable, NodeTable, PropertyGraph
from pathlake.sources.storage import store_graph

NODES = [{"id": f"p:{n}", "type": "Person", "age": a} for n, a in (("ana", 30), ("ben", 41), ("cal", None), ("dee", 25))] + [{"id": "f:pic1", "type": "Photo", "year": 2012}]
TAG = [("t1", "p:ana"), ("t2", "p:ben"), ("t3", "p:cal"), ("t4", "p:dee"), ("t5", "p:ana")]
FRIEND = [("f1", "p:ana", "p:ben"), ("f2", "p:ana", "p:dee"), ("f3", "p:ben", "p:dee"), ("f4", "p:dee", "p:cal"), ("f5", "p:cal", "p:cal")]
MANAGES = [("m1", "p:ana", "p:ben"), ("m2", "p:ben", "p:cal"), ("m3", "p:cal", "p:ana")]
EDGES = (
    [{"eid": e, "src": s, "dst": "f:pic1", "type": "Tag", "directed": True} for e, s in TAG]
    + [{"eid": e, "src": s, "dst": d, "type": "Friend", "directed": False} for e, s, d in FRIEND]
    + [{"eid": e, "src": s, "dst": d, "type": "Manages", "directed": True} for e, s, d in MANAGES]
)


@pytest.fixture(scope="module")
def engine(spark):
    people = spark.createDataFrame([(n["id"], n["age"]) for n in NODES if n["type"] == "Person"], "id string, age int")
    photos = spark.createDataFrame([("f:pic1", 2012)], "id string, year int")
    edges = {}
    for name, dst, directed in (("Tag", "Photo", True), ("Friend", "Person", False), ("Manages", "Person", True)):
        rows = [(e["eid"], e["src"], e["dst"]) for e in EDGES if e["type"] == name]
        edges[name] = EdgeTable(name, "Person", dst, spark.createDataFrame(rows, "eid string, src string, dst string"), directed)
    return Engine(PropertyGraph({"Person": NodeTable("Person", people, "p:", None), "Photo": NodeTable("Photo", photos, "f:", None)}, edges))


def rows(df, k):
    return sorted(tuple(r[f"n{i}"] for i in range(1, k + 1)) for r in df.collect())


FLAT = [
    "(#'p:ana')-[Friend]-(Person)",
    "(Person)-[Tag]->(Photo)<-[Tag]-(Person: age < 35)",
    "(#'p:ana')-[Friend]-(Person)-[Friend]-(Person)-[Tag]->(Photo: year = 2012)",
    "(Person & !(Person: age > 30))-[Friend | Manages]-(any)",
    "(any)-[any]->(#'f:pic1')",
    "(Person: age is null)-[Friend]-(Person)",
]


@pytest.mark.parametrize("text", FLAT)
def test_every_plan_gives_the_same_paths(engine, text):
    path = parse(text).paths[0]
    wanted = brute_paths(NODES, EDGES, path)
    plans = enumerate_simple(path.k) + ([Join(2, Leaf(2, 1), Leaf(2, path.k))] if path.k > 2 else [])
    for plan in plans:
        assert rows(engine.run_plan(path, plan), path.k) == wanted, plan
    for strategy in ("dp", "linear", "one_split", "plain"):
        assert rows(engine.run(text, strategy), path.k) == wanted
    got, sent = run_program(engine.graph, path, Leaf(1, path.k))
    assert rows(got, path.k) == wanted and sent >= 0


CLOSED = [
    "(#'p:ana'){ -[Manages]->(Person) }*",
    "(#'p:ana'){ -[Manages]->(Person) }+",
    "(Person){ -[Friend]-(Person) }*-[Tag]->(Photo)",
    "(#'p:cal'){ -[Friend]-(Person) }+",
    "(Person: age > 26){ -[Manages]->(Person)-[Friend]-(Person) }*-[Manages]->(Person)",
    "(#'p:dee'){ -[Tag]->(Photo)<-[Tag]-(Person) }+",
]


@pytest.mark.parametrize("text", CLOSED)
def test_closures_are_the_same_both_ways(engine, text):
    path = parse(text).paths[0]
    wanted = brute_paths(NODES, EDGES, path)
    for plan in (Leaf(1, path.k), Leaf(path.k, 1)):
        assert rows(engine.run_plan(path, plan), path.k) == wanted, plan
    assert rows(engine.run(text), path.k) == wanted
    reached = {r for r in wanted}
    if len(path.links[0].body) == 1:
        assert set(rows(engine.run(text, "forward", mode="endpoints"), path.k)) == reached


NESTED = [
    "(#'p:ana'){ -[Manages]->(Person){ -[Friend]-(Person) }* }+",
    "(Person){ -[Manages]->(Person) || -[Tag]->(Photo)<-[Tag]-(Person: age < 35) }*-[Friend]-(#'p:cal')",
    "(#'p:dee'){ { -[Friend]-(Person) }+-[Manages]->(Person) }*{ -[Tag]->(Photo) }*",
    "(Person: age > 26)-[Friend]-(Person) || (#'f:pic1')<-[Tag]-(Person){ -[Manages]->(any) }+",
    "(#'p:ana'){ -[Manages]->(Person) }*{ -[Friend]-(Person) }*",
]


@pytest.mark.parametrize("text", NESTED + FLAT[:3] + CLOSED[:4])
def test_reach_equals_relations(engine, text):
    wanted = brute_reach(NODES, EDGES, parse_regular(text))
    got = engine.reach(text).collect()
    assert {(r["n1"], r["n2"]) for r in got} == wanted and len(got) == len(wanted)
    assert engine.reach(text, first_match=True).isEmpty() == (not wanted)


def test_groups_are_distributed(engine):
    text = "(#'p:ana'){ -[Friend]-(Person) || -[Manages]->(Person)-[Friend]-(Person) }-[Tag]->(Photo)"
    paths = parse(text).paths
    wanted = sorted(r for p in paths for r in {(a[0], a[-1]) for a in brute_paths(NODES, EDGES, p)})
    got = engine.run(text, mode="endpoints").collect()
    assert [p.k for p in paths] == [3, 4] and sorted((r["start"], r["end"]) for r in got) == sorted(set(wanted))
    with pytest.raises(QueryError):
        parse("(A){ -[x]->(B) || -[y]->(C) }*")


def test_left_closure_after_an_edge(engine):
    text = "(#'f:pic1')<-[Tag]-{ (Person)-[Manages]-> }* (#'p:cal')"
    direct, looped = parse(text).paths
    wanted = {(r[0], r[-1]) for p in (direct, looped) for r in brute_paths(NODES, EDGES, p)}
    assert {(r["start"], r["end"]) for r in engine.run(text).collect()} == wanted == {("f:pic1", "p:cal")}


def test_exists_stops_early_and_is_right(engine):
    assert engine.exists("(#'p:ana'){ -[Manages]->(Person) }*-[Tag]->(Photo)") and engine.exists("(#'p:ana'){ -[Friend]-(Person) }+")
    assert not engine.exists("(#'p:ana'){ -[Manages]->(Person) }*-[Tag]->(Photo: year = 1)")


def test_stored_graph_gives_the_same(engine):
    kept = Engine(store_graph(engine.graph))
    for text in (FLAT[0], FLAT[3], CLOSED[2]):
        path = parse(text).paths[0]
        for plan in (Leaf(1, path.k), Leaf(path.k, 1)):
            assert rows(kept.run_plan(path, plan), path.k) == brute_paths(NODES, EDGES, path)


def test_small_frontiers_become_filters_of_the_scan(engine, monkeypatch):
    monkeypatch.setattr("pathlake.operators.engine.MANY_EDGES", 1)
    kept = Engine(store_graph(engine.graph))
    kept.statistics()
    plan = kept.run("(#'p:ana')-[Friend]-(Person)-[Tag]->(Photo)", "forward")._jdf.queryExecution().executedPlan().toString()
    assert "In(src, [p:ben,p:dee])" in plan and "SortMergeJoin" not in plan
    plan = kept.run("(Person)-[Manages]->(#'p:ben')", "forward")._jdf.queryExecution().executedPlan().toString()
    assert "EqualTo(dst,p:ben)" in plan or "In(dst, [p:ben])" in plan


def test_zero_hop_and_cycle(engine):
    assert len(brute_paths(NODES, EDGES, parse(CLOSED[0]).paths[0])) == 3  # itself, ben, cal; not back to itself
    assert len(brute_paths(NODES, EDGES, parse(CLOSED[1]).paths[0])) == 3  # ben, cal, and back once


def test_alternatives_report_a_path_once(engine):
    got = engine.run("(#'p:ana')-[Friend]-(Person) || (#'p:ana')-[any]-(Person: age = 41)", "forward").collect()
    assert sorted((r["path"], r["hops"]) for r in got) == [("p:ana>p:ben", 1), ("p:ana>p:ben", 1), ("p:ana>p:dee", 1)]  # friend, friend and manager


def test_left_closure(engine):
    got = engine.run("{ (Person)-[Manages]-> }+ (#'p:cal')", "forward").collect()
    assert sorted(r["n1"] for r in got) == ["p:ana", "p:ben", "p:cal"]  # cal in a round of its own, as the block's nodes differ from the last one


def test_depth_limit_is_an_error(engine):
    with pytest.raises(TooDeep):
        Engine(engine.graph, max_rounds=1).run("(#'p:ana'){ -[Friend]-(Person) }*", "forward").collect()


def test_unknown_names_are_errors(engine):
    for text in ("(Nobody)", "(Person: colour = 'red')", "(Person)-[Knows]->(Person)"):
        with pytest.raises(QueryError):
            engine.run(text, "forward")


def test_impossible_hop_is_empty(engine):
    assert engine.run("(Photo)-[Tag]->(Person)", "forward").count() == 0
    assert not engine.exists("(Photo)-[Manages]-(any)", "forward")


def test_statistics_and_access(engine):
    st = collect_stats(engine.graph)
    assert st.nodes == {"Person": 4, "Photo": 1} and st.hops["Tag", "out", "Person", "Photo"][0] == 5
    p = parse("(Person)-[Tag]->(Photo)").paths[0]
    back = st.G(p.nodes[1], p.links[0].flipped(), p.nodes[0])
    assert st.nodes["Person"] * st.G(p.nodes[0], p.links[0], p.nodes[1]) == pytest.approx(st.nodes["Photo"] * back)
    assert st.T(parse("(#'p:ana')").paths[0].nodes[0]) == 1 and st.S(parse("(Person: age > 1)").paths[0].nodes[0]) == pytest.approx(0.4)
    assert degree_of(engine.graph, ["p:ana"])["p:ana", "Tag", "out"] == 2
    assert [access_path(engine.graph, parse(t).paths[0].nodes[0], st) for t in ("(#'p:ana')", "(Person)", "(Person: age > 1)")] == ["pk", "type", "scan"]
    assert st.with_remote_cost(10).remote_cost == 10
    assert "plan" in engine.explain("(#'p:ana')-[Friend]-(Person)")


def test_closure_optimizer(engine):
    choice = optimize_closure(parse("(#'p:ana'){ -[Manages]->(Person) }*-[Tag]->(Photo)").paths[0], collect_stats(engine.graph))
    assert choice.plan in (Leaf(1, 3), Leaf(3, 1)) or isinstance(choice.plan, Join)
    assert choice.total > 0 and len(choice.per_round) == 4


def test_histograms(spark):
    df = spark.range(100).selectExpr("id as x", "cast(id % 4 as string) as s")
    for kind in ("height", "width"):
        assert Histogram.build(df, "x", kind).share("<", 50) == pytest.approx(0.5, abs=0.06)
    assert Histogram.build(df, "s", "values").share("=", "1") == pytest.approx(0.25)
    assert Histogram.build(df.where("x < 0"), "x").share("=", 1) == 0
