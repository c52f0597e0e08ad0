"""The published experiments, re-expressed: sizes, workers, computation against communication, largest graph, vertex programs, usability.

python -m pathlake.experiments sizes|workers|split|largest|programs|usability [--nodes N ...] [--cpus N ...]

Each prints one JSON line. Times are medians of runs in turn, so that neither order profits from a warm
cache; statistics are collected and the graph is stored before the clock starts, as in a resident engine.
"""

from __future__ import annotations

import argparse
import glob
import inspect
import json
import os
import subprocess
import sys
import tempfile
import time

from pyspark.sql import SparkSession

from pathlake import metrics
from pathlake.baselines import superstep
from pathlake.lang.parser import parse
from pathlake.operators.engine import Engine
from pathlake.plans.cost import Join, Leaf, Plan, inputs_for
from pathlake.plans.optimize import optimize_one_split
from pathlake.sources.generators import SIZES, synthetic_graph
from pathlake.sources.storage import store_graph

QUERIES = ("w1_short", "w2_selective", "w3_report", "w3b_two_filters", "w4_closure")


def session(cpus: int, log: str | None = None) -> SparkSession:
    b = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", str(2 * cpus)).config("spark.driver.memory", "10g")
    b = b.config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC")
    if log:
        b = b.config("spark.eventLog.enabled", "true").config("spark.eventLog.dir", f"file://{log}").config("spark.eventLog.compress", "false")
    spark = b.getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def synthetic_texts(engine: Engine) -> dict[str, str]:
    """The workloads on a synthetic graph; ids are taken from its edges, so that each query has answers."""
    e = engine.graph.edges
    placed = e["Placed"].df.where("eid = 'Placed:77'").first()
    held = e["Contains"].df.where(f"src = '{placed['dst']}'").orderBy("eid").first() or e["Contains"].df.orderBy("eid").first()
    shipped = e["ShippedBy"].df.where(f"src = '{held['dst']}'").orderBy("eid").first() or e["ShippedBy"].df.orderBy("eid").first()
    report = "(Customer)-[Manages]->(Customer)-[Placed]->({o})-[Contains]->({l})-[ShippedBy]->(Supplier)-[BasedIn]->(Nation)"
    return {
        "w1_short": f"(Customer)-[Placed]->(#'{placed['dst']}')-[Contains]->(LineItem)",
        "w2_selective": f"(#'{placed['src']}')-[Placed]->(Order)-[Contains]->(LineItem)-[ShippedBy]->(#'{shipped['dst']}')",
        "w3_report": report.format(o="Order: name = 'g4', score < 2", l="LineItem"),
        "w3b_two_filters": report.format(o=f"#'{held['src']}'", l=f"#'{held['dst']}'"),
        "w4_closure": "(#'C:5'){ -[Manages]->(Customer) }*-[Placed]->(Order)",
    }


def compare(engine: Engine, texts: dict[str, str], strategies: tuple[str, ...] = ("dp", "forward", "plain"), rounds: int = 3) -> dict[str, dict]:
    """Seconds (median), plan and estimated visits of each query by each strategy; strategies take turns.

    speedup is over the plain walk, which visits all neighbours before their test; over_forward is over
    the same order with the tests of ids pushed into the file scans, which a column store does anyway.
    """
    out: dict[str, dict] = {}
    for name, text in texts.items():
        took: dict[str, list[float]] = {s: [] for s in strategies}
        for k in range(rounds + 1):  # the first round is not counted: code is compiled and files are opened
            for s in strategies if k % 2 else strategies[::-1]:
                began = time.perf_counter()
                engine.run(text, s).write.format("noop").mode("overwrite").save()
                if k:
                    took[s].append(time.perf_counter() - began)
        out[name] = {s: round(sorted(t)[len(t) // 2], 3) for s, t in took.items()}
        path = parse(text).paths[0]
        began = time.perf_counter()
        out[name]["plan"] = str(engine.plan(path))
        out[name]["planning_s"] = round(time.perf_counter() - began, 5)
        if not path.closed:
            x = inputs_for(path, engine.statistics_for(path))
            out[name]["visits"] = {s: round(x.cost(engine.plan(path, s)), 1) for s in strategies if s != "plain"}
        out[name] |= {"speedup": round(out[name]["plain"] / out[name]["dp"], 2), "over_forward": round(out[name]["forward"] / out[name]["dp"], 2)}
    return out


def speedup_table(found: dict[str, dict]) -> list[dict]:
    """Gain in time and in estimated visits of each query of compare()."""
    return [{"query": n, "time": r["speedup"], "visits": round(r["visits"]["forward"] / max(1.0, r["visits"]["dp"]), 1) if "visits" in r else None} for n, r in found.items()]


def resident_engine(spark: SparkSession, nodes: int, uniform: bool = False) -> Engine:
    engine = Engine(store_graph(synthetic_graph(spark, nodes, uniform=uniform)))
    engine.statistics()
    return engine


def sizes(nodes: list[int], cpus: int = 8, queries: tuple[str, ...] = QUERIES) -> list[dict]:
    """Planned against forward over graphs of growing size."""
    spark, out = session(cpus), []
    for n in nodes:
        engine = resident_engine(spark, n)
        texts = {k: t for k, t in synthetic_texts(engine).items() if k in queries}
        out.append({"nodes": n, "cpus": cpus, "queries": compare(engine, texts)})
    return out


def _child(what: str, nodes: int, cpus: int) -> list[dict]:
    run = subprocess.run([sys.executable, "-m", "pathlake.experiments", what, "--nodes", str(nodes), "--cpus", str(cpus)], capture_output=True, text=True, check=True)
    return json.loads(run.stdout.strip().splitlines()[-1])


def workers(nodes: int, cpus: list[int]) -> list[dict]:
    """Planned against forward with a growing number of workers, each in a process of its own."""
    return [x for c in cpus for x in _child("sizes", nodes, c)]


def split(nodes: int, cpus: int = 8, queries: tuple[str, ...] = QUERIES) -> list[dict]:
    """Computation and communication of each planned query, from the event log."""
    with tempfile.TemporaryDirectory() as log:
        spark = session(cpus, log)
        engine = resident_engine(spark, nodes)
        texts = {k: t for k, t in synthetic_texts(engine).items() if k in queries}
        spans = {}
        for name, text in texts.items():
            engine.run(text).write.format("noop").mode("overwrite").save()
            began = time.time()
            engine.run(text).write.format("noop").mode("overwrite").save()
            spans[name] = (began, time.time())
        spark.stop()
        (path,) = glob.glob(f"{log}/**/events_1*", recursive=True) or glob.glob(f"{log}/local*")
        return [{"query": n, "nodes": nodes, "cpus": cpus, "total_s": round(b - a, 3)} | {k: round(v, 4) for k, v in metrics.time_split(path, a, b).items()} for n, (a, b) in spans.items()]


def programs(nodes: int, cpus: int = 8) -> list[dict]:
    """Vertex programs, plain and guided by the planner, on the uniform graph; with the load of the graph and without."""
    spark = session(cpus)
    engine, out = resident_engine(spark, nodes, uniform=True), []
    texts = synthetic_texts(engine)
    for name in ("w1_short", "w2_selective", "w3_report"):
        path = parse(texts[name]).paths[0]
        plans: dict[str, Plan] = {"plain": Leaf(1, path.k), "guided": optimize_one_split(inputs_for(path, engine.statistics_for(path)))[0]}
        row = {"query": name, "nodes": nodes, "guided_plan": str(plans["guided"])}
        for kind, plan in plans.items():
            superstep.run_program(engine.graph, path, plan)
            began = time.perf_counter()
            rows, sent = superstep.run_program(engine.graph, path, plan)
            row |= {f"{kind}_rows": rows.count(), f"{kind}_messages": sent, f"{kind}_s": round(time.perf_counter() - began, 3)}
        began = time.perf_counter()
        superstep.run_program(superstep.reloaded(engine.graph), path, plans["plain"])
        out.append(row | {"plain_with_load_s": round(time.perf_counter() - began, 3)})
    began = time.perf_counter()
    reached, sent = superstep.closure_program(engine.graph, "C:5", "Manages")
    return [*out, {"query": "w4_closure", "nodes": nodes, "plain_rows": reached.count(), "plain_messages": sum(sent), "plain_s": round(time.perf_counter() - began, 3)}]


def usability() -> list[dict]:
    """Our declarative workloads against the vertex programs that do the same, the source of their rules included."""
    from pathlake import workloads

    texts = {n: workloads.text(n, "sf0.01") for n in ("w1_short", "w2_selective", "w3_report", "w4_closure")}
    flat = "".join(inspect.getsource(f) for f in (superstep.program, superstep.superstep_run, superstep.run_program))
    return metrics.usability_report(texts, {n: inspect.getsource(superstep.closure_program) if n == "w4_closure" else flat for n in texts})


def main(args: list[str]) -> None:
    p = argparse.ArgumentParser()
    p.add_argument("what", choices=["sizes", "workers", "split", "largest", "programs", "usability"])
    p.add_argument("--nodes", type=int, nargs="+", default=[50 * n for n in SIZES.values()][:4])
    p.add_argument("--cpus", type=int, nargs="+", default=[8])
    x = p.parse_args(args)
    os.environ["PYTHONPATH"] = os.getcwd() + os.pathsep + os.environ.get("PYTHONPATH", "")
    made = {
        "sizes": lambda: sizes(x.nodes, x.cpus[0]),
        "workers": lambda: workers(x.nodes[0], x.cpus),
        "split": lambda: split(x.nodes[0], x.cpus[0]),
        "largest": lambda: sizes(x.nodes, x.cpus[0], ("w1_short", "w2_selective")),
        "programs": lambda: programs(x.nodes[0], x.cpus[0]),
        "usability": usability,
    }[x.what]()
    print(json.dumps(made))


if __name__ == "__main__":
    main(sys.argv[1:])
