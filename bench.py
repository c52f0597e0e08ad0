"""Runs the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line with their seconds.

Planned and forward runs of a query take turns after a round that isn't counted; figures are medians.
The graph is stored and its statistics collected before, and their seconds are listed apart.
$BENCH_NODES (400000) sets the size of the generated graph on which the gain of planning is measured.
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
os.environ["PYTHONPATH"] = os.path.dirname(os.path.abspath(__file__)) + os.pathsep + os.environ.get("PYTHONPATH", "")

from pathlake import experiments, metrics, workloads  # noqa: E402
from pathlake.lang.parser import parse  # noqa: E402
from pathlake.operators.engine import Engine  # noqa: E402
from pathlake.plans.cost import Leaf  # noqa: E402
from pathlake.plans.optimize import plan_path  # noqa: E402
from pathlake.sources.graph import core_graph  # noqa: E402
from pathlake.sources.storage import store_graph  # noqa: E402

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "4"))
NODES = int(os.environ.get("BENCH_NODES", "400000"))
NAMES = ("w1_short", "w2_selective", "w3_report", "w3b_two_filters", "w3c_recursive", "w4_closure", "w5_shared")


def main() -> None:
    spark = experiments.session(CPUS)
    took: dict[str, float] = {}
    began = time.perf_counter()
    engine = Engine(store_graph(core_graph(spark, SF_DIR)))
    took["store_graph"] = round(time.perf_counter() - began, 3)
    began = time.perf_counter()
    engine.statistics()
    took["statistics"] = round(time.perf_counter() - began, 3)
    planned, gains, visits = 0.0, {}, {}
    texts = {n: workloads.text(n, SF_DIR) for n in NAMES}
    found = experiments.compare(engine, {n: t for n, t in texts.items() if n != "w3c_recursive"})
    found |= experiments.compare(engine, {"w3c_recursive": texts["w3c_recursive"]}, ("dp", "one_split", "forward", "plain"))
    for name, row in found.items():
        took |= {f"{name}:{s}": row[s] for s in ("dp", "one_split", "forward", "plain") if s in row}
        planned, gains[name] = planned + row["dp"], row["speedup"]
    for name in ("w1_short", "w3b_two_filters"):
        path = parse(texts[name]).paths[0]
        visits[name] = {"dp": metrics.visited(engine.graph, path, plan_path(path, engine.statistics())[0], engine.statistics()), "forward": metrics.visited(engine.graph, path, Leaf(1, path.k), engine.statistics())}
    large = experiments.resident_engine(spark, NODES)
    grown = experiments.compare(large, {k: t for k, t in experiments.synthetic_texts(large).items() if k in ("w1_short", "w2_selective", "w3b_two_filters")})
    for name, row in grown.items():
        took |= {f"generated {name}:{s}": row[s] for s in ("dp", "forward", "plain")}
        gains[f"generated {name}"] = row["speedup"]
    try:
        from importlib.util import find_spec

        if (spec := find_spec("pathlake.llm")) and spec.origin:
            from pathlake.llm.queries import QUERIES

            for name in ("op2_exact_dedup", "op4_line_dedup", "op7_bpe", "op10_licenses"):
                took[name] = round(metrics.timed(lambda q=QUERIES[name]: q(spark, SF_DIR), 1), 3)
    finally:
        print(json.dumps({"metric": "planned workloads, total", "value": round(planned, 3), "unit": "sec", "queries": took, "speedup": gains, "visits": visits, "generated_nodes": NODES, "sf": os.path.basename(SF_DIR)}))


if __name__ == "__main__":
    main()
