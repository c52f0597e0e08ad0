"""Measures of a run: visited nodes, partial paths, messages, times, estimation errors, usability."""

from __future__ import annotations

import json
import math
import time
from collections.abc import Callable
from functools import reduce
from pathlib import Path as FilePath

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathlake.lang.ast import Path, Pred
from pathlake.operators.partition import Rule
from pathlake.operators.walk import access_path, node_filter, select_start
from pathlake.plans.cost import Leaf, Plan, inputs_for, leaves
from pathlake.plans.stats import GraphStats
from pathlake.sources.graph import PropertyGraph


def level_frames(g: PropertyGraph, path: Path, leaf: Leaf) -> list[tuple[int, DataFrame, DataFrame]]:
    """(level, candidates, survivors) of a closure-free walk: rows (src, dst, cur) before and after the node test."""
    here, way = leaf.start, 1 if leaf.start < leaf.end else -1
    start = select_start(g, path.nodes[here - 1], here).select(F.col(f"n{here}").alias("cur"))
    types, out, rows, level = g.node_types(path.nodes[here - 1]), [], start, 0
    while here != leaf.end:
        there = here + way
        edge = path.links[min(here, there) - 1]
        edge = edge if way > 0 else edge.flipped()
        hops = g.hops(edge.pred, edge.direction, types, g.node_types(path.nodes[there - 1]))
        moved = rows.join(g.adjacency(edge.pred, hops), F.col("cur") == F.col("frm")).select(F.col("frm").alias("src"), F.col("to").alias("dst"), F.col("to").alias("cur"))
        types = {h[3] for h in hops}
        kept = node_filter(g, moved, "cur", path.nodes[there - 1], types)
        level += 1
        out.append((level, moved, kept))
        rows, here = kept.select("cur"), there
    return out


def visited(g: PropertyGraph, path: Path, plan: Plan, st: GraphStats) -> int:
    """Nodes a plan of a closure-free path really visits: those looked at to start and all candidates before the node test."""
    parts = []
    for leaf in leaves(plan):
        parts.append(looked_at(g, path.nodes[leaf.start - 1], st))
        parts += [moved for _, moved, _ in level_frames(g, path, leaf)]
    counts = [p.agg(F.count(F.lit(1)).alias("n")) for p in parts]
    return sum(r["n"] for r in reduce(DataFrame.unionByName, counts).collect())  # one job, a number for each level


def looked_at(g: PropertyGraph, pred: Pred, st: GraphStats) -> DataFrame:
    """The nodes that are read to find the start nodes: by id or index the matches, else all of the types."""
    if access_path(g, pred, st) in ("pk", "secondary"):
        return g.select_nodes(pred)
    return reduce(DataFrame.unionByName, [g.nodes[t].df.select("id") for t in sorted(g.node_types(pred))])


def level_counts(g: PropertyGraph, path: Path, leaf: Leaf) -> DataFrame:
    """(level, candidates, extended, dropped) for each level of a walk, level 0 being the start."""
    start = select_start(g, path.nodes[leaf.start - 1], 1).agg(F.count(F.lit(1)).alias("extended")).select(F.lit(0).alias("level"), F.col("extended").alias("candidates"), "extended")
    out = start
    for level, moved, kept in level_frames(g, path, leaf):
        a = moved.agg(F.count(F.lit(1)).alias("candidates"))
        b = kept.agg(F.count(F.lit(1)).alias("extended"))
        out = out.unionByName(a.crossJoin(b).select(F.lit(level).alias("level"), "candidates", "extended"))  # one row each
    return out.withColumn("dropped", F.col("candidates") - F.col("extended"))


def data_messages(g: PropertyGraph, path: Path, leaf: Leaf, rule: Rule) -> DataFrame:
    """(level, messages, paths): pairs of different partitions that exchange partial paths, and how many paths go along."""
    out = None
    for level, moved, _ in level_frames(g, path, leaf):
        pairs = moved.select(rule("src").alias("a"), rule("dst").alias("b")).where("a <> b")
        one = pairs.groupBy("a", "b").count().agg(F.count(F.lit(1)).alias("messages"), F.coalesce(F.sum("count"), F.lit(0)).alias("paths"))
        one = one.select(F.lit(level).alias("level"), "messages", "paths")
        out = one if out is None else out.unionByName(one)
    return out


def level_record(g: PropertyGraph, path: Path, leaf: Leaf, rule: Rule) -> DataFrame:
    """One row for each level of a walk: participants (partitions that hold a partial path to extend), candidates, pairs of
    different partitions that exchange paths in one batch each, the remote paths, and their bytes of ids."""
    out = []
    for level, moved, _ in level_frames(g, path, leaf):
        far = rule("src") != rule("dst")
        size = F.octet_length("src") + F.octet_length("dst")
        out.append(moved.agg(
            F.count_distinct(rule("src")).alias("participants"), F.count(F.lit(1)).alias("candidates"),
            F.count_distinct(F.when(far, F.struct(rule("src"), rule("dst")))).alias("messages"),
            F.count(F.when(far, 1)).alias("remote"), F.coalesce(F.sum(F.when(far, size)), F.lit(0)).cast("long").alias("bytes"),
        ).select(F.lit(level).alias("level"), "*"))
    return reduce(DataFrame.unionByName, out)


def control_messages(levels: int, parts: int, joins: int = 0) -> dict[str, int]:
    """Bounds: a request and a reply of each partition to select, two for each partition and level, one for each partition and join."""
    return {"select": 2 * parts, "traverse": 2 * parts * levels, "join": parts * joins}


def control_report(g: PropertyGraph, path: Path, leaf: Leaf, rule: Rule, parts: int) -> DataFrame:
    """(level, asked, participants, messages): select asks every partition and each replies; a level has two messages for each that holds a partial path."""
    start = select_start(g, path.nodes[leaf.start - 1], 1).select(F.col("n1").alias("cur"))
    at_level = [start, *(kept.select("cur") for _, _, kept in level_frames(g, path, leaf)[:-1])]
    holding = [rows.agg(F.count_distinct(rule("cur")).alias("participants")) for rows in at_level]
    out = [holding[0].select(F.lit(0).alias("level"), F.lit(parts).alias("asked"), "participants", F.lit(2 * parts).cast("long").alias("messages"))]
    out += [h.select(F.lit(k).alias("level"), F.lit(0).alias("asked"), "participants", (2 * F.col("participants")).alias("messages")) for k, h in enumerate(holding, 1)]
    return reduce(DataFrame.unionByName, out)


def join_report(left: DataFrame, right: DataFrame) -> DataFrame:
    """(r, s, work): rows of two path sets and the work of sorting and merging them."""
    r, s = (x.agg(F.count(F.lit(1)).cast("double").alias(n)) for x, n in ((left, "r"), (right, "s")))
    term = lambda n: F.when(F.col(n) > 1, F.col(n) * F.log2(n)).otherwise(0.0)
    return r.crossJoin(s).withColumn("work", term("r") + term("s") + F.col("r") + F.col("s"))  # one row each


def join_work(r: float, s: float) -> float:
    """Sorting and merging two path sets."""
    log = lambda n: math.log2(n) if n > 1 else 0.0
    return r * log(r) + s * log(s) + r + s


def traverse_bound(starts: float, length: int, degree: float) -> float:
    return float(starts * length * degree)


def q_error(estimate: float, actual: float) -> float:
    a, b = max(estimate, 1.0), max(actual, 1.0)
    return max(a / b, b / a)


def regret(g: PropertyGraph, path: Path, chosen: Plan, others: list[Plan], st: GraphStats) -> float:
    """Visits of the chosen plan over those of the best one."""
    own = visited(g, path, chosen, st)
    return own / max(1, min([own, *(visited(g, path, p, st) for p in others)]))


def timed(build: Callable[[], DataFrame], n: int = 3) -> float:
    """Median seconds to plan and run a query into a sink that keeps nothing."""
    took = []
    for _ in range(n):
        began = time.perf_counter()
        build().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - began)
    return sorted(took)[n // 2]


def time_split(event_log: str, begin: float = 0.0, end: float = math.inf) -> dict[str, float]:
    """Seconds of computation and of communication (shuffle reads waited for, shuffle writes) from an event log, of tasks launched between two times."""
    compute = communicate = moved = 0.0
    for line in FilePath(event_log).read_text().splitlines():
        e = json.loads(line)
        if e.get("Event") == "SparkListenerTaskEnd" and (m := e.get("Task Metrics")) and begin * 1e3 <= e["Task Info"]["Launch Time"] <= end * 1e3:
            wait = m["Shuffle Read Metrics"]["Fetch Wait Time"] / 1e3 + m["Shuffle Write Metrics"]["Shuffle Write Time"] / 1e9
            compute += m["Executor Run Time"] / 1e3 - wait
            communicate += wait
            moved += m["Shuffle Write Metrics"]["Shuffle Bytes Written"]
    return {"compute_s": compute, "communication_s": communicate, "share": communicate / max(1e-9, compute + communicate), "exchanged_bytes": moved}


def optimizer_share(optimize: Callable[[], object], run: Callable[[], DataFrame]) -> float:
    began = time.perf_counter()
    optimize()
    spent = time.perf_counter() - began
    return spent / (spent + timed(run, 1))


def estimate_report(g: PropertyGraph, path: Path, st: GraphStats) -> list[dict]:
    """Estimated and actual S of each node test and F of each hop, with q-errors."""
    x, rows = inputs_for(path, st), []
    for i, n in enumerate(path.nodes):
        actual = g.select_nodes(n).count()
        rows.append({"what": f"S{i + 1}", "estimate": x.S[i], "actual": float(actual), "q_error": q_error(x.S[i], actual)})
    for i in range(path.k - 1):
        own = path.span(i + 1, i + 2)
        _, _, kept = level_frames(g, own, Leaf(1, 2))[0]
        starts = max(1, g.select_nodes(own.nodes[0]).count())
        actual = kept.count() / starts
        rows.append({"what": f"F{i + 1}", "estimate": x.F_right[i], "actual": actual, "q_error": q_error(x.F_right[i], actual)})
    return rows


def footprint(g: PropertyGraph) -> DataFrame:
    """Bytes of ids that an adjacency in memory holds, by edge type; both orientations."""
    size = 2 * (F.octet_length("eid") + F.octet_length("src") + F.octet_length("dst"))
    return g.all_edges().groupBy("etype").agg(F.sum(size).alias("bytes"))


def usability_report(declared: dict[str, str], programs: dict[str, str]) -> list[dict]:
    """Size of each declarative query against the program that does the same: words, lines, sends."""
    count = lambda s: len(s.replace("(", " ( ").replace(")", " ) ").split())
    return [{"query": n, "query_tokens": count(q), "query_lines": 1, "program_tokens": count(programs[n]), "program_lines": len(programs[n].strip().splitlines()), "sends": programs[n].count("send")} for n, q in declared.items() if n in programs]


