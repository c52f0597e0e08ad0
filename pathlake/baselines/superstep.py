"""A vertex-centric runtime in supersteps, and the workloads as vertex programs, plain and plan-guided.

In each superstep active vertices send what they carry along their edges; messages are grouped by
target and become the next state. A program is a list of rules, one for each superstep.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathlake.lang.ast import Path
from pathlake.operators.walk import node_filter
from pathlake.plans.cost import Join, Leaf, Plan
from pathlake.sources.graph import PropertyGraph
from pathlake.sources.storage import store_graph
from pathlake.store import stored


@dataclass(frozen=True)
class Rule:
    """Send along link `link` of the query, backwards if `back`, then keep vertices that pass node test `node`."""

    link: int
    node: int
    back: bool = False


def program(leaf: Leaf) -> list[Rule]:
    """The rules of one walk: a superstep for each hop."""
    way = 1 if leaf.start < leaf.end else -1
    return [Rule(min(i, i + way), i + way, way < 0) for i in range(leaf.start, leaf.end, way)]


def superstep_run(g: PropertyGraph, path: Path, start: int, rules: Sequence[Rule]) -> tuple[DataFrame, list[int]]:
    """(partial paths by position, messages sent in each superstep). Each superstep ends at a barrier: its state is stored.

    A vertex holds the partial paths that reached it; vertices without messages are idle, and the run
    halts when none is sent.
    """
    types = g.node_types(path.nodes[start - 1])
    state = stored(g.select_nodes(path.nodes[start - 1]).select(F.col("id").alias("vertex"), F.array("id").alias("held")), "superstep")
    sent = []
    for rule in rules:
        edge = path.links[rule.link - 1]
        edge = edge.flipped() if rule.back else edge
        pred = path.nodes[rule.node - 1]
        hops = g.hops(edge.pred, edge.direction, types, g.node_types(pred))
        messages = state.join(g.adjacency(edge.pred, hops), F.col("vertex") == F.col("frm")).select(F.col("to").alias("vertex"), "held")
        types = {h[3] for h in hops}
        messages = stored(messages, "messages")
        sent.append(messages.count())
        active = node_filter(g, messages, "vertex", pred, types)
        state = stored(active.select("vertex", F.concat("held", F.array("vertex")).alias("held")), "superstep")
        if not sent[-1]:
            break
    way = -1 if rules and rules[0].back else 1
    named = [F.element_at("held", k + 1).alias(f"n{start + way * k}") for k in range(len(rules) + 1)]
    return state.select(*named), sent


def run_program(g: PropertyGraph, path: Path, plan: Plan) -> tuple[DataFrame, int]:
    """(matches, messages): the plain program is the forward walk; a guided one follows a plan, joining the halves' results."""
    if isinstance(plan, Leaf):
        rows, sent = superstep_run(g, path, plan.start, program(plan))
        return rows, sum(sent)
    assert isinstance(plan, Join)
    (left, a), (right, b) = run_program(g, path, plan.left), run_program(g, path, plan.right)
    return left.join(right, f"n{plan.at}"), a + b


def reloaded(g: PropertyGraph) -> PropertyGraph:
    """The graph loaded anew, as a runtime does that keeps nothing between queries: every table is read in full and written for the run."""
    return store_graph(g)


def closure_program(g: PropertyGraph, start_id: str, etype: str, max_steps: int | None = None) -> tuple[DataFrame, list[int]]:
    """Every vertex reached from one along an edge type, with its first superstep; a vertex halts once it has been reached."""
    e = g.edges[etype].df.select("src", "dst")
    front = stored(g.spark.createDataFrame([(start_id, 0)], "id string, superstep int"), "reached")
    reached, sent = [front], []
    while max_steps is None or len(sent) < max_steps:
        messages = front.join(e, F.col("id") == F.col("src")).groupBy("dst").count()
        before = reduce(DataFrame.unionByName, reached).select("id")
        front = stored(messages.join(before, F.col("dst") == F.col("id"), "left_anti").select(F.col("dst").alias("id"), F.lit(len(sent) + 1).alias("superstep")), "front")
        sent.append(front.count())
        if not sent[-1]:
            return reduce(DataFrame.unionByName, reached), sent
        reached.append(front)
    raise RuntimeError("closure program did not halt")
