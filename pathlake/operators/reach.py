"""Reachability by automaton: endpoints of any regular path query, groups and closures nested in any way.

The frontier is rows of (start, node, state); a round follows every transition that leaves a state of
it. Each combination is entered once, so the search ends on cyclic graphs after at most nodes x states
entries for each start. Rounds are stored tables; none is written twice.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathlake.lang.ast import Edge, Pred
from pathlake.operators.walk import TooDeep, node_filter, resident
from pathlake.plans.automaton import Automaton
from pathlake.sources.graph import PropertyGraph
from pathlake.store import stored

KEY = ["n1", "n2", "state"]


def transitions(a: Automaton) -> dict[int, list[tuple[Edge, Pred, int]]]:
    """State after a node -> (edge test, node test, state after that node)."""
    return {s: [(e.what, n.what, to) for e, m in own if e.kind == "edge" for n, to in a.steps[m]] for s, own in enumerate(a.steps)}


def reach(g: PropertyGraph, a: Automaton, max_rounds: int | None = None, first_match: bool = False, lookups: bool = True) -> DataFrame:
    """(n1, n2, hops): each pair of nodes that an accepted path joins, and the fewest edges of one.

    first_match stops as soon as a round holds an accepted pair. A search that is still open after
    max_rounds is an error. lookups asks the edge scans for the ids of a small frontier. A query whose first nodes match nothing gives no rows.
    """
    ways, types = transitions(a), {}
    starts = []
    for test, state in a.steps[0]:
        types[state] = g.node_types(test.what)
        starts.append(g.select_nodes(test.what).select(F.col("id").alias("n1"), F.col("id").alias("n2"), F.lit(state).alias("state")))
    for own in a.steps:
        for test, state in own:
            if test.kind == "node":
                types[state] = g.node_types(test.what)
    front = stored(reduce(DataFrame.unionByName, starts).withColumn("hops", F.lit(0)), "front")
    rounds, now, k = [front], {s for _, s in a.steps[0]}, 0
    accepted = F.col("state").isin(sorted(a.accepting)) if a.accepting else F.lit(False)
    while True:
        if first_match and not rounds[-1].where(accepted).isEmpty():
            break
        few_rows, few = resident(front, "n2") if lookups else (front, None)
        moved, after = [], set()
        for state in sorted(now):
            for edge, pred, to in ways[state]:
                hops = g.hops(edge.pred, edge.direction, types[state], types[to])
                if hops:
                    own = few_rows.where(F.col("state") == state).select("n1", "n2")
                    met = own.join(g.adjacency(edge.pred, hops, few), F.col("n2") == F.col("frm")).select("n1", F.col("to").alias("n2"))
                    moved.append(node_filter(g, met, "n2", pred, {h[3] for h in hops}).withColumn("state", F.lit(to)))
                    after.add(to)
        if not moved:
            break
        if max_rounds is not None and k >= max_rounds:
            raise TooDeep(f"search still open after {max_rounds} rounds")
        k += 1
        fresh = reduce(DataFrame.unionByName, moved).distinct().join(reduce(DataFrame.unionByName, rounds), KEY, "left_anti")
        front, now = stored(fresh.withColumn("hops", F.lit(k)), "front"), after
        if front.isEmpty():
            break
        rounds.append(front)
    return reduce(DataFrame.unionByName, rounds).where(accepted).groupBy("n1", "n2").agg(F.min("hops").alias("hops"))
