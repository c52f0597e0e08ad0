"""select, traverse and join: the operators that plans are made of.

Partial paths are rows with a column n<i> for each matched position, and e<i> for its edge on request.
A fixed number of steps is one lazy plan; a closure is iterated until nothing new is reached.
"""

from __future__ import annotations

from collections.abc import Iterable
from functools import reduce

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from pathlake.lang.ast import AnyType, Closure, Edge, IdIs, Pred
from pathlake.plans.stats import GraphStats
from pathlake.sources.graph import PropertyGraph, compile_test
from pathlake.store import stored

ONE_ROW_TESTS = (IdIs,)
FEW = 500  # partial paths that are kept as a small local table, whose ids the next scan is asked for


class TooDeep(RuntimeError):
    """A closure still reached new nodes after the allowed number of rounds."""


def select_start(g: PropertyGraph, pred: Pred, at: int = 1) -> DataFrame:
    """Start nodes as column n<at>. An id is looked up by its key, a type reads its table only, attribute tests reach the scan."""
    rows = g.select_nodes(pred).withColumnRenamed("id", f"n{at}")
    return F.broadcast(rows) if isinstance(pred, ONE_ROW_TESTS) else rows  # an id is at most one row


def access_path(g: PropertyGraph, pred: Pred, st: GraphStats) -> str:
    """pk, type, secondary or scan: how the start nodes are found; a test that keeps over a tenth of a type is a scan."""
    if st._pinned(pred):
        return "pk"
    types = g.node_types(pred)
    if all(compile_test(pred, t, g.nodes[t].attrs, g.nodes[t]) is True for t in types):
        return "type"
    total = sum(st.nodes[t] for t in types)
    return "secondary" if st.T(pred) < total and st.S(pred) <= 0.1 * total else "scan"


def node_filter(g: PropertyGraph, rows: DataFrame, column: str, pred: Pred, types: set[str]) -> DataFrame:
    """Rows whose node in a column matches. A test of types alone costs nothing: adjacency has only these types."""
    if isinstance(pred, IdIs):
        return rows.where(F.col(column) == pred.id)
    if all(compile_test(pred, t, g.nodes[t].attrs, g.nodes[t]) is True for t in types):
        return rows
    matching = g.select_nodes(pred).withColumnRenamed("id", "_match")
    return rows.join(matching, F.col(column) == F.col("_match"), "left_semi")


def step(g: PropertyGraph, rows: DataFrame, column: str, from_types: set[str], edge: Edge, pred: Pred, to: str, keep_edge: str | None = None, frontier: list[str] | None = None, visits: Observation | None = None) -> tuple[DataFrame, set[str]]:
    """One hop from the node in a column to a new column. Partial paths without a matching edge vanish in the join.

    frontier lists the ids in the column where they are known to be few: the edge scan then reads these only.
    An id test of the target reaches the scan too. With visits, every neighbour is visited and counted
    before the node test, as in a plain walk.
    """
    hops = g.hops(edge.pred, edge.direction, from_types, g.node_types(pred))
    adjacency = g.adjacency(edge.pred, hops, frontier, [pred.id] if isinstance(pred, IdIs) and visits is None else None)
    out = rows.join(adjacency, F.col(column) == F.col("frm"))
    out = out if visits is None else out.observe(visits, F.count(F.lit(1)).alias("visits"))
    kept = [F.col(c) for c in rows.columns] + [F.col("to").alias(to)] + ([F.col("eid").alias(keep_edge)] if keep_edge else [])
    types = {h[3] for h in hops}
    return node_filter(g, out.select(*kept), to, pred, types), types


def resident(rows: DataFrame, column: str) -> tuple[DataFrame, list[str] | None]:
    """Rows that turn out to be few, as a small local table with the ids of a column; others stay as they are, without ids.

    At most FEW + 1 rows are asked for, so what is collected and later broadcast has a checked size.
    """
    found = rows.limit(FEW + 1).collect()
    if len(found) > FEW:
        return rows, None
    local = rows.sparkSession.createDataFrame(found, rows.schema)
    return F.broadcast(local), sorted({r[column] for r in found if r[column] is not None})


def closure_steps(g: PropertyGraph, rows: DataFrame, here: str, there: str, types: set[str], block: Closure, entry: Pred, backward: bool, mode: str, max_rounds: int | None, hops: str | None, trail: str | None, partial: bool = False, lookups: bool = False) -> tuple[DataFrame, set[str]]:
    """Walks a closure from the node in column here to a new column there.

    Forward, here is the entry and there the last node of the block. Backward, here is the last node and
    there an entry, which must match the entry's test. On a path the entry and the last nodes of all
    rounds differ from each other, as do the nodes at each other position of the block; for once at
    least, the entry may come once more. mode endpoints keeps each (start, node) once instead and ends
    when nothing new is reached. hops and trail name columns for rounds and the nodes in between.
    """
    body, least = block.body, block.least
    kept = rows.columns
    first, last = rows.columns[0], body[-1][1]
    state = rows.withColumn("_cur", F.col(here)).withColumn("_hops", F.lit(0))
    endpoints = mode == "endpoints"
    if endpoints:
        state = state.distinct()
    else:
        # forward with once at least, the entry isn't among the nodes to avoid
        state = state.withColumn("_trail", F.array().cast("array<string>"))
        for k in range(len(body)):
            at_end = k == len(body) - 1
            begin = F.array(here) if at_end and (backward or not least) else F.array().cast("array<string>")
            state = state.withColumn(f"_seen{k}", begin)
    emitted = []

    def emit(found: DataFrame) -> None:
        columns = [F.col(c) for c in kept] + [F.col("_cur").alias(there)]
        columns += [F.col("_hops").alias(hops)] if hops else []
        columns += [F.col("_trail").alias(trail)] if trail and not endpoints else []
        emitted.append(found.select(*columns))

    if not least:
        emit(node_filter(g, state, "_cur", entry, types) if backward else state)
    if backward:
        state = node_filter(g, state, "_cur", last, types & g.node_types(last))
        types = types & g.node_types(last)
    visited: list[DataFrame] = []  # a table for each round, none is written again
    reached, every = types, set(types) if not least else set()
    state, rounds, open_still = stored(state, "frontier"), 0, True
    while open_still and (max_rounds is None or rounds < max_rounds):
        rounds += 1
        moved, now = state, reached
        moved, few = resident(moved, "_cur") if lookups else (moved, None)
        order = range(len(body) - 1, -1, -1) if backward else range(len(body))
        open_ends = None
        for k in order:
            edge, pred = body[k]
            position = (k - 1) % len(body) if backward else k
            if backward:
                target = body[k - 1][1] if k else AnyType()
                moved, now = step(g, moved, "_cur", now, edge.flipped(), target, "_next", frontier=few)
            else:
                moved, now = step(g, moved, "_cur", now, edge, pred, "_next", frontier=few)
            few = None
            moved = moved.drop("_cur").withColumnRenamed("_next", "_cur")
            if not endpoints:
                fresh = ~F.array_contains(f"_seen{position}", F.col("_cur"))
                if backward and not k and least:
                    open_ends = moved  # an entry may repeat a node of the block once
                moved = moved.where(fresh)
                seen = F.concat(f"_seen{position}", F.array("_cur"))
                moved = moved.withColumn(f"_seen{position}", seen).withColumn("_trail", F.concat("_trail", F.array("_cur")))
        moved = moved.withColumn("_hops", F.col("_hops") + 1)
        if endpoints:
            moved = moved.dropDuplicates([*kept, "_cur"])
            if visited:
                moved = moved.join(reduce(DataFrame.unionByName, visited), [*kept, "_cur"], "left_anti")
        moved = stored(moved, "frontier")
        if backward:
            ends = moved if open_ends is None else open_ends.withColumn("_hops", F.col("_hops") + 1)
            emit(node_filter(g, ends, "_cur", entry, now))
            every |= now & g.node_types(entry)
            moved = node_filter(g, moved, "_cur", last, now & g.node_types(last))
            now = now & g.node_types(last)
        else:
            emit(moved)
            every |= now
        if endpoints:
            visited.append(moved.select(*kept, "_cur"))
        state, reached = moved, now
        open_still = not state.isEmpty()
    if open_still and not partial:
        raise TooDeep(f"closure still open after {max_rounds} rounds from {first}")
    out = reduce(DataFrame.unionByName, emitted)
    if endpoints:
        out = out.groupBy(*kept, there).agg(F.min(hops).alias(hops)) if hops else out.distinct()
    return out, every


def join_paths(left: DataFrame, right: DataFrame, on: str, strategy: str | None = None) -> DataFrame:
    """Joins two sets of paths on their shared node. strategy merge, hash or broadcast is a hint; none leaves it to the adaptive planner."""
    hint = {"merge": "merge", "hash": "shuffle_hash", "broadcast": "broadcast"}.get(strategy or "")
    return left.join(right.hint(hint) if hint else right, on)


def participants(start: DataFrame, part, column: str = "n1") -> DataFrame:
    """Partitions that hold a start node."""
    return start.select(part(column).alias("part")).distinct()


def columns_in_order(names: Iterable[str]) -> list[str]:
    return sorted(names, key=lambda c: (int("".join(x for x in c if x.isdigit()) or 0), c))
