"""Runs queries: choose a plan, build its DataFrame."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from pathlake.lang.ast import AnyType, Closure, Edge, IdIs, Path, Pred, Query
from pathlake.lang.parser import parse, parse_regular
from pathlake.operators.reach import reach
from pathlake.operators.walk import FEW, closure_steps, columns_in_order, join_paths, resident, select_start, step
from pathlake.plans.automaton import compile_query
from pathlake.plans.cost import Join, Leaf, Plan
from pathlake.plans.optimize import optimize_closure, plan_path
from pathlake.operators.partition import Rule
from pathlake.plans.stats import GraphStats, Histogram, collect_stats, degrees_for, tested_attributes
from pathlake.sources.graph import PropertyGraph

MANY_EDGES = 2_000_000
MOST_BROADCAST = 10_000  # partial paths


@dataclass
class Engine:
    """A graph with its statistics. mode paths lists every path, endpoints each reachable combination once.

    max_rounds makes a closure that is still open after so many rounds an error; without it, closures
    end by themselves.
    """

    graph: PropertyGraph
    stats: GraphStats | None = None
    max_rounds: int | None = None
    rule: Rule | None = None  # of the partitioning: tells remote from local edges
    remote_cost: float = 1.0  # of a visit over a remote edge against one over a local edge
    detailed: bool = True  # histograms of the attributes and degrees of the ids that a query names

    def statistics(self) -> GraphStats:
        if self.stats is None:
            self.stats = collect_stats(self.graph, self.rule).with_remote_cost(self.remote_cost)
        return self.stats

    def statistics_for(self, path: Path) -> GraphStats:
        """The statistics, with what a query's own tests and ids need; collected once for each attribute and id."""
        st = self.statistics()
        if self.detailed:
            for pred in path.nodes:
                for kind in self.graph.node_types(pred):
                    for name in tested_attributes(pred) & self.graph.nodes[kind].attrs - {self.graph.nodes[kind].key, "id"}:
                        if (kind, name) not in st.histograms:
                            table = self.graph.nodes[kind].df
                            st.histograms[kind, name] = Histogram.build(table, name, "values" if table.schema[name].dataType.simpleString() == "string" else "height")
            st.degrees |= degrees_for(self.graph, path, st.degrees)
        return st

    def query(self, q: Query | str) -> Query:
        return parse(q) if isinstance(q, str) else q

    def plan(self, path: Path, strategy: str = "dp") -> Plan:
        if strategy == "forward":
            return Leaf(1, path.k)
        if strategy == "reverse":
            return Leaf(path.k, 1)
        st = self.statistics_for(path)
        if path.closed:
            return optimize_closure(path, st, strategy=strategy).plan
        return plan_path(path, st, strategy)[0]

    def run(self, q: Query | str, strategy: str = "dp", mode: str = "paths", edges: bool = False) -> DataFrame:
        """n1..nk of each match, h<i> for the rounds of a closure that ends at node i, and e<i> for edges on request.

        With several alternatives the result is (start, end, hops, path) without repeats, as they differ
        in width; two paths are the same if their nodes and edges are. strategy plain is the walk without
        an optimizer: forwards, visiting every neighbour of the frontier before its test; forward has the
        same order, but tests of ids reach the scans.
        """
        paths = self.query(q).paths
        if strategy == "plain":
            (path,) = paths
            return self.leaf(path, Leaf(1, path.k), mode, edges, plain=True)
        if len(paths) == 1:
            return self.run_plan(paths[0], self.plan(paths[0], strategy), mode, edges)
        parts = [self.narrow(p, self.run_plan(p, self.plan(p, strategy), mode, edges=True)) for p in paths]
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        out = out.dropDuplicates(["path", "_edges"]) if mode == "paths" else out.groupBy("start", "end").agg(F.min("hops").alias("hops"), F.lit("").alias("path"))
        return out.select("start", "end", "hops", "path")

    def classify(self, q: Query | str) -> str:
        """closure, selective (ids or tests keep both ends few), short (up to three nodes) or report."""
        path = self.query(q).paths[0]
        if any(p.closed for p in self.query(q).paths):
            return "closure"
        st = self.statistics_for(path)
        ends = [st.S(path.nodes[k]) for k in (0, -1)]
        if path.k > 1 and max(ends) <= FEW:
            return "selective"
        return "short" if path.k <= 3 else "report"

    @staticmethod
    def narrow(path: Path, rows: DataFrame) -> DataFrame:
        """(start, end, hops, path, _edges) of rows in columns by position."""
        pieces, fixed, loops = [F.array("n1")], 0, []
        for i in range(2, path.k + 1):
            link = path.links[i - 2]
            if isinstance(link, Closure):
                loops.append(F.col(f"h{i}") * len(link.body))
                pieces.append(F.col(f"p{i}") if f"p{i}" in rows.columns else F.array(f"n{i}"))
            else:
                fixed += 1
                pieces.append(F.array(f"n{i}"))
        hops = F.lit(fixed)
        for x in loops:
            hops = hops + x
        own = [F.col(c) for c in columns_in_order(c for c in rows.columns if c[0] == "e" and c[1:].isdigit())]
        return rows.select(F.col("n1").alias("start"), F.col(f"n{path.k}").alias("end"), hops.cast("int").alias("hops"), F.array_join(F.flatten(F.array(*pieces)), ">").alias("path"), F.concat_ws(">", *own).alias("_edges"))

    def run_plan(self, path: Path, plan: Plan, mode: str = "paths", edges: bool = False, strategy: str | None = None) -> DataFrame:
        rows = self._execute(path, plan, mode, edges, strategy)
        wanted = [f"n{i}" for i in range(1, path.k + 1)]
        more = [c for c in columns_in_order(rows.columns) if c not in wanted]
        return rows.select(*wanted, *more)

    def _execute(self, path: Path, plan: Plan, mode: str, edges: bool, strategy: str | None) -> DataFrame:
        if isinstance(plan, Join):
            if isinstance(path.nodes[plan.at - 1], IdIs) and plan.left == Leaf(plan.at, plan.low) and plan.right == Leaf(plan.at, plan.high):
                # both halves leave from one node: the second goes on from the rows of the first, which is their join
                return self.leaf(path, plan.right, mode, edges, onwards=self.leaf(path, plan.left, mode, edges))
            left, right = (self._execute(path, p, mode, edges, strategy) for p in (plan.left, plan.right))
            return join_paths(left, right, f"n{plan.at}", strategy)
        return self.leaf(path, plan, mode, edges)

    def many_edges(self, edge: Edge, types: set[str]) -> bool:
        """Whether an edge test covers so many edges that a lookup of few ids is cheaper than a scan; no without statistics."""
        if self.stats is None:
            return False
        names = {h[0] for h in self.graph.hops(edge.pred, edge.direction, types, set(self.graph.nodes))}
        return sum(n for (name, orient, _, _), (n, _) in self.stats.hops.items() if name in names and orient == "out") >= MANY_EDGES

    def known_degree(self, pred: Pred, edge: Edge, target: Pred) -> float:
        """Edges of a named node over a hop, if they have been counted; else -1."""
        if self.stats is None or not isinstance(pred, IdIs):
            return -1
        hops = self.graph.hops(edge.pred, edge.direction, self.graph.node_types(pred), self.graph.node_types(target))
        found = [self.stats.degrees.get((pred.id, h[0], h[1])) for h in hops]
        return -1 if not found or None in found else sum(found)

    def leaf(self, path: Path, plan: Leaf, mode: str = "paths", edges: bool = False, plain: bool = False, onwards: DataFrame | None = None) -> DataFrame:
        g, here = self.graph, plan.start
        rows, types = onwards if onwards is not None else select_start(g, path.nodes[here - 1], here), g.node_types(path.nodes[here - 1])
        way = 1 if plan.start < plan.end else -1
        # a walk from an id stands at few ids for a while; where many edges lie ahead, the scan is asked for those ids
        frontier = [path.nodes[here - 1].id] if isinstance(path.nodes[here - 1], IdIs) else None
        narrow = frontier is not None
        while here != plan.end:
            there = here + way
            link = path.links[min(here, there) - 1]
            if isinstance(link, Closure):
                end = max(here, there)
                entry = path.nodes[end - 2]
                rows, types = closure_steps(g, rows, f"n{here}", f"n{there}", types, link, entry, way < 0, mode, self.max_rounds, f"h{end}", f"p{end}" if edges else None, lookups=self.many_edges(link.body[0][0], types))
                if edges and mode == "paths" and way < 0:
                    # walked backwards the trail ends with the entry: turn it round and put the block's last node at its end
                    turned = F.reverse(F.slice(f"p{end}", 1, F.greatest(F.size(f"p{end}") - 1, F.lit(0))))
                    rows = rows.withColumn(f"p{end}", F.when(F.col(f"h{end}") > 0, F.concat(turned, F.array(f"n{end}"))).otherwise(F.col(f"p{end}")))
                frontier, narrow = None, False
            else:
                edge, target = (link if way > 0 else link.flipped()), path.nodes[there - 1]
                if frontier is None and narrow and self.many_edges(edge, types):
                    rows, frontier = resident(rows, f"n{here}")
                    narrow = frontier is not None
                rows, types = step(g, rows, f"n{here}", types, edge, target, f"n{there}", f"e{max(here, there)}" if edges else None, frontier, Observation() if plain else None)
                if narrow and here == plan.start and onwards is None and 0 <= self.known_degree(path.nodes[here - 1], edge, target) <= MOST_BROADCAST:
                    rows = F.broadcast(rows)  # as many as the id has edges, counted before
                frontier = [target.id] if isinstance(target, IdIs) and not plain else None
            here = there
        return rows

    def reach(self, text: str, first_match: bool = False) -> DataFrame:
        """(n1, n2, hops): pairs of nodes that a matching path joins, by automaton; groups and closures may be nested in any way."""
        return reach(self.graph, compile_query(parse_regular(text)), self.max_rounds, first_match, self.many_edges(Edge(AnyType()), set(self.graph.nodes)))

    def exists(self, q: Query | str, strategy: str = "dp") -> bool:
        """Whether anything matches. A closure is searched round by round and no further than the first match."""
        q = self.query(q)
        for path in q.paths:
            found = reach(self.graph, compile_query(path), self.max_rounds, True, self.many_edges(Edge(AnyType()), set(self.graph.nodes))) if path.closed else self.run(Query((path,)), strategy, mode="endpoints")
            if not found.limit(1).isEmpty():
                return True
        return False

    def register(self, q: Query | str, name: str, strategy: str = "dp") -> None:
        """Makes a query's result a view for SQL."""
        self.run(q, strategy).createOrReplaceTempView(name)

    def explain(self, q: Query | str, strategy: str = "dp") -> str:
        out = []
        for path in self.query(q).paths:
            st, plan = self.statistics_for(path), self.plan(path, strategy)
            out.append(f"plan {plan}")
            out += [f"  n{i}: S={st.S(n):.1f} T={st.T(n):.1f}" for i, n in enumerate(path.nodes, 1)]
            out += [f"  n{i}->n{i + 1}: F={st.F(a, e, b):.2f} G={st.G(a, e, b):.2f} back F={st.F(b, e.flipped(), a):.2f} G={st.G(b, e.flipped(), a):.2f}" for i, (a, e, b) in enumerate(zip(path.nodes, path.links, path.nodes[1:], strict=False), 1) if not isinstance(e, Closure)]
        return "\n".join(out)
