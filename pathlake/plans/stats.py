"""Graph statistics: how many nodes match (S), are looked at (T), are visited (G) and match (F) per hop, and how often a hop is remote (P)."""

from __future__ import annotations

import bisect
from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pathlake.lang.ast import And, AnyType, Attr, Cmp, Edge, IdIs, Lit, Not, Or, Path, Pred, TypeIs
from pathlake.sources.graph import PropertyGraph

DEFAULT_SELECTIVITY = 0.1


@dataclass
class Histogram:
    """Equi-height bounds (with the rows in each bucket) or the most frequent values with their rows."""

    rows: int
    bounds: list[float] = field(default_factory=list)
    heights: list[float] = field(default_factory=list)
    values: dict = field(default_factory=dict)
    distinct: int = 1

    @classmethod
    def build(cls, df: DataFrame, column: str, kind: str = "height", n: int = 20) -> Histogram:
        """kind: height (quantiles), width (equal ranges) or values (the n most frequent). All rows count; n bounds what is collected."""
        rows, distinct = df.agg(F.count(column), F.approx_count_distinct(column)).first()
        if not rows:
            return cls(0)
        if kind == "values":
            top = df.where(F.col(column).isNotNull()).groupBy(column).count().orderBy(F.desc("count"), column).limit(n).collect()
            return cls(rows, values={r[0]: r[1] for r in top}, distinct=distinct)
        value = F.col(column).cast("double")
        if kind == "height":
            cuts = df.agg(F.percentile_approx(value, [k / n for k in range(n + 1)], 10_000)).first()[0]
            return cls(rows, bounds=cuts, heights=[rows / n] * n, distinct=distinct)
        low, high = df.agg(F.min(value), F.max(value)).first()
        width = (high - low) / n or 1.0
        slot = F.least(F.floor((value - low) / width), F.lit(n - 1)).cast("int")
        counted = {r[0]: r[1] for r in df.where(value.isNotNull()).groupBy(slot.alias("s")).count().collect()}
        return cls(rows, bounds=[low + k * width for k in range(n + 1)], heights=[counted.get(k, 0) for k in range(n)], distinct=distinct)

    def below(self, x: float) -> float:
        """Share of rows less than x."""
        if not self.bounds or x <= self.bounds[0]:
            return 0.0
        if x >= self.bounds[-1]:
            return 1.0
        k = min(bisect.bisect_right(self.bounds, x) - 1, len(self.heights) - 1)
        low, high = self.bounds[k], self.bounds[k + 1]
        part = (x - low) / (high - low) if high > low else 0.5
        return (sum(self.heights[:k]) + part * self.heights[k]) / max(1.0, sum(self.heights))

    def share(self, op: str, value) -> float:
        if not self.rows:
            return 0.0
        if self.values:
            rest = max(0, self.rows - sum(self.values.values())) / max(1, self.distinct - len(self.values))
            equal = self.values.get(value, rest) / self.rows
        else:
            equal = 1 / max(1, self.distinct)
        if op in ("=", "!="):
            return equal if op == "=" else 1 - equal
        if op == "in":
            return min(1.0, sum(self.share("=", v) for v in value))
        if not isinstance(value, (int, float)) and op != "between" or self.values:
            return DEFAULT_SELECTIVITY
        if op == "between":
            return max(0.0, self.below(value[1]) - self.below(value[0]))
        return self.below(value) if op in ("<", "<=") else 1 - self.below(value) if op in (">", ">=") else DEFAULT_SELECTIVITY


@dataclass
class GraphStats:
    """nodes: type -> count; hops: (edge type, orientation, from, to) -> (edges, remote share); degrees: (id, edge type, orientation) -> edges."""

    graph: PropertyGraph
    nodes: dict[str, int]
    hops: dict[tuple[str, str, str, str], tuple[float, float]]
    histograms: dict[tuple[str, str], Histogram] = field(default_factory=dict)
    degrees: dict[tuple[str, str, str], float] = field(default_factory=dict)
    remote_cost: float = 1.0

    @classmethod
    def from_rows(cls, graph: PropertyGraph, nodes: dict[str, int], hops: list[tuple[str, str, str, str, float, float]]) -> GraphStats:
        """Given statistics: rows of (edge type, orientation, from, to, edges, remote share)."""
        return cls(graph, dict(nodes), {tuple(r[:4]): (float(r[4]), float(r[5])) for r in hops})

    def with_remote_cost(self, c: float) -> GraphStats:
        """Visits over remote edges weigh c times those over local ones: G becomes G * (c P + 1 - P)."""
        return replace(self, remote_cost=float(c))

    def selectivity(self, pred: Pred, kind: str) -> float:
        """Share of a type's nodes that match."""
        table = self.graph.nodes[kind]
        match pred:
            case AnyType():
                return 1.0
            case TypeIs(name):
                return float(name == kind)
            case IdIs(node_id):
                return 1 / max(1, self.nodes[kind]) if node_id.startswith(table.prefix) else 0.0
            case Not(part):
                return 1 - self.selectivity(part, kind)
            case And(parts):
                out = 1.0
                for p in parts:
                    out *= self.selectivity(p, kind)
                return out
            case Or(parts):
                out = 0.0
                for p in parts:
                    x = self.selectivity(p, kind)
                    out = out + x - out * x
                return out
            case Cmp(op, Attr(name), Lit(value)):
                if name in ("id", table.key) and op == "=":
                    return 1 / max(1, self.nodes[kind]) if kind != "LineItem" or name == "id" else DEFAULT_SELECTIVITY
                if name not in table.attrs:
                    return 0.0
                own = self.histograms.get((kind, name))
                return own.share(op, value) if own else DEFAULT_SELECTIVITY
        return DEFAULT_SELECTIVITY

    def S(self, pred: Pred) -> float:
        return sum(self.nodes[t] * self.selectivity(pred, t) for t in self.graph.node_types(pred))

    def _pinned(self, pred: Pred) -> bool:
        """A primary-key test: one node is looked at."""
        match pred:
            case IdIs():
                return True
            case Cmp("=", Attr("id"), Lit()):
                return True
            case And(parts):
                return any(map(self._pinned, parts))
        return False

    def T(self, pred: Pred) -> float:
        """Nodes looked at: 1 by id, matches with an index on a tested attribute, else all of the type."""
        if self._pinned(pred):
            return 1.0
        out = 0.0
        for t in self.graph.node_types(pred):
            tests = pred.parts if isinstance(pred, And) else (pred,)
            found = [p for p in tests if isinstance(p, Cmp) and isinstance(p.left, Attr) and p.left.name in self.graph.nodes[t].indexed]
            out += self.nodes[t] * (self.selectivity(And(tuple(found)), t) if found else 1.0)
        return out

    def _hop(self, a: Pred, edge: Edge, b: Pred, matched: bool) -> float:
        from_types, to_types = self.graph.node_types(a), self.graph.node_types(b)
        weight = {t: self.nodes[t] * self.selectivity(a, t) for t in from_types}
        total, out = sum(weight.values()), 0.0
        pinned = a.id if isinstance(a, IdIs) else None
        for hop in self.graph.hops(edge.pred, edge.direction, from_types, to_types):
            edges, remote = self.hops.get(hop, (0.0, 0.0))
            mean = edges / max(1, self.nodes[hop[2]])
            mean = self.degrees.get((pinned, hop[0], hop[1]), mean) if pinned else mean
            share = weight[hop[2]] / total if total else 0.0
            edge_share = DEFAULT_SELECTIVITY if _tests_attributes(edge.pred) else 1.0
            visits = mean * edge_share * share
            out += visits * self.selectivity(b, hop[3]) if matched else visits * (self.remote_cost * remote + 1 - remote)
        return out

    def G(self, a: Pred, edge: Edge, b: Pred) -> float:
        return self._hop(a, edge, b, matched=False)

    def F(self, a: Pred, edge: Edge, b: Pred) -> float:
        return self._hop(a, edge, b, matched=True)

    def P(self, a: Pred, edge: Edge, b: Pred) -> float:
        hops = self.graph.hops(edge.pred, edge.direction, self.graph.node_types(a), self.graph.node_types(b))
        found = [self.hops.get(h, (0.0, 0.0)) for h in hops]
        total = sum(n for n, _ in found)
        return sum(n * r for n, r in found) / total if total else 0.0


def tested_attributes(pred: Pred) -> set[str]:
    """Attributes that a predicate compares with values."""
    match pred:
        case Cmp(_, Attr(name), Lit()):
            return {name}
        case And(parts) | Or(parts):
            return set().union(*map(tested_attributes, parts))
        case Not(part):
            return tested_attributes(part)
    return set()


def degrees_for(g: PropertyGraph, path: Path, known: dict[tuple[str, str, str], float]) -> dict[tuple[str, str, str], float]:
    """Edges of the ids that a path names, over the hops beside them, as one job; those known already are left out."""
    wanted = set()
    for k, pred in enumerate(path.nodes):
        if isinstance(pred, IdIs):
            for i, flip in ((k - 1, True), (k, False)):
                link = path.links[i] if 0 <= i < len(path.links) else None
                if isinstance(link, Edge):
                    edge, other = (link.flipped(), path.nodes[i]) if flip else (link, path.nodes[i + 1])
                    wanted |= {(pred.id, h[0], h[1]) for h in g.hops(edge.pred, edge.direction, g.node_types(pred), g.node_types(other))}
    parts = []
    for node, name, orient in sorted(wanted - set(known)):
        e, end = g.edges[name], "src" if orient == "out" else "dst"
        rows = e.back if end == "dst" and e.back is not None else e.df
        parts.append(rows.where(F.col(end) == node).agg(F.count(F.lit(1)).alias("n")).select(F.lit(node).alias("id"), F.lit(name).alias("etype"), F.lit(orient).alias("orient"), "n"))
    if not parts:
        return {}
    return {(r["id"], r["etype"], r["orient"]): float(r["n"]) for r in reduce(DataFrame.unionByName, parts).collect()}


def _tests_attributes(pred: Pred) -> bool:
    match pred:
        case Cmp():
            return True
        case And(parts) | Or(parts):
            return any(map(_tests_attributes, parts))
        case Not(part):
            return _tests_attributes(part)
    return False


def hop_rows(g: PropertyGraph, part: Column | None = None, sample: float | None = None) -> DataFrame:
    """(etype, orient, src_type, dst_type, edges, remote): one aggregation over the edges, remote from a partition rule of an id column."""
    out = None
    for name, e in sorted(g.edges.items()):
        rows = e.df.select("src", "dst") if sample is None else e.df.select("src", "dst").sample(sample, seed=1)
        far = F.lit(0.0) if part is None else F.avg((part("src") != part("dst")).cast("double"))
        scale = 1.0 if sample is None else 1 / sample
        one = rows.agg((F.count(F.lit(1)) * scale).alias("edges"), F.coalesce(far, F.lit(0.0)).alias("remote"))
        one = one.select(F.lit(name).alias("etype"), F.lit(e.src).alias("src_type"), F.lit(e.dst).alias("dst_type"), F.lit(e.directed).alias("directed"), "edges", "remote")
        out = one if out is None else out.unionByName(one)
    return out


def collect_stats(g: PropertyGraph, part=None, sample: float | None = None, histograms: tuple[tuple[str, str], ...] = ()) -> GraphStats:
    """Counts by type and hop, collected as a few rows. An undirected edge counts from both ends."""
    counted = None
    for n, t in sorted(g.nodes.items()):
        one = t.df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(n).alias("t"), "n")
        counted = one if counted is None else counted.unionByName(one)
    nodes = {r["t"]: r["n"] for r in counted.collect()}
    hops = {}
    for r in hop_rows(g, part, sample).collect():
        for orient, a, b in (("out", r["src_type"], r["dst_type"]), ("in", r["dst_type"], r["src_type"])):
            hops[r["etype"], orient, a, b] = (r["edges"], r["remote"])
    built = {(t, a): Histogram.build(g.nodes[t].df, a, "values" if dict(g.nodes[t].df.dtypes)[a] == "string" else "height") for t, a in histograms}
    return GraphStats(g, nodes, hops, built)


def degree_of(g: PropertyGraph, ids: list[str]) -> dict[tuple[str, str, str], float]:
    """Edges of the named nodes by edge type and orientation: the filter on the id reaches each edge table."""
    out: dict[tuple[str, str, str], float] = {}
    for name, e in g.edges.items():
        for orient, end in (("out", "src"), ("in", "dst")):
            for r in e.df.where(F.col(end).isin(ids)).groupBy(end).count().collect():
                out[r[0], name, orient] = float(r[1])
    return out


def edges_by_partition(g: PropertyGraph, rule) -> DataFrame:
    """(part, etype, edges): what each partition counts of its own before the counts are added up."""
    return g.all_edges().groupBy(rule("src").alias("part"), "etype").agg(F.count(F.lit(1)).alias("edges"))
