"""The cost of a plan: the nodes it is expected to visit."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

from pathlake.lang.ast import Path
from pathlake.plans.stats import GraphStats


@dataclass(frozen=True)
class Leaf:
    """Walks from node start to node end (from 1): backwards when start > end. One node is a plain selection."""

    start: int
    end: int

    @property
    def low(self) -> int:
        return min(self.start, self.end)

    @property
    def high(self) -> int:
        return max(self.start, self.end)

    def __str__(self) -> str:
        return f"({self.start}->{self.end})"


@dataclass(frozen=True)
class Join:
    """Two plans that meet at a node."""

    at: int
    left: Plan
    right: Plan

    @property
    def low(self) -> int:
        return self.left.low

    @property
    def high(self) -> int:
        return self.right.high

    def __str__(self) -> str:
        return f"[{self.left} *{self.at} {self.right}]"


Plan = Leaf | Join


def leaves(plan: Plan) -> Iterator[Leaf]:
    if isinstance(plan, Leaf):
        yield plan
    else:
        yield from leaves(plan.left)
        yield from leaves(plan.right)


@dataclass
class CostInputs:
    """Per node S and T; per link i (between nodes i and i + 1) F and G walking right and left. Lists count from 0.

    join_model product prices a join by the product of both path counts, matching by the pairs that meet.
    """

    S: list[float]
    T: list[float]
    F_right: list[float]
    G_right: list[float]
    F_left: list[float]
    G_left: list[float]
    join_model: str = "product"
    atomic: frozenset[tuple[int, int]] = frozenset()  # spans (low, high) inside which no plan may start, end or join
    _walks: dict = field(default_factory=dict)

    @property
    def k(self) -> int:
        return len(self.S)

    def allowed(self, at: int) -> bool:
        return all(not low < at < high for low, high in self.atomic)

    def _from(self, p: int) -> dict[int, tuple[float, float]]:
        """For a walk that starts at p: end -> (visits, paths), all ends in O(k)."""
        if p not in self._walks:
            out = {p: (self.T[p - 1], self.S[p - 1])}
            cost, paths = out[p]
            for q in range(p + 1, self.k + 1):
                cost, paths = cost + paths * self.G_right[q - 2], paths * self.F_right[q - 2]
                out[q] = cost, paths
            cost, paths = out[p]
            for q in range(p - 1, 0, -1):
                cost, paths = cost + paths * self.G_left[q - 1], paths * self.F_left[q - 1]
                out[q] = cost, paths
            self._walks[p] = out
        return self._walks[p]

    def walk(self, p: int, q: int) -> float:
        return self._from(p)[q][0]

    def arrivals(self, p: int, q: int) -> float:
        return self._from(p)[q][1]

    def join(self, low: int, at: int, high: int) -> float:
        """Price of joining spans low..at and at..high; counts come from the outer nodes' types whichever way the halves walk."""
        if not low < at < high:
            return 0.0
        product = self.arrivals(low, at) * self.arrivals(high, at)
        return product if self.join_model == "product" else product / max(1.0, self.S[at - 1])

    def cost(self, plan: Plan) -> float:
        if isinstance(plan, Leaf):
            return self.walk(plan.start, plan.end)
        return self.cost(plan.left) + self.cost(plan.right) + self.join(plan.low, plan.at, plan.high)


def inputs_for(path: Path, st: GraphStats, join_model: str = "product") -> CostInputs:
    """Cost inputs of a path without closures."""
    ns, es = path.nodes, path.links
    hops = range(path.k - 1)
    return CostInputs(
        [st.S(n) for n in ns],
        [st.T(n) for n in ns],
        [st.F(ns[i], es[i], ns[i + 1]) for i in hops],
        [st.G(ns[i], es[i], ns[i + 1]) for i in hops],
        [st.F(ns[i + 1], es[i].flipped(), ns[i]) for i in hops],
        [st.G(ns[i + 1], es[i].flipped(), ns[i]) for i in hops],
        join_model,
    )
