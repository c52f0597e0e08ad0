"""Optimizers: which node to start from, which way to walk, where to split and join."""

from __future__ import annotations

import itertools
from dataclasses import dataclass

from pathlake.lang.ast import Closure, Path
from pathlake.plans.cost import CostInputs, Join, Leaf, Plan, inputs_for, leaves
from pathlake.plans.stats import GraphStats


def simple_plan(k: int, pointer: int) -> Plan:
    """The plan of a split pointer: k walks forward, 1 backward, i joins a forward and a backward half at i."""
    if pointer == k:
        return Leaf(1, k)
    if pointer == 1:
        return Leaf(k, 1)
    return Join(pointer, Leaf(1, pointer), Leaf(k, pointer))


def enumerate_simple(k: int) -> list[Plan]:
    return [simple_plan(k, i) for i in ([k, 1] if k > 1 else [1])] + [simple_plan(k, i) for i in range(2, k)]


def optimize_naive(x: CostInputs) -> tuple[Plan, float]:
    """Every simple plan priced on its own. Ties go to backward, then to the first split."""
    end_to_end = [Leaf(x.k, 1), Leaf(1, x.k)]
    best = min(end_to_end, key=x.cost)
    for i in range(2, x.k):
        plan = simple_plan(x.k, i)
        if x.allowed(i) and x.cost(plan) < x.cost(best):
            best = plan
    return best, x.cost(best)


@dataclass
class LinearResult:
    pointer: int
    cost: float
    paths_right: list[float]
    cost_right: list[float]
    paths_left: list[float]
    cost_left: list[float]


def optimize_linear(x: CostInputs) -> LinearResult:
    """The same choice in one pass: running path counts and costs from both ends price every split in O(1)."""
    k = x.k
    right, left = [x._from(1)[i] for i in range(1, k + 1)], [x._from(k)[i] for i in range(1, k + 1)]
    pointer, best = (k, right[-1][0]) if right[-1][0] < left[0][0] else (1, left[0][0])
    for i in range(2, k):
        total = right[i - 1][0] + left[i - 1][0] + right[i - 1][1] * left[i - 1][1] / (1.0 if x.join_model == "product" else max(1.0, x.S[i - 1]))
        if x.allowed(i) and total < best:
            pointer, best = i, total
    return LinearResult(pointer, best, [p for _, p in right], [c for c, _ in right], [p for _, p in left], [c for c, _ in left])


def _walks(x: CostInputs, low: int, high: int) -> tuple[float, Plan]:
    forward, backward = x.walk(low, high), x.walk(high, low)
    return (forward, Leaf(low, high)) if forward <= backward else (backward, Leaf(high, low))


def optimize_one_split(x: CostInputs) -> tuple[Plan, float]:
    """At most one join; each half walks its better way."""
    best, plan = _walks(x, 1, x.k)
    for i in range(2, x.k):
        if x.allowed(i):
            (a, left), (b, right) = _walks(x, 1, i), _walks(x, i, x.k)
            total = a + b + x.join(1, i, x.k)
            if total < best:
                best, plan = total, Join(i, left, right)
    return plan, best


def optimize_dp(x: CostInputs) -> tuple[Plan, float]:
    """The best tree of walks and joins over all spans, short spans first."""
    table: dict[tuple[int, int], tuple[float, Plan]] = {(i, i): (x.T[i - 1], Leaf(i, i)) for i in range(1, x.k + 1)}
    for size in range(1, x.k):
        for low in range(1, x.k - size + 1):
            high = low + size
            best, plan = _walks(x, low, high)
            for i in range(low + 1, high):
                if x.allowed(i):
                    total = table[low, i][0] + table[i, high][0] + x.join(low, i, high)
                    if total < best:
                        best, plan = total, Join(i, table[low, i][1], table[i, high][1])
            table[low, high] = best, plan
    best, plan = table[1, x.k]
    return plan, best


def optimize_bruteforce(x: CostInputs, low: int = 1, high: int | None = None) -> float:
    """The least cost by plain recursion over every tree; for tests."""
    high = x.k if high is None else high
    options = [x.walk(low, high), x.walk(high, low)]
    for i in range(low + 1, high):
        if x.allowed(i):
            options.append(optimize_bruteforce(x, low, i) + optimize_bruteforce(x, i, high) + x.join(low, i, high))
    return min(options)


MAX_UNROLLED = 256
STRATEGIES = ("dp", "linear", "naive", "one_split", "forward", "reverse")


def plan_path(path: Path, st: GraphStats | None, strategy: str = "dp", join_model: str = "product") -> tuple[Plan, float]:
    """The plan of a path without closures and its estimated visits (nan without statistics)."""
    if strategy == "forward" and st is None:
        return Leaf(1, path.k), float("nan")
    return best_of(inputs_for(path, st, join_model), strategy)


def best_of(x: CostInputs, strategy: str) -> tuple[Plan, float]:
    """The plan that a strategy picks, with its cost."""
    if x.k == 1 or strategy == "forward":
        return Leaf(1, x.k), x.walk(1, x.k)
    if strategy == "reverse":
        return Leaf(x.k, 1), x.walk(x.k, 1)
    if strategy == "linear":
        found = optimize_linear(x)
        return simple_plan(x.k, found.pointer), found.cost
    return {"dp": optimize_dp, "naive": optimize_naive, "one_split": optimize_one_split}[strategy](x)


def unroll(path: Path, rounds: dict[int, int]) -> tuple[Path, list[int], frozenset[tuple[int, int]]]:
    """The closure-free path with each closure link i repeated rounds[i] times.

    Also where each original node stands in it, and the spans of the repeated blocks: no plan may split
    inside one, nor at its last node, which is gone when nothing is repeated.
    """
    nodes, links, places, atomic = [path.nodes[0]], [], [1], []
    for i, link in enumerate(path.links):
        if isinstance(link, Closure):
            begin = len(nodes)
            for _ in range(rounds[i]):
                for edge, pred in link.body:
                    links.append(edge)
                    nodes.append(pred)
            if len(nodes) > begin:
                atomic.append((begin, len(nodes) + (i + 1 < len(path.links))))
            places.append(len(nodes))
        else:
            links.append(link)
            nodes.append(path.nodes[i + 1])
            places.append(len(nodes))
    return Path(tuple(nodes), tuple(links)), places, frozenset(atomic)


@dataclass
class ClosureChoice:
    plan: Plan
    total: float
    per_round: list[float]
    same: bool


def _fold(plan: Plan, places: list[int]) -> Plan | None:
    """A plan of the unrolled path in terms of the original nodes; None if it can't be."""
    index = {}
    for k, at in enumerate(places, 1):
        index.setdefault(at, k)
        if at == places[-1]:
            index[at] = k
    if isinstance(plan, Leaf):
        return Leaf(index[plan.start], index[plan.end]) if plan.start in index and plan.end in index else None
    a, b = _fold(plan.left, places), _fold(plan.right, places)
    return Join(index[plan.at], a, b) if a and b and plan.at in index else None


def _unfold(plan: Plan, places: list[int]) -> Plan:
    if isinstance(plan, Leaf):
        return Leaf(places[plan.start - 1], places[plan.end - 1])
    return Join(places[plan.at - 1], _unfold(plan.left, places), _unfold(plan.right, places))


def same_sequence(a: Plan | None, b: Plan | None) -> bool:
    return a is not None and a == b


def total_cost(path: Path, plan: Plan, st: GraphStats, levels: int = 4, join_model: str = "product") -> float:
    """Visits of one plan summed over the unrolled queries; what it walks before the block is done once only."""
    closures = [i for i, x in enumerate(path.links) if isinstance(x, Closure)]
    total = 0.0
    for r in range(levels):
        own, places, _ = unroll(path, dict.fromkeys(closures, r))
        total += inputs_for(own, st, join_model).cost(_unfold(plan, places))
    shared = 0.0
    for leaf in leaves(plan):
        inside = [i for i in closures if leaf.low <= i + 1 < leaf.high]
        if inside:
            before = Path(path.nodes[leaf.low - 1 : inside[0] + 1], path.links[leaf.low - 1 : inside[0]]) if leaf.start < leaf.end else Path(path.nodes[inside[-1] + 1 : leaf.high], path.links[inside[-1] + 1 : leaf.high - 1])
            x = inputs_for(before, st, join_model)
            shared += x.walk(1, x.k) if leaf.start < leaf.end else x.walk(x.k, 1)
        else:
            x = inputs_for(path.span(leaf.low, leaf.high), st, join_model)
            shared += x.walk(1, x.k) if leaf.start <= leaf.end else x.walk(x.k, 1)
    return total - (levels - 1) * shared


def optimize_closure(path: Path, st: GraphStats, levels: int = 4, join_model: str = "product", strategy: str = "dp", total_levels: int | None = None) -> ClosureChoice:
    """Unrolls the closures 0..levels-1 times, plans each with the block kept whole, and takes the sequence all agree on,
    or the one of least total cost over total_levels unrollings (levels if not given).

    Several closures are unrolled independently while that makes at most MAX_UNROLLED queries, else all
    by the same number of rounds. strategy names the optimizer of the unrolled queries.
    """
    closures, total_levels = [i for i, x in enumerate(path.links) if isinstance(x, Closure)], total_levels or levels
    n = len(closures)
    combos = list(itertools.product(range(levels), repeat=n)) if levels**n <= MAX_UNROLLED else [(r,) * n for r in range(levels)]
    plans: list[Plan] = []
    for combo in combos:
        own, places, atomic = unroll(path, dict(zip(closures, combo, strict=True)))
        x = inputs_for(own, st, join_model)
        x.atomic = atomic
        if own.k == 1:  # nothing is left to walk: any order will do
            continue
        plans.append(_fold(best_of(x, strategy)[0], places))
    same = bool(plans) and all(same_sequence(plans[0], p) for p in plans)
    options = list(dict.fromkeys([*(p for p in plans if p), Leaf(1, path.k), Leaf(path.k, 1)]))
    price = lambda p: total_cost(path, p, st, total_levels, join_model)
    best = (price(plans[0]), 0, plans[0]) if same else min((price(p), n, p) for n, p in enumerate(options))
    per_round = []
    for r in range(levels):
        own, places, _ = unroll(path, dict.fromkeys(closures, r))
        per_round.append(inputs_for(own, st, join_model).cost(_unfold(best[2], places)))
    return ClosureChoice(best[2], best[0], per_round, same)
