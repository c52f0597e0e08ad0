"""Queries as automata over the elements of a path: node, edge, node, …

Each test of a query is one position; a word of elements is accepted if its tests hold along a run of
positions. Positions whose tests overlap make the automaton nondeterministic, so a deterministic one
is built over truth vectors: which of the distinct tests hold for an element.
"""

from __future__ import annotations

import itertools
from collections.abc import Callable, Iterable
from dataclasses import dataclass

from pathlake.lang.ast import Chain, Choice, Expr, Path, Query, Repeat, Symbol, expression


Test = Symbol  # a node or an edge test of the query; equal tests share one truth value


@dataclass
class Automaton:
    """States are 0..n-1; steps[state] lists (test, next state)."""

    steps: list[list[tuple[Test, int]]]
    starts: frozenset[int]
    accepting: frozenset[int]

    @property
    def tests(self) -> list[Test]:
        return list(dict.fromkeys(t for own in self.steps for t, _ in own))

    def accepts(self, word: Iterable, holds: Callable[[Test, object], bool]) -> bool:
        now = set(self.starts)
        for element in word:
            now = {k for s in now for t, k in self.steps[s] if holds(t, element)}
        return bool(now & self.accepting)


def compile_query(q: Query | Path | Expr) -> Automaton:
    """The position automaton: a state for each test of the query and one to start from, so 2k for a plain path of k node tests.

    Which positions come first, last and after each other is found from the inside outwards; groups,
    alternatives and closures may be nested in any way.
    """
    tests: list[Test] = []
    after: list[set[int]] = [set()]

    def walk(e: Expr) -> tuple[bool, set[int], set[int]]:
        """(matches nothing at all too, first positions, last positions)"""
        match e:
            case Symbol():
                tests.append(e)
                after.append(set())
                return False, {len(tests)}, {len(tests)}
            case Chain(parts):
                empty, first, last = True, set(), set()
                for part in parts:
                    own_empty, own_first, own_last = walk(part)
                    for k in last:
                        after[k] |= own_first
                    first |= own_first if empty else set()
                    last = own_last | (last if own_empty else set())
                    empty = empty and own_empty
                return empty, first, last
            case Choice(parts):
                found = [walk(part) for part in parts]
                return any(f[0] for f in found), set().union(*(f[1] for f in found)), set().union(*(f[2] for f in found))
            case Repeat(part, least):
                empty, first, last = walk(part)
                for k in last:
                    after[k] |= first
                return empty or not least, first, last
        raise TypeError(e)

    empty, first, last = walk(expression(q) if isinstance(q, Query | Path) else q)
    after[0] = first
    return Automaton([[(tests[k - 1], k) for k in sorted(own)] for own in after], frozenset([0]), frozenset(last | ({0} if empty else set())))


def determinize(a: Automaton, cap: int = 64) -> tuple[dict[tuple[frozenset[int], frozenset[Test]], frozenset[int]], set[frozenset[int]]]:
    """(transitions by set of states and set of tests that hold, accepting sets). More than cap truth vectors at a state are an error."""
    table, accepting, todo, seen = {}, set(), [a.starts], set()
    while todo:
        now = todo.pop()
        if now in seen:
            continue
        seen.add(now)
        if now & a.accepting:
            accepting.add(now)
        tests = list(dict.fromkeys(t for s in now for t, _ in a.steps[s]))
        if 2 ** len(tests) > cap:
            raise ValueError(f"{2 ** len(tests)} truth vectors at one state; the limit is {cap}")
        for n in range(1, len(tests) + 1):
            for hold in map(frozenset, itertools.combinations(tests, n)):
                after = frozenset(k for s in now for t, k in a.steps[s] if t in hold)
                table[now, hold] = after
                todo.append(after)
    return table, accepting


def deterministic_accepts(a: Automaton, word: Iterable, holds: Callable[[Test, object], bool], cap: int = 64) -> bool:
    table, accepting = determinize(a, cap)
    now = a.starts
    for element in word:
        tests = {t for s in now for t, _ in a.steps[s]}
        hold = frozenset(t for t in tests if holds(t, element))
        now = table.get((now, hold), frozenset())
    return now in accepting
