"""Queries as values: predicates, edge steps, closures, paths and alternatives."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from typing import Any

OUT, IN, ANY = "out", "in", "any"
FLIP = {OUT: IN, IN: OUT, ANY: ANY}


@dataclass(frozen=True)
class Attr:
    name: str


@dataclass(frozen=True)
class Lit:
    value: Any


@dataclass(frozen=True)
class Cmp:
    """op: = != < <= > >= like, in (right: Lit of a tuple), between (Lit of a pair), isnull (right unused)."""

    op: str
    left: Attr | Lit
    right: Attr | Lit


@dataclass(frozen=True)
class AnyType:
    pass


@dataclass(frozen=True)
class TypeIs:
    name: str


@dataclass(frozen=True)
class IdIs:
    id: str


@dataclass(frozen=True)
class Not:
    part: Pred


@dataclass(frozen=True)
class And:
    parts: tuple[Pred, ...]


@dataclass(frozen=True)
class Or:
    parts: tuple[Pred, ...]


Pred = AnyType | TypeIs | IdIs | Cmp | Not | And | Or


@dataclass(frozen=True)
class Edge:
    pred: Pred = field(default_factory=AnyType)
    direction: str = OUT

    def flipped(self) -> Edge:
        return replace(self, direction=FLIP[self.direction])


@dataclass(frozen=True)
class Closure:
    """Repetitions of (edge, node) pairs after an entry node: any number of times, or once at least."""

    body: tuple[tuple[Edge, Pred], ...]
    least: int = 0


@dataclass(frozen=True)
class Path:
    """k node tests and k - 1 links. The node after a closure is the closure's last node, or its entry for no repetition."""

    nodes: tuple[Pred, ...]
    links: tuple[Edge | Closure, ...] = ()

    @property
    def k(self) -> int:
        return len(self.nodes)

    @property
    def closed(self) -> bool:
        return any(isinstance(x, Closure) for x in self.links)

    def span(self, p: int, q: int) -> Path:
        """Nodes p..q (from 1), p <= q."""
        return Path(self.nodes[p - 1 : q], self.links[p - 1 : q - 1])


@dataclass(frozen=True)
class Query:
    """One path, or several whose answers are united."""

    paths: tuple[Path, ...]

    def __or__(self, other: Query) -> Query:
        return Query(self.paths + other.paths)


def reverse_path(path: Path) -> Path:
    """The same walks from the other end; only for paths without closures."""
    if path.closed:
        raise ValueError("closures are walked backwards by the engine, not rewritten")
    return Path(path.nodes[::-1], tuple(x.flipped() for x in path.links[::-1]))


def split_path(path: Path, at: int) -> tuple[Path, Path]:
    return path.span(1, at), path.span(at, path.k)


@dataclass(frozen=True)
class Symbol:
    """A node or an edge test in a regular expression over the elements of a path."""

    kind: str
    what: Pred | Edge


@dataclass(frozen=True)
class Chain:
    parts: tuple[Expr, ...]


@dataclass(frozen=True)
class Choice:
    parts: tuple[Expr, ...]


@dataclass(frozen=True)
class Repeat:
    part: Expr
    least: int = 0


Expr = Symbol | Chain | Choice | Repeat


def expression(q: Query | Path) -> Expr:
    """A query as a regular expression; groups and closures keep their place."""
    if isinstance(q, Query):
        return Choice(tuple(expression(p) for p in q.paths)) if len(q.paths) > 1 else expression(q.paths[0])
    parts: list[Expr] = [Symbol("node", q.nodes[0])]
    for link, node in zip(q.links, q.nodes[1:], strict=True):
        if isinstance(link, Closure):  # its nodes are in the body
            parts.append(Repeat(Chain(tuple(x for e, n in link.body for x in (Symbol("edge", e), Symbol("node", n)))), link.least))
        else:
            parts += [Symbol("edge", link), Symbol("node", node)]
    return Chain(tuple(parts))
