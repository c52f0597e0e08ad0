"""A fluent way to the same queries: node("Customer", id=14).out("Placed").node("Order")."""

from __future__ import annotations

from pathlake.lang.ast import ANY, IN, OUT, And, AnyType, Attr, Closure, Cmp, Edge, IdIs, Lit, Or, Path, Pred, Query, TypeIs

SUFFIX = {"gt": ">", "ge": ">=", "lt": "<", "le": "<=", "ne": "!=", "like": "like", "isin": "in"}


def test(type_name: str | None, **tests) -> Pred:
    """test("Order", totalprice__gt=10); type None is the wildcard."""
    base = AnyType() if type_name is None else TypeIs(type_name)
    parts = []
    for name, value in tests.items():
        attr, _, suffix = name.partition("__")
        parts.append(Cmp(SUFFIX.get(suffix, "="), Attr(attr), Lit(tuple(value) if suffix == "isin" else value)))
    return And((base, *parts)) if parts else base


class Builder:
    def __init__(self, nodes=(), links=()):
        self.nodes, self.links, self.edge = tuple(nodes), tuple(links), None

    def _edge(self, kind: str | Pred | None, direction: str) -> Builder:
        out = Builder(self.nodes, self.links)
        out.edge = Edge(kind if isinstance(kind, Pred) else test(kind), direction)
        return out

    def out(self, kind=None) -> Builder:
        return self._edge(kind, OUT)

    def inn(self, kind=None) -> Builder:
        return self._edge(kind, IN)

    def both(self, kind=None) -> Builder:
        return self._edge(kind, ANY)

    def node(self, kind: str | Pred | None = None, **tests) -> Builder:
        pred = kind if isinstance(kind, Pred) else test(kind, **tests)
        return Builder((*self.nodes, pred), (*self.links, self.edge) if self.edge else self.links)

    def by_id(self, node_id: str) -> Builder:
        return self.node(IdIs(node_id))

    def _close(self, block: Builder, least: int) -> Builder:
        """block: step().out(...).node(...) pairs, started by step()."""
        body = tuple(zip(block.links, block.nodes[1:], strict=True))
        last = body[-1][1]
        return Builder((*self.nodes, last if least else Or((self.nodes[-1], last))), (*self.links, Closure(body, least)))

    def star(self, block: Builder) -> Builder:
        return self._close(block, 0)

    def plus(self, block: Builder) -> Builder:
        return self._close(block, 1)

    def query(self) -> Query:
        return Query((Path(self.nodes, self.links),))


def node(kind: str | Pred | None = None, **tests) -> Builder:
    return Builder().node(kind, **tests)


def step() -> Builder:
    """The start of a closure's block: its entry, whatever that is."""
    return Builder((AnyType(),))
