"""The text form of queries.

  (Customer: id = 14)-[Placed]->(Order)<-[Placed]-(any)     nodes, edges and directions; -[Friend]- is either way
  #'C:14'                                                   an element by id, inside ( )
  (Order: totalprice > 100, status = 'F')                   a comma joins tests of one type
  (Order & !(Order: status = 'F') | Part)                   ! & | and parentheses inside a node or an edge
  (Customer){ -[Manages]->(Customer) }*                     right closure; + for once at least
  { (Customer)-[Manages]-> }+ (Customer)                    left closure, at the start or after an edge
  (Customer){ -[Placed]->(Order) || -[LivesIn]->(Nation) }  alternatives inside a path; it is distributed over them
  q1 || q2                                                  answers of both
"""

from __future__ import annotations

import datetime
import re

from pathlake.lang.ast import ANY, IN, OUT, And, AnyType, Attr, Chain, Choice, Closure, Cmp, Edge, Expr, IdIs, Lit, Not, Or, Path, Pred, Query, Repeat, Symbol, TypeIs

MAX_ALTERNATIVES = 64
TOKEN = re.compile(r"\s*(?:(?P<id>#'[^']*')|(?P<string>'(?:[^']|'')*')|(?P<number>-?\d+(?:\.\d+)?)|(?P<word>[A-Za-z_]\w*)|(?P<sign>\|\||->|<-|!=|<=|>=|[-()\[\]{}<>=!&|:,*+]))")


class QueryError(ValueError):
    """A query that can't be read or that doesn't fit the graph; says where."""


class _Reader:
    def __init__(self, text: str):
        self.text, self.at, self.tokens = text, 0, []
        pos = 0
        while text[pos:].strip():
            m = TOKEN.match(text, pos)
            if not m:
                raise QueryError(f"unreadable at {pos}: {text[pos : pos + 20]!r}")
            self.tokens.append((m.lastgroup, m[m.lastgroup], m.start(m.lastgroup)))
            pos = m.end()

    def peek(self, ahead: int = 0) -> str | None:
        k = self.at + ahead
        return self.tokens[k][1] if k < len(self.tokens) else None

    def kind(self) -> str | None:
        return self.tokens[self.at][0] if self.at < len(self.tokens) else None

    def take(self, *wanted: str) -> str:
        got = self.peek()
        if got is None or wanted and got not in wanted:
            where = self.tokens[self.at][2] if self.at < len(self.tokens) else len(self.text)
            raise QueryError(f"at {where}: {' or '.join(wanted) or 'something'} expected, found {got!r}")
        self.at += 1
        return got

    def accept(self, *wanted: str) -> str | None:
        return self.take(*wanted) if self.peek() in wanted else None

    # predicates
    def either(self) -> Pred:
        parts = [self.both()]
        while self.accept("|"):
            parts.append(self.both())
        return parts[0] if len(parts) == 1 else Or(tuple(parts))

    def both(self) -> Pred:
        parts = [self.single()]
        while self.accept("&"):
            parts.append(self.single())
        return parts[0] if len(parts) == 1 else And(tuple(parts))

    def single(self) -> Pred:
        if self.accept("!"):
            return Not(self.single())
        if self.accept("("):
            inner = self.either()
            self.take(")")
            return inner
        if self.kind() == "id":
            return IdIs(self.take()[2:-1])
        if self.kind() == "word" and self.peek(1) in (")", "]", "&", "|", ":", None):
            name = self.take()
            base: Pred = AnyType() if name == "any" else TypeIs(name)
            if not self.accept(":"):
                return base
            tests = [self.test()]
            while self.accept(","):
                tests.append(self.test())
            return And(tuple(tests)) if isinstance(base, AnyType) else And((base, *tests))
        return self.test()

    def operand(self) -> Attr | Lit:
        kind = self.kind()
        if kind == "number":
            raw = self.take()
            return Lit(float(raw) if "." in raw else int(raw))
        if kind == "string":
            return Lit(self.take()[1:-1].replace("''", "'"))
        name = self.take()
        if name in ("date", "timestamp") and self.kind() == "string":
            raw = self.take()[1:-1]
            return Lit(datetime.date.fromisoformat(raw) if name == "date" else datetime.datetime.fromisoformat(raw))
        if kind != "word":
            raise QueryError(f"attribute or value expected, found {name!r}")
        return Attr(name)

    def test(self) -> Cmp:
        left = self.operand()
        op = self.take("=", "!=", "<", "<=", ">", ">=", "in", "like", "between", "is")
        if op == "in":
            self.take("(")
            values = [self.operand().value]
            while self.accept(","):
                values.append(self.operand().value)
            self.take(")")
            return Cmp("in", left, Lit(tuple(values)))
        if op == "between":
            low = self.operand()
            self.take("and")
            return Cmp("between", left, Lit((low.value, self.operand().value)))
        if op == "is":
            self.take("null")
            return Cmp("isnull", left, Lit(None))
        return Cmp(op, left, self.operand())

    # structure
    def node(self) -> Pred:
        self.take("(")
        inner = self.either()
        self.take(")")
        return inner

    def edge(self) -> Edge:
        back = self.take("-", "<-") == "<-"
        self.take("[")
        inner = self.either()
        self.take("]")
        ahead = self.take("-", "->") == "->"
        if back and ahead:
            raise QueryError("an edge can't point both ways; write -[...]- for either")
        return Edge(inner, IN if back else OUT if ahead else ANY)

    def left_block(self) -> tuple[list[tuple[Pred, Edge]], int]:
        """What stands between { and }* or }+ of a left closure: (node, edge) pairs, and the least rounds."""
        pairs = []
        while self.peek() != "}":
            node = self.node()
            pairs.append((node, self.edge()))
        self.take("}")
        return pairs, 1 if self.take("*", "+") == "+" else 0

    def group(self) -> list[list[tuple[Edge, Pred]]]:
        """The alternatives between { and }: chains of (edge, node) pairs."""
        options = []
        while True:
            body = []
            while self.peek() not in ("}", "||", None):
                edge = self.edge()
                body.append((edge, self.node()))
            options.append(body)
            if not self.accept("||"):
                self.take("}")
                return options

    @staticmethod
    def rounds(pairs: list[tuple[Pred, Edge]], node: Pred) -> tuple[list[Pred], list[Edge | Closure]]:
        """{ X e }+ Y as X { e X }* e Y: nodes and the links between them, the block's own nodes before the edge that leads out."""
        first = pairs[0][0]
        inner = [(pairs[k][1], pairs[k + 1][0]) for k in range(len(pairs) - 1)]
        again = Closure(tuple([*inner, (pairs[-1][1], first)]), 0)
        return [first, first, *(n for _, n in inner), node], [again, *(e for e, _ in inner), pairs[-1][1]]

    def path(self) -> list[Path]:
        """One path, or several: a left closure stands for Y, or X { e X }* e Y, and a group for each of its alternatives."""
        found: list[tuple[list[Pred], list[Edge | Closure]]] = []
        if self.accept("{"):
            pairs, least = self.left_block()
            node = self.node()
            found = [self.rounds(pairs, node)] if least else [([node], []), self.rounds(pairs, node)]
        else:
            found = [([self.node()], [])]
        while self.peek() in ("-", "<-", "{"):
            if self.accept("{"):
                options = self.group()
                sign = self.accept("*", "+")
                if sign and len(options) > 1:
                    raise QueryError("alternatives inside a closure give no fixed positions; ask for their endpoints with reach()")
                if sign:
                    body, least = options[0], 1 if sign == "+" else 0
                    found = [([*n, body[-1][1] if least else Or((n[-1], body[-1][1]))], [*e, Closure(tuple(body), least)]) for n, e in found]
                else:
                    found = [([*n, *(x for _, x in body)], [*e, *(x for x, _ in body)]) for n, e in found for body in options]
                if len(found) > MAX_ALTERNATIVES:
                    raise QueryError(f"more than {MAX_ALTERNATIVES} alternatives")
                continue
            edge = self.edge()
            if self.accept("{"):
                pairs, least = self.left_block()
                node = self.node()
                more, links = self.rounds(pairs, node)
                plain = [] if least else [([*n, node], [*e, edge]) for n, e in found]
                found = plain + [([*n, *more], [*e, edge, *links]) for n, e in found]
            else:
                node = self.node()
                found = [([*n, node], [*e, edge]) for n, e in found]
        return [Path(tuple(n), tuple(e)) for n, e in found]


def parse_regular(text: str) -> Expr:
    """The same text form with groups anywhere: alternatives and closures inside closures, for reach()."""
    reader = _Reader(text)

    def chain(first: bool) -> Expr:
        parts: list[Expr] = [Symbol("node", reader.node())] if first else []
        while reader.peek() in ("-", "<-", "{"):
            if reader.accept("{"):
                options = [chain(False)]
                while reader.accept("||"):
                    options.append(chain(False))
                reader.take("}")
                own = options[0] if len(options) == 1 else Choice(tuple(options))
                sign = reader.accept("*", "+")
                parts.append(Repeat(own, int(sign == "+")) if sign else own)
            else:
                parts.append(Symbol("edge", reader.edge()))
                parts.append(Symbol("node", reader.node()))
        return Chain(tuple(parts))

    options = [chain(True)]
    while reader.accept("||"):
        options.append(chain(True))
    if reader.peek() is not None:
        raise QueryError(f"at {reader.tokens[reader.at][2]}: nothing more expected, found {reader.peek()!r}")
    return options[0] if len(options) == 1 else Choice(tuple(options))


def parse(text: str) -> Query:
    reader = _Reader(text)
    paths = reader.path()
    while reader.accept("||"):
        paths += reader.path()
    if reader.peek() is not None:
        raise QueryError(f"at {reader.tokens[reader.at][2]}: nothing more expected, found {reader.peek()!r}")
    return Query(tuple(paths))
