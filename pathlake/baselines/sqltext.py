"""Plain SQL for path queries: chains of self-joins, and recursion for closures. Runs on Spark and on DuckDB."""

from __future__ import annotations

from pathlake.lang.ast import And, AnyType, Attr, Closure, Cmp, Edge, IdIs, Lit, Not, Or, Path, Pred, Query, TypeIs
from pathlake.lang.parser import parse
from pathlake.sources.graph import LINE_ORDER, types_of

# fixed values: prefix, key column, table and other columns of each node type
NODES = {
    "Region": ("R:", "r_regionkey", "region", ["r_name"]),
    "Nation": ("N:", "n_nationkey", "nation", ["n_name", "n_regionkey"]),
    "Customer": ("C:", "c_custkey", "customer", ["c_name", "c_nationkey", "c_acctbal", "c_mktsegment"]),
    "Supplier": ("S:", "s_suppkey", "supplier", ["s_name", "s_nationkey", "s_acctbal"]),
    "Part": ("P:", "p_partkey", "part", ["p_name", "p_brand", "p_type", "p_size", "p_retailprice"]),
    "Order": ("O:", "o_orderkey", "orders", ["o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"]),
    "Event": ("E:", "event_id", "events", []),
    "LineItem": ("L:", "l_orderkey", "lines", ["l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]),
}
LINES = f"select *, concat('L:', l_orderkey, ':', l_linenumber, ':', row_number() over (partition by l_orderkey, l_linenumber order by {', '.join(LINE_ORDER)})) as id from lineitem"
BOUGHT = "select distinct o_custkey as c, l_partkey as p, l_suppkey as s from lineitem join orders on l_orderkey = o_orderkey"
# source type, target type, directed, and a query of eid, src, dst and attributes
EDGES = {
    "InRegion": ("Nation", "Region", True, "select concat('InRegion:', n_nationkey) as eid, concat('N:', n_nationkey) as src, concat('R:', n_regionkey) as dst from nation", []),
    "LivesIn": ("Customer", "Nation", True, "select concat('LivesIn:', c_custkey) as eid, concat('C:', c_custkey) as src, concat('N:', c_nationkey) as dst from customer", []),
    "BasedIn": ("Supplier", "Nation", True, "select concat('BasedIn:', s_suppkey) as eid, concat('S:', s_suppkey) as src, concat('N:', s_nationkey) as dst from supplier", []),
    "Placed": ("Customer", "Order", True, "select concat('Placed:', o_orderkey) as eid, concat('C:', o_custkey) as src, concat('O:', o_orderkey) as dst, o_orderdate as ts from orders", ["ts"]),
    "Contains": ("Order", "LineItem", True, "select concat('Contains:', id) as eid, concat('O:', l_orderkey) as src, id as dst, l_quantity as quantity from lines", ["quantity"]),
    "OfPart": ("LineItem", "Part", True, "select concat('OfPart:', id) as eid, id as src, concat('P:', l_partkey) as dst from lines", []),
    "ShippedBy": ("LineItem", "Supplier", True, "select concat('ShippedBy:', id) as eid, id as src, concat('S:', l_suppkey) as dst, l_shipdate as ts from lines", ["ts"]),
    "Supplies": ("Supplier", "Part", True, "select concat('Supplies:', l_suppkey, ':', l_partkey) as eid, concat('S:', l_suppkey) as src, concat('P:', l_partkey) as dst, count(*) as weight from lineitem group by l_suppkey, l_partkey", ["weight"]),
    "Manages": ("Customer", "Customer", True, "select concat('Manages:', c_custkey) as eid, concat('C:', cast(floor((c_custkey - 1) / 4) as bigint)) as src, concat('C:', c_custkey) as dst from customer where c_custkey > 0", []),
    "Friend": ("Customer", "Customer", False, f"select distinct concat('Friend:', x.c, ':', y.c) as eid, concat('C:', x.c) as src, concat('C:', y.c) as dst from ({BOUGHT}) x join ({BOUGHT}) y on x.p = y.p and x.s = y.s and x.c < y.c", []),
    "Did": ("Customer", "Event", True, "select concat('Did:', event_id) as eid, concat('C:', user_id) as src, concat('E:', event_id) as dst, ts from events", ["ts"]),
}


def node_columns(name: str) -> dict[str, str]:
    _, key, _, more = NODES[name]
    if name == "Event":
        return {"key": key, "ts": "ts", "event_type": "event_type", "value": "value"}
    return {"key": key} | {c[2:]: c for c in more}


def node_sql(name: str) -> str:
    prefix, key, table, _ = NODES[name]
    own = "id" if name == "LineItem" else f"concat('{prefix}', {key}) as id"
    return f"select {own}, " + ", ".join(f"{c} as {a}" for a, c in node_columns(name).items()) + f" from {table}"


def node_types(pred: Pred) -> set[str]:
    return types_of(pred, {n: {*node_columns(n), "id"} for n in NODES}, {NODES[n][0]: n for n in NODES})


def edge_types(pred: Pred) -> set[str]:
    return types_of(pred, {n: {"eid", *e[4]} for n, e in EDGES.items()}, {f"{n}:": n for n in EDGES})


def literal(v) -> str:
    if isinstance(v, tuple):
        return "(" + ", ".join(map(literal, v)) + ")"
    if isinstance(v, str):
        return "'" + v.replace("'", "''") + "'"
    if hasattr(v, "isoformat"):
        return f"timestamp '{v.isoformat(' ') if hasattr(v, 'hour') else v.isoformat()}'"
    return repr(v)


def test_sql(pred: Pred, name: str, attrs: set[str], own_id: str) -> str:
    match pred:
        case AnyType():
            return "true"
        case TypeIs(wanted):
            return "true" if wanted == name else "false"
        case IdIs(wanted):
            return f"{own_id} = {literal(wanted)}"
        case Not(part):
            return f"(not {test_sql(part, name, attrs, own_id)})"
        case And(parts) | Or(parts):
            return "(" + (" or " if isinstance(pred, Or) else " and ").join(test_sql(p, name, attrs, own_id) for p in parts) + ")"
        case Cmp(op, left, right):
            used = {x.name for x in (left, right) if isinstance(x, Attr)}
            if not used <= attrs | {"id"}:
                return "cast(null as boolean)"
            text = any(isinstance(x, Lit) and isinstance(x.value, str) for x in (left, right))
            side = lambda x: literal(x.value) if isinstance(x, Lit) else ("key" if x.name == "id" and "key" in attrs and not text else x.name)
            if op == "isnull":
                return f"({side(left)} is null)"
            if op == "between":
                return f"({side(left)} between {literal(right.value[0])} and {literal(right.value[1])})"
            return f"({side(left)} {'<>' if op == '!=' else op} {side(right)})"
    raise TypeError(pred)


def nodes_from(pred: Pred) -> str:
    parts = [f"select id from ({node_sql(n)}) t where {test_sql(pred, n, {*node_columns(n)}, 'id')}" for n in sorted(node_types(pred))]
    return "(" + (" union all ".join(parts) or "select cast(null as varchar(10)) as id where false") + ")"


def adjacency_from(edge: Edge, from_types: set[str], to_types: set[str]) -> str:
    parts = []
    for n in sorted(edge_types(edge.pred)):
        src, dst, directed, body, more = EDGES[n]
        test = test_sql(edge.pred, n, {"eid", *more}, "eid")
        for a, b, s, d in (("src", "dst", src, dst), ("dst", "src", dst, src)):
            if (directed and edge.direction == ("in" if a == "src" else "out")) or s not in from_types or d not in to_types:
                continue
            loop = " and src <> dst" if a == "dst" and src == dst and (not directed or edge.direction == "any") else ""
            parts.append(f"select {a} as frm, eid, {b} as t from ({body}) e where {test}{loop}")
    return "(" + (" union all ".join(parts) or "select '' as frm, '' as eid, '' as t where false") + ")"


def flat_sql(q: str | Path, select: str | None = None) -> str:
    """A closure-free path as one chain of joins."""
    path = _single(q)
    froms = [f"{nodes_from(path.nodes[0])} n1"]
    for i, link in enumerate(path.links, 1):
        types = node_types(path.nodes[i - 1]), node_types(path.nodes[i])
        froms.append(f"join {adjacency_from(link, *types)} e{i} on e{i}.frm = n{i}.id join {nodes_from(path.nodes[i])} n{i + 1} on n{i + 1}.id = e{i}.t")
    columns = select or ", ".join(f"n{i}.id as n{i}" for i in range(1, path.k + 1))
    return f"with lines as ({LINES}) select {columns} from " + " ".join(froms)


def _single(q: str | Path) -> Path:
    if isinstance(q, Path):
        return q
    found: Query = parse(q)
    if len(found.paths) != 1:
        raise ValueError("one path is asked for")
    return found.paths[0]


def recursive_sql(q: str | Path, depth: int = 30, endpoints: bool = False) -> str:
    """A path with one closure of one pair by WITH RECURSIVE: no visit-once rule, so a depth bound for cycles;
    endpoints keeps each (start, node) once, which ends by itself."""
    path = _single(q)
    at = next(i for i, x in enumerate(path.links) if isinstance(x, Closure))
    block = path.links[at]
    (edge, pred), entry = block.body[0], path.nodes[at]
    before = [f"n{i}" for i in range(1, at + 2)]
    prefix = flat_sql(path.span(1, at + 1)).split(" select ", 1)
    prefix = flat_sql(path.span(1, at + 1))[len(f"with lines as ({LINES}) ") :]
    inner = adjacency_from(edge, node_types(entry) | node_types(pred), node_types(pred))
    count, bound = ("", "") if endpoints else (", hops + 1", f" where hops < {depth}")
    walk = f"select {', '.join(before)}, {before[-1]} as cur{'' if endpoints else ', 0 as hops'} from ({prefix}) p union {'' if endpoints else 'all '}select {', '.join('w.' + b for b in before)}, a.t as cur{count} from walk w join {inner} a on a.frm = w.cur join {nodes_from(pred)} n on n.id = a.t{bound}"
    rest, k = "", at + 2
    ends = node_types(path.nodes[at + 1])
    for i in range(at + 1, len(path.links)):
        left = "w.cur" if i == at + 1 else f"m{i + 1}.id"
        rest += f" join {adjacency_from(path.links[i], ends if i == at + 1 else node_types(path.nodes[i]), node_types(path.nodes[i + 1]))} f{i} on f{i}.frm = {left} join {nodes_from(path.nodes[i + 1])} m{i + 2} on m{i + 2}.id = f{i}.t"
        k = i + 2
    tail = "".join(f", m{i}.id as n{i}" for i in range(at + 3, k + 1))
    least = "" if endpoints or not block.least else " where hops >= 1"
    hops = "" if endpoints else f", w.hops as h{at + 2}"
    distinct = "distinct " if endpoints else ""
    columns = ", ".join("w." + b for b in before)
    return f"with recursive lines as ({LINES}), walk as ({walk}) select {distinct}{columns}, w.cur as n{at + 2}{tail}{hops} from walk w{rest}{least}"
