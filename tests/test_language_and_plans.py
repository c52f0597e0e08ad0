"""Parser, automata-free rewriting, cost model and optimizers on fixed numbers."""

import random

import pytest

from pathlake.lang.ast import ANY, And, AnyType, Attr, Closure, Cmp, Edge, IdIs, Lit, Not, Or, TypeIs, reverse_path, split_path
from pathlake.lang.builder import node, step
from pathlake.lang.parser import QueryError, parse
from pathlake.plans import optimize as opt
from pathlake.plans.cost import CostInputs, Join, Leaf
from pathlake.queries import WORKED


def one(text):
    (path,) = parse(text).paths
    return path


def test_parser_covers_each_construct():
    assert one("(#'C:14')").nodes == (IdIs("C:14"),)
    assert one("(any)").nodes == (AnyType(),)
    assert one("(Order: totalprice > 1.5, status = 'F')").nodes[0] == And((TypeIs("Order"), Cmp(">", Attr("totalprice"), Lit(1.5)), Cmp("=", Attr("status"), Lit("F"))))
    assert one("(A & !(B | C))").nodes[0] == And((TypeIs("A"), Not(Or((TypeIs("B"), TypeIs("C"))))))
    assert one("(A: x < y)").nodes[0] == And((TypeIs("A"), Cmp("<", Attr("x"), Attr("y"))))
    assert one("(A: x in (1, 2), y between 1 and 3, z like 'a%', w is null)").nodes[0].parts[1].right == Lit((1, 2))
    assert [e.direction for e in one("(A)-[x]->(B)<-[y]-(C)-[z]-(D)").links] == ["out", "in", ANY]
    star = one("(A){ -[x]->(B)<-[y]-(C) }*-[z]->(D)")
    assert star.links[0] == Closure(((Edge(TypeIs("x")), TypeIs("B")), (Edge(TypeIs("y"), "in"), TypeIs("C"))), 0) and star.k == 3
    assert one("(A){ -[x]->(B) }+").links[0].least == 1
    assert len(parse("(A) || (B)").paths) == 2
    left = parse("{ (A)-[x]-> }* (B)").paths
    assert [p.k for p in left] == [1, 3] and len(parse("{ (A)-[x]-> }+ (B)").paths) == 1


@pytest.mark.parametrize("text", ["(A", "(A)-[x]", "(A)<-[x]->(B)", "(A) extra", "(A: x ~ 1)", "(A: 1 )"])
def test_parser_says_where_it_fails(text):
    with pytest.raises(QueryError):
        parse(text)


def test_builder_gives_the_same_query():
    assert node("C", id=14).out("P").node("O").inn("P").node().query() == parse("(C: id = 14)-[P]->(O)<-[P]-(any)")
    assert node("C").star(step().out("M").node("C")).both("F").by_id("C:1").query() == parse("(C){ -[M]->(C) }*-[F]-(#'C:1')")


def test_reverse_and_split():
    p = one("(A)-[x]->(B)<-[y]-(C)")
    assert reverse_path(reverse_path(p)) == p and reverse_path(p).links[0].direction == "out"
    a, b = split_path(p, 2)
    assert a.nodes[-1] == b.nodes[0] == TypeIs("B")


def test_worked_costs():
    x = WORKED["two ids"]
    assert [x.cost(p) for p in opt.enumerate_simple(3)] == [151, 103, 154]
    assert opt.optimize_linear(x).pointer == 1 and opt.optimize_dp(x)[1] == 103
    assert opt.optimize_linear(WORKED["one id"]).cost == 211
    y = WORKED["four nodes"]
    assert [y.cost(p) for p in opt.enumerate_simple(4)] == [22701, 10211, 10262, 1712]
    assert opt.optimize_dp(y) == (Join(3, Leaf(1, 3), Leaf(4, 3)), 1712) and opt.optimize_linear(y).pointer == 3


def random_inputs(k, rng):
    draw = lambda n: [round(10 ** rng.uniform(-1, 3), 2) for _ in range(n)]
    s = draw(k)
    return CostInputs(s, [v * rng.choice([1, 10]) for v in s], draw(k - 1), draw(k - 1), draw(k - 1), draw(k - 1), rng.choice(["product", "matching"]))


@pytest.mark.parametrize("seed", range(40))
def test_optimizers_agree_on_random_statistics(seed):
    rng = random.Random(seed)
    x = random_inputs(rng.randint(2, 7), rng)
    naive, linear, (plan, dp) = opt.optimize_naive(x), opt.optimize_linear(x), opt.optimize_dp(x)
    assert linear.cost == pytest.approx(naive[1]) and x.cost(opt.simple_plan(x.k, linear.pointer)) == pytest.approx(linear.cost)
    assert dp == pytest.approx(opt.optimize_bruteforce(x)) and x.cost(plan) == pytest.approx(dp)
    one_split = opt.optimize_one_split(x)[1]
    assert dp <= one_split * (1 + 1e-9) <= min(x.walk(1, x.k), x.walk(x.k, 1)) * (1 + 1e-8) and dp <= linear.cost * (1 + 1e-9)


def test_unroll_keeps_blocks_whole():
    p = one("(A)-[x]->(B){ -[y]->(C)-[z]->(B) }*-[w]->(D)")
    for r in range(3):
        own, places, atomic = opt.unroll(p, {1: r})
        assert own.k == 3 + 2 * r and places == [1, 2, 2 + 2 * r, 3 + 2 * r] and len(atomic) == (r > 0)
