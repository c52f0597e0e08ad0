"""Automata of queries and the functions offered to SQL."""

import pytest

from pathlake.functions import sql
from pathlake.lang.ast import AnyType, TypeIs
from pathlake.lang.parser import parse
from pathlake.plans.automaton import compile_query, determinize, deterministic_accepts


def holds(test, element):
    what = test.what if test.kind == "node" else test.what.pred
    return isinstance(what, AnyType) or what == TypeIs(element)


def test_states_of_a_plain_path():
    a = compile_query(parse("(A)-[x]->(B)-[y]->(C)"))
    assert len(a.steps) == 6 and len(a.accepting) == 1
    assert a.accepts(["A", "x", "B", "y", "C"], holds) and not a.accepts(["A", "x", "B"], holds)


@pytest.mark.parametrize(("word", "star", "plus"), [("A", True, False), ("AxB", True, True), ("AxBxB", True, True), ("AxBxC", False, False)])
def test_closures(word, star, plus):
    assert compile_query(parse("(A){ -[x]->(B) }*")).accepts(word, holds) == star
    assert compile_query(parse("(A){ -[x]->(B) }+")).accepts(word, holds) == plus


@pytest.mark.parametrize("word", ["A", "AxByC", "AyC", "AxBxByC", "AxByB", "AxAyC", "CyC"])
def test_subset_construction_agrees(word):
    a = compile_query(parse("(any){ -[x]->(any) }*-[any]->(C)"))
    assert a.accepts(word, holds) == deterministic_accepts(a, word, holds)
    assert determinize(a)[1]


def test_too_many_truth_vectors_are_an_error():
    with pytest.raises(ValueError):
        determinize(compile_query(parse(" || ".join(f"(T{k})" for k in range(8)))), cap=64)


def test_sql_functions(spark):
    sql.register(spark)
    assert [tuple(r) for r in spark.sql("select * from expand_path('a>b')").collect()] == [(1, "a"), (2, "b")]
    assert spark.sql("select * from explain_query('(A)-[x]->(B)')").count() == 3
    df = spark.createDataFrame([(2.0, 1.0), (1.0, 4.0)], "e double, a double")
    assert df.selectExpr("mean_q_error(e, a)").first()[0] == df.agg(sql.mean_q_error_native("e", "a")).first()[0] == 3.0
