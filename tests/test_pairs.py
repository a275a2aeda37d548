"""Operators whose condition pairs many mappings with many: what is summed or decoded is so before the pairs are made."""

import pytest
from pyspark.sql import functions as F

from howprov.functions import poly
from howprov.functions import semiring as S
from howprov.functions.formula import var
from howprov.operators.annotated import annotate
from howprov.operators.decode import how
from howprov.operators.evaluate import Graph, evaluate
from howprov.plans import algebra as A

T, v = A.Triple, A.v
LEFT, RIGHT, SAME = T(v("c"), "in", v("n")), T(v("s"), "at", v("m")), var("n").eq(var("m"))


@pytest.fixture(scope="module")
def graph(spark):
    rows = [("c1", "in", "x", "q1"), ("c2", "in", "x", "q2"), ("c2", "in", "x", "q3"), ("c3", "in", "y", "q4"), ("s1", "at", "x", "q5"), ("s2", "at", "x", "q6"), ("s1", "at", "x", "q7")]
    return Graph(spark, spark.createDataFrame(rows, "s string, p string, o string, g string"))


def pairs_come_last(df):
    """No grouping of joined rows in the plan; what it reads from kept tables was computed before."""
    below, kept = [], None
    for line in df._jdf.queryExecution().optimizedPlan().toString().splitlines():
        depth = next((i for i, x in enumerate(line) if x.isalpha()), 0)
        if kept is not None and depth > kept:
            continue
        kept = depth if "InMemoryRelation" in line else None
        below = [d for d in below if d < depth]
        if "Join" in line and below:
            return False
        if line[depth:].startswith(("Aggregate", "Distinct")):
            below.append(depth)
    return True


def rows(df):
    return sorted(tuple(r) for r in df.collect())


GONE = [("c1", "x", "(q1 - (q5 + q6 + q7))"), ("c2", "x", "((q2 + q3) - (q5 + q6 + q7))"), ("c3", "y", "(q4 - 0)")]


def test_plain_optional_is_one_join(spark, graph):
    df = evaluate(A.OptionalIf(LEFT, RIGHT, SAME), graph)
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join") == 1 and "Aggregate" not in plan
    got = [tuple(x or "" for x in r) for r in df.select("c", "n", "s", "m").collect()]
    assert sorted(got) == [("c1", "x", "s1", "x")] * 2 + [("c1", "x", "s2", "x")] + [("c2", "x", "s1", "x")] * 4 + [("c2", "x", "s2", "x")] * 2 + [("c3", "y", "", "")]
    assert [r["c"] for r in evaluate(A.DiffIf(LEFT, RIGHT, SAME), graph).collect()] == ["c3"]


def test_annotated_difference_sums_by_key(spark, graph):
    df = annotate(A.DiffIf(LEFT, RIGHT, SAME), graph, S.bag())
    assert pairs_come_last(df) and rows(df.select("c", "n", "k")) == [("c1", "x", 0), ("c2", "x", 0), ("c3", "y", 1)]


def test_annotated_optional_groups_no_pairs(spark, graph):
    df = annotate(A.OptionalIf(LEFT, RIGHT, SAME), graph, S.bag())
    got = sorted(tuple(x if x is not None else "" for x in r) for r in df.select("c", "n", "s", "m", "k").collect())
    assert pairs_come_last(df)
    assert got == [("c1", "x", "", "", 0), ("c1", "x", "s1", "x", 2), ("c1", "x", "s2", "x", 1), ("c2", "x", "", "", 0), ("c2", "x", "s1", "x", 4), ("c2", "x", "s2", "x", 2), ("c3", "y", "", "", 1)]


def test_tree_of_a_difference_is_decoded_by_sides(spark, graph):
    df = how(A.DiffIf(LEFT, RIGHT, SAME), graph)
    assert pairs_come_last(df) and rows(df.select("c", "n", "poly")) == GONE


def test_tree_of_an_optional_is_decoded_by_sides(spark, graph):
    df = how(A.OptionalIf(LEFT, RIGHT, SAME), graph)
    assert pairs_come_last(df)
    assert rows(df.where("s is null").select("c", "n", "poly")) == GONE
    met = [("c1", "s1", "(q5 + q7)*q1"), ("c1", "s2", "q1*q6"), ("c2", "s1", "(q2 + q3)*(q5 + q7)"), ("c2", "s2", "(q2 + q3)*q6")]
    assert rows(df.where("s is not null").select("c", "s", "poly")) == met


def test_a_pair_of_an_optional_sorts_no_array(spark, graph):
    """Each side's text is made before the join: sorting an array for each pair isn't compiled and took most of the time."""
    plan = how(A.OptionalIf(LEFT, RIGHT, SAME), graph)._jdf.queryExecution().optimizedPlan().toString().split("InMemoryRelation")[0]
    assert "Join Inner" in plan and "array_sort" not in plan and "lambda" not in plan


def test_texts_of_pairs_are_those_of_polynomials(spark):
    """Kinds of polynomials with each other: products and differences as texts equal the texts of products and differences."""
    a = poly.atom(F.lit("q2"))
    kinds = {"zero": poly.constant("0"), "one": poly.constant("1"), "a": a, "odd": poly.atom(F.lit("1")), "p": poly.times(a, poly.atom(F.lit("q9"))), "s": poly.plus(a, poly.atom(F.lit("q1"))), "m": poly.minus(a, poly.atom(F.lit("q1"))), "d": poly.delta(a)}
    row = spark.range(1).select(*[x.alias(n) for n, x in kinds.items()]).localCheckpoint()
    ready = row.select(*[poly.with_texts(F.col(n)).alias(n) for n in kinds]).localCheckpoint()
    ready = ready.crossJoin(ready.agg(*[poly.operand_agg(F.col(n)).alias(f"y_{n}") for n in kinds])).localCheckpoint()
    for n in ("zero", "p", "s"):
        x = F.col(n)
        want = row.select(*[poly.text(poly.times(x, F.col(m))) for m in kinds], *[poly.text(poly.minus(x, F.col(m))) for m in kinds]).first()
        got = ready.select(*[poly.product_text(x, F.col(m)) for m in kinds], *[poly.difference_text(x, F.col(f"y_{m}")) for m in kinds]).first()
        assert [*got] == [*want], n
