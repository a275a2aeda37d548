import random

import pytest
from brute import brute
from pyspark.sql import functions as F

from howprov.functions import poly
from howprov.functions import semiring as S
from howprov.functions.formula import bound, var
from howprov.operators.annotated import annotate
from howprov.operators.decode import decode_tree, how, provenance_table, validate
from howprov.operators.evaluate import Graph, evaluate
from howprov.plans import algebra as A
from howprov.plans.rewrite import rewrite_tree

T, v = A.Triple, A.v
VARS = [v("x"), v("y"), v("z")]


def random_query(rnd, depth):
    if depth == 0 or rnd.random() < 0.15:
        return T(rnd.choice([*VARS, "a"]), rnd.choice(["p", "q"]), rnd.choice([*VARS, "b"]))
    kind = rnd.choice(["and", "union", "diff", "minus", "optional", "select", "filter", "diffif", "optionalif"])
    one = random_query(rnd, depth - 1)
    if kind == "select":
        scope = sorted(A.in_scope(one))
        return A.Select(tuple(scope[: max(1, len(scope) - 1)]), one) if scope else one
    cond = rnd.choice([var("x").eq(var("y")), var("x").ne("a"), bound("z") | var("y").eq("b"), ~bound("z")])
    if kind == "filter":
        return A.Filter(one, cond)
    two = random_query(rnd, depth - 1)
    make = {"and": A.And, "union": A.Union, "diff": A.Diff, "minus": A.Minus, "optional": A.Optional, "diffif": lambda a, b: A.DiffIf(a, b, cond), "optionalif": lambda a, b: A.OptionalIf(a, b, cond)}
    return make[kind](one, two)


def as_dict(rows, names, column):
    return {frozenset((n, r[n]) for n in names if r[n] is not None): r[column] for r in rows}


@pytest.mark.parametrize("seed", range(14))
def test_random_queries_against_brute_force(spark, seed):
    """The algebra, and rewriting with decoding, equal brute force in the bags; support kept."""
    rnd = random.Random(seed)
    q = random_query(rnd, 2 if seed < 10 else 3)
    rows = [(rnd.choice("ab"), rnd.choice("pq"), rnd.choice("ab"), f"u{i}") for i in range(5)]
    value = {g: rnd.choice([0, 1, 2, 3]) for *_, g in rows}
    expected = brute(q, [(s, p, o, value[g]) for s, p, o, g in rows], S.PYTHON["bag"])
    graph = Graph(spark, spark.createDataFrame(rows, "s string, p string, o string, g string"))
    names = sorted(A.in_scope(q))
    table = spark.createDataFrame(list(value.items()), "src string, k long")
    assert as_dict(annotate(q, graph, S.bag(), table).collect(), names, "k") == expected
    pt = provenance_table(rewrite_tree(q), graph)
    got = decode_tree(pt).collect()
    assert as_dict([r.asDict() | {"poly": poly.evaluate(poly.parse(r["poly"]), value.get, S.PYTHON["bag"])} for r in got], names, "poly") == expected
    assert validate(pt).count() == 0


@pytest.mark.parametrize("seed", range(6))
def test_plain_evaluation_is_the_bag_algebra_without_zeros(spark, seed):
    rnd = random.Random(100 + seed)
    q = random_query(rnd, 2)
    rows = sorted({(rnd.choice("ab"), rnd.choice("pq"), rnd.choice("ab")) for _ in range(5)})
    expected = {m: n for m, n in brute(q, [(*r, 1) for r in rows], S.PYTHON["bag"]).items() if n}
    graph = Graph(spark, spark.createDataFrame(rows, "s string, p string, o string"))
    names = sorted(A.in_scope(q))
    df = evaluate(q, graph)
    counted = df.groupBy(*names).agg(F.count(F.lit(1)).alias("n")) if names else df.agg(F.count(F.lit(1)).alias("n")).where("n > 0")
    assert as_dict(counted.collect(), names, "n") == expected


def test_axioms():
    for name, values in {"boolean": [False, True], "bag": [0, 1, 2, 3], "cost": [float("inf"), 0.0, 1.0, 2.5], "trust": [0.0, 0.5, 1.0], "confidence": [0.0, 0.5, 1.0]}.items():
        assert not S.broken_axioms(S.PYTHON[name], values)
    assert S.broken_axioms(S.PYTHON["bag"], [0, 1, 2], minus=lambda x, y: max(0, x - y))


def test_scopes():
    opt = A.Optional(T(v("x"), "p", v("y")), T(v("x"), "q", v("z")))
    assert A.in_scope(opt) == {"x", "y", "z"} and A.strongly_bound(opt) == {"x", "y"}
    assert A.strongly_bound(A.Filter(opt, bound("z"))) == {"x", "y", "z"}
    assert A.strongly_bound(A.Union(T(v("x"), "p", "a"), T(v("y"), "p", "a"))) == frozenset()
    assert A.problematic(opt, T(v("z"), "p", "b")) == {"z"}
    assert not A.is_monotone(opt) and A.is_monotone(A.And(T(v("x"), "p", "a"), A.Empty()))


def test_values_of_semirings_specialise_the_polynomials(spark):
    """how, then values, equals values from the start: Booleans, bags, cost, trust and confidence."""
    rnd = random.Random(7)
    rows = [(rnd.choice("abc"), rnd.choice("pq"), rnd.choice("abc"), f"u{i}") for i in range(14)]
    graph = Graph(spark, spark.createDataFrame(rows, "s string, p string, o string, g string"))
    q = A.Select(("x",), A.Optional(A.And(T(v("x"), "p", v("y")), T(v("y"), "q", v("z"))), T(v("z"), "p", v("w"))))
    texts = {r["x"]: poly.parse(r["poly"]) for r in how(q, graph).collect()}
    for name, pool, kind in (("boolean", [True, False], "boolean"), ("bag", [0, 1, 2], "long"), ("cost", [0.0, 1.0, 3.0, float("inf")], "double"), ("trust", [0.0, 0.5, 1.0], "double"), ("confidence", [0.0, 0.5, 1.0], "double")):
        value = {g: rnd.choice(pool) for *_, g in rows}
        direct = annotate(q, graph, S.ALL[name](), spark.createDataFrame(list(value.items()), f"src string, k {kind}"))
        assert {r["x"]: r["k"] for r in direct.collect()} == {x: poly.evaluate(t, value.get, S.PYTHON[name]) for x, t in texts.items()}
