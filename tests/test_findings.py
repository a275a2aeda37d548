"""Order of joins and groupings, and what queries read, by their plans and on small data."""

import pytest

from howprov.functions import poly
from howprov.operators.baselines import molecule_how, molecules
from howprov.plans import algebra as A
from howprov.queries import QUERIES
from howprov.sources.kg import harbour

T, v = A.Triple, A.v
SF = "/root/testdata/sf0.001"


def plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


def is_bushy(df):
    """The topmost join's sides are joins both."""
    depths = sorted(next(i for i, x in enumerate(line) if x.isalpha()) for line in plan(df).splitlines() if "Join" in line)
    return len(depths) == 3 and depths[1] == depths[2]


def test_subjects_are_joined_before_their_shared_objects(spark):
    assert is_bushy(QUERIES["how_c2"](spark, SF))


def test_relational_subjects_are_joined_before_their_shared_objects(spark):
    assert is_bushy(QUERIES["relational_c2"](spark, SF))


def test_molecules_are_expanded_before_they_are_added_up(spark):
    q = A.Select(("x",), A.BGP(T(v("x"), "docked", v("p")), T(v("x"), "carries", v("y"))))
    df = molecule_how(q, molecules(harbour(spark).quads), expanded=True)
    assert {r["x"]: r["poly"] for r in df.collect()} == {"ida": "q1*q3 + q2*q3", "olm": "q4*q5 + q4*q6"}
    assert plan(df).index("Aggregate") < plan(df).index("ArrowEvalPython")
    assert "ArrowEvalPython" not in plan(QUERIES["molecule_expanded_c1"](spark, SF))  # all its sums are products as they stand


def test_expanded_sum_of_zeros_and_brackets(spark):
    one, a, b = poly.constant("1"), poly.constant("a"), poly.constant("b")
    df = spark.range(3).select("id", poly.F.when(poly.F.col("id") == 0, poly.constant("0")).when(poly.F.col("id") == 1, poly.minus(a, b)).otherwise(poly.plus(b, one)).alias("x"))
    assert {r["id"]: r["poly"] for r in poly.expanded_sum(df, ["id"], "x").collect()} == {0: "0", 1: "(1 - b)*a", 2: "1 + b"}


@pytest.mark.parametrize(("name", "value"), [("empty_pattern", "1"), ("empty_pattern_annotated", 1)])
def test_empty_pattern_beside_a_table(spark, name, value):
    df = QUERIES[name](spark, SF)
    assert any("customer.parquet" in x for x in df.inputFiles())
    assert [r[1] for r in df.collect() if r["c"] is None] == [value] and df.count() > 1
