"""The polynomial functions and the text syntax as SQL: scalar functions, an aggregate, and a table function."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from . import poly


@udtf(returnType="term int, source string, exponent int, excluded boolean, coefficient int, nested string")
class PolyTerms:
    """Rows of a polynomial's normal form: term number, source, exponent, whether it is excluded, the term's coefficient, and parts that aren't sources."""

    def eval(self, text: str):
        if text is None:
            return
        for r in poly.entries(poly.parse(text)):
            yield r["monomial"], r["source"], r["exponent"], r["excluded"], r["coefficient"], r["nested"]


def _series(f, kind: str):
    @F.pandas_udf(kind)
    def run(s: pd.Series) -> pd.Series:
        return s.map(lambda x: None if x is None else f(x))

    return run


def register(spark: SparkSession) -> None:
    """poly_simplify, poly_expand, poly_factor (text), poly_size (bigint), poly_holds (boolean, all sources true), poly_sum (aggregate), poly_terms (table)."""
    from .semiring import PYTHON

    spark.udf.register("poly_simplify", _series(lambda x: poly.show(poly.simplify(poly.parse(x))), "string"))
    spark.udf.register("poly_expand", _series(lambda x: poly.expand(poly.parse(x)), "string"))
    spark.udf.register("poly_factor", _series(lambda x: poly.factor(poly.parse(x)), "string"))
    spark.udf.register("poly_size", _series(lambda x: sum(1 for _ in poly.leaves(poly.parse(x))), "bigint"))
    spark.udf.register("poly_holds", _series(lambda x: bool(poly.evaluate(poly.parse(x), lambda s: True, PYTHON["boolean"])), "boolean"))

    @F.pandas_udf("string")
    def poly_sum(s: pd.Series) -> str:
        parts = [poly.parse(x) for x in s.dropna()]
        return poly.show(("+", parts)) if len(parts) > 1 else poly.show(parts[0]) if parts else poly.ZERO

    spark.udf.register("poly_sum", poly_sum)
    spark.udtf.register("poly_terms", PolyTerms)


def provenance_of(text: str, graph, scheme: str = "quads") -> DataFrame:
    """Answers and polynomials of a query in text syntax; aggregates come with the marked sum of their group."""
    from howprov.operators.aggregate import how_agg
    from howprov.operators.decode import how
    from howprov.plans import algebra as A
    from howprov.plans.parser import parse

    q = parse(text)
    return how_agg(q, graph, scheme) if isinstance(q, A.Group) else how(q, graph, scheme)
