"""The other ways to provenance that the method is compared with."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from howprov.functions import poly
from howprov.plans import algebra as A
from howprov.plans.sql import how_sql
from howprov.sources.reify import reify

from .evaluate import Graph, condition, evaluate


def original(q: A.Query, graph: Graph) -> DataFrame:
    """B: the query on plain data, without provenance."""
    return evaluate(q, graph)


def reified_query(q: A.Query, scheme: str, distinct: bool = False) -> A.Query:
    """q over reified patterns, with its own variables only; ``distinct`` counts a triple with several sources once."""
    n = iter(range(1, 10_000))

    def go(x: A.Query) -> A.Query:
        if isinstance(x, A.Triple | A.Rel):
            out = A.Select(tuple(sorted(A.in_scope(x))), reify(x, f"_u{next(n)}", scheme))
            return A.Modified(out, distinct=True) if distinct and isinstance(x, A.Triple) else out
        return A.rebuilt(x, tuple(go(c) for c in x.children()))

    return go(q)


def on_reified(q: A.Query, graph: Graph, scheme: str) -> DataFrame:
    """R: the query on reified data, without provenance."""
    return evaluate(reified_query(q, scheme), graph)


def per_predicate(quads: DataFrame, predicates: list[str], prefix: str = "pp_") -> dict[str, str]:
    """Relational layout: one view (s, o, u) for each predicate. Returns the views' names."""
    names = {}
    for i, p in enumerate(predicates):
        names[p] = f"{prefix}{i}_{p}"
        quads.where(F.col("p") == p).select("s", "o", F.col("g").alias("u")).createOrReplaceTempView(names[p])
    return names


def relational_how(q: A.Query, quads: DataFrame) -> DataFrame:
    """Monotone queries as SQL over the relational layout: sums of products spelled out. OPTIONAL is read as a join, which is unsound."""
    spark: SparkSession = quads.sparkSession
    q = optional_as_join(q)
    names = per_predicate(quads, sorted({x.p for x in A.walk(q) if isinstance(x, A.Triple)}))
    return spark.sql(how_sql(q, lambda p: names[p], "spark"))


def optional_as_join(q: A.Query) -> A.Query:
    q = A.rebuilt(q, tuple(optional_as_join(c) for c in q.children()))
    return A.And(q.left, q.right) if isinstance(q, A.Optional) else q


def molecules(quads: DataFrame) -> DataFrame:
    """Subject stars: s and edges, an array of (p, o, g)."""
    return quads.groupBy("s").agg(F.collect_list(F.struct("p", "o", "g")).alias("edges"))


def _stars(q: A.Query) -> list[list[A.Triple]]:
    by: dict = {}
    for t in (x for x in A.walk(q) if isinstance(x, A.Triple)):
        by.setdefault(t.s, []).append(t)
    return list(by.values())


def _fitting(t: A.Triple) -> Column:
    """The edges of a molecule that a pattern meets."""
    return F.filter("edges", lambda e: (e["p"] == t.p) & ((e["o"] == t.o) if not isinstance(t.o, A.Var) else F.lit(True)))


def molecule_how(q: A.Query, mols: DataFrame, expanded: bool = False) -> DataFrame:
    """Monotone queries over molecules: a star is answered inside one row, factorised as a product of sums where its variables are hidden; stars meet by joins.
    ``expanded``: as sums of monomials, each joined row expanded before rows are added up."""
    names = list(q.names) if isinstance(q, A.Select) else sorted(A.in_scope(q))
    uses: dict[str, int] = {}
    stars = _stars(optional_as_join(q))
    for t in (t for star in stars for t in star):
        for n in {x.name for x in (t.s, t.o) if isinstance(x, A.Var)}:
            uses[n] = uses.get(n, 0) + 1
    filters = [x.cond for x in A.walk(q) if isinstance(x, A.Filter)]
    for n in (n for cond in filters for n in A.variables_of(cond)):
        uses[n] = uses.get(n, 0) + 1
    out, nested = None, False
    for star in stars:
        subject = star[0].s
        df = mols.where(F.col("s") == subject) if not isinstance(subject, A.Var) else mols
        df = df.withColumn("_f", F.array().cast(f"array<{poly.TYPE}>"))
        got: list[str] = []
        for i, t in enumerate(star):
            fits = _fitting(t)
            hidden = not isinstance(t.o, A.Var) or (t.o.name not in names and uses[t.o.name] == 1)
            nested |= hidden
            if hidden:
                found = fits
                df = df.withColumn(f"_e{i}", found).where(F.size(f"_e{i}") > 0)
                df = df.withColumn("_f", F.array_append("_f", poly.sum_of(F.transform(f"_e{i}", lambda e: poly.atom(e["g"]))))).drop(f"_e{i}")
            else:
                by_object = df.withColumn("_x", F.explode(fits)).withColumn(f"_o_{t.o.name}", F.col("_x.o"))
                df = by_object.withColumn("_f", F.array_append("_f", poly.atom(F.col("_x.g")))).drop("_x")
                got.append(t.o.name)
        bound = ([subject.name] if isinstance(subject, A.Var) else []) + got
        cols = ([F.col("s").alias(subject.name)] if isinstance(subject, A.Var) else []) + [F.col(f"_o_{n}").alias(n) for n in got]
        product = F.reduce("_f", poly.constant(poly.ONE), lambda a, b: poly.times(a, b))
        df = df.select(*cols, product.alias("_k"))
        if out is None:
            out = df
        else:
            shared = [n for n in bound if n in out.columns]
            other = df.withColumnRenamed("_k", "_k2")
            out = (out.join(other, shared) if shared else out.crossJoin(other)).withColumn("_k", poly.times(F.col("_k"), F.col("_k2"))).drop("_k2")
    for cond in filters:
        out = out.where(condition(cond, out.drop("_k")))
    if expanded:
        return poly.expanded_sum(out, names, "_k", nested)
    return out.groupBy(*names).agg(poly.text(poly.plus_agg(F.col("_k"))).alias("poly"))
