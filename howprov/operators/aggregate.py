"""Aggregates with provenance: a group's value, and the marked sum of what went into it.

``split`` is the general form: values and provenance are computed apart and joined so that unbound group variables meet
unbound ones only. ``single_pass`` computes both in one grouping; it is meant for monotone patterns whose triples have one source each,
where a provenance row and a value row are the same, and falls back to ``split`` for others.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from howprov.functions import poly
from howprov.functions.semiring import how
from howprov.plans import algebra as A
from howprov.plans.rewrite import Rewritten, rewrite_flat, rewrite_tree

from .annotated import annotate
from .baselines import reified_query
from .decode import decode_flat, decode_tree, provenance_table
from .evaluate import Graph, base_graph, evaluate


def and_eq(left: DataFrame, right: DataFrame, names: list[str], how_: str = "inner") -> DataFrame:
    """Join on names where equal or both unbound; still a hash or merge join."""
    if not names:
        return left.join(right, F.lit(True), how_)
    r = right.select(*[F.col(n).alias(f"_e_{n}") for n in names], *[c for c in right.columns if c not in names])
    return left.join(r, [F.col(n).eqNullSafe(F.col(f"_e_{n}")) for n in names], how_).drop(*[f"_e_{n}" for n in names])


def split(q: A.Group, graph: Graph) -> DataFrame:
    """Group variables, aggregates and ``poly``. The value side runs on the set of triples, so several sources of one triple count once."""
    values = evaluate(q, base_graph(graph))
    sources = annotate(A.Select(q.names, q.of), graph, how()).select(*q.names, poly.text(poly.delta(F.col("k"))).alias("poly"))
    out = and_eq(values, sources, list(q.names), "left")
    return out.withColumn("poly", F.coalesce("poly", F.lit("delta(0)")))


def rewrite_agg(q: A.Group, scheme: str = "quads") -> tuple[A.Query, Rewritten]:
    """The aggregate over reified patterns, where a triple counts once however many sources it has, and the rewriting of the query without its aggregates."""
    plain = A.Select(q.names, q.of)
    return reified_query(q, scheme, distinct=True), rewrite_flat(plain, scheme) if A.is_monotone(plain) else rewrite_tree(plain, scheme)


def how_agg(q: A.Group, graph: Graph, scheme: str = "quads") -> DataFrame:
    """Group variables, aggregates and ``poly`` by rewriting, on any scheme: the aggregate's result meets the decoded provenance of its groups, unbound group variables only unbound ones."""
    values, r = rewrite_agg(q, scheme)
    sources = decode_flat(evaluate(r.query, graph), r.solution, r.flat) if r.flat else decode_tree(provenance_table(r, graph))
    sources = sources.where("poly <> ''").select(*q.names, F.concat(F.lit("delta("), F.col("poly"), F.lit(")")).alias("poly"))
    out = and_eq(evaluate(values, graph), sources, list(q.names), "left")
    return out.withColumn("poly", F.coalesce("poly", F.lit("delta(0)")))


def has_multi_source(q: A.Query, graph: Graph) -> bool:
    """Whether a triple pattern of q meets a triple with more than one source."""
    if graph.quads is None:
        return False
    for t in (x for x in A.walk(q) if isinstance(x, A.Triple)):
        df = graph.quads
        for c, term in (("s", t.s), ("p", t.p), ("o", t.o)):
            if not isinstance(term, A.Var):
                df = df.where(F.col(c) == term)
        if not df.groupBy("s", "p", "o").agg(F.count(F.lit(1)).alias("n")).where("n > 1").isEmpty():
            return True
    return False


def single_pass(q: A.Group, graph: Graph, check: bool = True) -> DataFrame:
    if not A.is_monotone(q.of) or check and has_multi_source(q.of, graph):
        return split(q, graph)
    return annotate(q, graph, how()).withColumnRenamed("k", "poly").withColumn("poly", poly.text(F.col("poly")))


def annotate_agg(q: A.Group, graph: Graph) -> DataFrame:
    """Aggregates with the bounded summary of provenance that fits any scale: how many derivations each group has."""
    counted = A.Group(q.names, (*q.aggs, ("count", None, "n_derivations")), q.of, q.having)
    return evaluate(counted, graph)


def lineage_rollup(df: DataFrame, keys: list[str], source: Column, cube: bool = False) -> DataFrame:
    """keys (null where rolled up), level and the sorted sources of every grouping set of a rollup or cube; a coarser set is the union of finer ones."""
    return (df.cube(*keys) if cube else df.rollup(*keys)).agg(F.grouping_id().cast("long").alias("level"), F.array_sort(F.collect_set(source)).alias("sources"))
