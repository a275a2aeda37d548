"""Annotated evaluation: every mapping carries a value of a semiring in column ``k``.

This is the direct reading of the algebra and, for numeric semirings, the plan for large data: values are products of scalars and sums are partial
and final aggregates; polynomials never exist. Rows are the support: values such as false stay unless ``actual`` drops them.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from howprov.functions.formula import Expr, compile_expr
from howprov.functions.semiring import Semiring
from howprov.plans import algebra as A

from .evaluate import Graph, aggregate_columns, columns, compatible_join, condition, equalities, keyed_join, null_safe, paired_keys, scan, simple_keys, spread

#: The value of a source: a function of its column, or a table (src, k).
Valuation = Callable[[Column], Column] | DataFrame | None
_U = "_src"


def k_scan(q: A.Triple | A.Rel, graph: Graph, K: Semiring, valuation: Valuation = None) -> DataFrame:
    """A pattern's mappings, each with the sum of its sources' values."""
    if q.u:  # the source is a variable of the pattern, so each mapping has one
        df = scan(q, graph).withColumn(_U, F.col(q.u.name))
    else:
        df = scan(A.Triple(q.s, q.p, q.o, A.Var(_U)) if isinstance(q, A.Triple) else A.Rel(q.table, q.args, A.Var(_U)), graph)
    keep = [c for c in df.columns if c != _U]
    if isinstance(valuation, DataFrame):
        df = df.join(valuation.select(F.col("src").alias(_U), F.col("k")), _U, "left").withColumn("k", F.coalesce("k", K.one)).drop(_U)
    else:
        df = df.withColumn("k", (valuation or K.of_source)(F.col(_U))).drop(_U)
    return df if q.u else k_sum(df, keep, K)


def k_sum(df: DataFrame, names: list[str], K: Semiring) -> DataFrame:
    """Projection to names with values added up."""
    return df.groupBy(*names).agg(K.total(F.col("k")).alias("k")) if names else df.agg(K.total(F.col("k")).alias("k")).where(F.col("k").isNotNull())


def k_empty(graph: Graph, K: Semiring) -> DataFrame:
    return graph.spark.range(1).select(K.one.alias("k"))


def k_join(q: A.And, left: DataFrame, right: DataFrame, K: Semiring, cond: Expr | None = None) -> DataFrame:
    """Compatible pairs with the product of their values; ``cond`` must hold of the joined mapping."""
    r = right.withColumnRenamed("k", "_k")
    shared = sorted(set(left.columns) & set(r.columns) - {"k"})
    sl, sr = A.strongly_bound(q.left), A.strongly_bound(q.right)
    simple = bool(shared) and set(shared) <= sl & sr
    own = set(shared) | {"k", "_k"}
    equal, rest = ([], cond) if simple else equalities(cond, set(left.columns) - own, set(r.columns) - own)
    pairs = left.join(r, shared) if simple else compatible_join(spread(left, equal), r, shared, sl, sr, equal=equal)
    pairs = pairs.where(condition(rest, pairs.drop("k", "_k"))) if rest is not None else pairs
    out = pairs.withColumn("k", K.times(F.col("k"), F.col("_k"))).drop("_k")
    # where both sides bind all that they share, a joined mapping has one left and one right part, so there is nothing to add up
    return out if set(shared) <= sl & sr else k_sum(out, [c for c in out.columns if c != "k"], K)


def k_union(left: DataFrame, right: DataFrame, K: Semiring) -> DataFrame:
    both = left.unionByName(right, allowMissingColumns=True)
    return k_sum(both, [c for c in both.columns if c != "k"], K)


def _against(q: A.Diff | A.Optional, left: DataFrame, right: DataFrame, K: Semiring) -> DataFrame:
    """Left mappings with ``_sum``, the values of the right mappings that they meet added up."""
    keep = [c for c in left.columns if c != "k"]
    if keys := simple_keys(q, left, right):
        met = right.groupBy(*keys).agg(K.total(F.col("k")).alias("_sum"))
        return left.join(met, keys, "left").withColumn("_met", F.lit(True))
    if pairs := paired_keys(q):  # what a left mapping meets depends on its keys only: summed once for each key, before the join
        met = right.groupBy(*[F.col(b).alias(f"_key_{i}") for i, (_, b) in enumerate(pairs)]).agg(K.total(F.col("k")).alias("_sum"))
        return keyed_join(left, met, [(a, f"_key_{i}") for i, (a, _) in enumerate(pairs)], "left")
    shared = sorted(A.in_scope(q.left) & A.in_scope(q.right))
    tagged = left.drop("k").select(*keep, *[F.col(c).alias(f"_l_{c}") for c in keep])
    equal, rest = equalities(q.cond, set(keep) - set(shared), set(right.columns) - set(shared) - {"k"})
    pairs = compatible_join(tagged, right, shared, A.strongly_bound(q.left), A.strongly_bound(q.right), need_overlap=bool(getattr(q, "overlap", False)), equal=equal)
    pairs = pairs.where(condition(rest, pairs)) if rest is not None else pairs
    met = pairs.groupBy(*[f"_l_{c}" for c in keep]).agg(K.total(F.col("k")).alias("_sum")) if keep else pairs.agg(K.total(F.col("k")).alias("_sum"))
    on = null_safe(keep, "_l_")
    return (left.join(met, on, "left") if keep else left.crossJoin(met)).drop(*[f"_l_{c}" for c in keep])


def k_diff(q: A.Diff | A.Optional, left: DataFrame, right: DataFrame, K: Semiring) -> DataFrame:
    if getattr(q, "overlap", False) and not A.in_scope(q.left) & A.in_scope(q.right):
        return left
    met = _against(q, left, right, K)
    return met.select(*[c for c in left.columns if c != "k"], K.minus(F.col("k"), F.coalesce(F.col("_sum"), K.zero)).alias("k"))


def k_optional(q: A.Optional, left: DataFrame, right: DataFrame, K: Semiring) -> DataFrame:
    """Joined mappings, and left ones less what they meet: both branches read the same two inputs. Where the right side binds a variable of its own, no mapping is in both."""
    joined, rest = k_join(A.And(q.left, q.right), left, right, K, q.cond), k_diff(q, left, right, K)
    if A.strongly_bound(q.right) - A.in_scope(q.left):
        return joined.unionByName(rest, allowMissingColumns=True)
    return k_union(joined, rest, K)


def annotate(q: A.Query, graph: Graph, K: Semiring, valuation: Valuation = None) -> DataFrame:
    """dom(q) and k. Aggregates add their own columns and mark k."""
    run = lambda x: annotate(x, graph, K, valuation)
    match q:
        case A.Empty():
            return k_empty(graph, K)
        case A.Triple() | A.Rel():
            return k_scan(q, graph, K, valuation)
        case A.And():
            if isinstance(q.left, A.Empty) or isinstance(q.right, A.Empty):
                return run(q.right if isinstance(q.left, A.Empty) else q.left)
            return k_join(q, run(q.left), run(q.right), K)
        case A.Union():
            return k_union(run(q.left), run(q.right), K)
        case A.Diff():
            return k_diff(q, run(q.left), run(q.right), K)
        case A.Optional():
            return k_optional(q, run(q.left), run(q.right), K)
        case A.Filter():
            df = run(q.of)
            return df.where(condition(q.cond, df.drop("k")))
        case A.Bind():
            df = run(q.of)
            return df.select(*[c for c in df.columns if c != "k"], compile_expr(q.expr, columns(df)).alias(q.var), "k")
        case A.Select():
            df = run(q.of)
            df = df.select(*[F.col(n) if n in df.columns else F.lit(None).cast("string").alias(n) for n in q.names], "k")
            return k_sum(df, list(q.names), K)
        case A.Group():
            return k_group(q, run(q.of), K)
        case A.Modified():
            df = run(q.of)
            if q.order:
                df = df.orderBy(*[F.col(n).asc() if up else F.col(n).desc() for n, up in q.order])
            return df.limit(q.limit) if q.limit is not None else df
    raise TypeError(q)


def k_group(q: A.Group, df: DataFrame, K: Semiring) -> DataFrame:
    """Aggregates and the marked sum of the group in one pass. Values count each mapping once, so multi-source triples aren't counted double."""
    aggs = [*aggregate_columns(q, df), K.delta(K.total(F.col("k"))).alias("k")]
    out = df.groupBy(*q.names).agg(*aggs) if q.names else df.agg(*aggs).withColumn("k", F.coalesce("k", K.delta(K.zero)))
    return out.where(condition(q.having, out)) if q.having else out


def support(df: DataFrame) -> DataFrame:
    return df.drop("k")


def actual(q: A.Query, graph: Graph) -> DataFrame:
    """Answers that hold when all sources do: those whose Boolean value is true."""
    from howprov.functions.semiring import boolean

    return annotate(q, graph, boolean()).where("k").drop("k")


def pre_summed(q: A.And, needed: set[str], graph: Graph, K: Semiring, valuation: Valuation = None) -> DataFrame:
    """A join whose sides are summed to join and needed variables first: sound because products distribute over sums."""
    shared = A.in_scope(q.left) & A.in_scope(q.right)
    sides = []
    for side in (q.left, q.right):
        df = annotate(side, graph, K, valuation)
        sides.append(k_sum(df, sorted((shared | needed) & A.in_scope(side)), K))
    return k_sum(k_join(q, sides[0], sides[1], K), sorted(needed), K)
