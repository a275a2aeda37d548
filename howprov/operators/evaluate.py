"""Plain evaluation of queries over graphs, and the joins it is made of.

A graph holds quads (s, p, o, g), or plain triples in one of the reified forms, and wide tables for n-ary relationships. Mappings are
rows; an unbound variable is null. Joins on variables that both sides always bind are equi-joins. Where a side may leave a
shared variable unbound, its rows are split by which shared variables they bind, and every pair of parts is an equi-join on what both bind.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from howprov.functions.formula import AGGREGATES, Expr, compile_expr
from howprov.plans import algebra as A


@dataclass
class Graph:
    """``quads``: s, p, o (strings) and, where triples have sources beside them, g. ``tables``: wide tables with a column ``src``.

    ``views``: predicates that are a column of a wide table whose subject names a row and is unique: table and the SQL of subject, object and source. Patterns on one
    such subject are answered by one scan of the table instead of joins of it with itself.
    """

    spark: SparkSession
    quads: DataFrame | None = None
    tables: dict[str, DataFrame] = field(default_factory=dict)
    scheme: str = "quads"
    views: dict[str, tuple[str, str, str, str]] = field(default_factory=dict)


def columns(df: DataFrame) -> dict[str, Column]:
    return {c: F.col(c) for c in df.columns}


def condition(cond: Expr, df: DataFrame) -> Column:
    """True only where the formula is true: unbound and error count as false."""
    return F.coalesce(compile_expr(cond, columns(df)), F.lit(False))


def matched(df: DataFrame, terms: dict[str, A.Term]) -> DataFrame:
    """Rows of df that fit the constants and repeated variables; one column for each variable."""
    first: dict[str, str] = {}
    for col, term in terms.items():
        if not isinstance(term, A.Var):
            df = df.where(F.col(col) == F.lit(term))
        elif term.name in first:
            df = df.where(F.col(col) == F.col(first[term.name]))
        else:
            first[term.name] = col
    return df.select(*[F.col(c).alias(n) for n, c in first.items()]) if first else df.select(F.lit(1).alias("_row")).drop("_row")


def scan(q: A.Triple | A.Rel, graph: Graph) -> DataFrame:
    if isinstance(q, A.Triple):
        if graph.quads is None:
            raise ValueError("this graph has no triples")
        quads = graph.quads if q.u or "g" not in graph.quads.columns else graph.quads
        return matched(quads, q.terms())
    return matched(graph.tables[q.table], dict(q.args) | ({"src": q.u} if q.u else {}))


def _masks(names: list[str], strong: frozenset[str]) -> list[tuple[str, ...]]:
    """Possible sets of bound variables among names."""
    weak = [n for n in names if n not in strong]
    return [tuple(n for n in names if n in strong or n in chosen) for k in range(len(weak) + 1) for chosen in itertools.combinations(weak, k)]


def _having(df: DataFrame, names: Iterable[str], bound: tuple[str, ...], strong: frozenset[str]) -> DataFrame:
    for n in names:
        if n not in strong:
            df = df.where(F.col(n).isNotNull() if n in bound else F.col(n).isNull())
    return df


def equalities(cond: Expr | None, left: set[str], right: set[str]) -> tuple[list[tuple[str, str]], Expr | None]:
    """The conjuncts of cond that compare a variable of left with one of right, as join keys, and what remains of it. An unbound variable fails either way."""
    if cond is None:
        return [], None
    if cond.op == "and":
        (a, x), (b, y) = (equalities(c, left, right) for c in cond.args)
        return a + b, x & y if x is not None and y is not None else y if x is None else x
    if cond.op == "=" and all(isinstance(a, Expr) and a.op == "var" for a in cond.args):
        a, b = (x.args[0] for x in cond.args)
        if a in left and b in right:
            return [(a, b)], None
        if b in left and a in right:
            return [(b, a)], None
    return [], cond


def compatible_join(left: DataFrame, right: DataFrame, shared: list[str], strong_left: frozenset[str], strong_right: frozenset[str], need_overlap: bool = False, equal: list[tuple[str, str]] | None = None) -> DataFrame:
    """All compatible pairs: left's columns with shared ones filled from either side, then right's own. ``equal`` has further join keys.
    A cross join is made only where no shared variable is bound on both sides and no key is left."""
    keys = [F.col(a) == F.col(b) for a, b in equal or []]
    own = [c for c in right.columns if c not in shared]
    fresh = {n: f"_r_{n}" for n in shared}
    r = right.select(*[F.col(n).alias(fresh[n]) for n in shared], *own)
    parts = []
    for lm in _masks(shared, strong_left):
        for rm in _masks(shared, strong_right):
            on = [n for n in lm if n in rm]
            if need_overlap and not on:
                continue
            a, b = _having(left, shared, lm, strong_left), r
            for n in shared:
                if n not in strong_right:
                    b = b.where(F.col(fresh[n]).isNotNull() if n in rm else F.col(fresh[n]).isNull())
            joined = a.join(b, [*[F.col(n) == F.col(fresh[n]) for n in on], *keys]) if on or keys else a.crossJoin(b)
            parts.append(joined.select(*[F.coalesce(F.col(c), F.col(fresh[c])).alias(c) if c in shared and c not in strong_left else F.col(c) for c in left.columns], *own))
    if not parts:
        return left.select(*left.columns, *[F.lit(None).cast(dict(right.dtypes)[c]).alias(c) for c in own]).where(F.lit(False))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def null_safe(left_cols: list[str], right_prefix: str) -> list[Column]:
    return [F.col(c).eqNullSafe(F.col(right_prefix + c)) for c in left_cols]


def matched_left(left: DataFrame, right: DataFrame, q: A.Diff | A.Optional) -> DataFrame:
    """The pairs of a left-sided operator: left's columns as they were (prefixed _l_), and the joined mapping."""
    shared = sorted(A.in_scope(q.left) & A.in_scope(q.right) & set(left.columns) & set(right.columns))
    sl, sr = A.strongly_bound(q.left), A.strongly_bound(q.right)
    tagged = left.select(*left.columns, *[F.col(c).alias(f"_l_{c}") for c in left.columns])
    overlap = bool(getattr(q, "overlap", False))
    equal, rest = equalities(q.cond, set(left.columns) - set(shared), set(right.columns) - set(shared))
    pairs = compatible_join(tagged, right, shared, sl, sr, need_overlap=overlap, equal=equal)
    return pairs.where(condition(rest, pairs)) if rest is not None else pairs


def simple_keys(q: A.Diff | A.Optional, left: DataFrame, right: DataFrame) -> list[str] | None:
    """Shared variables if both sides always bind all of them and there is no condition: an equi-join says it all."""
    shared = sorted(A.in_scope(q.left) & A.in_scope(q.right))
    strong = A.strongly_bound(q.left) & A.strongly_bound(q.right)
    return shared if shared and set(shared) <= strong and q.cond is None else None


def paired_keys(q: A.Diff | A.Optional) -> list[tuple[str, str]]:
    """Pairs of a left and a right variable whose equality is all that makes two mappings of q meet; none where more is asked or a shared variable may be unbound."""
    left, right = A.in_scope(q.left), A.in_scope(q.right)
    shared = left & right
    equal, rest = equalities(q.cond, set(left - shared), set(right - shared))
    return [(n, n) for n in sorted(shared)] + equal if rest is None and shared <= A.strongly_bound(q.left) & A.strongly_bound(q.right) else []


def spread(left: DataFrame, keys: list[tuple[str, str]]) -> DataFrame:
    """left as it is or, where a condition gives keys and so pairs many rows with many, dealt over all tasks by its rows: the few files of a small table would make few tasks of all pairs."""
    if all(a == b for a, b in keys):
        return left
    return left.repartition(int(left.sparkSession.conf.get("spark.sql.shuffle.partitions")), *[c for c in left.columns if c != "k"])


def keyed_join(left: DataFrame, right: DataFrame, keys: list[tuple[str, str]], kind: str) -> DataFrame:
    """left with right's further columns, by one equi-join on the pairs of ``paired_keys``."""
    shared = [a for a, b in keys if a == b]
    own = [c for c in right.columns if c not in shared] if kind != "left_anti" else []
    r = right.select(*[F.col(b).alias(f"_r_{i}") for i, (_, b) in enumerate(keys)], *own)
    left = spread(left, keys) if own else left
    return left.join(r, [F.col(a) == F.col(f"_r_{i}") for i, (a, _) in enumerate(keys)], kind).select(*left.columns, *own)


def _conjuncts(q: A.Query) -> list[A.Query]:
    return _conjuncts(q.left) + _conjuncts(q.right) if isinstance(q, A.And) else [q]


def star_scan(star: list[A.Triple], graph: Graph) -> DataFrame:
    """Patterns on one subject that are columns of one table: one scan, no join."""
    table, subject, _, _ = graph.views[star[0].p]
    cells = [graph.views[t.p] for t in star]
    df = graph.tables[table].select(F.expr(subject).alias("s"), *[F.expr(x[2]).alias(f"o{i}") for i, x in enumerate(cells)], *[F.expr(x[3]).alias(f"g{i}") for i, x in enumerate(cells)])
    df = df.where(" and ".join(["s is not null", *(f"o{i} is not null" for i in range(len(star)))]))
    return matched(df, {"s": star[0].s} | {f"o{i}": t.o for i, t in enumerate(star)} | {f"g{i}": t.u for i, t in enumerate(star) if t.u})


def joined_stars(q: A.And, graph: Graph) -> DataFrame | None:
    """A conjunction with stars over one row each, joined along shared variables; None where it has none."""
    stars: dict[tuple, list[A.Triple]] = {}
    parts = _conjuncts(q)
    for t in parts:
        if isinstance(t, A.Triple) and isinstance(t.p, str) and t.p in graph.views:
            stars.setdefault((t.s, graph.views[t.p][0]), []).append(t)
    if not any(len(x) > 1 for x in stars.values()):
        return None
    queue: list[tuple[DataFrame, frozenset[str], frozenset[str]]] = []
    for t in parts:
        star = stars.get((t.s, graph.views[t.p][0])) if isinstance(t, A.Triple) and isinstance(t.p, str) and t.p in graph.views else None
        if star and len(star) > 1:
            if star[0] is t:
                bound = frozenset().union(*(A.in_scope(x) for x in star))
                queue.append((star_scan(star, graph), bound, bound))
        else:
            queue.append((evaluate(t, graph), A.in_scope(t), A.strongly_bound(t)))
    out, scope, strong = queue.pop(0)
    while queue:
        at = next((i for i, x in enumerate(queue) if x[1] & scope), 0)
        right, more, bound = queue.pop(at)
        shared = sorted(scope & more)
        out = out.join(right, shared) if shared and set(shared) <= strong & bound else compatible_join(out, right, shared, strong, bound)
        scope, strong = scope | more, strong | bound
    return out


def cyclic(q: A.And, graph: Graph) -> DataFrame | None:
    """A conjunction in which patterns of two subjects share several variables: each subject's patterns are joined first, then subjects on all that they share.
    A pair of patterns that shares one object only would meet in far more rows than last. None where there is no such pair of subjects."""
    subjects = A.by_subject(_conjuncts(q))
    if graph.scheme not in ("quads", "none") or subjects is None:
        return None
    queue = [(evaluate(A.BGP(*x), graph), frozenset().union(*(A.in_scope(t) for t in x))) for x in subjects]
    out, scope = queue.pop(0)
    while queue:
        right, more = queue.pop(max(range(len(queue)), key=lambda i: len(queue[i][1] & scope)))
        shared = sorted(scope & more)
        out, scope = out.join(right, shared) if shared else out.crossJoin(right), scope | more
    return out


def evaluate(q: A.Query, graph: Graph) -> DataFrame:
    """The bag of mappings of q, one column for each variable in scope."""
    match q:
        case A.Empty():
            return graph.spark.range(1).select(F.lit(1).alias("_row")).drop("_row")
        case A.Triple() | A.Rel():
            return scan(q, graph)
        case A.And():
            if graph.views and (stars := joined_stars(q, graph)) is not None:
                return stars
            if (joined := cyclic(q, graph)) is not None:
                return joined
            left, right = evaluate(q.left, graph), evaluate(q.right, graph)
            if isinstance(q.left, A.Empty) or isinstance(q.right, A.Empty):
                return right if isinstance(q.left, A.Empty) else left
            shared = sorted(set(left.columns) & set(right.columns))
            sl, sr = A.strongly_bound(q.left), A.strongly_bound(q.right)
            if shared and set(shared) <= sl & sr:
                return left.join(right, shared)
            return compatible_join(left, right, shared, sl, sr)
        case A.Union():
            return evaluate(q.left, graph).unionByName(evaluate(q.right, graph), allowMissingColumns=True)
        case A.Diff():
            left, right = evaluate(q.left, graph), evaluate(q.right, graph)
            if q.overlap and not A.in_scope(q.left) & A.in_scope(q.right):
                return left
            if keys := simple_keys(q, left, right):
                return left.join(right.select(*keys), keys, "left_anti")
            if pairs := paired_keys(q):
                return keyed_join(left, right, pairs, "left_anti")
            gone = matched_left(left, right, q).select(*[F.col(f"_l_{c}").alias(f"_l_{c}") for c in left.columns]).distinct()
            return left.join(gone, null_safe(left.columns, "_l_"), "left_anti")
        case A.Optional():
            left, right = evaluate(q.left, graph), evaluate(q.right, graph)
            if keys := simple_keys(q, left, right):
                return left.join(right, keys, "left")
            if pairs := paired_keys(q):
                return keyed_join(left, right, pairs, "left")
            pairs = matched_left(left, right, q)
            gone = pairs.select(*[f"_l_{c}" for c in left.columns]).distinct()
            alone = left.join(gone, null_safe(left.columns, "_l_"), "left_anti")
            return pairs.drop(*[f"_l_{c}" for c in left.columns]).unionByName(alone, allowMissingColumns=True)
        case A.Filter():
            df = evaluate(q.of, graph)
            return df.where(condition(q.cond, df))
        case A.Bind():
            df = evaluate(q.of, graph)
            return df.withColumn(q.var, compile_expr(q.expr, columns(df)))
        case A.Select():
            df = evaluate(q.of, graph)
            return df.select(*[F.col(n) if n in df.columns else F.lit(None).cast("string").alias(n) for n in q.names])
        case A.Group():
            return grouped(q, evaluate(q.of, graph))
        case A.Modified():
            df = evaluate(q.of, graph)
            df = df.distinct() if q.distinct else df
            if q.order:
                df = df.orderBy(*[F.col(n).asc() if up else F.col(n).desc() for n, up in q.order])
            return df.limit(q.limit) if q.limit is not None else df
    raise TypeError(q)


def aggregate_columns(q: A.Group, df: DataFrame) -> list[Column]:
    return [AGGREGATES[f](compile_expr(e, columns(df)) if e else None).alias(n) for f, e, n in q.aggs]


def grouped(q: A.Group, df: DataFrame) -> DataFrame:
    out = df.groupBy(*q.names).agg(*aggregate_columns(q, df)) if q.names else df.agg(*aggregate_columns(q, df))
    return out.where(condition(q.having, out)) if q.having else out


def base_graph(graph: Graph) -> Graph:
    """The set of triples without sources: what a query without provenance runs on."""
    quads = graph.quads.select("s", "p", "o").distinct() if graph.quads is not None else None
    return Graph(graph.spark, quads, graph.tables, "none", graph.views)
