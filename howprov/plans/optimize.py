"""Rewritings of query trees that the engine below doesn't do by itself."""

from __future__ import annotations

from dataclasses import replace

from howprov.functions.formula import Expr, call, var

from . import algebra as A


def _flatten(q: A.Query) -> list[A.Query]:
    return _flatten(q.left) + _flatten(q.right) if isinstance(q, A.And) else [q]


def star_collapse(q: A.Query, row_of: dict[str, str]) -> A.Query:
    """Conjuncts on one subject whose predicates are table#column become one scan of the table, instead of as many self-joins.

    ``row_of``: tables whose rows the subject variable may name, by the prefix of their predicates.
    """
    q = A.rebuilt(q, tuple(star_collapse(c, row_of) for c in q.children())) if not isinstance(q, A.And) else q
    if not isinstance(q, A.And):
        return q
    stars: dict[tuple, dict[str, A.Term]] = {}
    rest: list[A.Query] = []
    for part in _flatten(q):
        if isinstance(part, A.Triple) and isinstance(part.s, A.Var) and isinstance(part.p, str) and "#" in part.p and part.u is None and part.p.split("#")[0] in row_of:
            table, column = part.p.split("#", 1)
            star = stars.setdefault((part.s, table), {})
            if column not in star:
                star[column] = part.o
                continue
        rest.append(star_collapse(part, row_of) if not isinstance(part, A.Triple) else part)
    collapsed = [A.Rel(table, tuple(sorted(cols.items())), subject) for (subject, table), cols in stars.items()]
    return A.BGP(*collapsed, *rest)


def ordered(q: A.Query, sizes: dict[str, int]) -> A.Query:
    """Joins of triples reordered: the smallest predicate first, then always one that shares a variable. A constant counts as a tenth."""
    q = A.rebuilt(q, tuple(ordered(c, sizes) for c in q.children())) if not isinstance(q, A.And) else q
    if not isinstance(q, A.And):
        return q
    parts = [ordered(p, sizes) if not isinstance(p, A.Triple) else p for p in _flatten(q)]

    def weight(p: A.Query) -> float:
        if not isinstance(p, A.Triple):
            return float("inf")
        constants = sum(not isinstance(t, A.Var) for t in (p.s, p.o))
        return sizes.get(p.p if isinstance(p.p, str) else "", 10**12) / 10**constants

    done: list[A.Query] = []
    bound: frozenset[str] = frozenset()
    while parts:
        linked = [p for p in parts if A.in_scope(p) & bound] or parts
        best = min(linked, key=lambda p: (weight(p), parts.index(p)))
        parts.remove(best)
        done.append(best)
        bound |= A.in_scope(best)
    return A.BGP(*done)


def union_to_in(q: A.Query) -> A.Query:
    """Two branches that differ in the constant object of one triple become one scan with IN. The source stays a column, so polynomials don't change."""
    q = A.rebuilt(q, tuple(union_to_in(c) for c in q.children()))
    if isinstance(q, A.Union) and isinstance(q.left, A.Triple) and isinstance(q.right, A.Triple) and q.left.s == q.right.s and q.left.p == q.right.p and isinstance(q.left.o, str) and isinstance(q.right.o, str) and q.left.o != q.right.o:
        fresh = "_in"
        return A.Select(tuple(sorted(A.in_scope(q.left))), A.Filter(replace(q.left, o=A.Var(fresh)), call("in", var(fresh), q.left.o, q.right.o)))
    return q


def folded(e: Expr) -> Expr:
    """Constants folded in conjunctions, disjunctions and negations."""
    if e.op not in ("and", "or", "not"):
        return e
    args = tuple(folded(a) for a in e.args)
    value = lambda a: a.args[0] if a.op == "const" else None
    if e.op == "not":
        return Expr("const", (not value(args[0]),)) if isinstance(value(args[0]), bool) else Expr("not", args)
    neutral = e.op == "and"
    for i, a in enumerate(args):
        if value(a) is neutral:
            return args[1 - i]
        if value(a) is (not neutral):
            return Expr("const", (not neutral,))
    return Expr(e.op, args)


def pushed_filters(q: A.Query) -> A.Query:
    """Filters on variables of one side of a join move to that side; a filter that folds to true goes."""
    q = A.rebuilt(q, tuple(pushed_filters(c) for c in q.children()))
    if not isinstance(q, A.Filter):
        return q
    cond = folded(q.cond)
    if cond.op == "const" and cond.args[0] is True:
        return q.of
    if isinstance(q.of, A.And):
        needs = A.variables_of(cond)
        for side, other in (("left", "right"), ("right", "left")):
            inner = getattr(q.of, side)
            if needs <= A.strongly_bound(inner):
                return A.And(**{side: pushed_filters(A.Filter(inner, cond)), other: getattr(q.of, other)})
    if isinstance(q.of, A.Union):
        return A.Union(pushed_filters(A.Filter(q.of.left, cond)), pushed_filters(A.Filter(q.of.right, cond)))
    return replace(q, cond=cond)


def optimise(q: A.Query, row_of: dict[str, str] | None = None, sizes: dict[str, int] | None = None) -> A.Query:
    q = pushed_filters(q)
    q = star_collapse(q, row_of) if row_of else q
    return ordered(q, sizes) if sizes else q
