"""Queries as trees, and what can be told of them without data: scopes, strongly bound variables, monotonicity, normal forms."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field, replace

from howprov.functions.formula import Expr, variables_of


@dataclass(frozen=True)
class Var:
    name: str


Term = Var | str


def v(name: str) -> Var:
    return Var(name)


class Query:
    """Base of all nodes; ``children`` are sub-queries."""

    def children(self) -> tuple[Query, ...]:
        return ()


@dataclass(frozen=True)
class Empty(Query):
    """The empty pattern: one mapping that binds nothing."""


@dataclass(frozen=True)
class Triple(Query):
    s: Term
    p: Term
    o: Term
    u: Var | None = None  # the source, where the graph has it as a fourth column

    def terms(self) -> dict[str, Term]:
        return {"s": self.s, "p": self.p, "o": self.o} | ({"g": self.u} if self.u else {})


@dataclass(frozen=True)
class Rel(Query):
    """An n-ary relationship: columns of a wide table, matched in one scan; ``u`` is the row's source."""

    table: str
    args: tuple[tuple[str, Term], ...]
    u: Var | None = None


@dataclass(frozen=True)
class And(Query):
    left: Query
    right: Query

    def children(self):
        return self.left, self.right


@dataclass(frozen=True)
class Union(Query):
    left: Query
    right: Query

    def children(self):
        return self.left, self.right


@dataclass(frozen=True)
class Diff(Query):
    """Left mappings without a compatible right one [whose union satisfies cond]. ``overlap`` makes it MINUS: a shared variable must be bound in both."""

    left: Query
    right: Query
    cond: Expr | None = None
    overlap: bool = False

    def children(self):
        return self.left, self.right


@dataclass(frozen=True)
class Optional(Query):
    left: Query
    right: Query
    cond: Expr | None = None

    def children(self):
        return self.left, self.right


@dataclass(frozen=True)
class Filter(Query):
    of: Query
    cond: Expr

    def children(self):
        return (self.of,)


@dataclass(frozen=True)
class Bind(Query):
    of: Query
    expr: Expr
    var: str

    def children(self):
        return (self.of,)


@dataclass(frozen=True)
class Select(Query):
    names: tuple[str, ...]
    of: Query

    def children(self):
        return (self.of,)


@dataclass(frozen=True)
class Group(Query):
    """Aggregates (function, argument or None, output name) by the variables ``names``."""

    names: tuple[str, ...]
    aggs: tuple[tuple[str, Expr | None, str], ...]
    of: Query
    having: Expr | None = None

    def children(self):
        return (self.of,)


@dataclass(frozen=True)
class Modified(Query):
    """Solution modifiers at the top of a query."""

    of: Query
    distinct: bool = False
    order: tuple[tuple[str, bool], ...] = field(default=())
    limit: int | None = None

    def children(self):
        return (self.of,)


def Minus(left: Query, right: Query) -> Diff:
    return Diff(left, right, overlap=True)


def DiffIf(left: Query, right: Query, cond: Expr) -> Diff:
    return Diff(left, right, cond)


def OptionalIf(left: Query, right: Query, cond: Expr) -> Optional:
    return Optional(left, right, cond)


def BGP(*patterns: Query) -> Query:
    """A set of patterns as a left-deep chain of joins."""
    out: Query = Empty()
    for i, p in enumerate(patterns):
        out = p if i == 0 else And(out, p)
    return out


def walk(q: Query) -> Iterator[Query]:
    yield q
    for c in q.children():
        yield from walk(c)


def rebuilt(q: Query, children: tuple[Query, ...]) -> Query:
    """q with other sub-queries."""
    if not children:
        return q
    return replace(q, **dict(zip(("left", "right") if len(children) == 2 else ("of",), children, strict=True)))


def by_subject(patterns: list[Query]) -> list[list[Triple]] | None:
    """Triple patterns by their subjects, where two subjects with several patterns each share two variables or more; None otherwise."""
    if not all(isinstance(t, Triple) and isinstance(t.p, str) for t in patterns):
        return None
    groups: dict[Term, list[Triple]] = {}
    for t in patterns:
        groups.setdefault(t.s, []).append(t)
    scopes = [frozenset().union(*(in_scope(t) for t in x)) for x in groups.values() if len(x) > 1]
    return list(groups.values()) if any(len(a & b) > 1 for i, a in enumerate(scopes) for b in scopes[:i]) else None


def _vars(terms) -> frozenset[str]:
    return frozenset(t.name for t in terms if isinstance(t, Var))


def in_scope(q: Query) -> frozenset[str]:
    """Variables that a mapping of q may bind."""
    match q:
        case Triple():
            return _vars(q.terms().values())
        case Rel():
            return _vars([t for _, t in q.args] + ([q.u] if q.u else []))
        case And() | Union() | Optional():
            return in_scope(q.left) | in_scope(q.right)
        case Diff():
            return in_scope(q.left)
        case Filter() | Modified():
            return in_scope(q.of)
        case Bind():
            return in_scope(q.of) | {q.var}
        case Select():
            return frozenset(q.names)
        case Group():
            return frozenset(q.names) | {n for _, _, n in q.aggs}
    return frozenset()


def _implied(cond: Expr) -> frozenset[str]:
    """Variables that must be bound where cond is true."""
    if cond.op == "and":
        return _implied(cond.args[0]) | _implied(cond.args[1])
    if cond.op == "or":
        return _implied(cond.args[0]) & _implied(cond.args[1])
    if cond.op == "bound":
        return frozenset((cond.args[0].args[0],))
    if cond.op in ("=", "<", "<=", ">", ">=", "!=", "in", "contains", "strstarts", "regex"):
        return frozenset(a.args[0] for a in cond.args if isinstance(a, Expr) and a.op == "var")
    return frozenset()


def strongly_bound(q: Query) -> frozenset[str]:
    """Variables that every mapping of q binds; a sound approximation."""
    match q:
        case Triple() | Rel():
            return in_scope(q)
        case And():
            return strongly_bound(q.left) | strongly_bound(q.right)
        case Union():
            return strongly_bound(q.left) & strongly_bound(q.right)
        case Diff() | Optional():
            return strongly_bound(q.left)
        case Filter():
            return strongly_bound(q.of) | (_implied(q.cond) & in_scope(q.of))
        case Bind():
            return strongly_bound(q.of) | ({q.var} if q.expr.op in ("const", "key") and q.expr.args[0] is not None else frozenset())
        case Select():
            return strongly_bound(q.of) & frozenset(q.names)
        case Group():
            return strongly_bound(q.of) & frozenset(q.names)
        case Modified():
            return strongly_bound(q.of)
    return frozenset()


def is_monotone(q: Query) -> bool:
    return not any(isinstance(n, Diff | Optional) for n in walk(q))


def has_aggregates(q: Query) -> bool:
    return any(isinstance(n, Group) for n in walk(q))


def _renamed_term(t: Term, nu: dict[str, str]) -> Term:
    return Var(nu.get(t.name, t.name)) if isinstance(t, Var) else t


def rename_vars(q: Query, nu: dict[str, str]) -> Query:
    """q with the variables of nu renamed everywhere; new names must be fresh."""
    match q:
        case Triple():
            return Triple(*(_renamed_term(t, nu) for t in (q.s, q.p, q.o)), _renamed_term(q.u, nu) if q.u else None)
        case Rel():
            return Rel(q.table, tuple((c, _renamed_term(t, nu)) for c, t in q.args), _renamed_term(q.u, nu) if q.u else None)
        case Diff() | Optional():
            return replace(q, left=rename_vars(q.left, nu), right=rename_vars(q.right, nu), cond=q.cond.renamed(nu) if q.cond else None)
        case Filter():
            return Filter(rename_vars(q.of, nu), q.cond.renamed(nu))
        case Bind():
            return Bind(rename_vars(q.of, nu), q.expr.renamed(nu), nu.get(q.var, q.var))
        case Select():
            return Select(tuple(nu.get(n, n) for n in q.names), rename_vars(q.of, nu))
        case Group():
            aggs = tuple((f, e.renamed(nu) if e else None, nu.get(n, n)) for f, e, n in q.aggs)
            return Group(tuple(nu.get(n, n) for n in q.names), aggs, rename_vars(q.of, nu), q.having.renamed(nu) if q.having else None)
        case Modified():
            return replace(q, of=rename_vars(q.of, nu), order=tuple((nu.get(n, n), up) for n, up in q.order))
    return rebuilt(q, tuple(rename_vars(c, nu) for c in q.children()))


def problematic(left: Query, right: Query) -> frozenset[str]:
    """Shared variables that the left side may leave unbound: a plain left join would let the right side bind them."""
    return in_scope(left) & in_scope(right) - strongly_bound(left)


def normalise(q: Query) -> Query:
    """OPTIONAL in primitive form, (P1 AND P2) UNION (P1 DIFF P2); a chain of k of them is copied 2^k times, so execution uses the fused form instead."""
    q = rebuilt(q, tuple(normalise(c) for c in q.children()))
    if isinstance(q, Optional):
        joined = And(q.left, q.right)
        return Union(Filter(joined, q.cond) if q.cond else joined, Diff(q.left, q.right, q.cond))
    if isinstance(q, Diff) and q.overlap and not in_scope(q.left) & in_scope(q.right):
        return q.left
    return q


def conditions_of(q: Query) -> frozenset[str]:
    """Variables that filters and conditions of q mention."""
    out: frozenset[str] = frozenset()
    for n in walk(q):
        cond = getattr(n, "cond", None)
        out |= variables_of(cond) if cond else frozenset()
    return out
