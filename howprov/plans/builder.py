"""A fluent way to write queries: match(...).optional(...).minus(...).where(...).select(...)."""

from __future__ import annotations

from dataclasses import dataclass

from howprov.functions.formula import Expr

from . import algebra as A


def term(t: str | A.Var) -> A.Term:
    return A.Var(t[1:]) if isinstance(t, str) and t.startswith("?") else t


def pattern(*triples: tuple[str, str, str]) -> A.Query:
    return A.BGP(*[A.Triple(*(term(x) for x in t)) for t in triples])


@dataclass(frozen=True)
class Builder:
    """``query`` is the tree so far; every step gives a new builder. Steps take triples, or another builder."""

    query: A.Query

    @staticmethod
    def _tree(parts: tuple) -> A.Query:
        return parts[0].query if len(parts) == 1 and isinstance(parts[0], Builder) else pattern(*parts)

    def match(self, *parts) -> Builder:
        return Builder(A.And(self.query, self._tree(parts)))

    def union(self, *parts) -> Builder:
        return Builder(A.Union(self.query, self._tree(parts)))

    def optional(self, *parts, cond: Expr | None = None) -> Builder:
        return Builder(A.Optional(self.query, self._tree(parts), cond))

    def diff(self, *parts, cond: Expr | None = None) -> Builder:
        return Builder(A.Diff(self.query, self._tree(parts), cond))

    def minus(self, *parts) -> Builder:
        return Builder(A.Minus(self.query, self._tree(parts)))

    def where(self, cond: Expr) -> Builder:
        return Builder(A.Filter(self.query, cond))

    def bind(self, expr: Expr, name: str) -> Builder:
        return Builder(A.Bind(self.query, expr, name))

    def select(self, *names: str) -> Builder:
        return Builder(A.Select(tuple(n.removeprefix("?") for n in names), self.query))

    def group(self, names: tuple[str, ...], *aggs: tuple, having: Expr | None = None) -> Builder:
        return Builder(A.Group(tuple(n.removeprefix("?") for n in names), aggs, self.query, having))


def match(*parts) -> Builder:
    return Builder(Builder._tree(parts))
