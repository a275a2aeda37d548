"""Rewritings that make a plain engine return provenance: extra, systematically named columns beside the answers.

``rewrite_flat`` serves monotone queries: a column for each pattern, a row for each derivation. ``rewrite_tree`` serves all
primitive queries: columns form a tree that follows the query, inner ones hold node keys that tell derivations apart.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import count

from howprov.functions.formula import Expr, bound, var
from howprov.sources.reify import reify

from . import algebra as A

#: Letters of provenance paths.
SUM, PLUS, TIMES, MINUS, LEAF = "S", "P", "T", "M", "L"


@dataclass
class Node:
    """A node of the polynomial tree: its column, its operator (last letter of the path) and its children."""

    path: str
    op: str
    children: list[Node] = field(default_factory=list)
    constant: bool = False  # a leaf that stands for 1, not for a source

    @property
    def column(self) -> str:
        return f"pv_{self.path}"

    def columns(self) -> list[str]:
        return [self.column, *(c for child in self.children for c in child.columns())]

    def walk(self):
        yield self
        for c in self.children:
            yield from c.walk()


@dataclass
class Rewritten:
    """The rewritten query, the answer's variables, and the tree (or, flat, the provenance columns)."""

    query: A.Query
    solution: list[str]
    tree: Node | None = None
    flat: list[str] = field(default_factory=list)


def path_of(column: str) -> list[str]:
    """The steps of a provenance column: operator letters with their branch digits."""
    steps, text = [], column.removeprefix("pv_")
    i = 0
    while i < len(text):
        if text[i] not in (SUM, PLUS, TIMES, MINUS, LEAF):
            raise ValueError(f"no operator at {text[i:]!r}")
        j = i + 1
        while j < len(text) and text[j].isdigit():
            j += 1
        if (text[i] in (PLUS, TIMES, MINUS)) != (j > i + 1) and j < len(text) or text[i] in (SUM, LEAF) and j > i + 1 or text[i] == LEAF and j < len(text):
            raise ValueError(f"branch of {text[i:]!r}")
        steps.append(text[i:j])
        i = j
    return steps


def key(names, mode: str) -> Expr:
    return Expr("key", (mode, tuple(sorted(names))))


def rewrite_flat(q: A.Query, scheme: str = "quads") -> Rewritten:
    """For monotone queries: every pattern gives one source column, the empty pattern one that stays empty, so that it doesn't count in the product."""
    if not A.is_monotone(q):
        raise ValueError("the flat rewriting needs a monotone query")
    fresh, prov = count(1), []

    def go(x: A.Query) -> A.Query:
        match x:
            case A.Triple() | A.Rel():
                name = f"pv_{next(fresh)}"
                prov.append(name)
                return reify(x, name, scheme)
            case A.Empty():
                name = f"pv_{next(fresh)}"
                prov.append(name)
                return A.Bind(x, Expr("str", (Expr("const", (None,)),)), name)  # a factor that isn't there
            case A.Select():
                before = len(prov)
                inner = go(x.of)
                return A.Select((*x.names, *prov[before:]), inner)
            case A.Group():
                raise ValueError("aggregates have a rewriting of their own")
        return A.rebuilt(x, tuple(go(c) for c in x.children()))

    out = go(q)
    solution = list(q.names) if isinstance(q, A.Select) else sorted(A.in_scope(q))
    return Rewritten(A.Select((*solution, *prov), out), solution, flat=prov)


def compat(nu: dict[str, str]) -> Expr | None:
    """The formula that a variable and its renamed twin agree: equal, or one of them unbound."""
    out = None
    for a, b in sorted(nu.items()):
        one = var(a).eq(var(b)) | ~bound(a) | ~bound(b)
        out = one if out is None else out & one
    return out


def rewrite_tree(q: A.Query, scheme: str = "quads", key_mode: str = "digest", fused: bool = True) -> Rewritten:
    """For all queries but aggregates. ``fused`` reads each side of an OPTIONAL once; without it OPTIONAL is first put in primitive form."""
    source = q if fused else A.normalise(q)
    names = count(1)

    def bind_key(x: A.Query, scope, path: str) -> A.Query:
        return A.Bind(x, key(scope, key_mode), f"pv_{path}")

    def outer(left: A.Query, left_tree: Node, right: A.Query, right_tree: Node, x: A.Diff | A.Optional) -> A.Query:
        """Left joined with right, of which only provenance is kept; variables that left may leave unbound are renamed apart."""
        shared = A.in_scope(x.left) & A.in_scope(x.right)
        risky = sorted(shared - (A.strongly_bound(x.left) & A.strongly_bound(x.right)))
        mentioned = A.variables_of(x.cond) if x.cond else frozenset()
        nu = {n: f"_v{next(names)}_{n}" for n in risky}
        cond = compat(nu)
        if x.cond:
            own = {n: nu.get(n, n) for n in mentioned}
            cond_x = _either(x.cond, {n: own[n] for n in mentioned if n in nu})
            cond = cond_x if cond is None else cond & cond_x
        if getattr(x, "overlap", False) and not (shared - set(risky)):
            both = None
            for a, b in nu.items():
                one = bound(a) & bound(b)
                both = one if both is None else both | one
            cond = both if cond is None else cond & both if both is not None else cond
        right = A.rename_vars(right, nu)
        keep = {n for n in shared if n not in nu} | set(nu.values()) | (mentioned & A.in_scope(x.right) - shared)
        hidden = A.Select((*sorted(keep), *right_tree.columns()), right)
        return A.Optional(left, hidden, cond)

    def go(x: A.Query, z: str) -> tuple[A.Query, Node]:
        match x:
            case A.Empty():
                path = f"{z}{LEAF}"
                return A.Bind(x, Expr("const", ("1",)), f"pv_{path}"), Node(path, LEAF, constant=True)
            case A.Triple() | A.Rel():
                path = f"{z}{SUM}"
                leaf = Node(f"{path}{LEAF}", LEAF)
                return bind_key(reify(x, leaf.column, scheme), A.in_scope(x), path), Node(path, SUM, [leaf])
            case A.And() | A.Union():
                op = TIMES if isinstance(x, A.And) else PLUS
                a, ta = go(x.left, f"{z}{op}1")
                b, tb = go(x.right, f"{z}{op}2")
                return bind_key(type(x)(a, b), A.in_scope(x), f"{z}{op}"), Node(f"{z}{op}", op, [ta, tb])
            case A.Diff():
                if x.overlap and not A.in_scope(x.left) & A.in_scope(x.right):
                    return go(x.left, z)
                a, ta = go(x.left, f"{z}{MINUS}1")
                b, tb = go(x.right, f"{z}{MINUS}2{SUM}")
                joined = outer(a, ta, b, tb, x)
                over = Node(f"{z}{MINUS}2{SUM}", SUM, [tb])
                right_key = Expr("if", (bound(tb.column), key(A.in_scope(x), key_mode), Expr("const", (None,))))
                joined = A.Bind(bind_key(joined, A.in_scope(x), f"{z}{MINUS}"), right_key, over.column)
                keep = (*sorted(A.in_scope(x)), f"pv_{z}{MINUS}", *ta.columns(), *over.columns())
                return A.Select(keep, joined), Node(f"{z}{MINUS}", MINUS, [ta, over])
            case A.Optional():
                joined = A.And(x.left, x.right)
                return go(A.Union(A.Filter(joined, x.cond) if x.cond else joined, A.Diff(x.left, x.right, x.cond)), z)
            case A.Select():
                inner, t = go(x.of, f"{z}{SUM}")
                return A.Select((*x.names, f"pv_{z}{SUM}", *t.columns()), bind_key(inner, x.names, f"{z}{SUM}")), Node(f"{z}{SUM}", SUM, [t])
            case A.Filter():
                inner, t = go(x.of, z)
                return A.Filter(inner, x.cond), t
            case A.Bind():
                inner, t = go(x.of, z)
                return A.Bind(inner, x.expr, x.var), t
            case A.Modified():
                return go(x.of, z)
        raise ValueError(f"no tree rewriting for {type(x).__name__}")

    out, tree = go(source, "")
    solution = list(q.names) if isinstance(q, A.Select) else sorted(A.in_scope(q))
    return Rewritten(A.Select((*solution, *tree.columns()), out), solution, tree)


def _either(cond: Expr, twins: dict[str, str]) -> Expr:
    """cond over the joined mapping: a renamed variable has the value of whichever twin is bound."""
    if cond.op == "var":
        n = cond.args[0]
        return Expr("coalesce", (var(n), var(twins[n]))) if n in twins else cond
    return Expr(cond.op, tuple(_either(a, twins) if isinstance(a, Expr) else a for a in cond.args))
