"""Selection formulas and functions. An unbound variable or an error is null; the logic of null is the logic of errors."""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

from .terms import node_key


@dataclass(frozen=True)
class Expr:
    op: str
    args: tuple

    def renamed(self, nu: Mapping[str, str]) -> Expr:
        if self.op == "var":
            return Expr("var", (nu.get(self.args[0], self.args[0]),))
        return Expr(self.op, tuple(a.renamed(nu) if isinstance(a, Expr) else a for a in self.args))

    def _with(self, op: str, other) -> Expr:
        return Expr(op, (self, lift(other)))

    def __and__(self, other) -> Expr:
        return self._with("and", other)

    def __or__(self, other) -> Expr:
        return self._with("or", other)

    def __invert__(self) -> Expr:
        return Expr("not", (self,))

    def __add__(self, other) -> Expr:
        return self._with("+", other)

    def __sub__(self, other) -> Expr:
        return self._with("-", other)

    def __mul__(self, other) -> Expr:
        return self._with("*", other)

    def __truediv__(self, other) -> Expr:
        return self._with("/", other)

    def eq(self, other) -> Expr:
        return self._with("=", other)

    def ne(self, other) -> Expr:
        return self._with("!=", other)

    def __lt__(self, other) -> Expr:
        return self._with("<", other)

    def __le__(self, other) -> Expr:
        return self._with("<=", other)

    def __gt__(self, other) -> Expr:
        return self._with(">", other)

    def __ge__(self, other) -> Expr:
        return self._with(">=", other)


def lift(x) -> Expr:
    return x if isinstance(x, Expr) else Expr("const", (x,))


def var(name: str) -> Expr:
    return Expr("var", (name,))


def bound(name: str) -> Expr:
    return Expr("bound", (var(name),))


def call(name: str, *args) -> Expr:
    return Expr(name, tuple(lift(a) for a in args))


def variables_of(e: Expr) -> frozenset[str]:
    if e.op == "var":
        return frozenset(e.args)
    return frozenset().union(*(variables_of(a) for a in e.args if isinstance(a, Expr)))


def _number(c: Column) -> Column:
    return c.try_cast("double")


_FUNCTIONS = {
    "=": lambda a, b: a == b,
    "!=": lambda a, b: a != b,
    "<": lambda a, b: a < b,
    "<=": lambda a, b: a <= b,
    ">": lambda a, b: a > b,
    ">=": lambda a, b: a >= b,
    "and": lambda a, b: a & b,
    "or": lambda a, b: a | b,
    "not": lambda a: ~a,
    "same": lambda a, b: a.eqNullSafe(b),
    "bound": lambda a: a.isNotNull(),
    "number": _number,
    "+": lambda a, b: F.try_add(a, b),
    "-": lambda a, b: F.try_subtract(a, b),
    "*": lambda a, b: F.try_multiply(a, b),
    "/": lambda a, b: F.try_divide(a, b),
    "abs": F.abs,
    "round": lambda a, *d: F.round(a),
    "ceil": F.ceil,
    "floor": F.floor,
    "if": lambda c, a, b: F.when(c.isNull(), F.lit(None)).when(c, a).otherwise(b),
    "coalesce": lambda *a: F.coalesce(*a),
    "concat": lambda *a: F.concat(*a),
    "str": lambda a: a.cast("string"),
    "iri": lambda a: a.cast("string"),
    "ucase": F.upper,
    "lcase": F.lower,
    "strlen": F.char_length,
    "substr": lambda a, i, *n: F.substring(a, i, *n) if n else F.substr(a, i),
    "replace": lambda a, x, y: F.regexp_replace(a, x, y),
    "contains": lambda a, b: F.contains(a, b),
    "strstarts": lambda a, b: F.startswith(a, b),
    "regex": lambda a, b: F.regexp_like(a, b),
    "in": lambda a, *b: a.isin(*b),
    "between": lambda a, x, y: (a >= x) & (a <= y),
    "year": F.year,
    "month": F.month,
    "day": F.dayofmonth,
    "timestamp": lambda a: a.try_cast("timestamp"),
    "date_diff": F.datediff,
    "json_value": lambda a, path: F.get_json_object(a, path),
    "encode_for_uri": lambda a: F.regexp_replace(F.regexp_replace(F.url_encode(a), r"\+", "%20"), r"\*", "%2A"),
}


def compile_expr(e: Expr, columns: Mapping[str, Column]) -> Column:
    """The expression over ``columns``; a variable that isn't there is unbound."""
    if e.op == "const":
        return F.lit(e.args[0])
    if e.op == "var":
        return columns.get(e.args[0], F.lit(None).cast("string"))
    if e.op == "key":
        return node_key([columns.get(n, F.lit(None).cast("string")) for n in e.args[1]], e.args[0])
    return _FUNCTIONS[e.op](*(compile_expr(a, columns) for a in e.args))


#: Aggregates as commutative monoids.
AGGREGATES = {
    "sum": lambda c: F.sum(c),
    "count": lambda c: F.count(c) if c is not None else F.count(F.lit(1)),
    "count_distinct": lambda c: F.count_distinct(c),
    "min": F.min,
    "max": F.max,
    "avg": F.avg,
}
