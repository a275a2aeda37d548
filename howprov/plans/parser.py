"""Text syntax for queries: SELECT, WHERE, triples, UNION, MINUS, OPTIONAL, DIFF, FILTER, BIND, GROUP BY, HAVING, DISTINCT, ORDER BY, LIMIT, nested SELECT.

Names without brackets or quotes are constants as they stand, "..." are constants with blanks. A recursive descent over tokens; runs on the driver.
"""

from __future__ import annotations

import re

from howprov.functions.formula import Expr, bound, call, lift, var

from . import algebra as A

_TOKEN = re.compile(r'\s*(?:#[^\n]*\n\s*)*("(?:[^"\\]|\\.)*"|\?\w+|<[^<>\s=]+>|&&|\|\||!=|<=|>=|[{}().,;=<>!*/+]|-(?=\s)|-?\d+(?:\.\d+)?(?=[\s(){},;]|$)|[^\s{}().,;=<>!*]+(?:\.[^\s{}().,;=<>!*]+)*)')
_AGGREGATE = ("SUM", "COUNT", "MIN", "MAX", "AVG")


class SyntaxProblem(ValueError):
    pass


class _Parser:
    def __init__(self, text: str):
        self.tokens, at = [], 0
        text = text.rstrip()
        while at < len(text):
            m = _TOKEN.match(text, at)
            if not m:
                raise SyntaxProblem(f"unreadable at {text[at : at + 20]!r}")
            self.tokens.append(m[1])
            at = m.end()
        self.at = 0

    def peek(self, ahead: int = 0) -> str:
        return self.tokens[self.at + ahead] if self.at + ahead < len(self.tokens) else ""

    def word(self, *words: str) -> bool:
        """Takes the words if they come next, in any case."""
        if [self.peek(i).upper() for i in range(len(words))] == list(words):
            self.at += len(words)
            return True
        return False

    def take(self) -> str:
        self.at += 1
        return self.tokens[self.at - 1] if self.at <= len(self.tokens) else ""

    def need(self, token: str) -> None:
        if not self.word(token):
            raise SyntaxProblem(f"{token} expected before {self.peek()!r}")

    def query(self) -> A.Query:
        self.need("SELECT")
        distinct = self.word("DISTINCT")
        names: list[str] = []
        aggs: list[tuple] = []
        star = self.word("*")
        while not star and (self.peek().startswith("?") or self.peek() == "("):
            if self.peek().startswith("?"):
                names.append(self.take()[1:])
                continue
            self.need("(")
            f = self.take().upper()
            if f not in _AGGREGATE:
                raise SyntaxProblem(f"no aggregate {f}")
            self.need("(")
            kind = f.lower() + ("_distinct" if self.word("DISTINCT") else "")
            arg = None if self.word("*") else self.expression()
            self.need(")")
            self.need("AS")
            aggs.append((kind, arg, self.take()[1:]))
            self.need(")")
        self.word("WHERE")
        pattern = self.group()
        by: list[str] = []
        grouped = self.word("GROUP", "BY")
        while grouped and self.peek().startswith("?"):
            by.append(self.take()[1:])
        having = self.bracketed() if self.word("HAVING") else None
        order: list[tuple[str, bool]] = []
        if self.word("ORDER", "BY"):
            while self.peek().startswith("?") or self.peek().upper() in ("ASC", "DESC"):
                down = self.word("DESC")
                up = self.word("ASC")
                closed = (down or up) and self.word("(")
                order.append((self.take()[1:], not down))
                if closed:
                    self.need(")")
        limit = int(self.take()) if self.word("LIMIT") else None
        if aggs or grouped:
            out: A.Query = A.Group(tuple(by), tuple(aggs), pattern, having)
            if set(names) != set(by):
                out = A.Select((*names, *(n for _, _, n in aggs)), out)
        else:
            out = pattern if star else A.Select(tuple(names), pattern)
        return A.Modified(out, distinct, tuple(order), limit) if distinct or order or limit is not None else out

    def group(self) -> A.Query:
        self.need("{")
        if self.peek().upper() == "SELECT":
            inner = self.query()
            self.need("}")
            return inner
        out: A.Query = A.Empty()
        filters: list[Expr] = []

        def joined(a: A.Query, b: A.Query) -> A.Query:
            return b if isinstance(a, A.Empty) else A.And(a, b)

        while not self.word("}"):
            if self.word("."):
                continue
            if self.word("OPTIONAL"):
                out = A.Optional(out, *self.side())
            elif self.word("MINUS"):
                right, cond = self.side()
                out = A.Diff(out, right, cond, overlap=True)
            elif self.word("DIFF"):
                right, cond = self.side()
                out = A.Diff(out, right, cond)
            elif self.word("FILTER"):
                filters.append(self.bracketed())
            elif self.word("BIND"):
                self.need("(")
                e = self.expression()
                self.need("AS")
                out = A.Bind(out, e, self.take()[1:])
                self.need(")")
            elif self.peek() == "{":
                part = self.group()
                while self.word("UNION"):
                    part = A.Union(part, self.group())
                out = joined(out, part)
            elif not self.peek():
                raise SyntaxProblem("} expected")
            else:
                s = self.term()
                while True:
                    out = joined(out, A.Triple(s, self.term(), self.term()))
                    if not self.word(";"):
                        break
        for f in filters:
            out = A.Filter(out, f)
        return out

    def side(self) -> tuple[A.Query, Expr | None]:
        """A group at the right of OPTIONAL, MINUS or DIFF; a filter at its top that mentions outer variables is the operator's condition."""
        inner = self.group()
        cond = None
        while isinstance(inner, A.Filter) and not A.variables_of(inner.cond) <= A.in_scope(inner.of):
            cond = inner.cond if cond is None else cond & inner.cond
            inner = inner.of
        return inner, cond

    def term(self) -> A.Term:
        t = self.take()
        if not t or t in "{}().,;":
            raise SyntaxProblem(f"term expected, not {t!r}")
        return A.Var(t[1:]) if t.startswith("?") else t[1:-1] if t[0] in '"<' else t

    def bracketed(self) -> Expr:
        if self.peek() == "(":
            self.need("(")
            e = self.expression()
            self.need(")")
            return e
        return self.unary()

    def expression(self) -> Expr:
        e = self.conjunction()
        while self.word("||"):
            e = e | self.conjunction()
        return e

    def conjunction(self) -> Expr:
        e = self.comparison()
        while self.word("&&"):
            e = e & self.comparison()
        return e

    def comparison(self) -> Expr:
        e = self.sum()
        if self.peek() in ("=", "!=", "<", "<=", ">", ">="):
            op = self.take()
            return Expr(op, (e, self.sum()))
        if self.word("IN"):
            return call("in", e, *self.arguments())
        return e

    def sum(self) -> Expr:
        e = self.product()
        while self.peek() in ("+", "-"):
            e = Expr(self.take(), (e, self.product()))
        return e

    def product(self) -> Expr:
        e = self.unary()
        while self.peek() in ("*", "/"):
            e = Expr(self.take(), (e, self.unary()))
        return e

    def arguments(self) -> list[Expr]:
        self.need("(")
        out = []
        while not self.word(")"):
            out.append(self.expression())
            self.word(",")
        return out

    def unary(self) -> Expr:
        if self.word("!"):
            return ~self.unary()
        t = self.peek()
        if t == "(":
            return self.bracketed()
        t = self.take()
        if t.startswith("?"):
            return var(t[1:])
        if t.startswith('"'):
            return lift(t[1:-1])
        if re.fullmatch(r"-?\d+", t):
            return lift(int(t))
        if re.fullmatch(r"-?\d+\.\d+", t):
            return lift(float(t))
        if t.lower() in ("true", "false"):
            return lift(t.lower() == "true")
        if self.peek() == "(":
            args = self.arguments()
            return bound(args[0].args[0]) if t.lower() == "bound" else call(t.lower(), *args)
        return lift(t)


def parse(text: str) -> A.Query:
    p = _Parser(text)
    q = p.query()
    if p.peek():
        raise SyntaxProblem(f"left over: {p.peek()!r}")
    return q
