"""Conjunctive queries and their unions as SQL over one relation for each predicate.

This is the relational way to provenance: joins of per-predicate tables, sums of products spelled out. ``dialect`` is spark (the baseline
runs it by ``spark.sql``) or duckdb (tests).
"""

from __future__ import annotations

from collections.abc import Callable

from . import algebra as A

_PRODUCT = {"spark": "array_join(array_sort(array({})), '*')", "duckdb": "array_to_string(list_sort([{}]), '*')"}
_SUM = {"spark": "array_join(array_sort(collect_list(mono)), ' + ')", "duckdb": "string_agg(mono, ' + ' ORDER BY mono)"}


def _patterns(q: A.Query) -> tuple[list[A.Triple], list[tuple[str, str]]]:
    """Triple patterns and the pairs of variables that must differ."""
    match q:
        case A.Triple():
            return [q], []
        case A.And():
            a, b = _patterns(q.left), _patterns(q.right)
            return a[0] + b[0], a[1] + b[1]
        case A.Filter() if q.cond.op == "!=":
            got = _patterns(q.of)
            return got[0], got[1] + [(q.cond.args[0].args[0], q.cond.args[1].args[0])]
    raise ValueError(f"no SQL form for {type(q).__name__}")


def conjunctive(q: A.Query, relation: Callable[[str], str], dialect: str, names: list[str] | None = None) -> str:
    """SELECT names, mono of a conjunctive query. ``relation`` gives the SQL of a predicate's (s, o, u)."""
    if isinstance(q, A.Select):
        return conjunctive(q.of, relation, dialect, list(q.names) if names is None else names)
    if isinstance(q, A.Union):
        names = names or sorted(A.in_scope(q))
        return f"{conjunctive(q.left, relation, dialect, names)} UNION ALL {conjunctive(q.right, relation, dialect, names)}"
    triples, apart = _patterns(q)
    where: dict[str, str] = {}
    tables, conds = [], []
    for i, t in enumerate(triples):
        tables.append(f"{relation(t.p)} t{i}")
        for col, term in (("s", t.s), ("o", t.o)):
            here = f"t{i}.{col}"
            if not isinstance(term, A.Var):
                conds.append(f"{here} = '{term}'")
            elif term.name in where:
                conds.append(f"{here} = {where[term.name]}")
            else:
                where[term.name] = here
    conds += [f"{where[a]} <> {where[b]}" for a, b in apart]
    names = names or sorted(A.in_scope(q))
    mono = _PRODUCT[dialect].format(", ".join(f"t{i}.u" for i in range(len(triples))))
    if dialect == "spark" and (groups := A.by_subject(triples)):  # subjects that share several variables are joined as wholes
        at = {id(t): x for t, x in zip(triples, tables, strict=True)}
        tables = [at[id(x[0])] if len(x) == 1 else f"({' CROSS JOIN '.join(at[id(t)] for t in x)})" for x in groups]
    return f"SELECT {', '.join(f'{where[n]} AS {n}' for n in names)}, {mono} AS mono FROM {', '.join(tables)}" + (f" WHERE {' AND '.join(conds)}" if conds else "")


def how_sql(q: A.Query, relation: Callable[[str], str], dialect: str) -> str:
    names = list(q.names) if isinstance(q, A.Select) else sorted(A.in_scope(q))
    keys = ", ".join(names)
    return f"SELECT {keys}, {_SUM[dialect]} AS poly FROM ({conjunctive(q, relation, dialect)}) m GROUP BY {keys}"


def from_tables(predicate: str) -> str:
    """A predicate's relation straight from the given tables."""
    from howprov.sources.kg import PREDICATES

    table, s, o, g = PREDICATES[predicate]
    return f"(SELECT {s} AS s, {o} AS o, {g} AS u FROM {table})"
