"""Reification: how a relationship and its source are laid out as triples, as patterns (for queries) and as data.

none: plain triples. quads: the source is a fourth column. statement: subject to source by ``p/x``, source to object by ``ps/x``, and
the direct edge x. standard: four triples that give the source a type, subject, predicate and object. direct: rows of wide tables; virtual, one scan
for a row's whole star, or materialised, a triple (row, table#column, value) for each cell.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from howprov.functions.formula import Expr
from howprov.plans import algebra as A

SCHEMES = ("quads", "statement", "standard", "direct")
STATEMENT, SUBJECT, PREDICATE, OBJECT, TYPE = "rdf:Statement", "rdf:subject", "rdf:predicate", "rdf:object", "rdf:type"


def reify(q: A.Triple | A.Rel, source: str, scheme: str) -> A.Query:
    """The pattern that also binds the relationship's source to ``source``."""
    u = A.Var(source)
    if q.u:  # its source is a variable already
        return A.Bind(q, Expr("var", (q.u.name,)), source)
    if isinstance(q, A.Rel):
        if scheme == "direct":
            return A.BGP(*[A.Triple(u, f"{q.table}#{c}", t) for c, t in q.args])
        return A.Rel(q.table, q.args, u)
    if scheme == "quads":
        return A.Triple(q.s, q.p, q.o, u)
    if scheme == "standard":
        return A.BGP(A.Triple(u, SUBJECT, q.s), A.Triple(u, PREDICATE, q.p), A.Triple(u, OBJECT, q.o), A.Triple(u, TYPE, STATEMENT))
    if scheme == "statement":
        if isinstance(q.p, A.Var):  # the two edges of a relationship share what follows their prefix
            edge_in, edge_out = A.Var(f"{source}_in"), A.Var(f"{source}_out")
            both = A.And(A.Triple(q.s, edge_in, u), A.Triple(u, edge_out, q.o))
            name = Expr("replace", (Expr("var", (edge_out.name,)), Expr("const", ("^ps/",)), Expr("const", ("",))))
            fits = Expr("and", (Expr("strstarts", (Expr("var", (edge_in.name,)), Expr("const", ("p/",)))), Expr("strstarts", (Expr("var", (edge_out.name,)), Expr("const", ("ps/",))))))
            return A.Select(tuple(sorted(A.in_scope(q) | {source})), A.Bind(A.Filter(both, fits), name, q.p.name))
        return A.And(A.Triple(q.s, f"p/{q.p}", u), A.Triple(u, f"ps/{q.p}", q.o))
    raise ValueError(f"no scheme {scheme}")


def _triples(quads: DataFrame, *rows: tuple) -> DataFrame:
    """One triple for each (s, p, o) expression triple, from one pass over quads."""
    parts = F.array(*[F.struct(a.alias("s"), b.alias("p"), c.alias("o")) for a, b, c in rows])
    return quads.select(F.explode(parts).alias("t")).select("t.*")


def encode(quads: DataFrame, scheme: str) -> DataFrame:
    """The reified graph of quads (s, p, o, g)."""
    s, p, o, g = (F.col(c) for c in "spog")
    if scheme == "none":
        return quads.select("s", "p", "o").distinct()
    if scheme == "quads":
        return quads.select("s", "p", "o", "g")
    if scheme == "statement":
        return _triples(quads, (s, F.concat(F.lit("p/"), p), g), (g, F.concat(F.lit("ps/"), p), o), (s, p, o))
    if scheme == "standard":
        return _triples(quads, (g, F.lit(SUBJECT), s), (g, F.lit(PREDICATE), p), (g, F.lit(OBJECT), o), (g, F.lit(TYPE), F.lit(STATEMENT)))
    raise ValueError(f"no scheme {scheme}")


def encode_direct(table: DataFrame, name: str) -> DataFrame:
    """Cells of a wide table with ``src`` as triples (src, name#column, value)."""
    cells = F.array(*[F.struct(F.lit(f"{name}#{c}").alias("p"), F.col(c).cast("string").alias("o")) for c in table.columns if c != "src"])
    return table.select(F.col("src").alias("s"), F.explode(cells).alias("t")).select("s", "t.p", "t.o").where("o is not null")


def unreify(graph: DataFrame, scheme: str) -> DataFrame:
    """s, p, o and the sorted array of all its sources."""
    if scheme == "quads":
        flat = graph
    elif scheme == "statement":
        ins = graph.where(F.startswith("p", F.lit("p/"))).select("s", F.substr("p", F.lit(3)).alias("p"), F.col("o").alias("g"))
        outs = graph.where(F.startswith("p", F.lit("ps/"))).select(F.col("s").alias("g"), F.substr("p", F.lit(4)).alias("p"), "o")
        flat = ins.join(outs, ["g", "p"])
    elif scheme == "standard":
        one = graph.where(F.col("p").isin(SUBJECT, PREDICATE, OBJECT)).groupBy(F.col("s").alias("g"))
        flat = one.agg(*[F.max(F.when(F.col("p") == x, F.col("o"))).alias(c) for c, x in (("s", SUBJECT), ("p", PREDICATE), ("o", OBJECT))])
    else:
        raise ValueError(f"no scheme {scheme}")
    return flat.groupBy("s", "p", "o").agg(F.array_sort(F.collect_set("g")).alias("sources"))
