"""Provenance tables and their decoding into polynomials.

Flat tables: a product across each row, a sum over each answer's rows. Trees: from the leaves up, one grouping by node key for each
level; a node is decoded once however many answers use it. ``strategy='group'`` instead gathers an answer's rows and decodes them in one
Arrow-batched kernel, for small answers.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from howprov.functions import poly, semiring
from howprov.plans.rewrite import LEAF, MINUS, PLUS, SUM, TIMES, Node, Rewritten

from .annotated import k_diff, k_optional
from .evaluate import Graph, evaluate, paired_keys


@dataclass
class PTable:
    """Rows of answers and provenance columns; ``tree`` names what the columns mean, also those that are empty."""

    df: DataFrame
    solution: list[str]
    tree: Node

    def prefix(self, path: str) -> list[str]:
        """Provenance columns at or below a path."""
        return [c for c in self.tree.columns() if c.startswith(f"pv_{path}")]

    def restrict(self, column: str, value: str) -> PTable:
        return PTable(self.df.where(F.col(column) == value), self.solution, self.tree)

    def values(self, column: str) -> DataFrame:
        return self.df.select(column).where(F.col(column).isNotNull()).distinct()

    def project(self, cols: list[str]) -> DataFrame:
        return self.df.select(*cols).distinct()


def subtable(pt: PTable, path: str) -> PTable:
    """The part below a node, with its column names shortened by what leads there; rows that don't have the node are gone."""
    node = next(n for n in pt.tree.walk() if n.path == path)

    def moved(n: Node) -> Node:
        return Node(n.path[len(path) - 1 :] if n.path != path else n.op, n.op, [moved(c) for c in n.children], n.constant)

    cols = [F.col(c).alias(f"pv_{m}") for c, m in zip(node.columns(), [x.path for x in moved(node).walk()], strict=True)]
    return PTable(pt.df.where(F.col(node.column).isNotNull()).select(*pt.solution, *cols).distinct(), pt.solution, moved(node))


def provenance_table(rewritten: Rewritten, graph: Graph) -> PTable:
    return PTable(evaluate(rewritten.query, graph), rewritten.solution, rewritten.tree)


def validate(pt: PTable) -> DataFrame:
    """Violations: a child that is there without its parent, or an answer with more than one root key."""
    out = pt.df.groupBy(*pt.solution).agg(F.count_distinct(pt.tree.column).alias("n")).where("n > 1").select(F.lit(pt.tree.path).alias("path"), F.lit("several roots").alias("problem"), F.col("n").cast("long").alias("rows")) if pt.tree.op != SUM or pt.solution else None
    for node in pt.tree.walk():
        for child in node.children:
            bad = pt.df.where(F.col(child.column).isNotNull() & F.col(node.column).isNull()).agg(F.count(F.lit(1)).alias("rows")).where("rows > 0")
            bad = bad.select(F.lit(child.path).alias("path"), F.lit("no parent").alias("problem"), F.col("rows").cast("long"))
            out = bad if out is None else out.unionByName(bad)
    return out


def decode_flat(df: DataFrame, solution: list[str], provenance: list[str]) -> DataFrame:
    """solution and ``poly``: columns that a row doesn't fill are left out of its product."""
    factors = F.array_sort(F.array_compact(F.array(*[poly.name(F.col(c)) for c in provenance])))
    row = df.select(*solution, F.when(F.size(factors) == 0, F.lit(poly.ONE)).otherwise(F.array_join(factors, "*")).alias("_t"))
    gathered = row.groupBy(*solution) if solution else row
    return gathered.agg(F.array_join(F.array_sort(F.collect_list("_t")), " + ").alias("poly"))


def _children(pt: PTable, node: Node, child: Node) -> DataFrame:
    return pt.df.select(F.col(node.column).alias("key"), F.col(child.column).alias("child")).where(F.col("key").isNotNull() & F.col("child").isNotNull()).distinct()


def _leaf(node: Node, c: Column) -> Column:
    return poly.constant(poly.ONE) if node.constant else poly.atom(c)


def _decoded(pt: PTable, node: Node, product: str) -> DataFrame:
    """key, x: the polynomial of each of the node's keys."""
    if node.op == LEAF:
        c = F.col(node.column)
        return pt.df.select(c.alias("key")).where(c.isNotNull()).distinct().select("key", _leaf(node, F.col("key")).alias("x"))
    if node.op == SUM:
        (child,) = node.children
        edges = _children(pt, node, child)
        if child.op == LEAF:
            return edges.groupBy("key").agg(poly.plus_agg(_leaf(child, F.col("child"))).alias("x"))
        below = _decoded(pt, child, product).withColumnRenamed("key", "child")
        return edges.join(below, "child").groupBy("key").agg(poly.plus_agg(F.col("x")).alias("x"))
    left, right = node.children
    a = _decoded(pt, left, product).select(F.col("key").alias("lk"), F.col("x").alias("lx"))
    b = _decoded(pt, right, product).select(F.col("key").alias("rk"), F.col("x").alias("rx"))
    if node.op == TIMES:
        if product == "cross":  # every left key with every right key of the node, also pairs that no row has
            pairs = _children(pt, node, left).withColumnRenamed("child", "lk").join(_children(pt, node, right).withColumnRenamed("child", "rk"), "key")
        else:
            pairs = pt.df.select(F.col(node.column).alias("key"), F.col(left.column).alias("lk"), F.col(right.column).alias("rk")).where(F.col("key").isNotNull() & F.col("lk").isNotNull() & F.col("rk").isNotNull()).distinct()
        return pairs.join(a, "lk").join(b, "rk").groupBy("key").agg(poly.plus_agg(poly.times(F.col("lx"), F.col("rx"))).alias("x"))
    mine = _children(pt, node, left).withColumnRenamed("child", "lk").join(a, "lk").select("key", "lx")
    theirs = _children(pt, node, right).withColumnRenamed("child", "rk").join(b, "rk").select("key", "rx")
    combine = poly.plus if node.op == PLUS else poly.minus
    both = mine.join(theirs, "key", "full" if node.op == PLUS else "left")
    zero = poly.constant(poly.ZERO)
    return both.select("key", combine(F.coalesce("lx", zero), F.coalesce("rx", zero)).alias("x"))


def decode_tree(pt: PTable, strategy: str = "levels", product: str = "observed", as_text: bool = True) -> DataFrame:
    """solution and ``poly``. ``product='cross'`` multiplies all keys of a node's sides, which is wrong where sides are partly bound.

    Every node reads the table, so it is kept once it has been computed (lost parts are computed anew) and the query runs once."""
    if strategy == "group":
        return _decode_groups(pt)
    pt = PTable(pt.df.persist(), pt.solution, pt.tree)
    roots = pt.df.select(*pt.solution, F.col(pt.tree.column).alias("_key")).where(F.col("_key").isNotNull()).distinct()
    out = roots.join(_decoded(pt, pt.tree, product).select(F.col("key").alias("_key"), F.col("x").alias("_x")), "_key")
    return out.select(*pt.solution, (poly.text(F.col("_x")) if as_text else F.col("_x")).alias("poly"))


def _decode_groups(pt: PTable) -> DataFrame:
    cols = pt.tree.columns()
    tree = pt.tree

    def of(node: Node, rows: list[dict]) -> poly.Tree:
        if node.op == LEAF:
            return ("a", poly.ONE if node.constant else poly.escaped(rows[0][node.column]))
        zero = ("a", poly.ZERO)

        def below(child: Node, some: list[dict]) -> Iterator[poly.Tree]:
            by: dict = {}
            for r in some:
                if r[child.column] is not None:
                    by.setdefault(r[child.column], []).append(r)
            for k in sorted(by):
                yield of(child, by[k])

        if node.op == SUM:
            parts = list(below(node.children[0], rows))
            return ("+", parts) if len(parts) > 1 else parts[0] if parts else zero
        left, right = node.children
        if node.op == TIMES:
            pairs = {(r[left.column], r[right.column]) for r in rows if r[left.column] is not None and r[right.column] is not None}
            parts = [("*", [of(left, [r for r in rows if r[left.column] == a]), of(right, [r for r in rows if r[right.column] == b])]) for a, b in sorted(pairs)]
            return ("+", parts) if len(parts) > 1 else parts[0] if parts else zero
        a = next(below(left, rows), zero)
        b = next(below(right, rows), zero)
        if node.op == PLUS:
            some = [x for x in (a, b) if x != zero]
            return ("+", some) if len(some) > 1 else some[0] if some else zero
        return ("-", a, b)

    @F.pandas_udf("string")
    def decode(groups: pd.Series) -> pd.Series:
        return groups.map(lambda g: poly.show(of(tree, [dict(zip(cols, r, strict=True)) for r in g])))

    packed = F.array(*[F.col(c).cast("string") for c in cols])
    grouped = pt.df.where(F.col(tree.column).isNotNull()).groupBy(*pt.solution).agg(F.collect_set(packed).alias("_g"))
    return grouped.select(*pt.solution, decode("_g").alias("poly"))


def decode_naive(pt: PTable) -> DataFrame:
    """The unsound reading of a difference: subtract row by row, then add up. Kept to show that it is wrong."""
    left, right = pt.tree.children
    leaves = lambda n: [x.column for x in n.walk() if x.op == LEAF]
    join = lambda cols: F.array_join(F.array_sort(F.array_compact(F.array(*[F.col(c) for c in cols]))), "*")
    a, b = join(leaves(left)), join(leaves(right))
    row = pt.df.select(*pt.solution, F.concat(F.lit("("), a, F.lit(" - "), F.when(b == "", F.lit(poly.ZERO)).otherwise(b), F.lit(")")).alias("_t")).distinct()
    return row.groupBy(*pt.solution).agg(F.array_join(F.array_sort(F.collect_list("_t")), " + ").alias("poly"))


def guarded(decoded: DataFrame, max_terms: int) -> DataFrame:
    """``poly`` cut to its first ``max_terms`` terms, with n_terms and truncated. A view for people; nothing is computed from it."""
    parts = poly.kernel(lambda t: [poly.show(x) for x in t[1]] if t[0] == "+" else [poly.show(t)], "array<string>")(F.col("poly"))
    decoded, parts = decoded.withColumn("_parts", parts), F.col("_parts")
    return _truncated(decoded, parts, max_terms).drop("_parts")


def _truncated(decoded: DataFrame, parts: Column, max_terms: int) -> DataFrame:
    return decoded.withColumn("n_terms", F.size(parts).cast("long")).withColumn("truncated", F.size(parts) > max_terms).withColumn("poly", F.when(F.size(parts) > max_terms, F.array_join(F.slice(parts, 1, max_terms), " + ")).otherwise(F.col("poly")))


def estimated_terms(q, graph: Graph, fraction: float = 0.01, seed: int = 1) -> DataFrame:
    """One row: about how many derivations and answers q has, and the derivations of the largest answer, from a hash sample of answers.

    A sample of answers keeps each whole, so sizes of single answers aren't scaled; counts are. It decides between text and the long form, never what is returned.
    """
    from howprov.plans import algebra as A

    names = list(q.names) if isinstance(q, A.Select) else sorted(A.in_scope(q))
    rows = evaluate(q, graph).where(F.pmod(F.xxhash64(F.lit(seed), *names), F.lit(1_000_000)) < int(fraction * 1_000_000))
    per = rows.groupBy(*names).agg(F.count(F.lit(1)).alias("n"))
    return per.agg((F.coalesce(F.sum("n"), F.lit(0)) / fraction).cast("long").alias("derivations"), (F.count(F.lit(1)) / fraction).cast("long").alias("answers"), F.coalesce(F.max("n"), F.lit(0)).alias("largest"))


def specialise(decoded: DataFrame, k, kind: str, valuation: dict[str, object] | None = None, default: object = None) -> DataFrame:
    """decoded with ``k``: each polynomial in a Python semiring, sources valued by ``valuation`` or ``default``."""
    given = valuation or {}
    return decoded.withColumn("k", poly.kernel(lambda t: poly.evaluate(t, lambda s: given.get(s, k.one if default is None else default), k), kind)(F.col("poly")))


#: How values of one product are multiplied over rows, by semiring, and what an exponent or a coefficient does to a value.
PRODUCTS = {"bag": lambda c: F.round(F.product(c)).cast("long"), "boolean": F.bool_and, "cost": F.sum, "trust": F.product, "confidence": F.min}


def specialise_long(long: DataFrame, keys: list[str], K, valuation: DataFrame) -> DataFrame:
    """keys and ``k`` from polynomials in long form and a valuation table (src, k): joins and groupings only, nothing of either reaches the driver.

    A monomial is its sources' product, times one minus each of the products that it excludes. Excluded parts that aren't products of sources (``nested``) can't be told so and give null.
    """
    power = {"bag": lambda k: F.pow(k, F.col("exponent")), "trust": lambda k: F.pow(k, F.col("exponent")), "cost": lambda k: k * F.col("exponent")}.get(K.name, lambda k: k)
    valued = long.join(valuation.select(F.col("src").alias("source"), F.col("k")), "source", "left")
    valued = valued.withColumn("k", F.when(F.col("nested").isNotNull(), F.lit(None)).otherwise(power(F.coalesce("k", K.one))))
    whole = lambda c: F.when(F.count(F.when(F.col("nested").isNotNull(), 1)) == 0, PRODUCTS[K.name](c))
    parts = valued.groupBy(*keys, "monomial", "coefficient", "excluded", "term").agg(whole(F.col("k")).alias("k"))
    parts = parts.withColumn("k", F.when(~F.col("excluded"), F.col("k")).otherwise(F.when(F.col("k").isNotNull(), K.minus(K.one, F.col("k")))))
    mono = parts.groupBy(*keys, "monomial", "coefficient").agg(F.when(F.count("k") == F.count(F.lit(1)), PRODUCTS[K.name](F.col("k"))).alias("k"))
    mono = mono.withColumn("k", F.col("k") * F.col("coefficient")) if K.name == "bag" else mono
    return mono.groupBy(*keys).agg(F.when(F.count("k") == F.count(F.lit(1)), K.total(F.col("k"))).alias("k"))


def probabilities(decoded: DataFrame, keys: list[str], valuation: DataFrame, default: float = 1.0) -> DataFrame:
    """decoded with ``probability``: chances of an answer's own sources (src, k) are joined to it; sources without one have ``default``."""
    pairs = decoded.select(*keys, F.explode(poly.lineage(F.col("poly"))).alias("src")).join(valuation, "src")
    held = pairs.groupBy(*keys).agg(F.map_from_entries(F.collect_list(F.struct("src", F.col("k").cast("double")))).alias("_chances"))
    r = held.select(*[F.col(n).alias(f"_p_{n}") for n in keys], "_chances")
    met = decoded.join(r, [F.col(n).eqNullSafe(F.col(f"_p_{n}")) for n in keys], "left")

    @F.pandas_udf("double")
    def run(text: pd.Series, chances: pd.Series) -> pd.Series:
        return pd.Series([poly.probability(poly.parse(t), lambda s, given=dict(c or {}): given.get(s, default)) for t, c in zip(text, chances, strict=True)], dtype="float64")

    return met.withColumn("probability", run("poly", F.coalesce("_chances", F.create_map().cast("map<string,double>")))).drop("_chances", *[f"_p_{n}" for n in keys])


def sources_removed(decoded: DataFrame, gone: Column | list[str]) -> DataFrame:
    """Answers that still hold once sources are deleted: polynomials in the Booleans with those sources false."""
    from howprov.functions.semiring import PYTHON

    names = set(gone)
    k = PYTHON["boolean"]
    return decoded.where(poly.kernel(lambda t: bool(poly.evaluate(t, lambda s: s not in names, k)), "boolean")(F.col("poly")))


def _sides(q, graph: Graph, scheme: str) -> list[DataFrame]:
    """Both sides' values. They are read twice; once kept, their sizes are known to the join's planning."""
    return [tree_values(x, graph, scheme).persist() for x in (q.left, q.right)]


def tree_texts(q, graph: Graph, scheme: str = "quads") -> DataFrame:
    """Answers of q and ``poly``, their polynomials as texts. Where a condition pairs many mappings with many, what a pair's text has of a side, and what is subtracted, is
    a text before the sides meet, so that a pair costs one concatenation."""
    from howprov.plans import algebra as A

    if isinstance(q, A.Diff | A.Optional) and q.cond is not None and paired_keys(q) and (isinstance(q, A.Diff) or A.strongly_bound(q.right) - A.in_scope(q.left)):  # else texts would have to be added up
        left, right = (x.withColumn("k", poly.with_texts(F.col("k"))) for x in _sides(q, graph, scheme))
        met = (k_optional if isinstance(q, A.Optional) else k_diff)(q, left, right, semiring.how_text())
        return met.withColumnRenamed("k", "poly")
    return tree_values(q, graph, scheme).withColumn("k", poly.text(F.col("k"))).withColumnRenamed("k", "poly")


def tree_values(q, graph: Graph, scheme: str = "quads") -> DataFrame:
    """Answers of q and ``k``, their polynomials as structs, by the tree rewriting.

    One table of a left-sided operator whose condition pairs many mappings with many has a row for each pair. There each side has a provenance table of its
    own, which is decoded before the sides meet; what is subtracted is summed once for each value of the condition's keys."""
    from howprov.plans import algebra as A
    from howprov.plans.rewrite import rewrite_tree

    if isinstance(q, A.Diff | A.Optional) and q.cond is not None and paired_keys(q):
        left, right = _sides(q, graph, scheme)
        return (k_optional if isinstance(q, A.Optional) else k_diff)(q, left, right, semiring.how())
    return decode_tree(provenance_table(rewrite_tree(q, scheme), graph), as_text=False).withColumnRenamed("poly", "k")


def how(q, graph: Graph, scheme: str = "quads", strategy: str = "levels") -> DataFrame:
    """Answers of q with their polynomials, by the rewriting that fits: flat for monotone queries, the tree otherwise."""
    from howprov.plans.algebra import Diff, Optional, in_scope, is_monotone
    from howprov.plans.rewrite import rewrite_flat, rewrite_tree

    if is_monotone(q):
        r = rewrite_flat(q, scheme)
        return decode_flat(evaluate(r.query, graph), r.solution, r.flat)
    if isinstance(q, Diff | Optional) and q.cond is not None and strategy == "levels":
        return tree_texts(q, graph, scheme).select(*sorted(in_scope(q)), "poly")
    return decode_tree(provenance_table(rewrite_tree(q, scheme), graph), strategy)


__all__ = ["MINUS", "PTable", "decode_flat", "decode_naive", "decode_tree", "guarded", "how", "provenance_table", "sources_removed", "specialise", "subtable", "validate"]
