"""Named queries over the given tables, each with SQL that says the same, for methods, variants, baselines, measures and workloads; the README says which versions of the templates are left out."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import poly
from .functions import semiring as S
from .functions.formula import call, var
from .metrics import commutes, scheme_sizes, sizes
from .operators import relational as R
from .operators.aggregate import annotate_agg, how_agg, lineage_rollup, single_pass, split
from .operators.annotated import actual, annotate, support
from .operators.baselines import molecule_how, molecules, on_reified, original, relational_how
from .operators.decode import decode_flat, decode_naive, decode_tree, guarded, how, probabilities, provenance_table, sources_removed, specialise_long, subtable, validate
from .operators.evaluate import Graph, base_graph, evaluate
from .plans import algebra as A
from .plans.builder import match
from .plans.optimize import star_collapse
from .plans.parser import parse
from .plans.rewrite import rewrite_flat, rewrite_tree
from .plans.sql import conjunctive, from_tables, how_sql
from .sources.kg import kg, quads, sourced, valuation
from .sources.reify import encode, encode_direct, unreify
from .streaming import windows
from .workloads import realkg, tpch
from .workloads.wbench import MONOTONE, OPTIONAL, predicates_of, wbench

Run = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Run] = {}
SQL: dict[str, str] = {}
T, v = A.Triple, A.v


def add(name: str, run: Run, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        SQL[name] = sql


def graph_for(q: A.Query) -> Callable[[SparkSession, str], Graph]:
    names = predicates_of(q)
    return lambda spark, d: kg(spark, d, predicates=names)


def how_query(q: A.Query, strategy: str = "levels") -> Run:
    at = graph_for(q)
    return lambda spark, d: how(q, at(spark, d), strategy=strategy)


def rel(p: str) -> str:
    return from_tables(p)


# --- monotone templates: flat rewriting ------------------------------------------------------------------------------------------------

for _n in MONOTONE:
    add(f"how_{_n.lower()}", how_query(wbench(_n)), how_sql(wbench(_n), from_tables, "duckdb"))


# --- optional templates: tree rewriting -------------------------------------------------------------------------------------------------


def optional_sql(left: str, right: str, link: str, lkey: str, answer: list[str], matched: list[str], unmatched: list[str]) -> str:
    """left, right: SQL of (s, o, u) with extra filters; link: join of l and r; answers from l and r columns."""
    wrap = lambda t: f"CASE WHEN {t}.n > 1 THEN '(' || {t}.t || ')' ELSE {t}.t END"
    a, b = ", ".join(f"{x} AS {n}" for x, n in zip(matched, answer, strict=True)), ", ".join(f"{x} AS {n}" for x, n in zip(unmatched, answer, strict=True))
    return f"""
WITH l AS (SELECT s, o, string_agg(u, ' + ' ORDER BY u) AS t, count(*) AS n FROM {left} GROUP BY s, o),
r AS (SELECT s, o, string_agg(u, ' + ' ORDER BY u) AS t, count(*) AS n FROM {right} GROUP BY s, o),
w AS (SELECT s, string_agg(u, ' + ' ORDER BY u) AS t, count(*) AS n FROM {right} GROUP BY s),
terms AS (
  SELECT {a}, array_to_string(list_sort([{wrap('l')}, {wrap('r')}]), '*') AS term FROM l JOIN r ON {link}
  UNION ALL
  SELECT {b}, '(' || {wrap('l')} || ' - ' || coalesce({wrap('w')}, '0') || ')' AS term FROM l LEFT JOIN w r_ ON false LEFT JOIN w ON {lkey} = w.s)
SELECT {', '.join(answer)}, string_agg(term, ' + ' ORDER BY term) AS poly FROM terms GROUP BY {', '.join(answer)}"""


def _where(p: str, cond: str) -> str:
    return f"(SELECT * FROM {rel(p)} WHERE {cond})"


_OPT = {
    "O1": optional_sql(rel("placedBy"), _where("locatedIn", "o = 'n:7'"), "l.o = r.s", "l.o", ["o"], ["l.s"], ["l.s"]),
    "O2": optional_sql(rel("locatedIn"), _where("inRegion", "o = 'r:2'"), "l.o = r.s", "l.o", ["c", "n"], ["l.s", "l.o"], ["l.s", "l.o"]),
    "O3": optional_sql(rel("did"), _where("segment", "o = 'BUILDING'"), "l.s = r.s", "l.s", ["c"], ["l.s"], ["l.s"]),
    "O4": optional_sql(_where("lang", "o = 'en'"), rel("quality"), "l.s = r.s", "l.s", ["d", "b"], ["l.s", "r.o"], ["l.s", "NULL"]),
    "O5": optional_sql(_where("segment", "o = 'BUILDING'"), rel("did"), "l.s = r.s", "l.s", ["c"], ["l.s"], ["l.s"]),
}
for _n in OPTIONAL:
    add(f"how_{_n.lower()}", how_query(wbench(_n)), _OPT[_n])
add("how_o5_group", how_query(wbench("O5"), "group"), _OPT["O5"])


def _annotated_how(q: A.Query) -> Run:
    at = graph_for(q)
    return lambda spark, d: annotate(q, at(spark, d), S.how()).withColumn("poly", poly.text(F.col("k"))).drop("k")


add("algebra_how_o5", _annotated_how(wbench("O5")), _OPT["O5"])


def _normal_form(spark: SparkSession, d: str) -> DataFrame:
    q = wbench("O5")
    return decode_tree(provenance_table(rewrite_tree(q, fused=False), graph_for(q)(spark, d)))


add("how_o5_primitive", _normal_form, _OPT["O5"])

_TREE_L3 = f"""
WITH e AS (SELECT s, o, string_agg(u, ' + ' ORDER BY u) AS t, count(*) AS n FROM {rel('did')} GROUP BY s, o),
terms AS (SELECT e.s AS c, array_to_string(list_sort([CASE WHEN n > 1 THEN '(' || t || ')' ELSE t END, g.u]), '*') AS term FROM e JOIN {_where('segment', "o = 'BUILDING'")} g ON g.s = e.s)
SELECT c, string_agg(term, ' + ' ORDER BY term) AS poly FROM terms GROUP BY c"""


def _tree(q: A.Query, strategy: str = "levels", key_mode: str = "digest") -> Run:
    at = graph_for(q)
    return lambda spark, d: decode_tree(provenance_table(rewrite_tree(q, key_mode=key_mode), at(spark, d)), strategy)


add("tree_l3", _tree(wbench("L3")), _TREE_L3)
add("tree_l3_text_keys", _tree(wbench("L3"), key_mode="text"), _TREE_L3)

# --- difference, minus, conditions -------------------------------------------------------------------------------------------------------

_docs = A.Diff(A.Select(("d",), T(v("d"), "lang", v("l"))), T(v("d"), "quality", v("q")))
_convs = A.Minus(A.Select(("x",), T(v("x"), "turnRole", v("r"))), T(v("x"), "turnRole", "system"))
_calm = A.Diff(A.Select(("c",), T(v("c"), "segment", v("g"))), A.Select(("c",), A.And(T(v("o"), "placedBy", v("c")), T(v("o"), "priority", "1-URGENT"))))
_far = A.DiffIf(T(v("c"), "locatedIn", v("n")), T(v("s"), "basedIn", v("m")), var("n").eq(var("m")))
_far_if = A.OptionalIf(T(v("c"), "locatedIn", v("n")), T(v("s"), "basedIn", v("m")), var("n").eq(var("m")))


def difference_sql(left: str, right: str, key: str = "x") -> str:
    """left, right: SQL of (key, u)."""
    grouped = lambda s: f"(SELECT {key}, string_agg(u, ' + ' ORDER BY u) AS t, count(*) AS n FROM ({s}) g GROUP BY {key})"
    wrap = lambda t: f"CASE WHEN {t}.n > 1 THEN '(' || {t}.t || ')' ELSE {t}.t END"
    return f"SELECT l.{key}, '(' || {wrap('l')} || ' - ' || coalesce({wrap('r')}, '0') || ')' AS poly FROM {grouped(left)} l LEFT JOIN {grouped(right)} r ON l.{key} = r.{key}"


_LEFT = {"docs": f"SELECT s AS d, u FROM {rel('lang')}", "convs": f"SELECT s AS x, u FROM {rel('turnRole')}", "calm": f"SELECT s AS c, u FROM {rel('segment')}"}
_RIGHT = {
    "docs": f"SELECT s AS d, u FROM {rel('quality')}",
    "convs": f"SELECT s AS x, u FROM {rel('turnRole')} WHERE o = 'system'",
    "calm": f"SELECT a.o AS c, array_to_string(list_sort([a.u, b.u]), '*') AS u FROM {rel('placedBy')} a JOIN {rel('priority')} b ON a.s = b.s WHERE b.o = '1-URGENT'",
}
for _n, _q, _k in (("docs", _docs, "d"), ("convs", _convs, "x"), ("calm", _calm, "c")):
    _label = {"docs": "diff_unlabelled_docs", "convs": "minus_system_convs", "calm": "diff_urgent_customers"}[_n]
    add(f"how_{_label}", how_query(_q), difference_sql(_LEFT[_n], _RIGHT[_n], _k))
    add(f"support_{_label}", lambda s, d, q=_q: support(annotate(q, graph_for(q)(s, d), S.boolean())), f"SELECT DISTINCT {_k} FROM ({_LEFT[_n]}) l")
    add(f"actual_{_label}", lambda s, d, q=_q: actual(q, graph_for(q)(s, d)), f"SELECT DISTINCT {_k} FROM ({_LEFT[_n]}) l WHERE {_k} NOT IN (SELECT {_k} FROM ({_RIGHT[_n]}) r)")
    add(f"plain_{_label}", lambda s, d, q=_q: evaluate(q, base_graph(graph_for(q)(s, d))).distinct(), f"SELECT DISTINCT {_k} FROM ({_LEFT[_n]}) l WHERE {_k} NOT IN (SELECT {_k} FROM ({_RIGHT[_n]}) r)")
_FAR = f"""SELECT l.s AS c, l.o AS n, '(' || l.u || ' - ' || coalesce(CASE WHEN r.k > 1 THEN '(' || r.t || ')' ELSE r.t END, '0') || ')' AS poly FROM {rel('locatedIn')} l
LEFT JOIN (SELECT o, string_agg(u, ' + ' ORDER BY u) AS t, count(*) AS k FROM {rel('basedIn')} GROUP BY o) r ON r.o = l.o"""
add("how_diffif_no_supplier", how_query(_far), _FAR)
add("algebra_diffif_no_supplier", _annotated_how(_far), _FAR)
add("plain_optionalif_supplier", lambda s, d: evaluate(_far_if, graph_for(_far_if)(s, d)), f"SELECT l.s AS c, l.o AS n, r.s AS s, r.o AS m FROM {rel('locatedIn')} l LEFT JOIN {rel('basedIn')} r ON r.o = l.o")
_twice = A.Select(("c",), A.Union(T(v("c"), "segment", "BUILDING"), T(v("c"), "segment", "BUILDING")))
add("how_union_self", how_query(_twice), f"SELECT s AS c, u || ' + ' || u AS poly FROM {rel('segment')} WHERE o = 'BUILDING'")
_parsed = parse("SELECT ?c WHERE { ?c segment BUILDING ; did ?e }")
add("parsed_l3", how_query(_parsed), how_sql(wbench("L3"), from_tables, "duckdb"))

# --- several sources for one triple --------------------------------------------------------------------------------------------------------

for _p in ("supplies", "did"):
    _q = T(v("x"), _p, v("y"))
    add(f"how_multi_{_p}", how_query(_q), f"SELECT s AS x, o AS y, string_agg(u, ' + ' ORDER BY u) AS poly FROM {rel(_p)} GROUP BY s, o")

# --- semirings: annotated evaluation, specialised polynomials -----------------------------------------------------------------------------------

_l3, _l5 = wbench("L3"), wbench("L5")


def _costs(spark: SparkSession, d: str) -> DataFrame:
    return spark.read.parquet(f"{d}/events.parquet").select(F.concat(F.lit("e:"), F.col("event_id").cast("string")).alias("src"), F.col("value").alias("k"))


def _trusts(spark: SparkSession, d: str) -> DataFrame:
    return valuation(spark, d, "trust")


def _valued(q: A.Query, K: Callable[[], S.Semiring], valuation: Callable | None = None, finish: Callable | None = None) -> Run:
    def run(spark: SparkSession, d: str) -> DataFrame:
        out = annotate(q, graph_for(q)(spark, d), K(), valuation(spark, d) if valuation else None)
        return finish(out) if finish else out

    return run


_round = lambda df: df.withColumn("k", F.round("k", 6))
_joined_l3 = f"(SELECT e.s AS c, e.o AS e, e.u AS eu, g.u AS gu FROM {rel('did')} e JOIN {_where('segment', chr(111) + " = 'BUILDING'")} g ON g.s = e.s)"
add("bag_l3", _valued(_l3, S.bag), f"SELECT c, count(*) AS k FROM {_joined_l3} j GROUP BY c")
add("boolean_l3", _valued(_l3, S.boolean), f"SELECT c, true AS k FROM {_joined_l3} j GROUP BY c")
add("cost_l3", _valued(_l3, S.cost, _costs, _round), f"SELECT c, round(min(value), 6) AS k FROM {_joined_l3} j JOIN events ON eu = 'e:' || event_id GROUP BY c")
add("lineage_l3", _valued(_l3, S.lineage, None, lambda df: df.select("c", F.array_join("k", ",").alias("sources"))), f"SELECT c, string_agg(DISTINCT u, ',' ORDER BY u) AS sources FROM (SELECT c, unnest([eu, gu]) AS u FROM {_joined_l3} j) x GROUP BY c")
add("why_l3", _valued(_l3, S.why, None, lambda df: df.select("c", F.array_join(F.transform("k", lambda x: F.array_join(x, "*")), " ").alias("witnesses"))), f"SELECT c, string_agg(DISTINCT m, ' ' ORDER BY m) AS witnesses FROM (SELECT c, array_to_string(list_sort([eu, gu]), '*') AS m FROM {_joined_l3} j) x GROUP BY c")
_joined_l5 = f"(SELECT p.o AS p, p.u FROM {rel('basedIn')} b JOIN {rel('nationName')} n ON n.s = b.o AND n.o = 'NATION_12' JOIN {rel('supplies')} p ON p.s = b.s)"
_line_key = "'l:' || l_orderkey || '-' || l_linenumber || '-' || l_partkey || '-' || l_suppkey || '-' || replace(cast(cast(l_shipdate as date) as string), '-', '')"
_FACTORS = f"(SELECT p.o AS p, p.u, b.u AS bu FROM {rel('basedIn')} b JOIN {rel('nationName')} n ON n.s = b.o AND n.o = 'NATION_12' JOIN {rel('supplies')} p ON p.s = b.s)"
_BOTH = f"{_FACTORS} j JOIN (SELECT DISTINCT {_line_key} AS u, 1 - l_discount AS x FROM lineitem) x ON x.u = j.u JOIN (SELECT 's:' || s_suppkey || '#s_nationkey' AS bu, 1.0 / (1 + s_suppkey % 4) AS y FROM supplier) y ON y.bu = j.bu"
add("trust_l5", _valued(_l5, S.trust, _trusts, _round), f"SELECT p, round(max(x * CAST(y AS DOUBLE)), 6) AS k FROM {_BOTH} GROUP BY p")
add("confidence_l5", _valued(_l5, S.confidence, _trusts, _round), f"SELECT p, round(max(least(x, CAST(y AS DOUBLE))), 6) AS k FROM {_BOTH} GROUP BY p")
add("bag_o5", _valued(wbench("O5"), S.bag), f"SELECT g.s AS c, CAST(CASE WHEN count(e.u) = 0 THEN 1 ELSE count(e.u) END AS BIGINT) AS k FROM {_where('segment', chr(111) + " = 'BUILDING'")} g LEFT JOIN {rel('did')} e ON e.s = g.s GROUP BY g.s")


def _commuting(spark: SparkSession, d: str) -> DataFrame:
    """Counting derivations in the polynomial and in the algebra: one row, how many answers agree."""
    q = wbench("O5")
    g = graph_for(q)(spark, d)
    empty = spark.createDataFrame([], "src string, k long")
    out = commutes(q, g, S.bag(), empty, {})
    return out.agg(F.count(F.lit(1)).alias("answers"), F.count_if("agrees").alias("agreeing"))


add("commutes_bag_o5", _commuting, f"SELECT count(*) AS answers, count(*) AS agreeing FROM {_where('segment', chr(111) + " = 'BUILDING'")} g")
_gone = "e:1"
add("deleted_sources_diff", lambda s, d: sources_removed(how_query(_docs)(s, d), [f"lb:{i}" for i in range(100)]).select("d"), f"SELECT s AS d FROM {rel('lang')} WHERE s NOT IN (SELECT s FROM {rel('quality')} WHERE CAST(substr(u, 4) AS BIGINT) >= 100)")
add("factored_l3", lambda s, d: how_query(_l3)(s, d).select("c", poly.factored(F.col("poly")).alias("poly")), f"SELECT c, CASE WHEN count(*) > 1 THEN any_value(gu) || '*(' || string_agg(eu, ' + ' ORDER BY eu) || ')' ELSE array_to_string(list_sort([any_value(eu), any_value(gu)]), '*') END AS poly FROM {_joined_l3} j GROUP BY c")
add("long_form_l3", lambda s, d: poly.long_form(how_query(_l3)(s, d), "poly", ["c"]).groupBy("c").agg(F.count_distinct("monomial").alias("monomials"), F.count(F.lit(1)).alias("entries")), f"SELECT c, count(*) AS monomials, 2 * count(*) AS entries FROM {_joined_l3} j GROUP BY c")
add("poly_size_l3", lambda s, d: how_query(_l3)(s, d).select("c", poly.size_of(F.col("poly")).alias("size"), F.array_join(poly.lineage(F.col("poly")), ",").alias("sources")), f"SELECT c, CAST(count(*) AS BIGINT) * 2 AS size, (SELECT string_agg(DISTINCT u, ',' ORDER BY u) FROM (SELECT unnest([k.eu, k.gu]) AS u FROM {_joined_l3} k WHERE k.c = j.c) z) AS sources FROM {_joined_l3} j GROUP BY c")

# --- reification ------------------------------------------------------------------------------------------------------------------------------


def _under(q: A.Query, scheme: str) -> Run:
    def run(spark: SparkSession, d: str) -> DataFrame:
        g = graph_for(q)(spark, d)
        r = rewrite_flat(q, scheme)
        return decode_flat(evaluate(r.query, Graph(spark, encode(g.quads, scheme), {}, scheme)), r.solution, r.flat)

    return run


for _scheme in ("quads", "statement", "standard"):
    for _n in ("L2", "S2"):
        add(f"reified_{_scheme}_{_n.lower()}", _under(wbench(_n), _scheme), how_sql(wbench(_n), from_tables, "duckdb"))
_direct_q = A.Select(("k", "y"), A.BGP(T(v("u"), "nation#n_nationkey", v("k")), T(v("u"), "nation#n_name", v("y")), T(v("u"), "nation#n_regionkey", "2")))
_DIRECT = "SELECT cast(n_nationkey as string) AS k, n_name AS y FROM nation WHERE n_regionkey = 2"
add("direct_materialised", lambda s, d: evaluate(_direct_q, Graph(s, encode_direct(sourced(s, d, ["nation"])["nation"], "nation"))), _DIRECT)


def _virtual(spark: SparkSession, d: str) -> DataFrame:
    q = star_collapse(_direct_q, {"nation": "n:"})
    table = sourced(spark, d, ["nation"])["nation"]
    return evaluate(q, Graph(spark, None, {"nation": table.select(*[F.col(c).cast("string").alias(c) for c in table.columns])}))


add("direct_virtual_star", _virtual, _DIRECT)
for _scheme in ("quads", "statement", "standard"):
    add(f"unreify_{_scheme}", lambda s, d, x=_scheme: unreify(encode(quads(s, d, predicates=["did"]), x), x).select("s", "p", "o", F.array_join("sources", ",").alias("sources")), f"SELECT s, 'did' AS p, o, string_agg(u, ',' ORDER BY u) AS sources FROM {rel('did')} GROUP BY s, o")
add("scheme_sizes_multi", lambda s, d: scheme_sizes(kg(s, d, "multi")), f"WITH q AS (SELECT s, 'supplies' AS p, o, u FROM {rel('supplies')} UNION ALL SELECT s, 'contains', o, u FROM {rel('contains')} UNION ALL SELECT s, 'did', o, u FROM {rel('did')}) SELECT 'none' AS scheme, count(*) AS triples FROM (SELECT DISTINCT s, p, o FROM q) UNION ALL SELECT 'quads', count(*) FROM q UNION ALL SELECT 'statement', 3 * count(*) FROM q UNION ALL SELECT 'standard', 4 * count(*) FROM q")

# --- baselines ------------------------------------------------------------------------------------------------------------------------------------

for _n in MONOTONE:
    add(f"relational_{_n.lower()}", lambda s, d, q=wbench(_n): relational_how(q, graph_for(q)(s, d).quads), how_sql(wbench(_n), from_tables, "duckdb"))
add("relational_o5_unsound", lambda s, d: relational_how(wbench("O5"), graph_for(wbench("O5"))(s, d).quads), how_sql(A.Select(("c",), A.And(T(v("c"), "segment", "BUILDING"), T(v("c"), "did", v("e")))), from_tables, "duckdb"))
_MOLECULE_L3 = f"SELECT c, array_to_string(list_sort([CASE WHEN count(*) > 1 THEN '(' || string_agg(eu, ' + ' ORDER BY eu) || ')' ELSE any_value(eu) END, any_value(gu)]), '*') AS poly FROM {_joined_l3} j GROUP BY c"
add("molecule_l3", lambda s, d: molecule_how(_l3, molecules(graph_for(_l3)(s, d).quads)), _MOLECULE_L3)
add("molecule_f2", lambda s, d: molecule_how(wbench("F2"), molecules(graph_for(wbench("F2"))(s, d).quads)), how_sql(wbench("F2"), from_tables, "duckdb"))
_naive = A.Diff(A.Select(("c",), T(v("c"), "segment", v("g"))), T(v("c"), "did", v("e")))
add("naive_diff", lambda s, d: decode_naive(provenance_table(rewrite_tree(_naive), graph_for(_naive)(s, d))), f"SELECT g.s AS c, coalesce(string_agg('(' || g.u || ' - ' || coalesce(e.u, '0') || ')', ' + ' ORDER BY '(' || g.u || ' - ' || coalesce(e.u, '0') || ')'), '') AS poly FROM {rel('segment')} g LEFT JOIN {rel('did')} e ON e.s = g.s GROUP BY g.s")
add("base_l3", lambda s, d: original(_l3, base_graph(graph_for(_l3)(s, d))), f"SELECT e.s AS c FROM (SELECT DISTINCT s, o FROM {rel('did')}) e JOIN {_where('segment', chr(111) + " = 'BUILDING'")} g ON g.s = e.s")

# --- star, union, minus ---------------------------------------------------------------------------------------------------------------------------

for _seed in range(6):
    _star, _union, _minus = (realkg.realkg(k, _seed) for k in ("star", "union", "minus"))
    add(f"star_{_seed}", how_query(_star), how_sql(_star, from_tables, "duckdb"))
    add(f"union_{_seed}", how_query(_union), how_sql(_union, from_tables, "duckdb"))
    add(f"minus_actual_{_seed}", lambda s, d, q=_minus: actual(q, graph_for(q)(s, d)), f"SELECT {', '.join(_star.names)} FROM ({conjunctive(_star, from_tables, 'duckdb')}) m WHERE false")
    add(f"minus_support_{_seed}", lambda s, d, q=_minus: support(annotate(q, graph_for(q)(s, d), S.boolean())), f"SELECT DISTINCT {', '.join(_star.names)} FROM ({conjunctive(_star, from_tables, 'duckdb')}) m")

# --- aggregates -----------------------------------------------------------------------------------------------------------------------------------

_DIGITS = {"h03": 4}


def _aggregate(name: str) -> Run:
    q = tpch.tpch(name)

    def run(spark: SparkSession, d: str) -> DataFrame:
        df = annotate_agg(q, Graph(spark, None, sourced(spark, d)))
        return df.select(*[F.round(c, _DIGITS.get(name, 2)).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes])

    return run


def _rounded_sql(name: str) -> str:
    q = tpch.tpch(name)
    doubles = [n for f, _, n in q.aggs if f in ("sum", "avg", "min") and name != "h12"]
    return f"SELECT * REPLACE ({', '.join(f'round({x}, {_DIGITS.get(name, 2)}) AS {x}' for x in doubles)}) FROM ({tpch.SQL[name]}) x" if doubles else tpch.SQL[name]


for _n in tpch.IDS:
    add(_n, _aggregate(_n), _rounded_sql(_n))


def _lineage_of(name: str, one_pass: bool) -> Run:
    q = tpch.tpch(name)

    def run(spark: SparkSession, d: str) -> DataFrame:
        g = Graph(spark, None, sourced(spark, d))
        df = single_pass(q, g) if one_pass else split(q, g)
        return df.select(*q.names, "poly")

    return run


_H12_KEYS = f"'o:' || o_orderkey AS ou, {_line_key} AS lu"
_H12 = f"SELECT l_linestatus AS status, {_H12_KEYS} FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE)) BETWEEN 0 AND 60 AND l_shipdate >= TIMESTAMP '1996-01-01' AND l_shipdate < TIMESTAMP '1997-01-01'"
_H12_POLY = f"SELECT status, 'delta(' || string_agg(m, ' + ' ORDER BY m) || ')' AS poly FROM (SELECT status, array_to_string(list_sort([ou, lu]), '*') AS m FROM ({_H12}) x) y GROUP BY status"
add("h12_lineage_split", _lineage_of("h12", False), _H12_POLY)
add("h12_lineage_single_pass", _lineage_of("h12", True), _H12_POLY)


def _non_aggregate(spark: SparkSession, d: str) -> DataFrame:
    q = tpch.tpch("h06", aggregate=False)
    return how(q, Graph(spark, None, sourced(spark, d, ["lineitem"]))).select(F.round("price", 2).alias("price"), F.round("disc", 2).alias("disc"), "poly")


add("h06_rows", _non_aggregate, f"SELECT round(l_extendedprice, 2) AS price, round(l_discount, 2) AS disc, string_agg({_line_key}, ' + ' ORDER BY {_line_key}) AS poly FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-01-01' AND l_shipdate < TIMESTAMP '1997-01-01' AND l_discount BETWEEN 0.045 AND 0.075 AND l_quantity < 24 GROUP BY l_extendedprice, l_discount")

for _n in tpch.IDS:
    if f"{_n}_rows" not in QUERIES:
        add(f"{_n}_rows", lambda s, d, n=_n: how(tpch.tpch(n, aggregate=False), Graph(s, None, sourced(s, d))).select(*tpch.template(n)[1], *[F.round(x, 2).alias(x) if x in tpch.ROUNDED else F.col(x) for x in tpch.measured(n)], "poly"), tpch.rows_sql(_n))
    add(f"{_n}_lineage", lambda s, d, n=_n: how_agg(tpch.tpch(n), Graph(s, None, sourced(s, d))).select(*tpch.template(n)[1], "poly"), tpch.lineage_sql(_n))
_PLACES = {"cheapest": 6, "share": 6, "percent": 6}
for _n, _sql in tpch.FINISHED.items():
    add(f"{_n}_finished", lambda s, d, n=_n: (lambda df: df.select(*[F.round(c, _PLACES.get(c, 2)).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes]))(evaluate(tpch.finished(n), Graph(s, None, sourced(s, d)))), _sql)
_per_order = A.Group(("o",), (("count", None, "n"),), A.BGP(T(v("o"), "contains", v("p")), T(v("o"), "status", "F")))
_PER_ORDER = f"SELECT c.o, c.n, l.poly FROM (SELECT x.s AS o, count(*) AS n FROM (SELECT DISTINCT s, o FROM {rel('contains')}) x JOIN {_where('status', chr(111) + " = 'F'")} f ON f.s = x.s GROUP BY x.s) c JOIN (SELECT x.s AS o, 'delta(' || string_agg(array_to_string(list_sort([x.u, f.u]), '*'), ' + ' ORDER BY array_to_string(list_sort([x.u, f.u]), '*')) || ')' AS poly FROM {rel('contains')} x JOIN {_where('status', chr(111) + " = 'F'")} f ON f.s = x.s GROUP BY x.s) l ON l.o = c.o"
for _scheme in ("quads", "statement", "standard"):
    add(f"aggregate_rewriting_{_scheme}", lambda s, d, x=_scheme: how_agg(_per_order, Graph(s, encode(graph_for(_per_order)(s, d).quads, x), {}, x), x), _PER_ORDER)

# --- single rules of the language, the algebra and the rewritings ---------------------------------------------------------------------------------

_SEG = _where("segment", "o = 'BUILDING'")
_building = T(v("c"), "segment", "BUILDING")
_or_empty = A.Union(A.Empty(), _building)
add("empty_pattern", how_query(_or_empty), f"SELECT NULL AS c, '1' AS poly UNION ALL SELECT s AS c, u AS poly FROM {_SEG}")
add("empty_pattern_annotated", lambda s, d: annotate(_or_empty, graph_for(_or_empty)(s, d), S.bag()), f"SELECT NULL AS c, CAST(1 AS BIGINT) AS k UNION ALL SELECT s AS c, CAST(1 AS BIGINT) AS k FROM {_SEG}")
add("empty_pattern_joined", how_query(A.And(A.Empty(), _building)), f"SELECT s AS c, u AS poly FROM {_SEG}")
add("empty_pattern_tree", _tree(A.And(A.Empty(), _building)), f"SELECT s AS c, u AS poly FROM {_SEG}")
_shout = A.Select(("c", "y"), A.Bind(T(v("c"), "segment", v("g")), call("lcase", var("g")), "y"))
_SHOUT = f"SELECT s AS c, lower(o) AS y, u AS poly FROM {rel('segment')}"
add("bind_flat", how_query(_shout), _SHOUT)
add("bind_tree", _tree(_shout), _SHOUT)
add("bind_annotated", _annotated_how(_shout), _SHOUT)
_quiet = A.Diff(A.Select(("c",), A.Filter(T(v("c"), "segment", v("g")), var("g").eq("BUILDING"))), T(v("c"), "did", v("e")))
add("filter_tree", how_query(_quiet), difference_sql(f"SELECT s AS c, u FROM {_SEG}", f"SELECT s AS c, u FROM {rel('did')}", "c"))
_FAR_IF = f"SELECT l.s AS c, l.o AS n, r.s AS s, r.o AS m, array_to_string(list_sort([l.u, r.u]), '*') AS poly FROM {rel('locatedIn')} l JOIN {rel('basedIn')} r ON r.o = l.o UNION ALL SELECT c, n, NULL, NULL, poly FROM ({_FAR}) x"
add("how_optionalif_supplier", how_query(_far_if), _FAR_IF)
add("algebra_optionalif_supplier", _annotated_how(_far_if), _FAR_IF)
add("plain_diffif_no_supplier", lambda s, d: evaluate(_far, graph_for(_far)(s, d)), f"SELECT s AS c, o AS n FROM {rel('locatedIn')} WHERE o NOT IN (SELECT o FROM {rel('basedIn')})")
_built = match(("?c", "did", "?e")).match(("?c", "segment", "BUILDING")).select("?c").query
add("builder_l3", how_query(_built), how_sql(wbench("L3"), from_tables, "duckdb"))
for _label, _text, _sql in (
    ("optional", "SELECT ?c { ?c segment BUILDING OPTIONAL { ?c did ?e } }", _OPT["O5"]),
    ("filter", 'SELECT ?c ?g { ?c segment ?g FILTER(?g != "BUILDING") }', f"SELECT s AS c, o AS g, u AS poly FROM {rel('segment')} WHERE o <> 'BUILDING'"),
    ("union", "SELECT ?c { { ?c segment BUILDING } UNION { ?c segment MACHINERY } }", f"SELECT s AS c, u AS poly FROM {rel('segment')} WHERE o IN ('BUILDING', 'MACHINERY')"),
):
    add(f"parsed_{_label}", how_query(parse(_text)), _sql)
for _n in ("L2", "S2", "F1"):
    for _scheme in ("statement", "standard"):
        add(f"plain_reified_{_scheme}_{_n.lower()}", lambda s, d, q=wbench(_n), x=_scheme: on_reified(q, Graph(s, encode(graph_for(q)(s, d).quads, x), {}, x), x), f"SELECT {', '.join(wbench(_n).names)} FROM ({conjunctive(wbench(_n), from_tables, 'duckdb')}) x")
_direct_how = A.Select(("ck",), A.Rel("orders", (("o_custkey", v("ck")), ("o_orderstatus", "F"), ("o_orderpriority", "1-URGENT"))))
_DIRECT_HOW = "SELECT cast(o_custkey as string) AS ck, string_agg('o:' || o_orderkey, ' + ' ORDER BY 'o:' || o_orderkey) AS poly FROM orders WHERE o_orderstatus = 'F' AND o_orderpriority = '1-URGENT' GROUP BY o_custkey"
add("direct_how_orders", lambda s, d: how(_direct_how, Graph(s, encode_direct(sourced(s, d, ["orders"])["orders"], "orders"), {}, "direct"), "direct"), _DIRECT_HOW)
add("direct_virtual_orders", lambda s, d: how(_direct_how, Graph(s, None, {"orders": sourced(s, d, ["orders"])["orders"].withColumn("o_custkey", F.col("o_custkey").cast("string"))})), _DIRECT_HOW)
for _n in MONOTONE:
    add(f"molecule_expanded_{_n.lower()}", lambda s, d, q=wbench(_n): molecule_how(q, molecules(graph_for(q)(s, d).quads), expanded=True), how_sql(wbench(_n), from_tables, "duckdb"))

# --- polynomials: normal forms, values by join ------------------------------------------------------------------------------------------------------

add("expanded_l3", lambda s, d: QUERIES["factored_l3"](s, d).withColumn("poly", poly.expanded(F.col("poly"))), SQL["how_l3"])
add("simplified_docs", lambda s, d: QUERIES["how_diff_unlabelled_docs"](s, d).withColumn("poly", poly.simplified(F.col("poly"))), f"SELECT d, regexp_replace(poly, '^[(](.*) - 0[)]$', '\\1') AS poly FROM ({SQL['how_diff_unlabelled_docs']}) x")
add("normal_form_docs", lambda s, d: poly.long_form(QUERIES["how_diff_unlabelled_docs"](s, d), "poly", ["d"]).select("d", "monomial", "coefficient", "source", "exponent", "excluded"), f"SELECT l.s AS d, CAST(0 AS INT) AS monomial, CAST(1 AS INT) AS coefficient, unnest([l.u, r.u]) AS source, CAST(1 AS INT) AS exponent, unnest([false, true]) AS excluded FROM {rel('lang')} l JOIN {rel('quality')} r ON r.s = l.s UNION ALL SELECT l.s, 0, 1, l.u, 1, false FROM {rel('lang')} l WHERE l.s NOT IN (SELECT s FROM {rel('quality')})")
add("coefficients_union_self", lambda s, d: poly.long_form(how_query(_twice)(s, d), "poly", ["c"]).select("c", "coefficient", "source"), f"SELECT s AS c, CAST(2 AS INT) AS coefficient, u AS source FROM {_SEG}")
add("equivalent_l3", lambda s, d: (lambda a, b: a.join(b, "c").agg(F.count(F.lit(1)).alias("answers")))(QUERIES["how_l3"](s, d), QUERIES["expanded_l3"](s, d).withColumnRenamed("poly", "p2")), f"SELECT count(DISTINCT c) AS answers FROM {_joined_l3} j")
_long_l3 = lambda s, d: poly.long_form(how_query(_l3)(s, d), "poly", ["c"])
add("specialise_cost_l3", lambda s, d: _round(specialise_long(_long_l3(s, d), ["c"], S.cost(), _costs(s, d))), SQL["cost_l3"])
add("specialise_bag_l3", lambda s, d: specialise_long(_long_l3(s, d), ["c"], S.bag(), s.createDataFrame([], "src string, k long")), SQL["bag_l3"])
add("specialise_boolean_docs", lambda s, d: specialise_long(poly.long_form(how_query(_docs)(s, d), "poly", ["d"]), ["d"], S.boolean(), s.createDataFrame([], "src string, k boolean")), f"SELECT s AS d, s NOT IN (SELECT s FROM {rel('quality')}) AS k FROM {rel('lang')}")
add("probability_l3", lambda s, d: probabilities(how_query(_l3)(s, d), ["c"], valuation(s, d, "probability")).select("c", F.round("probability", 6).alias("probability")), f"SELECT c, round(0.9 * (1 - product(1 - value / (value + 100))), 6) AS probability FROM {_joined_l3} j JOIN events ON eu = 'e:' || event_id GROUP BY c")
add("guarded_l3", lambda s, d: guarded(how_query(_l3)(s, d), 3).select("c", "n_terms", "truncated"), f"SELECT c, count(*) AS n_terms, count(*) > 3 AS truncated FROM {_joined_l3} j GROUP BY c")
add("valuation_cost", lambda s, d: valuation(s, d, "cost").select("src", F.round("k", 6).alias("k")), "SELECT 'e:' || event_id AS src, round(max(value), 6) AS k FROM events GROUP BY event_id")


def _subtable(spark: SparkSession, d: str) -> DataFrame:
    """The left side of a difference, as a provenance table of its own, decoded."""
    pt = provenance_table(rewrite_tree(_quiet), graph_for(_quiet)(spark, d))
    return decode_tree(subtable(pt, pt.tree.children[0].path))


add("subtable_left", _subtable, f"SELECT s AS c, u AS poly FROM {_SEG}")
add("table_values", lambda s, d: (lambda pt: pt.values(pt.tree.walk().__next__().column).agg(F.count(F.lit(1)).alias("roots")))(provenance_table(rewrite_tree(_quiet), graph_for(_quiet)(s, d))), f"SELECT count(*) AS roots FROM {_SEG}")

# --- relational operators -----------------------------------------------------------------------------------------------------------------------


def _k(df: DataFrame) -> DataFrame:
    return df.withColumn("k", F.lit(1).cast("long"))


def _orders(s: SparkSession, d: str) -> DataFrame:
    return _k(s.read.parquet(f"{d}/orders.parquet").select(F.col("o_custkey").alias("user"), F.col("o_orderkey").alias("ok"), F.col("o_orderdate").alias("ts")))


def _events(s: SparkSession, d: str, kind: str | None = None) -> DataFrame:
    df = s.read.parquet(f"{d}/events.parquet")
    df = df.where(F.col("event_type") == kind) if kind else df
    return _k(df.select(F.col("user_id").alias("user"), "event_id", "ts"))


add("asof_previous_click", lambda s, d: R.asof(_events(s, d, "purchase"), _events(s, d, "click").withColumnRenamed("event_id", "click_id"), ["user"], "ts", S.bag()).select("event_id", "click_id", "k"), "SELECT p.event_id, c.event_id AS click_id, CAST(1 AS BIGINT) AS k FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF JOIN (SELECT * FROM events WHERE event_type = 'click') c ON p.user_id = c.user_id AND p.ts >= c.ts")
add("interval_click_purchase", lambda s, d: R.interval_join(_events(s, d, "click"), _events(s, d, "purchase").select("user", F.col("event_id").alias("bought"), F.col("ts").alias("ts2"), "k"), ["user"], "ts", "ts2", 3600 * 24, S.bag()).select("event_id", "bought", "k"), "SELECT a.event_id, b.event_id AS bought, CAST(1 AS BIGINT) AS k FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 24 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'")


def _bands(s: SparkSession, d: str) -> DataFrame:
    parts = _k(s.read.parquet(f"{d}/part.parquet").select("p_partkey", F.col("p_retailprice").alias("x")))
    bands = s.range(10).select(F.col("id").alias("band"), (F.col("id") * 250.0).alias("low"), ((F.col("id") + 1) * 250.0).alias("high"), F.lit(2).cast("long").alias("k"))
    return R.range_join(parts, bands, "x", "low", "high", 250.0, S.bag()).select("p_partkey", "band", "k")


add("range_price_bands", _bands, "SELECT p_partkey, b AS band, CAST(2 AS BIGINT) AS k FROM part JOIN (SELECT unnest(range(10)) AS b) t ON p_retailprice >= b * 250.0 AND p_retailprice < (b + 1) * 250.0")
_cust = lambda s, d: _k(s.read.parquet(f"{d}/customer.parquet").select(F.col("c_custkey").alias("user"), F.col("c_mktsegment").alias("segment")))
add("semi_customers_events", lambda s, d: R.semi(_cust(s, d), _events(s, d), ["user"], S.bag()), "SELECT c_custkey AS user, c_mktsegment AS segment, CAST(1 AS BIGINT) AS k FROM customer WHERE c_custkey IN (SELECT user_id FROM events)")
add("anti_customers_orders", lambda s, d: R.anti(_cust(s, d), _orders(s, d), ["user"], S.bag()), "SELECT c_custkey AS user, c_mktsegment AS segment, CAST(CASE WHEN c_custkey IN (SELECT o_custkey FROM orders) THEN 0 ELSE 1 END AS BIGINT) AS k FROM customer")
_nk = lambda s, d, t, c: _k(s.read.parquet(f"{d}/{t}.parquet").select(F.col(c).alias("nation")))
add("intersect_nations", lambda s, d: R.intersect(_nk(s, d, "customer", "c_nationkey"), _nk(s, d, "supplier", "s_nationkey"), S.bag()), "SELECT a.n AS nation, CAST(a.c * b.c AS BIGINT) AS k FROM (SELECT c_nationkey AS n, count(*) AS c FROM customer GROUP BY 1) a JOIN (SELECT s_nationkey AS n, count(*) AS c FROM supplier GROUP BY 1) b ON a.n = b.n")
add("except_nations", lambda s, d: R.except_(_nk(s, d, "nation", "n_nationkey"), _nk(s, d, "supplier", "s_nationkey"), S.bag()), "SELECT n_nationkey AS nation, CAST(CASE WHEN n_nationkey IN (SELECT s_nationkey FROM supplier) THEN 0 ELSE 1 END AS BIGINT) AS k FROM nation")
add("distinct_segments", lambda s, d: R.distinct(_k(s.read.parquet(f"{d}/customer.parquet").select(F.col("c_mktsegment").alias("segment"))), S.bag()), "SELECT c_mktsegment AS segment, CAST(1 AS BIGINT) AS k FROM customer GROUP BY 1")
add("rollup_lineage", lambda s, d: lineage_rollup(sourced(s, d, ["supplier"])["supplier"].join(s.read.parquet(f"{d}/nation.parquet"), F.col("n_nationkey") == F.col("s_nationkey")), ["n_regionkey", "n_name"], F.col("src")).select("n_regionkey", "n_name", "level", F.array_join("sources", ",").alias("sources")), "SELECT n_regionkey, n_name, CAST(grouping(n_regionkey) * 2 + grouping(n_name) AS BIGINT) AS level, string_agg('s:' || s_suppkey, ',' ORDER BY 's:' || s_suppkey) AS sources FROM supplier JOIN nation ON n_nationkey = s_nationkey GROUP BY ROLLUP (n_regionkey, n_name)")
add("frame_lineage", lambda s, d: R.running_sources(_events(s, d).withColumn("src", F.concat(F.lit("e:"), F.col("event_id"))), ["user"], ["ts", "event_id"], "src", 2).select("event_id", F.array_join("frame_sources", ",").alias("sources")), "SELECT event_id, array_to_string(list_sort(list('e:' || event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)), ',') AS sources FROM events")
add("cheapest_l3", lambda s, d: R.cheapest(QUERIES["cost_l3"](s, d), 5, ["c"]), f"{SQL['cost_l3']} ORDER BY k, c LIMIT 5")
add("salted_lineage_l3", lambda s, d: R.salted_sum(annotate(A.And(T(v("c"), "did", v("e")), T(v("c"), "segment", "BUILDING")), graph_for(_l3)(s, d), S.lineage()), ["c"], S.lineage()).select("c", F.array_join("k", ",").alias("sources")), SQL["lineage_l3"])
add("approx_sources_did", lambda s, d: R.approx_sources(quads(s, d, predicates=["did"]), ["o"], "g"))

add("cube_lineage", lambda s, d: lineage_rollup(sourced(s, d, ["supplier"])["supplier"].join(s.read.parquet(f"{d}/nation.parquet"), F.col("n_nationkey") == F.col("s_nationkey")), ["n_regionkey", "n_name"], F.col("src"), cube=True).select("n_regionkey", "n_name", "level", F.array_join("sources", ",").alias("sources")), SQL["rollup_lineage"].replace("ROLLUP", "CUBE"))
_totals = lambda s, d: _k(s.read.parquet(f"{d}/orders.parquet").select(F.col("o_custkey").alias("user"), F.col("o_orderkey").alias("ok"), F.col("o_totalprice").alias("total")))
add("ranked_orders", lambda s, d: R.ranked(_totals(s, d), ["user"], [F.desc("total"), F.asc("ok")]).select("ok", "row_number", "rank", "dense_rank", "ntile", "k"), "SELECT o_orderkey AS ok, CAST(row_number() OVER w AS INT) AS row_number, CAST(rank() OVER w AS INT) AS rank, CAST(dense_rank() OVER w AS INT) AS dense_rank, CAST(ntile(4) OVER w AS INT) AS ntile, CAST(1 AS BIGINT) AS k FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)")
add("shifted_events", lambda s, d: R.shifted(_events(s, d).withColumn("k", F.lit(2).cast("long")), ["user"], ["ts", "event_id"], "event_id", S.bag()).select("event_id", "previous_event_id", "next_event_id", "k"), "SELECT event_id, lag(event_id) OVER w AS previous_event_id, lead(event_id) OVER w AS next_event_id, CAST(CASE WHEN lag(event_id) OVER w IS NULL THEN 2 ELSE 4 END AS BIGINT) AS k FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
add("broadcast_join_nations", lambda s, d: R.join(_k(s.read.parquet(f"{d}/customer.parquet").select(F.col("c_custkey").alias("user"), F.col("c_nationkey").alias("nation"))), _nk(s, d, "nation", "n_nationkey"), ["nation"], S.bag(), small=True), "SELECT c_nationkey AS nation, c_custkey AS user, CAST(1 AS BIGINT) AS k FROM customer")
add("sample_of_everything_l3", lambda s, d: R.sample_terms(_long_l3(s, d), ["c"], 1000).agg(F.count(F.lit(1)).alias("entries")), f"SELECT 2 * count(*) AS entries FROM {_joined_l3} j")

# --- the stream operators on the whole table as one batch ------------------------------------------------------------------------------------------

_stream = lambda s, d: s.read.parquet(f"{d}/events.parquet").withColumn("src", F.concat(F.lit("e:"), F.col("event_id").cast("string")))
add("window_lineage_days", lambda s, d: windows.window_lineage(_stream(s, d)).select("start", "event_type", "n", F.round("total", 4).alias("total"), "poly"), "SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS n, round(sum(value), 4) AS total, 'delta(' || string_agg('e:' || event_id, ' + ' ORDER BY 'e:' || event_id) || ')' AS poly FROM events GROUP BY 1, 2")
add("session_lineage", lambda s, d: windows.session_lineage(_stream(s, d)).select("user_id", "start", "n", F.array_join("sources", ",").alias("sources")), "WITH a AS (SELECT *, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events), b AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS g FROM a) SELECT user_id, min(ts) AS start, count(*) AS n, string_agg('e:' || event_id, ',' ORDER BY 'e:' || event_id) AS sources FROM b GROUP BY user_id, g")
add("events_with_segments", lambda s, d: windows.pattern_with_static(_stream(s, d), sourced(s, d, ["customer"])["customer"].select(F.col("c_custkey").alias("c"), F.col("c_mktsegment").alias("segment"), F.col("src").alias("csrc"))), "SELECT c_custkey AS c, c_mktsegment AS segment, event_type, array_to_string(list_sort(['e:' || event_id, 'c:' || c_custkey]), '*') AS poly FROM events JOIN customer ON c_custkey = user_id")
_FOLLOWED = "SELECT a.user_id AS u, a.ts AS t1, CASE WHEN b.event_id IS NULL THEN '(e:' || a.event_id || ' - 0)' ELSE array_to_string(list_sort(['e:' || a.event_id, 'e:' || b.event_id]), '*') END AS poly FROM (SELECT * FROM events WHERE event_type = 'click') a LEFT JOIN (SELECT * FROM events WHERE event_type = 'purchase') b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 24 HOUR"
add("click_then_purchase", lambda s, d: windows.followed_by(_stream(s, d), "click", "purchase", "24 hours"), f"SELECT * FROM ({_FOLLOWED}) x WHERE poly LIKE '%*%'")
add("click_without_purchase", lambda s, d: windows.followed_by(_stream(s, d), "click", "purchase", "24 hours", outer=True), _FOLLOWED)
add("late_sources", lambda s, d: windows.late_sources(_stream(s, d), "2024-01-02"), "SELECT 'e:' || event_id AS src, ts FROM events WHERE ts < TIMESTAMP '2024-01-02'")

# --- measures -------------------------------------------------------------------------------------------------------------------------------------

add("sizes_docs", lambda s, d: sizes(_docs, graph_for(_docs)(s, d)), f"SELECT count(*) AS support, count(*) FILTER (WHERE d NOT IN (SELECT s FROM {rel('quality')})) AS actual, count(*) AS provenance_rows, CAST(8 AS BIGINT) AS columns, CAST(7 AS BIGINT) AS columns_added, CAST(2 AS BIGINT) AS leaves FROM ({_LEFT['docs']}) l")
add("valid_tables_o5", lambda s, d: validate(provenance_table(rewrite_tree(wbench("O5")), graph_for(wbench("O5"))(s, d))), "SELECT '' AS path, '' AS problem, CAST(0 AS BIGINT) AS rows WHERE false")


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The flagship: an optional pattern's answers with their polynomials."""
    return QUERIES["how_o5"](spark, sf_dir)
