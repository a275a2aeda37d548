"""Scale sweep: hash samples of orders with their lines, in nine steps of a fourth of a decade, and the comparison of systems."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from howprov import metrics
from howprov.operators.aggregate import how_agg
from howprov.operators.baselines import molecule_how, molecules, relational_how
from howprov.operators.decode import how
from howprov.operators.evaluate import Graph, base_graph, evaluate
from howprov.sources.kg import kg, sourced

from .realkg import realkg
from .tpch import tpch
from .wbench import instances, predicates_of, wbench

FRACTIONS = [10 ** (i / 4 - 2) for i in range(9)]


def sampled(tables: dict[str, DataFrame], fraction: float) -> dict[str, DataFrame]:
    """Orders whose key hashes under the fraction, and their lines; other tables stay whole."""
    keep = lambda df, key: df.where(F.pmod(F.xxhash64(key), F.lit(1_000_000)) < int(fraction * 1_000_000))
    return tables | {"orders": keep(tables["orders"], "o_orderkey"), "lineitem": keep(tables["lineitem"], "l_orderkey")}


def sweep(spark: SparkSession, sf_dir: str, names: list[str], fractions: list[float] | None = None, runs: int = 1) -> DataFrame:
    """query, fraction, aggregate, base and provenance seconds."""
    rows, tables = [], sourced(spark, sf_dir)
    for fraction in fractions or FRACTIONS:
        graph = Graph(spark, None, sampled(tables, fraction))
        for name in names:
            q, flat = tpch(name), tpch(name, aggregate=False)
            rows.append((name, fraction, True, metrics.time_query(lambda q=q, g=graph: evaluate(q, g), runs), metrics.time_query(lambda q=q, g=graph: how_agg(q, g), runs)))
            rows.append((name, fraction, False, metrics.time_query(lambda q=flat, g=graph: evaluate(q, g), runs), metrics.time_query(lambda q=flat, g=graph: how(q, g), runs)))
    return spark.createDataFrame(rows, "query string, fraction double, aggregate boolean, base double, provenance double")


def run_wbench(spark: SparkSession, sf_dir: str, names: list[str], schemes: list[str], count: int = 1, runs: int = 5) -> DataFrame:
    """template, instance, scheme, and seconds of B, R and P with the shares."""
    rows = []
    for name in names:
        for i, q in enumerate([wbench(name)] if count == 1 else instances(spark, sf_dir, name, count)):
            graph = kg(spark, sf_dir, predicates=predicates_of(q))
            for scheme in schemes:
                got = metrics.compare_versions(q, graph, scheme, runs)
                rows.append((name, i, scheme, *(float(got[k]) for k in ("B", "R", "P", "base_share", "reification", "provenance"))))
    return spark.createDataFrame(rows, "template string, instance int, scheme string, B double, R double, P double, base_share double, reification double, provenance double")


def run_realkg(spark: SparkSession, sf_dir: str, seeds: int = 20, runs: int = 1) -> DataFrame:
    """kind, seed, base and provenance seconds."""
    rows = []
    for kind in ("star", "union", "minus"):
        for seed in range(seeds):
            q = realkg(kind, seed)
            graph = kg(spark, sf_dir, predicates=predicates_of(q))
            rows.append((kind, seed, metrics.time_query(lambda q=q, g=graph: evaluate(q, base_graph(g)), runs), metrics.time_query(lambda q=q, g=graph: metrics.provenance_query(q, g, "quads"), runs)))
    return spark.createDataFrame(rows, "kind string, seed int, base double, provenance double")


def compare_systems(spark: SparkSession, sf_dir: str, names: list[str], runs: int = 1) -> DataFrame:
    """template, system and seconds: this engine, the relational and the molecule baseline (its blocks built and cached before the clock starts)."""
    rows = []
    for name in names:
        q = wbench(name)
        graph = kg(spark, sf_dir, predicates=predicates_of(q))
        blocks = molecules(graph.quads).cache()
        blocks.count()
        for system, make in (("ours", lambda: how(q, graph)), ("relational", lambda: relational_how(q, graph.quads)), ("molecule", lambda: molecule_how(q, blocks))):
            rows.append((name, system, metrics.time_query(make, runs)))
        blocks.unpersist()
    return spark.createDataFrame(rows, "template string, system string, seconds double")
