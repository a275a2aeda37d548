"""Measures: phase times, shares of reification and provenance, sizes, growth, soundness, and what a plan is made of."""

from __future__ import annotations

import math
import threading
import time
from collections import Counter
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .functions import poly
from .functions.semiring import PYTHON, Semiring
from .operators.annotated import annotate
from .operators.baselines import on_reified, original
from .operators.decode import PTable, decode_flat, decode_tree, how, provenance_table
from .operators.evaluate import Graph, base_graph, evaluate
from .plans import algebra as A
from .plans.rewrite import LEAF, rewrite_flat, rewrite_tree
from .sources.reify import encode


def drain(df: DataFrame) -> None:
    """Runs a query to its end without bringing rows to the driver."""
    df.write.format("noop").mode("overwrite").save()


class TimedOut(RuntimeError):
    pass


def time_query(make: Callable[[], DataFrame], runs: int = 5, warmup: int = 1, timeout: float = 300.0) -> float:
    """Mean seconds over ``runs`` after ``warmup``; jobs beyond ``timeout`` are cancelled."""
    spent = []
    for i in range(warmup + runs):
        df = make()
        tag = f"howprov-{id(df)}"
        spark = df.sparkSession
        late = threading.Event()

        def stop(spark=spark, tag=tag, late=late) -> None:
            late.set()
            spark.interruptTag(tag)

        spark.addTag(tag)
        timer = threading.Timer(timeout, stop)
        timer.start()
        began = time.perf_counter()
        try:
            drain(df)
        except Exception as e:
            if late.is_set():
                raise TimedOut(f"more than {timeout} s") from e
            raise
        finally:
            timer.cancel()
            spark.removeTag(tag)
        if i >= warmup:
            spent.append(time.perf_counter() - began)
    return sum(spent) / len(spent)


@dataclass(frozen=True)
class Shares:
    """Shares of the provenance query's time; they add up to 1."""

    base: float
    reification: float
    provenance: float


def shares(b: float, r: float, p: float) -> Shares:
    return Shares(b / p, (r - b) / p, (p - r) / p)


def overheads(b: float, r: float, p: float) -> dict[str, float]:
    return {"share": (p - r) / p, "factor": p / r, "over_base": p / b}


def provenance_query(q: A.Query, graph: Graph, scheme: str) -> DataFrame:
    """P: the rewritten query, before decoding."""
    r = rewrite_flat(q, scheme) if A.is_monotone(q) else rewrite_tree(q, scheme)
    return evaluate(r.query, graph)


def scheme_graph(graph: Graph, scheme: str) -> Graph:
    return graph if scheme == "quads" else Graph(graph.spark, encode(graph.quads, scheme), graph.tables, scheme)


def compare_versions(q: A.Query, graph: Graph, scheme: str, runs: int = 5, warmup: int = 1) -> dict[str, float]:
    """Seconds of B, R and P, and the shares."""
    reified = scheme_graph(graph, scheme)
    base = base_graph(graph)
    b = time_query(lambda: original(q, base), runs, warmup)
    r = time_query(lambda: on_reified(q, reified, scheme), runs, warmup)
    p = time_query(lambda: provenance_query(q, reified, scheme), runs, warmup)
    s = shares(b, r, p)
    return {"B": b, "R": r, "P": p, "base_share": s.base, "reification": s.reification, "provenance": s.provenance}


def phases(q: A.Query, graph: Graph, scheme: str = "quads") -> dict[str, float]:
    """Seconds of rewriting, execution and decoding."""
    began = time.perf_counter()
    flat = A.is_monotone(q)
    r = rewrite_flat(q, scheme) if flat else rewrite_tree(q, scheme)
    rewritten = time.perf_counter()
    table = evaluate(r.query, graph)
    drain(table)
    executed = time.perf_counter()
    drain(decode_flat(table, r.solution, r.flat) if flat else decode_tree(PTable(table, r.solution, r.tree)))
    return {"rewriting": rewritten - began, "execution": executed - rewritten, "decoding": max(0.0, time.perf_counter() - executed - (executed - rewritten))}


def sizes(q: A.Query, graph: Graph) -> DataFrame:
    """One row: answers in the support, actual answers, rows and columns of the provenance table, columns added."""
    from .functions.semiring import boolean

    r = rewrite_tree(q)
    pt = provenance_table(r, graph)
    added = len(r.tree.columns())
    held = annotate(q, graph, boolean()).agg(F.count(F.lit(1)).alias("support"), F.count_if(F.col("k")).alias("actual"))
    rows = pt.df.distinct().agg(F.count(F.lit(1)).alias("provenance_rows"))
    return held.crossJoin(rows).select("support", "actual", "provenance_rows", F.lit(len(r.solution) + added).cast("long").alias("columns"), F.lit(added).cast("long").alias("columns_added"), F.lit(sum(n.op == LEAF for n in r.tree.walk())).cast("long").alias("leaves"))


def scheme_sizes(graph: Graph) -> DataFrame:
    """scheme, triples."""
    out = None
    for scheme in ("none", "quads", "statement", "standard"):
        df = encode(graph.quads, scheme).agg(F.count(F.lit(1)).alias("triples")).select(F.lit(scheme).alias("scheme"), "triples")
        out = df if out is None else out.unionByName(df)
    return out


def scaling_fit(points: list[tuple[float, float]]) -> float:
    """Slope of log seconds over log size: 1 is linear."""
    x, y = [math.log(a) for a, _ in points], [math.log(b) for _, b in points]
    mx, my = sum(x) / len(x), sum(y) / len(y)
    return sum((a - mx) * (b - my) for a, b in zip(x, y, strict=True)) / sum((a - mx) ** 2 for a in x)


def commutes(q: A.Query, graph: Graph, K: Semiring, valuation: DataFrame, values: dict, decoded: DataFrame | None = None) -> DataFrame:
    """Per answer: the polynomial specialised (ours), the annotated value (expected), and whether they agree.

    ``values`` is the valuation table as a dict, for the text kernel; both give sources without a value the one.
    """
    k = PYTHON[K.name]
    names = sorted(A.in_scope(q))
    kind = {"boolean": "boolean", "bag": "long"}.get(K.name, "double")
    ours = (decoded if decoded is not None else how(q, graph)).withColumn("ours", poly.kernel(lambda t: poly.evaluate(t, lambda s: values.get(s, k.one), k), kind)(F.col("poly")))
    expected = annotate(q, graph, K, valuation).select(*[F.col(n).alias(f"_x_{n}") for n in names], F.col("k").cast(kind).alias("expected"))
    met = ours.join(expected, [F.col(n).eqNullSafe(F.col(f"_x_{n}")) for n in names], "left")
    same = F.abs(F.col("ours") - F.col("expected")) < 1e-9 if kind == "double" else F.col("ours") == F.col("expected")
    return met.select(*names, "ours", "expected", F.coalesce(same | F.col("ours").eqNullSafe(F.col("expected")), F.lit(False)).alias("agrees"))


def plan_ops(df: DataFrame) -> Counter:
    """How often each operator occurs in the physical plan."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return Counter(x for x in __import__("re").findall(r"[A-Z]\w*(?:Join|Exchange|Aggregate|Scan|Sort|Window|Generate|Product|Python|Pandas)\b|Exchange|CartesianProduct|BroadcastNestedLoopJoin", text))

