"""Relational operators on annotated frames: columns and a value ``k`` of a semiring.

Every operator says what happens to k. Keys are compared as SQL does; where unbound values must meet, ``intersect`` and ``except_`` use null-safe equality.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from howprov.functions.semiring import Semiring

from .annotated import k_sum


def _right(b: DataFrame) -> DataFrame:
    return b.withColumnRenamed("k", "_k")


def join(a: DataFrame, b: DataFrame, on: list[str], K: Semiring, small: bool = False) -> DataFrame:
    """k = a.k times b.k. ``small`` broadcasts b: for sides whose size the caller has checked."""
    other = F.broadcast(_right(b)) if small else _right(b)
    return a.join(other, on).withColumn("k", K.times(F.col("k"), F.col("_k"))).drop("_k")


def semi(a: DataFrame, b: DataFrame, on: list[str], K: Semiring) -> DataFrame:
    """a's rows that meet b, with a's value unless what they meet sums to zero."""
    met = b.groupBy(*on).agg(K.total(F.col("k")).alias("_k"))
    return a.join(met, on).withColumn("k", F.when(K.is_zero(F.col("_k")), K.zero).otherwise(F.col("k"))).drop("_k")


def anti(a: DataFrame, b: DataFrame, on: list[str], K: Semiring) -> DataFrame:
    """k = a.k minus the sum of what the row meets; rows stay as the support."""
    met = b.groupBy(*on).agg(K.total(F.col("k")).alias("_k"))
    return a.join(met, on, "left").withColumn("k", K.minus(F.col("k"), F.coalesce(F.col("_k"), K.zero))).drop("_k")


def distinct(a: DataFrame, K: Semiring) -> DataFrame:
    """Equal rows become one with the marked sum."""
    return k_sum(a, [c for c in a.columns if c != "k"], K).withColumn("k", K.delta(F.col("k")))


def _all_equal(cols: list[str]) -> list[Column]:
    return [F.col(c).eqNullSafe(F.col(f"_r_{c}")) for c in cols]


def _shadow(b: DataFrame, cols: list[str], K: Semiring) -> DataFrame:
    return k_sum(b, cols, K).select(*[F.col(c).alias(f"_r_{c}") for c in cols], F.col("k").alias("_k"))


def intersect(a: DataFrame, b: DataFrame, K: Semiring) -> DataFrame:
    cols = [c for c in a.columns if c != "k"]
    both = k_sum(a, cols, K).join(_shadow(b, cols, K), _all_equal(cols))
    return both.select(*cols, K.times(F.col("k"), F.col("_k")).alias("k"))


def except_(a: DataFrame, b: DataFrame, K: Semiring) -> DataFrame:
    cols = [c for c in a.columns if c != "k"]
    both = k_sum(a, cols, K).join(_shadow(b, cols, K), _all_equal(cols), "left")
    return both.select(*cols, K.minus(F.col("k"), F.coalesce(F.col("_k"), K.zero)).alias("k"))


def range_join(a: DataFrame, b: DataFrame, point: str, low: str, high: str, width: float, K: Semiring) -> DataFrame:
    """a.point in [b.low, b.high): an equi-join on buckets of ``width``; intervals are repeated for each bucket they touch."""
    left = a.withColumn("_b", F.floor(F.col(point) / width).cast("long"))
    right = _right(b).withColumn("_b", F.explode(F.sequence(F.floor(F.col(low) / width).cast("long"), F.floor(F.col(high) / width).cast("long"))))
    met = left.join(right, "_b").where((F.col(point) >= F.col(low)) & (F.col(point) < F.col(high)))
    return met.withColumn("k", K.times(F.col("k"), F.col("_k"))).drop("_k", "_b")


def interval_join(a: DataFrame, b: DataFrame, by: list[str], ts_a: str, ts_b: str, seconds: int, K: Semiring) -> DataFrame:
    """b within ``seconds`` after a: buckets as long as the interval, each a row in its own and the next one."""
    micros = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    left = a.withColumn("_t", micros(ts_a)).withColumn("_b", F.explode(F.array(F.expr(f"_t div {seconds * 1_000_000}"), F.expr(f"_t div {seconds * 1_000_000} + 1"))))
    right = _right(b).withColumn("_u", micros(ts_b)).withColumn("_b", F.expr(f"_u div {seconds * 1_000_000}"))
    met = left.join(right, [*by, "_b"]).where((F.col("_u") >= F.col("_t")) & (F.col("_u") - F.col("_t") <= seconds * 1_000_000))
    return met.withColumn("k", K.times(F.col("k"), F.col("_k"))).drop("_k", "_b", "_t", "_u")


def asof(a: DataFrame, b: DataFrame, by: list[str], ts: str, K: Semiring) -> DataFrame:
    """Each a row with the latest b row at or before it (k = a.k times b.k); rows without one go. One sort of both sides, no join. Of b rows at one time, the greatest by its columns counts."""
    payload = [c for c in b.columns if c not in by and c not in (ts, "k")]
    cols_a = [c for c in a.columns if c != "k"]
    left = a.select(*cols_a, F.col("k").alias("_ka"), F.lit(None).cast(b.select(F.struct(*payload, F.col("k").alias("_kb"), F.col(ts).alias("matched_ts"))).schema[0].dataType).alias("_b"), F.lit(1).alias("_side"))
    right = b.select(*by, ts, F.struct(*payload, F.col("k").alias("_kb"), F.col(ts).alias("matched_ts")).alias("_b"), F.lit(0).alias("_side"))
    both = left.unionByName(right, allowMissingColumns=True)
    w = Window.partitionBy(*by).orderBy(ts, "_side", F.to_json("_b")).rowsBetween(Window.unboundedPreceding, 0)
    met = both.withColumn("_b", F.last("_b", ignorenulls=True).over(w)).where("_side = 1 and _b is not null")
    return met.select(*cols_a, *[F.col("_b")[c].alias(c if c not in cols_a else f"matched_{c}") for c in payload], F.col("_b.matched_ts").alias("matched_ts"), K.times(F.col("_ka"), F.col("_b._kb")).alias("k"))


def cheapest(a: DataFrame, n: int, names: list[str]) -> DataFrame:
    """The n rows of least cost (k of the cost semiring); annotations stay."""
    return a.orderBy("k", *names).limit(n)


def top_terms(long: DataFrame, keys: list[str], n: int, by: Column) -> DataFrame:
    """Of each answer's monomials in long form the n first by ``by``: a shortened explanation."""
    per = long.groupBy(*keys, "monomial").agg(by.alias("_by"))
    best = per.withColumn("rank", F.row_number().over(Window.partitionBy(*keys).orderBy(F.desc("_by"), "monomial"))).where(F.col("rank") <= n)
    return long.join(best.drop("_by"), [*keys, "monomial"])


def ranked(df: DataFrame, by: list[str], order: list[Column], buckets: int = 4) -> DataFrame:
    """Adds row_number, rank, dense_rank and ntile within ``by``; annotations stay with their rows."""
    w = Window.partitionBy(*by).orderBy(*order)
    return df.withColumns({"row_number": F.row_number().over(w), "rank": F.rank().over(w), "dense_rank": F.dense_rank().over(w), "ntile": F.ntile(buckets).over(w)})


def shifted(df: DataFrame, by: list[str], order: list[str], column: str, K: Semiring) -> DataFrame:
    """Adds the column's values of the rows before and after; k becomes the product with the previous row's, which the answer now depends on too."""
    w = Window.partitionBy(*by).orderBy(*order)
    out = df.withColumns({f"previous_{column}": F.lag(column).over(w), f"next_{column}": F.lead(column).over(w), "_k": F.lag("k").over(w)})
    return out.withColumn("k", K.times(F.col("k"), F.coalesce(F.col("_k"), K.one))).drop("_k")


def sample_terms(long: DataFrame, keys: list[str], per_mille: int, seed: int = 1) -> DataFrame:
    """A hash sample of whole monomials of the long form; asked for by name, never by size."""
    return long.where(F.pmod(F.xxhash64(F.lit(seed), *keys, "monomial"), F.lit(1000)) < per_mille)


def running_sources(df: DataFrame, by: list[str], order: list[str], source: str, rows: int) -> DataFrame:
    """The lineage of a sliding frame: sources of the row and the ``rows`` before it."""
    w = Window.partitionBy(*by).orderBy(*order).rowsBetween(-rows, 0)
    return df.withColumn("frame_sources", F.array_sort(F.collect_set(source).over(w)))


def approx_sources(df: DataFrame, keys: list[str], source: str) -> DataFrame:
    """About how many sources each answer has, by a sketch: for groups whose polynomial would never fit a cell."""
    return df.groupBy(*keys).agg(F.approx_count_distinct(source, 0.02).alias("sources"))


def salted_sum(df: DataFrame, keys: list[str], K: Semiring, salts: int = 32) -> DataFrame:
    """k_sum in two phases for semirings whose sum can't be combined before the shuffle (sets, polynomials): a hot answer is spread over ``salts`` tasks first."""
    rest = [c for c in df.columns if c not in (*keys, "k")]
    salted = df.withColumn("_salt", F.pmod(F.xxhash64(*(rest or [F.to_json(F.struct("k"))])), F.lit(salts)))
    return salted.groupBy(*keys, "_salt").agg(K.total(F.col("k")).alias("k")).groupBy(*keys).agg(K.total(F.col("k")).alias("k"))

