"""Readers of triples and quads, and writers of quads and provenance."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from howprov.functions import poly

_TERM = r'(<[^<>]*>|_:[^\s]+|"(?:[^"\\]|\\.)*"(?:@[A-Za-z0-9-]+|\^\^<[^<>]*>)?)'
_LINE = rf"^\s*{_TERM}\s+{_TERM}\s+{_TERM}(?:\s+{_TERM})?\s*\.\s*$"


def read_triples(spark: SparkSession, path: str, fmt: str = "nt") -> DataFrame:
    """s, p, o, g from N-Triples, N-Quads, CSV with a header s,p,o[,g], JSON lines or Parquet. A line without a graph gets a source made of its content; lines that aren't statements are left out."""
    if fmt in ("nt", "nq"):
        lines = spark.read.text(path).where(F.col("value").rlike(_LINE))
        df = lines.select(*[F.regexp_extract("value", _LINE, i + 1).alias(c) for i, c in enumerate("spog")])
        bare = lambda c: F.when(F.startswith(c, F.lit("<")), F.substring(c, 2, 1_000_000).substr(F.lit(1), F.length(c) - 2)).otherwise(F.col(c))
        df = df.select(*[bare(c).alias(c) for c in "spog"]).withColumn("g", F.when(F.col("g") != "", F.col("g")))
    elif fmt == "csv":
        df = spark.read.option("header", True).csv(path)
    else:
        df = spark.read.format(fmt).load(path)
    df = df if "g" in df.columns else df.withColumn("g", F.lit(None).cast("string"))
    return df.select("s", "p", "o", F.coalesce("g", F.concat(F.lit("u:"), F.md5(F.concat_ws("\x1f", "s", "p", "o")))).alias("g"))


def write_quads(df: DataFrame, path: str) -> None:
    """A directory for each predicate, sorted by subject and object: patterns with a constant predicate read one directory and few row groups of it."""
    df.repartitionByRange("p", "s").sortWithinPartitions("p", "s", "o").write.partitionBy("p").mode("overwrite").parquet(path)


def read_quads(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path).select("s", F.col("p").cast("string").alias("p"), "o", "g")


def write_provenance(decoded: DataFrame, path: str, form: str = "text", keys: list[str] | None = None) -> None:
    """``text``: answers and polynomials. ``long``: a row for each source of each monomial. ``columns``: the frame as it is, such as a provenance table."""
    out = poly.long_form(decoded, "poly", keys or [c for c in decoded.columns if c != "poly"]) if form == "long" else decoded
    out.write.mode("overwrite").parquet(path)
