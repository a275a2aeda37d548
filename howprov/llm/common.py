"""Helpers shared by the operators: reading tables, cutting lineage, binned running sums."""

from __future__ import annotations

import atexit
import re
import sys
import tempfile
import threading
import types
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from typing import Any

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: The white space of the word contract, [\x20\x09-\x0D], and the letters that are lower-cased.
SPACES = "\t\n\x0b\x0c\r "
SPACE_PATTERN = r"[\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: ``spark.checkpoint.dir``. Where it is unset, a session of one machine (tests) gets a temporary one; on a cluster that is an error."""
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not where:
        if not re.fullmatch(r"local(\[[^]]*\])?", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        where = getattr(shared_dir, "own", None) or tempfile.mkdtemp(prefix="howprov-")
        shared_dir.own = where
    return where.rstrip("/")


#: Paths written within each ``temporary`` block that is open, innermost last.
_blocks = threading.local()


def _open_blocks() -> list[dict[str, None]]:
    if not hasattr(_blocks, "open"):
        _blocks.open = []
    return _blocks.open


def scratch(spark: SparkSession, label: str) -> str:
    """A fresh path in the shared folder, removed when the ``temporary`` block around it or, outside of any, the driver's Python ends."""
    path = f"{shared_dir(spark)}/howprov-{label}-{uuid.uuid4().hex}"
    atexit.register(remove, spark, path)
    if _open_blocks():
        _open_blocks()[-1][path] = None
    return path


@contextmanager
def temporary(spark: SparkSession) -> Iterator[Callable[[DataFrame], DataFrame]]:
    """Removes at its end what ``cut`` wrote within, but for tables that were passed to the function it gives; those belong to the block around."""
    mine: dict[str, None] = {}
    _open_blocks().append(mine)

    def keep(df: DataFrame) -> DataFrame:
        path = df._written_at
        mine.pop(path, None)
        if len(_open_blocks()) > 1:
            _open_blocks()[-2][path] = None
        return df

    try:
        yield keep
    finally:
        _open_blocks().remove(mine)
        for path in mine:
            remove(spark, path)


def remove(spark: SparkSession, path: str) -> None:
    """Delete ``path`` on whatever store holds it; a session that has ended leaves nothing to do."""
    if spark.sparkContext._jsc is None or spark.sparkContext._gateway is None:
        return
    jvm = spark.sparkContext._jvm
    try:
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
    except Exception:  # noqa: BLE001 - at exit the gateway may already be gone
        return


def cut(df: DataFrame, label: str) -> DataFrame:
    """``df`` written once to the shared folder and read back: later jobs restart from the files when executors are lost."""
    path = scratch(df.sparkSession, label)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._written_at = path
    return out


def discard(*tables: DataFrame | None) -> None:
    """Removes what ``cut`` has written for tables that nothing reads any more."""
    for t in tables:
        if t is not None and getattr(t, "_written_at", None):
            remove(t.sparkSession, t._written_at)


def lowered(text: Column) -> Column:
    """A-Z to a-z; all other characters stay."""
    return F.translate(text, UPPER, LOWER)


def words(text: Column) -> Column:
    """The maximal runs without white space, in order; null text has none."""
    trimmed = F.btrim(F.coalesce(text, F.lit("")), F.lit(SPACES))
    return F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, SPACE_PATTERN))


def running_start(df: DataFrame, group: list[str], order: Column, ties: list[str], value: str, out: str, dense: str | None = None) -> DataFrame:
    """Adds ``out``: the sum of ``value`` over the rows of the group that come before in ``order`` (hex text, evenly spread).

    No task gets a whole group: the order key's leading digits split a group of n rows into about n / max(256, sqrt n) bins of
    near-equal size; bins are summed first, then rows within their bin. ``dense`` names a column that gets the row number from 0.
    """
    sizes = df.groupBy(*group).agg(F.count(F.lit(1)).alias("_rows")) if group else df.agg(F.count(F.lit(1)).alias("_rows"))
    sizes = sizes.select(*[F.col(g).alias(f"_g{i}") for i, g in enumerate(group)], F.ceil(F.col("_rows") / F.greatest(F.lit(256.0), F.sqrt("_rows"))).cast("long").alias("_bins"))
    same = [F.col(g).eqNullSafe(F.col(f"_g{i}")) for i, g in enumerate(group)]
    keyed = df.withColumn("_o", order).join(sizes, same) if group else df.withColumn("_o", order).crossJoin(F.broadcast(sizes))
    keyed = keyed.withColumn("_b", F.shiftright(F.conv(F.substring("_o", 1, 8), 16, 10).cast("long") * F.col("_bins"), 32)).drop("_bins", *[f"_g{i}" for i in range(len(group))])
    inside = Window.partitionBy(*group, "_b").orderBy("_o", *ties).rowsBetween(Window.unboundedPreceding, -1)
    before = Window.partitionBy(*group).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    first = keyed.groupBy(*group, "_b").agg(F.sum(value).alias("_v"), F.count(F.lit(1)).alias("_n"))
    first = first.select(*[F.col(g).alias(f"_g{i}") for i, g in enumerate(group)], F.col("_b").alias("_b2"), F.coalesce(F.sum("_v").over(before), F.lit(0)).alias("_base"), F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_nbase"))
    placed = keyed.withColumn("_in", F.coalesce(F.sum(value).over(inside), F.lit(0))).withColumn("_nin", F.count(F.lit(1)).over(inside))
    same = [F.col(g).eqNullSafe(F.col(f"_g{i}")) for i, g in enumerate(group)] + [F.col("_b") == F.col("_b2")]
    joined = placed.join(first, same).withColumn(out, (F.col("_base") + F.col("_in")).cast("long"))
    if dense:
        joined = joined.withColumn(dense, (F.col("_nbase") + F.col("_nin")).cast("long"))
    return joined.drop("_o", "_b", "_b2", "_in", "_nin", "_base", "_nbase", *[f"_g{i}" for i in range(len(group))])


def bounded(df: DataFrame, rows: int = 100_000) -> DataFrame:
    """A written table of one row per group, with a broadcast hint when its counted size is under ``rows``; without it the planner decides."""
    return F.broadcast(df) if df.count() <= rows else df


def fresh_names(df: DataFrame, *names: str) -> list[str]:
    """The names, each with as many underscores before it as it takes to differ from all columns of df."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        taken.add(name.lower())
        out.append(name)
    return out


def worker_cache(name: str, make: Callable[[], Any]) -> Any:
    """What one task has learned, such as ids of words, kept in the Python process for the next; a worker keeps one such thing at a time."""
    caches = sys.modules.setdefault("howprov_worker_state", types.ModuleType("howprov_worker_state")).__dict__.setdefault("caches", {})
    if name not in caches:
        caches.clear()
        caches[name] = make()
    return caches[name]
