"""Nearest neighbours by collision counting over single projections with query-aware windows.

Vectors are dealt into slabs of bounded size. A slab keeps, for each of m random projections, its vectors sorted by projected value.
A query's windows are centred on its own projections and widen by virtual rehashing: in each round the radius grows by a factor
and every window with it; vectors met in at least ``threshold`` windows are verified by exact distance. A slab stops for a query when it has k
verified vectors within the radius that the windows stand for, or when its windows hold everything. A window over queries merges slabs.

The query set meets all slabs in blocks: queries are sent to each slab, slabs to each block, nothing else is paired. Vectors that are null,
zero, of another length than the first usable one, or hold null or non-finite parts take no part. A query's own row (same vec_id) is no
candidate. Rows with the same vec_id are candidates of their own; as queries they count once, by their smallest vector in array order. Ties go to the
smaller vec_id. An empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut, table

SLAB_ROWS, BLOCK_QUERIES = 8_192, 8_192
#: Parameters: projections, share of them that a candidate must collide in, growth of the radius per round, first half-width by radius.
PROJECTIONS, THRESHOLD, GROWTH, WIDTH = 48, 0.7, 1.25, 1.5


def usable(v: Column) -> Column:
    good = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return F.coalesce(v.isNotNull() & good & F.exists(v, lambda x: x != 0), F.lit(False))


class SortedProjections:
    """Projections of one slab, each sorted; ids and exact vectors beside them."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, directions: np.ndarray):
        self.ids, self.vectors = ids, vectors
        values = np.einsum("nd,md->mn", vectors, directions)
        self.order = values.argsort(axis=1, kind="stable")
        self.values = np.take_along_axis(values, self.order, axis=1)

    def search(self, query_id: int, query: np.ndarray, projected: np.ndarray, k: int, threshold: int, radius: float, growth: float, width: float) -> tuple[np.ndarray, np.ndarray]:
        """The k nearest found: positions and exact distances."""
        m, n = self.values.shape
        counts, done = np.zeros(n, np.int32), np.zeros(n, bool)
        low = high = np.array([np.searchsorted(self.values[j], projected[j]) for j in range(m)])
        best, best_d = np.empty(0, np.int64), np.empty(0)
        own = self.ids == query_id
        while True:
            half = width * radius
            new_low = np.array([np.searchsorted(self.values[j], projected[j] - half) for j in range(m)])
            new_high = np.array([np.searchsorted(self.values[j], projected[j] + half, "right") for j in range(m)])
            new_low, new_high = np.minimum(new_low, low), np.maximum(new_high, high)
            met = [self.order[j, a:b] for j in range(m) for a, b in ((new_low[j], low[j]), (high[j], new_high[j])) if b > a]
            if met:
                counts += np.bincount(np.concatenate(met), minlength=n).astype(np.int32)
            low, high = new_low, new_high
            fresh = np.flatnonzero((counts >= threshold) & ~done & ~own)
            if len(fresh):
                done[fresh] = True
                gap = self.vectors[fresh] - query
                d = np.sqrt((gap * gap).sum(axis=1))
                best, best_d = np.concatenate([best, fresh]), np.concatenate([best_d, d])
                first = np.lexsort((self.ids[best], best_d))[:k]
                best, best_d = best[first], best_d[first]
            if len(best) == k and best_d[-1] <= radius or (low == 0).all() and (high == n).all():
                return best, best_d
            radius *= growth


def search(vectors: DataFrame, queries: DataFrame, k: int = 10, projections: int = PROJECTIONS, threshold: float = THRESHOLD, growth: float = GROWTH, width: float = WIDTH, slab_rows: int = SLAB_ROWS, block_queries: int = BLOCK_QUERIES, seed: int = 5) -> DataFrame:
    """vectors, queries: vec_id, v (array<float>). Returns query_id, rank, vec_id, score (Euclidean distance)."""
    spark = vectors.sparkSession
    schema = "query_id long, vec_id long, score double"
    n, shape = vectors.count(), vectors.select(F.size("v").alias("d")).groupBy("d").count().orderBy(F.desc("count"), "d").first()
    ranked = Window.partitionBy("query_id").orderBy("score", "vec_id")
    if shape is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    dim = shape["d"]
    all_rows, asked = vectors.where(F.size("v") == dim), queries.where(F.size("v") == dim).groupBy("vec_id").agg(F.min("v").alias("v"))
    slabs, blocks = max(1, -(-n // slab_rows)), max(1, -(-asked.count() // block_queries))
    slab = F.pmod(F.xxhash64("vec_id", "v"), F.lit(slabs)).cast("int")
    block = F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int")
    left = all_rows.select("vec_id", "v", slab.alias("slab"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("block"))
    right = asked.select("vec_id", "v", F.explode(F.sequence(F.lit(0), F.lit(slabs - 1))).alias("slab"), block.alias("block"))
    least = max(1, int(np.ceil(threshold * projections)))

    def run(base: pd.DataFrame, ask: pd.DataFrame) -> pd.DataFrame:
        if base.empty or ask.empty:
            return pd.DataFrame({"query_id": [], "vec_id": [], "score": []})
        directions = np.random.default_rng(seed).standard_normal((projections, dim))
        points = np.stack(base["v"].to_numpy()).astype(np.float64)
        index = SortedProjections(base["vec_id"].to_numpy(), points, directions)
        some = points[:: max(1, len(points) // 64)]
        spread = np.sqrt(((some[:, None] - some[None]) ** 2).sum(axis=2))
        start = max(float(np.quantile(spread[~np.eye(len(some), dtype=bool)], 0.05)) * 0.7 if len(some) > 1 else 0.0, 1e-9)
        out: list[tuple] = []
        for query_id, v in zip(ask["vec_id"], ask["v"], strict=True):
            q = np.asarray(v, np.float64)
            at, d = index.search(query_id, q, np.einsum("d,md->m", q, directions), k, least, start, growth, width)
            out += [(query_id, int(index.ids[i]), float(x)) for i, x in zip(at, d, strict=True)]
        return pd.DataFrame(out, columns=["query_id", "vec_id", "score"])

    found = left.groupBy("slab", "block").cogroup(right.groupBy("slab", "block")).applyInPandas(run, schema)
    return found.withColumn("rank", F.row_number().over(ranked)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op3_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings").where(F.col("vec_id").isNotNull() & usable(F.col("embedding"))).select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").alias("v"))
    return search(cut(rows, "vectors"), rows.where("vec_id % 100 = 0"))
