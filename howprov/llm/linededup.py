"""Line dedup: lines that many documents share stay in one document only.

Lines are exploded, hashed to 128 bits, counted per hash with map-side combining, and the text is put together again by position.
Documents are told apart by doc_id: rows that share one are one document to the count, and all rows with the largest doc_id keep
their lines. Rows without doc_id count as no document, never hold a line, and lose lines that documents share. Null and empty texts are one empty line.
Columns besides text pass through unchanged, whatever their names. Lines equal after trimming and lower-casing share a key; keys shorter than
``min_chars`` are left alone.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SPACES, cut, fresh_names, lowered, table


def line_key(line: Column) -> Column:
    return lowered(F.btrim(line, F.lit(SPACES)))


def _digest(key: Column) -> Column:
    """128 bits: two 64-bit hashes with different seeds."""
    return F.struct(F.xxhash64(key).alias("a"), F.xxhash64(F.lit(20011), key).alias("b"))


def drop_shared_lines(docs: DataFrame, min_chars: int = 20, min_docs: int = 3) -> tuple[DataFrame, str, str]:
    """docs with ``text`` rebuilt and two more columns, the numbers of lines before and of those dropped (long), whose names come along. One row per input row.

    The wide text moves once, to meet the positions to drop; without any such position for a row its text is kept as it is. A line that
    very many documents share is counted by (line, document) first, so no task gets all of its occurrences.
    """
    keyed = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    keyed = keyed.select("doc_id", F.xxhash64("text").alias("h"), F.posexplode(F.transform(F.split("text", "\n"), line_key)).alias("pos", "key")).where(F.char_length("key") >= min_chars)
    lines = keyed.select("doc_id", "h", "pos", _digest(F.col("key")).alias("d")).select("doc_id", "h", "pos", "d.a", "d.b")
    per_row = docs.select("doc_id", F.array_distinct(F.transform(F.filter(F.transform(F.split(F.coalesce("text", F.lit("")), "\n"), line_key), lambda k: F.char_length(k) >= min_chars), _digest)).alias("ds"))
    shared = per_row.where(F.col("doc_id").isNotNull()).select("doc_id", F.explode("ds").alias("d")).groupBy(F.col("d.a").alias("a"), F.col("d.b").alias("b")).agg(F.count_distinct("doc_id").alias("n"), F.max("doc_id").alias("holder")).where(F.col("n") >= min_docs)
    shared = cut(shared.select("a", "b", "holder"), "shared-lines")
    drops = lines.join(shared, ["a", "b"]).where(~F.col("doc_id").eqNullSafe(F.col("holder")))
    d, h, gone, t, k, p, n_lines, n_dropped = fresh_names(docs, "row_id", "row_hash", "gone", "whole", "whole_hash", "parts", "n_lines", "n_dropped")
    drops = drops.groupBy("doc_id", "h").agg(F.collect_set("pos").alias(gone)).select(F.col("doc_id").alias(d), F.col("h").alias(h), gone)
    whole = docs.withColumn(t, F.coalesce("text", F.lit(""))).withColumn(k, F.xxhash64(t))
    met = whole.join(drops, F.col("doc_id").eqNullSafe(F.col(d)) & (F.col(k) == F.col(h)), "left")
    met = met.withColumn(p, F.split(t, "\n"))
    stay = F.array_except(F.sequence(F.lit(0), F.size(p) - 1), F.col(gone))
    kept = F.array_join(F.transform(stay, lambda i: F.get(p, i)), "\n")
    met = met.withColumn(n_lines, F.size(p).cast("long")).withColumn(n_dropped, F.coalesce(F.size(gone), F.lit(0)).cast("long"))
    met = met.withColumn("text", F.when(F.col(gone).isNull(), F.col(t)).otherwise(kept))
    return met.select(*docs.columns, n_lines, n_dropped), n_lines, n_dropped


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out, n_lines, n_dropped = drop_shared_lines(table(spark, sf_dir, "documents"))
    return out.select("doc_id", F.col(n_lines).alias("n_lines"), F.col(n_dropped).alias("n_dropped"), F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"))


OP10_SQL = r"""
WITH lines AS (
  SELECT doc_id, text, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
         generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos
  FROM documents),
keyed AS (
  SELECT doc_id, pos, line,
         translate(trim(line, chr(9) || chr(10) || chr(11) || chr(12) || chr(13) || ' '),
                   'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key
  FROM lines),
shared AS (
  SELECT key, max(doc_id) AS holder FROM keyed WHERE length(key) >= 20
  GROUP BY key HAVING count(DISTINCT doc_id) >= 3),
marked AS (
  SELECT k.doc_id, k.pos, k.line, s.key IS NOT NULL AND k.doc_id <> s.holder AS gone
  FROM keyed k LEFT JOIN shared s ON k.key = s.key)
SELECT doc_id, CAST(count(*) AS BIGINT) AS n_lines, CAST(count(*) FILTER (WHERE gone) AS BIGINT) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""
