"""The corpus pipeline: toxicity, line dedup, near-duplicates, mixing, packing, each over what the stage before it kept.

Stages take and return the columns of ``documents`` (doc_id, text, lang, source, n_chars; others pass through); the last one returns packed pieces.
Rows that share a doc_id are one document to the near-duplicate stage and are kept or dropped together.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from howprov.llm import linededup, mixing, neardup, packing, toxicity
from howprov.llm.common import cut, discard, fresh_names, table, temporary

#: SQL can express neither the learned score nor the packing.
ORACLE_SQL = None
#: The mixture keeps each document once at most, so that it doesn't bring copies back, and has this percentage of all tokens.
MIX_PERCENT = 80


def keep_civil(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose toxicity score is under the threshold."""
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    (score,) = fresh_names(docs, "score")
    return toxicity.scored(docs, model, score).where(F.col(score) < toxicity.THRESHOLD).select(*docs.columns)


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without lines that others share; n_chars is counted anew."""
    return linededup.drop_shared_lines(docs)[0].withColumn("n_chars", F.char_length("text").cast("long")).select(*docs.columns)


def keep_distinct(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates: five-word shingles, similarity 0.8."""
    with temporary(spark) as keep:
        gone = keep(cut(neardup.near_duplicates(docs, k=5, percent=80).where(~F.col("kept")).select("doc_id").distinct(), "near-copies"))
    return docs.join(gone.hint("merge"), "doc_id", "left_anti").select(*docs.columns)


def keep_mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents picked by the target weights; the last one of each leaf's prefix stays whole. Rows without doc_id go by a hash of their text, equal ones together."""
    ident = F.coalesce(F.col("doc_id").cast("long"), -1 - F.pmod(F.xxhash64("text"), F.lit(1 << 62)))
    with temporary(spark) as keep:
        picked = mixing.mix(mixing.counted(docs.withColumn("doc_id", ident)), budget_percent=MIX_PERCENT, max_epochs=1)
        picked = keep(cut(picked.select(F.col("doc_id").alias("_picked")).distinct(), "picked"))
    return docs.join(picked.hint("merge"), ident == F.col("_picked"), "left_semi").select(*docs.columns)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of at most 4096 tokens."""
    return packing.pack(docs)


STAGES = [("toxicity", keep_civil), ("line dedup", drop_lines), ("near-duplicates", keep_distinct), ("mixing", keep_mixture), ("packing", pack)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each stage's result is written and read again, so that a lost executor costs one stage at most."""
    docs, before = table(spark, sf_dir, "documents"), None
    for name, stage in STAGES[:-1]:
        with temporary(spark) as keep:
            docs = keep(cut(stage(spark, docs, sf_dir), f"stage-{name.replace(' ', '-')}"))
        discard(before)
        before = docs
    return STAGES[-1][1](spark, docs, sf_dir)
