"""Mixing sources to target weights by budgets that flow down a domain - language - source tree.

``allocate`` splits a token budget among siblings by weight. A child that cannot use its share (its subtree holds fewer tokens
than ``max_epochs`` passes would need) is filled up and the shortage goes to its siblings; only what a whole subtree cannot use
reaches the siblings of its parent. ``select`` then takes each leaf's budget as a token prefix of seeded epochs: every epoch is
the leaf in another pseudo-random order, whole epochs first, then a prefix of the next one; the last document is cut.

Null levels form the child "(none)". Null text has no tokens. Weights are whole numbers up to 10,000; 0 excludes a child, a child
that the table doesn't name has weight ``default``. Tokens times weights must stay below 2^63. Rows with the same doc_id are all counted and selected as
rows of their own; fully equal rows are interchangeable. An empty table or a budget of 0 gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut, running_start, table, words

LEVELS = ("domain", "lang", "source")
#: Production weights, by level and name.
WEIGHTS = {"domain": {"d0": 4, "d1": 3, "d2": 2, "d3": 1}, "lang": {"en": 5, "de": 2, "fr": 2, "es": 1}, "source": {}}


def domain_of(source: Column) -> Column:
    """d0 to d3 by the number at the source's end; other names are their own domain."""
    number = F.regexp_extract(source, r"([0-9]{1,9})$", 1)
    return F.when(number != "", F.concat(F.lit("d"), (number.cast("long") % 4).cast("string"))).otherwise(F.coalesce(source, F.lit("(none)")))


def _weight(level: str, weights: dict, default: int) -> Column:
    col = F.lit(default).cast("long")
    for name, w in weights.get(level, {}).items():
        col = F.when(F.col(level) == name, F.lit(w).cast("long")).otherwise(col)
    return col


def _fill(nodes: DataFrame, parent: list[str], level: str) -> DataFrame:
    """Adds ``budget``: the parent's budget (column ``above``) dealt to nodes of capacity ``cap`` by ``weight``, in whole tokens."""
    group = Window.partitionBy(*parent) if parent else Window.partitionBy(F.lit(0))
    order = group.orderBy((F.col("cap") / F.col("weight")).asc(), F.col(level).asc())
    prior = order.rowsBetween(Window.unboundedPreceding, -1)
    n = nodes.withColumn("s", F.coalesce(F.sum("cap").over(prior), F.lit(0))).withColumn("w", F.sum("weight").over(group) - F.coalesce(F.sum("weight").over(prior), F.lit(0)))
    n = n.withColumn("full", F.col("cap") * F.col("w") <= F.col("weight") * (F.col("above") - F.col("s")))
    n = n.withColumn("rest", F.col("above") - F.coalesce(F.sum(F.when(F.col("full"), F.col("cap"))).over(group), F.lit(0))).withColumn("open", F.sum(F.when(~F.col("full"), F.col("weight"))).over(group))
    n = n.withColumn("share", F.when(F.col("full"), F.col("cap")).otherwise(F.expr("(rest * weight) div open")))
    n = n.withColumn("left", F.col("rest") - F.coalesce(F.sum(F.when(~F.col("full"), F.col("share"))).over(group), F.lit(0)))
    n = n.withColumn("rank", F.row_number().over(group.orderBy(F.col("full").asc(), F.col(level).asc())))
    n = n.withColumn("budget", F.col("share") + F.when(~F.col("full") & (F.col("rank") <= F.col("left")), 1).otherwise(0))
    return n.drop("s", "w", "full", "rest", "open", "share", "left", "rank", "above", "weight")


def allocate(leaves: DataFrame, weights: dict, budget: Column, max_epochs: int, levels: tuple = LEVELS, default: int = 1) -> DataFrame:
    """leaves: the levels and ``tokens``. Returns them with ``budget`` (long), at most ``max_epochs`` times tokens.

    budget is an expression over ``total``, the tokens of all leaves. Work is on one row per leaf of the catalogue.
    """
    usable = leaves
    for level in levels:
        usable = usable.where(_weight(level, weights, default) > 0)
    usable = usable.where(F.col("tokens") > 0).withColumn("cap", F.col("tokens") * max_epochs)
    total = leaves.agg(F.coalesce(F.sum("tokens"), F.lit(0)).alias("total")).select(budget.cast("long").alias("asked"))
    above = usable.agg(F.coalesce(F.sum("cap"), F.lit(0)).alias("c")).crossJoin(total).select(F.least("c", "asked").alias("above"))
    for k, level in enumerate(levels):
        nodes = usable.groupBy(*levels[: k + 1]).agg(F.sum("cap").alias("cap"), F.sum("tokens").alias("tokens")).withColumn("weight", _weight(level, weights, default))
        parent = list(levels[:k])
        nodes = nodes.join(above, parent) if parent else nodes.crossJoin(above)
        above = _fill(nodes, parent, level).withColumnRenamed("budget", "above")
        above = above if k == len(levels) - 1 else above.drop("cap", "tokens")
    return above.select(*levels, "tokens", F.col("above").alias("budget"))


def select(rows: DataFrame, allocation: DataFrame, seed: int, levels: tuple = LEVELS) -> DataFrame:
    """rows: doc_id, the levels, n_tokens. Returns them with epoch (int), start_token, take_tokens (long), one row per use."""
    plan = allocation.where("budget > 0").select(*[F.col(x).alias(f"_{x}") for x in levels], F.expr("budget div tokens").cast("int").alias("whole"), (F.col("budget") % F.col("tokens")).alias("rest"))
    met = rows.join(plan, [F.col(x) == F.col(f"_{x}") for x in levels]).drop(*[f"_{x}" for x in levels])
    full = met.where("whole > 0").withColumn("epoch", F.explode(F.sequence(F.lit(0), F.col("whole") - 1))).withColumn("take_tokens", F.col("n_tokens")).withColumn("start_token", F.lit(None).cast("long"))
    key = F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("whole").cast("string"), F.coalesce(F.col("doc_id").cast("string"), F.lit("")))).alias("k")
    part = running_start(met.where("rest > 0"), list(levels), key, ["doc_id", "n_tokens"], "n_tokens", "start_token").where("start_token < rest")
    part = part.withColumn("epoch", F.col("whole")).withColumn("take_tokens", F.least(F.col("n_tokens"), F.col("rest") - F.col("start_token")))
    cols = [*rows.columns, "epoch", "start_token", "take_tokens"]
    return full.select(*cols).unionByName(part.select(*cols))


def counted(docs: DataFrame) -> DataFrame:
    """doc_id, the levels and n_tokens (words) of each row."""
    named = docs.select("doc_id", domain_of(F.col("source")).alias("domain"), F.coalesce("lang", F.lit("(none)")).alias("lang"), F.coalesce("source", F.lit("(none)")).alias("source"), F.size(words(F.col("text"))).cast("long").alias("n_tokens"))
    return cut(named, "token-counts")


def mix(rows: DataFrame, weights: dict = WEIGHTS, budget_percent: int = 80, max_epochs: int = 2, seed: int = 17) -> DataFrame:
    """Counts, budgets and picks in one go: ``budget_percent`` of all tokens, dealt by ``weights``. rows as ``counted`` returns them."""
    leaves = rows.groupBy(*LEVELS).agg(F.sum("n_tokens").alias("tokens"))
    plan = cut(allocate(leaves, weights, F.expr(f"total * {budget_percent} div 100"), max_epochs), "leaf-budgets")
    return select(rows, plan, seed)


def op1_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    picked = mix(counted(table(spark, sf_dir, "documents")))
    return picked.select("doc_id", *LEVELS, "n_tokens", "epoch", "start_token", "take_tokens")


def _case(level: str) -> str:
    named = "".join(f" WHEN {level} = '{k}' THEN {v}" for k, v in WEIGHTS[level].items())
    return f"CASE{named} ELSE 1 END" if named else "1"


def _level_sql(k: int) -> str:
    level, parent, over = LEVELS[k], list(LEVELS[:k]), f"PARTITION BY {', '.join(LEVELS[:k])}" if k else ""
    by = f"({over} ORDER BY CAST(cap AS DOUBLE) / weight, {level} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)"
    join = f"JOIN b{k - 1} USING ({', '.join(parent)})" if k else "CROSS JOIN root"
    return f"""
n{k} AS (SELECT g.*, {_case(level)} AS weight, above FROM (SELECT {', '.join(LEVELS[: k + 1])}, sum(cap)::BIGINT AS cap, sum(tokens)::BIGINT AS tokens FROM leaves GROUP BY ALL) g {join}),
p{k} AS (SELECT *, coalesce(sum(cap) OVER {by}, 0)::BIGINT AS s, (sum(weight) OVER ({over}) - coalesce(sum(weight) OVER {by}, 0))::BIGINT AS w FROM n{k}),
q{k} AS (SELECT *, cap * w <= weight * (above - s) AS done FROM p{k}),
r{k} AS (SELECT *, above - coalesce(sum(cap) FILTER (WHERE done) OVER ({over}), 0)::BIGINT AS rest, (sum(weight) FILTER (WHERE NOT done) OVER ({over}))::BIGINT AS open FROM q{k}),
t{k} AS (SELECT *, CASE WHEN done THEN cap ELSE (rest * weight) // open END AS share FROM r{k}),
u{k} AS (SELECT *, rest - coalesce(sum(share) FILTER (WHERE NOT done) OVER ({over}), 0)::BIGINT AS spare, row_number() OVER ({over} ORDER BY done, {level}) AS rk FROM t{k}),
b{k} AS (SELECT {', '.join(LEVELS[: k + 1])}{', tokens' if k == 2 else ''}, share + CASE WHEN NOT done AND rk <= spare THEN 1 ELSE 0 END AS above FROM u{k})"""


OP1_SQL = rf"""
WITH rows AS (
  SELECT doc_id, CASE WHEN regexp_extract(source, '([0-9]{{1,9}})$', 1) <> '' THEN 'd' || (CAST(regexp_extract(source, '([0-9]{{1,9}})$', 1) AS BIGINT) % 4)
              ELSE coalesce(source, '(none)') END AS domain,
         coalesce(lang, '(none)') AS lang, coalesce(source, '(none)') AS source,
         CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS n_tokens FROM documents),
leaves AS (SELECT {', '.join(LEVELS)}, sum(n_tokens)::BIGINT AS tokens, 2 * sum(n_tokens)::BIGINT AS cap FROM rows GROUP BY ALL HAVING sum(n_tokens) > 0),
root AS (SELECT least(sum(cap), sum(tokens) * 80 // 100)::BIGINT AS above FROM leaves),
{','.join(_level_sql(k) for k in range(3))},
plan AS (SELECT domain, lang, source, CAST(above // tokens AS INT) AS whole, above % tokens AS rest FROM b2 WHERE above > 0),
met AS (SELECT * FROM rows JOIN plan USING (domain, lang, source)),
part AS (SELECT *, coalesce(sum(n_tokens) OVER (PARTITION BY domain, lang, source ORDER BY md5('17:' || whole || ':' || doc_id), doc_id, n_tokens ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS start_token FROM met WHERE rest > 0)
SELECT doc_id, domain, lang, source, n_tokens, CAST(epoch AS INT) AS epoch, CAST(NULL AS BIGINT) AS start_token, n_tokens AS take_tokens
FROM (SELECT *, unnest(range(whole)) AS epoch FROM met WHERE whole > 0)
UNION ALL
SELECT doc_id, domain, lang, source, n_tokens, whole AS epoch, start_token, least(n_tokens, rest - start_token) FROM part WHERE start_token < rest
"""
