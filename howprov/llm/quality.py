"""Quality rules: fixed base rules, then robust multivariate outliers per language and source.

Each text's counts are turned into five statistics; for every (language, source), every language and the whole table, location and
scatter of the statistics are estimated by the minimum covariance determinant. Three starts around the medians (absolute deviations alone;
correlations of the statistics' hyperbolic tangents; the covariance of spatial signs) take two concentration steps each, which re-estimate
mean and covariance from the ``half`` of rows that lie nearest. The start of least determinant goes on until no step lowers its
determinant by more than ``TOLERANCE`` of its logarithm (or for ``steps`` steps), and of all that it met the estimate of least determinant counts.
The squared ``FLOORS`` are part of each covariance, determinants included, so that statistics that hardly vary don't make it singular.

A row is rejected when its squared Mahalanobis distance is over ``cutoff``. Distances are scaled down where their median is over that of
the chi-square law, never up: the floors widen the scatter, so medians are mostly below it and the cutoff is looser than the quantile that
it is named after. A row is measured against the finest of its groups that has ``min_rows`` rows; a table with fewer rows has no outliers.

Rows that fail the base rules are neither measured nor used for estimates. Null and empty texts have no words and fail. Null language and
source are groups of their own. Repeated rows count as often as they occur. Only sums, counts and quantile sketches per group leave a
task, so a group that holds most rows is no bottleneck.
"""

from __future__ import annotations

from itertools import combinations_with_replacement

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SPACES, bounded, cut, table, words

P = 5
#: Median and 0.99999 quantile of the chi-square law with five degrees of freedom; a bound only, as floors make distances smaller.
CHI_MEDIAN, CUTOFF = 4.3515, 30.86
#: Spread that every statistic has at least; what varies less is no sign of junk: length by a factor of 1.6, characters a word by 6 %, symbols by a factor of 2, an eighth of the lines or words repeated.
FLOORS = (0.5, 0.06, 0.7, 0.12, 0.12)
#: A concentration step that lowers the logarithm of a determinant by no more than this is the last.
TOLERANCE = 1e-3
X = [f"x{i}" for i in range(P)]
PAIRS = list(combinations_with_replacement(range(P), 2))


def text_statistics(docs: DataFrame, keep: list[str]) -> DataFrame:
    """The columns ``keep`` and n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_lines (long)."""
    t = F.coalesce("text", F.lit(""))
    a = docs.select(*keep, t.alias("t"), words(t).alias("w"), F.filter(F.split(t, "\n"), lambda x: F.btrim(x, F.lit(SPACES)) != "").alias("l"))
    windows = F.transform(F.sequence(F.lit(0), F.size("w") - 3), lambda i: F.xxhash64(F.get("w", i), F.get("w", i + 1), F.get("w", i + 2)))
    bare = F.char_length("t") - F.char_length(F.translate("t", SPACES, ""))
    a = a.select(
        *keep,
        F.size("w").cast("long").alias("n_words"),
        (F.char_length("t") - bare).cast("long").alias("word_chars"),
        (F.char_length("t") - F.char_length(F.translate("t", "#*$%&|<>", ""))).cast("long").alias("n_symbols"),
        F.size("l").cast("long").alias("n_lines"),
        (F.size("l") - F.size(F.array_distinct("l"))).cast("long").alias("n_dup_lines"),
        F.when(F.size("w") >= 3, windows).otherwise(F.array().cast("array<bigint>")).alias("h"),
    )
    twice = F.size(F.array_distinct("h")) < F.size("h")
    a = a.withColumn("s", F.when(twice, F.array_sort(F.transform("h", lambda x, i: F.struct(x.alias("x"), i.alias("i")))))).drop("h")
    same = lambda i, j: F.get("s", i)["x"] == F.get("s", j)["x"]
    hit = F.filter("s", lambda e, i: ((i > 0) & F.coalesce(same(i, i - 1), F.lit(False))) | F.coalesce(e["x"] == F.get("s", i + 1)["x"], F.lit(False)))
    covered = F.size(F.array_distinct(F.flatten(F.transform(hit, lambda e: F.array(e["i"], e["i"] + 1, e["i"] + 2)))))
    return a.withColumn("n_repeat_words", F.when(F.col("s").isNull(), 0).otherwise(covered).cast("long")).drop("s")


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def _features() -> list[Column]:
    n = F.greatest(F.col("n_words"), F.lit(1))
    return [
        F.log(n.cast("double")),
        F.log(F.greatest(F.col("word_chars"), F.lit(1)) / n),
        F.log1p(1000.0 * F.col("n_symbols") / F.greatest(F.col("word_chars"), F.lit(1))),
        F.col("n_dup_lines") / F.greatest(F.col("n_lines"), F.lit(1)),
        F.col("n_repeat_words") / n,
    ]


def _distance() -> Column:
    """Squared distance of x0.. to m0.., by the inverse scatter q_ij."""
    d = [F.col(X[i]) - F.col(f"m{i}") for i in range(P)]
    return sum((1.0 if i == j else 2.0) * F.col(f"q{i}{j}") * d[i] * d[j] for i, j in PAIRS)


#: One estimate: logarithm of the determinant, the start that it comes from, location, inverse scatter.
ESTIMATE = ["log_det", "start", *[f"m{i}" for i in range(P)], *[f"q{i}{j}" for i, j in PAIRS]]


def _inverse(moments: DataFrame) -> DataFrame:
    """g and ``ESTIMATE`` from g, start, m_i and the covariance c_ij, by elimination in place; floors on the pivots keep it regular."""
    least = F.array(*[F.lit(f * f) for f in FLOORS])
    start = F.struct(F.array(*[F.col(f"c{min(i, j)}{max(i, j)}") for i in range(P) for j in range(P)]).alias("a"), F.lit(0.0).alias("log_det"))

    def eliminate(state: Column, k: Column) -> Column:
        pivot = F.greatest(F.get(state["a"], k * (P + 1)), F.get(least, k))

        def entry(x: Column, at: Column) -> Column:
            i, j = F.floor(at / P).cast("int"), at % P
            row, col = F.get(state["a"], k * P + j), F.get(state["a"], i * P + k)
            other = F.when(i == k, row / pivot).when(j == k, -col / pivot).otherwise(x - col * row / pivot)
            return F.when((i == k) & (j == k), 1.0 / pivot).otherwise(other)

        return F.struct(F.transform(state["a"], entry).alias("a"), (state["log_det"] + F.log(pivot)).alias("log_det"))

    done = moments.withColumn("e", F.aggregate(F.sequence(F.lit(0), F.lit(P - 1)), start, eliminate))
    return done.select("g", F.col("e.log_det").alias("log_det"), "start", *[f"m{i}" for i in range(P)], *[F.get("e.a", F.lit(i * P + j)).alias(f"q{i}{j}") for i, j in PAIRS])


def _starts(rows: DataFrame, min_rows: int) -> DataFrame:
    """Three estimates a group: deviations alone (0), correlations of hyperbolic tangents (1), spatial signs (2)."""
    enough = rows.groupBy("g").agg(F.count(F.lit(1)).alias("n"), *[F.percentile_approx(x, 0.5, 2000).alias(f"m{i}") for i, x in enumerate(X)]).where(F.col("n") >= min_rows)
    centre = bounded(cut(enough.drop("n"), "mcd-centre"))
    middle = [F.first(f"m{i}").alias(f"m{i}") for i in range(P)]
    spread = rows.join(centre, "g").groupBy("g").agg(*middle, *[(1.4826 * F.percentile_approx(F.abs(F.col(x) - F.col(f"m{i}")), 0.5, 2000) + FLOORS[i]).alias(f"s{i}") for i, x in enumerate(X)])
    spread = bounded(cut(spread, "mcd-spread"))
    z = rows.join(spread, "g").select("g", *[f"{c}{i}" for c in "ms" for i in range(P)], *[((F.col(X[i]) - F.col(f"m{i}")) / F.col(f"s{i}")).alias(f"z{i}") for i in range(P)])
    z = z.withColumn("norm", F.greatest(F.sqrt(sum(F.col(f"z{i}") * F.col(f"z{i}") for i in range(P))), F.lit(1e-12)))
    tangents = [F.covar_pop(F.tanh(f"z{i}"), F.tanh(f"z{j}")).alias(f"t{i}{j}") for i, j in PAIRS]
    signs = [(P * F.avg(F.col(f"z{i}") / F.col("norm") * F.col(f"z{j}") / F.col("norm"))).alias(f"u{i}{j}") for i, j in PAIRS]
    seen = cut(z.groupBy("g").agg(*middle, *[F.first(f"s{i}").alias(f"s{i}") for i in range(P)], *tangents, *signs), "mcd-signs")
    same = {(i, j): F.lit(1.0 if i == j else 0.0) for i, j in PAIRS}
    by_tangent = {(i, j): F.lit(1.0) if i == j else F.col(f"t{i}{j}") / F.greatest(F.sqrt(F.col(f"t{i}{i}") * F.col(f"t{j}{j}")), F.lit(1e-12)) for i, j in PAIRS}
    by_sign = {(i, j): F.col(f"u{i}{j}") for i, j in PAIRS}
    kinds = [
        seen.select("g", F.lit(k).alias("start"), *[f"m{i}" for i in range(P)], *[(F.col(f"s{i}") * F.col(f"s{j}") * r[i, j]).alias(f"c{i}{j}") for i, j in PAIRS])
        for k, r in enumerate((same, by_tangent, by_sign))
    ]
    return bounded(cut(_inverse(kinds[0].unionByName(kinds[1]).unionByName(kinds[2])), "mcd-starts"))


def _concentrated(rows: DataFrame, now: DataFrame, half: float) -> DataFrame:
    """Each estimate after one step: mean and covariance of the ``half`` of its group's rows that are nearest to it, rows as far as the last one included."""
    far = rows.join(now, "g").select("g", "start", *X, _distance().alias("d"))
    near = cut(far.groupBy("g", "start").agg(F.percentile_approx("d", half, 2000).alias("t")), "mcd-near")
    kept = far.join(bounded(near), ["g", "start"]).where("d <= t")
    sums = kept.groupBy("g", "start").agg(*[F.avg(X[i]).alias(f"m{i}") for i in range(P)], *[F.covar_pop(X[i], X[j]).alias(f"k{i}{j}") for i, j in PAIRS])
    return _inverse(sums.select("g", "start", *[f"m{i}" for i in range(P)], *[(F.col(f"k{i}{j}") + (FLOORS[i] ** 2 if i == j else 0.0)).alias(f"c{i}{j}") for i, j in PAIRS]))


def estimates(rows: DataFrame, half: float = 0.75, steps: int = 30, min_rows: int = 50) -> DataFrame:
    """rows: g (group) and x0..x4. Per group with ``min_rows`` rows: ``ESTIMATE``, ``fell`` (what the last step took off log_det) and ``scale``, the factor, 1 at most, that brings a larger median down to the chi-square law's."""
    now = _starts(rows, min_rows)
    for _ in range(2):
        now = bounded(cut(_concentrated(rows, now, half), "mcd-step"))
    least = F.min(F.struct(*ESTIMATE)).alias("e")
    best = cut(now.groupBy("g").agg(least).select("g", "e.*", F.lit(float("inf")).alias("fell")), "mcd-least")
    for _ in range(steps):
        after = _concentrated(rows, bounded(best.where(F.col("fell") > TOLERANCE)), half).select("g", F.lit(1).alias("side"), *ESTIMATE)
        both = best.select("g", F.lit(0).alias("side"), *ESTIMATE).unionByName(after).groupBy("g")
        fell = F.max(F.when(F.col("side") == 0, F.col("log_det"))) - F.max(F.when(F.col("side") == 1, F.col("log_det")))
        best = cut(both.agg(least, F.coalesce(fell, F.lit(0.0)).alias("fell")).select("g", "e.*", "fell"), "mcd-least")
        if not best.where(F.col("fell") > TOLERANCE).head(1):
            break
    far = rows.join(bounded(best), "g").select("g", _distance().alias("d"))
    middle = far.groupBy("g").agg(F.percentile_approx("d", 0.5, 2000).alias("mid"))
    return cut(best.join(middle, "g").withColumn("scale", CHI_MEDIAN / F.greatest("mid", F.lit(CHI_MEDIAN))).drop("mid"), "mcd-fit")


def judge(docs: DataFrame, cutoff: float = CUTOFF, half: float = 0.75, steps: int = 30, min_rows: int = 50) -> DataFrame:
    """doc_id, the five counts, base_failed, distance (scaled squared; null if not measured), kept; one row per input row."""
    named = docs.select("doc_id", "text", F.coalesce("lang", F.lit("(none)")).alias("lang"), F.coalesce("source", F.lit("(none)")).alias("source"))
    stats = cut(text_statistics(named, ["doc_id", "lang", "source"]), "text-statistics")
    stats = stats.withColumn("base_failed", base_failed()).withColumns(dict(zip(X, _features(), strict=True)))
    groups = F.array(F.concat_ws("\x1f", F.lit("2"), "lang", "source"), F.concat_ws("\x1f", F.lit("1"), "lang"), F.lit("0"))
    rows = stats.where(~F.col("base_failed")).select(F.explode(groups).alias("g"), *X)
    fit = estimates(rows, half, steps, min_rows)
    known = bounded(fit).select(F.col("g").alias("_g"), *[c for c in fit.columns if c != "g"])
    at = stats
    for k, key in enumerate((F.concat_ws("\x1f", F.lit("2"), "lang", "source"), F.concat_ws("\x1f", F.lit("1"), "lang"), F.lit("0"))):
        met = at.withColumn("_k", key).join(known, F.col("_k") == F.col("_g"), "left")
        at = met.withColumn(f"d{k}", _distance() * F.col("scale")).drop("_k", *known.columns)
    at = at.withColumn("distance", F.when(~F.col("base_failed"), F.coalesce("d0", "d1", "d2")))
    kept = ~F.col("base_failed") & (F.coalesce("distance", F.lit(0.0)) <= cutoff)
    return at.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", kept.alias("kept"), "distance")


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "documents"))
