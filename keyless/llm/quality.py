"""Quality by robust multivariate outliers, in DataFrame operations only.

Each document gives a vector of transformed statistics.  For each language and source the minimum covariance
determinant estimate is approached by concentration steps: distances under the last estimate, the nearest
three quarters of the rows, their mean and covariance, until no determinant falls any more.  Steps start from medians
and quartiles and from the plain moments; of the two ends the smaller determinant is taken, made consistent, and reweighted once.  Documents whose
squared Mahalanobis distance passes a chi-squared quantile are rejected.

How it is spread: a step is one aggregation.  Rows fall into bins of distance, bins carry counts, sums and sums of
products of fixed-point values (whole numbers, so the order of adding does not matter and reruns agree), and the
subset is cut between bins.  No group is ever gathered, and models, one row a group, are small next to the rows.
Most documents have no symbols or repeated lines at all, and the plain determinant would be 0; so what is left of a
variance once the statistics before it are known never goes below the statistic's floor.  Where the floor does not
bind, the estimate is the plain one.

Defined cases: a null or empty text has no words and fails the base rule; null languages and sources are groups of
their own; groups of fewer than ``min_rows`` documents are pooled by language, then altogether, and a pool that is
still smaller rejects nothing; ties share a verdict; repeated rows count each; an empty table gives an empty
result; other columns are not read.
"""

from __future__ import annotations

import math
from itertools import combinations_with_replacement

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from keyless.workspace import written

from .native import WORD, let, words_of

SCALE = 1024
SUBSET = 0.75
MOST_STEPS = 20
STILL = 1e-3
BINS_AN_OCTAVE = 32
MIN_ROWS = 100
REWEIGHT, REJECT = 0.975, 0.999
#: Least standard deviations, given the statistics before: of the two lengths in units of their logarithms, of the
#: percentages by the share (in percent) at which one alone rejects a text where all other texts have none.
LENGTHS, ALONE = {"length": 0.3, "word_length": 0.05}, {"symbols": 30, "dup_lines": 25, "repeats": 25}
DIMS = (*LENGTHS, *ALONE)
PAIRS = list(combinations_with_replacement(range(len(DIMS)), 2))


def repeated_words(words: Column) -> Column:
    """Words in windows of three that occur twice or more; windows are compared by 64-bit hashes within one text."""

    def covered(grams: Column) -> Column:
        ranked = F.array_sort(F.transform(grams, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
        twice = let(ranked, lambda r: F.filter(r, lambda x, i: ((i > 0) & (F.get(r, i - 1)["h"] == x["h"])) | F.coalesce(F.get(r, i + 1)["h"] == x["h"], F.lit(False))))
        return F.size(F.array_distinct(F.flatten(F.transform(twice, lambda x: F.array(x["i"], x["i"] + 1, x["i"] + 2)))))

    grams = F.transform(F.sequence(F.lit(0), F.size(words) - 3), lambda i: F.xxhash64(F.get(words, i), F.get(words, i + 1), F.get(words, i + 2)))
    return F.when(F.size(words) < 4, 0).otherwise(let(grams, lambda g: F.when(F.size(F.array_distinct(g)) == F.size(g), 0).otherwise(covered(g))))


def statistics(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """``doc_id, lang, source`` and the counts of every text."""
    text = F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit(""))
    lines = let(F.filter(F.split(text, "\n"), lambda x: x.rlike(WORD)), lambda x: F.struct(F.size(x).alias("n"), (F.size(x) - F.size(F.array_distinct(x))).alias("dup")))
    words = let(words_of(text), lambda w: F.struct(F.size(w).alias("n"), F.length(F.array_join(w, "")).alias("chars"), repeated_words(w).alias("repeats")))
    rows = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.col(f"`{lang_col}`").cast("string").alias("lang"), F.col(f"`{source_col}`").cast("string").alias("source"), words.alias("w"), lines.alias("l"), F.regexp_count(text, F.lit("[#*$%&|<>]")).alias("n_symbols"))
    return rows.select("doc_id", "lang", "source", *[F.col(c).cast("long").alias(n) for c, n in (("w.n", "n_words"), ("w.chars", "word_chars"), ("n_symbols", "n_symbols"), ("l.n", "n_lines"), ("l.dup", "n_dup_lines"), ("w.repeats", "n_repeat_words"))])


def vector() -> list[Column]:
    """Transformed statistics in fixed point: logarithms of the length, of the mean word length and of percentages."""
    percent = lambda a, b: F.log1p(100.0 * F.col(a) / F.greatest(F.col(b), F.lit(1)))
    values = [F.log1p("n_words"), F.log1p(F.col("word_chars") / F.greatest("n_words", F.lit(1))), percent("n_symbols", "word_chars"), percent("n_dup_lines", "n_lines"), percent("n_repeat_words", "n_words")]
    return [F.round(v * SCALE).cast("long").alias(f"x{i}") for i, v in enumerate(values)]


def gamma_share(a: float, x: float) -> float:
    """Regularised lower incomplete gamma function, by its series."""
    if x <= 0:
        return 0.0
    term = total = 1 / a
    n = a
    while term > total * 1e-15:
        n += 1
        term *= x / n
        total += term
    return min(1.0, total * math.exp(-x + a * math.log(x) - math.lgamma(a)))


def chi2_quantile(p: float, df: int) -> float:
    low, high = 0.0, 200.0
    for _ in range(100):
        mid = (low + high) / 2
        low, high = (mid, high) if gamma_share(df / 2, mid / 2) < p else (low, mid)
    return low


def floors(reject: float = REJECT) -> list[float]:
    """Least standard deviations in the order of ``DIMS``."""
    return [*LENGTHS.values(), *(math.log1p(share) / math.sqrt(chi2_quantile(reject, len(DIMS))) for share in ALONE.values())]


def consistency(share: float, df: int) -> float:
    """What the covariance of the nearest share of a normal sample is to be multiplied by."""
    return share / gamma_share(df / 2 + 1, chi2_quantile(share, df) / 2)


def sums() -> list[Column]:
    """Counts and whole-number moments of rows with x0, x1, ..."""
    return [F.count(F.lit(1)).alias("n"), *[F.sum(f"x{i}").alias(f"s{i}") for i in range(len(DIMS))], *[F.sum(F.col(f"x{i}") * F.col(f"x{j}")).alias(f"p{i}_{j}") for i, j in PAIRS]]


def again() -> list[Column]:
    return [F.sum(c).alias(c) for c in ("n", *[f"s{i}" for i in range(len(DIMS))], *[f"p{i}_{j}" for i, j in PAIRS])]


def estimate(moments: DataFrame, keys: list[str], factor: float) -> DataFrame:
    """Moments to means ``m`` and the Cholesky factor ``l`` of the covariance, with floors under the pivots."""
    rows = moments.select(*keys, "n", *[(F.col(f"s{i}") / F.col("n") / SCALE).alias(f"m{i}") for i in range(len(DIMS))], *[F.col(f"p{i}_{j}") for i, j in PAIRS])
    cov = {(i, j): (F.col(f"p{i}_{j}") / F.col("n") / SCALE**2 - F.col(f"m{i}") * F.col(f"m{j}")) * factor for i, j in PAIRS}
    rows = rows.select(*keys, *[f"m{i}" for i in range(len(DIMS))], *[cov[i, j].alias(f"c{i}_{j}") for i, j in PAIRS])
    return factored(rows, keys)


def factored(rows: DataFrame, keys: list[str]) -> DataFrame:
    for j in range(len(DIMS)):
        rows = rows.withColumn(f"l{j}_{j}", F.sqrt(F.greatest(F.col(f"c{j}_{j}") - sum((F.col(f"l{j}_{k}") ** 2 for k in range(j)), F.lit(0.0)), F.lit(floors()[j] ** 2))))
        rows = rows.withColumns({f"l{i}_{j}": (F.col(f"c{j}_{i}") - sum((F.col(f"l{i}_{k}") * F.col(f"l{j}_{k}") for k in range(j)), F.lit(0.0))) / F.col(f"l{j}_{j}") for i in range(j + 1, len(DIMS))})
    return rows.select(*keys, *[f"m{i}" for i in range(len(DIMS))], *[f"l{i}_{j}" for j, i in PAIRS], sum((F.log(f"l{i}_{i}") for i in range(len(DIMS))), F.lit(0.0)).alias("half_log_det"))


def distance(rows: DataFrame) -> DataFrame:
    """Add ``d2``, the squared distance, by forward substitution; helper columns are dropped."""
    for i in range(len(DIMS)):
        rows = rows.withColumn(f"z{i}", (F.col(f"x{i}") / SCALE - F.col(f"m{i}") - sum((F.col(f"l{i}_{k}") * F.col(f"z{k}") for k in range(i)), F.lit(0.0))) / F.col(f"l{i}_{i}"))
    rows = rows.withColumn("d2", sum((F.col(f"z{i}") ** 2 for i in range(len(DIMS))), F.lit(0.0)))
    return rows.drop(*[f"z{i}" for i in range(len(DIMS))], *[f"m{i}" for i in range(len(DIMS))], *[f"l{i}_{j}" for j, i in PAIRS], "half_log_det")


def quartile_start(rows: DataFrame) -> DataFrame:
    """Medians, and quartile ranges as standard deviations; covariances 0.  Values are counted, not gathered."""
    long = rows.select("label", F.posexplode(F.array(*[f"x{i}" for i in range(len(DIMS))])).alias("dim", "x")).groupBy("label", "dim", "x").count()
    of, up = Window.partitionBy("label", "dim"), Window.partitionBy("label", "dim").orderBy("x")
    long = long.withColumn("share", F.sum("count").over(up) / F.sum("count").over(of))
    at = lambda q: F.min(F.when(F.col("share") >= q, F.col("x")))
    long = long.groupBy("label", "dim").agg(at(0.25).alias("low"), at(0.5).alias("mid"), at(0.75).alias("high"))
    of_dim = lambda i, c: F.max(F.when(F.col("dim") == i, c))
    wide = long.groupBy("label").agg(*[of_dim(i, F.col("mid") / SCALE).alias(f"m{i}") for i in range(len(DIMS))], *[of_dim(i, ((F.col("high") - F.col("low")) / SCALE / 1.349) ** 2).alias(f"c{i}_{i}") for i in range(len(DIMS))])
    wide = wide.withColumns({f"c{i}_{j}": F.lit(0.0) for i, j in PAIRS if i != j}).withColumn("start", F.lit(0))
    return factored(wide, ["label", "start"])


def concentrate(rows: DataFrame, model: DataFrame, factor: float) -> DataFrame:
    """One step for every label and start."""
    placed = distance(rows.join(model, "label"))
    bins = placed.withColumn("bin", F.floor(F.log2(F.col("d2") + 1) * BINS_AN_OCTAVE)).groupBy("label", "start", "bin").agg(*sums())
    up = Window.partitionBy("label", "start").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    near = bins.withColumn("before", F.coalesce(F.sum("n").over(up), F.lit(0))).withColumn("all", F.sum("n").over(Window.partitionBy("label", "start")))
    return estimate(near.filter(F.col("before") < F.col("all") * SUBSET).groupBy("label", "start").agg(*again()), ["label", "start"], factor)


def labelled(rows: DataFrame, min_rows: int) -> DataFrame:
    """Add ``label``: language and source, or the pool the row belongs to, or null where that is too small."""
    groups = rows.filter(~F.col("base_failed")).groupBy("lang", "source").count()
    groups = groups.withColumn("large", F.col("count") >= min_rows)
    pooled = F.sum(F.when(~F.col("large"), F.col("count"))).over(Window.partitionBy("lang"))
    groups = groups.withColumn("pool_large", F.coalesce(pooled >= min_rows, F.lit(False)))
    rest = F.sum(F.when(~F.col("large") & ~F.col("pool_large"), F.col("count"))).over(Window.partitionBy())
    groups = groups.withColumn("rest_large", F.coalesce(rest >= min_rows, F.lit(False)))
    name = F.when(F.col("large"), F.to_json(F.struct("lang", "source"))).when(F.col("pool_large"), F.to_json(F.struct(F.col("lang").alias("pool")))).when(F.col("rest_large"), F.lit("rest"))
    groups = written(groups.select(F.col("lang").alias("g_lang"), F.col("source").alias("g_source"), name.alias("label")), "groups")
    return rows.join(groups, F.col("lang").eqNullSafe(F.col("g_lang")) & F.col("source").eqNullSafe(F.col("g_source")), "left").drop("g_lang", "g_source")


def judge(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source", min_rows: int = MIN_ROWS, reject: float = REJECT) -> DataFrame:
    """The counts of every row with ``base_failed``, ``d2`` (null where nothing is estimated) and ``kept``."""
    rows = statistics(docs, id_col, text_col, lang_col, source_col)
    rows = rows.withColumn("base_failed", (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words")))
    rows = written(rows.select("*", *vector()), "statistics")
    rows = written(labelled(rows, min_rows), "labelled")
    used = rows.filter(~F.col("base_failed") & F.col("label").isNotNull()).select("label", *[f"x{i}" for i in range(len(DIMS))])
    factor = consistency(SUBSET, len(DIMS))
    plain = estimate(used.groupBy("label").agg(*sums()), ["label"], 1.0).withColumn("start", F.lit(1))
    model = written(quartile_start(used).unionByName(plain), "model")
    model = written(concentrate(used, model, factor), "model")
    for _ in range(MOST_STEPS):
        # a cut between bins may raise a determinant: the lower one stays, and when none is lower the search ends
        both = concentrate(used, model, factor).withColumn("old", F.lit(False)).unionByName(model.withColumn("old", F.lit(True)))
        lowest = both.groupBy("label", "start").agg(F.min_by(F.struct(*model.columns), "half_log_det").alias("m"), (F.max(F.when(F.col("old"), F.col("half_log_det"))) - F.min("half_log_det")).alias("fell"))
        lowest = written(lowest.select("m.*", "fell"), "model")
        model = lowest.drop("fell")
        if (lowest.agg(F.max("fell")).first()[0] or 0) <= STILL:
            break
    best = Window.partitionBy("label").orderBy("half_log_det", "start")
    model = written(model.withColumn("rank", F.row_number().over(best)).filter("rank = 1").drop("rank", "start"), "model")
    near = distance(used.join(model, "label")).filter(F.col("d2") <= chi2_quantile(REWEIGHT, len(DIMS)))
    model = written(estimate(near.groupBy("label").agg(*sums()), ["label"], consistency(REWEIGHT, len(DIMS))), "model")
    judged = distance(rows.join(model, "label", "left"))
    return judged.withColumn("kept", ~F.col("base_failed") & F.coalesce(F.col("d2") <= chi2_quantile(reject, len(DIMS)), F.lit(True))).drop(*[f"x{i}" for i in range(len(DIMS))])


def op1_robust_outliers(spark, sf_dir: str) -> DataFrame:
    judged = judge(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "d2")
