"""Quality rules: base limits and robust multivariate outliers, by DataFrame functions only.

Every text gets counts (words, symbols, repeated lines, words in repeated windows). For each
language and source, location and scatter of the transformed counts are estimated by the
minimum covariance determinant: from medians and median deviations, concentration steps
keep the rows of the smallest Mahalanobis distances and estimate again. A document is
rejected where its distance, scaled so that the group's median is the chi-square one, is
beyond a far quantile. Groups with fewer than ``min_rows`` rows that pass the base limits
are estimated together for each language; what is still too small isn't judged.

The scatter has a ridge, so that a statistic that is constant in a group doesn't make it
singular. Aggregates are combined in the tasks, so a group of any size is estimated from
one row a task.

Nulls and ends: a null or empty text has counts of 0 and fails the base limits; a null
language or source forms a group of its own; repeated rows count as often as they come; an
empty table gives an empty table.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subrange.llm import common as C

SPACE = r"[\x20\x09-\x0D]+"
DIMS = 5
#: Chi-square with 5 degrees of freedom: its median, and the point that 1e-20 of it exceeds (text counts have long tails).
CHI_MEDIAN, CHI_FAR = 4.3515, 103.4


def let(value: Column, body) -> Column:
    """``body(value)``, with ``value`` computed once."""
    return F.get(F.transform(F.array(value), body), 0)


def _repeated(words: Column) -> Column:
    """Number of words in windows of three that occur twice or more."""
    hashes = F.transform(words, lambda w: F.xxhash64(w))
    windows = let(hashes, lambda h: F.array_sort(F.transform(F.sequence(F.lit(0), F.size(h) - 3), lambda i: F.struct(F.xxhash64(F.get(h, i), F.get(h, i + 1), F.get(h, i + 2)).alias("h"), i.alias("i")))))

    def covered(s: Column) -> Column:
        same = F.filter(F.sequence(F.lit(0), F.size(s) - 2), lambda k: F.get(s, k)["h"] == F.get(s, k + 1)["h"])
        at = F.flatten(F.transform(same, lambda k: let(F.struct(F.get(s, k)["i"].alias("a"), F.get(s, k + 1)["i"].alias("b")), lambda p: F.array(p["a"], p["a"] + 1, p["a"] + 2, p["b"], p["b"] + 1, p["b"] + 2))))
        return F.size(F.array_distinct(at))

    return F.when(F.size(words) < 4, F.lit(0)).otherwise(let(windows, covered))


def text_counts(docs: DataFrame) -> DataFrame:
    """``docs`` with n_words, word_chars, n_symbols, n_dup_lines and n_repeat_words (long)."""
    text = F.coalesce("text", F.lit(""))
    words = F.array_remove(F.split(text, SPACE), "")
    lines = F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    by_words = let(words, lambda w: F.struct(F.size(w).cast("long").alias("n_words"), F.aggregate(w, F.lit(0).cast("long"), lambda a, x: a + F.length(x)).alias("word_chars"), _repeated(w).cast("long").alias("n_repeat_words")))
    names = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    out = C.without(docs, *names, "_by_words")
    return out.withColumn("_by_words", by_words).select(
        *[F.col(f"`{c}`") for c in out.columns],
        F.col("_by_words.n_words").alias("n_words"),
        F.col("_by_words.word_chars").alias("word_chars"),
        F.regexp_count(text, F.lit(r"[#*$%&|<>]")).cast("long").alias("n_symbols"),
        let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines"),
        F.col("_by_words.n_repeat_words").alias("n_repeat_words"),
    )


def features() -> list[Column]:
    """The transformed statistics, each of the order of 1."""
    n = F.greatest(F.col("n_words"), F.lit(1)).cast("double")
    return [
        F.log1p(F.col("n_words").cast("double")) / 2,
        F.log(F.greatest(F.col("word_chars"), F.lit(1)) / n) * 6,
        F.log1p(100 * F.col("n_symbols") / n),
        F.log1p(F.col("n_dup_lines").cast("double")),
        F.log1p(20 * F.col("n_repeat_words") / n),
    ]


X = [f"x{i}" for i in range(DIMS)]
PAIRS = [(i, j) for i in range(DIMS) for j in range(i + 1)]


def _factored(rows: DataFrame, ridge: float) -> DataFrame:
    """Means and the Cholesky factor of the scatter, a row for each group of ``rows``."""
    sums = [F.avg(x).alias(f"m{i}") for i, x in enumerate(X)] + [F.avg(F.col(X[i]) * F.col(X[j])).alias(f"c{i}{j}") for i, j in PAIRS]
    est = rows.groupBy("g").agg(*sums)
    for i, j in PAIRS:
        cov = F.col(f"c{i}{j}") - F.col(f"m{i}") * F.col(f"m{j}") + (ridge if i == j else 0)
        rest = cov - sum((F.col(f"l{i}{k}") * F.col(f"l{j}{k}") for k in range(j)), F.lit(0.0))
        est = est.withColumn(f"l{i}{j}", F.sqrt(F.greatest(rest, F.lit(ridge))) if i == j else rest / F.col(f"l{j}{j}"))
    return est.select("g", *[f"m{i}" for i in range(DIMS)], *[f"l{i}{j}" for i, j in PAIRS])


#: Estimates are broadcast while all groups' rows measure no more; beyond, rows and estimates are shuffled.
BROADCAST_BYTES = 16 << 20


def _few(groups: DataFrame) -> DataFrame:
    """A table of one row a group, broadcast if it is small, so that a group that holds a third
    of all rows stays where its rows are."""
    return C.broadcast_if(groups, groups.count() * 8 * (len(groups.columns) + 4), BROADCAST_BYTES)


def _distances(rows: DataFrame, est: DataFrame) -> DataFrame:
    """``rows`` with the squared Mahalanobis distance d2, by forward substitution."""
    out = rows.join(_few(est), "g")
    for i in range(DIMS):
        left = F.col(X[i]) - F.col(f"m{i}") - sum((F.col(f"l{i}{j}") * F.col(f"y{j}") for j in range(i)), F.lit(0.0))
        out = out.withColumn(f"y{i}", left / F.col(f"l{i}{i}"))
    d2 = sum((F.col(f"y{i}") * F.col(f"y{i}") for i in range(DIMS)), F.lit(0.0))
    return out.select(*rows.columns, d2.alias("d2"))


def _start(rows: DataFrame, ridge: float) -> DataFrame:
    """Medians, and scales from the quartiles, of each group: a diagonal factor."""
    q = [F.percentile_approx(x, F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75)), 2000).alias(f"q{i}") for i, x in enumerate(X)]
    est = rows.groupBy("g").agg(*q)
    mean = [F.get(f"q{i}", 1).alias(f"m{i}") for i in range(DIMS)]
    scale = {i: F.sqrt(F.pow((F.get(f"q{i}", 2) - F.get(f"q{i}", 0)) / 1.349, 2) + ridge) for i in range(DIMS)}
    return est.select("g", *mean, *[(scale[i] if i == j else F.lit(0.0)).alias(f"l{i}{j}") for i, j in PAIRS])


def robust_estimates(rows: DataFrame, coverage: float = 0.75, steps: int = 3, ridge: float = 0.25) -> DataFrame:
    """(g, means, factor, median of d2) of every group ``g`` of rows of x0 to x4.

    Each step keeps the share ``coverage`` of the smallest distances; its determinant never
    grows. Estimates are written to the shared folder after each step.
    """
    est = C.stored(_start(rows, ridge), "mcd-start")
    for _ in range(steps):
        near = _distances(rows, est)
        cut = C.stored(near.groupBy("g").agg(F.percentile_approx("d2", coverage, 2000).alias("cut")), "mcd-cut")
        est = C.stored(_factored(near.join(_few(cut), "g").where("d2 <= cut"), ridge), "mcd-step")
    middle = _distances(rows, est).groupBy("g").agg(F.greatest(F.percentile_approx("d2", 0.5, 2000), F.lit(1.0)).alias("middle"))
    return C.stored(est.join(middle, "g"), "mcd")


def judge_quality(docs: DataFrame, min_words: int = 50, most_repeated: float = 0.5, min_rows: int = 100, far: float = CHI_FAR, coverage: float = 0.75, id_col: str = "doc_id") -> DataFrame:
    """(id, counts, base_failed, kept, distance) of every document; the distance is null where
    a document isn't judged by it."""
    counted = text_counts(docs.select(F.col(id_col), "lang", "source", "text")).drop("text")
    failed = (F.col("n_words") < min_words) | (100 * F.col("n_repeat_words") > round(100 * most_repeated) * F.col("n_words"))
    counted = counted.withColumn("base_failed", failed)
    counted = counted.select("*", *[x.alias(f"x{i}") for i, x in enumerate(features())])
    counted = C.stored(counted, "text-counts")
    good = counted.where("not base_failed")
    name = lambda *c: F.to_json(F.array(*[F.coalesce(F.concat(F.lit("="), x), F.lit("null")) for x in c]))
    own, wide = name("lang", "source"), name("lang")
    sizes = good.groupBy(own.alias("own"), wide.alias("wide")).agg(F.count("*").alias("n"))
    groups = C.stored(sizes.select("own", F.when(F.col("n") >= min_rows, F.col("own")).otherwise(F.col("wide")).alias("g"), "n"), "groups")
    large = groups.groupBy("g").agg(F.sum("n").alias("all")).where(F.col("all") >= min_rows)
    groups = C.stored(groups.join(large, "g").select("own", "g"), "groups-judged")
    grouped = C.stored(good.select(id_col, own.alias("own"), *X).join(_few(groups), "own").select("g", *X), "grouped")
    est = C.stored(robust_estimates(grouped, coverage).join(groups, "g"), "estimates")
    bare = counted.withColumn("own", F.when(~F.col("base_failed"), own))
    out = bare.join(_few(est), "own", "left")
    for i in range(DIMS):
        left = F.col(X[i]) - F.col(f"m{i}") - sum((F.col(f"l{i}{j}") * F.col(f"y{j}") for j in range(i)), F.lit(0.0))
        out = out.withColumn(f"y{i}", left / F.col(f"l{i}{i}"))
    d2 = sum((F.col(f"y{i}") * F.col(f"y{i}") for i in range(DIMS)), F.lit(0.0))
    out = out.withColumn("distance", d2 / F.col("middle") * CHI_MEDIAN)
    kept = ~F.col("base_failed") & (F.col("distance").isNull() | (F.col("distance") <= far))
    return out.select(id_col, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", kept.alias("kept"), "distance")
