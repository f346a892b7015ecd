"""Quality rules: base counts, then robust multivariate outliers per language and source.

All of it is DataFrame functions. The counts of a text are array expressions over its words. The
outlier rule is the minimum-covariance-determinant estimate with concentration steps:

* A document is a vector of transformed counts (``VARIABLES``): logarithms of sizes, square roots of
  shares. Documents that fail the base rule are left out of the fit.
* From each start, a step computes squared Mahalanobis distances, takes the closest three quarters of the
  group and re-estimates mean and covariance. The cut is found in a histogram of log-distances that
  carries the sums of each bin, so that a step is one pass with partial aggregation; no group is ever
  sorted or gathered. As a bin is taken whole, the subset may exceed three quarters by less than a bin.
* Starts are deterministic: medians and quartile ranges from histograms, and the same with twice the
  spread of the shares. Steps go on until determinants settle; the start with the smaller one counts.
* The covariance is scaled so that the median distance is that of the chi-squared law, then
  re-estimated once from the documents within its 97.5 % quantile. A document is rejected beyond
  ``LIMIT``.
* Variances have floors (``FLOORS``), for most documents have no symbols or repeats at all, and a
  group without spread says nothing about how rare a small count is.

Groups of fewer than ``least`` fitted documents share an estimate per language, those of rare languages
one for all. Null languages and sources are groups of their own.

Defined cases: a null text has no words; it fails the base rule like every text under 20 words.
Repeated rows and null keys are judged row by row.
"""

from __future__ import annotations

from collections.abc import Callable
from itertools import combinations_with_replacement

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from stopaudit.llm.common import cut

SEPARATORS = " \t\n\x0b\f\r"
VARIABLES = ("size", "length", "symbols", "lines", "repeats")
FLOORS = {"size": 0.4, "length": 0.08, "symbols": 0.05, "lines": 0.15, "repeats": 0.15}
#: Chi-squared quantiles for five variables, at one half, 97.5 % and one in a million.
MEDIAN, INNER, LIMIT = 4.3515, 12.8325, 35.888
P = len(VARIABLES)
PAIRS = list(combinations_with_replacement(range(P), 2))
FINE = 64  # histogram bins per unit


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """Bind a value to a name, so that lambdas over it do not work it out again for every element."""
    return F.transform(F.array(value), body)[0]


def total(values: Column) -> Column:
    """Sum of an array of longs."""
    return F.aggregate(values, F.lit(0).cast("long"), lambda a, x: a + x.cast("long"))


def words_of(text: Column) -> Column:
    """Words of a text as an array; none for null."""
    inner = F.btrim(text, F.lit(SEPARATORS))
    return F.when(F.coalesce(F.length(inner), F.lit(0)) == 0, F.array().cast("array<string>")).otherwise(F.split(inner, r"[\x20\x09-\x0D]+"))


def repeated_words(words: Column, window: int = 8) -> Column:
    """Words inside windows whose words occur twice or more in the text, first occurrences included."""

    def covered(hashes: Column) -> Column:
        ranked = F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

        def starts(r: Column) -> Column:
            again = F.transform(r, lambda t, k: F.when((t["h"] == F.get(r, k - 1)["h"]) | (t["h"] == F.get(r, k + 1)["h"]), t["i"]))
            return F.sort_array(F.filter(again, lambda i: i.isNotNull()))

        reach = lambda s: total(F.transform(s, lambda i, k: F.least(F.lit(window), F.coalesce(F.get(s, k + 1) - i, F.lit(window)))))
        return let(ranked, lambda r: let(starts(r), reach))

    def hashed(w: Column) -> Column:
        each = F.transform(w, lambda x: F.xxhash64(x))
        return let(each, lambda e: F.transform(F.sequence(F.lit(1), F.size(e) - (window - 1)), lambda i: F.xxhash64(F.slice(e, i, window))))

    unequal = lambda h: F.when(F.size(F.array_distinct(h)) < F.size(h), covered(h)).otherwise(F.lit(0).cast("long"))
    return F.when(F.size(words) >= window + 1, let(hashed(words), unequal)).otherwise(F.lit(0).cast("long"))


def base_counts(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Counts of every document and the base rule."""
    t = F.col("text")
    without = lambda chars: F.length(t) - F.length(F.translate(t, chars, ""))
    lines = F.filter(F.split(t, "\n"), lambda x: F.length(F.btrim(x, F.lit(SEPARATORS))) > 0)
    rows = docs.select(F.col(key).alias("doc_id"), F.col(text).cast("string").alias("text"), "lang", "source")
    facts = rows.select(
        "doc_id", "lang", "source",
        let(words_of(t), lambda w: F.struct(F.size(w).cast("long").alias("n_words"), repeated_words(w).alias("n_repeat_words"))).alias("w"),
        F.coalesce(F.length(t) - without(SEPARATORS), F.lit(0)).cast("long").alias("word_chars"),
        F.coalesce(without("#*$%&|<>"), F.lit(0)).cast("long").alias("n_symbols"),
        F.coalesce(let(lines, lambda x: F.struct((F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("d"), F.size(x).cast("long").alias("n"))), F.struct(F.lit(0).cast("long").alias("d"), F.lit(0).cast("long").alias("n"))).alias("l"),
    )
    n, r = F.col("w.n_words"), F.col("w.n_repeat_words")
    return facts.select(
        "doc_id", "lang", "source", n.alias("n_words"), "word_chars", "n_symbols", F.greatest(F.col("l.d"), F.lit(0)).alias("n_dup_lines"), r.alias("n_repeat_words"),
        F.greatest(F.col("l.n"), F.lit(0)).alias("n_lines"), ((n < 20) | (100 * r > 30 * n)).alias("base_failed"),
    )


def vectors(counts: DataFrame) -> DataFrame:
    """Add the transformed variables x0, x1 and so on."""
    some = lambda c: F.greatest(F.col(c), F.lit(1))
    made = {
        "size": F.log1p("n_words"),
        "length": F.log((F.col("word_chars") + 1) / some("n_words")),
        "symbols": F.sqrt(F.col("n_symbols") / some("word_chars")),
        "lines": F.sqrt(F.col("n_dup_lines") / some("n_lines")),
        "repeats": F.sqrt(F.col("n_repeat_words") / some("n_words")),
    }
    return counts.select("*", *[made[v].alias(f"x{i}") for i, v in enumerate(VARIABLES)])


def grouped(points: DataFrame, least: int) -> DataFrame:
    """Add ``g``: language and source, or the language, or all, so that every group has enough fitted documents."""
    own = F.concat_ws("\x1f", F.lit("s"), F.coalesce("lang", F.lit("\x1e")), F.coalesce("source", F.lit("\x1e")))
    wide = F.concat_ws("\x1f", F.lit("l"), F.coalesce("lang", F.lit("\x1e")))
    named = points.withColumn("own", own).withColumn("wide", wide)
    fits = F.sum(F.when(~F.col("base_failed"), 1).otherwise(0))
    sizes = named.groupBy("own", "wide").agg(fits.alias("n"))
    small = F.sum(F.when(F.col("n") < least, F.col("n")).otherwise(0)).over(Window.partitionBy("wide"))
    chosen = sizes.select("own", F.when(F.col("n") >= least, F.col("own")).when(small >= least, F.col("wide")).otherwise(F.lit("a")).alias("g"))
    return named.join(chosen, "own").drop("own", "wide")


def _spread(fit: DataFrame) -> DataFrame:
    """Median and robust deviation of each variable and group, from histograms."""
    bins = [F.floor(F.col(f"x{i}") * FINE).cast("long") for i in range(P)]
    tall = cut(fit.select("g", F.posexplode(F.array(*bins)).alias("v", "bin")).groupBy("g", "v", "bin").agg(F.count(F.lit(1)).alias("n")))
    order = Window.partitionBy("g", "v")
    upto = F.sum("n").over(order.orderBy("bin")) / F.sum("n").over(order)
    at = lambda q: F.min(F.when(F.col("share") >= q, (F.col("bin") + 0.5) / FINE))
    found = tall.withColumn("share", upto).groupBy("g", "v").agg(at(0.25).alias("q1"), at(0.5).alias("m"), at(0.75).alias("q3"))
    one = lambda i, c: F.max(F.when(F.col("v") == i, c))
    return found.groupBy("g").agg(*[one(i, F.col("m")).alias(f"m{i}") for i in range(P)], *[one(i, (F.col("q3") - F.col("q1")) / 1.349).alias(f"s{i}") for i in range(P)])


def _triangle(params: DataFrame) -> DataFrame:
    """Cholesky factor (columns l_i_j) of the covariance (columns c_i_j) with floors, and the log-determinant."""
    out = params
    for i in range(P):
        for j in range(i + 1):
            below = sum([F.col(f"l_{i}_{k}") * F.col(f"l_{j}_{k}") for k in range(j)], F.lit(0.0))
            value = F.col(f"c_{j}_{i}") - below
            if i == j:
                # what is left of the variance after the earlier variables never falls under the floor
                value = F.sqrt(F.greatest(value, F.lit(FLOORS[VARIABLES[i]] ** 2)))
            else:
                value = value / F.col(f"l_{j}_{j}")
            out = out.withColumn(f"l_{i}_{j}", value)
    logdet = sum([2 * F.log(F.col(f"l_{i}_{i}")) for i in range(P)], F.lit(0.0))
    keep = [c for c in params.columns if not c.startswith("c_")]
    return out.select(*keep, *[F.col(f"l_{i}_{j}") for i in range(P) for j in range(i + 1)], logdet.alias("logdet"))


def _with_distance(points: DataFrame, params: DataFrame, how: str = "inner") -> DataFrame:
    """Add ``d2`` for every row of params of the point's group."""
    out = points.join(params, "g", how)
    for i in range(P):
        rest = F.col(f"x{i}") - F.col(f"m{i}") - sum([F.col(f"l_{i}_{k}") * F.col(f"z{k}") for k in range(i)], F.lit(0.0))
        out = out.withColumn(f"z{i}", rest / F.col(f"l_{i}_{i}"))
    return out.withColumn("d2", sum([F.col(f"z{i}") * F.col(f"z{i}") for i in range(P)], F.lit(0.0)))


def _sums() -> list[Column]:
    return [F.count(F.lit(1)).alias("n"), *[F.sum(f"x{i}").alias(f"t_{i}") for i in range(P)], *[F.sum(F.col(f"x{i}") * F.col(f"x{j}")).alias(f"t_{i}_{j}") for i, j in PAIRS]]


def _moments(sums: DataFrame, keys: list[str]) -> DataFrame:
    """Mean and covariance from sums."""
    mean = [(F.col(f"t_{i}") / F.col("n")).alias(f"m{i}") for i in range(P)]
    cov = [(F.col(f"t_{i}_{j}") / F.col("n") - F.col(f"t_{i}") * F.col(f"t_{j}") / (F.col("n") * F.col("n"))).alias(f"c_{i}_{j}") for i, j in PAIRS]
    return sums.select(*keys, *mean, *cov)


def _concentrate(fit: DataFrame, params: DataFrame, share: float) -> DataFrame:
    """One concentration step for every group and start; adds the median distance that went into it."""
    keys = ["g", "start"]
    bin_ = F.floor(F.log1p("d2") * FINE).cast("long").alias("bin")
    # bins meet by (group, start, bin) first; only then does a window see the few bins of a group
    bins = cut(_with_distance(fit, params).groupBy(*keys, bin_).agg(*_sums()))
    order = Window.partitionBy(*keys)
    before = (F.sum("n").over(order.orderBy("bin")) - F.col("n")) / F.sum("n").over(order)
    names = ["n", *[f"t_{i}" for i in range(P)], *[f"t_{i}_{j}" for i, j in PAIRS]]
    inner = bins.withColumn("before", before).where(F.col("before") < share)
    sums = inner.groupBy(*keys).agg(*[F.sum(c).alias(c) for c in names])
    return _triangle(_moments(sums, keys))


def _final(fit: DataFrame, params: DataFrame) -> DataFrame:
    """Scale to the median distance, then estimate once more from the inner documents."""
    bin_ = F.floor(F.log1p("d2") * FINE).cast("long").alias("bin")
    # distances keep their form under scaling: the histogram with sums serves the median and the cut
    bins = cut(_with_distance(fit, params).groupBy("g", bin_).agg(*_sums()))
    order = Window.partitionBy("g")
    share = F.sum("n").over(order.orderBy("bin")) / F.sum("n").over(order)
    middle = F.expm1((F.min(F.when(F.col("share") >= 0.5, F.col("bin") + 0.5)).over(order)) / FINE)
    scaled = bins.withColumn("share", share).withColumn("scale", F.greatest(middle / MEDIAN, F.lit(1.0)))
    inner = scaled.where(F.expm1(F.col("bin") / FINE) <= INNER * F.col("scale"))
    names = ["n", *[f"t_{i}" for i in range(P)], *[f"t_{i}_{j}" for i, j in PAIRS]]
    return _triangle(_moments(inner.groupBy("g").agg(*[F.sum(c).alias(c) for c in names]), ["g"]))


def fit_outliers(fit: DataFrame, share: float = 0.75, most_steps: int = 5, settled: float = 0.05) -> DataFrame:
    """Location and Cholesky factor per group, from points with ``g`` and the variables.

    Steps go on until no group's best log-determinant falls by more than ``settled``, ``most_steps`` at most; a step keeps the better of both
    estimates of a start, so that whole bins at the cut can never make it worse.
    """
    spread = _spread(fit)
    starts = F.explode(F.array(F.lit(1.0), F.lit(2.0)))
    base = spread.select("*", starts.alias("wide"))
    variance = lambda i: F.col(f"s{i}") * F.col(f"s{i}") * (F.col("wide") if i >= 2 else F.lit(1.0))
    first = _triangle(base.select("g", F.col("wide").alias("start"), *[f"m{i}" for i in range(P)], *[(variance(i) if i == j else F.lit(0.0)).alias(f"c_{i}_{j}") for i, j in PAIRS]))
    params = cut(_concentrate(fit, first, share))
    for step in range(1, most_steps):
        now = cut(_concentrate(fit, params, share))
        both = params.select("g", "start", F.col("logdet").alias("before")).join(now.select("g", "start", "logdet"), ["g", "start"])
        best = both.groupBy("g").agg((F.min("before") - F.min("logdet")).alias("gain"))
        gain = best.agg(F.max("gain").alias("m")).first().m
        columns = [c for c in now.columns if c not in ("g", "start")]
        better = now.select("g", "start", F.struct(*columns).alias("now")).join(params.select("g", "start", F.struct(*columns).alias("was")), ["g", "start"])
        chosen = F.when(F.col("now.logdet") <= F.col("was.logdet"), F.col("now")).otherwise(F.col("was"))
        params = better.select("g", "start", chosen.alias("p")).select("g", "start", "p.*")
        if gain is None or (step > 1 and gain <= settled):
            break
        params = cut(params)
    best = params.withColumn("rank", F.row_number().over(Window.partitionBy("g").orderBy("logdet", "start"))).where("rank = 1").drop("rank", "start", "logdet")
    return cut(_final(fit, cut(best)))


def quality(docs: DataFrame, least: int = 60, limit: float = LIMIT) -> DataFrame:
    """Counts, base rule, squared distance and verdict of every document."""
    points = cut(vectors(base_counts(docs)))
    points = cut(grouped(points, least))  # every step reads it
    fit = points.where(~F.col("base_failed")).select("g", *[f"x{i}" for i in range(P)])
    params = fit_outliers(fit).drop("logdet")
    # an untried group (none fitted) has no estimate: its documents have failed the base rule anyway
    judged = _with_distance(points, params, "left")
    kept = ~F.col("base_failed") & (F.coalesce(F.col("d2"), F.lit(0.0)) <= limit)
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", kept.alias("kept"), F.round("d2", 3).alias("distance2"))

