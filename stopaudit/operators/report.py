"""Counts, distributions, samples and accuracy measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from stopaudit.operators.graph import cut

VERDICTS = ("OK", "DL", "MV", "GR", "CR", "ER", "MG")


def level_counts(objects: DataFrame, by: Column | str = "extract") -> DataFrame:
    """Objects per level and extract."""
    by = F.col(by) if isinstance(by, str) else by
    rows = objects.groupBy(by.alias("extract")).agg(*[F.sum((F.col("level") == n).cast("int")).alias(f"l{n}") for n in (0, 1, 2)])
    return rows


def verdict_distribution(status: DataFrame, by: Column | str) -> DataFrame:
    """Verdicts of all objects per extract, one column each."""
    by = F.col(by) if isinstance(by, str) else by
    return status.groupBy(by.alias("extract")).agg(*[F.sum((F.col("verdict") == v).cast("int")).alias(v.lower()) for v in VERDICTS])


def top_suggestion(distribution: DataFrame) -> DataFrame:
    """The most frequent verdict other than OK per extract."""
    counts = F.array(*[F.struct(F.col(v.lower()).alias("n"), F.lit(v).alias("verdict")) for v in VERDICTS[1:]])
    best = F.array_max(counts)
    return distribution.select("extract", best["verdict"].alias("verdict"), best["n"].alias("n"))


def review_sample(verdicts: DataFrame, per_class: int, seed: int = 0) -> DataFrame:
    """A reproducible sample of every class, by a multiplicative hash of the object."""
    key = F.pmod(F.col("object_id") * 2654435761 + seed, F.lit(1 << 31))
    w = Window.partitionBy("verdict").orderBy("key", "object_id")
    return verdicts.select("object_id", "verdict", key.alias("key")).withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= per_class)


def confusion(verdicts: DataFrame, truth: DataFrame) -> DataFrame:
    """Objects per planted and found verdict."""
    return verdicts.join(truth, "object_id").groupBy("planted", "verdict").agg(F.count(F.lit(1)).alias("n"))


def precision_recall(verdicts: DataFrame, truth: DataFrame) -> DataFrame:
    """Precision, recall and F1 of each verdict."""
    rows = verdicts.join(truth, "object_id")
    tall = rows.select(F.explode(F.array(F.struct(F.col("planted").alias("v"), F.lit(1).alias("t"), F.lit(0).alias("f"), (F.col("planted") == F.col("verdict")).cast("int").alias("h")), F.struct(F.col("verdict").alias("v"), F.lit(0).alias("t"), F.lit(1).alias("f"), F.lit(0).alias("h")))).alias("e")).select("e.*")
    sums = tall.groupBy(F.col("v").alias("verdict")).agg(F.sum("t").alias("planted"), F.sum("f").alias("found"), F.sum("h").alias("hits"))
    p, r = F.try_divide("hits", "found"), F.try_divide("hits", "planted")
    return sums.select("verdict", "planted", "found", "hits", F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(F.try_divide(2 * p * r, p + r), 6).alias("f1"))


def prefix_sums(rows: DataFrame, order: str, values: tuple[str, ...]) -> DataFrame:
    """Add ``upto_<value>``, sums of all rows up to each in the order of a distinct column; no single task sorts everything.

    Rows are dealt to ranges of the order; sums inside a range are added to the totals of the ranges before, one
    row each.
    """
    dealt = cut(rows.repartitionByRange(order).withColumn("_range", F.spark_partition_id()))
    totals = dealt.groupBy("_range").agg(*[F.sum(v).alias(f"_{v}") for v in values])
    before = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)  # as many rows as there are ranges
    shift = totals.select("_range", *[F.coalesce(F.sum(f"_{v}").over(before), F.lit(0)).alias(f"_{v}") for v in values])
    within = Window.partitionBy("_range").orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    joined = dealt.join(F.broadcast(shift), "_range")
    return joined.select(*rows.columns, *[(F.sum(v).over(within) + F.col(f"_{v}")).alias(f"upto_{v}") for v in values])


def _per_score(rows: DataFrame, score: str, label: str) -> DataFrame:
    return rows.groupBy(F.col(score).alias("s")).agg(F.sum((F.col(label) == 1).cast("long")).alias("p"), F.count(F.lit(1)).alias("n"))


def auc(rows: DataFrame, score: str, label: str) -> DataFrame:
    """Area under the ROC curve by ranks, ties at their mean rank, from counts per distinct score."""
    ranked = prefix_sums(_per_score(rows, score, label), "s", ("n",)).withColumn("rank", F.col("upto_n") - (F.col("n") - 1) / 2.0)
    sums = ranked.agg(F.sum(F.col("rank") * F.col("p")).alias("r"), F.sum("p").alias("p"), F.sum("n").alias("n"))
    return sums.select(F.round(F.try_divide(F.col("r") - F.col("p") * (F.col("p") + 1) / 2.0, (F.col("p") * (F.col("n") - F.col("p"))).cast("double")), 6).alias("auc"), F.col("p").alias("positives"), F.col("n").alias("n"))


def pr_auc(rows: DataFrame, score: str, label: str) -> DataFrame:
    """Area under the precision-recall curve as average precision: equal scores are one step."""
    per = prefix_sums(_per_score(rows, score, label).withColumn("down", -F.col("s")), "down", ("p", "n"))
    sums = per.agg(F.sum(F.col("p") * F.col("upto_p") / F.col("upto_n")).alias("a"), F.sum("p").alias("p"))
    return sums.select(F.round(F.try_divide("a", F.col("p").cast("double")), 6).alias("pr_auc"), F.col("p").alias("positives"))


def log_loss(rows: DataFrame, score: Column, label: Column, least: float = 1e-6) -> DataFrame:
    """Mean negative log-probability of the truth, and the Brier score; scores are kept off 0 and 1 by ``least``."""
    p = F.least(F.greatest(score, F.lit(least)), F.lit(1.0 - least))
    loss = -F.when(label == 1, F.log(p)).otherwise(F.log(1.0 - p))
    return rows.agg(F.round(F.avg(loss), 6).alias("log_loss"), F.round(F.avg((score - label) * (score - label)), 6).alias("brier"), F.count(F.lit(1)).alias("n"))


def round_log(clustered: DataFrame) -> DataFrame:
    """Per round of merges: clusters whose last change it was, merges, and the largest final cluster among them."""
    sizes = clustered.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("size"))
    per = clustered.select("cluster1", "cluster_id", "round", "absorbed").distinct().join(sizes, "cluster_id")
    ended = per.groupBy("round").agg(F.count(F.lit(1)).alias("clusters"), F.max("size").alias("largest"))
    merged = per.where("absorbed is not null").groupBy(F.col("absorbed").alias("round")).agg(F.count(F.lit(1)).alias("merges"))
    return ended.join(merged, "round", "left").na.fill(0, ["merges"])


def threshold_sweep(rows: DataFrame, score: str, label: str, thresholds) -> DataFrame:
    """Precision and recall at every threshold, in one pass."""
    marks = rows.select(F.col(score).alias("s"), (F.col(label) == 1).cast("long").alias("y"), F.explode(F.array(*[F.lit(t) for t in thresholds])).alias("threshold"))
    sums = marks.groupBy("threshold").agg(F.sum((F.col("s") >= F.col("threshold")).cast("long")).alias("found"), F.sum(F.when(F.col("s") >= F.col("threshold"), F.col("y")).otherwise(0)).alias("hits"), F.sum("y").alias("positives"))
    return sums.select("threshold", "found", "hits", F.round(F.try_divide("hits", "found"), 6).alias("precision"), F.round(F.try_divide("hits", "positives"), 6).alias("recall"))


def calibration_bins(rows: DataFrame, score: Column, label: Column, bins: int = 10) -> DataFrame:
    """Mean score and share of positives per bin of scores in whole millionths, with the Brier score's share.

    Sums are of whole numbers, so they do not depend on their order.
    """
    unit = 1_000_000
    b = F.least(F.floor(score * bins / unit), F.lit(bins - 1)).cast("int")
    exact = lambda c: F.sum(c.cast("decimal(38,0)")).cast("double")
    n = F.count(F.lit(1))
    miss = (score - label * unit).cast("long")
    return rows.groupBy(b.alias("bin")).agg(n.alias("n"), F.round(exact(score) / n / float(unit), 6).alias("mean_score"), F.round(exact(label) / n, 6).alias("share"), F.round(exact(miss * miss) / n / float(unit * unit), 6).alias("brier"))


def agreement(rows: DataFrame, a: str, b: str) -> DataFrame:
    """Pairwise precision, recall, adjusted Rand index and purity of grouping ``b`` against ``a``."""
    cells = rows.groupBy(F.col(a).alias("a"), F.col(b).alias("b")).agg(F.count(F.lit(1)).alias("n"))
    two = lambda c: F.sum(F.col(c) * (F.col(c) - 1) / 2.0)
    both = cells.agg(two("n").alias("both"), F.sum("n").alias("total"))
    side = lambda k: cells.groupBy(k).agg(F.sum("n").alias("n")).agg(two("n").alias(f"in_{k}"))
    pure = cells.groupBy("b").agg(F.max("n").alias("n")).agg(F.sum("n").alias("pure"))
    one = both.crossJoin(side("a")).crossJoin(side("b")).crossJoin(pure)  # four single rows
    all_pairs = F.col("total") * (F.col("total") - 1) / 2.0
    expected = F.col("in_a") * F.col("in_b") / all_pairs
    rand = (F.col("both") - expected) / ((F.col("in_a") + F.col("in_b")) / 2.0 - expected)
    return one.select(F.round(F.col("both") / F.col("in_b"), 6).alias("pair_precision"), F.round(F.col("both") / F.col("in_a"), 6).alias("pair_recall"), F.round(rand, 6).alias("adjusted_rand"), F.round(F.col("pure") / F.col("total"), 6).alias("purity"))


def max_refreshes(seconds: float) -> int:
    """How many audits of that length fit into a day."""
    return int(86400 // seconds) if seconds > 0 else 0


def profile(rows: DataFrame, columns: list[str]) -> DataFrame:
    """Null, distinct and repeated values of columns, one row each; ``repeated`` counts rows whose value another row has too."""
    tall = rows.select(F.explode(F.array(*[F.struct(F.lit(c).alias("column"), F.col(c).cast("string").alias("v")) for c in columns])).alias("e")).select("e.*")
    per = tall.groupBy("column", "v").agg(F.count(F.lit(1)).alias("n"))
    known = F.col("v").isNotNull()
    total = lambda when: F.coalesce(F.sum(F.when(when, F.col("n"))), F.lit(0))
    return per.groupBy("column").agg(total(~known).alias("nulls"), F.count("v").alias("distinct"), total(known & (F.col("n") > 1)).alias("repeated"))
