"""Similarity features and deterministic scores of identifier pairs.

String kernels run once per distinct pair of labels, not per pair of identifiers: the table of label
pairs is several times smaller, the more so the larger the map.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stopaudit.config import UNIT, AuditConfig
from stopaudit.functions.geo import cell_metres, grid_positions, middle
from stopaudit.functions.text import dice, edit_similarity, fold_ascii, shared_grams, trigrams


def labelled_pairs(pairs: DataFrame, idents: DataFrame) -> DataFrame:
    """Pairs with the numbers of their labels (la, lb), the smaller first. Pairs that carry them are not joined with anything."""
    if "la" not in pairs.columns:
        of = lambda end: idents.select(F.col("ident_id").alias(f"i{end}"), F.col("label_id").alias(f"l{end}"))
        pairs = pairs.join(of("a"), "ia").join(of("b"), "ib")
    return pairs.withColumns({"la": F.least("la", "lb"), "lb": F.greatest("la", "lb")})


def label_table(idents: DataFrame) -> DataFrame:
    """Distinct labels by number; two labels with one number would be taken for each other, so that is an error."""
    rows = idents.groupBy("label_id").agg(F.min("label").alias("label"), F.max("label").alias("other"))
    same = F.when(F.col("label") == F.col("other"), F.col("label")).otherwise(F.raise_error(F.lit("two labels share a number")))
    return rows.select("label_id", same.cast("string").alias("label"))


def label_pair_table(rows: DataFrame, idents: DataFrame, fold: bool = False) -> DataFrame:
    """Kernels of every distinct pair of labels: numbers (la, lb), texts (label_a, label_b) in order, and what they share."""
    names = label_table(idents)
    of = lambda e: names.select(F.col("label_id").alias(f"l{e}"), F.col("label").alias(f"t{e}"))
    distinct = rows.select("la", "lb").distinct().join(of("a"), "la").join(of("b"), "lb")
    distinct = distinct.select("la", "lb", F.least("ta", "tb").alias("label_a"), F.greatest("ta", "tb").alias("label_b"))
    a, b = (fold_ascii(F.col(c)) if fold else F.col(c) for c in ("label_a", "label_b"))
    grams = distinct.withColumns({"ga": trigrams(a), "gb": trigrams(b)})
    return grams.select(
        "la", "lb", "label_a", "label_b", shared_grams(F.col("ga"), F.col("gb")).alias("shared"), F.size("ga").alias("grams_a"), F.size("gb").alias("grams_b"),
        F.levenshtein(a, b).alias("edit"), dice(F.col("ga"), F.col("gb")).alias("dice"), edit_similarity(a, b).alias("edit_sim"),
    )


def millionths(value: Column) -> Column:
    """A value in whole millionths, rounded half up."""
    return F.floor(value * float(UNIT) + 0.5).cast("long")


def rule_score(cfg: AuditConfig) -> Column:
    """Mean of both text similarities, less up to a quarter for the distance."""
    return millionths((F.col("dice") + F.col("edit_sim")) / 2.0 * (1.0 - F.col("dist") / (4.0 * cfg.radius)))


#: Columns of pairs that scorers hand on, where the pairs have them.
HANDED = ("ka", "kb", "alt_a", "alt_b")


def handed(pairs: DataFrame) -> list[str]:
    return [c for c in HANDED if c in pairs.columns]


def with_kernels(pairs: DataFrame, idents: DataFrame) -> DataFrame:
    """Pairs with the kernels of their labels."""
    rows = labelled_pairs(pairs, idents)
    return rows.join(label_pair_table(rows, idents), ["la", "lb"])


def score_rule(pairs: DataFrame, idents: DataFrame, cfg: AuditConfig) -> DataFrame:
    """Pairs (ia, ib, dist, sim) under the rule; ``sim`` in millionths."""
    return with_kernels(pairs, idents).select("ia", "ib", "dist", rule_score(cfg).alias("sim"), *handed(pairs))


def score_single(pairs: DataFrame, idents: DataFrame, cfg: AuditConfig, which: str) -> DataFrame:
    """Pairs scored by one feature: dice, edit, distance or equality."""
    value = {"dice": F.col("dice"), "edit": F.col("edit_sim"), "distance": 1.0 - F.col("dist") / cfg.radius, "equality": (F.col("la") == F.col("lb")).cast("double")}[which]
    return with_kernels(pairs, idents).select("ia", "ib", "dist", millionths(value).alias("sim"), *handed(pairs))


def pair_features(pairs: DataFrame, idents: DataFrame, cfg: AuditConfig, grams: int = 0) -> DataFrame:
    """Feature columns for learned scorers: text kernels, distance, and the pair's cells on offset grids (in metres, also on the globe).

    With ``grams``, also a vector of that many hashed indicators of the 3-grams that both labels have. Like the other
    kernels, it is worked out once per distinct pair of labels.
    """
    rows = labelled_pairs(pairs, idents)
    table = label_pair_table(rows, idents)
    if grams:
        table = shared_gram_vector(table, grams)
    joined = rows.join(table, ["la", "lb"])
    place = lambda end: idents.select(F.col("ident_id").alias(f"i{end}"), F.col("x").alias(f"x{end}"), F.col("y").alias(f"y{end}"))
    joined = joined.join(place("a"), "ia").join(place("b"), "ib")
    x, y = (F.col("xa") + F.col("xb")) / 2.0, (F.col("ya") + F.col("yb")) / 2.0
    if cfg.crs == "lonlat":
        x, y = cell_metres(middle(F.col("xa"), F.col("xb")), y)
    vector = ["gram_vector"] if grams else []
    return joined.select("ia", "ib", "dist", "shared", "grams_a", "grams_b", "edit", "dice", "edit_sim", *grid_positions(x, y, cfg.grids), *vector, *handed(pairs))


def shared_gram_vector(rows: DataFrame, dim: int = 1024) -> DataFrame:
    """Add ``gram_vector``: hashed indicators of the 3-grams that both labels (label_a, label_b) have."""
    from pyspark.ml.feature import HashingTF

    common = rows.withColumn("common", F.array_intersect(trigrams(F.col("label_a")), trigrams(F.col("label_b"))))
    return HashingTF(inputCol="common", outputCol="gram_vector", numFeatures=dim, binary=True).transform(common).drop("common")
