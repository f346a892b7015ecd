"""Other ways of doing a step, for comparison."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from stopaudit.functions.text import dice, trigrams
from stopaudit.operators.pairs import nearest


def predict_area(idents: DataFrame, k: int, radius: float, crs: str = "plane") -> DataFrame:
    """For loose stops the area that most of the k nearest other stops belong to: joining by geometry alone."""
    stops = idents.select("object_id", "x", "y", "area_id").dropDuplicates(["object_id"])
    near = nearest(stops, k, radius, "object_id", crs).select(F.col("i").alias("object_id"), "j")
    loose = stops.where("area_id is null").select("object_id")
    rows = near.join(loose, "object_id", "left_semi").join(stops.where("area_id is not null").select(F.col("object_id").alias("j"), "area_id"), "j")
    per = rows.groupBy("object_id", "area_id").agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy("object_id").orderBy(F.col("n").desc(), "area_id")
    return per.withColumn("r", F.row_number().over(w)).where("r = 1").drop("r")


def extrinsic_match(labels: DataFrame, reference: DataFrame, radius: float, least_dice: float = 0.6) -> DataFrame:
    """Labels against an outside list of named places (label, x, y, in the plane): equal, similar or unmatched within the radius."""
    cell = lambda c: F.floor(F.col(c) / radius).cast("long")
    left = labels.select("object_id", "label", "x", "y", cell("x").alias("tx"), cell("y").alias("ty"))
    around = F.array(*[F.struct((cell("x") + dx).alias("tx"), (cell("y") + dy).alias("ty")) for dx in (-1, 0, 1) for dy in (-1, 0, 1)])
    right = reference.select(F.col("label").alias("ref"), F.col("x").alias("rx"), F.col("y").alias("ry"), F.explode(around).alias("t")).select("ref", "rx", "ry", "t.*")
    met = left.join(right, ["tx", "ty"], "left")
    near = (F.col("x") - F.col("rx")) * (F.col("x") - F.col("rx")) + (F.col("y") - F.col("ry")) * (F.col("y") - F.col("ry")) <= radius * radius
    same = F.max(F.when(near & (F.col("label") == F.col("ref")), 2).when(near & (dice(trigrams(F.col("label")), trigrams(F.col("ref"))) >= least_dice), 1).otherwise(0))
    kind = F.element_at(F.array(F.lit("none"), F.lit("similar"), F.lit("equal")), same + 1)
    return met.groupBy("object_id", "label").agg(kind.alias("match"))
