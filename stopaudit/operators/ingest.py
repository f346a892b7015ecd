"""Station objects from tagged map objects: levels, labels, inherited labels, identifiers."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from stopaudit.config import LABEL_KEYS, TAG_RULES
from stopaudit.operators.recluster import first_key


def level_column(tags: str = "tags", rules=TAG_RULES) -> Column:
    """Level that the tags give an object, the lowest if several; null if none. No shuffle, evaluated in the scan."""
    found = [F.when(F.col(tags)[key].isin(*values), F.lit(level)) for level, key, values in rules]
    return F.least(*found, F.lit(None).cast("int"))


def classify_levels(objects: DataFrame, rules=TAG_RULES) -> DataFrame:
    """Objects whose tags match a rule, with the level the rules give."""
    return objects.drop("level").withColumn("level", level_column(rules=rules)).where(F.col("level").isNotNull())


def extract_labels(objects: DataFrame, keys=LABEL_KEYS) -> DataFrame:
    """One row per distinct label of an object; a text under several keys goes to the first of ``keys``."""
    pairs = F.array(*[F.struct(F.lit(i).alias("rank"), F.lit(k).alias("tag_key"), F.trim(F.col("tags")[k]).alias("label")) for i, k in enumerate(keys)])
    given = F.filter(pairs, lambda p: p["label"].isNotNull() & (p["label"] != ""))
    # the first pair of each text, inside the row: no shuffle
    first = F.filter(given, lambda p, i: F.forall(F.slice(given, 1, i), lambda q: q["label"] != p["label"]))
    return objects.select("object_id", F.explode(first).alias("p")).select("object_id", "p.tag_key", "p.label", "p.rank")


def area_of(members: DataFrame) -> DataFrame:
    """Area of each stop; with several, the smallest."""
    return members.where("parent_level = 1 and child_level = 0").groupBy(F.col("child_id").alias("object_id")).agg(F.min("parent_id").alias("area_id"))


def inherit_area_labels(own: DataFrame, areas: DataFrame, area_labels: DataFrame) -> DataFrame:
    """Labels that stops take over from their area, unless they have the text themselves."""
    passed = areas.join(area_labels.select(F.col("object_id").alias("area_id"), "tag_key", "label"), "area_id")
    return passed.join(own.select("object_id", "label"), ["object_id", "label"], "left_anti").select("object_id", "tag_key", "label", "area_id")


def build_identifiers(objects: DataFrame, members: DataFrame, areas: DataFrame | None = None) -> DataFrame:
    """Station identifiers: every (label, geometry) of a stop, with the cluster that the mappers gave it.

    ``areas`` (object_id, area_id) says which area a stop belongs to: the smallest one if not given, or the result of
    ``close_areas``. Lines and areas keep their shape in ``geom``, where the objects have one.
    """
    stops = objects.where("level = 0")
    areas = area_of(members) if areas is None else areas
    labels = extract_labels(stops).select("object_id", "tag_key", "label")
    inherited = inherit_area_labels(labels, areas, extract_labels(objects.where("level = 1")))
    own = labels.select("*", F.lit(False).alias("inherited"), F.col("object_id").alias("owner_id"))
    rows = own.unionByName(inherited.select("object_id", "tag_key", "label", F.lit(True).alias("inherited"), F.col("area_id").alias("owner_id")))
    geom = ["geom"] if "geom" in objects.columns else []
    placed = rows.join(stops.select("object_id", "extract", "x", "y", *geom), "object_id").join(areas, "object_id", "left")
    cluster = F.coalesce(F.concat(F.lit("R"), F.col("area_id").cast("string")), F.concat(F.lit("O"), F.col("object_id").cast("string")))
    return placed.select(
        F.xxhash64("object_id", "label").alias("ident_id"), "object_id", "extract", "label", F.xxhash64("label").alias("label_id"), "tag_key", "inherited", "owner_id",
        (F.col("tag_key") == "alt_name").alias("is_alt"), "x", "y", "area_id", cluster.alias("cluster0"), first_key().alias("k0"), *geom,
    )


def lint_structure(objects: DataFrame, members: DataFrame) -> DataFrame:
    """Breaches of the hierarchy: a stop directly in a group, a stop in several areas, an area without stops."""
    direct = members.where("parent_level = 2 and child_level = 0").select(F.lit("STOP_IN_GROUP").alias("problem"), F.col("child_id").alias("object_id"))
    several = members.where("parent_level = 1").groupBy("child_id").agg(F.count_distinct("parent_id").alias("n")).where("n > 1").select(F.lit("MULTI_PARENT").alias("problem"), F.col("child_id").alias("object_id"))
    empty = objects.where("level = 1").select("object_id").join(members.where("parent_level = 1").select(F.col("parent_id").alias("object_id")), "object_id", "left_anti").select(F.lit("EMPTY_AREA").alias("problem"), "object_id")
    return reduce(DataFrame.unionByName, [direct, several, empty])


def close_areas(members: DataFrame) -> DataFrame:
    """Area of each stop when areas that share a stop count as one: the smallest area of the connected set."""
    from stopaudit.operators.graph import connected_components

    links = members.where("parent_level = 1 and child_level = 0")
    w = Window.partitionBy("child_id")
    edges = links.select(F.col("parent_id").alias("a"), F.min("parent_id").over(w).alias("b")).where("a <> b").distinct()
    joined = connected_components(edges).select(F.col("node").alias("parent_id"), "component")
    return links.join(joined, "parent_id", "left").groupBy(F.col("child_id").alias("object_id")).agg(F.min(F.coalesce("component", "parent_id")).alias("area_id"))


def lint_values(objects: DataFrame, allowed: dict[str, tuple[str, ...]]) -> DataFrame:
    """Tags with restricted values that hold another one."""
    tags = objects.select("object_id", F.explode("tags").alias("tag_key", "value")).where(F.col("tag_key").isin(*allowed))
    bad = [(F.col("tag_key") == k) & ~F.col("value").isin(*v) for k, v in allowed.items()]
    return tags.where(reduce(lambda a, b: a | b, bad))


def lint_missing(objects: DataFrame, required: tuple[str, ...]) -> DataFrame:
    """Suggested tags that an object lacks."""
    missing = F.array_except(F.array(*[F.lit(k) for k in required]), F.map_keys("tags"))
    return objects.select("object_id", F.explode(missing).alias("missing"))


def main_object(objects: DataFrame, members: DataFrame) -> DataFrame:
    """Areas without exactly one main object, and the member to propose: most labels, then closest to the centre, then smallest."""
    stops = objects.where("level = 0").select("object_id", "x", "y", (F.col("tags")["public_transport"] == "station").alias("main"), F.size(F.array_intersect(F.map_keys("tags"), F.array(*[F.lit(k) for k in LABEL_KEYS]))).alias("labels"))
    rows = area_of(members).join(stops, "object_id")
    facts = rows.groupBy("area_id").agg(F.sum(F.coalesce(F.col("main"), F.lit(False)).cast("int")).alias("mains"), F.avg("x").alias("cx"), F.avg("y").alias("cy")).where("mains <> 1")
    away = F.round((F.col("x") - F.col("cx")) * (F.col("x") - F.col("cx")) + (F.col("y") - F.col("cy")) * (F.col("y") - F.col("cy")), 3)
    best = F.max_by("object_id", F.struct("labels", -away, -F.col("object_id")))
    return rows.join(facts, "area_id").groupBy("area_id").agg(F.first("mains").cast("int").alias("mains"), best.alias("proposed"))


def syntactic_lint(labels: DataFrame) -> DataFrame:
    """Purely syntactic findings on labels: doubled blanks, control characters, digits only, too short."""
    problem = F.when(F.col("label").rlike("  "), "double_blank").when(F.col("label").rlike(r"[\x00-\x1f]"), "control").when(F.col("label").rlike("^[0-9]+$"), "digits").when(F.length("label") < 3, "short")
    return labels.withColumn("problem", problem).where(F.col("problem").isNotNull()).select("object_id", "tag_key", "label", "problem")
