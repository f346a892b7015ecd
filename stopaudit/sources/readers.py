"""Map dumps, change files and edit streams."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from stopaudit.operators.ingest import classify_levels, level_column

TAGS = "tag array<struct<_k:string,_v:string>>"
NODE = f"_id long, _lat double, _lon double, {TAGS}"
WAY = f"_id long, nd array<struct<_ref:long>>, {TAGS}"
RELATION = f"_id long, member array<struct<_ref:long,_role:string,_type:string>>, {TAGS}"
#: Numbers of nodes, ways and relations overlap: the last two bits of an object's key tell its kind.
KINDS = ("node", "way", "relation")


def object_key(kind: Column, number: Column) -> Column:
    """Key of an object of a dump from its kind and number."""
    code = F.when(kind == "node", 0).when(kind == "way", 1).when(kind == "relation", 2).cast("long")
    return F.shiftleft(number.cast("long"), 2).bitwiseOR(code)


def _tags(column: str = "tag") -> Column:
    pairs = F.transform(F.coalesce(F.col(column), F.array().cast("array<struct<_k:string,_v:string>>")), lambda t: F.struct(t["_k"], t["_v"]))
    return F.map_from_entries(pairs)


def way_shapes(ways: DataFrame, nodes: DataFrame) -> DataFrame:
    """Shape of every way (way_id, geom): the places of its nodes in order, a polygon if it ends where it began.

    Nodes that the dump lacks are left out; a way has two thousand nodes at most, so its list is bounded.
    """
    steps = ways.select(F.col("_id").alias("way_id"), F.posexplode("nd").alias("at", "n")).select("way_id", "at", F.col("n._ref").alias("node"))
    placed = steps.join(nodes.select(F.col("_id").alias("node"), F.col("_lon").alias("x"), F.col("_lat").alias("y")), "node")
    lists = placed.groupBy("way_id").agg(F.sort_array(F.collect_list(F.struct("at", "node", "x", "y"))).alias("s"))
    closed = (F.size("s") > 3) & (F.col("s")[0]["node"] == F.element_at("s", -1)["node"])
    kind = F.when(closed, "polygon").when(F.size("s") > 1, "line").otherwise("point")
    kept = F.when(closed, F.slice("s", 1, F.size("s") - 1)).otherwise(F.col("s"))
    return lists.select("way_id", F.struct(kind.alias("kind"), F.transform(kept, lambda p: F.struct(p["x"].alias("x"), p["y"].alias("y"))).alias("pts")).alias("geom"))


def _centre(geom: str = "geom") -> tuple[Column, Column]:
    mean = lambda k: F.aggregate(F.col(geom)["pts"], F.lit(0.0), lambda a, p: a + p[k]) / F.size(F.col(geom)["pts"])
    return mean("x"), mean("y")


def read_map_xml(spark: SparkSession, path: str, extract: str) -> tuple[DataFrame, DataFrame]:
    """Stations of a map dump: objects (with ``geom``: point, line or polygon, in degrees) and memberships.

    Schemas are given, so nothing is read twice. Only ways that are stations, or parts of one, get a shape. A
    platform that is a relation has the shape of its member way with most vertices. Areas and groups take
    the mean place of their members.
    """
    read = lambda row, schema: spark.read.format("xml").option("rowTag", row).schema(schema).load(path)
    nodes, ways, relations = read("node", NODE), read("way", WAY), read("relation", RELATION)

    def tagged(rows: DataFrame, kind: str) -> DataFrame:
        named = rows.withColumn("tags", _tags()).withColumn("level", level_column()).where(F.col("level").isNotNull())
        return named.withColumns({"kind": F.lit(kind), "object_id": object_key(F.lit(kind), F.col("_id"))})

    links = tagged(relations, "relation").select(F.col("object_id").alias("parent_id"), F.col("level").alias("parent_level"), F.explode("member").alias("m"))
    links = links.select("parent_id", "parent_level", object_key(F.col("m._type"), F.col("m._ref")).alias("child_id"), F.col("m._ref").alias("ref"), F.col("m._type").alias("type"))
    parts = links.where("type = 'way'").select(F.col("ref").alias("_id"))
    wanted = tagged(ways, "way").select("_id").union(parts).distinct()
    shapes = way_shapes(ways.join(wanted, "_id", "left_semi"), nodes)
    point = F.struct(F.lit("point").alias("kind"), F.array(F.struct(F.col("_lon").alias("x"), F.col("_lat").alias("y"))).alias("pts"))
    fixed = (F.col("object_id"), F.col("kind"), F.lit(extract).alias("extract"), F.col("tags"))
    stops = tagged(nodes, "node").select(*fixed, F.col("_lon").alias("x"), F.col("_lat").alias("y"), point.alias("geom"))
    x, y = _centre()
    stops = stops.unionByName(tagged(ways, "way").join(shapes, F.col("_id") == F.col("way_id")).select(*fixed, x.alias("x"), y.alias("y"), "geom"))
    # places of everything that a relation may hold: nodes, ways, and areas in groups
    at = nodes.select(object_key(F.lit("node"), F.col("_id")).alias("child_id"), F.col("_lon").alias("cx"), F.col("_lat").alias("cy"), F.lit(None).cast("struct<kind:string,pts:array<struct<x:double,y:double>>>").alias("shape"))
    at = at.unionByName(shapes.select(object_key(F.lit("way"), F.col("way_id")).alias("child_id"), x.alias("cx"), y.alias("cy"), F.col("geom").alias("shape")))
    place = lambda rows: rows.groupBy("parent_id").agg(F.avg("cx").alias("x"), F.avg("cy").alias("y"), F.max_by("shape", F.size("shape.pts")).alias("geom"))
    lower = place(links.join(at, "child_id"))
    upper = place(links.where("parent_level = 2").join(lower.select(F.col("parent_id").alias("child_id"), F.col("x").alias("cx"), F.col("y").alias("cy"), F.col("geom").alias("shape")), "child_id"))
    found = lower.join(upper.select("parent_id"), "parent_id", "left_anti").unionByName(upper)
    containers = tagged(relations, "relation").join(found.withColumnRenamed("parent_id", "object_id"), "object_id", "left").select(*fixed, "x", "y", F.when(F.col("level") == 0, F.col("geom")).alias("geom"))
    objects = classify_levels(stops.unionByName(containers)).select("object_id", "level", "kind", "extract", "tags", "x", "y", "geom")
    of = lambda e: objects.select(F.col("object_id").alias(f"{e}_id"), F.col("level").alias(f"{e}_level"))
    members = links.select("parent_id", "child_id").join(of("parent"), "parent_id").join(of("child"), "child_id").where("parent_level > 0")
    return objects, members.select("parent_id", "child_id", "parent_level", "child_level")


def read_changes(spark: SparkSession, path: str, fmt: str, schema: str) -> tuple[DataFrame, DataFrame]:
    """Good rows of a change file (json or csv) and the texts of the bad ones."""
    rows = spark.read.schema(f"{schema}, _corrupt_record string").option("mode", "PERMISSIVE").option("header", True).format(fmt).load(path).cache()
    return rows.where("_corrupt_record is null").drop("_corrupt_record"), rows.where("_corrupt_record is not null").select("_corrupt_record")
