"""Reads behind the map: viewport, search, details; and what is written for it."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stopaudit.functions.geo import tile_of
from stopaudit.functions.text import dice, trigrams

TILE = 5000.0


def with_tile(rows: DataFrame, side: float = TILE) -> DataFrame:
    """Add the serving tile."""
    return rows.withColumns({"tile_x": tile_of(F.col("x"), side), "tile_y": tile_of(F.col("y"), side)})


#: Folders of the verdict store hold so many tiles a side.
COARSE = 16


def viewport(rows: DataFrame, box: tuple[float, float, float, float], zoom: int = 16) -> DataFrame:
    """Objects inside a box; below zoom 12 counts per tile and colour.

    On the verdict store, the box names the folders to read, tiles then prune row groups, and coordinates rows.
    """
    x0, y0, x1, y1 = box
    tiles = [(int(a // TILE), int(b // TILE)) for a, b in ((x0, x1), (y0, y1))]
    inside = rows.where(F.col("tile_x").between(*tiles[0]) & F.col("tile_y").between(*tiles[1])).where(F.col("x").between(x0, x1) & F.col("y").between(y0, y1))
    if "tile_z8" in rows.columns:
        folders = [f"{tx}_{ty}" for tx in range(tiles[0][0] // COARSE, tiles[0][1] // COARSE + 1) for ty in range(tiles[1][0] // COARSE, tiles[1][1] // COARSE + 1)]
        inside = inside.where(F.col("tile_z8").isin(folders))
    if zoom >= 12:
        return inside
    return inside.groupBy("tile_x", "tile_y", "colour").agg(F.count(F.lit(1)).alias("n"))


def search(labels: DataFrame, text: str, k: int = 20) -> DataFrame:
    """The k best objects for a text: prefix before substring before similar, then by similarity and key."""
    q = F.lower(F.lit(text))
    label = F.lower("label")
    kind = F.when(label.startswith(q), 0).when(label.contains(q), 1).otherwise(2)
    score = F.floor(dice(trigrams(F.col("label")), trigrams(F.lit(text))) * 1e6 + 0.5).cast("long")
    rows = labels.select("object_id", "label", kind.alias("kind"), score.alias("score")).where((F.col("kind") < 2) | (F.col("score") >= 300_000))
    return rows.orderBy("kind", F.col("score").desc(), "object_id", "label").limit(k)


def edit_text() -> Column:
    """What a mapper should do about a verdict, in words."""
    number = lambda c: F.col(c).cast("string")
    return (
        F.when(F.col("verdict") == "DL", F.concat(F.lit("take out of area "), number("from_area")))
        .when(F.col("verdict") == "MV", F.concat(F.lit("move from area "), number("from_area"), F.lit(" to area "), number("to_area")))
        .when(F.col("verdict") == "GR", F.concat(F.lit("put into area "), number("to_area")))
        .when(F.col("verdict") == "CR", F.lit("found an area with the stops around"))
        .when(F.col("verdict") == "ER", F.lit("check the tags listed"))
        .when(F.col("verdict") == "MG", F.lit("join with the other area, or group both"))
    )


def detail(objects: DataFrame, status: DataFrame, verdicts: DataFrame, evidence: DataFrame, object_id: int) -> DataFrame:
    """All about one object: tags as JSON, verdict, colour, proposed edit as text, and the tags at fault with their hints."""
    here = F.col("object_id") == object_id
    one = objects.where(here).select("object_id", F.to_json(F.col("tags")).alias("tags"))
    own = evidence.where(F.col("owner_id") == object_id).select("tag_key", "label", "hint").distinct()
    listed = own.agg(F.array_join(F.array_sort(F.collect_list(F.concat_ws("|", "tag_key", "label", F.coalesce("hint", F.lit(""))))), ";").alias("evidence"))
    rows = one.join(status.where(here).select("object_id", "verdict", "colour"), "object_id").join(verdicts.where(here).select("object_id", "from_area", "to_area"), "object_id", "left")
    return rows.withColumn("edit", edit_text()).crossJoin(listed)  # one row each


def changeset(verdicts: DataFrame) -> DataFrame:
    """Proposed edits as JSON lines, one per object to change."""
    edit = F.struct(F.col("verdict").alias("why"), F.col("object_id").alias("object"), F.col("from_area").alias("leave"), F.col("to_area").alias("join"))
    return verdicts.where(F.col("verdict").isin("DL", "MV", "GR")).select("object_id", F.to_json(edit).alias("edit"))


def features_json(rows: DataFrame) -> DataFrame:
    """Map features as JSON lines."""
    point = F.struct(F.lit("Point").alias("type"), F.array("x", "y").alias("coordinates"))
    feature = F.struct(F.lit("Feature").alias("type"), F.col("object_id").alias("id"), point.alias("geometry"), F.struct("verdict", "colour").alias("properties"))
    return rows.select("object_id", F.to_json(feature).alias("feature"))


def write_verdicts(rows: DataFrame, path: str) -> None:
    """Store for the map: a folder per extract and coarse tile, sorted by fine tile inside."""
    coarse = lambda c: F.floor(F.col(c) / COARSE).cast("long")
    tiled = with_tile(rows).withColumn("tile_z8", F.concat_ws("_", coarse("tile_x"), coarse("tile_y")))
    tiled.repartition("extract", "tile_z8").sortWithinPartitions("tile_x", "tile_y").write.mode("overwrite").partitionBy("extract", "tile_z8").parquet(path)


def write_bucketed(rows: DataFrame, table: str, buckets: int = 64) -> None:
    """Table for point reads and joins by object: rows of an object are in one bucket, sorted."""
    rows.write.mode("overwrite").bucketBy(buckets, "object_id").sortBy("object_id").format("parquet").saveAsTable(table)
