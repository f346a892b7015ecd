"""Pairs of points within a distance: tile joins in place of comparing all with all.

A distance predicate alone would become a nested loop. The builder makes it an equi-join on tiles of
the radius' side, so the work is linear in the number of points at a given density. Rows that travel
hold keys and coordinates only. Crowded tiles are skew of an ordinary sort-merge join, which Spark
splits at run time.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from stopaudit.functions.geo import band_columns, band_height, haversine, lat_band, on_plane, planar_distance, shape_distance, tile_of
from stopaudit.operators.graph import cut

AROUND = [(dx, dy) for dx in (-1, 0, 1) for dy in (-1, 0, 1)]
#: Own tile and the four neighbours that come after it: every pair of neighbouring tiles once.
FORWARD = [(0, 0), (1, -1), (1, 0), (1, 1), (0, 1)]
#: Points in a block of the method ``cross``.
BLOCK = 2000


def _spread(rows: DataFrame, offsets) -> DataFrame:
    """Copies of the rows in the tiles at the offsets; ``home`` marks the own tile."""
    places = F.array(*[F.struct((F.col("tx") + dx).alias("tx"), (F.col("ty") + dy).alias("ty"), F.lit(dx == 0 and dy == 0).alias("home")) for dx, dy in offsets])
    return rows.select(*[c for c in rows.columns if c not in ("tx", "ty")], F.explode(places).alias("t")).select("*", "t.tx", "t.ty", "t.home").drop("t")


def _ends(rows: DataFrame, carry: Sequence[str], *columns: str) -> DataFrame:
    """One end of the pairs: all columns renamed by a prefix are taken as they are, carried ones packed."""
    return rows.select(*columns, F.struct(F.lit(0).alias("_"), *carry).alias("c"))


def _finish(met: DataFrame, radius: float, carry: Sequence[str]) -> DataFrame:
    """Pairs within the radius, the smaller key first, and what they carry from both ends: ``c`` becomes ``c_a`` and ``c_b``."""
    turn = F.col("ia") > F.col("ib")
    more = [F.when(turn, F.col(f"c{y}.{c}")).otherwise(F.col(f"c{x}.{c}")).alias(f"{c}_{x}") for c in carry for x, y in ("ab", "ba")]
    return met.where(F.col("dist") <= radius).select(F.least("ia", "ib").alias("ia"), F.greatest("ia", "ib").alias("ib"), "dist", *more)


def pairs_within(points: DataFrame, radius: float = 1000.0, method: str = "half", key: str = "ident_id", crs: str = "plane", carry: Sequence[str] = ()) -> DataFrame:
    """Unordered pairs (ia < ib) of points (key, x, y) no farther apart than the radius, with their distance.

    Columns to ``carry`` come along from both ends, which saves joining the pairs with the points afterwards.
    """
    if crs == "lonlat":
        return pairs_lonlat(points, radius, key, carry)
    rows = _ends(points.withColumns({"i": F.col(key), "tx": tile_of(F.col("x"), radius), "ty": tile_of(F.col("y"), radius)}), carry, "i", "x", "y", "tx", "ty")
    left = rows.select(F.col("i").alias("ia"), F.col("x").alias("ax"), F.col("y").alias("ay"), F.col("c").alias("ca"), "tx", "ty")
    right = rows.select(F.col("i").alias("ib"), F.col("x").alias("bx"), F.col("y").alias("by"), F.col("c").alias("cb"), "tx", "ty")
    if method == "cross":
        met = _block_pairs(rows, radius)
    elif method == "tile":
        met = _spread(left, AROUND).join(right, ["tx", "ty"]).where("ia < ib")
    elif method == "half":
        met = _spread(left, FORWARD).join(right, ["tx", "ty"]).where("(home and ia < ib) or not home")
    else:
        raise ValueError(f"unknown method {method}")
    dist = planar_distance(F.col("ax"), F.col("ay"), F.col("bx"), F.col("by"))
    return _finish(met.withColumn("dist", dist), radius, carry)


def _block_pairs(rows: DataFrame, radius: float) -> DataFrame:
    """All points with all others, block by block and without tiles.

    Points in order of y are dealt into blocks, and every block meets every other. Two blocks whose boxes are farther apart
    than the radius hold no pair within it and end there; in the others each point is compared with each. Points that
    all lie together are so compared all with all, a task for each pair of blocks.
    """
    tasks = 4 * rows.sparkSession.sparkContext.defaultParallelism
    dealt = rows.drop("tx", "ty").repartitionByRange(tasks, "y", "x", "i").sortWithinPartitions("y", "x", "i")
    dealt = cut(dealt.withColumn("block", F.expr(f"monotonically_increasing_id() div {BLOCK}")))  # the numbers must not change between reads
    boxes = dealt.groupBy("block").agg(*[f(F.nanvl(c, F.lit(None))).alias(f"{c}{n}") for c in "xy" for n, f in ((0, F.min), (1, F.max))])
    of = lambda e: boxes.select(*[F.col(c).alias(f"{c}_{e}") for c in boxes.columns])
    gap = lambda c: F.greatest(F.col(f"{c}0_a") - F.col(f"{c}1_b"), F.col(f"{c}0_b") - F.col(f"{c}1_a"), F.lit(0.0))
    near = cut(of("a").crossJoin(of("b")).where("block_a <= block_b").where((gap("x") <= radius) & (gap("y") <= radius)).select("block_a", "block_b"))
    end = lambda e: dealt.select(F.col("block").alias(f"block_{e}"), F.col("i").alias(f"i{e}"), F.col("x").alias(f"{e}x"), F.col("y").alias(f"{e}y"), F.col("c").alias(f"c{e}"))
    deal = lambda e: end(e).join(near, f"block_{e}").repartition(tasks, "block_a", "block_b")
    return deal("a").join(deal("b"), ["block_a", "block_b"]).where("block_a < block_b or ia < ib")


def pairs_lonlat(points: DataFrame, radius: float, key: str = "ident_id", carry: Sequence[str] = ()) -> DataFrame:
    """Pairs on the globe: x is longitude, y latitude, in degrees.

    Latitude bands as high as the radius; each band has its own columns, wide enough even at its
    neighbours' polar edge, and columns wrap around at the date line.
    """
    h = band_height(radius)
    bands = int(180.0 / h) + 1

    def column(lon: Column, band: Column) -> Column:
        n = band_columns(band, radius)
        return F.least(F.floor(F.pmod(lon + 180.0, F.lit(360.0)) / 360.0 * n), n - 1).cast("long")

    rows = _ends(points.withColumns({"i": F.col(key), "lon": F.col("x"), "lat": F.col("y"), "band": lat_band(F.col("y"), radius)}), carry, "i", "lon", "lat", "band")
    right = rows.select(F.col("i").alias("ib"), F.col("lon").alias("blon"), F.col("lat").alias("blat"), F.col("c").alias("cb"), "band").withColumn("col", column(F.col("blon"), F.col("band")))
    near = rows.select(F.col("i").alias("ia"), F.col("lon").alias("alon"), F.col("lat").alias("alat"), F.col("c").alias("ca"), F.explode(F.array(*[F.col("band") + d for d in (-1, 0, 1)])).alias("band")).where(F.col("band").between(0, bands))
    n = band_columns(F.col("band"), radius)
    cols = F.array_distinct(F.array(*[F.pmod(column(F.col("alon"), F.col("band")) + d, n) for d in (-1, 0, 1)]))
    left = near.select("*", F.explode(cols).alias("col"))
    met = left.join(right, ["band", "col"]).where("ia < ib")
    return _finish(met.withColumn("dist", haversine(F.col("alon"), F.col("alat"), F.col("blon"), F.col("blat"))), radius, carry)


def _bounds() -> dict[str, Column]:
    xs, ys = F.transform("pts", lambda p: p["x"]), F.transform("pts", lambda p: p["y"])
    return {"x0": F.array_min(xs), "x1": F.array_max(xs), "y0": F.array_min(ys), "y1": F.array_max(ys)}


def _cover(shapes: DataFrame, radius: float, grow: bool, crs: str) -> DataFrame:
    """Tiles (tx, ty) that a shape's bounding box touches; with ``grow`` those around them too."""
    more = 1 if grow else 0
    boxed = shapes.withColumns(_bounds())
    if crs == "plane":
        span = lambda lo, hi: F.sequence(tile_of(F.col(lo), radius) - more, tile_of(F.col(hi), radius) + more)
        return boxed.select("i", F.explode(span("x0", "x1")).alias("tx"), span("y0", "y1").alias("tys")).select("i", "tx", F.explode("tys").alias("ty"))
    bands = int(180.0 / band_height(radius)) + 1
    near = boxed.select("i", "x0", "x1", F.explode(F.sequence(F.greatest(lat_band(F.col("y0"), radius) - more, F.lit(0)), F.least(lat_band(F.col("y1"), radius) + more, F.lit(bands)))).alias("ty"))
    n = band_columns(F.col("ty"), radius)
    column = lambda lon: F.least(F.floor((F.col(lon) + 180.0) / 360.0 * n), n - 1).cast("long")
    cols = F.array_distinct(F.transform(F.sequence(column("x0") - more, column("x1") + more), lambda c: F.pmod(c, n)))
    return near.select("i", F.explode(cols).alias("tx"), "ty")


def pairs_shapes(shapes: DataFrame, radius: float, crs: str = "plane", others: DataFrame | None = None) -> DataFrame:
    """Pairs (ia < ib) of shapes (``i``, ``kind``, ``pts``: vertices x, y) whose smallest distance is within the radius.

    A shape stands in every tile that its bounding box touches; those of one side also in the tiles around. With
    ``others``, pairs are of one shape here with one there or here. In degrees, a shape must not cross the date line.
    """
    right = shapes if others is None else shapes.unionByName(others)
    left = _cover(shapes, radius, True, crs).withColumnRenamed("i", "a")
    met = left.join(_cover(right, radius, False, crs).withColumnRenamed("i", "b"), ["tx", "ty"]).where("a <> b")
    # keys first: shapes are fetched once per pair, not per shared tile
    met = met.select(F.least("a", "b").alias("ia"), F.greatest("a", "b").alias("ib")).distinct()
    of = lambda e: right.select(F.col("i").alias(f"i{e}"), F.col("kind").alias(f"k{e}"), F.col("pts").alias(f"p{e}"))
    full = met.join(of("a"), "ia").join(of("b"), "ib")
    pa, pb = F.col("pa"), F.col("pb")
    if crs != "plane":
        pa, pb = (on_plane(p, F.col("pa")[0]["x"], F.col("pa")[0]["y"]) for p in (pa, pb))
    return full.withColumn("dist", shape_distance(F.col("ka"), pa, F.col("kb"), pb)).where(F.col("dist") <= radius).select("ia", "ib", "dist")


#: What pairs of identifiers know of their ends: label, first cluster, whether the label is an alternative name.
CARRIED = ("label_id", "k0", "is_alt")


def identifier_pairs(idents: DataFrame, radius: float, method: str = "half", crs: str = "plane") -> DataFrame:
    """Pairs of identifiers within the radius with the labels (la, lb), first clusters (ka, kb) and flags (alt_a, alt_b) of both.

    Points go the short way; lines and areas (column ``geom``) are compared as shapes, once per pair of objects,
    whatever the number of their labels.
    """
    named = {"label_id": "l", "k0": "k", "is_alt": "alt_"}
    tidy = lambda rows: rows.select("ia", "ib", "dist", *[F.col(f"{c}_{e}").alias(f"{n}{e}") for c, n in named.items() for e in "ab"])
    if "geom" not in idents.columns:
        return tidy(pairs_within(idents, radius, method, crs=crs, carry=CARRIED))
    shaped = F.coalesce(F.col("geom")["kind"] != "point", F.lit(False))
    points = pairs_within(idents.where(~shaped), radius, method, crs=crs, carry=CARRIED)
    objects = idents.select("object_id", "x", "y", "geom").dropDuplicates(["object_id"])
    areas = objects.where(shaped).select(F.col("object_id").alias("i"), "geom.kind", "geom.pts")
    rest = objects.where(~shaped).select(F.col("object_id").alias("i"), F.lit("point").alias("kind"), F.array(F.struct("x", "y")).alias("pts"))
    met = pairs_shapes(areas, radius, crs, rest)
    own = areas.select(F.col("i").alias("ia"), F.col("i").alias("ib"), F.lit(0.0).alias("dist"))
    of = lambda e: idents.select(F.col("object_id").alias(f"o{e}"), F.col("ident_id").alias(f"i{e}"), F.struct(F.lit(0).alias("_"), *CARRIED).alias(f"c{e}"))
    rows = met.unionByName(own).select(F.col("ia").alias("oa"), F.col("ib").alias("ob"), "dist").join(of("a"), "oa").join(of("b"), "ob").where("oa <> ob or ia < ib")
    return tidy(points.unionByName(_finish(rows, radius, CARRIED)))


def nearest(points: DataFrame, k: int, radius: float, key: str = "ident_id", crs: str = "plane") -> DataFrame:
    """The k nearest other points of each point within the radius; ties go to the smaller key."""
    p = pairs_within(points, radius, key=key, crs=crs)
    both = p.select(F.col("ia").alias("i"), F.col("ib").alias("j"), "dist").unionByName(p.select(F.col("ib").alias("i"), F.col("ia").alias("j"), "dist"))
    return both.withColumn("rank", F.row_number().over(Window.partitionBy("i").orderBy("dist", "j"))).where(F.col("rank") <= k)
