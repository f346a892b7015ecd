"""Geometry columns: distances, tiles, offset grids, measures of vertex lists."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

EARTH = 6_371_008.8


def planar_distance(ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    """Distance in the plane."""
    return F.sqrt((ax - bx) * (ax - bx) + (ay - by) * (ay - by))


def haversine(alon: Column, alat: Column, blon: Column, blat: Column) -> Column:
    """Metres on the sphere between points in degrees."""
    s = F.sin(F.radians(blat - alat) / 2)
    t = F.sin(F.radians(blon - alon) / 2)
    h = s * s + F.cos(F.radians(alat)) * F.cos(F.radians(blat)) * t * t
    return 2 * EARTH * F.asin(F.sqrt(F.least(h, F.lit(1.0))))


def tile_of(x: Column, side: float) -> Column:
    """Number of the tile that holds a coordinate."""
    return F.floor(x / F.lit(float(side))).cast("long")


def grid_positions(x: Column, y: Column, grids) -> list[Column]:
    """Column and row on each grid of (cell size, offset in cells)."""
    out = []
    for i, (size, offset) in enumerate(grids):
        for axis, c in (("x", x), ("y", y)):
            out.append(F.floor(c / F.lit(float(size)) + F.lit(float(offset))).cast("long").alias(f"g{i}{axis}"))
    return out


def lat_band(lat: Column, radius: float) -> Column:
    """Latitude band of at least ``radius`` metres."""
    return F.floor((lat + 90.0) / F.lit(band_height(radius))).cast("long")


def band_height(radius: float) -> float:
    """Degrees of latitude that a band spans."""
    return math.degrees(radius / EARTH) * 1.000001


def band_columns(band: Column, radius: float) -> Column:
    """How many columns a latitude band is cut into, each at least ``radius`` wide anywhere in the band or its neighbours."""
    h = band_height(radius)
    lower, upper = (band - 1) * h - 90.0, (band + 2) * h - 90.0
    edge = F.least(F.greatest(F.abs(lower), F.abs(upper)), F.lit(90.0))
    return F.greatest(F.floor(F.lit(360.0) * F.cos(F.radians(edge)) / F.lit(h)), F.lit(1)).cast("long")


def segment_distance(px: Column, py: Column, ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    """Distance of a point from a segment."""
    dx, dy = bx - ax, by - ay
    length = dx * dx + dy * dy
    t = F.when(length > 0, F.least(F.greatest(((px - ax) * dx + (py - ay) * dy) / length, F.lit(0.0)), F.lit(1.0))).otherwise(0.0)
    return planar_distance(px, py, ax + t * dx, ay + t * dy)


def path_length(points: Column) -> Column:
    """Length of a polyline given as an array of (x, y)."""
    pieces = F.transform(F.sequence(F.lit(2), F.greatest(F.size(points), F.lit(2))), lambda i: planar_distance(F.get(points, i - 2)["x"], F.get(points, i - 2)["y"], F.get(points, i - 1)["x"], F.get(points, i - 1)["y"]))
    return F.aggregate(pieces, F.lit(0.0), lambda a, v: a + F.coalesce(v, F.lit(0.0)))


def ring_area(points: Column) -> Column:
    """Area inside a closed ring given as an array of (x, y), without the first point repeated."""
    n = F.size(points)
    cross = F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.get(points, i)["x"] * F.get(points, F.pmod(i + 1, n))["y"] - F.get(points, F.pmod(i + 1, n))["x"] * F.get(points, i)["y"])
    return F.abs(F.aggregate(cross, F.lit(0.0), lambda a, v: a + v)) / 2


def centroid(points: Column) -> Column:
    """Mean of the vertices."""
    n = F.size(points)
    total = lambda k: F.aggregate(points, F.lit(0.0), lambda a, p: a + p[k])
    return F.struct((total("x") / n).alias("x"), (total("y") / n).alias("y"))


def bounding_box(points: Column) -> Column:
    """Smallest and largest coordinates."""
    pick = lambda f, k: f(F.transform(points, lambda p: p[k]))
    return F.struct(pick(F.array_min, "x").alias("x0"), pick(F.array_min, "y").alias("y0"), pick(F.array_max, "x").alias("x1"), pick(F.array_max, "y").alias("y1"))


def inside_ring(points: Column, px: Column, py: Column) -> Column:
    """Whether a point lies inside a ring, by the parity of crossings."""
    n = F.size(points)

    def crosses(i: Column) -> Column:
        a, b = F.get(points, i), F.get(points, F.pmod(i + 1, n))
        at = (b["x"] - a["x"]) * (py - a["y"]) / F.nullif(b["y"] - a["y"], F.lit(0.0)) + a["x"]
        return F.when(((a["y"] > py) != (b["y"] > py)) & (px < at), 1).otherwise(0)

    return F.aggregate(F.transform(F.sequence(F.lit(0), n - 1), crosses), F.lit(0), lambda s, v: s + v) % 2 == 1


def bind(value: Column, body) -> Column:
    """A value under a name, so that lambdas over it do not work it out again for every element."""
    return F.transform(F.array(value), body)[0]


def edges(kind: Column, points: Column) -> Column:
    """Edges of a shape as an array of (ax, ay, bx, by): a point is one edge without length, a polygon's ring is closed."""
    n = F.size(points)
    last = F.when(kind == "polygon", n - 1).otherwise(F.greatest(n - 2, F.lit(0)))

    def edge(i: Column) -> Column:
        a, b = F.get(points, i), F.get(points, F.pmod(i + 1, n))
        return F.struct(a["x"].alias("ax"), a["y"].alias("ay"), b["x"].alias("bx"), b["y"].alias("by"))

    return F.transform(F.sequence(F.lit(0), last), edge)


def edge_distance(s: Column, t: Column) -> Column:
    """Smallest distance of two edges: zero where they cross, else from an end of one to the other."""

    def side(e: Column, x: Column, y: Column) -> Column:
        return (e["bx"] - e["ax"]) * (y - e["ay"]) - (e["by"] - e["ay"]) * (x - e["ax"])

    def end(e: Column, f: Column, x: str, y: str) -> Column:
        return segment_distance(e[x], e[y], f["ax"], f["ay"], f["bx"], f["by"])

    apart = F.least(end(s, t, "ax", "ay"), end(s, t, "bx", "by"), end(t, s, "ax", "ay"), end(t, s, "bx", "by"))
    cross = (side(s, t["ax"], t["ay"]) * side(s, t["bx"], t["by"]) < 0) & (side(t, s["ax"], s["ay"]) * side(t, s["bx"], s["by"]) < 0)
    return F.when(cross, F.lit(0.0)).otherwise(apart)


def shape_distance(kind_a: Column, a: Column, kind_b: Column, b: Column) -> Column:
    """Smallest distance of two shapes (kind: point, line or polygon; vertices): zero where they meet or one holds the other."""

    def holds(kind: Column, ring: Column, other: Column) -> Column:
        return (kind == "polygon") & (F.size(ring) > 2) & inside_ring(ring, other[0]["x"], other[0]["y"])

    nearest = bind(edges(kind_b, b), lambda far: F.array_min(F.transform(edges(kind_a, a), lambda s: F.array_min(F.transform(far, lambda t: edge_distance(s, t))))))
    return F.when(holds(kind_a, a, b) | holds(kind_b, b, a), F.lit(0.0)).otherwise(nearest)


def on_plane(points: Column, lon: Column, lat: Column) -> Column:
    """Vertices in degrees as metres around a place; true to scale for the few kilometres that a pair spans."""
    turn = lambda d: F.pmod(d + 540.0, F.lit(360.0)) - 180.0
    return F.transform(points, lambda p: F.struct((F.radians(turn(p["x"] - lon)) * F.cos(F.radians(lat)) * EARTH).alias("x"), (F.radians(p["y"] - lat) * EARTH).alias("y")))


def middle(alon: Column, blon: Column) -> Column:
    """Longitude half-way between two, the short way around."""
    half = (F.pmod(blon - alon + 540.0, F.lit(360.0)) - 180.0) / 2.0
    return F.pmod(alon + half + 540.0, F.lit(360.0)) - 180.0


def cell_metres(lon: Column, lat: Column) -> tuple[Column, Column]:
    """Degrees as metres east and north for grid cells; the scale of a degree of longitude is that of its whole degree of latitude."""
    return F.radians(lon) * F.cos(F.radians(F.floor(lat) + 0.5)) * EARTH, F.radians(lat) * EARTH
