"""Distances of lines and areas against another way of working them out, and maps whose stops are shapes."""

import math
import random

import pytest
from pyspark.sql import functions as F

from stopaudit.functions import geo
from stopaudit.functions.udfs import many_vertex_distance
from stopaudit.operators import pairs
from stopaudit.plans.engine import audit
from stopaudit.sources import carriers, readers

SCHEMA = "i long, kind string, pts array<struct<x:double,y:double>>"


def shape(i, kind, *pts):
    return (i, kind, [{"x": float(x), "y": float(y)} for x, y in pts])


def winds(pts, p):
    """Whether the ring turns around a point."""
    total = 0.0
    for (ax, ay), (bx, by) in zip(pts, pts[1:] + pts[:1], strict=True):
        a, b = math.atan2(ay - p[1], ax - p[0]), math.atan2(by - p[1], bx - p[0])
        total += (b - a + math.pi) % (2 * math.pi) - math.pi
    return abs(total) > math.pi


def apart(a, b):
    """Smallest distance, with crossings from the equations of the lines and containment from the winding number."""
    (_, ka, pa), (_, kb, pb) = a, b
    p, q = ([(v["x"], v["y"]) for v in s] for s in (pa, pb))
    if ka == "polygon" and winds(p, q[0]) or kb == "polygon" and winds(q, p[0]):
        return 0.0
    sides = lambda k, s: [(s[0], s[0])] if len(s) == 1 else list(zip(s, s[1:] + s[:1], strict=True))[: None if k == "polygon" else -1]

    def seg(v, s, t):
        dx, dy = t[0] - s[0], t[1] - s[1]
        n = dx * dx + dy * dy
        u = 0 if not n else min(1, max(0, ((v[0] - s[0]) * dx + (v[1] - s[1]) * dy) / n))
        return math.hypot(v[0] - s[0] - u * dx, v[1] - s[1] - u * dy)

    best = math.inf
    for s, t in sides(ka, p):
        for u, v in sides(kb, q):
            dx, dy, ex, ey = t[0] - s[0], t[1] - s[1], v[0] - u[0], v[1] - u[1]
            det = dx * ey - dy * ex
            if det:
                x = ((u[0] - s[0]) * ey - (u[1] - s[1]) * ex) / det
                y = ((u[0] - s[0]) * dy - (u[1] - s[1]) * dx) / det
                if 0 <= x <= 1 and 0 <= y <= 1:
                    return 0.0
            best = min(best, seg(s, u, v), seg(t, u, v), seg(u, s, t), seg(v, s, t))
    return best


def random_shapes():
    rng = random.Random(3)
    out = [shape(i, "point", (rng.uniform(0, 3000), rng.uniform(0, 3000))) for i in range(40)]
    for i in range(40, 70):
        x, y, r = rng.uniform(0, 3000), rng.uniform(0, 3000), rng.uniform(100, 700)
        turns = sorted(rng.uniform(0, 2 * math.pi) for _ in range(rng.randint(3, 9)))
        kind = "polygon" if i % 2 else "line"
        out.append(shape(i, kind, *[(x + r * math.cos(t), y + r * rng.uniform(0.5, 1) * math.sin(t)) for t in turns]))
    return out


def test_known_distances(spark):
    square = shape(1, "polygon", (0, 0), (100, 0), (100, 100), (0, 100))
    cases = [
        (shape(0, "line", (0, 0), (100, 100)), shape(2, "line", (0, 100), (100, 0)), 0.0),  # crossing lines
        (shape(0, "point", (50, 50)), square, 0.0),  # inside
        (shape(0, "point", (-30, 50)), square, 30.0),  # at the closing edge
        (shape(0, "line", (20, 20), (30, 30)), square, 0.0),  # a line inside
        (shape(0, "line", (-50, 150), (150, 150)), square, 50.0),
        (shape(0, "point", (0, 0)), shape(2, "point", (3, 4)), 5.0),
        (shape(0, "line", (0, 0), (0, 0)), shape(2, "point", (0, 7)), 7.0),
    ]
    df = spark.createDataFrame([(n, a[1], a[2], b[1], b[2]) for n, (a, b, _) in enumerate(cases)], "n int, ka string, pa array<struct<x:double,y:double>>, kb string, pb array<struct<x:double,y:double>>")
    rows = df.select("n", geo.shape_distance(F.col("ka"), F.col("pa"), F.col("kb"), F.col("pb")).alias("d"), many_vertex_distance("ka", "pa", "kb", "pb").alias("e")).collect()
    for r in rows:
        assert r.d == pytest.approx(cases[r.n][2]) and r.e == pytest.approx(cases[r.n][2])


def test_shape_pairs_against_brute_force(spark):
    shapes = random_shapes()
    want = {(a[0], b[0]): round(d, 3) for a in shapes for b in shapes if a[0] < b[0] and (d := apart(a, b)) <= 400}
    df = spark.createDataFrame(shapes, SCHEMA)
    found = pairs.pairs_shapes(df, 400.0)
    assert {(r.ia, r.ib): round(r.dist, 3) for r in found.collect()} == want
    assert sum(d == 0 for d in want.values()) > 10
    of = lambda e: df.select(F.col("i").alias(f"i{e}"), F.col("kind").alias(f"k{e}"), F.col("pts").alias(f"p{e}"))
    batch = found.join(of("a"), "ia").join(of("b"), "ib").select("ia", "ib", many_vertex_distance("ka", "pa", "kb", "pb").alias("dist"))
    assert {(r.ia, r.ib): round(r.dist, 3) for r in batch.collect()} == want


def test_shape_pairs_on_the_globe(spark):
    """The same shapes laid out in degrees, far north: distances differ by little, and no pair is lost."""
    shapes = random_shapes()
    lat0, scale = 60.0, math.degrees(1 / geo.EARTH)
    lon = lambda x: 20 + x * scale / math.cos(math.radians(lat0 + 1500 * scale))
    globe = [(i, k, [{"x": lon(p["x"]), "y": lat0 + p["y"] * scale} for p in pts]) for i, k, pts in shapes]
    got = {(r.ia, r.ib): r.dist for r in pairs.pairs_shapes(spark.createDataFrame(globe, SCHEMA), 400.0, "lonlat").collect()}
    for a in shapes:
        for b in shapes:
            if a[0] < b[0]:
                d = apart(a, b)
                assert d > 396 or abs(got[a[0], b[0]] - d) < 4, (a[0], b[0])
                assert d < 404 or (a[0], b[0]) not in got


def test_long_platform(spark):
    """A platform of 950 m: as a point at its middle it is out of reach of the stop at its end, as a shape it is not."""
    tags = lambda n: {"public_transport": "platform", "name": n}
    ring = [(0, 0), (950, 0), (950, 10), (0, 10)]
    point = lambda x, y: {"kind": "point", "pts": [{"x": x, "y": y}]}
    geom = {"kind": "polygon", "pts": [{"x": float(x), "y": float(y)} for x, y in ring]}
    rows = [(1, 0, "way", "t", tags("Long Quay"), 475.0, 5.0, geom), (2, 0, "node", "t", tags("Long Quay"), 1600.0, 0.0, point(1600.0, 0.0)), (3, 0, "node", "t", tags("Long Quay"), -500.0, 0.0, point(-500.0, 0.0))]
    objects = spark.createDataFrame(rows, "object_id long, level int, kind string, extract string, tags map<string,string>, x double, y double, geom struct<kind:string,pts:array<struct<x:double,y:double>>>")
    members = spark.createDataFrame([], "parent_id long, child_id long, parent_level int, child_level int")
    shaped = {r.object_id: r.verdict for r in audit(objects, members).verdicts.collect()}
    assert shaped == {1: "CR", 2: "CR", 3: "OK"} or shaped == {1: "CR", 2: "OK", 3: "CR"} or shaped == {1: "CR", 2: "CR", 3: "CR"}
    plain = {r.object_id: r.verdict for r in audit(objects.drop("geom"), members).verdicts.collect()}
    assert plain[2] == "OK"


def test_points_as_shapes_change_nothing(spark, sf):
    objects, members = carriers.town(spark, sf)
    shapes = objects.withColumn("geom", F.struct(F.lit("point").alias("kind"), F.array(F.struct("x", "y")).alias("pts")))
    key = lambda o: {tuple(r) for r in audit(o, members).verdicts.select("object_id", "verdict", "from_area", "to_area").collect()}
    assert key(shapes) == key(objects)


MAP = """<map>
<node id='1' lat='1.0' lon='2.0'><tag k='highway' v='bus_stop'/><tag k='name' v='A'/></node>
<node id='2' lat='1.0' lon='4.0'><tag k='highway' v='tree'/></node>
<node id='3' lat='1.0' lon='2.001'/><node id='4' lat='1.001' lon='2.001'/><node id='5' lat='1.001' lon='2.0'/>
<way id='1'><nd ref='1'/><nd ref='3'/><nd ref='4'/><nd ref='1'/><tag k='railway' v='platform'/><tag k='name' v='A'/></way>
<way id='2'><nd ref='3'/><nd ref='5'/><tag k='public_transport' v='platform'/></way>
<way id='3'><nd ref='3'/><nd ref='5'/><nd ref='99'/></way>
<relation id='1'><member type='way' ref='3' role='outer'/><tag k='public_transport' v='platform'/></relation>
<relation id='9'><member type='node' ref='1' role=''/><member type='way' ref='1' role=''/><member type='relation' ref='1' role=''/><tag k='public_transport' v='stop_area'/><tag k='name' v='A'/></relation>
<relation id='10'><member type='relation' ref='9' role=''/><tag k='public_transport' v='stop_area_group'/></relation>
</map>"""


def test_map_with_ways(spark, tmp_path):
    (tmp_path / "m.xml").write_text(MAP)
    objects, members = readers.read_map_xml(spark, str(tmp_path / "m.xml"), "t")
    got = {r.object_id: r for r in objects.collect()}
    node, way, relation = (lambda n, c=c: n * 4 + c for c in range(3))
    assert {i: r.level for i, r in got.items()} == {node(1): 0, way(1): 0, way(2): 0, relation(1): 0, relation(9): 1, relation(10): 2}
    assert got[way(1)].geom.kind == "polygon" and len(got[way(1)].geom.pts) == 3
    assert got[way(2)].geom.kind == "line" and [(p.x, p.y) for p in got[way(2)].geom.pts] == [(2.001, 1.0), (2.0, 1.001)]
    assert got[relation(1)].geom.kind == "line" and len(got[relation(1)].geom.pts) == 2
    assert got[node(1)].geom.kind == "point" and got[relation(10)].x is not None
    assert {tuple(m) for m in members.collect()} == {(relation(9), node(1), 1, 0), (relation(9), way(1), 1, 0), (relation(9), relation(1), 1, 0), (relation(10), relation(9), 2, 1)}
    from stopaudit.config import AuditConfig

    found = audit(objects, members, AuditConfig(crs="lonlat"))
    assert {r.object_id: r.verdict for r in found.verdicts.collect()} == {node(1): "OK", way(1): "OK", way(2): "OK", relation(1): "OK"}
