"""The audit against plain re-computations, its invariants, and worked examples."""

import random
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from stopaudit.config import AuditConfig
from stopaudit.functions.geo import segment_distance
from stopaudit.functions.text import dice, edit_similarity, platform_hint, token_sort, trigrams
from stopaudit.operators import features, ingest, pairs, recluster, report, verdicts
from stopaudit.plans.engine import audit, audit_carrier
from stopaudit.sources import carriers

CFG = AuditConfig()


@pytest.fixture(scope="module")
def town(spark, sf):
    return audit_carrier(spark, sf)


def stops(spark, rows, area_rows=(), links=(), groups=()):
    """Objects (id, tags, x, y), areas (id, name), links (area, stop), groups (group, area)."""
    objects = [(i, 0, "node", "t", {"public_transport": "stop", **t}, float(x), float(y)) for i, t, x, y in rows]
    objects += [(i, 1, "relation", "t", {"public_transport": "stop_area", **({"name": n} if n else {})}, 0.0, 0.0) for i, n in area_rows]
    objects += [(g, 2, "relation", "t", {"public_transport": "stop_area_group"}, 0.0, 0.0) for g in {g for g, _ in groups}]
    members = [(a, s, 1, 0) for a, s in links] + [(g, a, 2, 1) for g, a in groups]
    return (
        spark.createDataFrame(objects, "object_id long, level int, kind string, extract string, tags map<string,string>, x double, y double"),
        spark.createDataFrame(members, "parent_id long, child_id long, parent_level int, child_level int"),
    )


def test_two_stations(spark):
    """Two stations with areas, several labels each, one misplaced member, one loose member, one platform name."""
    rows = [
        (1, {"name": "Park Street"}, 0, 0), (2, {"name": "Park Street", "alt_name": "Old Market"}, 50, 0), (3, {"name": "Park St"}, 60, 40),
        (4, {"name": "Main Street"}, 400, 0), (5, {"name": "Main Street", "official_name": "Main Street"}, 450, 0), (6, {"name": "Main Street", "official_name": "Main Street North"}, 430, 30),
        (7, {"name": "Park Street"}, 20, 10), (8, {"name": "Track 12b"}, 440, 10),
    ]
    links = [(100, 1), (100, 2), (100, 3), (101, 4), (101, 5), (100, 6), (101, 8)]
    found = audit(*stops(spark, rows, [(100, "Park Street"), (101, "Main Street")], links))
    labels = {(r.object_id, r.tag_key, r.label, r.inherited) for r in found.identifiers.collect()}
    assert (3, "name", "Park Street", True) in labels and (5, "official_name", "Main Street", False) not in labels and (1, "name", "Park Street", False) in labels
    got = {r.object_id: (r.verdict, r.from_area, r.to_area) for r in found.verdicts.collect()}
    assert got[7] == ("GR", None, 100) and got[6] == ("MV", 100, 101) and got[8][0] == "ER"
    assert {i: got[i][0] for i in (1, 2, 3, 4, 5)} == {1: "OK", 2: "OK", 3: "OK", 4: "OK", 5: "OK"}
    evidence = found.evidence(CFG).collect()
    assert [(r.object_id, r.tag_key, r.hint) for r in evidence] == [(8, "name", "token")]
    colours = {r.object_id: r.colour for r in found.status.collect()}
    assert colours[101] == "error" and colours[100] == "suggestion" and colours[1] == "fine"


def test_found_and_merge(spark):
    rows = [(1, {"name": "Alpha Road"}, 0, 0), (2, {"name": "Alpha Road"}, 30, 0), (3, {"name": "Beta Road"}, 5000, 0), (4, {"name": "Beta Road"}, 5020, 0), (5, {"name": "Beta Road"}, 5040, 0)]
    found = audit(*stops(spark, rows, [(100, "Beta Road"), (101, "Beta Road")], [(100, 3), (100, 4), (101, 5)], [(900, 100)]))
    got = {r.object_id: r for r in found.verdicts.collect()}
    assert got[1].verdict == got[2].verdict == "CR" and got[1].proposed == got[2].proposed
    move = found.area_moves.collect()
    assert [(m.from_area, m.to_area, m.action, m.to_group) for m in move] == [(101, 100, "join_group", 900)] and got[5].verdict == "OK"


def test_exactly_half_is_removed(spark):
    objects, members = stops(spark, [(1, {"name": "aaaa"}, 0, 0), (2, {"name": "aaaa"}, 0, 0), (3, {"name": "zzzz"}, 0, 0)], [(100, None)], [(100, 1), (100, 2), (100, 3)])
    idents = ingest.build_identifiers(objects, members)
    scored = features.score_rule(pairs.pairs_within(idents), idents, CFG)
    removed = {r.object_id: r.removed for r in recluster.split_outliers(idents, scored, CFG).collect()}
    assert removed == {1: True, 2: True, 3: True}  # one of two others fails: half


def test_pair_methods_agree(spark, sf):
    idents = ingest.build_identifiers(*carriers.town(spark, sf))
    sets = [{(r.ia, r.ib) for r in pairs.pairs_within(idents, 1000.0, m).collect()} for m in ("tile", "half", "cross")]
    assert sets[0] == sets[1] == sets[2] and len(sets[0]) == 2499 and all(a < b for a, b in sets[0])


def test_cross_compares_blocks_and_loses_nothing(spark, monkeypatch):
    from math import hypot, isnan

    monkeypatch.setattr(pairs, "BLOCK", 7)
    random.seed(11)
    nan = float("nan")
    pts = [(i, random.uniform(0, 9000), random.uniform(0, 9000)) for i in range(300)] + [(i, 4000.0, 4000.0) for i in range(300, 340)] + [(340, nan, 4000.0), (341, 4000.0, nan), (342, nan, nan), (343, 4000.0, 9500.0)]
    got = pairs.pairs_within(spark.createDataFrame(pts, "ident_id long, x double, y double"), 1000.0, "cross")
    assert "NestedLoop" not in (plan := got._jdf.queryExecution().toString()) and "CartesianProduct" not in plan  # points meet by an equi-join of blocks
    want = sorted((a[0], b[0]) for a in pts for b in pts if a[0] < b[0] and not isnan(d := hypot(a[1] - b[1], a[2] - b[2])) and d <= 1000)
    assert sorted((r.ia, r.ib) for r in got.collect()) == want
    none = spark.createDataFrame([(1, None, 1.0), (2, None, 1.0)], "ident_id long, x double, y double")
    assert pairs.pairs_within(none, 1000.0, "cross").count() == pairs.pairs_within(none.limit(0), 1000.0, "cross").count() == 0


def test_blocking_quality_looks_at_pairs_once_and_sees_losses(spark, sf, monkeypatch):
    from stopaudit.queries import measures

    got = measures.blocking_quality_town(spark, sf)
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join Cross") == 1  # the number of identifiers meets the sums; points and pairs never meet by a nested loop
    assert got.first().pairs == 2499 and got.first().completeness == 1.0
    whole = pairs.pairs_within
    monkeypatch.setattr(pairs, "pairs_within", lambda points, radius, method: whole(points, radius / 2 if method == "half" else radius, method))
    less = measures.blocking_quality_town(spark, sf).first()
    assert less.pairs < 2499 and less.completeness == less.pairs / 2499


def test_globe_against_brute_force(spark):
    import math

    random.seed(4)
    pts = [(i, (180 + random.uniform(-0.05, 0.05) + 180) % 360 - 180, lat + random.uniform(-0.05, 0.05)) for i, lat in enumerate([0.0] * 20 + [67.0] * 30 + [89.93] * 30)]

    def metres(a, b):
        p, q = math.radians(a[2]), math.radians(b[2])
        h = math.sin((q - p) / 2) ** 2 + math.cos(p) * math.cos(q) * math.sin(math.radians(b[1] - a[1]) / 2) ** 2
        return 2 * 6371008.8 * math.asin(min(1, math.sqrt(h)))

    want = {(a[0], b[0]) for a in pts for b in pts if a[0] < b[0] and metres(a, b) <= 1000}
    got = pairs.pairs_within(spark.createDataFrame(pts, "ident_id long, x double, y double"), 1000.0, crs="lonlat")
    assert {(r.ia, r.ib) for r in got.collect()} == want and want


def test_dominant_edges_equal_the_walk(spark):
    random.seed(5)
    rows = []
    for graph in range(8):
        nodes = [f"{graph}_{i}" for i in range(random.randint(2, 14))]
        for i, a in enumerate(nodes):
            rows += [(min(a, b), max(a, b), random.choice([700, 700, 800, 900])) for b in nodes[:i] if random.random() < 0.5]
    edges = spark.createDataFrame(rows, "ca string, cb string, mean long")
    got = {(r.ca, r.cb) for r in recluster.locally_dominant(edges).collect()}
    assert got == {(a, b) for _, a, b in recluster.walk_round([(m, a, b) for a, b, m in rows])}


def test_one_verdict_per_stop_and_consistency(spark, sf, town):
    rows = town.verdicts.collect()
    grouped = {r.child_id for r in town.members.where("parent_level = 1").collect()}
    assert len({r.object_id for r in rows}) == len(rows) == 200
    assert all(r.object_id in grouped for r in rows if r.verdict in ("MV", "DL")) and all(r.object_id not in grouped for r in rows if r.verdict == "GR")
    folded = {r.from_area for r in town.area_moves.collect()}
    assert not any(r.from_area in folded for r in rows if r.verdict == "MV")
    assert town.rounds == [53, 23, 5, 0]


def test_planted_defects_are_found(spark, sf, town):
    found = {(r.planted, r.verdict): r.n for r in report.confusion(town.verdicts, carriers.town_truth(spark, sf)).collect()}
    assert found["CR", "CR"] >= 46 and found["DL", "DL"] == 5 and found["ER", "ER"] >= 11 and found["GR", "GR"] >= 4 and found["MV", "MV"] == 2


def test_names_of_platforms(spark):
    yes = {"7": "numeric", "B": "letter", "12b": "mixed", "b12": "mixed", "Track 12b": "token", "Gleis 3 ": "token"}
    no = ["Park Street", "12 Main Street", "Track 12 North", ""]
    df = spark.createDataFrame([(t,) for t in [*yes, *no]], "t string").select("t", platform_hint(F.col("t")).alias("h"))
    assert {r.t: r.h for r in df.collect()} == yes | dict.fromkeys(no)


def test_known_failures(spark):
    """Documented weaknesses: shortened names score low; swapped streets are far apart as texts, but equal once sorted."""
    df = spark.createDataFrame([("Hackney College", "Hackney Community College"), ("41st St & 8th Av", "8th Av & 41st St")], "a string, b string")
    rows = df.select(((dice(trigrams(F.col("a")), trigrams(F.col("b"))) + edit_similarity(F.col("a"), F.col("b"))) / 2).alias("s"), (token_sort(F.col("a")) == token_sort(F.col("b"))).alias("same")).collect()
    assert rows[0].s < 0.75 and not rows[0].same and rows[1].same


def test_alternative_names_never_hurt(spark, sf):
    objects, members = carriers.town(spark, sf)
    extra = objects.withColumn("tags", F.when((F.col("level") == 0) & (F.col("object_id") % 7 == 0), F.map_concat(F.map_filter("tags", lambda k, _: k != "alt_name"), F.create_map(F.lit("alt_name"), F.lit("qqqq")))).otherwise(F.col("tags")))
    plain = {r.object_id: r.verdict for r in audit(objects, members).verdicts.collect()}
    with_alt = {r.object_id: r.verdict for r in audit(extra, members).verdicts.collect()}
    changed = [i for i in plain if plain[i] != with_alt[i] and i % 7 == 0 and plain[i] == "OK"]
    assert not changed


def test_segment_distance(spark):
    row = spark.range(1).select(segment_distance(F.lit(0.0), F.lit(5.0), F.lit(-3.0), F.lit(0.0), F.lit(3.0), F.lit(0.0)).alias("d"), segment_distance(F.lit(0.0), F.lit(5.0), F.lit(3.0), F.lit(1.0), F.lit(3.0), F.lit(1.0)).alias("e")).first()
    assert row.d == 5.0 and row.e == 5.0


def test_votes_half_majority(spark):
    objects, members = stops(spark, [(1, {"name": "Alpha Road"}, 0, 0), (2, {"name": "Gamma Way"}, 0, 0), (3, {"name": "Gamma Way"}, 10, 0), (4, {"name": "Alpha Road"}, 10, 10), (5, {"name": "Alpha Road"}, 10, 20), (6, {"name": "Gamma Way"}, 20, 20)], [(100, "Alpha Road"), (101, "Gamma Way")], [(100, 1), (101, 2), (101, 3), (100, 4), (100, 5), (100, 6)])
    one = lambda m: {r.object_id: r.verdict for r in audit(objects, members, replace(CFG, majority=m)).verdicts.collect()}[6]
    assert one("strict") == "ER" and one("half") == "MV"
    assert verdicts.ORDER[0] == "OK"
