"""Merges in rounds: chains, large sets, and the whole audit against lists in plain Python."""

from dataclasses import replace

import pytest

from stopaudit.config import AuditConfig
from stopaudit.operators import ingest, pairs, recluster, verdicts
from stopaudit.operators.graph import connected_components
from stopaudit.plans.engine import audit, audit_carrier, judge
from stopaudit.sources import carriers
from tests import plain

CFG = AuditConfig()


def test_falling_chain_equals_the_walk(spark):
    rows = [(f"c{i:04d}", f"c{i + 1:04d}", 900_000_000 - i * 1000) for i in range(500)]
    edges = spark.createDataFrame(rows, "ca string, cb string, mean long")
    want = {(a, b) for _, a, b in recluster.walk_round([(m, a, b) for a, b, m in rows])}
    assert {(r.ca, r.cb) for r in recluster.locally_dominant(edges).collect()} == want
    # no set is small enough for a task: the steps go on by themselves
    short = edges.where("ca < 'c0024'")
    assert {(r.ca, r.cb) for r in recluster.locally_dominant(short, most_edges=0).collect()} == {(a, b) for a, b in want if a < "c0024"}


def test_chain_of_clusters(spark):
    """A street of clusters whose similarity falls along it."""
    n = 130
    idents = spark.createDataFrame([(i, i, f"n{i}", f"O{i}", i * 4 + 1, False, None, False, f"O{i}", i * 4 + 1) for i in range(n)], "ident_id long, object_id long, label string, cluster0 string, k0 long, is_alt boolean, area_id long, removed boolean, cluster1 string, k1 long")
    scored = spark.createDataFrame([(i, i + 1, 990_000 - i * 100) for i in range(n - 1)], "ia long, ib long, sim long")
    names = [{r.cluster1: r.cluster_id for r in recluster.merge_clusters(scored, idents, replace(CFG, merge_policy=p)).collect()} for p in ("component", "rounds")]
    assert names[0] == names[1] and len(set(names[0].values())) < n
    with pytest.raises(RuntimeError):
        recluster.merge_clusters(scored, idents, replace(CFG, merge_policy="rounds", max_rounds=0))


def test_strategies_agree(spark, sf):
    found = audit_carrier(spark, sf)
    keys = lambda r: {(x.ident_id, x.cluster_id, x.round) for x in r.collect()}
    for policy in ("rounds", "driver"):
        other = audit_carrier(spark, sf, cfg=replace(CFG, merge_policy=policy))
        assert keys(other.clustered) == keys(found.clustered) and other.rounds == found.rounds
    # sets that are too large for a task go through rounds, next to small ones
    parted = recluster.split_outliers(found.identifiers, found.pairs, CFG)
    names = {(r.cluster1, r.cluster_id, r.round) for r in recluster.merge_clusters(found.pairs, parted, CFG, most_clusters=6).collect()}
    assert names == {(r.cluster1, r.cluster_id, r.round) for r in recluster.merge_clusters(found.pairs, parted, CFG).collect()}


SETTINGS = [{}, {"threshold": 0.8}, {"radius": 2000.0}, {"majority": "half"}, {"alt_scope": "none"}]


@pytest.mark.parametrize("setting", SETTINGS, ids=str)
def test_whole_audit_against_lists(spark, sf, setting):
    cfg = replace(CFG, **setting, **({"merge_threshold": setting["threshold"]} if "threshold" in setting else {}))
    objects, members = carriers.town(spark, sf)
    found = audit(objects, members, cfg)
    want = plain.of(objects, members, radius=cfg.radius, threshold=cfg.threshold, merge=cfg.merge_threshold, strict=cfg.majority == "strict", exempt=cfg.alt_scope == "both", split=cfg.split)
    assert {(r.object_id, r.label): r.cluster_id for r in found.clustered.collect()} == {(i[0], i[1]): c for i, c in zip(want.idents, want.name, strict=True)}
    assert plain.rows_of(found.verdicts) == want.final
    assert {r.from_area: r.to_area for r in found.area_moves.collect()} == want.moves


def test_sweep_equals_single_audits(spark, sf):
    from stopaudit.queries.measures import RADII, SHARES, kernels_town, rescored

    objects, members = carriers.town(spark, sf)
    idents, kernels = kernels_town(spark, sf)
    assert len(RADII) * len(SHARES) == 20
    for radius, t in ((500, 700), (2000, 500)):
        cfg = replace(CFG, radius=float(radius), threshold=t / 1000, merge_threshold=t / 1000)
        found = judge(objects, members, idents, rescored(kernels, float(radius)), cfg)
        assert plain.rows_of(found.verdicts) == plain.rows_of(audit(objects, members, cfg).verdicts)


def test_closure_of_shared_areas(spark, sf):
    from stopaudit.queries.core import with_second_areas

    objects, members = carriers.town(spark, sf)[0], with_second_areas(spark, sf)
    areas = {}
    for m in members.where("parent_level = 1").collect():
        areas.setdefault(m.child_id, set()).add(m.parent_id)
    sets = [set(a) for a in areas.values()]
    joined = True
    while joined:
        joined = False
        for i, a in enumerate(sets):
            for b in sets[:i]:
                if a & b and a != b:
                    a |= b
                    b |= a
                    joined = True
    want = {c: min(s) for c, s in zip(areas, sets, strict=True)}
    assert {r.object_id: r.area_id for r in ingest.close_areas(members).collect()} == want
    idents = audit(objects, members, replace(CFG, multi_parent="closure")).identifiers
    assert {(r.object_id, r.area_id) for r in idents.where("area_id is not null").collect()} == set(want.items())


def test_faults_of_areas(spark):
    """One member's copy of an area's label is enough; alternative names and members that move are none."""
    dest = spark.createDataFrame(
        [(1, True, "name", "A", 100, True, False), (2, True, "name", "A", 100, False, False), (3, True, "name", "A", 100, False, False), (4, True, "alt_name", "B", 101, True, True), (5, True, "name", "C", 102, True, False), (6, False, "name", "D", 6, True, False), (7, False, "name", "E", 7, True, False)],
        "object_id long, inherited boolean, tag_key string, label string, owner_id long, left boolean, is_alt boolean",
    )
    judged = spark.createDataFrame([(1, "OK"), (2, "OK"), (3, "OK"), (4, "OK"), (5, "MV"), (6, "ER"), (7, "OK")], "object_id long, verdict string")
    assert [r.object_id for r in verdicts.area_errors(dest, judged).collect()] == [100]
    assert {r.object_id for r in verdicts.faulty_identifiers(dest, judged).collect()} == {1, 6}


def test_unmatched_lists(spark, sf):
    found = audit_carrier(spark, sf)
    rows = {}
    for r in found.unmatched(CFG).collect():
        rows.setdefault((r.object_id, r.tag_key, r.label), set()).add((r.other_object, r.other_label))
    counts = {(r.object_id, r.tag_key, r.label): r.unmatched for r in found.evidence(CFG).collect()}
    assert rows and {k: len(v) for k, v in rows.items()} == {k: n for k, n in counts.items() if n}


def test_pairs_carry_their_ends(spark, sf):
    idents = ingest.build_identifiers(*carriers.town(spark, sf))
    facts = {r.ident_id: r for r in idents.collect()}
    for r in pairs.identifier_pairs(idents, 1000.0).collect():
        a, b = facts[r.ia], facts[r.ib]
        assert r.ia < r.ib and (r.la, r.lb, r.ka, r.kb, r.alt_a, r.alt_b) == (a.label_id, b.label_id, a.k0, b.k0, a.is_alt, b.is_alt)


def test_components_in_one_task_and_in_rounds(spark):
    import random

    rng = random.Random(1)
    for n, m in ((1, 0), (30, 12), (300, 260), (400, 500)):
        edges = [(rng.randrange(n), rng.randrange(n)) for _ in range(m)] + [(i, i + 1) for i in range(1000, 1060 if m else 1000)]
        df = spark.createDataFrame(edges, "a long, b long")
        found = [{(r.node, r.component) for r in connected_components(df, k).collect()} for k in (0, 10_000)]
        assert found[0] == found[1] and len({c for x, c in found[0] if x >= 1000}) == (1 if m else 0)
