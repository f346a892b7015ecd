"""Learned scorers on blocks that were held out, and the audit with the forest."""

import pytest
from pyspark.sql import functions as F

from stopaudit.operators import features, ingest, learn, pairs, report
from stopaudit.plans.engine import audit
from stopaudit.queries import learned
from stopaudit.sources import carriers


@pytest.fixture(scope="module")
def folder(sf):
    return sf.replace("0.001", "0.01")


def test_no_area_is_on_both_sides(spark, folder):
    rows = learned.labelled(spark, folder).where("side <> 'mixed'").select("side", F.explode(F.array("ra", "rb")).alias("area")).where("area is not null").distinct()
    assert rows.groupBy("area").count().where("count > 1").isEmpty()
    assert {r.side for r in rows.select("side").distinct().collect()} == {"train", "test"}


def test_training_sample_is_bounded(spark, folder):
    rows = learned.labelled(spark, folder)
    count = lambda df: {r.label: r["count"] for r in df.groupBy("label").count().collect()}
    some = count(learn.sample_pairs(rows, neg_ratio=2.0))
    assert 0.8 * 2 * some[1.0] < some[0.0] < 1.2 * 2 * some[1.0] and some[1.0] == count(rows)[1.0]
    assert sum(count(learn.sample_pairs(rows, most=500)).values()) < 700


@pytest.mark.parametrize(("learner", "least"), [("forest", 0.95), ("gbt", 0.95), ("logit", 0.94), ("svm", 0.94)])
def test_held_out_blocks(spark, folder, learner, least):
    rows = learned.held_out(spark, folder, learner).cache()
    found = report.auc(rows, "sim", "y").first()
    assert found.auc >= least and 0 < found.positives < found.n
    assert report.pr_auc(rows, "sim", "y").first().pr_auc >= 0.7


def test_forest_audit_finds_planted_defects(spark, folder):
    found = {(r.planted, r.verdict): r.n for r in report.confusion(learned._folded(learned.forest_audit(spark, folder)), carriers.town_truth(spark, folder)).collect()}
    share = lambda v: found.get((v, v), 0) / sum(n for (p, _), n in found.items() if p == v)
    assert share("DL") > 0.9 and share("OK") > 0.7 and share("CR") > 0.7 and share("ER") > 0.6, found


def test_saved_model_gives_the_same_scores(spark, sf, tmp_path):
    objects, members = carriers.town(spark, sf)
    model = learn.train_on_map(objects, members, grams=64)
    learn.save(model, str(tmp_path / "forest"))
    key = lambda a: {(r.ia, r.ib): r.sim for r in a.pairs.collect()}
    assert key(audit(objects, members, scorer=learn.learned_scorer(model, 64))) == key(audit(objects, members, scorer=learn.load_scorer(str(tmp_path / "forest"), 64)))


def test_grid_cells_on_the_globe(spark):
    """Cells are metres: stations some kilometres apart fall into different cells, also across the date line."""
    from stopaudit.config import AuditConfig

    cfg = AuditConfig(crs="lonlat")
    rows = [(i, 0, "node", "t", {"public_transport": "stop", "name": "A"}, (180 + i * 0.02 + 180) % 360 - 180, 50.0) for i in range(-10, 10)]
    rows += [(i + 100, *r[1:5], r[5], 50.001) for i, *r in [(x[0], *x) for x in rows]]
    objects = spark.createDataFrame([(r[0], 0, "node", "t", {"public_transport": "stop", "name": "A"}, float(r[-2]), float(r[-1])) for r in rows], "object_id long, level int, kind string, extract string, tags map<string,string>, x double, y double")
    members = spark.createDataFrame([], "parent_id long, child_id long, parent_level int, child_level int")
    idents = ingest.build_identifiers(objects, members)
    found = features.pair_features(pairs.identifier_pairs(idents, 1000.0, crs="lonlat"), idents, cfg)
    assert found.select("g0x").distinct().count() > 4 and found.count() >= 20
    assert found.where("abs(g0x) < 100").isEmpty()  # no midpoint on the other side of the world


def test_object_baseline_is_held_out(spark, folder):
    rows = learned.object_forest_town(spark, folder).collect()
    total = sum(r.n for r in rows)
    assert 0 < total < 2000 and sum(r.n for r in rows if r.label == r.prediction) / total > 0.6
