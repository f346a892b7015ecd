"""The repair without a table of pairs: the same clusters as from kept pairs, and nothing of the pairs on disk."""

import glob
import random
from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from stopaudit.config import AuditConfig
from stopaudit.functions.text import dice, edit_similarity, trigrams
from stopaudit.operators import crowds, recluster
from stopaudit.operators.graph import shared_folder
from stopaudit.plans import engine
from stopaudit.queries.registry import queries

CFG = AuditConfig()
FACTS = ("ident_id", "removed", "k1", "cluster1", "cluster_id", "round", "absorbed", "dest_area")


def test_status_admin_writes_no_pairs(spark, sf, monkeypatch):
    folder, written = shared_folder(spark).removeprefix("file:"), set()
    look = lambda: {f for n in ("near", "scored", "sums") for f in glob.glob(f"{folder}/{n}-*")}
    before, store = look(), engine.store
    monkeypatch.setattr(engine, "store", lambda df, name: (store(df, name), written.update(look()))[0])
    rows = queries()["status_admin"](spark, sf).collect()
    assert sum(r.n for r in rows if r.level == 0) == 160
    assert not (written | look()) - before


@pytest.mark.parametrize(("carrier", "setting"), [("admin", {"radius": 30.0}), ("admin", {"radius": 70.0, "threshold": 0.7}), ("town", {"alt_scope": "none"})])
def test_equals_the_repair_of_kept_pairs(spark, sf, carrier, setting):
    cfg = replace(CFG, **setting)
    kept, passing = engine.on_demand(spark, sf, carrier, cfg), engine.on_demand(spark, sf, carrier, replace(cfg, keep_pairs=False))
    rows = lambda clustered: {tuple(r) for r in clustered.select(*FACTS).collect()}
    want = rows(kept.clustered)
    assert rows(passing.clustered) == want and passing.rounds == kept.rounds and "pairs" not in passing.__dict__
    # sets too large for a task, next to small ones
    assert rows(crowds.recluster_crowd(kept.identifiers, cfg, most_edges=15)) == want


def test_classes_of_equal_stops(spark):
    """Many stops of one name at one place, in two areas and in none, also across tiles and where coordinates are missing."""
    draw = random.Random(7)
    rows = []
    for i in range(150):
        area = draw.choice([None, 1, 2])
        label, x = draw.choice(["Main Street", "Main Str", "Oak", "Oak Lane"]), draw.choice([0.0, 20.0, 45.0, -10.0, None, float("nan")])
        k0 = area * 4 if area else i * 4 + 1
        rows.append((i, i, label, x, draw.choice([0.0, 31.0]), draw.random() < 0.2, area, f"R{area}" if area else f"O{i}", k0, draw.choice(["a", "b"])))
    idents = spark.createDataFrame(rows, "ident_id long, object_id long, label string, x double, y double, is_alt boolean, area_id long, cluster0 string, k0 long, extract string").withColumn("label_id", F.xxhash64("label"))
    cfg = replace(CFG, radius=30.0)
    scored = engine.features.score_rule(engine.pairs.identifier_pairs(idents, cfg.radius), idents, cfg)
    want = {tuple(r) for r in recluster.recluster(idents, scored, cfg).select(*FACTS).collect()}
    assert {tuple(r) for r in crowds.recluster_crowd(idents, cfg).select(*FACTS).collect()} == want


def test_kernels_equal_the_columns(spark):
    draw = random.Random(3)
    texts = ["a", "Ab", "  x", "Straße 5", "日本橋駅", "日本 駅", "😀 stop 😀", "z" * 64, "z" * 65, "y" + "z" * 70] + ["".join(draw.choice("aAbB c1") for _ in range(draw.randint(1, 90))) + "e" for _ in range(30)]
    one = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "i int, t string")
    folded = {r.i: r.f for r in one.select("i", F.concat(F.lit("  "), F.lower(F.trim("t")), F.lit("  ")).alias("f")).collect()}
    pairs = one.alias("p").crossJoin(one.alias("q")).select(F.col("p.i").alias("a"), F.col("q.i").alias("b"), F.col("p.t").alias("s"), F.col("q.t").alias("t"))
    value = (dice(trigrams(F.col("s")), trigrams(F.col("t"))) + edit_similarity(F.col("s"), F.col("t"))) / 2.0
    want = {(r.a, r.b): r.v for r in pairs.select("a", "b", value.alias("v")).collect()}
    a, b = (x.ravel() for x in np.indices((len(texts), len(texts))))
    got = crowds.Labels(texts, [folded[i] for i in range(len(texts))]).similarity(np.arange(len(texts)), a, b)
    assert {(int(p), int(q)): float(v) for p, q, v in zip(a, b, got, strict=True)} == want


@pytest.mark.parametrize("seed", range(6))
def test_merges_of_arrays_equal_those_of_dicts(seed):
    draw = random.Random(seed)
    n, high = draw.choice([5, 30, 80]), draw.choice([1, 1000, 10**9])
    names = sorted(f"{draw.choice('RIO')}{i}" for i in range(n))
    size, area = {c: draw.randint(1, 3) for c in names}, {c: i if c[0] == "R" else None for i, c in enumerate(names)}
    edges = [(draw.randrange(n), draw.randrange(n), draw.choice([600_000, 900_000, 1_000_000]) * (high if draw.random() < 0.05 else 1)) for _ in range(4 * n)]
    edges = [e for e in edges if e[0] != e[1]]
    total: dict = {}
    for a, b, t in edges:
        key = names[min(a, b)], names[max(a, b)]
        total[key] = total.get(key, 0) + t
    got = crowds.merge_arrays(names, np.array([size[c] for c in names]), [area[c] for c in names], [np.array(c) for c in zip(*edges, strict=True)], 600_000_000)
    assert sorted(got, key=str) == sorted(recluster.merge_in_memory(dict(size), dict(area), total, 600_000_000), key=str)
