"""One best pair per round to the end, against plain average linkage over global rounds."""

import random
from dataclasses import replace

import pandas as pd
import pytest

from stopaudit.config import AuditConfig
from stopaudit.operators import recluster


def plain(edges, size, bound):
    """Each round the best pair of all merges; sums of similarities are taken anew from the single clusters."""
    groups = {c: {c} for c in size}
    while True:
        rows = []
        for a in groups:
            for b in groups:
                t = sum(edges.get((min(x, y), max(x, y)), 0) for x in groups[a] for y in groups[b])
                if a < b and t:
                    n = sum(size[x] for x in groups[a]) * sum(size[y] for y in groups[b])
                    rows.append((-int(t * 1000.0 / n + 0.5), a, b))
        if not rows or -min(rows)[0] < bound:
            return groups
        _, a, b = min(rows)
        na, nb = (sum(size[x] for x in groups[k]) for k in (a, b))
        old, new = (b, a) if na >= nb else (a, b)
        groups[new] |= groups.pop(old)


def test_best_pairs_to_the_end():
    rng, longest = random.Random(2), 0
    for _ in range(60):
        size = {f"O{i:02d}": rng.randint(1, 3) for i in range(14)}
        names = sorted(size)
        edges = {(a, b): rng.randint(0, size[a] * size[b] * 10**6) for a in names for b in names if a < b and rng.random() < 0.5}
        part = pd.DataFrame([(a, b, t, size[a], size[b], None, None) for (a, b), t in edges.items()], columns=["ca", "cb", "total", "na", "nb", "area_a", "area_b"])
        got = recluster.merge_best_pairs(part, 500 * 10**6)
        want = plain(edges, size, 500 * 10**6)
        assert all({c for c, k in zip(got.cluster1, got.cluster_id, strict=True) if k == name} == {c for c in members if c in set(got.cluster1)} for name, members in want.items() if name in set(got.cluster1))
        longest = max(longest, got["round"].max())
    assert longest > 3


def test_rounds_that_run_out_raise(spark):
    rows = [(i, f"O{i}", i * 4 + 1, f"O{i}", i * 4 + 1, None, False, False) for i in range(8)]
    idents = spark.createDataFrame(rows, "ident_id long, cluster0 string, k0 long, cluster1 string, k1 long, area_id long, is_alt boolean, removed boolean")
    pairs = spark.createDataFrame([(i, i + 1, 900_000 + i) for i in (0, 2, 4, 6)], "ia long, ib long, sim long")
    cfg = AuditConfig(merge_policy="one", max_rounds=3)
    with pytest.raises(RuntimeError):
        recluster.merge_clusters(pairs, idents, cfg)
    to_end = {r.cluster1: r.cluster_id for r in recluster.merge_clusters(pairs, idents, replace(cfg, max_rounds=None)).collect()}
    names = {r.cluster1: r.cluster_id for r in recluster.merge_one_by_one(pairs, idents, cfg).collect()}
    assert len(set(names.values())) == 4 and names == to_end
