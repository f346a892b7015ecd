"""Tables of pairs are kept once, in compressed columns, and go when nothing reads them any more."""

import glob
import os
from dataclasses import replace

from stopaudit.operators.graph import shared_folder
from stopaudit.plans import engine


def test_pairs_are_kept_once_in_columns(spark, sf):
    folder = shared_folder(spark).removeprefix("file:")
    tables = lambda: {n: set(glob.glob(f"{folder}/{n}-*")) for n in ("near", "scored", "sums")}
    before = tables()
    found = engine.on_demand(spark, sf, "admin", replace(engine.AuditConfig(), radius=30.0))
    status = {(r.level, r.verdict): r["count"] for r in found.status.groupBy("level", "verdict").count().collect()}
    new = {n: tables()[n] - before[n] for n in before}
    assert not new["near"] and not new["sums"] and len(new["scored"]) == 1
    assert sum(os.path.getsize(f) for f in glob.glob(f"{new['scored'].pop()}/*.parquet")) > 0
    assert sum(n for (level, _), n in status.items() if level == 0) == 160
