"""The sweep over settings judges several at a time and finds what each setting finds alone."""

import threading
import time
from dataclasses import replace

from stopaudit.operators import report
from stopaudit.plans import engine
from stopaudit.queries import measures
from stopaudit.sources import carriers


def test_sweep_judges_side_by_side_as_alone(spark, sf, monkeypatch):
    monkeypatch.setattr(measures, "RADII", (500, 1000))
    monkeypatch.setattr(measures, "SHARES", (500,))
    at_once, most, judge = set(), [], engine.judge

    def watched(*args):
        at_once.add(threading.get_ident())
        time.sleep(1)
        most.append(len(at_once))
        try:
            return judge(*args)
        finally:
            at_once.discard(threading.get_ident())

    monkeypatch.setattr(engine, "judge", watched)
    got = {(r.radius, r.threshold, r.verdict): r.f1 for r in measures.sweep_f1_town(spark, sf).collect()}
    assert max(most) == 2
    want = {}
    for radius in (500, 1000):
        alone = engine.audit_carrier(spark, sf, "town", replace(measures.CFG, radius=float(radius), threshold=0.5, merge_threshold=0.5))
        for r in report.precision_recall(alone.verdicts.select("object_id", "verdict"), carriers.town_truth(spark, sf)).collect():
            want[radius, 500, r.verdict] = r.f1
    assert got == want
