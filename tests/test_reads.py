"""Queries read their tables themselves, whatever ran before them in the session."""

import pytest
from py4j.protocol import Py4JJavaError

from stopaudit.queries import registry

NAMES = [
    "alt_rule_town", "changeset_town", "cluster_agreement_town", "cluster_diff_town", "cluster_edges_town", "clusters_component_town",
    "degrees_town", "er_causes_town", "lost_pairs_town", "merge_join_town", "mg_town",
]


def rows_read(spark, group, run):
    """Rows that the tasks of a piece of work read from given tables."""
    sc = spark.sparkContext
    sc.setJobGroup(group, group)
    try:
        run()
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    store, total = sc._jsc.sc().statusStore(), 0
    for stage in {s for j in sc.statusTracker().getJobIdsForGroup(group) for s in sc.statusTracker().getJobInfo(j).stageIds}:
        try:
            total += store.lastStageAttempt(stage).inputRecords()
        except Py4JJavaError:  # a stage that was skipped
            pass
    return total


@pytest.fixture(scope="module")
def another_ran(spark, sf):
    registry.queries()["clusters_town"](spark, sf).count()


@pytest.mark.parametrize("name", NAMES)
def test_query_reads_its_table(spark, sf, another_ran, name):
    assert rows_read(spark, name, lambda: registry.queries()[name](spark, sf).count()) >= 200
