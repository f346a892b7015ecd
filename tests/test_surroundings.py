"""Sources, sinks, table functions, streaming and the incremental audit."""

import uuid

import pytest
from pyspark.sql import functions as F

from stopaudit.functions import udfs
from stopaudit.operators import report, serve
from stopaudit.plans.engine import audit, register
from stopaudit.sources import carriers, readers
from stopaudit.streaming import incremental
from tests import plain


def test_changes_with_bad_rows(spark, tmp_path):
    (tmp_path / "c.json").write_text('{"object_id": 1, "action": "retag"}\n{broken\n')
    good, bad = readers.read_changes(spark, str(tmp_path / "c.json"), "json", "object_id long, action string")
    assert good.count() == 1 and bad.count() == 1


def test_verdict_store_prunes(spark, sf, tmp_path):
    found = register(spark, sf)
    rows = found.status.where("level = 0").join(found.objects.select("object_id", "extract", "x", "y"), "object_id")
    serve.write_verdicts(rows, str(tmp_path / "v"))
    back = spark.read.parquet(str(tmp_path / "v"))
    assert back.count() == 200
    plan = serve.viewport(back.where("extract = 'town'"), (0.0, 0.0, 6000.0, 3000.0))._jdf.queryExecution().toString()
    assert "PartitionFilters: [isnotnull(extract" in plan and "tile_z8" in plan.split("PartitionFilters")[1].split("PushedFilters")[0] and "GreaterThanOrEqual(tile_x" in plan
    table = f"verdict_buckets_{uuid.uuid4().hex}"
    serve.write_bucketed(rows, table, 4)
    both = spark.table(table).join(spark.table(table).select("object_id", F.col("verdict").alias("again")).hint("merge"), "object_id")
    assert both.count() == 200 and "Exchange" not in both._jdf.queryExecution().executedPlan().toString()  # buckets meet without a shuffle
    spark.sql(f"DROP TABLE {table}")
    assert spark.sql("SELECT count(*) FROM stop_verdicts").first()[0] == 200


def test_functions_in_sql(spark):
    udfs.register(spark)
    row = spark.sql("SELECT jaro_winkler('MARTHA', 'MARHTA') j, dice_sim('abc', 'abc') d, (SELECT count(*) FROM explode_tiles(5.0, 5.0, 2.0)) t, (SELECT max(token) FROM platform_tokens('Track 12b')) k").first()
    assert abs(row.j - 0.961111) < 1e-5 and row.d == 1.0 and row.t == 9 and row.k == "Track"
    best = spark.createDataFrame([(1, 0.2), (3, 0.9), (2, 0.5), (2, 0.5)], "i long, s double").groupBy().agg(udfs.medoid("i", "s").alias("m")).first().m
    assert best == 2  # its sum is the largest
    groups = spark.createDataFrame([(i // 3, (i * 7) % 4) for i in range(40)], "a long, b long")
    assert round(groups.groupBy().agg(udfs.adjusted_rand("a", "b").alias("r")).first().r, 6) == report.agreement(groups, "a", "b").first().adjusted_rand


def test_streamed_windows_equal_batch(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    batch = carriers.edits(events, 200)
    events.orderBy("ts").repartitionByRange(3, "ts").write.parquet(str(tmp_path / "in"))
    stream = incremental.with_lateness(carriers.edits(incremental.stream_edits(spark, str(tmp_path / "in"), events.schema, 10), 200), "60 days")
    run = incremental.edits_tumbling(stream).writeStream.format("memory").queryName("tumbling").outputMode("complete").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "cp")).start()
    run.awaitTermination(120)
    got = {(r.start, r.action, r.n) for r in spark.table("tumbling").collect()}
    assert got == {(r.start, r.action, r.n) for r in incremental.edits_tumbling(batch).collect()}


def test_stream_drops_repeats(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    events.unionByName(events).coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = incremental.dedupe_stream(incremental.with_lateness(carriers.edits(incremental.stream_edits(spark, str(tmp_path / "in"), events.schema), 200), "60 days"))
    run = stream.writeStream.format("memory").queryName("deduped").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "cp")).start()
    run.awaitTermination(120)
    assert spark.table("deduped").count() == events.count()


def test_replay_equals_full_audits(spark, sf, tmp_path):
    """Thirty days of edits in batches of ten days: after the first and the last the verdicts are those of a full audit of the edited map."""
    objects, members = carriers.town(spark, sf)
    edits = carriers.edits(spark.read.parquet(f"{sf}/events.parquet"), 200).cache()
    run = incremental.replay(spark, str(tmp_path / "state"), objects, members, edits, 30, every=10)
    first = edits.agg(F.min(F.to_date("ts"))).first()[0]
    rows = [tuple(r) for r in edits.orderBy("ts", "event_id").select("event_id", "ts", "user_id", "action", "object_id", "k", "target").collect()]
    for version, day in ((0, 9), (2, 29)):
        so_far = edits.where(F.datediff(F.to_date("ts"), F.lit(first)) <= day)
        full = incremental.living(*incremental.apply_edits(objects, members, so_far))
        want = audit(*full).verdicts
        assert plain.rows_of(run.verdicts(version)) == plain.rows_of(want)
        state = edited_by_hand(objects, members, [r for r in rows if (r[1].date() - first).days <= day])
        assert {(r.object_id, r.tags["name"]) for r in full[0].where("level = 0").collect()} == state[0]
        assert {(r.parent_id, r.child_id) for r in full[1].where("parent_level = 1").collect()} == state[1]


def edited_by_hand(objects, members, edits):
    """Names of living stops and their areas after edits taken one by one."""
    names = {r.object_id: r.tags.get("name") for r in objects.collect()}
    stops = {r.object_id for r in objects.where("level = 0").collect()}
    area = {}
    for r in members.where("parent_level = 1").collect():
        area[r.child_id] = r.parent_id
    dead = set()
    for _, _, _, action, stop, _, target in edits:
        if stop not in stops:
            continue
        if action == "retag" and names.get(target):
            names[stop] = names[target]
        elif action == "regroup" and target in names:
            area[stop] = target
        elif action == "delete":
            dead.add(stop)
        elif action == "create":
            dead.discard(stop)
    return {(o, names[o]) for o in stops - dead}, {(a, o) for o, a in area.items() if o not in dead}


def test_small_batch_touches_a_small_part(spark, sf, tmp_path):
    objects, members = carriers.town(spark, sf.replace("0.001", "0.01"))
    run = incremental.IncrementalAudit(spark, str(tmp_path / "state"))
    run.start(objects, members)
    edits = carriers.edits(spark.read.parquet(f"{sf}/events.parquet"), 2000).where("event_id < 12")
    run.step(edits, 0)
    assert 0 < run.touched[0] < 400
    want = audit(*incremental.living(*incremental.apply_edits(objects, members, edits))).verdicts
    assert plain.rows_of(run.verdicts(0)) == plain.rows_of(want)


def test_streamed_audit_and_repeated_batch(spark, sf, tmp_path):
    """Edits as a stream through foreachBatch; a batch that is run again leaves the same version."""
    objects, members = carriers.town(spark, sf)
    events = spark.read.parquet(f"{sf}/events.parquet").orderBy("ts").limit(60)
    events.coalesce(1).where("event_id % 2 = 0").write.parquet(str(tmp_path / "in"))
    run = incremental.IncrementalAudit(spark, str(tmp_path / "state"))
    run.start(objects, members)
    stream = carriers.edits(incremental.stream_edits(spark, str(tmp_path / "in"), events.schema), 200)
    run.follow(stream, str(tmp_path / "cp")).awaitTermination(300)
    first = plain.rows_of(run.verdicts(0))
    events.coalesce(1).where("event_id % 2 = 1").write.mode("append").parquet(str(tmp_path / "in"))
    run.follow(stream, str(tmp_path / "cp")).awaitTermination(300)  # goes on behind what was done
    second = carriers.edits(events.where("event_id % 2 = 1"), 200)
    after = plain.rows_of(run.verdicts(1))
    run.step(second, 1)
    assert plain.rows_of(run.verdicts(1)) == after and plain.rows_of(run.verdicts(0)) == first
    want = audit(*incremental.living(*incremental.apply_edits(*incremental.apply_edits(objects, members, carriers.edits(events.where("event_id % 2 = 0"), 200)), second))).verdicts
    assert after == plain.rows_of(want)


def test_late_edits_are_counted(spark, sf, tmp_path):
    """What comes later than the watermark allows is left out, and the progress report says how many rows."""
    events = spark.read.parquet(f"{sf}/events.parquet")
    new, old = events.where("ts >= '2024-01-20'"), events.where("ts < '2024-01-10'")
    late = 0
    for n, part in enumerate((new, old)):  # the second run goes on with the watermark of the first
        part.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        stream = incremental.with_lateness(carriers.edits(incremental.stream_edits(spark, str(tmp_path / "in"), events.schema), 200), "2 hours")
        run = incremental.edits_tumbling(stream).writeStream.format("parquet").option("path", str(tmp_path / "out")).outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
        run.awaitTermination(120)
        late += sum(s["numRowsDroppedByWatermark"] for p in run.recentProgress for s in p["stateOperators"])
    closed = {(r.start, r.action) for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    assert late > 0 and closed and min(s for s, _ in closed).day >= 20


def test_stream_join_and_restart(spark, sf, tmp_path):
    """Creations joined with later renamings, both watermarked; the second half comes after a restart from the checkpoint."""
    events = spark.read.parquet(f"{sf}/events.parquet")
    halves = events.where("ts < '2024-01-15'"), events.where("ts >= '2024-01-15'")
    for n, half in enumerate(halves):
        half.orderBy("ts").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        stream = incremental.with_lateness(carriers.edits(incremental.stream_edits(spark, str(tmp_path / "in"), events.schema, 10), 200), "1 hour")
        run = incremental.create_then_retag(stream, "48 hours").writeStream.format("parquet").option("path", str(tmp_path / "out")).outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
        run.awaitTermination(180)
    got = {(r.created, r.retagged) for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    want = {(r.created, r.retagged) for r in incremental.create_then_retag(carriers.edits(events, 200), "48 hours").collect()}
    assert got == want and want


def test_entry_imports_without_training_part(tmp_path):
    import os
    import shutil
    import subprocess
    import sys

    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    shutil.copy(f"{root}/__spark_entry__.py", tmp_path)
    shutil.copytree(f"{root}/stopaudit", tmp_path / "stopaudit", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    code = "import __spark_entry__ as e; q = e.queries(); assert 'pipeline' not in q and len(q) > 50 and set(e.oracle_sql()) <= set(q)"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, timeout=120)


def test_tile_source(spark, sf, tmp_path):
    from stopaudit.sources.tiles import VerdictTiles

    found = register(spark, sf)
    serve.write_verdicts(found.status.where("level = 0").join(found.objects.select("object_id", "extract", "x", "y"), "object_id"), str(tmp_path / "v"))
    spark.dataSource.register(VerdictTiles)
    read = spark.read.format("verdict_tiles").option("path", str(tmp_path / "v"))
    assert read.load().count() == 200
    one = read.option("tiles", "0_0").load()
    assert 0 < one.count() < 200 and {r.tile_z8 for r in one.collect()} == {"0_0"}


@pytest.mark.parametrize("form", [incremental.stateful_latest, incremental.processed_latest])
def test_stateful_stream_equals_batch(spark, sf, tmp_path, form):
    events = spark.read.parquet(f"{sf}/events.parquet")
    events.repartition(2, "event_id").write.parquet(str(tmp_path / "in"))
    store = "spark.sql.streaming.stateStore.providerClass"
    if form is incremental.processed_latest:
        spark.conf.set(store, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        stream = form(carriers.edits(incremental.stream_edits(spark, str(tmp_path / "in"), events.schema), 200))
        seen = {}
        run = stream.writeStream.outputMode("update").foreachBatch(lambda df, _: seen.update({r.object_id: (r.action, r.n) for r in df.collect()})).trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "cp")).start()
        run.awaitTermination(120)
    finally:
        spark.conf.unset(store)
    assert seen == {r.object_id: (r.action, r.n) for r in incremental.latest_state(carriers.edits(events, 200)).collect()}


def test_refreshes_per_day():
    assert report.max_refreshes(4 * 3600) == 6 and report.max_refreshes(0) == 0
