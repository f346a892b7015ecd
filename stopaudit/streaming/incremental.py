"""The edit stream: windows, sessions, latest state, dirty tiles, and the audit of what changed.

Every function on edits takes a batch or a streaming DataFrame; streaming callers add a watermark first.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from stopaudit.config import UNIT, AuditConfig
from stopaudit.functions.geo import tile_of
from stopaudit.operators.pairs import AROUND


def stream_edits(spark: SparkSession, folder: str, schema, files_per_trigger: int = 1) -> DataFrame:
    """Files of a folder as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def with_lateness(edits: DataFrame, delay: str = "2 hours") -> DataFrame:
    """Bound the state: edits later than the delay are dropped."""
    return edits.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def edits_tumbling(edits: DataFrame, width: str = "1 hour") -> DataFrame:
    """Edits per window and action."""
    return edits.groupBy(F.window("ts", width).alias("w"), "action").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "action", "n")


def edits_sliding(edits: DataFrame, width: str = "1 hour", slide: str = "15 minutes") -> DataFrame:
    """Edits per sliding window."""
    return edits.groupBy(F.window("ts", width, slide).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")


def edit_sessions(edits: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """Sessions of each mapper."""
    return edits.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def dedupe_stream(edits: DataFrame) -> DataFrame:
    """Drop repeats of an edit inside the watermark."""
    return edits.dropDuplicatesWithinWatermark(["event_id"])


def latest_state(edits: DataFrame) -> DataFrame:
    """Last edit of every object that has one."""
    real = edits.where("action <> 'none'")
    order = F.struct("ts", "event_id")
    return real.groupBy("object_id").agg(F.max_by("action", order).alias("action"), F.max("ts").alias("ts"), F.count(F.lit(1)).alias("n"))


def asof(left: DataFrame, right: DataFrame, key: str, at: str, ts: str, columns: list[str]) -> DataFrame:
    """For each left row the last right row of its key that is not later: one shuffle, no join."""
    last = F.struct(*[F.col(c) for c in columns])
    a = left.select(key, F.col(at).alias("_t"), F.lit(1).alias("_side"), F.lit(None).cast(right.select(last.alias("v")).schema["v"].dataType).alias("_v"), F.lit(None).cast("long").alias("_e"))
    b = right.select(key, F.col(ts).alias("_t"), F.lit(0).alias("_side"), last.alias("_v"), F.col("event_id").cast("long").alias("_e"))
    w = Window.partitionBy(key).orderBy("_t", "_side", "_e").rowsBetween(Window.unboundedPreceding, 0)
    rows = a.unionByName(b).withColumn("_last", F.last("_v", ignorenulls=True).over(w)).where("_side = 1")
    return rows.select(key, F.col("_t").alias(at), *[F.col("_last")[c].alias(c) for c in columns])


def interval_pairs(edits: DataFrame, seconds: int) -> DataFrame:
    """Pairs of edits of one mapper within an interval: joined on time buckets, not on all of a mapper's edits."""
    micros = F.expr("unix_micros(cast(ts as timestamp))")
    rows = edits.select("user_id", "event_id", micros.alias("t"), F.floor(micros / (seconds * 1_000_000)).cast("long").alias("b"))
    near = rows.select("user_id", F.col("event_id").alias("other"), F.col("t").alias("u"), F.explode(F.array(F.col("b") - 1, F.col("b"), F.col("b") + 1)).alias("b"))
    met = rows.join(near, ["user_id", "b"]).where(f"event_id < other and abs(t - u) <= {seconds * 1_000_000}")
    return met.select(F.col("event_id").alias("first"), F.col("other").alias("second"))


def create_then_retag(edits: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stops renamed soon after they were made; with watermarks on both sides this is a stream-stream join."""
    made = edits.where("action = 'create'").select(F.col("object_id").alias("o1"), F.col("ts").alias("t1"), F.col("event_id").alias("created"))
    named = edits.where("action = 'retag'").select(F.col("object_id").alias("o2"), F.col("ts").alias("t2"), F.col("event_id").alias("retagged"))
    return made.join(named, F.expr(f"o1 = o2 AND t2 >= t1 AND t2 <= t1 + interval {within}")).select("created", "retagged")


def dirty_tiles(edits: DataFrame, objects: DataFrame, radius: float) -> DataFrame:
    """Tiles of changed objects and one ring around them."""
    return ring_of(objects.where("level = 0").join(edits.where("action <> 'none'").select("object_id").distinct(), "object_id"), radius)


def ring_of(stops: DataFrame, radius: float) -> DataFrame:
    """Tiles (tx, ty) of places (x, y) in the plane, and one ring around them."""
    at = stops.select(tile_of(F.col("x"), radius).alias("x0"), tile_of(F.col("y"), radius).alias("y0")).distinct()
    ring = F.explode(F.array(*[F.struct((F.col("x0") + dx).alias("tx"), (F.col("y0") + dy).alias("ty")) for dx, dy in AROUND]))
    return at.select(ring.alias("t")).select("t.tx", "t.ty").distinct()


def apply_edits(objects: DataFrame, members: DataFrame, edits: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The map after a batch of edits (object_id, action, target, ts, event_id).

    A retag gives a stop the name of its target area, a regroup moves it there, a delete takes it out, a create brings it
    back. Every attribute follows its own edits, so edits may come in any number of batches, in order. Stops that
    are gone stay in the table with ``dead`` set; ``living`` leaves them out. Targets that are no areas do nothing.
    """
    if "dead" not in objects.columns:
        objects = objects.withColumn("dead", F.lit(False))
    order = F.struct("ts", "event_id")
    last = lambda *kinds: F.max_by(F.struct("action", "target"), F.when(F.col("action").isin(*kinds), order))
    per = edits.where("action <> 'none'").groupBy("object_id").agg(last("retag").alias("named"), last("regroup").alias("moved"), last("create", "delete").alias("lives"))
    areas = objects.where("level = 1").select(F.col("object_id").alias("target"), F.col("tags")["name"].alias("area_name"))
    named = per.select("object_id", F.col("named.target").alias("target")).join(areas.where("area_name is not null"), "target").select("object_id", "area_name")
    lives = per.where("lives is not null").select("object_id", (F.col("lives.action") == "delete").alias("gone"))
    rows = objects.join(named, "object_id", "left").join(lives, "object_id", "left")
    stop = F.col("level") == 0
    tags = F.when(stop & F.col("area_name").isNotNull(), F.map_concat(F.map_filter("tags", lambda k, _: k != "name"), F.create_map(F.lit("name"), F.col("area_name")))).otherwise(F.col("tags"))
    after = rows.withColumns({"tags": tags, "dead": F.when(stop, F.coalesce("gone", "dead")).otherwise(F.lit(False))}).select(*objects.columns)
    moved = per.select(F.col("object_id").alias("child_id"), F.col("moved.target").alias("target")).join(areas.select("target"), "target").join(objects.where("level = 0").select(F.col("object_id").alias("child_id")), "child_id")
    kept = members.join(moved.select("child_id", F.lit(1).alias("parent_level")), ["child_id", "parent_level"], "left_anti").select(*members.columns)
    return after, kept.unionByName(moved.select(F.col("target").alias("parent_id"), "child_id", F.lit(1).alias("parent_level"), F.lit(0).alias("child_level")))


def living(objects: DataFrame, members: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The map without the stops that are gone."""
    gone = objects.where("dead").select(F.col("object_id").alias("child_id"))
    return objects.where("not dead").drop("dead"), members.join(gone, "child_id", "left_anti").select(*members.columns)


class IncrementalAudit:
    """An audit that follows the edits of a map, batch by batch.

    What one part of the map says never depends on another part, if the parts are the connected sets of stops that
    share an area or hold a pair of identifiers at a threshold: removal looks at companions of a cluster, and no mean
    reaches the merge threshold without such a pair. The state keeps these links and parts. A batch compares changed
    stops with the stops in the tiles around them, joins the links that are new, and audits only the parts that
    changed stops were in or are in now. Everything else is copied as it is; pairs of the whole map are
    compared once, at the start.

    Every batch writes a version of its own, from that of the batch before it. A batch that is repeated after a failure
    overwrites its own version with the same content. Places are planar (``crs='plane'``).
    """

    TABLES = ("objects", "members", "links", "parts", "verdicts")

    def __init__(self, spark: SparkSession, folder: str, cfg: AuditConfig | None = None):
        self.spark, self.folder, self.cfg = spark, folder.rstrip("/"), cfg or AuditConfig()
        if self.cfg.crs != "plane":
            raise ValueError("the incremental audit works in the plane")
        self.touched: dict[int, int] = {}

    def read(self, version: int, table: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.folder}/{table}/version={version}")

    def _write(self, version: int, **tables: DataFrame) -> None:
        for name in self.TABLES:
            tables[name].write.mode("overwrite").parquet(f"{self.folder}/{name}/version={version}")

    def verdicts(self, version: int) -> DataFrame:
        """Verdicts after a batch."""
        return self.read(version, "verdicts")

    def start(self, objects: DataFrame, members: DataFrame) -> None:
        """Version -1: the map before the first batch (numbered 0), audited as a whole."""
        from stopaudit.operators import ingest
        from stopaudit.plans.engine import audit

        objects = ingest.classify_levels(objects).withColumn("dead", F.lit(False))
        found = audit(*living(objects, members), self.cfg)
        links = self._links(found.pairs, found.identifiers)
        parts = self._parts(links, members, found.objects.where("level = 0").select("object_id"))
        self._write(-1, objects=objects, members=members, links=links, parts=parts, verdicts=found.verdicts)

    def _links(self, scored: DataFrame, idents: DataFrame) -> DataFrame:
        """Pairs of stops (a, b) with a pair of identifiers at the lower threshold."""
        least = int(min(self.cfg.threshold, self.cfg.merge_threshold) * UNIT)
        of = lambda e, o: idents.select(F.col("ident_id").alias(e), F.col("object_id").alias(o))
        rows = scored.where(F.col("sim") >= least).select("ia", "ib").join(of("ia", "oa"), "ia").join(of("ib", "ob"), "ib").where("oa <> ob")
        return rows.select(F.least("oa", "ob").alias("a"), F.greatest("oa", "ob").alias("b")).distinct()

    def _parts(self, links: DataFrame, members: DataFrame, stops: DataFrame) -> DataFrame:
        """Part of every stop: linked stops and stops of one area are together."""
        from stopaudit.operators.graph import connected_components
        from stopaudit.operators.ingest import area_of
        from stopaudit.operators.recluster import MOST_EDGES

        first = area_of(members).join(stops, "object_id")
        w = Window.partitionBy("area_id")
        shared = first.select(F.col("object_id").alias("a"), F.min("object_id").over(w).alias("b")).where("a <> b")
        found = connected_components(links.unionByName(shared), MOST_EDGES).withColumnRenamed("node", "object_id")
        return stops.join(found, "object_id", "left").select("object_id", F.coalesce("component", "object_id").alias("part"))

    def step(self, edits: DataFrame, batch_id: int) -> DataFrame:
        """Apply a batch to the version before it; fits ``foreachBatch``. Returns the verdicts that were worked out anew."""
        from stopaudit.operators import features, ingest
        from stopaudit.operators.graph import cut
        from stopaudit.operators.pairs import identifier_pairs
        from stopaudit.plans.engine import audit

        cfg, before = self.cfg, {t: self.read(batch_id - 1, t) for t in self.TABLES}
        edits = cut(edits)
        objects, members = (cut(t) for t in apply_edits(before["objects"], before["members"], edits))
        now, kept = living(objects, members)
        changed = cut(edits.where("action <> 'none'").select("object_id").distinct().join(objects.where("level = 0").select("object_id"), "object_id", "left_semi"))
        # new links: changed stops against the stops around them
        stops = now.where("level = 0")
        tiles = ring_of(stops.join(changed, "object_id", "left_semi"), cfg.radius)
        around = stops.withColumns({"tx": tile_of(F.col("x"), cfg.radius), "ty": tile_of(F.col("y"), cfg.radius)}).join(tiles, ["tx", "ty"], "left_semi").drop("tx", "ty")
        idents = cut(ingest.build_identifiers(now.where("level > 0").unionByName(around), kept))
        near = identifier_pairs(idents, cfg.radius, cfg.tiling)
        mine = idents.join(changed, "object_id", "left_semi").select("ident_id")
        near = cut(near.join(mine.select(F.col("ident_id").alias("ia")), "ia", "left_semi").unionByName(near.join(mine.select(F.col("ident_id").alias("ia")), "ia", "left_anti").join(mine.select(F.col("ident_id").alias("ib")), "ib", "left_semi").select(*near.columns)))
        fresh = cut(self._links(features.score_rule(near, idents, cfg), idents))
        gone = lambda c: changed.select(F.col("object_id").alias(c))
        links = cut(before["links"].join(gone("a"), "a", "left_anti").join(gone("b"), "b", "left_anti").select("a", "b").unionByName(fresh).distinct())
        # touched: parts of changed stops, of what they now match, and of the members of their areas
        mates = ingest.area_of(kept).join(ingest.area_of(kept).join(changed, "object_id", "left_semi").select("area_id").distinct(), "area_id", "left_semi").select("object_id")
        seeds = changed.union(fresh.select("a")).union(fresh.select("b")).union(mates).distinct()
        touched = before["parts"].join(before["parts"].join(seeds, "object_id", "left_semi").select("part").distinct(), "part", "left_semi").select("object_id")
        dirty = cut(touched.union(seeds).distinct())
        some = now.where("level > 0").unionByName(stops.join(dirty, "object_id", "left_semi"))
        new = cut(audit(some, kept, cfg).verdicts)
        inside = links.join(dirty.select(F.col("object_id").alias("a")), "a", "left_semi")
        parts = self._parts(inside, kept, some.where("level = 0").select("object_id"))
        rest = lambda t: before[t].join(dirty, "object_id", "left_anti").select(*before[t].columns)
        self.touched[batch_id] = dirty.count()
        self._write(batch_id, objects=objects, members=members, links=links, parts=rest("parts").unionByName(parts), verdicts=rest("verdicts").unionByName(new.select(*before["verdicts"].columns)))
        return new

    def follow(self, edits: DataFrame, checkpoint: str):
        """Audit a stream of edits; one version per micro-batch."""
        return edits.writeStream.foreachBatch(lambda df, batch: self.step(df, batch) and None).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def replay(spark: SparkSession, folder: str, objects: DataFrame, members: DataFrame, edits: DataFrame, days: int, every: int = 1, cfg: AuditConfig | None = None) -> IncrementalAudit:
    """Refresh over the first ``days`` days of edits, a batch for ``every`` so many days: versions 0, 1 and so on."""
    run = IncrementalAudit(spark, folder, cfg)
    run.start(objects, members)
    first = edits.agg(F.min(F.to_date("ts"))).first()[0]
    for batch, day in enumerate(range(0, days, every)):
        since = F.datediff(F.to_date("ts"), F.lit(first))
        run.step(edits.where((since >= day) & (since < min(day + every, days))), batch)
    return run


def stateful_latest(edits: DataFrame) -> DataFrame:
    """Latest state of every object as a stream: one small row of state per object, updated as edits come.

    Late edits count, but do not replace a newer state. The batch form is ``latest_state``. Works with every state
    store; ``processed_latest`` is the form for the RocksDB store.
    """

    def update(key, frames, state):
        action, ts, event, n = state.get if state.exists else (None, None, -1, 0)
        for frame in frames:
            for row in frame.itertuples(index=False):
                n += 1
                if ts is None or (row.micros, row.event_id) > (ts, event):
                    action, ts, event = row.action, row.micros, row.event_id
        state.update((action, ts, event, n))
        yield pd.DataFrame([(key[0], action, n)], columns=["object_id", "action", "n"])

    rows = edits.where("action <> 'none'").select("object_id", "action", "event_id", F.expr("unix_micros(cast(ts as timestamp))").alias("micros"))
    return rows.groupBy("object_id").applyInPandasWithState(update, "object_id long, action string, n long", "action string, ts long, event long, n long", "update", GroupStateTimeout.NoTimeout)


def processed_latest(edits: DataFrame) -> DataFrame:
    """``stateful_latest`` as a stateful processor, whose state lives in the RocksDB store (``spark.sql.streaming.stateStore.providerClass``)."""
    from pyspark.sql.streaming import StatefulProcessor

    class Latest(StatefulProcessor):
        def init(self, handle) -> None:
            self.state = handle.getValueState("latest", "action string, ts long, event long, n long")

        def handleInputRows(self, key, rows, timerValues):
            action, ts, event, n = self.state.get() if self.state.exists() else (None, None, -1, 0)
            for frame in rows:
                n += len(frame)
                top = frame.sort_values(["micros", "event_id"]).iloc[-1]
                if ts is None or (int(top.micros), int(top.event_id)) > (ts, event):
                    action, ts, event = str(top.action), int(top.micros), int(top.event_id)
            self.state.update((action, ts, event, n))
            yield pd.DataFrame([(key[0], action, n)], columns=["object_id", "action", "n"])

        def close(self) -> None:
            pass

    rows = edits.where("action <> 'none'").select("object_id", "action", "event_id", F.expr("unix_micros(cast(ts as timestamp))").alias("micros"))
    return rows.groupBy("object_id").transformWithStateInPandas(Latest(), "object_id long, action string, n long", "Update", "None")
