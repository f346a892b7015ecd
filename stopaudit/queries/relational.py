"""Queries of the surrounding operators: joins, windows, sets, arrays, JSON, time."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from stopaudit.functions import geo
from stopaudit.functions.text import expand, token_sort
from stopaudit.operators import report
from stopaudit.operators.graph import connected_components, degrees
from stopaudit.plans.engine import AuditResult
from stopaudit.queries.base import audited, query
from stopaudit.queries.core import CFG, WEB, labels_town, labels_web, town_idents, town_shapes
from stopaudit.queries.town_sql import GRAMS, sql
from stopaudit.sources import carriers
from stopaudit.streaming import incremental

L = carriers.load_table


@query("tags_town", sql("SELECT object_id, tag_key, label AS value FROM tag_rows UNION ALL SELECT k, 'public_transport', ['stop_position', 'platform', 'stop', 'station'][slot + 1] FROM town"))
def tags_town(spark: SparkSession, d: str) -> DataFrame:
    return carriers.town(spark, d)[0].where("level = 0").select("object_id", F.explode("tags").alias("tag_key", "value"))


@query("tag_stats_town", sql("SELECT tag_key, count(*) n FROM (SELECT tag_key FROM tag_rows UNION ALL SELECT 'public_transport' FROM town) GROUP BY 1"))
def tag_stats_town(spark: SparkSession, d: str) -> DataFrame:
    return carriers.town(spark, d)[0].where("level = 0").select(F.explode(F.map_keys(F.map_filter("tags", lambda k, v: v.isNotNull()))).alias("tag_key")).groupBy("tag_key").agg(F.count(F.lit(1)).alias("n"))


@query("filter_nullsafe_town", sql("SELECT k object_id FROM town WHERE area IS NOT DISTINCT FROM NULL AND d IN (4, 11, 12) OR nm LIKE '%a%' AND d BETWEEN 1 AND 3"))
def filter_nullsafe_town(spark: SparkSession, d: str) -> DataFrame:
    p = carriers.town_parts(spark, d)
    return p.where(F.col("area").eqNullSafe(None) & F.col("d").isin(4, 11, 12) | F.col("nm").like("%a%") & F.col("d").between(1, 3)).select(F.col("k").alias("object_id"))


@query("admin_tree", "SELECT s_suppkey id, n_name area, r_name grp FROM supplier JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey")
def admin_tree(spark: SparkSession, d: str) -> DataFrame:
    s, n, r = L(spark, d, "supplier", "s_suppkey", "s_nationkey"), L(spark, d, "nation"), L(spark, d, "region")
    return s.join(F.broadcast(n), s.s_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey).select(F.col("s_suppkey").alias("id"), F.col("n_name").alias("area"), F.col("r_name").alias("grp"))


@query("merge_join_town", sql("SELECT i.object_id, i.label, count(*) n FROM idents i JOIN scored s ON s.ia = i.i GROUP BY 1, 2"))
def merge_join_town(spark: SparkSession, d: str) -> DataFrame:
    a = audited(spark, d)
    i = a.identifiers.select("ident_id", "object_id", "label")
    order = F.struct("object_id", "label")
    both = a.pairs.hint("merge").join(i.select(F.col("ident_id").alias("ia"), order.alias("ea")), "ia").hint("shuffle_hash").join(i.select(F.col("ident_id").alias("ib"), order.alias("eb")), "ib")
    return both.select(F.least("ea", "eb").alias("e")).groupBy("e.object_id", "e.label").agg(F.count(F.lit(1)).alias("n"))


@query("orphans_town", sql("SELECT k object_id FROM town WHERE area IS NULL"))
def orphans_town(spark: SparkSession, d: str) -> DataFrame:
    o, m = carriers.town(spark, d)
    return o.where("level = 0").select("object_id").join(m.where("parent_level = 1").select(F.col("child_id").alias("object_id")), "object_id", "left_anti")


@query("cluster_diff_town", sql("SELECT coalesce(o.c, n.c) c, o.n before, n.n after FROM (SELECT cluster0 c, count(*) n FROM idents GROUP BY 1) o FULL JOIN (SELECT cluster_id c, count(*) n FROM clustered GROUP BY 1) n ON o.c = n.c WHERE o.n IS DISTINCT FROM n.n"))
def cluster_diff_town(spark: SparkSession, d: str) -> DataFrame:
    rows = audited(spark, d).clustered
    size = lambda c, n: rows.groupBy(F.col(c).alias("c")).agg(F.count(F.lit(1)).alias(n))
    return size("cluster0", "before").join(size("cluster_id", "after"), "c", "full_outer").where(~F.col("before").eqNullSafe(F.col("after")))


@query("co_members_town", sql("SELECT a.k object_a, b.k object_b FROM town a JOIN town b ON a.area = b.area AND a.k < b.k"))
def co_members_town(spark: SparkSession, d: str) -> DataFrame:
    m = carriers.town(spark, d)[1].where("parent_level = 1")
    a, b = m.select("parent_id", F.col("child_id").alias("object_a")), m.select("parent_id", F.col("child_id").alias("object_b"))
    return a.join(b, "parent_id").where("object_a < object_b").select("object_a", "object_b")


@query("votes_town", sql("SELECT object_id, count(*) n, count(CASE WHEN gone THEN 1 END) gone, bool_and(NOT gone) ok, min(label) first_label FROM dest GROUP BY 1"))
def votes_town(spark: SparkSession, d: str) -> DataFrame:
    return audited(spark, d).dest.groupBy("object_id").agg(F.count(F.lit(1)).alias("n"), F.count_if("left").alias("gone"), F.bool_and(~F.col("left")).alias("ok"), F.min("label").alias("first_label"))


@query("sim_percentiles_town", sql("SELECT quantile_cont(sim, 0.25) q1, quantile_cont(sim, 0.5) q2, quantile_cont(sim, 0.75) q3 FROM scored"))
def sim_percentiles_town(spark: SparkSession, d: str) -> DataFrame:
    return audited(spark, d).pairs.agg(*[F.percentile("sim", q).alias(f"q{i + 1}") for i, q in enumerate((0.25, 0.5, 0.75))])


@query("distinct_labels_town", sql("SELECT count(DISTINCT label) labels, count(DISTINCT object_id) objects FROM idents"))
def distinct_labels_town(spark: SparkSession, d: str) -> DataFrame:
    return town_idents(spark, d).agg(F.count_distinct("label").alias("labels"), F.count_distinct("object_id").alias("objects"))


@query("approx_labels_town")
def approx_labels_town(spark: SparkSession, d: str) -> DataFrame:
    return town_idents(spark, d).agg(F.approx_count_distinct("label", 0.02).alias("labels"))


CUBE = "SELECT verdict, level, count(*) n, CAST(grouping(verdict) AS INT) gv, CAST(grouping(level) AS INT) gl FROM status GROUP BY "


@query("verdict_cube_town", sql(CUBE + "CUBE (verdict, level)"))
def verdict_cube_town(spark: SparkSession, d: str) -> DataFrame:
    return audited(spark, d).status.cube("verdict", "level").agg(F.count(F.lit(1)).alias("n"), F.grouping("verdict").cast("int").alias("gv"), F.grouping("level").cast("int").alias("gl"))


@query("verdict_gsets_town", sql(CUBE + "GROUPING SETS ((verdict), (level), ())"))
def verdict_gsets_town(spark: SparkSession, d: str) -> DataFrame:
    audited(spark, d).status.createOrReplaceTempView("gsets_status")
    return spark.sql("SELECT verdict, level, count(*) n, int(grouping(verdict)) gv, int(grouping(level)) gl FROM gsets_status GROUP BY GROUPING SETS ((verdict), (level), ())")


@query("level_rollup_admin", "SELECT r_name, n_name, count(*) n FROM customer JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ROLLUP (r_name, n_name)")
def level_rollup_admin(spark: SparkSession, d: str) -> DataFrame:
    c, n, r = L(spark, d, "customer", "c_nationkey"), L(spark, d, "nation"), L(spark, d, "region")
    return c.join(F.broadcast(n), c.c_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"))


@query("sim_histogram_town", sql("SELECT CAST(sim // 50000 AS BIGINT) bin, count(*) n FROM scored GROUP BY 1"))
def sim_histogram_town(spark: SparkSession, d: str) -> DataFrame:
    return audited(spark, d).pairs.groupBy(F.expr("sim div 50000").alias("bin")).agg(F.count(F.lit(1)).alias("n"))


@query("top_labels_town", sql("SELECT label, n FROM (SELECT label, count(*) n, row_number() OVER (ORDER BY count(*) DESC, label) r FROM idents GROUP BY 1) WHERE r <= 10"))
def top_labels_town(spark: SparkSession, d: str) -> DataFrame:
    return town_idents(spark, d).groupBy("label").agg(F.count(F.lit(1)).alias("n")).orderBy(F.col("n").desc(), "label").limit(10)


@query("crowded_tiles_cloud", "WITH p AS (SELECT CAST(floor(round((CAST(embedding[1] AS DOUBLE) + CAST(0.6 AS DOUBLE)) * 10000) / 1000) AS BIGINT) tx, CAST(floor(round((CAST(embedding[2] AS DOUBLE) + CAST(0.6 AS DOUBLE)) * 10000) / 1000) AS BIGINT) ty FROM embeddings) SELECT tx, ty, n FROM (SELECT tx, ty, count(*) n, row_number() OVER (ORDER BY count(*) DESC, tx, ty) r FROM p GROUP BY 1, 2) WHERE r <= 10")
def crowded_tiles_cloud(spark: SparkSession, d: str) -> DataFrame:
    p = carriers.cloud(spark, d).select(geo.tile_of(F.col("x"), 1000.0).alias("tx"), geo.tile_of(F.col("y"), 1000.0).alias("ty"))
    return p.groupBy("tx", "ty").agg(F.count(F.lit(1)).alias("n")).orderBy(F.col("n").desc(), "tx", "ty").limit(10)


@query("top_pairs_town", sql("SELECT oa object_a, label_a, ob object_b, label_b, sim FROM (SELECT *, row_number() OVER (ORDER BY sim DESC, oa, label_a, ob, label_b) r FROM scored) WHERE r BETWEEN 6 AND 25"))
def top_pairs_town(spark: SparkSession, d: str) -> DataFrame:
    from stopaudit.queries.core import named

    a = audited(spark, d)
    rows = named(a.pairs, a.identifiers, "sim").drop("tag_a", "tag_b")
    return rows.orderBy(F.col("sim").desc(), "object_a", "label_a", "object_b", "label_b").offset(5).limit(20)


IN0 = "SELECT oa, label_a, ob, label_b FROM scored s JOIN idents a ON a.i = s.ia JOIN idents b ON b.i = s.ib WHERE a.cluster0 = b.cluster0"
IN1 = "SELECT oa, label_a, ob, label_b FROM scored s JOIN clustered a ON a.i = s.ia JOIN clustered b ON b.i = s.ib WHERE a.cluster_id = b.cluster_id"


def _grouped_pairs(a: AuditResult, column: str) -> DataFrame:
    from stopaudit.queries.core import named

    of = lambda e: a.clustered.select(F.col("ident_id").alias(f"i{e}"), F.col(column).alias(f"c{e}"))
    rows = named(a.pairs.join(of("a"), "ia").join(of("b"), "ib").where("ca = cb").select("ia", "ib", "dist"), a.identifiers)
    return rows.select(F.col("object_a").alias("oa"), "label_a", F.col("object_b").alias("ob"), "label_b")


@query("kept_pairs_town", sql(f"{IN0} INTERSECT {IN1}"))
def kept_pairs_town(spark: SparkSession, d: str) -> DataFrame:
    a = audited(spark, d)
    return _grouped_pairs(a, "cluster0").intersect(_grouped_pairs(a, "cluster_id"))


@query("lost_pairs_town", sql(f"{IN0} EXCEPT {IN1}"))
def lost_pairs_town(spark: SparkSession, d: str) -> DataFrame:
    a = audited(spark, d)
    return _grouped_pairs(a, "cluster0").exceptAll(_grouped_pairs(a, "cluster_id"))


@query("label_union_town", sql("SELECT label FROM labels UNION SELECT nm FROM areas"))
def label_union_town(spark: SparkSession, d: str) -> DataFrame:
    o = carriers.town(spark, d)[0]
    return labels_town(spark, d).select("label").union(o.where("level = 1").select(F.col("tags")["name"].alias("label"))).distinct()


@query("text_norm_web", WEB + "SELECT object_id, tag_key, upper(label) up, length(label) n, regexp_replace(label, '[^A-Za-z0-9]+', '_', 'g') slug FROM labels WHERE regexp_full_match(label, '[\\x20-\\x7e]*')")
def text_norm_web(spark: SparkSession, d: str) -> DataFrame:
    rows = labels_web(spark, d).where(F.col("label").rlike(r"^[\x20-\x7e]*$"))
    return rows.select("object_id", "tag_key", F.upper("label").alias("up"), F.length("label").cast("long").alias("n"), F.regexp_replace("label", "[^A-Za-z0-9]+", "_").alias("slug"))


@query("token_sort_town", sql("SELECT object_id, tag_key, array_to_string(list_sort([w FOR w IN string_split(lower(trim(label)), ' ') IF w <> '']), ' ') sorted FROM labels"))
def token_sort_town(spark: SparkSession, d: str) -> DataFrame:
    return labels_town(spark, d).select("object_id", "tag_key", token_sort(F.col("label")).alias("sorted"))


WORDS = {"track": "platform", "stop": "halt"}


@query("expand_abbrev_town", sql("SELECT object_id, tag_key, array_to_string([CASE lower(w) WHEN 'track' THEN 'platform' WHEN 'stop' THEN 'halt' ELSE w END FOR w IN string_split(label, ' ')], ' ') expanded FROM labels"))
def expand_abbrev_town(spark: SparkSession, d: str) -> DataFrame:
    return labels_town(spark, d).select("object_id", "tag_key", expand(F.col("label"), WORDS).alias("expanded"))


@query("gram_overlap_town", sql(f"SELECT object_id, label, len({GRAMS.format('label')}) n, len(list_intersect({GRAMS.format('label')}, {GRAMS.format(chr(39) + 'Track 1b' + chr(39))})) shared FROM labels"))
def gram_overlap_town(spark: SparkSession, d: str) -> DataFrame:
    from stopaudit.functions.text import trigrams

    return labels_town(spark, d).select("object_id", "label", F.size(trigrams(F.col("label"))).cast("long").alias("n"), F.size(F.array_intersect(trigrams(F.col("label")), trigrams(F.lit("Track 1b")))).cast("long").alias("shared"))


GEOM = """SELECT k i, round((x0 + x1 + x2) / n, 3) cx, round((y0 + y1 + y2) / n, 3) cy, width, round(length, 3) length, round(area, 3) area, inside FROM (
 SELECT k, CAST(3 AS DOUBLE) n, x - 30 x0, x + 200 x1, x - 10 x2, y - 30 y0, y - 10 y1, y + 200 y2, CAST(230 AS DOUBLE) width, sqrt(CAST(230 * 230 + 20 * 20 AS DOUBLE)) + sqrt(CAST(210 * 210 + 210 * 210 AS DOUBLE)) length, CAST(26250 AS DOUBLE) area, true inside FROM town WHERE k % 10 = 0
 UNION ALL SELECT k, 2, x - 20, x + 300, 0, y + 10, y + 40, 0, 320, sqrt(CAST(320 * 320 + 30 * 30 AS DOUBLE)), 0, false FROM town WHERE k % 10 = 5 UNION ALL SELECT k, 1, x, 0, 0, y, 0, 0, 0, 0, 0, false FROM town WHERE k % 10 NOT IN (0, 5))"""


@query("geom_ops_town", sql(GEOM))
def geom_ops_town(spark: SparkSession, d: str) -> DataFrame:
    s = town_shapes(spark, d)
    c, b = geo.centroid(F.col("pts")), geo.bounding_box(F.col("pts"))
    return s.select("i", F.round(c["x"], 3).alias("cx"), F.round(c["y"], 3).alias("cy"), (b["x1"] - b["x0"]).alias("width"), F.round(geo.path_length(F.col("pts")), 3).alias("length"), F.round(geo.ring_area(F.col("pts")), 3).alias("area"), geo.inside_ring(F.col("pts"), c["x"], c["y"]).alias("inside"))


def _profile_sql(source: str, **columns: str) -> str:
    one = "SELECT '{0}' AS \"column\", CAST(count(*) - count(v) AS BIGINT) nulls, count(DISTINCT v) \"distinct\", CAST(coalesce(sum(CASE WHEN v IS NOT NULL AND c > 1 THEN 1 END), 0) AS BIGINT) repeated FROM (SELECT {1} v, count(*) OVER (PARTITION BY {1}) c FROM {2})"
    return " UNION ALL ".join(one.format(name, value, source) for name, value in columns.items())


@query("profile_town", sql(_profile_sql("idents", label="label", area_id="area_id")))
def profile_town(spark: SparkSession, d: str) -> DataFrame:
    return report.profile(town_idents(spark, d), ["label", "area_id"])


@query("profile_web", WEB + _profile_sql("w", name="n", official_name="o", short_name="s", alt_name="a"))
def profile_web(spark: SparkSession, d: str) -> DataFrame:
    """Missing, distinct and repeated labels of pages under each key."""
    rows = carriers.web(spark, d)
    keys = ["name", "official_name", "short_name", "alt_name"]
    return report.profile(rows.select(*[F.col("tags")[k].alias(k) for k in keys]), keys)


@query("expand_abbrev_web", WEB + "SELECT object_id, tag_key, array_to_string([CASE lower(w) WHEN 'the' THEN 'that' WHEN 'page' THEN 'sheet' ELSE w END FOR w IN string_split(label, ' ')], ' ') expanded FROM labels")
def expand_abbrev_web(spark: SparkSession, d: str) -> DataFrame:
    return labels_web(spark, d).select("object_id", "tag_key", expand(F.col("label"), {"the": "that", "page": "sheet"}).alias("expanded"))


@query("rank_forms_town", sql("SELECT label, n, rank() OVER w r, dense_rank() OVER w dr, round(percent_rank() OVER w, 6) pr, ntile(4) OVER (ORDER BY n DESC, label) AS \"quarter\" FROM (SELECT label, count(*) n FROM idents GROUP BY 1) WINDOW w AS (ORDER BY n DESC)"))
def rank_forms_town(spark: SparkSession, d: str) -> DataFrame:
    """Ranks of labels by frequency. A rank over all rows needs one order: the table of distinct labels is that much smaller."""
    w = Window.orderBy(F.col("n").desc())
    rows = town_idents(spark, d).groupBy("label").agg(F.count(F.lit(1)).alias("n"))
    return rows.select("label", "n", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.ntile(4).over(Window.orderBy(F.col("n").desc(), "label")).alias("quarter"))


@query("approx_top_labels_town")
def approx_top_labels_town(spark: SparkSession, d: str) -> DataFrame:
    """Most frequent labels from a sketch of bounded size; ``top_labels_town`` is exact."""
    return town_idents(spark, d).agg(F.expr("approx_top_k(label, 10, 5000)").alias("top")).select(F.explode("top").alias("t")).select("t.item", "t.count")


ALL_LABELS = "SELECT label FROM labels", "SELECT nm FROM areas"


@query("label_intersect_all_town", sql(" INTERSECT ALL ".join(ALL_LABELS)))
def label_intersect_all_town(spark: SparkSession, d: str) -> DataFrame:
    o = carriers.town(spark, d)[0]
    return labels_town(spark, d).select("label").intersectAll(o.where("level = 1").select(F.col("tags")["name"].alias("label")))


@query("label_union_all_town", sql("SELECT label, count(*) n FROM (" + " UNION ALL ".join(ALL_LABELS) + ") GROUP BY 1"))
def label_union_all_town(spark: SparkSession, d: str) -> DataFrame:
    o = carriers.town(spark, d)[0]
    return labels_town(spark, d).select("label").unionByName(o.where("level = 1").select(F.col("tags")["name"].alias("label"))).groupBy("label").agg(F.count(F.lit(1)).alias("n"))


@query("sample_town")
def sample_town(spark: SparkSession, d: str) -> DataFrame:
    """A Bernoulli sample of stops, and one with its own share for each verdict: a sampling operator."""
    v = audited(spark, d).verdicts.select("object_id", "verdict")
    plain = v.sample(0.1, seed=3).withColumn("how", F.lit("bernoulli"))
    return plain.unionByName(v.sampleBy("verdict", {"OK": 0.02, "CR": 0.1, "ER": 0.5, "MV": 0.5, "DL": 0.5, "GR": 0.5}, seed=3).withColumn("how", F.lit("by_verdict")))


@query("degrees_town", sql("SELECT object_id, CAST(count(DISTINCT other) AS BIGINT) degree FROM (SELECT oa object_id, ob other FROM scored WHERE oa <> ob UNION ALL SELECT ob, oa FROM scored WHERE oa <> ob) GROUP BY 1"))
def degrees_town(spark: SparkSession, d: str) -> DataFrame:
    a = audited(spark, d)
    of = lambda e: a.identifiers.select(F.col("ident_id").alias(f"i{e}"), F.col("object_id").alias(e))
    edges = a.pairs.join(of("a"), "ia").join(of("b"), "ib").where("a <> b").select("a", "b")
    return degrees(edges).withColumnRenamed("node", "object_id")


@query("components_town", sql("SELECT k node, min(area * 0 + k) OVER (PARTITION BY area) component FROM town WHERE area IN (SELECT area FROM town GROUP BY area HAVING count(*) > 1)"))
def components_town(spark: SparkSession, d: str) -> DataFrame:
    m = carriers.town(spark, d)[1].where("parent_level = 1").select("parent_id", "child_id")
    w = Window.partitionBy("parent_id").orderBy("child_id")
    chain = m.select(F.col("child_id").alias("a"), F.lag("child_id").over(w).alias("b")).where("b is not null")
    return connected_components(chain)


@query("areas_above_avg_town", sql("SELECT area, n FROM (SELECT area, count(*) n FROM town WHERE area IS NOT NULL GROUP BY 1) WHERE n > (SELECT avg(n) FROM (SELECT count(*) n FROM town WHERE area IS NOT NULL GROUP BY area))"))
def areas_above_avg_town(spark: SparkSession, d: str) -> DataFrame:
    carriers.town_parts(spark, d).createOrReplaceTempView("above_parts")
    return spark.sql("WITH s AS (SELECT area, count(*) n FROM above_parts WHERE area IS NOT NULL GROUP BY area) SELECT area, n FROM s WHERE n > (SELECT avg(n) FROM s)")


@query("tree_recursive_admin", "SELECT n_nationkey id, n_regionkey root FROM nation")
def tree_recursive_admin(spark: SparkSession, d: str) -> DataFrame:
    L(spark, d, "nation").selectExpr("n_nationkey + 100 AS id", "n_regionkey AS parent").createOrReplaceTempView("tree_edges")
    return spark.sql("""WITH RECURSIVE up(id, at) AS (SELECT id, id FROM tree_edges UNION ALL SELECT up.id, e.parent FROM up JOIN tree_edges e ON e.id = up.at)
        SELECT int(id - 100) AS id, at AS root FROM up WHERE at < 100""")


# -- time: the edit stream as a table ------------------------------------------------------------------

EDITS = """WITH e AS (SELECT event_id, ts, user_id, CASE event_type WHEN 'signup' THEN 'create' WHEN 'click' THEN 'retag' WHEN 'purchase' THEN 'regroup' WHEN 'error' THEN 'delete' ELSE 'none' END action,
 (user_id * 100 + CAST(json_extract_string(props, '$.k') AS BIGINT)) % (SELECT count(*) FROM part) object_id, CAST(json_extract_string(props, '$.k') AS BIGINT) k FROM events) """


def edit_table(spark: SparkSession, d: str) -> DataFrame:
    return carriers.edits(L(spark, d, "events"), L(spark, d, "part", "p_partkey").count())


@query("props_edits", EDITS + "SELECT event_id, k, object_id, action FROM e")
def props_edits(spark: SparkSession, d: str) -> DataFrame:
    return edit_table(spark, d).select("event_id", "k", "object_id", "action")


@query("edits_by_day", EDITS + "SELECT CAST(CAST(ts AS DATE) AS VARCHAR) AS \"day\", action, count(*) n FROM e GROUP BY 1, 2")
def edits_by_day(spark: SparkSession, d: str) -> DataFrame:
    return edit_table(spark, d).groupBy(F.to_date("ts").cast("string").alias("day"), "action").agg(F.count(F.lit(1)).alias("n"))


@query("edit_lag", EDITS + "SELECT event_id, lag(action) OVER w prev, lead(action) OVER w next, first_value(action) OVER w first, row_number() OVER w rn FROM e WINDOW w AS (PARTITION BY object_id ORDER BY ts, event_id)")
def edit_lag(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("object_id").orderBy("ts", "event_id")
    return edit_table(spark, d).select("event_id", F.lag("action").over(w).alias("prev"), F.lead("action").over(w).alias("next"), F.first_value("action").over(w).alias("first"), F.row_number().over(w).alias("rn"))


@query("edit_nth", EDITS + "SELECT event_id, last_value(action) OVER w AS \"last\", nth_value(action, 2) OVER w AS second, first_value(event_id) OVER w AS \"first\" FROM e WINDOW w AS (PARTITION BY object_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def edit_nth(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("object_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return edit_table(spark, d).select("event_id", F.last_value("action").over(w).alias("last"), F.nth_value("action", 2).over(w).alias("second"), F.first_value("event_id").over(w).alias("first"))


@query("props_variant", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) k, json_type(props) kind FROM events")
def props_variant(spark: SparkSession, d: str) -> DataFrame:
    """The same read through a variant value."""
    v = F.parse_json("props")
    return L(spark, d, "events", "event_id", "props").select("event_id", F.variant_get(v, "$.k", "bigint").alias("k"), F.when(F.schema_of_variant(v).startswith("OBJECT"), "OBJECT").alias("kind"))


@query("running_edits", EDITS + "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) total, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS 2 PRECEDING) last3 FROM e")
def running_edits(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return edit_table(spark, d).select("event_id", F.count(F.lit(1)).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("total"), F.count(F.lit(1)).over(w.rowsBetween(-2, 0)).alias("last3"))


@query("range_frame_edits", EDITS + "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) n FROM e")
def range_frame_edits(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy(F.expr("unix_micros(cast(ts as timestamp)) div 1000000")).rangeBetween(-86400, 0)
    return edit_table(spark, d).select("event_id", F.count(F.lit(1)).over(w).alias("n"))


@query("latest_object_state", EDITS + "SELECT object_id, arg_max(action, (ts, event_id)) action, count(*) n FROM e WHERE action <> 'none' GROUP BY 1")
def latest_object_state(spark: SparkSession, d: str) -> DataFrame:
    return incremental.latest_state(edit_table(spark, d)).select("object_id", "action", "n")


@query("dedupe_edits", EDITS + "SELECT count(*) n, count(DISTINCT event_id) events FROM e")
def dedupe_edits(spark: SparkSession, d: str) -> DataFrame:
    e = edit_table(spark, d)
    return e.unionByName(e).dropDuplicates(["event_id"]).agg(F.count(F.lit(1)).alias("n"), F.count_distinct("event_id").alias("events"))


@query("edits_tumbling", EDITS + "SELECT date_trunc('hour', ts) start, action, count(*) n FROM e GROUP BY 1, 2")
def edits_tumbling(spark: SparkSession, d: str) -> DataFrame:
    return incremental.edits_tumbling(edit_table(spark, d))


@query("edits_sliding", EDITS + "SELECT s start, count(*) n FROM (SELECT unnest([time_bucket(INTERVAL '15 minutes', ts) - CAST(i AS INT) * INTERVAL '15 minutes' FOR i IN generate_series(0, 3)]) s FROM e) GROUP BY 1")
def edits_sliding(spark: SparkSession, d: str) -> DataFrame:
    return incremental.edits_sliding(edit_table(spark, d))


@query("edit_sessions", EDITS + """, g AS (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL '30 minutes' THEN 1 ELSE 0 END gap FROM e),
 s AS (SELECT *, sum(gap) OVER (PARTITION BY user_id ORDER BY ts, event_id) no FROM g) SELECT user_id, min(ts) start, count(*) n FROM s GROUP BY user_id, no""")  # fmt: skip
def edit_sessions(spark: SparkSession, d: str) -> DataFrame:
    return incremental.edit_sessions(edit_table(spark, d))


@query("edits_enriched", sql("SELECT e.event_id, e.action, count(*) labels FROM edits_ e JOIN idents i ON i.object_id = e.object_id GROUP BY 1, 2", [("edits_", EDITS + "SELECT * FROM e")]))
def edits_enriched(spark: SparkSession, d: str) -> DataFrame:
    return edit_table(spark, d).join(town_idents(spark, d).select("object_id", "label"), "object_id").groupBy("event_id", "action").agg(F.count(F.lit(1)).alias("labels"))


@query("asof_edits", EDITS + ", snap AS (SELECT DISTINCT object_id, TIMESTAMP '2024-01-15 00:00:00' AS snap_at FROM e) SELECT s.object_id, e.action, e.event_id FROM snap s ASOF LEFT JOIN (SELECT object_id, ts, arg_max(action, event_id) action, max(event_id) event_id FROM e GROUP BY 1, 2) e ON s.object_id = e.object_id AND s.snap_at >= e.ts")
def asof_edits(spark: SparkSession, d: str) -> DataFrame:
    e = edit_table(spark, d)
    snaps = e.select("object_id").distinct().select("object_id", F.to_timestamp(F.lit("2024-01-15 00:00:00")).alias("at"))
    return incremental.asof(snaps, e, "object_id", "at", "ts", ["action", "event_id"]).drop("at")


@query("edit_overlap", EDITS + "SELECT a.event_id AS \"first\", b.event_id AS \"second\" FROM e a JOIN e b ON a.user_id = b.user_id AND a.event_id < b.event_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 600000000")
def edit_overlap(spark: SparkSession, d: str) -> DataFrame:
    return incremental.interval_pairs(edit_table(spark, d), 600)


@query("create_then_retag", EDITS + "SELECT a.event_id created, b.event_id retagged FROM e a JOIN e b ON a.object_id = b.object_id AND a.action = 'create' AND b.action = 'retag' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL '48 hours'")
def create_then_retag(spark: SparkSession, d: str) -> DataFrame:
    return incremental.create_then_retag(edit_table(spark, d), "48 hours")


@query("dirty_tiles_edits", sql("SELECT DISTINCT CAST(floor(t.x / 1000) AS BIGINT) + dx tx, CAST(floor(t.y / 1000) AS BIGINT) + dy ty FROM (SELECT DISTINCT object_id FROM edits_ WHERE action <> 'none') e JOIN town t ON t.k = e.object_id, (VALUES (-1), (0), (1)) a(dx), (VALUES (-1), (0), (1)) b(dy)", [("edits_", EDITS + "SELECT * FROM e")]))
def dirty_tiles_edits(spark: SparkSession, d: str) -> DataFrame:
    return incremental.dirty_tiles(edit_table(spark, d), carriers.town(spark, d)[0], CFG.radius)


@query("sql_surface_town", sql("SELECT verdict, count(*) n FROM verdicts GROUP BY 1"))
def sql_surface_town(spark: SparkSession, d: str) -> DataFrame:
    audited(spark, d).verdicts.createOrReplaceTempView("stop_verdicts")
    return spark.sql("SELECT verdict, count(*) n FROM stop_verdicts GROUP BY verdict")
