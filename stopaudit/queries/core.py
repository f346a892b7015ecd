"""Queries of the audit's own methods on the town carrier and the other carriers."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stopaudit.config import AuditConfig
from stopaudit.functions.geo import grid_positions
from stopaudit.functions.text import fold_ascii, platform_hint, trigrams
from stopaudit.operators import features, ingest, pairs, recluster, verdicts
from stopaudit.operators.graph import cut
from stopaudit.queries.base import audited, query
from stopaudit.queries.town_sql import GRAMS, sql
from stopaudit.sources import carriers

CFG = AuditConfig()


def town_idents(spark: SparkSession, d: str) -> DataFrame:
    return ingest.build_identifiers(*carriers.town(spark, d))


def town_pairs(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Identifiers and their pairs, both cut, as the audit does: what follows reads them several times."""
    idents = cut(town_idents(spark, d))
    return idents, cut(pairs.identifier_pairs(idents, CFG.radius))


def named(p: DataFrame, idents: DataFrame, *columns: str) -> DataFrame:
    """Pairs with portable ends, the smaller (object, label) first."""
    of = lambda e: idents.select(F.col("ident_id").alias(f"i{e}"), F.struct("object_id", "label", "tag_key").alias(f"e{e}"))
    rows = p.join(of("a"), "ia").join(of("b"), "ib").withColumns({"lo": F.least("ea", "eb"), "hi": F.greatest("ea", "eb")})
    ends = [F.col(f"{e}.{c}").alias(f"{n}_{s}") for e, s in (("lo", "a"), ("hi", "b")) for c, n in (("object_id", "object"), ("tag_key", "tag"), ("label", "label"))]
    return rows.select(*ends, *[F.round("dist", 3).alias("dist") if c == "dist" else F.col(c) for c in columns])


@query("levels_town", sql("SELECT level, count(*) n FROM (SELECT 0 level FROM town UNION ALL SELECT 1 FROM areas UNION ALL SELECT DISTINCT 2 + 0 * g FROM grouped WHERE false UNION ALL SELECT 2 FROM (SELECT DISTINCT g FROM grouped)) GROUP BY level"))
def levels_town(spark: SparkSession, d: str) -> DataFrame:
    return ingest.classify_levels(carriers.town(spark, d)[0]).groupBy("level").agg(F.count(F.lit(1)).alias("n"))


@query("labels_town", sql("SELECT object_id, tag_key, label FROM labels"))
def labels_town(spark: SparkSession, d: str) -> DataFrame:
    return ingest.extract_labels(carriers.town(spark, d)[0].where("level = 0")).select("object_id", "tag_key", "label")


WEB = """WITH w AS (SELECT page_id object_id, nullif(trim(regexp_extract(html, '<title>([^<]*)</title>', 1)), '') n, nullif(trim(regexp_extract(html, '<h1>([^<]*)</h1>', 1)), '') o,
 nullif(trim(regexp_extract(url, '://[^?#]*/([^/?#]+)', 1)), '') s, nullif(trim(regexp_extract(html, '<nav><ul><li><a [^>]*>([^<]*)</a>', 1)), '') a FROM pages),
 l AS (SELECT object_id, 'name' tag_key, n label, 0 r FROM w UNION ALL SELECT object_id, 'official_name', o, 4 FROM w UNION ALL SELECT object_id, 'short_name', s, 7 FROM w UNION ALL SELECT object_id, 'alt_name', a, 10 FROM w),
 labels AS (SELECT object_id, tag_key, label FROM (SELECT *, row_number() OVER (PARTITION BY object_id, label ORDER BY r) k FROM l WHERE label IS NOT NULL) WHERE k = 1) """


@query("labels_web", WEB + "SELECT * FROM labels")
def labels_web(spark: SparkSession, d: str) -> DataFrame:
    return ingest.extract_labels(carriers.web(spark, d)).select("object_id", "tag_key", "label")


@query("inherited_town", sql("SELECT object_id, tag_key, label, area_id FROM idents WHERE inherited"))
def inherited_town(spark: SparkSession, d: str) -> DataFrame:
    objects, members = carriers.town(spark, d)
    own = ingest.extract_labels(objects.where("level = 0"))
    return ingest.inherit_area_labels(own, ingest.area_of(members), ingest.extract_labels(objects.where("level = 1")))


@query("identifiers_town", sql("SELECT object_id, tag_key, label, inherited, area_id, cluster0 FROM idents"))
def identifiers_town(spark: SparkSession, d: str) -> DataFrame:
    return town_idents(spark, d).select("object_id", "tag_key", "label", "inherited", "area_id", "cluster0")


ADMIN = """WITH leaf AS (SELECT s_suppkey id, s_suppkey k, s_name nm, s_nationkey nk FROM supplier UNION ALL SELECT c_custkey + 10000000000, c_custkey, c_name, c_nationkey FROM customer) """


@query("identifiers_admin", ADMIN + """SELECT id object_id, 'name' tag_key, nm label, false inherited, nk + 1000000000 area_id, 'R' || (nk + 1000000000) cluster0 FROM leaf
 UNION ALL SELECT id, 'name', n_name, true, nk + 1000000000, 'R' || (nk + 1000000000) FROM leaf JOIN nation ON n_nationkey = nk WHERE n_name <> nm""")  # fmt: skip
def identifiers_admin(spark: SparkSession, d: str) -> DataFrame:
    return ingest.build_identifiers(*carriers.admin(spark, d)).select("object_id", "tag_key", "label", "inherited", "area_id", "cluster0")


def with_second_areas(spark: SparkSession, d: str) -> DataFrame:
    """Memberships of the town in which every fiftieth stop is in a second area."""
    members = carriers.town(spark, d)[1]
    extra = members.where("parent_level = 1 and child_id % 50 = 0").select((F.col("parent_id") + 2).alias("parent_id"), "child_id", "parent_level", "child_level")
    return members.unionByName(extra)


SECOND = [
    ("second", "SELECT k o, area + 1000000000 p FROM town WHERE area IS NOT NULL UNION ALL SELECT k, area + 1000000002 FROM town WHERE area IS NOT NULL AND k % 50 = 0"),
    ("second_walk", "SELECT a.p x, b.p y FROM second a JOIN second b ON a.o = b.o UNION SELECT w.x, b.p FROM second_walk w JOIN second a ON a.p = w.y JOIN second b ON b.o = a.o"),
]


@query("multi_parent_town", sql("SELECT o object_id, min(y) area_id FROM second JOIN second_walk ON x = p GROUP BY o", SECOND))
def multi_parent_town(spark: SparkSession, d: str) -> DataFrame:
    return ingest.close_areas(with_second_areas(spark, d))


PAIRS = "oa object_a, tag_a, label_a, ob object_b, tag_b, label_b"


def _pairs(method: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        idents = town_idents(spark, d)
        return named(pairs.pairs_within(idents, CFG.radius, method), idents, "dist")

    return run


for _name, _method in (("pairs_town", "tile"), ("pairs_half_town", "half"), ("pairs_cross_town", "cross")):
    query(_name, sql(f"SELECT {PAIRS}, round(dist, 3) dist FROM pairs"))(_pairs(_method))


@query("pairs_cloud", """WITH p AS (SELECT vec_id i, round((CAST(embedding[1] AS DOUBLE) + CAST(0.6 AS DOUBLE)) * 10000) x, round((CAST(embedding[2] AS DOUBLE) + CAST(0.6 AS DOUBLE)) * 10000) y FROM embeddings)
 SELECT a.i ia, b.i ib, round(sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)), 3) dist FROM p a JOIN p b ON a.i < b.i WHERE sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)) <= 1000""")  # fmt: skip
def pairs_cloud(spark: SparkSession, d: str) -> DataFrame:
    return pairs.pairs_within(carriers.cloud(spark, d), 1000.0, "half", key="object_id").select("ia", "ib", F.round("dist", 3).alias("dist"))


METRO = """WITH o AS (SELECT l_orderkey * 10 + l_linenumber i, CAST((l_orderkey % 400) * 700 + (l_linenumber % 2) * 60 AS DOUBLE) x, CAST((l_orderkey // 400) * 700 + (l_linenumber // 2) * 40 AS DOUBLE) y
 FROM (SELECT DISTINCT l_orderkey, l_linenumber FROM lineitem)), t AS (SELECT *, CAST(floor(x / 1000) AS BIGINT) tx, CAST(floor(y / 1000) AS BIGINT) ty FROM o),
 n AS (SELECT i, x, y, tx + dx tx, ty + dy ty FROM t, (VALUES (-1), (0), (1)) a(dx), (VALUES (-1), (0), (1)) b(dy)) """


@query("pairs_metro", METRO + "SELECT count(*) n, CAST(sum(floor(dist)) AS BIGINT) total FROM (SELECT sqrt((n.x - t.x) * (n.x - t.x) + (n.y - t.y) * (n.y - t.y)) dist FROM n JOIN t ON n.tx = t.tx AND n.ty = t.ty AND n.i < t.i) WHERE dist <= 1000")
def pairs_metro(spark: SparkSession, d: str) -> DataFrame:
    stops = carriers.metro(spark, d)[0].where("level = 0")
    return pairs.pairs_within(stops, 1000.0, "half", key="object_id").agg(F.count(F.lit(1)).alias("n"), F.sum(F.floor("dist")).alias("total"))


def town_shapes(spark: SparkSession, d: str) -> DataFrame:
    """Shapes of the town's stops (i, kind, pts)."""
    return carriers.town_shapes(spark, d).select(F.col("object_id").alias("i"), "geom.kind", "geom.pts")


@query("pairs_shapes_town", sql("SELECT ka ia, kb ib, round(dist, 3) dist FROM shape_dist WHERE dist <= 400"))
def pairs_shapes_town(spark: SparkSession, d: str) -> DataFrame:
    return pairs.pairs_shapes(town_shapes(spark, d), 400.0).select("ia", "ib", F.round("dist", 3).alias("dist"))


@query("pairs_many_vertices_town", sql("SELECT ka ia, kb ib, round(dist, 3) dist FROM shape_dist WHERE dist <= 400"))
def pairs_many_vertices_town(spark: SparkSession, d: str) -> DataFrame:
    """The same distances by the batch kernel for shapes of many vertices."""
    from stopaudit.functions.udfs import many_vertex_distance

    shapes = town_shapes(spark, d)
    of = lambda e: shapes.select(F.col("i").alias(f"i{e}"), F.col("kind").alias(f"k{e}"), F.col("pts").alias(f"p{e}"))
    met = pairs.pairs_shapes(shapes, 400.0).select("ia", "ib").join(of("a"), "ia").join(of("b"), "ib")
    return met.select("ia", "ib", F.round(many_vertex_distance("ka", "pa", "kb", "pb"), 3).alias("dist"))


def globe(spark: SparkSession, d: str) -> DataFrame:
    """The town laid across the date line, far north."""
    p = carriers.town_parts(spark, d)
    lon = F.col("x") / 100000.0 + 179.9
    return p.select(F.col("k").alias("i"), (lon - F.when(lon >= 180, 360).otherwise(0)).alias("x"), (F.col("y") / 100000.0 + 60.0).alias("y"))


@query("pairs_lonlat_town", sql("""SELECT ia, ib, round(dist, 3) dist FROM (SELECT a.i ia, b.i ib, 2 * CAST(6371008.8 AS DOUBLE) * asin(sqrt(least(h, 1.0))) dist FROM (
 SELECT a.i, b.i, pow(sin(radians(b.lat - a.lat) / 2), 2) + cos(radians(a.lat)) * cos(radians(b.lat)) * pow(sin(radians(b.lon - a.lon) / 2), 2) h FROM globe a JOIN globe b ON a.i < b.i) z(ai, bi, h), (SELECT 1) q
 , LATERAL (SELECT z.ai i) a, LATERAL (SELECT z.bi i) b) WHERE dist <= 1000""", [("globe", "SELECT k i, (x / CAST(100000 AS DOUBLE) + CAST(179.9 AS DOUBLE)) - CASE WHEN x / CAST(100000 AS DOUBLE) + CAST(179.9 AS DOUBLE) >= 180 THEN 360 ELSE 0 END lon, y / CAST(100000 AS DOUBLE) + CAST(60 AS DOUBLE) lat FROM town")]))  # fmt: skip
def pairs_lonlat_town(spark: SparkSession, d: str) -> DataFrame:
    return pairs.pairs_lonlat(globe(spark, d), 1000.0, "i").select("ia", "ib", F.round("dist", 3).alias("dist"))


@query("label_pairs_town", sql("SELECT la label_a, lb label_b, shared, grams_a, grams_b, edit, round(dice, 6) dice, round(edit_sim, 6) edit_sim FROM label_pairs"))
def label_pairs_town(spark: SparkSession, d: str) -> DataFrame:
    idents, near = town_pairs(spark, d)
    table = features.label_pair_table(features.labelled_pairs(near, idents), idents)
    return table.select("label_a", "label_b", F.col("shared").cast("long").alias("shared"), F.col("grams_a").cast("long").alias("grams_a"), F.col("grams_b").cast("long").alias("grams_b"), F.col("edit").cast("long").alias("edit"), F.round("dice", 6).alias("dice"), F.round("edit_sim", 6).alias("edit_sim"))


GRIDS = ", ".join(f"CAST(floor(x / CAST({s} AS DOUBLE) + CAST({o} AS DOUBLE)) AS BIGINT) g{i}x, CAST(floor(y / CAST({s} AS DOUBLE) + CAST({o} AS DOUBLE)) AS BIGINT) g{i}y" for i, (s, o) in enumerate(CFG.grids))


@query("grids_town", sql(f"SELECT k object_id, {GRIDS} FROM town"))
def grids_town(spark: SparkSession, d: str) -> DataFrame:
    return carriers.town(spark, d)[0].where("level = 0").select("object_id", *grid_positions(F.col("x"), F.col("y"), CFG.grids))


MIDDLE = "SELECT s.oa, s.label_a, s.ob, s.label_b, s.dist, l.shared, l.edit, (a.x + b.x) / 2 x, (a.y + b.y) / 2 y FROM scored s JOIN idents a ON a.i = s.ia JOIN idents b ON b.i = s.ib JOIN label_pairs l ON l.la = least(s.label_a, s.label_b) AND l.lb = greatest(s.label_a, s.label_b)"


@query("features_town", sql(f"SELECT oa object_a, label_a, ob object_b, label_b, round(dist, 3) dist, shared, edit, {GRIDS} FROM middle", [("middle", MIDDLE)]))
def features_town(spark: SparkSession, d: str) -> DataFrame:
    idents, near = town_pairs(spark, d)
    rows = features.pair_features(near, idents, CFG)
    cells = [f"g{i}{a}" for i in range(len(CFG.grids)) for a in "xy"]
    return named(rows.withColumns({"shared": F.col("shared").cast("long"), "edit": F.col("edit").cast("long")}), idents, "dist", "shared", "edit", *cells).drop("tag_a", "tag_b")


@query("trigrams_text", f"SELECT doc_id object_id, len({GRAMS.format('t')}) n, array_to_string(list_sort({GRAMS.format('t')}), ',') grams FROM (SELECT doc_id, trim(regexp_replace(trim(split_part(text, chr(10), 1)), '[^\\x00-\\x7F]', '?', 'g')) t FROM documents) WHERE t <> ''")
def trigrams_text(spark: SparkSession, d: str) -> DataFrame:
    t = carriers.text(spark, d).select("object_id", F.trim(fold_ascii(F.col("name"))).alias("t")).where("t <> ''")
    return t.select("object_id", F.size(trigrams(F.col("t"))).cast("long").alias("n"), F.array_join(F.array_sort(trigrams(F.col("t"))), ",").alias("grams"))


@query("scored_town", sql(f"SELECT {PAIRS}, round(dist, 3) dist, sim FROM scored"))
def scored_town(spark: SparkSession, d: str) -> DataFrame:
    idents, near = town_pairs(spark, d)
    return named(features.score_rule(near, idents, CFG), idents, "dist", "sim")


SINGLE = {"dice": "dice", "edit": "edit_sim", "distance": "CAST(1 AS DOUBLE) - dist / CAST(1000 AS DOUBLE)", "equality": "CAST(label_a = label_b AS INT)"}


def _single(which: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        idents, near = town_pairs(spark, d)
        return named(features.score_single(near, idents, CFG, which), idents, "sim").drop("tag_a", "tag_b")

    return run


for _which, _expr in SINGLE.items():
    query(f"score_single_{_which}_town", sql(f"SELECT oa object_a, label_a, ob object_b, label_b, CAST(floor(({_expr}) * CAST(1000000 AS DOUBLE) + CAST(0.5 AS DOUBLE)) AS BIGINT) sim FROM scored"))(_single(_which))


@query("removed_town", sql("SELECT object_id, tag_key, label, removed FROM removal"))
def removed_town(spark: SparkSession, d: str) -> DataFrame:
    a = audited(spark, d)
    return recluster.split_outliers(a.identifiers, a.pairs, CFG).select("object_id", "tag_key", "label", "removed")


@query("cluster_edges_town", sql("SELECT e.ca, e.cb, CAST(e.total AS BIGINT) total, a.n na, b.n nb FROM sum0 e JOIN clu0 a ON a.c = e.ca JOIN clu0 b ON b.c = e.cb"))
def cluster_edges_town(spark: SparkSession, d: str) -> DataFrame:
    a = audited(spark, d)
    return recluster.cluster_edges(a.pairs, recluster.split_outliers(a.identifiers, a.pairs, CFG)).select("ca", "cb", "total", "na", "nb")


@query("merge_round1_town", sql("SELECT ca, cb, mean FROM take0"))
def merge_round1_town(spark: SparkSession, d: str) -> DataFrame:
    a = audited(spark, d)
    edges = recluster.cluster_edges(a.pairs, recluster.split_outliers(a.identifiers, a.pairs, CFG))
    return recluster.locally_dominant(recluster.candidates(edges, CFG)).select("ca", "cb", "mean")


CLUSTERS = "SELECT object_id, tag_key, label, dest_area origin_area, cluster_id, count(*) OVER (PARTITION BY cluster_id) cluster_size FROM {}clustered"


def _clusters(cfg: AuditConfig):
    def run(spark: SparkSession, d: str) -> DataFrame:
        rows = audited(spark, d, cfg=cfg).clustered
        sizes = rows.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("cluster_size"))
        return rows.join(sizes, "cluster_id").select("object_id", "tag_key", "label", F.col("dest_area").alias("origin_area"), "cluster_id", "cluster_size")

    return run


query("clusters_town", sql(CLUSTERS.format("")))(_clusters(CFG))
query("clusters_component_town", sql(CLUSTERS.format("")))(_clusters(replace(CFG, merge_policy="component")))
query("clusters_driver_town", sql(CLUSTERS.format("")))(_clusters(replace(CFG, merge_policy="driver")))
query("no_split_town", sql(CLUSTERS.format("ns_")))(_clusters(replace(CFG, split=False)))

VERDICTS = "SELECT object_id, verdict, from_area, to_area FROM {}verdicts"


@query("verdicts_town", sql(VERDICTS.format("")))
def verdicts_town(spark: SparkSession, d: str) -> DataFrame:
    return audited(spark, d).verdicts.select("object_id", "verdict", "from_area", "to_area")


@query("audit_town", sql(VERDICTS.format("")))
def audit_town(spark: SparkSession, d: str) -> DataFrame:
    from stopaudit.plans.engine import audit_carrier

    return audit_carrier(spark, d).verdicts.select("object_id", "verdict", "from_area", "to_area")


@query("null_model_town", sql("SELECT k object_id, 'OK' verdict FROM town"))
def null_model_town(spark: SparkSession, d: str) -> DataFrame:
    return audited(spark, d, cfg=replace(CFG, recluster=False)).verdicts.select("object_id", "verdict")


def _votes(predicate):
    def run(spark: SparkSession, d: str) -> DataFrame:
        a = audited(spark, d)
        return verdicts.votes(a.dest, CFG).select("object_id", predicate().alias("holds"))

    return run


for _name, _pred, _sql in (
    ("v_ok_town", verdicts.is_ok, "n_left = 0"),
    ("v_dl_town", lambda: verdicts.vote_leave(CFG), "area_id IS NOT NULL AND 2 * n_outside > n"),
    ("v_mv_town", lambda: verdicts.vote_move(CFG), "area_id IS NOT NULL AND 2 * n_area > n"),
    ("v_gr_town", lambda: verdicts.vote_join(CFG), "area_id IS NULL AND 2 * n_area > n"),
    ("v_cr_town", lambda: verdicts.vote_found(CFG), "2 * n_new > n"),
):
    query(_name, sql(f"SELECT object_id, {_sql} holds FROM votes"))(_votes(_pred))


HINT = """CASE WHEN regexp_full_match(trim(label), '[0-9]+') THEN 'numeric' WHEN regexp_full_match(trim(label), '[A-Za-z]') THEN 'letter'
 WHEN regexp_full_match(trim(label), '[0-9]+[A-Za-z]|[A-Za-z][0-9]+') THEN 'mixed' WHEN regexp_full_match(trim(label), '[^ ]+ +([0-9]+|[A-Za-z]|[0-9]+[A-Za-z]|[A-Za-z][0-9]+)') THEN 'token' END"""
EVIDENCE = f"""SELECT d.object_id, d.tag_key, d.label, d.owner_id, d.inherited, {HINT} hint, z.size - 1 - coalesce(g.good, 0) "unmatched"
 FROM faults d JOIN (SELECT cluster0, count(*) size FROM idents GROUP BY 1) z ON z.cluster0 = d.cluster0 LEFT JOIN (SELECT i, good n_good, good FROM good) g ON g.i = d.i"""


@query("v_er_town", sql(EVIDENCE))
def v_er_town(spark: SparkSession, d: str) -> DataFrame:
    return audited(spark, d).evidence(CFG)


@query("v_er_area_town", sql("SELECT owner_id object_id, tag_key, label, any_value(hint) hint, count(*) members FROM evidence WHERE inherited GROUP BY 1, 2, 3", [("evidence", EVIDENCE)]))
def v_er_area_town(spark: SparkSession, d: str) -> DataFrame:
    """Tags of areas at fault, and how many members they were passed on to in vain."""
    rows = audited(spark, d).evidence(CFG).where("inherited")
    return rows.groupBy(F.col("owner_id").alias("object_id"), "tag_key", "label").agg(F.max("hint").alias("hint"), F.count(F.lit(1)).alias("members"))


@query("unmatched_town", sql("""SELECT d.object_id, d.tag_key, d.label, d.owner_id, o.object_id other_object, o.label other_label FROM faults d JOIN idents o ON o.cluster0 = d.cluster0 AND o.i <> d.i
 LEFT JOIN (SELECT ia x, ib y FROM scored WHERE sim >= 600000 UNION ALL SELECT ib, ia FROM scored WHERE sim >= 600000) m ON m.x = d.i AND m.y = o.i WHERE m.x IS NULL"""))  # fmt: skip
def unmatched_town(spark: SparkSession, d: str) -> DataFrame:
    return audited(spark, d).unmatched(CFG)


@query("mg_town", sql("SELECT from_area, to_area, action, to_group FROM moves"))
def mg_town(spark: SparkSession, d: str) -> DataFrame:
    return audited(spark, d).area_moves


@query("proposals_town", sql("SELECT proposed, object_id, count(*) OVER (PARTITION BY proposed) members FROM verdicts WHERE verdict = 'CR'"))
def proposals_town(spark: SparkSession, d: str) -> DataFrame:
    return verdicts.proposals(audited(spark, d).verdicts)


@query("alt_rule_town", sql("SELECT object_id, label, gone, removed FROM dest WHERE is_alt"))
def alt_rule_town(spark: SparkSession, d: str) -> DataFrame:
    return audited(spark, d).dest.where("is_alt").select("object_id", "label", F.col("left").alias("gone"), "removed")


@query("platform_hint_town", sql(f"SELECT object_id, label, {HINT} hint FROM labels"))
def platform_hint_town(spark: SparkSession, d: str) -> DataFrame:
    return labels_town(spark, d).select("object_id", "label", platform_hint(F.col("label")).alias("hint"))


@query("platform_hint_web", WEB + f"SELECT object_id, tag_key, {HINT} hint FROM labels")
def platform_hint_web(spark: SparkSession, d: str) -> DataFrame:
    return labels_web(spark, d).select("object_id", "tag_key", platform_hint(F.col("label")).alias("hint"))


@query("status_town", sql("SELECT * FROM status"))
def status_town(spark: SparkSession, d: str) -> DataFrame:
    return audited(spark, d).status


@query("lint_structure_admin", """SELECT 'STOP_IN_GROUP' problem, s_suppkey object_id FROM supplier WHERE s_suppkey % 10 = 3 UNION ALL SELECT 'MULTI_PARENT', c_custkey + 10000000000 FROM customer WHERE c_custkey % 40 = 7
 UNION ALL SELECT 'EMPTY_AREA', r_regionkey + 1000000100 FROM region UNION ALL SELECT 'EMPTY_AREA', n_nationkey + 1000000000 FROM nation WHERE n_nationkey NOT IN (SELECT s_nationkey FROM supplier UNION SELECT c_nationkey FROM customer UNION SELECT (c_nationkey + 1) % 25 FROM customer WHERE c_custkey % 40 = 7)""")  # fmt: skip
def lint_structure_admin(spark: SparkSession, d: str) -> DataFrame:
    """The tree with breaches planted: suppliers directly in a group, customers in two areas, one empty area per group."""
    objects, members = carriers.admin(spark, d)
    direct = members.where("parent_level = 1 and child_id < 10000000000 and child_id % 10 = 3").select(F.lit(carriers.GROUP).cast("long").alias("parent_id"), "child_id", F.lit(2).alias("parent_level"), "child_level")
    second = members.where("parent_level = 1 and child_id > 10000000000 and (child_id - 10000000000) % 40 = 7").select((F.pmod(F.col("parent_id") - carriers.AREA + 1, F.lit(25)) + carriers.AREA).alias("parent_id"), "child_id", "parent_level", "child_level")
    empty = objects.where("level = 2").withColumns({"object_id": F.col("object_id") - carriers.GROUP + carriers.AREA + 100, "level": F.lit(1)})
    return ingest.lint_structure(objects.unionByName(empty), members.unionByName(direct).unionByName(second))


BREACHES = [("lint_links", "SELECT k, area FROM town WHERE area IS NOT NULL AND (area // 2) % 20 <> 3 UNION ALL SELECT k, area + 2 FROM town WHERE area IS NOT NULL AND (area // 2) % 20 <> 3 AND k % 30 = 7")]


@query("lint_structure_town", sql("""SELECT 'STOP_IN_GROUP' problem, k object_id FROM town WHERE k % 25 = 4 UNION ALL SELECT 'MULTI_PARENT', k FROM (SELECT k FROM lint_links GROUP BY k HAVING count(DISTINCT area) > 1)
 UNION ALL SELECT 'EMPTY_AREA', a + 1000000000 FROM areas WHERE a NOT IN (SELECT area FROM lint_links)""", BREACHES))  # fmt: skip
def lint_structure_town(spark: SparkSession, d: str) -> DataFrame:
    """The town with breaches planted: stops directly in a group, stops in two areas, areas that lost all members."""
    objects, members = carriers.town(spark, d)
    kept = members.where("parent_level = 1 and ((parent_id - 1000000000) div 2) % 20 <> 3")
    second = kept.where("child_id % 30 = 7").withColumn("parent_id", F.col("parent_id") + 2)
    direct = objects.where("level = 0 and object_id % 25 = 4").select(F.lit(carriers.GROUP).cast("long").alias("parent_id"), F.col("object_id").alias("child_id"), F.lit(2).alias("parent_level"), F.lit(0).alias("child_level"))
    return ingest.lint_structure(objects, kept.unionByName(second).unionByName(direct))


@query("lint_values_town", sql("SELECT k object_id, 'public_transport' tag_key, ['stop_position', 'platform', 'stop', 'station'][slot + 1] AS value FROM town WHERE slot >= 2"))
def lint_values_town(spark: SparkSession, d: str) -> DataFrame:
    return ingest.lint_values(carriers.town(spark, d)[0].where("level = 0"), {"public_transport": ("stop_position", "platform")})


@query("lint_missing_town", sql("SELECT k object_id, m missing FROM town, (VALUES ('short_name'), ('official_name')) v(m) WHERE NOT EXISTS (SELECT 1 FROM tag_rows t WHERE t.object_id = k AND t.tag_key = m)"))
def lint_missing_town(spark: SparkSession, d: str) -> DataFrame:
    return ingest.lint_missing(carriers.town(spark, d)[0].where("level = 0"), ("name", "short_name", "official_name"))


MAIN = """SELECT area_id, CAST(any_value(mains) AS INT) mains, arg_max(k, ROW(labels, -away, -k)) proposed FROM (SELECT t.area + 1000000000 area_id, t.k, CAST(f.mains AS INT) mains, l.labels, round((x - cx) * (x - cx) + (y - cy) * (y - cy), 3) away
 FROM town t JOIN (SELECT area, count(CASE WHEN slot = 3 THEN 1 END) mains, avg(x) cx, avg(y) cy FROM town WHERE area IS NOT NULL GROUP BY 1) f ON f.area = t.area JOIN (SELECT object_id, count(*) labels FROM tag_rows GROUP BY 1) l ON l.object_id = t.k WHERE f.mains <> 1) GROUP BY 1"""


@query("main_object_town", sql(MAIN))
def main_object_town(spark: SparkSession, d: str) -> DataFrame:
    return ingest.main_object(*carriers.town(spark, d))


LINT = "CASE WHEN label LIKE '%  %' THEN 'double_blank' WHEN regexp_matches(label, '[\\x00-\\x1f]') THEN 'control' WHEN regexp_full_match(label, '[0-9]+') THEN 'digits' WHEN length(label) < 3 THEN 'short' END"


DAMAGED = "SELECT object_id, tag_key, CASE WHEN object_id % 37 = 1 THEN replace(label, ' ', '  ') WHEN object_id % 41 = 2 THEN CAST(object_id AS VARCHAR) WHEN object_id % 43 = 3 THEN 'X' WHEN object_id % 47 = 4 THEN replace(label, ' ', chr(9)) ELSE label END label FROM labels"


@query("syntactic_lint_town", sql(f"SELECT * FROM (SELECT object_id, tag_key, label, {LINT} problem FROM damaged) WHERE problem IS NOT NULL", [("damaged", DAMAGED)]))
def syntactic_lint_town(spark: SparkSession, d: str) -> DataFrame:
    """Labels of the town, some damaged in each of the ways that the check knows."""
    o = F.col("object_id")
    damaged = F.when(o % 37 == 1, F.expr("replace(label, ' ', '  ')")).when(o % 41 == 2, o.cast("string")).when(o % 43 == 3, F.lit("X")).when(o % 47 == 4, F.expr("replace(label, ' ', chr(9))")).otherwise(F.col("label"))
    return ingest.syntactic_lint(labels_town(spark, d).withColumn("label", damaged))


@query("syntactic_lint_web", WEB + f"SELECT * FROM (SELECT object_id, tag_key, label, {LINT} problem FROM labels) WHERE problem IS NOT NULL")
def syntactic_lint_web(spark: SparkSession, d: str) -> DataFrame:
    return ingest.syntactic_lint(labels_web(spark, d))


LINKED = [
    ("strong_", "SELECT ia x, ib y FROM scored WHERE sim >= 600000 UNION ALL SELECT ib, ia FROM scored WHERE sim >= 600000"),
    ("linked_walk", "SELECT i x, i y FROM idents UNION SELECT w.x, s.y FROM linked_walk w JOIN strong_ s ON s.x = w.y"),
]


@query("single_linkage_town", sql("SELECT i.object_id, i.label, m.o component_object, m.l component_label FROM idents i JOIN (SELECT w.x, arg_min(j.object_id, ROW(j.object_id, j.label)) o, arg_min(j.label, ROW(j.object_id, j.label)) l FROM linked_walk w JOIN idents j ON j.i = w.y GROUP BY w.x) m ON m.x = i.i", LINKED))
def single_linkage_town(spark: SparkSession, d: str) -> DataFrame:
    a = audited(spark, d)
    rows = a.identifiers.select("ident_id", "object_id", "label").join(recluster.single_linkage(a.pairs, a.identifiers, CFG.threshold), "ident_id")
    first = rows.groupBy("component").agg(F.min(F.struct("object_id", "label")).alias("m"))
    return rows.join(first, "component").select("object_id", "label", F.col("m.object_id").alias("component_object"), F.col("m.label").alias("component_label"))


@query("audit_shapes_town", sql(VERDICTS.format("sh_")))
def audit_shapes_town(spark: SparkSession, d: str) -> DataFrame:
    """The audit of a town whose stops are points, lines and areas."""
    from stopaudit.plans.engine import audit

    return audit(*carriers.shaped_town(spark, d), CFG).verdicts.select("object_id", "verdict", "from_area", "to_area")


@query("rank_matches_town", sql("""SELECT o object_id, l label, p other, m other_label, rank FROM (SELECT *, row_number() OVER (PARTITION BY o, l ORDER BY sim DESC, p, m) rank FROM (
 SELECT oa o, label_a l, ob p, label_b m, sim FROM scored UNION ALL SELECT ob, label_b, oa, label_a, sim FROM scored)) WHERE rank <= 3"""))  # fmt: skip
def rank_matches_town(spark: SparkSession, d: str) -> DataFrame:
    from pyspark.sql import Window

    a = audited(spark, d)
    of = lambda e: a.identifiers.select(F.col("ident_id").alias(e), F.col("object_id").alias(f"o{e}"), F.col("label").alias(f"l{e}"))
    rows = recluster.both_ends(a.pairs).join(of("i"), "i").join(of("j"), "j")
    w = Window.partitionBy("i").orderBy(F.col("sim").desc(), "oj", "lj")
    return rows.withColumn("rank", F.row_number().over(w)).where("rank <= 3").select(F.col("oi").alias("object_id"), F.col("li").alias("label"), F.col("oj").alias("other"), F.col("lj").alias("other_label"), "rank")

