"""Queries of measures, baselines, workloads and serving reads."""

from __future__ import annotations

import uuid
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace
from functools import reduce

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stopaudit.operators import baselines, features, ingest, pairs, recluster, report, serve
from stopaudit.operators.graph import cut, shared_folder
from stopaudit.queries.base import audited, query
from stopaudit.queries.core import CFG, EVIDENCE, town_idents
from stopaudit.queries.town_sql import GRAMS, sql
from stopaudit.sources import carriers

REGIONS = ("AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST")


def region_of_status(a, spark: SparkSession, d: str) -> DataFrame:
    """Status rows with the report region of their station's block."""
    regions = carriers.load_table(spark, d, "region", "r_regionkey", "r_name")
    station = F.when(F.col("level") == 0, F.expr("object_id div 4")).when(F.col("level") == 1, F.expr("(object_id - 1000000000) div 2")).otherwise((F.col("object_id") - 2000000000) * 8)
    block = F.pmod(F.expr("station div 8"), F.lit(5))
    return a.withColumn("station", station).withColumn("r_regionkey", block.cast("int")).join(F.broadcast(regions), "r_regionkey").withColumnRenamed("r_name", "region")


BY_REGION = "SELECT s.*, r_name region FROM (SELECT *, CASE level WHEN 0 THEN object_id // 4 WHEN 1 THEN (object_id - 1000000000) // 2 ELSE (object_id - 2000000000) * 8 END station FROM status) s JOIN region ON r_regionkey = (station // 8) % 5"
DIST = ", ".join(f"count(CASE WHEN verdict = '{v}' THEN 1 END) {v.lower()}" for v in report.VERDICTS)
LEVELS = ", ".join(f"count(CASE WHEN level = {n} THEN 1 END) l{n}" for n in (0, 1, 2))


@query("table1_town", sql(f"SELECT region extract, {LEVELS}, {DIST} FROM placed GROUP BY region", [("placed", BY_REGION)]))
def table1_town(spark: SparkSession, d: str) -> DataFrame:
    placed = region_of_status(audited(spark, d).status, spark, d)
    return report.level_counts(placed, "region").join(report.verdict_distribution(placed, "region"), "extract")


@query("top_suggestion_town", sql(f"""SELECT extract, CASE WHEN m = mv THEN 'MV' WHEN m = mg THEN 'MG' WHEN m = gr THEN 'GR' WHEN m = er THEN 'ER' WHEN m = dl THEN 'DL' ELSE 'CR' END verdict, m n FROM (
 SELECT *, greatest(dl, mv, gr, cr, er, mg) m FROM (SELECT region extract, {DIST} FROM placed GROUP BY region))""", [("placed", BY_REGION)]))  # fmt: skip
def top_suggestion_town(spark: SparkSession, d: str) -> DataFrame:
    return report.top_suggestion(report.verdict_distribution(region_of_status(audited(spark, d).status, spark, d), "region"))


@query("level_counts_town", sql("SELECT 'town' extract, (SELECT count(*) FROM town) l0, (SELECT count(*) FROM areas) l1, (SELECT count(DISTINCT g) FROM grouped) l2"))
def level_counts_town(spark: SparkSession, d: str) -> DataFrame:
    return report.level_counts(carriers.town(spark, d)[0])


@query("level_counts_admin", "SELECT 'admin' extract, (SELECT count(*) FROM supplier) + (SELECT count(*) FROM customer) l0, (SELECT count(*) FROM nation) l1, (SELECT count(*) FROM region) l2")
def level_counts_admin(spark: SparkSession, d: str) -> DataFrame:
    return report.level_counts(carriers.admin(spark, d)[0])


@query("level_counts_metro", "WITH o AS (SELECT * FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)) SELECT 'metro' extract, (SELECT count(*) FROM (SELECT DISTINCT l_orderkey, l_linenumber FROM lineitem WHERE l_orderkey IN (SELECT o_orderkey FROM orders) OR true)) l0, (SELECT count(*) FROM o) l1, (SELECT count(DISTINCT o_custkey) FROM o) l2")
def level_counts_metro(spark: SparkSession, d: str) -> DataFrame:
    return report.level_counts(carriers.metro(spark, d)[0])


@query("er_causes_town", sql("SELECT count(*) errors, count(hint) platform, round(count(hint) / nullif(count(*), 0), 6) share FROM (SELECT DISTINCT owner_id, tag_key, label, hint FROM evidence)", [("evidence", EVIDENCE)]))
def er_causes_town(spark: SparkSession, d: str) -> DataFrame:
    """Tags at fault, of stops and areas, and how many of them look like a platform's name."""
    e = audited(spark, d).evidence(CFG).select("owner_id", "tag_key", "label", "hint").distinct()
    return e.agg(F.count(F.lit(1)).alias("errors"), F.count("hint").alias("platform"), F.round(F.try_divide(F.count("hint"), F.count(F.lit(1))), 6).alias("share"))


@query("review_sample_town", sql("SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY verdict ORDER BY key, object_id) rank FROM (SELECT object_id, verdict, (object_id * 2654435761 + 7) % 2147483648 key FROM verdicts)) WHERE rank <= 5"))
def review_sample_town(spark: SparkSession, d: str) -> DataFrame:
    return report.review_sample(audited(spark, d).verdicts, 5, 7)


def _folded(a) -> DataFrame:
    """Verdicts of stops, those of folded areas as MG."""
    moved = ingest.area_of(a.members).join(a.area_moves.select(F.col("from_area").alias("area_id")), "area_id").select("object_id", F.lit("MG").alias("mg"))
    return a.verdicts.select("object_id", "verdict").join(moved, "object_id", "left").select("object_id", F.coalesce("mg", "verdict").alias("verdict"))


def _all_verdicts(spark: SparkSession, d: str) -> DataFrame:
    return _folded(audited(spark, d))


FOLDED = "SELECT v.object_id, CASE WHEN m.from_area IS NULL THEN v.verdict ELSE 'MG' END verdict, t.planted FROM verdicts v JOIN town t ON t.k = v.object_id LEFT JOIN moves m ON m.from_area = t.area + 1000000000"


@query("planted_confusion_town", sql("SELECT planted, verdict, count(*) n FROM folded GROUP BY 1, 2", [("folded", FOLDED)]))
def planted_confusion_town(spark: SparkSession, d: str) -> DataFrame:
    return report.confusion(_all_verdicts(spark, d), carriers.town_truth(spark, d))


@query("planted_prf_town", sql("""SELECT verdict, planted, found, hits, round(p, 6) "precision", round(r, 6) recall, round(2 * p * r / nullif(p + r, 0), 6) f1 FROM (SELECT *, hits / nullif(found, 0) p, hits / nullif(planted, 0) r FROM (
 SELECT v verdict, CAST(sum(t) AS BIGINT) planted, CAST(sum(f) AS BIGINT) found, CAST(sum(h) AS BIGINT) hits FROM (SELECT planted v, 1 t, 0 f, CAST(planted = verdict AS INT) h FROM folded UNION ALL SELECT verdict, 0, 1, 0 FROM folded) GROUP BY v))""", [("folded", FOLDED)]))  # fmt: skip
def planted_prf_town(spark: SparkSession, d: str) -> DataFrame:
    return report.precision_recall(_all_verdicts(spark, d), carriers.town_truth(spark, d))


AUC = """SELECT round((r - p * (p + 1) / 2) / (p * (n - p)), 6) auc, p positives, n FROM (SELECT sum(rank * y) r, sum(y) p, count(*) n FROM (
 SELECT y, avg(rn) OVER (PARTITION BY s) rank FROM (SELECT s, y, row_number() OVER (ORDER BY s) rn FROM scores)))"""


@query("auc_labels", f"WITH scores AS (SELECT n_chars s, quality y FROM documents JOIN labels USING (doc_id)) {AUC}")
def auc_labels(spark: SparkSession, d: str) -> DataFrame:
    rows = carriers.load_table(spark, d, "documents", "doc_id", "n_chars").join(carriers.load_table(spark, d, "labels", "doc_id", "quality"), "doc_id")
    return report.auc(rows, "n_chars", "quality")


@query("auc_rule_town", sql(AUC, [("scores", "SELECT sim s, CAST(a.nm = b.nm AS INT) y FROM scored p JOIN town a ON a.k = p.oa JOIN town b ON b.k = p.ob")]))
def auc_rule_town(spark: SparkSession, d: str) -> DataFrame:
    return report.auc(scored_truth(spark, d), "sim", "y")


PR = """SELECT round(sum(p * up / un) / sum(p), 6) pr_auc, CAST(sum(p) AS BIGINT) positives FROM (SELECT p, CAST(sum(p) OVER (ORDER BY s DESC) AS DOUBLE) up, sum(n) OVER (ORDER BY s DESC) un FROM (SELECT s, sum(y) p, count(*) n FROM scores GROUP BY s))"""
TRUTH = "SELECT sim s, CAST(a.nm = b.nm AS INT) y FROM scored p JOIN town a ON a.k = p.oa JOIN town b ON b.k = p.ob"


def scored_truth(spark: SparkSession, d: str) -> DataFrame:
    """Similarity of every pair (sim) and whether both stops are of stations with one name (y)."""
    a, p = audited(spark, d), carriers.town_parts(spark, d)
    of = lambda e: a.identifiers.select(F.col("ident_id").alias(f"i{e}"), F.col("object_id").alias("k")).join(p.select("k", F.col("nm").alias(f"n{e}")), "k").drop("k")
    return a.pairs.select("ia", "ib", "sim").join(of("a"), "ia").join(of("b"), "ib").select("sim", (F.col("na") == F.col("nb")).cast("int").alias("y"))


@query("pr_auc_labels", f"WITH scores AS (SELECT n_chars s, quality y FROM documents JOIN labels USING (doc_id)) {PR}")
def pr_auc_labels(spark: SparkSession, d: str) -> DataFrame:
    rows = carriers.load_table(spark, d, "documents", "doc_id", "n_chars").join(carriers.load_table(spark, d, "labels", "doc_id", "quality"), "doc_id")
    return report.pr_auc(rows, "n_chars", "quality")


@query("pr_auc_rule_town", sql(PR, [("scores", TRUTH)]))
def pr_auc_rule_town(spark: SparkSession, d: str) -> DataFrame:
    return report.pr_auc(scored_truth(spark, d), "sim", "y")


@query("log_loss_town", sql("SELECT round(avg(-CASE WHEN y = 1 THEN ln(p) ELSE ln(CAST(1 AS DOUBLE) - p) END), 6) log_loss, round(avg((s - y) * (s - y)), 6) brier, count(*) n FROM (SELECT *, least(greatest(s, CAST(0.000001 AS DOUBLE)), CAST(0.999999 AS DOUBLE)) p FROM (SELECT s / CAST(1000000 AS DOUBLE) s, y FROM scores))", [("scores", TRUTH)]))
def log_loss_town(spark: SparkSession, d: str) -> DataFrame:
    rows = scored_truth(spark, d)
    return report.log_loss(rows, F.col("sim") / 1e6, F.col("y"))


CUTS = (500, 1000, 2000, 4000, 8000)


@query("pr_sweep_labels", f"""SELECT threshold, found, hits, round(hits / nullif(found, 0), 6) "precision", round(hits / nullif(positives, 0), 6) recall FROM (SELECT threshold, count(CASE WHEN s >= threshold THEN 1 END) found,
 count(CASE WHEN s >= threshold AND y = 1 THEN 1 END) hits, count(CASE WHEN y = 1 THEN 1 END) positives FROM (SELECT n_chars s, quality y FROM documents JOIN labels USING (doc_id)), (VALUES {", ".join(f"({c})" for c in CUTS)}) v(threshold) GROUP BY 1)""")  # fmt: skip
def pr_sweep_labels(spark: SparkSession, d: str) -> DataFrame:
    rows = carriers.load_table(spark, d, "documents", "doc_id", "n_chars").join(carriers.load_table(spark, d, "labels", "doc_id", "quality"), "doc_id")
    return report.threshold_sweep(rows, "n_chars", "quality", CUTS)


@query("calibration_town", sql("""SELECT bin, count(*) n, round(CAST(sum(s) AS DOUBLE) / count(*) / CAST(1000000 AS DOUBLE), 6) mean_score, round(CAST(sum(y) AS DOUBLE) / count(*), 6) share, round(CAST(sum((s - y * 1000000) * (s - y * 1000000)) AS DOUBLE) / count(*) / CAST(1000000000000 AS DOUBLE), 6) brier FROM (
 SELECT *, CAST(least(s // 100000, 9) AS INT) bin FROM truth_) GROUP BY bin""", [("truth_", "SELECT sim s, CAST(a.nm = b.nm AS INT) y FROM scored p JOIN town a ON a.k = p.oa JOIN town b ON b.k = p.ob")]))  # fmt: skip
def calibration_town(spark: SparkSession, d: str) -> DataFrame:
    return report.calibration_bins(scored_truth(spark, d), F.col("sim"), F.col("y"))


@query("blocking_quality_town", sql("SELECT count(*) pairs, (SELECT count(*) FROM idents) n, round(1 - count(*) / ((SELECT count(*) FROM idents) * ((SELECT count(*) FROM idents) - 1) / 2), 6) reduction, CAST(1 AS DOUBLE) completeness FROM pairs"))
def blocking_quality_town(spark: SparkSession, d: str) -> DataFrame:
    idents = cut(town_idents(spark, d))
    found = lambda method, *seen: pairs.pairs_within(idents, CFG.radius, method).select("ia", "ib", *[F.lit(n).alias(c) for c, n in zip(("tile", "cross"), seen, strict=True)])
    # both sets meet in one shuffle
    rows = found("half", 1, 0).unionByName(found("cross", 0, 1)).groupBy("ia", "ib").agg(F.sum("tile").alias("tile"), F.sum("cross").alias("cross"))
    total = lambda c: F.coalesce(F.sum(c), F.lit(0))
    sums = rows.agg(total("tile").alias("pairs"), total(F.when(F.col("cross") > 0, F.col("tile"))).alias("kept"), total("cross").alias("all"))
    one = sums.crossJoin(idents.agg(F.count(F.lit(1)).alias("n")))  # single rows
    return one.select("pairs", "n", F.round(1 - F.col("pairs") / (F.col("n") * (F.col("n") - 1) / 2), 6).alias("reduction"), (F.col("kept") / F.col("all")).alias("completeness"))


AGREE = """SELECT round(bo / ib, 6) pair_precision, round(bo / ia, 6) pair_recall, round((bo - ia * ib / ap) / ((ia + ib) / 2 - ia * ib / ap), 6) adjusted_rand, round(pu / t, 6) purity FROM (SELECT
 (SELECT sum(n * (n - 1) / CAST(2 AS DOUBLE)) FROM cells) bo, (SELECT sum(n) FROM cells) t, (SELECT sum(n) * (sum(n) - 1) / CAST(2 AS DOUBLE) FROM cells) ap, (SELECT sum(m * (m - 1) / CAST(2 AS DOUBLE)) FROM (SELECT sum(n) m FROM cells GROUP BY a)) ia,
 (SELECT sum(m * (m - 1) / CAST(2 AS DOUBLE)) FROM (SELECT sum(n) m FROM cells GROUP BY b)) ib, (SELECT sum(m) FROM (SELECT max(n) m FROM cells GROUP BY b)) pu)"""


@query("cluster_agreement_town", sql(AGREE, [("cells", "SELECT t.s a, c.cluster_id b, count(*) n FROM clustered c JOIN town t ON t.k = c.object_id GROUP BY 1, 2")]))
def cluster_agreement_town(spark: SparkSession, d: str) -> DataFrame:
    rows = audited(spark, d).clustered.select(F.expr("object_id div 4").alias("a"), F.col("cluster_id").alias("b"))
    return report.agreement(rows, "a", "b")


@query("agreement_before_after_town", sql(AGREE, [("cells", "SELECT cluster0 a, cluster_id b, count(*) n FROM clustered GROUP BY 1, 2")]))
def agreement_before_after_town(spark: SparkSession, d: str) -> DataFrame:
    """How far the repaired grouping agrees with the mappers'."""
    return report.agreement(audited(spark, d).clustered, "cluster0", "cluster_id")


ROUNDS = """SELECT n.round, count(*) clusters, max(z.size) largest, coalesce(any_value(m.merges), 0) merges FROM nam4 n JOIN (SELECT cluster_id, count(*) size FROM clustered GROUP BY 1) z USING (cluster_id)
 LEFT JOIN (SELECT 1 round, count(*) merges FROM move0 UNION ALL SELECT 2, count(*) FROM move1 UNION ALL SELECT 3, count(*) FROM move2 UNION ALL SELECT 4, count(*) FROM move3) m ON m.round = n.round GROUP BY n.round"""


@query("round_log_town", sql(ROUNDS))
def round_log_town(spark: SparkSession, d: str) -> DataFrame:
    return report.round_log(audited(spark, d).clustered)


@query("dictionary_gain_town", sql("SELECT (SELECT count(*) FROM pairs) pairs, (SELECT count(*) FROM label_pairs0) label_pairs"))
def dictionary_gain_town(spark: SparkSession, d: str) -> DataFrame:
    idents = town_idents(spark, d)
    rows = features.labelled_pairs(pairs.identifier_pairs(idents, CFG.radius), idents)
    return rows.agg(F.count(F.lit(1)).alias("pairs"), F.count_distinct("la", "lb").alias("label_pairs"))


@query("case_wrong_short_town", sql("SELECT d.object_id, d.label, v.verdict FROM dest d JOIN town t ON t.k = d.object_id JOIN verdicts v USING (object_id) WHERE t.d = 2 AND d.tag_key = 'short_name' AND d.gone"))
def case_wrong_short_town(spark: SparkSession, d: str) -> DataFrame:
    a = audited(spark, d)
    planted = carriers.town_truth(spark, d).where("d = 2").select("object_id")
    return a.dest.where("tag_key = 'short_name' and left").join(planted, "object_id", "left_semi").join(a.verdicts.select("object_id", "verdict"), "object_id").select("object_id", "label", "verdict")


@query("case_join_area_town", sql("SELECT v.object_id, v.verdict, v.to_area FROM verdicts v JOIN town t ON t.k = v.object_id WHERE t.planted = 'GR'"))
def case_join_area_town(spark: SparkSession, d: str) -> DataFrame:
    return audited(spark, d).verdicts.join(carriers.town_truth(spark, d).where("planted = 'GR'").select("object_id"), "object_id", "left_semi").select("object_id", "verdict", "to_area")


RADII = (250, 500, 1000, 2000)
SWEEP_SIM = "CAST(floor((dice + edit_sim) / CAST(2 AS DOUBLE) * (CAST(1 AS DOUBLE) - dist / (CAST(4 AS DOUBLE) * radius)) * CAST(1000000 AS DOUBLE) + CAST(0.5 AS DOUBLE)) AS BIGINT)"


def kernels_town(spark: SparkSession, d: str):
    """Identifiers of the town, and pairs at the largest radius with their kernels: compared once for all settings."""
    objects, members = carriers.town(spark, d)
    idents = cut(ingest.build_identifiers(ingest.classify_levels(objects), members))
    near = cut(pairs.identifier_pairs(idents, float(max(RADII))))
    return idents, cut(features.with_kernels(near, idents).select("ia", "ib", "dist", "dice", "edit_sim", *features.HANDED))


def rescored(kernels: DataFrame, radius: float) -> DataFrame:
    """Scored pairs at a smaller radius."""
    return kernels.where(F.col("dist") <= radius).select("ia", "ib", "dist", features.rule_score(replace(CFG, radius=radius)).alias("sim"), *features.HANDED)


@query("radius_sweep_town", sql(f"SELECT radius, count(*) pairs, count(CASE WHEN {SWEEP_SIM} >= 600000 THEN 1 END) \"similar\" FROM rs_scored, (VALUES {', '.join(f'({r})' for r in RADII)}) v(radius) WHERE dist <= radius GROUP BY radius"))
def radius_sweep_town(spark: SparkSession, d: str) -> DataFrame:
    _, kernels = kernels_town(spark, d)
    out = [rescored(kernels, float(r)).agg(F.lit(r).alias("radius"), F.count(F.lit(1)).alias("pairs"), F.count_if(F.col("sim") >= 600_000).alias("similar")) for r in RADII]
    return reduce(DataFrame.unionByName, out)


SHARES = (400, 500, 600, 700, 800)
#: Settings of the sweep that are judged side by side.
SETTINGS_AT_ONCE = 5


def _at(t: int) -> str:
    part = f"(SELECT count(*) FROM scored p JOIN idents a ON a.i = p.ia JOIN idents b ON b.i = p.ib WHERE a.cluster0 = b.cluster0 AND sim >= {t * 1000})"
    return f"SELECT {t} threshold, (SELECT count(*) FROM scored WHERE sim >= {t * 1000}) \"similar\", {part} inside"


@query("threshold_sweep_town", sql(" UNION ALL ".join(_at(t) for t in SHARES)))
def threshold_sweep_town(spark: SparkSession, d: str) -> DataFrame:
    a = audited(spark, d)
    of = lambda e: a.identifiers.select(F.col("ident_id").alias(f"i{e}"), F.col("cluster0").alias(f"c{e}"))
    rows = a.pairs.join(of("a"), "ia").join(of("b"), "ib").select("sim", (F.col("ca") == F.col("cb")).cast("int").alias("inside"), F.explode(F.array(*[F.lit(t) for t in SHARES])).alias("threshold")).where("sim >= threshold * 1000")
    return rows.groupBy("threshold").agg(F.count(F.lit(1)).alias("similar"), F.sum("inside").alias("inside"))


@query("sweep_f1_town")
def sweep_f1_town(spark: SparkSession, d: str) -> DataFrame:
    """F1 of every verdict for all radii and thresholds. Pairs are compared once, at the largest radius; each setting repairs and judges anew."""
    from stopaudit.plans.engine import judge

    objects, members = (cut(rows) for rows in carriers.town(spark, d))  # every setting reads them
    truth = cut(carriers.town_truth(spark, d))
    idents, kernels = kernels_town(spark, d)

    def one(setting: tuple[int, int]) -> DataFrame:
        radius, t = setting
        cfg = replace(CFG, radius=float(radius), threshold=t / 1000, merge_threshold=t / 1000)
        found = judge(objects, members, idents, rescored(kernels, float(radius)), cfg)
        rows = report.precision_recall(found.verdicts.select("object_id", "verdict"), truth)
        return cut(rows.select(F.lit(radius).alias("radius"), F.lit(t).alias("threshold"), "verdict", "f1"))

    # a setting is a row of small jobs that leave most cores idle, so several are under way at a time
    with ThreadPoolExecutor(SETTINGS_AT_ONCE) as pool:
        tasks = [pool.submit(inheritable_thread_target(spark)(one), (radius, t)) for radius in RADII for t in SHARES]
        return reduce(DataFrame.unionByName, [task.result() for task in tasks])


BOX = (1000.0, 0.0, 6000.0, 3000.0)


def tile_store(spark: SparkSession, d: str) -> DataFrame:
    """The verdict store of the town's stops, written and read back."""
    a = audited(spark, d)
    rows = a.status.where("level = 0").join(a.objects.select("object_id", "extract", "x", "y"), "object_id")
    path = f"{shared_folder(spark)}/verdict-store-{uuid.uuid4().hex}"
    serve.write_verdicts(rows, path)
    return spark.read.parquet(path)


@query("viewport_town", sql(f"SELECT s.object_id, s.verdict, s.colour FROM status s JOIN town t ON t.k = s.object_id WHERE s.level = 0 AND t.x BETWEEN {BOX[0]} AND {BOX[2]} AND t.y BETWEEN {BOX[1]} AND {BOX[3]}"))
def viewport_town(spark: SparkSession, d: str) -> DataFrame:
    return serve.viewport(tile_store(spark, d), BOX).select("object_id", "verdict", "colour")


@query("viewport_low_town", sql("SELECT CAST(floor(t.x / 5000) AS BIGINT) tile_x, CAST(floor(t.y / 5000) AS BIGINT) tile_y, s.colour, count(*) n FROM status s JOIN town t ON t.k = s.object_id WHERE s.level = 0 AND t.x BETWEEN 0 AND 20000 AND t.y BETWEEN 0 AND 20000 GROUP BY ALL"))
def viewport_low_town(spark: SparkSession, d: str) -> DataFrame:
    return serve.viewport(tile_store(spark, d), (0.0, 0.0, 20000.0, 20000.0), zoom=8)


def _search_sql(text: str, source: str) -> str:
    g, q = GRAMS.format("label"), GRAMS.format(f"'{text}'")
    return f"""SELECT object_id, label, kind, score FROM (SELECT *, row_number() OVER (ORDER BY kind, score DESC, object_id, label) r FROM (SELECT object_id, label, CASE WHEN starts_with(lower(label), lower('{text}')) THEN 0 WHEN contains(lower(label), lower('{text}')) THEN 1 ELSE 2 END kind,
    CAST(floor(CAST(2 AS DOUBLE) * len(list_intersect({g}, {q})) / (len({g}) + len({q})) * CAST(1000000 AS DOUBLE) + CAST(0.5 AS DOUBLE)) AS BIGINT) score FROM {source}) WHERE kind < 2 OR score >= 300000) WHERE r <= 20"""


@query("search_town", sql(_search_sql("track 1", "labels")))
def search_town(spark: SparkSession, d: str) -> DataFrame:
    return serve.search(ingest.extract_labels(carriers.town(spark, d)[0].where("level = 0")), "track 1")


@query("search_gazetteer", f"WITH g AS (SELECT item_id object_id, trim(regexp_replace(text, '[^\\x00-\\x7F]', '?', 'g')) label FROM benchmark) {_search_sql('onen', 'g')}")
def search_gazetteer(spark: SparkSession, d: str) -> DataFrame:
    """Search in an outside list; its labels are whole texts."""
    rows = carriers.load_table(spark, d, "benchmark", "item_id", "text").select(F.col("item_id").alias("object_id"), F.trim(F.regexp_replace("text", r"[^\x00-\x7F]", "?")).alias("label"))
    return serve.search(rows, "onen")


EDIT = """CASE v.verdict WHEN 'DL' THEN 'take out of area ' || from_area WHEN 'MV' THEN 'move from area ' || from_area || ' to area ' || to_area WHEN 'GR' THEN 'put into area ' || to_area
 WHEN 'CR' THEN 'found an area with the stops around' WHEN 'ER' THEN 'check the tags listed' END"""


def _detail_sql(verdict: str) -> str:
    tags = "(SELECT '{\"public_transport\":\"' || ['stop_position', 'platform', 'stop', 'station'][slot + 1] || '\"' FROM town WHERE k = o.id) || (SELECT string_agg(',\"' || tag_key || '\":\"' || label || '\"', '' ORDER BY list_position(['name', 'short_name', 'official_name', 'alt_name'], tag_key)) FROM tag_rows WHERE object_id = o.id) || '}'"
    found = "coalesce((SELECT string_agg(e, ';' ORDER BY e) FROM (SELECT DISTINCT tag_key || '|' || label || '|' || coalesce(hint, '') e FROM evidence WHERE owner_id = o.id)), '')"
    return f"SELECT o.id object_id, {tags} tags, s.verdict, s.colour, v.from_area, v.to_area, {EDIT} edit, {found} evidence FROM (SELECT min(object_id) id FROM verdicts WHERE verdict = '{verdict}') o JOIN status s ON s.object_id = o.id JOIN verdicts v ON v.object_id = o.id"


def _detail(verdict: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        a = audited(spark, d)
        first = a.verdicts.where(F.col("verdict") == verdict).agg(F.min("object_id")).first()[0]
        return serve.detail(a.objects, a.status, a.verdicts, a.evidence(CFG), first)

    return run


for _name, _verdict in (("detail_town", "ER"), ("detail_move_town", "MV"), ("detail_found_town", "CR")):
    query(_name, sql(_detail_sql(_verdict), [("evidence", EVIDENCE)]))(_detail(_verdict))


@query("changeset_town", sql("""SELECT object_id, '{"why":"' || verdict || '","object":' || object_id || coalesce(',"leave":' || from_area, '') || coalesce(',"join":' || to_area, '') || '}' edit FROM verdicts WHERE verdict IN ('DL', 'MV', 'GR')"""))
def changeset_town(spark: SparkSession, d: str) -> DataFrame:
    return serve.changeset(audited(spark, d).verdicts)


@query("features_json_town", sql("""SELECT object_id, '{"type":"Feature","id":' || object_id || ',"geometry":{"type":"Point","coordinates":[' || CAST(t.x AS DECIMAL(18,1)) || ',' || CAST(t.y AS DECIMAL(18,1)) || ']},"properties":{"verdict":"' || s.verdict || '","colour":"' || s.colour || '"}}' feature FROM status s JOIN town t ON t.k = s.object_id WHERE s.level = 0"""))
def features_json_town(spark: SparkSession, d: str) -> DataFrame:
    a = audited(spark, d)
    return serve.features_json(a.status.where("level = 0").join(a.objects.select("object_id", "x", "y"), "object_id"))


@query("extrinsic_town", sql(f"""SELECT object_id, label, CASE max(CASE WHEN near AND label = ref THEN 2 WHEN near AND dice >= 0.6 THEN 1 ELSE 0 END) WHEN 2 THEN 'equal' WHEN 1 THEN 'similar' ELSE 'none' END "match" FROM (
 SELECT l.object_id, l.label, a.nm ref, (t.x - a.x) * (t.x - a.x) + (t.y - a.y) * (t.y - a.y) <= 250000 near, CAST(2 AS DOUBLE) * len(list_intersect({GRAMS.format('l.label')}, {GRAMS.format('a.nm')})) / (len({GRAMS.format('l.label')}) + len({GRAMS.format('a.nm')})) dice
 FROM labels l JOIN town t ON t.k = l.object_id LEFT JOIN areas a ON abs(t.x - a.x) <= 500 AND abs(t.y - a.y) <= 500) GROUP BY 1, 2"""))  # fmt: skip
def extrinsic_town(spark: SparkSession, d: str) -> DataFrame:
    objects, _ = carriers.town(spark, d)
    stops = objects.where("level = 0")
    labels = ingest.extract_labels(stops).join(stops.select("object_id", "x", "y"), "object_id")
    reference = objects.where("level = 1").select(F.col("tags")["name"].alias("label"), "x", "y")
    return baselines.extrinsic_match(labels, reference, 500.0)


NEAR = """SELECT *, row_number() OVER (PARTITION BY o, l ORDER BY dist, p, m) rank FROM (SELECT oa o, label_a l, ob p, label_b m, dist FROM pairs UNION ALL SELECT ob, label_b, oa, label_a, dist FROM pairs)"""


@query("knn_town", sql(f"SELECT o object_id, l label, p other, m other_label, round(dist, 3) dist, rank FROM ({NEAR}) WHERE rank <= 4"))
def knn_town(spark: SparkSession, d: str) -> DataFrame:
    from pyspark.sql import Window

    idents = town_idents(spark, d)
    of = lambda e: idents.select(F.col("ident_id").alias(e), F.col("object_id").alias(f"o{e}"), F.col("label").alias(f"l{e}"))
    rows = recluster.both_ends(pairs.pairs_within(idents, CFG.radius), "dist").join(of("i"), "i").join(of("j"), "j")
    w = Window.partitionBy("i").orderBy("dist", "oj", "lj")
    return rows.withColumn("rank", F.row_number().over(w)).where("rank <= 4").select(F.col("oi").alias("object_id"), F.col("li").alias("label"), F.col("oj").alias("other"), F.col("lj").alias("other_label"), F.round("dist", 3).alias("dist"), "rank")


NEAR_STOPS = "SELECT *, row_number() OVER (PARTITION BY o ORDER BY dist, p) rank FROM (SELECT a.k o, b.k p, sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)) dist FROM town a JOIN town b ON a.k <> b.k AND abs(a.x - b.x) <= 1000 AND abs(a.y - b.y) <= 1000) WHERE dist <= 1000"


@query("knn_area_town", sql(f"""SELECT object_id, area_id, n FROM (SELECT *, row_number() OVER (PARTITION BY object_id ORDER BY n DESC, area_id) r FROM (SELECT m.o object_id, b.area + 1000000000 area_id, count(*) n FROM ({NEAR_STOPS}) m
 JOIN town a ON a.k = m.o JOIN town b ON b.k = m.p WHERE rank <= 8 AND a.area IS NULL AND b.area IS NOT NULL GROUP BY 1, 2)) WHERE r = 1"""))  # fmt: skip
def knn_area_town(spark: SparkSession, d: str) -> DataFrame:
    return baselines.predict_area(town_idents(spark, d), 8, CFG.radius)


@query("status_admin", sql("SELECT level, verdict, colour, count(*) n FROM ad_status GROUP BY ALL"))
def status_admin(spark: SparkSession, d: str) -> DataFrame:
    """The tree of nations under a radius far below the size of its areas: large areas fall apart, alike neighbours are proposed as new ones."""
    return audited(spark, d, "admin", replace(CFG, radius=30.0, keep_pairs=False)).status.groupBy("level", "verdict", "colour").agg(F.count(F.lit(1)).alias("n"))


VERDICTS = "SELECT object_id, verdict, from_area, to_area FROM {}verdicts"


@query("half_majority_town", sql(VERDICTS.format("half_")))
def half_majority_town(spark: SparkSession, d: str) -> DataFrame:
    return audited(spark, d, cfg=replace(CFG, majority="half")).verdicts.select("object_id", "verdict", "from_area", "to_area")


@query("alt_scope_none_town", sql(VERDICTS.format("an_")))
def alt_scope_none_town(spark: SparkSession, d: str) -> DataFrame:
    return audited(spark, d, cfg=replace(CFG, alt_scope="none")).verdicts.select("object_id", "verdict", "from_area", "to_area")


@query("merge_one_town")
def merge_one_town(spark: SparkSession, d: str) -> DataFrame:
    """Textbook average linkage: one best pair per round inside each connected set, to the end."""
    rows = audited(spark, d, cfg=replace(CFG, merge_policy="one")).clustered
    return rows.select("cluster1", "round").distinct().groupBy("round").agg(F.count(F.lit(1)).alias("clusters"))
