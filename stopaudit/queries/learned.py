"""Queries of learned scorers. No SQL can express a forest: the tests check accuracy on blocks that are held out."""

from __future__ import annotations

from functools import lru_cache

from pyspark.ml import Pipeline, PipelineModel
from pyspark.ml.classification import RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stopaudit.operators import features, ingest, learn, pairs, report
from stopaudit.operators.graph import cut
from stopaudit.plans.engine import AuditResult, audit
from stopaudit.queries.base import audited, query
from stopaudit.queries.core import CFG
from stopaudit.queries.measures import _folded, region_of_status
from stopaudit.queries.town_sql import sql
from stopaudit.sources import carriers

SIDES = [
    ("block_of", "SELECT cluster0, arg_min(x, ROW(x, y)) x, arg_min(y, ROW(x, y)) y FROM idents GROUP BY 1"),
    ("held_of", f"SELECT i.i, i.area_id, (CAST(floor(b.x / {learn.BLOCK}) AS BIGINT) * 73856093 + CAST(floor(b.y / {learn.BLOCK}) AS BIGINT) * 19349663) % {learn.ONE_IN} = 0 held FROM idents i JOIN block_of b USING (cluster0)"),
    ("labelled", """SELECT CASE WHEN s.oa = s.ob OR a.area_id = b.area_id THEN 1 WHEN a.area_id IS NOT NULL AND b.area_id IS NOT NULL AND NOT coalesce(g.g = h.g, false) THEN 0 END label,
 CASE WHEN a.held AND b.held THEN 'test' WHEN a.held OR b.held THEN 'mixed' ELSE 'train' END side
 FROM scored s JOIN held_of a ON a.i = s.ia JOIN held_of b ON b.i = s.ib LEFT JOIN grouped g ON g.a + 1000000000 = a.area_id LEFT JOIN grouped h ON h.a + 1000000000 = b.area_id"""),
]


@lru_cache(maxsize=4)
def _rows(application: str, spark: SparkSession, d: str) -> DataFrame:
    objects, members = carriers.town(spark, d)
    idents = cut(ingest.build_identifiers(objects, members))
    near = cut(pairs.identifier_pairs(idents, CFG.radius))
    return cut(learn.training_pairs(features.pair_features(near, idents, CFG, learn.GRAMS), idents, members))


def labelled(spark: SparkSession, d: str) -> DataFrame:
    """Labelled pairs of the town with their features, shared by the learners of one application."""
    return _rows(spark.sparkContext.applicationId, spark, d)


@lru_cache(maxsize=16)
def _model(application: str, spark: SparkSession, d: str, learner: str, grams: int) -> PipelineModel:
    return learn.fit(learn.sample_pairs(labelled(spark, d).where("side = 'train'")), CFG, learner, grams)


def trained(spark: SparkSession, d: str, learner: str = "forest", grams: int = learn.GRAMS) -> PipelineModel:
    """A model trained on the town outside its held-out blocks."""
    return _model(spark.sparkContext.applicationId, spark, d, learner, grams)


@query("training_counts_town", sql("SELECT CAST(label AS INT) label, side, count(*) n FROM labelled WHERE label IS NOT NULL GROUP BY ALL", SIDES))
def training_counts_town(spark: SparkSession, d: str) -> DataFrame:
    return labelled(spark, d).groupBy(F.col("label").cast("int").alias("label"), "side").agg(F.count(F.lit(1)).alias("n"))


def held_out(spark: SparkSession, d: str, learner: str, grams: int = learn.GRAMS) -> DataFrame:
    """Held-out pairs with similarity (sim) and truth (y)."""
    model = trained(spark, d, learner, grams)
    return model.transform(labelled(spark, d).where("side = 'test'")).select(learn.similarity(model).alias("sim"), F.col("label").cast("int").alias("y"))


def _measured(learner: str, grams: int = learn.GRAMS):
    def run(spark: SparkSession, d: str) -> DataFrame:
        rows = cut(held_out(spark, d, learner, grams))
        score = F.col("sim") / 1e6
        one = report.auc(rows, "sim", "y").crossJoin(report.pr_auc(rows, "sim", "y").select("pr_auc"))  # single rows
        return one.crossJoin(report.log_loss(rows, score, F.col("y")).select("log_loss", "brier"))

    return run


for _learner in learn.LEARNERS:
    query(f"{_learner}_town")(_measured(_learner))
query("forest_plain_town")(_measured("forest", 0))


@lru_cache(maxsize=4)
def _audited(application: str, spark: SparkSession, d: str) -> AuditResult:
    return audit(*carriers.town(spark, d), CFG, learn.learned_scorer(trained(spark, d)))


def forest_audit(spark: SparkSession, d: str) -> AuditResult:
    """The whole audit with the forest as scorer; the model is trained before."""
    return _audited(spark.sparkContext.applicationId, spark, d)


@query("audit_forest_town")
def audit_forest_town(spark: SparkSession, d: str) -> DataFrame:
    return forest_audit(spark, d).verdicts.select("object_id", "verdict", "from_area", "to_area")


@query("table1_forest_town")
def table1_forest_town(spark: SparkSession, d: str) -> DataFrame:
    """The verdict table under the forest."""
    placed = region_of_status(forest_audit(spark, d).status, spark, d)
    return report.level_counts(placed, "region").join(report.verdict_distribution(placed, "region"), "extract")


@query("planted_prf_forest_town")
def planted_prf_forest_town(spark: SparkSession, d: str) -> DataFrame:
    """Precision, recall and F1 of the forest's verdicts against the planted ones."""
    return report.precision_recall(_folded(forest_audit(spark, d)), carriers.town_truth(spark, d))


@query("object_forest_town")
def object_forest_town(spark: SparkSession, d: str) -> DataFrame:
    """Baseline: a forest over facts of single objects, without pairs, guesses whether the verdict is OK; judged on held-out blocks."""
    a = audited(spark, d)
    held = learn.held_out_sides(a.identifiers).join(a.identifiers.select("ident_id", "object_id"), "ident_id").groupBy("object_id").agg(F.max("held").alias("held"))
    facts = a.identifiers.groupBy("object_id").agg(F.count(F.lit(1)).alias("labels"), F.avg(F.length("label")).alias("length"), F.max(F.col("area_id").isNotNull().cast("int")).alias("grouped"), F.max("x").alias("x"), F.max("y").alias("y"))
    rows = cut(facts.join(held, "object_id").join(a.verdicts.select("object_id", (F.col("verdict") == "OK").cast("double").alias("label")), "object_id"))
    model = Pipeline(stages=[VectorAssembler(inputCols=["labels", "length", "grouped", "x", "y"], outputCol="features"), RandomForestClassifier(numTrees=10, maxDepth=5, seed=7)]).fit(rows.where("not held"))
    return model.transform(rows.where("held")).groupBy("label", "prediction").agg(F.count(F.lit(1)).alias("n"))
