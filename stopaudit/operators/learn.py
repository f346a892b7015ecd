"""Learned pair scorers, trained on the map itself."""

from __future__ import annotations

from pyspark.ml import Pipeline, PipelineModel
from pyspark.ml.classification import GBTClassifier, LinearSVC, LogisticRegression, RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stopaudit.config import AuditConfig
from stopaudit.functions.geo import cell_metres
from stopaudit.operators.features import handed, millionths, pair_features

#: Hashed indicators of shared 3-grams in a feature vector.
GRAMS = 256
#: Side of the blocks that are held out as a whole, in metres, and one block in how many.
BLOCK, ONE_IN = 2800.0, 5


def feature_names(cfg: AuditConfig, grams: int = GRAMS) -> list[str]:
    """Columns that go into the vector."""
    cells = [f"g{i}{a}" for i in range(len(cfg.grids)) for a in "xy"]
    return ["dist", "shared", "grams_a", "grams_b", "edit", "dice", "edit_sim", *cells, *(["gram_vector"] if grams else [])]


def held_out_sides(idents: DataFrame, block: float = BLOCK, one_in: int = ONE_IN, crs: str = "plane") -> DataFrame:
    """Whether an identifier is held out (ident_id, held): its area's block decides, or its own if it is loose.

    An area stands in the block of its smallest member by place, so that it is on one side only.
    """
    x, y = cell_metres(F.col("x"), F.col("y")) if crs == "lonlat" else (F.col("x"), F.col("y"))
    at = idents.groupBy("k0").agg(F.min(F.struct(x.alias("x"), y.alias("y"))).alias("p"))
    cell = lambda c: F.floor(F.col(f"p.{c}") / F.lit(block)).cast("long")
    held = F.pmod(cell("x") * 73_856_093 + cell("y") * 19_349_663, F.lit(one_in)) == 0
    return idents.select("ident_id", "k0").join(at.select("k0", held.alias("held")), "k0").select("ident_id", "held")


def training_pairs(features: DataFrame, idents: DataFrame, members: DataFrame, crs: str = "plane") -> DataFrame:
    """Pairs with ``label``: one within an area or object, zero across areas that share no group; others are left out.

    ``side`` is ``train``, ``test`` or ``mixed``. Mixed pairs have one end held out: they are in neither part.
    """
    group = members.where("parent_level = 2").groupBy(F.col("child_id").alias("area_id")).agg(F.min("parent_id").alias("group_id"))
    facts = idents.select("ident_id", "object_id", "area_id").join(group, "area_id", "left").join(held_out_sides(idents, crs=crs), "ident_id")
    of = lambda e: facts.select(F.col("ident_id").alias(f"i{e}"), F.col("object_id").alias(f"o{e}"), F.col("area_id").alias(f"r{e}"), F.col("group_id").alias(f"s{e}"), F.col("held").alias(f"h{e}"))
    rows = features.join(of("a"), "ia").join(of("b"), "ib")
    same = (F.col("oa") == F.col("ob")) | F.coalesce(F.col("ra") == F.col("rb"), F.lit(False))
    apart = F.col("ra").isNotNull() & F.col("rb").isNotNull() & (F.col("ra") != F.col("rb")) & ~F.coalesce(F.col("sa") == F.col("sb"), F.lit(False))
    side = F.when(F.col("ha") & F.col("hb"), "test").when(F.col("ha") | F.col("hb"), "mixed").otherwise("train")
    return rows.withColumn("label", F.when(same, 1.0).when(apart, 0.0)).where("label is not null").withColumn("side", side).drop("oa", "ob", "sa", "sb", "ha", "hb")


def sample_pairs(labelled: DataFrame, neg_ratio: float = 10.0, most: int = 1_000_000) -> DataFrame:
    """Training rows by a hash of the pair: at most about ``neg_ratio`` negatives for a positive, and about ``most`` rows.

    What the learner sees is bounded; the map and its pairs are not.
    """
    counts = {r.label: r["count"] for r in labelled.groupBy("label").count().collect()}  # two rows
    positives, negatives = counts.get(1.0, 0), counts.get(0.0, 0)
    share = {1.0: 1.0, 0.0: min(1.0, neg_ratio * positives / negatives) if negatives else 1.0}
    whole = positives + share[0.0] * negatives
    share = {k: v * min(1.0, most / whole) if whole else v for k, v in share.items()}
    place = F.pmod(F.xxhash64("ia", "ib", F.lit(5)), F.lit(1 << 30)) / float(1 << 30)
    return labelled.where(place < F.when(F.col("label") == 1.0, F.lit(share[1.0])).otherwise(F.lit(share[0.0])))


#: The forest's trees see a third of the features at a split: with few, the many 3-gram indicators crowd out the others.
LEARNERS = {
    "forest": lambda: RandomForestClassifier(numTrees=20, maxDepth=8, featureSubsetStrategy="onethird", seed=7),
    "logit": lambda: LogisticRegression(maxIter=30, regParam=1e-4),
    "gbt": lambda: GBTClassifier(maxIter=10, maxDepth=4, seed=7),
    "svm": lambda: LinearSVC(maxIter=20, regParam=1e-3),
}


def fit(train: DataFrame, cfg: AuditConfig, learner: str = "forest", grams: int = GRAMS) -> PipelineModel:
    """Train one of ``LEARNERS`` on features with that many 3-gram indicators; the model is used without the training data."""
    return Pipeline(stages=[VectorAssembler(inputCols=feature_names(cfg, grams), outputCol="features"), LEARNERS[learner]()]).fit(train)


def similarity(model: PipelineModel) -> Column:
    """Similarity in millionths from a scored row."""
    if "LinearSVC" in type(model.stages[-1]).__name__:
        margin = vector_to_array("rawPrediction")[1]
        return millionths(1.0 / (1.0 + F.exp(-margin)))
    return millionths(vector_to_array("probability")[1])


def score(features: DataFrame, model: PipelineModel) -> DataFrame:
    """Pairs (ia, ib, dist, sim)."""
    return model.transform(features).select("ia", "ib", "dist", similarity(model).alias("sim"), *handed(features))


def learned_scorer(model: PipelineModel, grams: int = GRAMS):
    """A scorer for ``engine.audit``."""
    return lambda pairs, idents, cfg: score(pair_features(pairs, idents, cfg, grams), model)


def save(model: PipelineModel, path: str) -> None:
    """Keep a model where every run finds it; training is not repeated per run."""
    model.write().overwrite().save(path)


def load_scorer(path: str, grams: int = GRAMS):
    """The scorer of a saved model."""
    return learned_scorer(PipelineModel.load(path), grams)


def train_on_map(objects: DataFrame, members: DataFrame, cfg: AuditConfig | None = None, learner: str = "forest", grams: int = GRAMS, most: int = 200_000) -> PipelineModel:
    """A scorer's model from the map alone, with the held-out blocks left out, on about ``most`` pairs."""
    from stopaudit.operators.graph import cut
    from stopaudit.operators.ingest import build_identifiers, classify_levels
    from stopaudit.operators.pairs import identifier_pairs

    cfg = cfg or AuditConfig()
    idents = cut(build_identifiers(classify_levels(objects), members))
    rows = pair_features(cut(identifier_pairs(idents, cfg.radius, cfg.tiling, cfg.crs)), idents, cfg, grams)
    return fit(cut(sample_pairs(cut(training_pairs(rows, idents, members, cfg.crs).where("side = 'train'")), most=most)), cfg, learner, grams)
