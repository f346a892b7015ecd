"""The audit end to end, and the views that SQL users see."""

from __future__ import annotations

import time
from collections.abc import Callable
from contextlib import contextmanager
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stopaudit.config import AuditConfig
from stopaudit.operators import crowds, features, ingest, pairs, recluster, verdicts
from stopaudit.operators.graph import cut, discard, store
from stopaudit.sources import carriers


Scorer = Callable[[DataFrame, DataFrame, AuditConfig], DataFrame]


class AuditResult:
    """Every table of an audit. A table is made from the map when it is first asked for, with what it needs and no more."""

    def __init__(self, objects: DataFrame, members: DataFrame, cfg: AuditConfig, scorer: Scorer = features.score_rule):
        self.objects, self.members, self.cfg, self.scorer = objects, members, cfg, scorer
        self.rounds: list[int] = []  # merges of each round, known once ``clustered`` is made
        self.seconds: dict[str, float] = {}

    @cached_property
    def identifiers(self) -> DataFrame:
        return store(ingest.build_identifiers(self.objects, self.members, _areas(self.members, self.cfg)), "identifiers")

    @cached_property
    def pairs(self) -> DataFrame:
        # the largest tables of an audit, so in compressed columns; the first is read twice, for the distinct label pairs and for the scores
        near = store(pairs.identifier_pairs(self.identifiers, self.cfg.radius, self.cfg.tiling, self.cfg.crs), "near")
        scored = store(self.scorer(near, self.identifiers, self.cfg), "scored")
        discard(near)
        return scored

    @cached_property
    def clustered(self) -> DataFrame:
        if not self.cfg.keep_pairs and "pairs" not in self.__dict__ and self.scorer is features.score_rule and crowds.can_repair(self.identifiers, self.cfg):
            return store(crowds.recluster_crowd(self.identifiers, self.cfg, self.rounds), "clustered")
        return store(recluster.recluster(self.identifiers, self.pairs, self.cfg, self.rounds), "clustered")

    @cached_property
    def dest(self) -> DataFrame:
        return verdicts.destinations(self.clustered)

    @cached_property
    def single(self) -> DataFrame:
        """Verdicts before moves of whole areas are folded."""
        return store(verdicts.object_verdicts(self.dest, self.objects.where("level = 0"), self.cfg), "single")

    @cached_property
    def area_moves(self) -> DataFrame:
        return cut(verdicts.fold_area_moves(self.single, self.members, _areas(self.members, self.cfg))[0])

    @cached_property
    def verdicts(self) -> DataFrame:
        return store(verdicts.without_moves(self.single, self.area_moves), "verdicts")

    @cached_property
    def status(self) -> DataFrame:
        return verdicts.rollup_status(self.objects, self.members, self.verdicts, self.area_moves, verdicts.area_errors(self.dest, self.single))

    def evidence(self, cfg: AuditConfig) -> DataFrame:
        """Tags at fault, of stops and of areas."""
        return verdicts.tag_errors(self.dest, self.single, self.pairs, cfg)

    def unmatched(self, cfg: AuditConfig) -> DataFrame:
        """For every tag at fault the identifiers that it failed to match, one row each."""
        faulty = verdicts.faulty_identifiers(self.dest, self.single)
        rows = verdicts.unmatched(faulty, self.dest, self.pairs, cfg)
        own = faulty.select("ident_id", "object_id", "tag_key", "label", "owner_id")
        other = self.dest.select(F.col("ident_id").alias("other_id"), F.col("object_id").alias("other_object"), F.col("label").alias("other_label"))
        return rows.join(own, "ident_id").join(other, "other_id").select("object_id", "tag_key", "label", "owner_id", "other_object", "other_label")


@contextmanager
def _timed(seconds: dict[str, float], stage: str):
    began = time.time()
    yield
    seconds[stage] = round(time.time() - began, 2)


def audit(objects: DataFrame, members: DataFrame, cfg: AuditConfig | None = None, scorer: Scorer = features.score_rule) -> AuditResult:
    """Translate, compare, repair, judge."""
    found = AuditResult(ingest.classify_levels(objects), members, cfg or AuditConfig(), scorer)
    for stage in ("identifiers", "pairs"):
        with _timed(found.seconds, stage):
            getattr(found, stage)
    return _judged(found)


def _areas(members: DataFrame, cfg: AuditConfig) -> DataFrame | None:
    return ingest.close_areas(members) if cfg.multi_parent == "closure" else None


def judge(objects: DataFrame, members: DataFrame, idents: DataFrame, scored: DataFrame, cfg: AuditConfig) -> AuditResult:
    """Repair and judge a map whose pairs are scored already."""
    found = AuditResult(objects, members, cfg)
    found.identifiers, found.pairs = idents, scored
    return _judged(found)


def _judged(found: AuditResult) -> AuditResult:
    for stage, tables in (("repair", ("clustered",)), ("verdicts", ("verdicts", "status"))):
        with _timed(found.seconds, stage):
            for table in tables:
                getattr(found, table)
    return found


def audit_carrier(spark: SparkSession, sf_dir: str, carrier: str = "town", cfg: AuditConfig | None = None, scorer: Scorer = features.score_rule) -> AuditResult:
    """Audit one of the carriers over the given tables."""
    return audit(*carriers.CARRIERS[carrier](spark, sf_dir), cfg, scorer)


def on_demand(spark: SparkSession, sf_dir: str, carrier: str = "town", cfg: AuditConfig | None = None) -> AuditResult:
    """The audit of a carrier of which nothing is made before it is asked for."""
    objects, members = carriers.CARRIERS[carrier](spark, sf_dir)
    return AuditResult(ingest.classify_levels(objects), members, cfg or AuditConfig())


def register(spark: SparkSession, sf_dir: str, carrier: str = "town", cfg: AuditConfig | None = None) -> AuditResult:
    """Temporary views stop_objects, stop_identifiers, stop_pairs, stop_clusters, stop_verdicts and stop_status."""
    found = audit_carrier(spark, sf_dir, carrier, cfg)
    for name, table in (("objects", found.objects), ("identifiers", found.identifiers), ("pairs", found.pairs), ("clusters", found.clustered), ("verdicts", found.verdicts), ("status", found.status)):
        table.createOrReplaceTempView(f"stop_{name}")
    return found
