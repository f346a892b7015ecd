"""Verdicts: what the repaired grouping says about every object.

OK nothing left its cluster; DL leave the area; MV move to another area; GR join an area; CR found an
area; ER a label is faulty; MG two areas belong together.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from stopaudit.config import UNIT, AuditConfig
from stopaudit.functions.text import platform_hint
from stopaudit.operators.ingest import area_of
from stopaudit.operators.recluster import both_ends

ORDER = ("OK", "DL", "MV", "GR", "CR", "ER")


def destinations(clustered: DataFrame) -> DataFrame:
    """Identifiers with what their cluster is now: objects in it, whether they left, whether they count."""
    facts = clustered.groupBy("cluster_id").agg(F.count_distinct("object_id").alias("n_objects"))
    home = clustered.where("not removed").groupBy("cluster0").agg(F.max("cluster_id").alias("home"))
    rows = clustered.join(facts, "cluster_id").join(home, "cluster0", "left")
    grouped = F.col("area_id").isNotNull()
    stays = F.when(grouped, F.coalesce(F.col("dest_area") == F.col("area_id"), F.lit(False))).otherwise(F.coalesce(F.col("cluster_id") == F.col("home"), F.lit(False)) & (F.col("n_objects") == 1) & F.col("dest_area").isNull())
    return rows.withColumn("left", ~stays)


def majority(part: Column, whole: Column, cfg: AuditConfig) -> Column:
    """More than half, or half and more."""
    return (2 * part > whole) if cfg.majority == "strict" else ((2 * part >= whole) & (part > 0))


def votes(dest: DataFrame, cfg: AuditConfig) -> DataFrame:
    """Per object: counted identifiers and the best supported destination of each kind."""
    counted = F.lit(True)
    if cfg.alt_scope in ("both", "verdict"):  # what an alternative name fails to match says nothing
        counted = ~(F.col("is_alt") & F.col("left"))
    if not cfg.count_inherited:
        counted = counted & ~F.col("inherited")
    rows = dest.where(counted)
    kind = F.when(~F.col("left"), "stay").when(F.col("dest_area").isNotNull(), "area").when(F.col("n_objects") > 1, "new").otherwise("alone")
    per = rows.withColumn("kind", kind).groupBy("object_id", "area_id", "kind", "cluster_id", "dest_area").agg(F.count(F.lit(1)).alias("n"), F.sum((F.col("left") & ~F.col("inherited") & ~F.col("is_alt")).cast("int")).alias("own_left"))
    best = lambda k, c: F.max_by(F.when(F.col("kind") == k, F.col(c)), F.when(F.col("kind") == k, F.struct(F.col("n"), F.col("cluster_id"))))
    most = lambda k: F.coalesce(F.max(F.when(F.col("kind") == k, F.col("n"))), F.lit(0))
    return per.groupBy("object_id", "area_id").agg(
        F.sum("n").alias("n"), F.sum(F.when(F.col("kind") != "stay", F.col("n")).otherwise(0)).alias("n_left"), F.sum("own_left").alias("n_own_left"),
        F.sum(F.when(F.col("kind").isin("new", "alone"), F.col("n")).otherwise(0)).alias("n_outside"),
        most("area").alias("n_area"), best("area", "dest_area").alias("to_area"), most("new").alias("n_new"), best("new", "cluster_id").alias("new_cluster"),
    )


def is_ok(v: DataFrame | None = None) -> Column:
    """Nothing that counts left its cluster."""
    return F.col("n_left") == 0


def vote_leave(cfg: AuditConfig) -> Column:
    """Most of a grouped object's identifiers are outside every area now."""
    return F.col("area_id").isNotNull() & majority(F.col("n_outside"), F.col("n"), cfg)


def vote_move(cfg: AuditConfig) -> Column:
    """Most of a grouped object's identifiers are in one other area now."""
    return F.col("area_id").isNotNull() & majority(F.col("n_area"), F.col("n"), cfg)


def vote_join(cfg: AuditConfig) -> Column:
    """Most of a loose object's identifiers are in one area now."""
    return F.col("area_id").isNull() & majority(F.col("n_area"), F.col("n"), cfg)


def vote_found(cfg: AuditConfig) -> Column:
    """Most of the identifiers are in one cluster without area that holds several objects."""
    return majority(F.col("n_new"), F.col("n"), cfg)


def object_verdicts(dest: DataFrame, stops: DataFrame, cfg: AuditConfig) -> DataFrame:
    """One verdict per stop. Labels that an area passed on are faults of the area, not of the stop."""
    v = votes(dest, cfg)
    verdict = (
        F.when(is_ok(), "OK").when(vote_leave(cfg), "DL").when(vote_move(cfg), "MV").when(vote_join(cfg), "GR").when(vote_found(cfg), "CR")
        .when(F.col("n_own_left") > 0, "ER").otherwise("OK")
    )
    judged = v.withColumn("verdict", verdict)
    to = F.when(F.col("verdict").isin("MV", "GR"), F.col("to_area"))
    proposed = F.when(F.col("verdict") == "CR", F.col("new_cluster"))
    out = judged.select("object_id", "verdict", F.when(F.col("verdict").isin("DL", "MV"), F.col("area_id")).alias("from_area"), to.alias("to_area"), proposed.alias("proposed"))
    # stops without any label, or with none that counts, have nothing to object to
    return stops.select("object_id").join(out, "object_id", "left").select("object_id", F.coalesce("verdict", F.lit("OK")).alias("verdict"), "from_area", "to_area", "proposed")


def fold_area_moves(verdicts: DataFrame, members: DataFrame, areas: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """Areas all of whose members should move to the same area, and the verdicts without those single moves.

    A withdrawn move is OK at its stop, since the area's verdict says it all.
    """
    areas = area_of(members) if areas is None else areas
    per = areas.join(verdicts.select("object_id", "verdict", "to_area"), "object_id").groupBy("area_id").agg(
        F.count(F.lit(1)).alias("members"), F.sum((F.col("verdict") == "MV").cast("int")).alias("moves"), F.min("to_area").alias("lo"), F.max("to_area").alias("hi")
    )
    folded = per.where("moves = members and lo = hi").select(F.col("area_id").alias("from_area"), F.col("lo").alias("to_area"))
    group = members.where("parent_level = 2").groupBy(F.col("child_id").alias("a")).agg(F.min("parent_id").alias("g"))
    of = lambda c: group.select(F.col("a").alias(f"{c}_area"), F.col("g").alias(f"{c}_group"))
    known = folded.join(of("from"), "from_area", "left").join(of("to"), "to_area", "left")
    both = F.col("from_group").isNotNull() & F.col("to_group").isNotNull()
    action = F.when(both & (F.col("from_group") == F.col("to_group")), "already_grouped").when(F.coalesce("from_group", "to_group").isNull() | both, "merge_or_group").otherwise("join_group")
    rows = known.select("from_area", "to_area", action.alias("action"), F.when(action == "join_group", F.coalesce("from_group", "to_group")).alias("to_group"))
    return rows, without_moves(verdicts, rows)


def without_moves(verdicts: DataFrame, area_moves: DataFrame) -> DataFrame:
    """Verdicts without the single moves of areas that move as a whole."""
    rest = verdicts.join(area_moves.select("from_area"), "from_area", "left_anti").select(*verdicts.columns)
    withdrawn = verdicts.join(area_moves.select("from_area"), "from_area", "left_semi").select("object_id", F.lit("OK").alias("verdict"), F.lit(None).cast("long").alias("from_area"), F.lit(None).cast("long").alias("to_area"), F.lit(None).cast("string").alias("proposed"))
    return rest.unionByName(withdrawn)


def unmatched(faulty: DataFrame, dest: DataFrame, pairs: DataFrame, cfg: AuditConfig) -> DataFrame:
    """For identifiers that left (``ident_id``, ``cluster0``), the former companions that they failed to match.

    One row for each: (ident_id, other_id). Rows, not lists, so that no area is too large for it.
    """
    some = faulty.select("ident_id", "cluster0")
    met = some.join(dest.select(F.col("ident_id").alias("other_id"), "cluster0"), "cluster0").where("ident_id <> other_id").select("ident_id", "other_id")
    good = both_ends(pairs.where(F.col("sim") >= int(cfg.threshold * UNIT))).select(F.col("i").alias("ident_id"), F.col("j").alias("other_id"))
    return met.join(good, ["ident_id", "other_id"], "left_anti")


def faulty_identifiers(dest: DataFrame, verdicts: DataFrame) -> DataFrame:
    """Identifiers behind errors: they left their cluster, no move of their stop explains it, and they are no alternative names.

    A stop's own label is at fault if the stop's verdict is ER. A label that the stop has from its area is the
    area's: it counts wherever the stop itself is not to be moved, however many other members keep it.
    """
    still = verdicts.where(F.col("verdict").isin("OK", "ER")).select("object_id", F.col("verdict").alias("judged"))
    left = dest.where("left and not is_alt").join(still, "object_id")
    return left.where("inherited or judged = 'ER'").drop("judged")


def tag_errors(dest: DataFrame, verdicts: DataFrame, pairs: DataFrame, cfg: AuditConfig) -> DataFrame:
    """Tags at fault: whose (a stop's or an area's), key, label, a hint, and how many former companions they failed to match."""
    faulty = faulty_identifiers(dest, verdicts)
    sizes = dest.groupBy("cluster0").agg(F.count(F.lit(1)).alias("size"))
    ends = dest.select("ident_id", "cluster0")
    near = both_ends(pairs.where(F.col("sim") >= int(cfg.threshold * UNIT))).join(faulty.select(F.col("ident_id").alias("i"), F.col("cluster0").alias("ci")), "i")
    matched = near.join(ends.select(F.col("ident_id").alias("j"), F.col("cluster0").alias("cj")), "j").where("ci = cj").groupBy(F.col("i").alias("ident_id")).agg(F.count(F.lit(1)).alias("good"))
    rows = faulty.join(sizes, "cluster0").join(matched, "ident_id", "left")
    lost = F.col("size") - 1 - F.coalesce("good", F.lit(0))
    return rows.select("object_id", "tag_key", "label", "owner_id", "inherited", platform_hint(F.col("label")).alias("hint"), lost.alias("unmatched"))


def area_errors(dest: DataFrame, verdicts: DataFrame) -> DataFrame:
    """Areas with a tag at fault: one of the labels that they pass on left the cluster of a member that itself stays."""
    return faulty_identifiers(dest, verdicts).where("inherited").select(F.col("owner_id").alias("object_id")).distinct()


def rollup_status(objects: DataFrame, members: DataFrame, verdicts: DataFrame, area_moves: DataFrame, faulty_areas: DataFrame) -> DataFrame:
    """Own verdict and colour of every object of all three levels; the colour is the worst of its own and its parts'.

    An area that belongs together with another is MG, and so is a group that should take an area in.
    """
    moves = area_moves.where("action <> 'already_grouped'")
    area = objects.where("level = 1").select("object_id").join(moves.select(F.col("from_area").alias("object_id"), F.lit("MG").alias("mg")), "object_id", "left").join(faulty_areas.withColumn("er", F.lit("ER")), "object_id", "left")
    wider = moves.where("action = 'join_group'").select(F.col("to_group").alias("object_id"), F.lit("MG").alias("mg")).distinct()
    group = objects.where("level = 2").select("object_id").join(wider, "object_id", "left")
    own = (
        verdicts.select("object_id", F.lit(0).alias("level"), "verdict")
        .unionByName(area.select("object_id", F.lit(1).alias("level"), F.coalesce("mg", "er", F.lit("OK")).alias("verdict")))
        .unionByName(group.select("object_id", F.lit(2).alias("level"), F.coalesce("mg", F.lit("OK")).alias("verdict")))
    )
    rank = F.when(F.col("verdict") == "OK", 0).when(F.col("verdict") == "ER", 2).otherwise(1)
    ranked = own.withColumn("rank", rank)
    up1 = members.where("parent_level = 1").join(ranked.select(F.col("object_id").alias("child_id"), "rank"), "child_id").groupBy(F.col("parent_id").alias("object_id")).agg(F.max("rank").alias("below"))
    areas = ranked.join(up1, "object_id", "left").withColumn("worst", F.greatest("rank", F.coalesce("below", F.lit(0)))).drop("below")
    up2 = members.where("parent_level = 2").join(areas.select(F.col("object_id").alias("child_id"), "worst"), "child_id").groupBy(F.col("parent_id").alias("object_id")).agg(F.max("worst").alias("below"))
    full = areas.join(up2, "object_id", "left").withColumn("worst", F.greatest("worst", F.coalesce("below", F.lit(0))))
    colour = F.element_at(F.array(F.lit("fine"), F.lit("suggestion"), F.lit("error")), F.col("worst") + 1)
    return full.select("object_id", "level", "verdict", colour.alias("colour"))


def proposals(verdicts: DataFrame) -> DataFrame:
    """Members of each new area that CR verdicts propose."""
    w = Window.partitionBy("proposed")
    return verdicts.where("verdict = 'CR'").select("proposed", "object_id", F.count(F.lit(1)).over(w).alias("members"))
