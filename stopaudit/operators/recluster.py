"""Repair of the grouping: split off identifiers that do not match, then merge clusters in rounds.

Clusters have two names. ``cluster0``, ``cluster1`` and ``cluster_id`` are texts: ``R`` and the area for clusters
of an area, ``O`` and the object for the others, ``I``, object and label for identifiers that were split off. ``k0``
and ``k1`` are the same as numbers; these travel with pairs and edges. Similarities are whole millionths, so sums
are exact and every engine finds the same order.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable, Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from stopaudit.config import UNIT, AuditConfig
from stopaudit.operators.graph import connected_components, cut, discard, store

#: Strict order of merge candidates: similarity, then the smaller key, then the larger.
ORDER = ("ca", "cb")
#: A connected set of matching clusters is solved in one task up to this many clusters and edges, else in distributed rounds.
MOST_CLUSTERS, MOST_EDGES = 20_000, 500_000


def both_ends(pairs: DataFrame, value: str = "sim") -> DataFrame:
    """Every pair from both of its ends: (i, j, value)."""
    return pairs.select(F.col("ia").alias("i"), F.col("ib").alias("j"), value).unionByName(pairs.select(F.col("ib").alias("i"), F.col("ia").alias("j"), value))


def first_key() -> Column:
    """Number of the cluster that the mappers gave an identifier."""
    return F.when(F.col("area_id").isNotNull(), F.shiftleft("area_id", 2)).otherwise(F.shiftleft("object_id", 2).bitwiseOR(F.lit(1)))


def own_key() -> Column:
    """Number of the cluster of an identifier that stands alone."""
    return F.shiftleft("ident_id", 2).bitwiseOR(F.lit(2))


def with_clusters(pairs: DataFrame, idents: DataFrame) -> DataFrame:
    """Pairs with the first cluster (ka, kb) and the alternative-name flag (alt_a, alt_b) of both ends, unless they carry these already."""
    if "ka" in pairs.columns:
        return pairs
    of = lambda e: idents.select(F.col("ident_id").alias(f"i{e}"), F.col("k0").alias(f"k{e}"), F.col("is_alt").alias(f"alt_{e}"))
    return pairs.join(of("a"), "ia").join(of("b"), "ib")


def good_matches(idents: DataFrame, pairs: DataFrame, threshold: float) -> DataFrame:
    """Per identifier how many members of its cluster it matches, and how many of these are alternative names.

    Counting the good pairs is enough: the bad ones are the rest of the cluster, including those beyond
    the radius, so no cluster is ever joined with itself.
    """
    inside = with_clusters(pairs.where(F.col("sim") >= int(threshold * UNIT)), idents).where("ka = kb")
    tall = inside.select(F.explode(F.array(F.struct(F.col("ia").alias("ident_id"), F.col("alt_b").alias("alt")), F.struct(F.col("ib").alias("ident_id"), F.col("alt_a").alias("alt")))).alias("e")).select("e.*")
    return tall.groupBy("ident_id").agg(F.count(F.lit(1)).alias("good"), F.sum(F.col("alt").cast("int")).alias("good_alt"))


def split_outliers(idents: DataFrame, pairs: DataFrame | None, cfg: AuditConfig, good: DataFrame | None = None) -> DataFrame:
    """Identifiers with ``removed``, ``cluster1`` and ``k1``: those that fail half or more of their cluster stand alone. ``good`` is the result of ``good_matches``, if known."""
    if not cfg.split:
        return idents.select("*", F.lit(False).alias("removed"), F.col("cluster0").alias("cluster1"), F.col("k0").alias("k1"))
    sizes = idents.groupBy("k0").agg(F.count(F.lit(1)).alias("size"), F.sum(F.col("is_alt").cast("int")).alias("alts"))
    good = good_matches(idents, pairs, cfg.threshold) if good is None else good
    rows = idents.join(sizes, "k0").join(good, "ident_id", "left").na.fill(0, ["good", "good_alt"])
    others = F.col("size") - 1
    if cfg.alt_scope in ("both", "removal"):  # failed matches with alternative names do not count
        others = others - (F.col("alts") - F.col("is_alt").cast("int") - F.col("good_alt"))
    bad = others - F.col("good")
    removed = (others > 0) & (2 * bad >= others)
    own = F.concat(F.lit("I"), F.col("object_id").cast("string"), F.lit("|"), F.col("label"))
    return rows.select(*idents.columns, removed.alias("removed"), F.when(removed, own).otherwise(F.col("cluster0")).alias("cluster1"), F.when(removed, own_key()).otherwise(F.col("k0")).alias("k1"))


def cluster_table(idents: DataFrame) -> DataFrame:
    """Clusters after the split: number ``k``, name ``c``, size, area they stem from."""
    area = F.when(~F.col("removed"), F.col("area_id"))
    return idents.groupBy(F.col("k1").alias("k"), F.col("cluster1").alias("c")).agg(F.count(F.lit(1)).alias("n"), F.max(area).alias("area"))


def cluster_sums(pairs: DataFrame, idents: DataFrame) -> DataFrame:
    """Pairs of clusters (x, y) that hold pairs of identifiers: their summed and their largest similarity.

    Pairs know their first clusters; only identifiers that were split off have to be looked up.
    """
    gone = idents.where("removed").select("ident_id", "k1")
    of = lambda e: gone.select(F.col("ident_id").alias(f"i{e}"), F.col("k1").alias(f"own_{e}"))
    rows = with_clusters(pairs, idents).select("ia", "ib", "sim", "ka", "kb").join(of("a"), "ia", "left").join(of("b"), "ib", "left")
    a, b = F.coalesce("own_a", "ka"), F.coalesce("own_b", "kb")
    return rows.where(a != b).groupBy(F.least(a, b).alias("x"), F.greatest(a, b).alias("y")).agg(F.sum("sim").alias("total"), F.max("sim").alias("best"))


def named_edges(sums: DataFrame, clusters: DataFrame) -> DataFrame:
    """Edges (ca, cb, total) under the names of the clusters, the smaller name first, with sizes and areas."""
    of = lambda e: clusters.select(F.col("k").alias(e), F.struct("c", "n", "area").alias(f"f{e}"))
    both = sums.join(of("x"), "x").join(of("y"), "y").withColumns({"lo": F.least("fx", "fy"), "hi": F.greatest("fx", "fy")})
    return both.select(
        F.col("lo.c").alias("ca"), F.col("hi.c").alias("cb"), "total", F.col("lo.n").alias("na"), F.col("lo.area").alias("area_a"), F.col("hi.n").alias("nb"), F.col("hi.area").alias("area_b")
    )


def cluster_edges(pairs: DataFrame, idents: DataFrame) -> DataFrame:
    """Summed similarity of every pair of clusters that holds pairs of identifiers, with both sizes and areas."""
    return named_edges(cluster_sums(pairs, idents), cluster_table(idents))


def _with_facts(sums: DataFrame, clusters: DataFrame) -> DataFrame:
    of = lambda e: clusters.select(F.col("c").alias(f"c{e}"), F.col("n").alias(f"n{e}"), F.col("area").alias(f"area_{e}"))
    return sums.join(of("a"), "ca").join(of("b"), "cb")


def candidates(edges: DataFrame, cfg: AuditConfig) -> DataFrame:
    """Edges whose mean similarity reaches the merge threshold; pairs beyond the radius count as zero."""
    mean = F.floor(F.col("total") * 1000.0 / (F.col("na") * F.col("nb")) + 0.5).cast("long")  # billionths
    return edges.withColumn("mean", mean).where(F.col("mean") >= int(cfg.merge_threshold * UNIT) * 1000)


def locally_dominant(edges: DataFrame, patience: int = 6, most_edges: int = MOST_EDGES) -> DataFrame:
    """The merges of one round, equal to a walk down the sorted list in which a cluster merges once at most.

    An edge that ranks first at both of its ends is taken by the walk: nothing before it touches its
    ends. Taken ends leave with all their edges, and what then ranks first is taken next. Work is
    distributed by cluster; the list is never sorted as a whole. Every step takes an edge at least, the best
    of those left. Where similarities fall along a chain, steps take little: after ``patience`` steps, what is
    left is parted into connected sets, and sets of up to ``most_edges`` edges are walked in a task each.
    """
    open_, taken, step = cut(edges), [], 0
    while not open_.isEmpty():
        if step == patience:
            done, open_ = _walk_parts(open_, most_edges)
            taken.append(done)
            step = -4 * patience  # sets too large for a task go on in steps
            continue
        step += 1
        ends = open_.select("ca", "cb", "mean", F.explode(F.array("ca", "cb")).alias("end"))
        best = ends.groupBy("end").agg(F.min_by(F.struct("ca", "cb"), F.struct(-F.col("mean"), F.col("ca"), F.col("cb"))).alias("e"))
        merged = cut(open_.join(best.groupBy("e").count().where("count = 2").select("e.*"), ["ca", "cb"]))
        taken.append(merged)
        gone = merged.select(F.explode(F.array("ca", "cb")).alias("end"))
        open_ = cut(open_.join(gone.select(F.col("end").alias("ca")), "ca", "left_anti").join(gone.select(F.col("end").alias("cb")), "cb", "left_anti").select(*edges.columns))
    out = edges.limit(0)
    for part in taken:
        out = out.unionByName(part.select(*edges.columns))
    return out


def _walk_parts(edges: DataFrame, most_edges: int) -> tuple[DataFrame, DataFrame]:
    """Merges of the connected sets of edges that are small enough for a task, and the edges of the others."""
    number = lambda c: F.xxhash64(c)  # noqa: E731 - sets joined by chance are still walked right, in one task
    parts = connected_components(edges.select(number("ca").alias("a"), number("cb").alias("b")), most_edges)
    rows = cut(edges.withColumn("node", number("ca")).join(parts, "node").drop("node"))
    large = rows.groupBy("component").count().where(F.col("count") > most_edges).select("component")

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, part in whole_groups(batches, "component"):
            taken = walk_round([(r["mean"], r["ca"], r["cb"]) for r in part])
            yield pa.RecordBatch.from_arrays([pa.array([a for _, a, _ in taken], pa.string()), pa.array([b for _, _, b in taken], pa.string())], ["ca", "cb"])

    small = rows.join(large, "component", "left_anti").select("component", "ca", "cb", "mean")
    found = small.repartition("component").sortWithinPartitions("component").mapInArrow(walk, "ca string, cb string")
    return cut(edges.join(found, ["ca", "cb"])), cut(rows.join(large, "component", "left_semi").select(*edges.columns))


def whole_groups(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[tuple[object, list[dict]]]:
    """Rows of each key from batches in which equal keys stand together."""
    held: list[dict] = []
    for batch in batches:
        for row in batch.to_pylist():
            if held and held[-1][key] != row[key]:
                yield held[-1][key], held
                held = []
            held.append(row)
    if held:
        yield held[-1][key], held


def walk_round(rows: list[tuple]) -> list[tuple]:
    """The walk itself, in memory: rows of (mean, ca, cb); the accepted ones in order."""
    used, out = set(), []
    for mean, a, b in sorted(rows, key=lambda r: (-r[0], r[1], r[2])):
        if a not in used and b not in used:
            used |= {a, b}
            out.append((mean, a, b))
    return out


def driver_round(edges: DataFrame) -> DataFrame:
    """Reference form of a round: the list goes to the driver. For small inputs and tests."""
    taken = walk_round([(r["mean"], r.ca, r.cb) for r in edges.select("mean", "ca", "cb").collect()])
    keys = edges.sparkSession.createDataFrame([(a, b) for _, a, b in taken], "ca string, cb string")
    return edges.join(keys, ["ca", "cb"])


def best_only(edges: DataFrame) -> DataFrame:
    """Textbook average linkage: the single best pair of the round."""
    return edges.orderBy(F.col("mean").desc(), "ca", "cb").limit(1)


def winner() -> Column:
    """Which side's key and area a merged cluster keeps: the one with an area, else more identifiers, else the smaller area or key."""
    a_area, b_area = F.col("area_a").isNotNull(), F.col("area_b").isNotNull()
    return (
        F.when(a_area & ~b_area, True).when(b_area & ~a_area, False)
        .when(F.col("na") != F.col("nb"), F.col("na") > F.col("nb"))
        .when(a_area & b_area, F.col("area_a") <= F.col("area_b")).otherwise(F.col("ca") <= F.col("cb"))
    )


def contract(edges: DataFrame, clusters: DataFrame, merges: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Edges, clusters and (old, new) keys after a round. Sums add up, so pairs are never visited again."""
    win = winner()
    moved = merges.select(F.when(win, F.col("cb")).otherwise(F.col("ca")).alias("old"), F.when(win, F.col("ca")).otherwise(F.col("cb")).alias("new"))
    renamed = clusters.join(moved, clusters.c == moved.old, "left").withColumn("k", F.coalesce("new", "c"))
    joined = renamed.groupBy("k").agg(F.sum("n").alias("n"), F.max(F.when(F.col("new").isNull(), F.col("area"))).alias("area")).withColumnRenamed("k", "c")
    sums = edges.select("ca", "cb", "total").join(moved.select(F.col("old").alias("ca"), F.col("new").alias("new_a")), "ca", "left").join(moved.select(F.col("old").alias("cb"), F.col("new").alias("new_b")), "cb", "left")
    a, b = F.coalesce("new_a", "ca"), F.coalesce("new_b", "cb")
    sums = sums.select(F.least(a, b).alias("ca"), F.greatest(a, b).alias("cb"), "total").where("ca <> cb").groupBy("ca", "cb").agg(F.sum("total").alias("total"))
    return _with_facts(sums, joined), joined, moved


NAMES = "cluster1 string, cluster_id string, round int, absorbed int"


def merge_rounds(edges: DataFrame, clusters: DataFrame, cfg: AuditConfig) -> DataFrame:
    """(cluster1, cluster_id, round, absorbed): rounds of merges over all edges until none is left.

    ``round`` is the last one in which the identifiers' cluster took another name, ``absorbed`` the one in which the
    cluster's own name went. Every round that merges has fewer clusters to go on with, so rounds end.
    """
    pick: Callable[[DataFrame], DataFrame] = {"rounds": locally_dominant, "component": locally_dominant, "driver": driver_round, "one": best_only}[cfg.merge_policy]
    edges, clusters = cut(edges), cut(clusters.select("c", "n", "area"))
    names = clusters.select(F.col("c").alias("cluster1"), F.col("c").alias("cluster_id"), F.lit(0).alias("round"), F.lit(None).cast("int").alias("absorbed"))
    number = 0
    while True:
        merges = cut(pick(candidates(edges, cfg)))
        if merges.isEmpty():
            return names
        number += 1
        if cfg.max_rounds is not None and number > cfg.max_rounds:
            raise RuntimeError("merges did not end within max_rounds")
        edges, clusters, moved = contract(edges, clusters, merges)
        edges, clusters, moved = cut(edges), cut(clusters), cut(moved)
        step = names.join(moved.withColumnRenamed("old", "cluster_id"), "cluster_id", "left").join(moved.select(F.col("old").alias("cluster1"), F.lit(number).alias("now")), "cluster1", "left")
        names = cut(step.select("cluster1", F.coalesce("new", "cluster_id").alias("cluster_id"), F.when(F.col("new").isNotNull(), number).otherwise(F.col("round")).alias("round"), F.coalesce("absorbed", "now").alias("absorbed")))


def matching_edges(pairs: DataFrame, idents: DataFrame, clusters: DataFrame, cfg: AuditConfig) -> tuple[DataFrame, DataFrame]:
    """Edges (x, y, total, part) inside connected sets of matching clusters, and (node, component).

    A mean can only reach the threshold if one pair does, and that stays true for sums of clusters. So edges between
    such sets never matter, and a set is merged without looking at the others.
    """
    sums = store(cluster_sums(pairs, idents), "sums")  # where clusters fell apart, as many rows as pairs
    strong = sums.where(F.col("best") >= int(cfg.merge_threshold * UNIT)).select(F.col("x").alias("a"), F.col("y").alias("b"))
    parts = cut(connected_components(strong, MOST_EDGES))
    inner = sums.join(parts.select(F.col("node").alias("x"), F.col("component").alias("part")), "x").join(parts.select(F.col("node").alias("y"), F.col("component").alias("part_y")), "y").where("part = part_y")
    inner = cut(inner.select("x", "y", "total", "part"))
    discard(sums)
    return inner, parts


def merge_clusters(pairs: DataFrame, idents: DataFrame, cfg: AuditConfig, log: list | None = None, most_clusters: int = MOST_CLUSTERS, most_edges: int = MOST_EDGES) -> DataFrame:
    """(cluster1, cluster_id, round, absorbed) of all clusters that can merge: rounds of merges until none is left.

    Connected sets of matching clusters are solved in a task each; rounds of one do not touch another, so the
    result is that of rounds over the whole map. Sets too large for a task, and all with the policies ``rounds``
    and ``driver``, go through distributed rounds.
    """
    clusters = cut(cluster_table(idents))
    edges, parts = matching_edges(pairs, idents, clusters, cfg)
    if cfg.merge_policy == "component":
        sizes = parts.groupBy(F.col("component").alias("part")).count().join(edges.groupBy("part").agg(F.count(F.lit(1)).alias("edges")), "part")
        large = cut(sizes.where((F.col("count") > most_clusters) | (F.col("edges") > most_edges)).select("part"))
        some = large.isEmpty()
        here = edges if some else edges.join(large, "part", "left_anti")
        names = solve_parts(here, parts if some else parts.join(large.withColumnRenamed("part", "component"), "component", "left_anti"), clusters, cfg)
        if not some:
            far = edges.join(large, "part", "left_semi")
            nodes = clusters.join(parts.join(large.withColumnRenamed("part", "component"), "component", "left_semi").select(F.col("node").alias("k")), "k", "left_semi")
            names = names.unionByName(merge_rounds(named_edges(far, clusters), nodes, cfg))
        names = cut(names)
    else:
        nodes = clusters.join(parts.select(F.col("node").alias("k")), "k", "left_semi")
        names = merge_rounds(named_edges(edges, clusters), nodes, cfg)
    log_rounds(names, log)
    return names


def log_rounds(names: DataFrame, log: list | None) -> None:
    """Add the number of merges of each round."""
    if log is not None:  # as many rows as there were rounds
        log += [r.n for r in names.where("absorbed is not null").groupBy("absorbed").agg(F.count(F.lit(1)).alias("n")).orderBy("absorbed").collect()] + [0]


PART = "part long, x long, y long, total long, c string, n long, area long"


def solve_parts(edges: DataFrame, parts: DataFrame, clusters: DataFrame, cfg: AuditConfig) -> DataFrame:
    """Names after all rounds, each connected set in memory of one task; many sets share a task."""
    bound = int(cfg.merge_threshold * UNIT) * 1000
    facts = clusters.join(parts.select(F.col("node").alias("k"), F.col("component").alias("part")), "k")
    none = lambda kind, name: F.lit(None).cast(kind).alias(name)
    rows = facts.select("part", F.col("k").alias("x"), none("long", "y"), none("long", "total"), "c", "n", "area").unionByName(
        edges.select("part", "x", "y", "total", none("string", "c"), none("long", "n"), none("long", "area"))
    )

    def solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: list[tuple] = []
        for _, part in whole_groups(batches, "part"):
            nodes = {r["x"]: (r["c"], r["n"], r["area"]) for r in part if r["y"] is None}
            size, area = {c: n for c, n, _ in nodes.values()}, {c: a for c, _, a in nodes.values()}
            total = {}
            for r in part:
                if r["y"] is not None:
                    a, b = nodes[r["x"]][0], nodes[r["y"]][0]
                    total[min(a, b), max(a, b)] = r["total"]
            out += merge_in_memory(size, area, total, bound)
            if len(out) > 10_000:
                yield _name_rows(out)
                out = []
        if out:
            yield _name_rows(out)

    return rows.repartition("part").sortWithinPartitions("part").mapInArrow(solve, NAMES)


def _name_rows(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.string(), pa.string(), pa.int32(), pa.int32())
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], [x.split()[0] for x in NAMES.split(", ")])


def merge_in_memory(size: dict, area: dict, total: dict, bound: int) -> list[tuple]:
    """Rounds of merges over the edges of one connected set: (cluster1, cluster_id, round, absorbed) of its clusters."""
    name, last, absorbed = {c: c for c in size}, dict.fromkeys(size, 0), {}
    members = {c: [c] for c in size}
    number = 0
    while True:
        number += 1
        rows = [(int((t * 1000.0) / (size[a] * size[b]) + 0.5), a, b) for (a, b), t in total.items()]
        taken = walk_round([r for r in rows if r[0] >= bound])
        if not taken:
            break
        moved = {}
        for _, a, b in taken:
            x, y = area[a] is not None, area[b] is not None
            first = x if x != y else (size[a] > size[b] if size[a] != size[b] else (area[a] <= area[b] if x else a <= b))
            old, new = (b, a) if first else (a, b)
            moved[old] = new
            absorbed[old] = number
            size[new] += size.pop(old)
            area.pop(old)
            for c in members[old]:
                name[c], last[c] = new, number
            members[new] += members.pop(old)
        sums: dict = {}
        for (a, b), t in total.items():
            a, b = moved.get(a, a), moved.get(b, b)
            if a != b:
                key = (a, b) if a < b else (b, a)
                sums[key] = sums.get(key, 0) + t
        total = sums
    return [(c, name[c], last[c], absorbed.get(c)) for c in name]


def merge_one_by_one(pairs: DataFrame, idents: DataFrame, cfg: AuditConfig) -> DataFrame:
    """Textbook average linkage to its end: a connected set merges its single best pair a round.

    Sets do not touch each other, so this is the clustering of one best pair of all; rounds count within a set. A set
    is held by one task: this baseline has no other way.
    """
    clusters = cut(cluster_table(idents))
    edges, _ = matching_edges(pairs, idents, clusters, cfg)
    inner = named_edges(edges, clusters).join(edges_parts(edges, clusters), "ca")
    bound = int(cfg.merge_threshold * UNIT) * 1000

    def solve(part: pd.DataFrame) -> pd.DataFrame:
        return merge_best_pairs(part, bound)

    return inner.groupBy("part").applyInPandas(solve, NAMES)


def edges_parts(edges: DataFrame, clusters: DataFrame) -> DataFrame:
    """Connected set (part) of every cluster name (ca) that has edges."""
    ends = edges.select("part", F.explode(F.array("x", "y")).alias("k")).distinct()
    return ends.join(clusters.select("k", F.col("c").alias("ca")), "k").select("ca", "part")


def merge_best_pairs(part: pd.DataFrame, bound: int) -> pd.DataFrame:
    """Average linkage over the edges of one connected set, in memory: the best pair of a round merges, until none reaches the bound."""
    size, area, total = {}, {}, {}
    for r in part.itertuples(index=False):
        for c, n, a in ((r.ca, r.na, r.area_a), (r.cb, r.nb, r.area_b)):
            size[c], area[c] = int(n), None if pd.isna(a) else int(a)
        total.setdefault(r.ca, {})[r.cb] = total.setdefault(r.cb, {})[r.ca] = int(r.total)
    mean = lambda a, b: int((total[a][b] * 1000.0) / (size[a] * size[b]) + 0.5)
    queue = [(-m, a, b) for a, mates in total.items() for b in mates if a < b and (m := mean(a, b)) >= bound]
    heapq.heapify(queue)
    into, last, number = {}, dict.fromkeys(size, 0), 0
    while queue:
        value, a, b = heapq.heappop(queue)
        if a in into or b in into or b not in total[a] or mean(a, b) != -value:
            continue
        number += 1
        x, y = area[a] is not None, area[b] is not None
        first = x if x != y else (size[a] > size[b] if size[a] != size[b] else (area[a] <= area[b] if x else a <= b))
        old, new = (b, a) if first else (a, b)
        into[old] = (new, number)
        size[new] += size[old]
        for c, t in total.pop(old).items():
            del total[c][old]
            if c != new:
                total[new][c] = total[c][new] = total[new].get(c, 0) + t
        for c in total[new]:
            p, q = min(c, new), max(c, new)
            if (m := mean(p, q)) >= bound:
                heapq.heappush(queue, (-m, p, q))
    name = {}
    for c in size:
        at = c
        while at in into:
            at, last[c] = into[at]
        name[c] = at
    gone = pd.array([into[c][1] if c in into else None for c in name], dtype="Int32")
    return pd.DataFrame({"cluster1": list(name), "cluster_id": list(name.values()), "round": [last[c] for c in name], "absorbed": gone})


def recluster(idents: DataFrame, pairs: DataFrame, cfg: AuditConfig, log: list | None = None) -> DataFrame:
    """Identifiers with ``removed``, ``cluster1``, ``cluster_id``, ``round`` and ``dest_area``, the area their cluster now stems from."""
    if not cfg.recluster:
        same = [F.col("cluster0").alias("cluster1"), F.col("k0").alias("k1"), F.col("cluster0").alias("cluster_id")]
        return idents.select("*", F.lit(False).alias("removed"), *same, F.lit(0).alias("round"), F.lit(None).cast("int").alias("absorbed"), F.col("area_id").alias("dest_area"))
    pairs = with_clusters(pairs, idents)
    parted = cut(split_outliers(idents, pairs, cfg))
    names = merge_one_by_one(pairs, parted, cfg) if cfg.merge_policy == "one" else merge_clusters(pairs, parted, cfg, log)
    return with_names(parted, names)


def with_names(parted: DataFrame, names: DataFrame) -> DataFrame:
    """Identifiers with what merges made of their clusters."""
    rows = parted.join(names, "cluster1", "left").withColumns({"cluster_id": F.coalesce("cluster_id", "cluster1"), "round": F.coalesce("round", F.lit(0))})
    # a cluster's key tells its area: the surviving side of every merge keeps both
    area = F.when(F.col("cluster_id").startswith("R"), F.expr("try_cast(substring(cluster_id, 2) as bigint)"))
    return rows.withColumn("dest_area", area)


def single_linkage(pairs: DataFrame, idents: DataFrame, threshold: float) -> DataFrame:
    """Baseline: connected components of the pairs at the threshold; (ident_id, component)."""
    strong = pairs.where(F.col("sim") >= int(threshold * UNIT)).select(F.col("ia").alias("a"), F.col("ib").alias("b"))
    found = connected_components(strong)
    return idents.select("ident_id").join(found.withColumnRenamed("node", "ident_id"), "ident_id", "left").select("ident_id", F.coalesce("component", "ident_id").alias("component"))


def rank_matches(pairs: DataFrame, k: int) -> DataFrame:
    """The k best matches of each identifier."""
    w = Window.partitionBy("i").orderBy(F.col("sim").desc(), "j")
    return both_ends(pairs).withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)
