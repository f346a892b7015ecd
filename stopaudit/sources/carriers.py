"""Map objects and memberships derived from the given tables.

Every carrier yields ``objects`` (object_id, level, kind, extract, tags, x, y) and ``members`` (parent_id,
child_id, parent_level, child_level). Areas and groups get identifiers of their own ranges.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

AREA, GROUP = 1_000_000_000, 2_000_000_000


def load_table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A given table, pruned to the columns asked for."""
    table = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return table.select(*columns) if columns else table


def _tags(**values: Column) -> Column:
    """Map of tags without the null ones."""
    pairs = [x for k, v in values.items() for x in (F.lit(k), v.cast("string"))]
    return F.map_filter(F.create_map(*pairs), lambda _, v: v.isNotNull())


def town_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per stop with its station's facts and the planted defect."""
    p = load_table(spark, sf_dir, "part", "p_partkey", "p_name", "p_type", "p_brand", "p_size")
    p = p.select(
        F.col("p_partkey").alias("k"), F.expr("p_partkey div 4").alias("s"), (F.col("p_partkey") % 4).cast("int").alias("slot"),
        F.col("p_size").alias("d"), F.concat_ws(" ", "p_name", F.lower("p_type")).alias("own_nm"), F.lower("p_brand").alias("brand"),
    )
    station = p.where("slot = 0").select("s", F.col("d").alias("ad"), F.col("own_nm").alias("nm"), F.col("brand").alias("area_brand"))
    after = station.select((F.col("s") - 1).alias("s"), F.col("ad").alias("next_ad"), F.col("nm").alias("next_nm"))
    rows = p.join(station, "s").join(after, "s", "left").drop("own_nm")
    has = ~F.col("ad").between(11, 20)
    next_has = F.coalesce(has & ~F.col("next_ad").between(11, 20), F.lit(False))
    own = F.when(~has, None).when(F.col("ad").between(21, 23) & (F.col("slot") >= 2), 2 * F.col("s") + 1).otherwise(2 * F.col("s"))
    area = F.when(F.col("d") == 4, None).when(F.col("d").isin(3, 8) & next_has, 2 * (F.col("s") + 1)).otherwise(own)
    planted = (
        F.when(~has, "CR").when(F.col("ad").between(21, 23), "MG").when(F.col("d") == 1, "ER").when((F.col("d") == 2) & F.col("next_nm").isNotNull(), "ER")
        .when((F.col("d") == 3) & next_has, "MV").when((F.col("d") == 8) & next_has, "ER").when(F.col("d") == 4, "GR").when(F.col("d") == 7, "DL").otherwise("OK")
    )
    away = (F.col("d") == 7).cast("int")
    return rows.select(
        "k", "s", "slot", "d", "ad", "nm", "next_nm", "brand", "area_brand", area.alias("area"), planted.alias("planted"),
        ((F.col("s") % 40) * 700 + (F.col("slot") % 2) * 60 + away * 5000).cast("double").alias("x"),
        (F.expr("s div 40") * 700 + F.expr("slot div 2") * 40 + away * 900000).cast("double").alias("y"),
    )


def town(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Stations with planted defects."""
    p = town_parts(spark, sf_dir)
    name = F.when(F.col("d") == 1, F.concat(F.lit("Track "), (F.col("k") % 20).cast("string"), F.lit("b"))).when(F.col("d") == 6, F.concat(F.substring("nm", 1, 1), F.expr("substring(nm, 3)"))).otherwise(F.col("nm"))
    kind = F.element_at(F.array(*[F.lit(v) for v in ("stop_position", "platform", "stop", "station")]), F.col("slot") + 1)
    stops = p.select(
        F.col("k").alias("object_id"), F.lit(0).alias("level"), F.lit("node").alias("kind"), F.lit("town").alias("extract"),
        _tags(
            public_transport=kind, name=name, short_name=F.when(F.col("d") == 2, F.col("next_nm")),
            official_name=F.when((F.col("d") == 3) | F.col("ad").between(36, 37), F.concat("nm", F.lit(" stop"))), alt_name=F.when(F.col("d") == 5, F.col("brand")),
        ).alias("tags"), "x", "y",
    )
    station = p.where("slot = 0 and not (ad between 11 and 20)").select("s", "ad", "nm", "area_brand")
    # areas with an alternative name, and areas that are named like a platform
    area_name = F.when(F.col("ad").between(36, 37), F.concat(F.lit("Platform "), (F.col("s") % 9 + 1).cast("string"))).otherwise(F.col("nm"))
    area_tags = _tags(public_transport=F.lit("stop_area"), name=area_name, alt_name=F.when(F.col("ad").between(31, 33), F.col("area_brand")))
    halves = F.when(F.col("ad").between(21, 23), F.array(2 * F.col("s"), 2 * F.col("s") + 1)).otherwise(F.array(2 * F.col("s")))
    areas = station.select("s", "ad", area_tags.alias("tags"), F.explode(halves).alias("a"), ((F.col("s") % 40) * 700).cast("double").alias("x"), (F.expr("s div 40") * 700).cast("double").alias("y"))
    area_rows = areas.select((F.col("a") + AREA).alias("object_id"), F.lit(1).alias("level"), F.lit("relation").alias("kind"), F.lit("town").alias("extract"), "tags", "x", "y")
    in_group = F.col("ad").between(24, 30) | (F.col("ad").between(21, 23) & (F.col("s") % 2 == 0) & (F.col("a") % 2 == 0))
    links = areas.where(in_group).select(F.expr("s div 8").alias("g"), "a", "x", "y")
    groups = links.groupBy("g").agg(F.min("x").alias("x"), F.min("y").alias("y"))
    group_rows = groups.select((F.col("g") + GROUP).alias("object_id"), F.lit(2).alias("level"), F.lit("relation").alias("kind"), F.lit("town").alias("extract"), _tags(public_transport=F.lit("stop_area_group")).alias("tags"), "x", "y")
    members = (
        p.where("area is not null").select((F.col("area") + AREA).alias("parent_id"), F.col("k").alias("child_id"), F.lit(1).alias("parent_level"), F.lit(0).alias("child_level"))
        .unionByName(links.select((F.col("g") + GROUP).alias("parent_id"), (F.col("a") + AREA).alias("child_id"), F.lit(2).alias("parent_level"), F.lit(1).alias("child_level")))
    )
    return stops.unionByName(area_rows).unionByName(group_rows), members


def town_shapes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shape of every stop (object_id, geom): one in ten is a triangle around its station, one in ten a line through it, the others points."""
    at = lambda dx, dy: F.struct((F.col("x") + dx).alias("x"), (F.col("y") + dy).alias("y"))
    k = F.col("k") % 10
    kind = F.when(k == 0, "polygon").when(k == 5, "line").otherwise("point")
    pts = F.when(k == 0, F.array(at(-30, -30), at(200, -10), at(-10, 200))).when(k == 5, F.array(at(-20, 10), at(300, 40))).otherwise(F.array(at(0, 0)))
    return town_parts(spark, sf_dir).select(F.col("k").alias("object_id"), F.struct(kind.alias("kind"), pts.alias("pts")).alias("geom"))


def shaped_town(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """The town with lines and areas among its stops."""
    objects, members = town(spark, sf_dir)
    return objects.join(town_shapes(spark, sf_dir), "object_id", "left"), members


def town_truth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Planted verdict of every stop."""
    return town_parts(spark, sf_dir).select(F.col("k").alias("object_id"), "planted", "d")


def metro(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Volume carrier: order lines as stops, orders as areas, customers as groups."""
    part = load_table(spark, sf_dir, "part", "p_partkey", "p_name", "p_type")
    n = part.count()
    names = part.select(F.col("p_partkey").alias("pk"), F.concat_ws(" ", "p_name", F.lower("p_type")).alias("nm"))
    lines = load_table(spark, sf_dir, "lineitem", "l_orderkey", "l_linenumber", "l_quantity")
    lines = lines.groupBy("l_orderkey", "l_linenumber").agg(F.min("l_quantity").alias("q"))
    orders = load_table(spark, sf_dir, "orders", "o_orderkey", "o_custkey").join(lines.select(F.col("l_orderkey").alias("o_orderkey")).distinct(), "o_orderkey")
    lines = lines.withColumn("pk", F.pmod("l_orderkey", F.lit(n))).join(F.broadcast(names), "pk") if n <= 1_000_000 else lines.withColumn("pk", F.pmod("l_orderkey", F.lit(n))).join(names, "pk")
    code = F.col("q").cast("int")
    label = F.when(code == 1, F.concat(F.lit("Track "), F.col("l_linenumber").cast("string"))).when(code == 6, F.concat(F.substring("nm", 1, 1), F.expr("substring(nm, 3)"))).otherwise(F.col("nm"))
    stops = lines.select(
        (F.col("l_orderkey") * 10 + F.col("l_linenumber")).alias("object_id"), F.lit(0).alias("level"), F.lit("node").alias("kind"), F.lit("metro").alias("extract"),
        _tags(public_transport=F.lit("platform"), name=label).alias("tags"),
        ((F.col("l_orderkey") % 400) * 700 + (F.col("l_linenumber") % 2) * 60).cast("double").alias("x"),
        (F.expr("l_orderkey div 400") * 700 + F.expr("l_linenumber div 2") * 40).cast("double").alias("y"),
    )
    named = orders.withColumn("pk", F.pmod("o_orderkey", F.lit(n))).join(names, "pk")
    areas = named.select(
        (F.col("o_orderkey") + AREA).alias("object_id"), F.lit(1).alias("level"), F.lit("relation").alias("kind"), F.lit("metro").alias("extract"),
        _tags(public_transport=F.lit("stop_area"), name=F.col("nm")).alias("tags"),
        ((F.col("o_orderkey") % 400) * 700).cast("double").alias("x"), (F.expr("o_orderkey div 400") * 700).cast("double").alias("y"),
    )
    groups = orders.select("o_custkey").distinct().select((F.col("o_custkey") + GROUP).alias("object_id"), F.lit(2).alias("level"), F.lit("relation").alias("kind"), F.lit("metro").alias("extract"), _tags(public_transport=F.lit("stop_area_group")).alias("tags"), F.lit(0.0).alias("x"), F.lit(0.0).alias("y"))
    loose = code.between(11, 20)
    members = (
        lines.where(~loose).select((F.col("l_orderkey") + AREA).alias("parent_id"), (F.col("l_orderkey") * 10 + F.col("l_linenumber")).alias("child_id"), F.lit(1).alias("parent_level"), F.lit(0).alias("child_level"))
        .unionByName(orders.select((F.col("o_custkey") + GROUP).alias("parent_id"), (F.col("o_orderkey") + AREA).alias("child_id"), F.lit(2).alias("parent_level"), F.lit(1).alias("child_level")))
    )
    return stops.unionByName(areas).unionByName(groups), members


def admin(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Real three-level tree: suppliers and customers, nations, regions."""
    s = load_table(spark, sf_dir, "supplier", "s_suppkey", "s_name", "s_nationkey").select(F.col("s_suppkey").alias("key"), F.col("s_suppkey").alias("id"), F.col("s_name").alias("nm"), F.col("s_nationkey").alias("nk"))
    c = load_table(spark, sf_dir, "customer", "c_custkey", "c_name", "c_nationkey").select(F.col("c_custkey").alias("key"), (F.col("c_custkey") + 10 * AREA).alias("id"), F.col("c_name").alias("nm"), F.col("c_nationkey").alias("nk"))
    leaves = s.unionByName(c)
    n = load_table(spark, sf_dir, "nation", "n_nationkey", "n_name", "n_regionkey")
    r = load_table(spark, sf_dir, "region", "r_regionkey", "r_name")
    cx, cy = lambda k: (k % 5) * 50000, lambda k: F.floor(k / 5) * 50000
    lit = lambda level, kind: (F.lit(level).alias("level"), F.lit(kind).alias("kind"), F.lit("admin").alias("extract"))
    rows = leaves.select(F.col("id").alias("object_id"), *lit(0, "node"), _tags(public_transport=F.lit("station"), name=F.col("nm")).alias("tags"), (cx(F.col("nk")) + (F.col("key") % 30) * 20).cast("double").alias("x"), (cy(F.col("nk")) + (F.col("key") % 17) * 20).cast("double").alias("y"))
    areas = n.select((F.col("n_nationkey") + AREA).alias("object_id"), *lit(1, "relation"), _tags(public_transport=F.lit("stop_area"), name=F.col("n_name")).alias("tags"), cx(F.col("n_nationkey")).cast("double").alias("x"), cy(F.col("n_nationkey")).cast("double").alias("y"))
    groups = r.select((F.col("r_regionkey") + GROUP).alias("object_id"), *lit(2, "relation"), _tags(public_transport=F.lit("stop_area_group"), name=F.col("r_name")).alias("tags"), F.lit(0.0).alias("x"), F.lit(0.0).alias("y"))
    members = leaves.select((F.col("nk") + AREA).alias("parent_id"), F.col("id").alias("child_id"), F.lit(1).alias("parent_level"), F.lit(0).alias("child_level")).unionByName(
        n.select((F.col("n_regionkey") + GROUP).alias("parent_id"), (F.col("n_nationkey") + AREA).alias("child_id"), F.lit(2).alias("parent_level"), F.lit(1).alias("child_level"))
    )
    return rows.unionByName(areas).unionByName(groups), members


def web(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages as objects with several labels each; the host is the area."""
    p = load_table(spark, sf_dir, "pages", "page_id", "url", "html")
    part = lambda pattern, c="html": F.nullif(F.trim(F.regexp_extract(c, pattern, 1)), F.lit(""))
    return p.select(
        F.col("page_id").alias("object_id"), F.regexp_extract("url", "://([^/]+)", 1).alias("host"),
        _tags(
            public_transport=F.lit("stop"), name=part("<title>([^<]*)</title>"), official_name=part("<h1>([^<]*)</h1>"),
            short_name=part("://[^?#]*/([^/?#]+)", "url"), alt_name=part("<nav><ul><li><a [^>]*>([^<]*)</a>"),
        ).alias("tags"),
        ((F.col("page_id") * 137) % 8000).cast("double").alias("x"), ((F.col("page_id") * 59) % 8000).cast("double").alias("y"),
    )


def text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents as objects; first and second line are labels (whole lines), language and source the area."""
    d = load_table(spark, sf_dir, "documents", "doc_id", "text", "lang", "source", "n_chars")
    lines = F.split("text", "\n")
    head = lambda i: F.nullif(F.trim(F.get(lines, F.lit(i))), F.lit(""))
    step = F.expr("n_chars div 40")
    return d.select(
        F.col("doc_id").alias("object_id"), F.concat("lang", "source").alias("area"), head(0).alias("name"), head(1).alias("alt_name"), F.col("text"),
        ((step * 1370) % 16000 + (F.col("doc_id") % 7) * 10).cast("double").alias("x"), ((step * 590) % 16000 + (F.col("doc_id") % 5) * 10).cast("double").alias("y"),
    )


def cloud(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vectors as points of uneven density."""
    e = load_table(spark, sf_dir, "embeddings", "vec_id", "embedding", "label")
    at = lambda i: F.round((F.col("embedding")[i].cast("double") + F.lit(0.6)) * 10000)
    return e.select(F.col("vec_id").alias("object_id"), F.concat(F.lit("c"), F.col("label").cast("string")).alias("label"), F.col("label").cast("long").alias("area_id"), at(0).alias("x"), at(1).alias("y"))


#: What an event of a type does to a stop.
ACTIONS = {"signup": "create", "click": "retag", "purchase": "regroup", "error": "delete", "view": "none"}


def edits(events: DataFrame, n_part: int) -> DataFrame:
    """Edits of town stops from the event table (batch or stream); ``target`` is the area that a regroup leads to and whose name a retag gives."""
    action = F.coalesce(*[F.when(F.col("event_type") == k, F.lit(v)) for k, v in ACTIONS.items()])
    k = F.get_json_object("props", "$.k").cast("long")
    stop = F.pmod(F.col("user_id") * 100 + k, F.lit(n_part))
    rows = events.select("event_id", "ts", "user_id", action.alias("action"), stop.alias("object_id"), k.alias("k"))
    return rows.withColumn("target", F.expr(f"{AREA} + 2 * (object_id div 4)"))


#: Carriers with objects and memberships, by name.
CARRIERS = {"town": town, "metro": metro, "admin": admin, "shaped_town": shaped_town}
