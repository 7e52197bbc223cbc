"""Experiment workloads: queries, moving objects, planted rules. All from hashed keys, the same on every run."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.hashing import id_hash, uniform
from ..sources.carriers import point_x, point_y, table

MICRO = 1_000_000


def make_queries(spark: SparkSession, n: int = 100, qrlen: float = 0.15, qtlen: int = 10, t_min: int = 0, t_max: int = 100, seed: int = 1) -> DataFrame:
    """Square windows of side ``qrlen`` and intervals of ``qtlen`` steps, uniform within space and history."""
    if not 0 < qrlen <= 1 or qtlen < 1 or t_max < t_min:
        raise ValueError("a window or interval is reversed or empty")
    q = spark.range(n).select(F.col("id").cast("int").alias("qid"))
    lo = lambda k: uniform("q", str(seed), F.col("qid"), str(k)) * F.lit(1.0 - qrlen)
    q = q.withColumn("x_lo", lo(1)).withColumn("y_lo", lo(2))
    steps = max(1, t_max - t_min + 1 - qtlen + 1)
    q = q.withColumn("t_lo", (F.floor(uniform("q", str(seed), F.col("qid"), "3") * steps) + t_min).cast("int"))
    return q.select("qid", "x_lo", (F.col("x_lo") + qrlen).alias("x_hi"), "y_lo", (F.col("y_lo") + qrlen).alias("y_hi"), "t_lo", (F.col("t_lo") + qtlen - 1).cast("int").alias("t_hi"))


def edge_queries(spark: SparkSession, t_min: int, t_max: int) -> DataFrame:
    """No region, the whole space, one step, the whole history, and an interval past the end."""
    rows = [(1000, 2.0, 3.0, 2.0, 3.0, t_min, t_max), (1001, 0.0, 1.0, 0.0, 1.0, t_min, t_max), (1002, 0.2, 0.6, 0.2, 0.6, t_min, t_min), (1003, 0.0, 0.5, 0.0, 0.5, t_min, t_max), (1004, 0.0, 1.0, 0.0, 1.0, t_max + 1, t_max + 9)]
    return spark.createDataFrame(rows, "qid int, x_lo double, x_hi double, y_lo double, y_hi double, t_lo int, t_hi int")


#: Sites up to which they are the broadcast side of a join.
BROADCAST_SITES = 100_000


def listed(s: DataFrame) -> DataFrame:
    """Sites, broadcast if they are few."""
    return F.broadcast(s) if s.count() <= BROADCAST_SITES else s


def sites(spark: SparkSession, sf_dir: str, kind: str = "supplier", most: int = 10_000) -> DataFrame:
    """``site, ord, x, y``: bases at hashed places, numbered from 0: all suppliers, or the ``most`` parts with the smallest ids."""
    if kind == "supplier":
        s = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("long").alias("site"))
    else:
        s = table(spark, sf_dir, "part").select(F.col("p_partkey").cast("long").alias("site")).distinct().orderBy("site").limit(most)
    s = s.distinct().withColumn("ord", (F.row_number().over(Window.orderBy("site")) - 1).cast("long"))  # a dimension table
    return s.select("site", "ord", uniform("x", F.col("site")).alias("x"), uniform("y", F.col("site")).alias("y"))


def site_regions(s: DataFrame) -> DataFrame:
    return s.select(F.col("site").alias("region_id"), F.col("x").alias("x_lo"), F.col("x").alias("x_hi"), F.col("y").alias("y_lo"), F.col("y").alias("y_hi"))


def legs(planes: DataFrame, s: DataFrame, steps: int = 100, most: int = 40) -> DataFrame:
    """``plane, leg``, both ends and start and length in millionths of a step.

    A plane flies from base to base; the next is a hashed one, never the same.
    Times are whole millionths, so running sums are exact.
    """
    n = s.count()
    pick = lambda leg: id_hash(F.concat_ws(":", F.lit("base"), F.col("plane").cast("string"), leg.cast("string"))) % n
    # base k of a plane, made to differ from base k-1 by a running shift that SQL can repeat: the hashed step is 1..n-1
    step = lambda leg: (id_hash(F.concat_ws(":", F.lit("leg"), F.col("plane").cast("string"), leg.cast("string"))) % max(1, n - 1)) + 1
    l = planes.select("plane", pick(F.lit(0)).alias("first"), F.explode(F.sequence(F.lit(0), F.lit(most - 1))).alias("leg"))
    w = Window.partitionBy("plane").orderBy("leg")
    l = l.withColumn("step", step(F.col("leg"))).withColumn("to", (F.col("first") + F.sum("step").over(w)) % n)
    l = l.withColumn("from", F.coalesce(F.lag("to").over(w), F.col("first")))
    a = s.select(F.col("ord").alias("from"), F.col("x").alias("x0"), F.col("y").alias("y0"))
    b = s.select(F.col("ord").alias("to"), F.col("x").alias("x1"), F.col("y").alias("y1"))
    l = l.join(listed(a), "from").join(listed(b), "to")
    speed = F.lit(0.02) + F.lit(0.02) * uniform("speed", F.col("plane"), F.col("leg"))
    dx, dy = F.col("x1") - F.col("x0"), F.col("y1") - F.col("y0")
    l = l.withColumn("length", F.greatest(F.round(F.sqrt(dx * dx + dy * dy) / speed * MICRO), F.lit(1.0)).cast("long"))
    l = l.withColumn("start", F.coalesce(F.sum("length").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    return l.filter(F.col("start") <= steps * MICRO).select("plane", "leg", "x0", "y0", "x1", "y1", "start", "length")


def trace(spark: SparkSession, sf_dir: str, s: DataFrame, steps: int = 100) -> DataFrame:
    """``t, object_id, x, y, w``: where each plane is at whole steps."""
    c = table(spark, sf_dir, "customer")
    planes = c.select(F.col("c_custkey").cast("long").alias("plane"))
    l = legs(planes, s, steps)
    first = F.ceil(F.col("start") / F.lit(float(MICRO))).cast("int")
    last = F.least((F.ceil((F.col("start") + F.col("length")) / F.lit(float(MICRO))) - 1).cast("int"), F.lit(steps))
    at = l.filter(last >= first).withColumn("t", F.explode(F.sequence(first, last)))
    part = (F.col("t").cast("long") * MICRO - F.col("start")) / F.col("length").cast("double")
    w = c.select(F.col("c_custkey").cast("long").alias("plane"), (F.pmod(F.floor("c_acctbal"), F.lit(100)) + 1).cast("int").alias("w"))
    out = at.select("t", "plane", (F.col("x0") + (F.col("x1") - F.col("x0")) * part).alias("x"), (F.col("y0") + (F.col("y1") - F.col("y0")) * part).alias("y"))
    return out.join(w, "plane").select("t", F.col("plane").alias("object_id"), "x", "y", "w")


def nearest_site(points: DataFrame, s: DataFrame) -> DataFrame:
    """``points`` with ``region_id``: the nearest site, ties to the smaller.

    Space is cut into square blocks, about one a site. Every block lists the
    sites that could be nearest to some point in it: those no farther from the
    block than the nearest site is from its farthest corner. Sites offer
    themselves to blocks up to ``reach`` away; a block whose bound is wider than
    that, where sites are sparse, looks at all of them. Points then need one
    join by block and no search in rings.
    """
    n = max(1, s.count())
    side = max(1, int(n**0.5))
    reach = 3
    spark = s.sparkSession
    own = lambda v: F.least(F.greatest(F.floor(F.col(v) * side), F.lit(0)), F.lit(side - 1)).cast("long")
    around = lambda v: F.explode(F.sequence(F.greatest(own(v) - reach, F.lit(0)), F.least(own(v) + reach, F.lit(side - 1))))
    lo = lambda c: F.col(c) / side
    hi = lambda c: (F.col(c) + 1) / side
    far = lambda b, v: F.greatest(F.abs(F.col(v) - lo(b)), F.abs(F.col(v) - hi(b)))
    near = lambda b, v: F.greatest(lo(b) - F.col(v), F.col(v) - hi(b), F.lit(0.0))

    def rated(df: DataFrame) -> DataFrame:
        return df.withColumn("far", far("bx", "sx") ** 2 + far("by", "sy") ** 2).withColumn("near", near("bx", "sx") ** 2 + near("by", "sy") ** 2)

    named = s.select("site", F.col("x").alias("sx"), F.col("y").alias("sy"))
    offers = rated(named.withColumn("bx", around("sx")).withColumn("by", around("sy")))
    wide = (reach / side) ** 2
    known = offers.groupBy("bx", "by").agg(F.min("far").alias("b")).filter(F.col("b") <= wide).select("bx", "by")
    blocks = spark.range(side * side).select((F.col("id") % side).alias("bx"), F.floor(F.col("id") / side).cast("long").alias("by"))
    sparse = rated(blocks.join(known, ["bx", "by"], "left_anti").join(listed(named), F.lit(True)))
    pairs = offers.join(known, ["bx", "by"], "left_semi").unionByName(sparse)
    bound = pairs.groupBy("bx", "by").agg(F.min("far").alias("bound"))
    offered = pairs.join(bound, ["bx", "by"]).filter(F.col("near") <= F.col("bound") + 1e-12).select("bx", "by", F.struct("site", "sx", "sy").alias("s"))
    offered = offered.groupBy("bx", "by").agg(F.collect_list("s").alias("sites"))
    p = points.withColumn("bx", own("x")).withColumn("by", own("y")).join(offered if n > BROADCAST_SITES else F.broadcast(offered), ["bx", "by"])
    d = lambda e: (e["sx"] - F.col("x")) * (e["sx"] - F.col("x")) + (e["sy"] - F.col("y")) * (e["sy"] - F.col("y"))
    best = F.array_min(F.transform("sites", lambda e: F.struct(d(e).alias("d"), e["site"].alias("site"))))
    return p.withColumn("region_id", best["site"]).drop("bx", "by", "sites")


def assign(points: DataFrame, regions: DataFrame, how: str = "contains") -> DataFrame:
    """``points`` with ``region_id``: the nearest site, or every region that holds the point.

    ``contains`` is a range join on square blocks of the unit square: a region
    is listed in all blocks that it meets.
    """
    if how == "nearest":
        return nearest_site(points, regions)
    side = 32
    index = lambda c: F.least(F.greatest(F.floor(c * side), F.lit(0)), F.lit(side - 1)).cast("int")
    r = regions.withColumn("bx", F.explode(F.sequence(index(F.col("x_lo")), index(F.col("x_hi"))))).withColumn("by", F.explode(F.sequence(index(F.col("y_lo")), index(F.col("y_hi")))))
    p = points.withColumn("bx", index(F.col("x"))).withColumn("by", index(F.col("y")))
    inside = F.col("x").between(F.col("x_lo"), F.col("x_hi")) & F.col("y").between(F.col("y_lo"), F.col("y_hi"))
    return p.join(r, ["bx", "by"]).filter(inside).drop("bx", "by", "x_lo", "x_hi", "y_lo", "y_hi")


def flight(spark: SparkSession, sf_dir: str, s: DataFrame, steps: int = 100) -> DataFrame:
    """``t, region_id, object_id, w``: planes at their nearest bases."""
    return nearest_site(trace(spark, sf_dir, s, steps), s).select("t", "region_id", "object_id", "w")


def planted_rules(s: DataFrame, share: int = 10) -> DataFrame:
    """``r_i, r_j``: disjoint pairs of regions, one for each ``share`` regions, by a hashed order."""
    ranked = s.select("site", (F.row_number().over(Window.orderBy(id_hash(F.concat(F.lit("rule:"), F.col("site").cast("string"))), "site")) - 1).alias("k"))
    n = ranked.count() // share
    pair = ranked.filter(F.col("k") < 2 * n).groupBy(F.floor(F.col("k") / 2).alias("p"))
    return pair.agg(F.min(F.struct("k", "site"))["site"].alias("r_i"), F.max(F.struct("k", "site"))["site"].alias("r_j")).select("r_i", "r_j")


def walks(spark: SparkSession, sf_dir: str, s: DataFrame, rules: DataFrame, steps: int = 100, p: float = 0.9, c: float = 0.9) -> tuple[DataFrame, DataFrame]:
    """``object_id, t, region_id`` of all objects, and ``object_id, t, r_j, due`` of the moves along ``rules``: what no horizon changes."""
    s = s.select("site", (F.row_number().over(Window.orderBy("site")) - 1).cast("long").alias("ord"))  # a dimension table
    n = s.count()
    draw = lambda *k: id_hash(F.concat_ws(":", *[F.lit(x) if isinstance(x, str) else x.cast("string") for x in k]), "md5")
    o, t = F.col("object_id"), F.col("t")
    each = table(spark, sf_dir, "customer").select(F.col("c_custkey").cast("long").alias("object_id")).withColumn("t", F.explode(F.sequence(F.lit(0), F.lit(steps))))
    each = each.withColumn("ord", draw("at", o, t) % n).join(listed(s.select("ord", F.col("site").alias("region_id"))), "ord").drop("ord")
    moves = each.join(listed(rules.select(F.col("r_i").alias("region_id"), "r_j")), "region_id")
    moves = moves.filter((uniform("active", F.col("region_id"), t) < c) & (uniform("follow", o, t) < p))
    return each, moves.select("object_id", "t", "r_j", draw("due", o, t).alias("due"))


def follow(each: DataFrame, moves: DataFrame, horizon: int) -> DataFrame:
    """Observations of ``walks`` whose moves end after 1 to ``horizon`` steps."""
    ends = (F.col("t") + 1 + F.col("due") % horizon).cast("int")
    moves = moves.select("object_id", ends.alias("t"), F.struct("t", "r_j").alias("m")).groupBy("object_id", "t").agg(F.min("m").alias("m"))
    obs = each.join(moves, ["object_id", "t"], "left")
    return obs.select("t", F.coalesce("m.r_j", "region_id").alias("region_id"), "object_id", F.lit(1).alias("w"))


def plant_rules(spark: SparkSession, sf_dir: str, s: DataFrame, rules: DataFrame, horizon: int, steps: int = 100, p: float = 0.9, c: float = 0.9) -> DataFrame:
    """Observations in which objects follow ``rules``.

    At every step an object stands in a hashed region. From a rule's source, in a
    share ``c`` of steps, it goes with chance ``p`` to the target, where it is
    after 1 to ``horizon`` steps; if two such moves end at one step, the one that
    began first counts. All draws are hashes of keys, so there is no state.
    """
    return follow(*walks(spark, sf_dir, s, rules, steps, p, c), horizon)


def garage_and_highway(spark: SparkSession, cars: int = 50, steps: int = 20) -> DataFrame:
    """Two regions with as many cars at every step: region 0 the same ones, region 1 others each time."""
    k = spark.range(cars * steps).select((F.col("id") % steps).cast("int").alias("t"), F.floor(F.col("id") / steps).cast("long").alias("c"))
    stay = k.select("t", F.lit(0).cast("long").alias("region_id"), F.col("c").alias("object_id"), F.lit(1).alias("w"))
    go = k.select("t", F.lit(1).cast("long").alias("region_id"), (F.col("c") + cars * (F.col("t") + 1)).alias("object_id"), F.lit(1).alias("w"))
    return stay.union(go)


def unit_points(df: DataFrame, key: str) -> DataFrame:
    """Keys at the places the carriers give them."""
    return df.withColumn("x", point_x(F.col(key))).withColumn("y", point_y(F.col(key)))
