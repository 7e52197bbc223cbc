"""Observations and regions from the given tables.

``observations``: t INT, region_id LONG, object_id LONG, w INT.
``regions``: region_id LONG, x_lo, x_hi, y_lo, y_hi DOUBLE.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

START = "2024-01-01"
SHIP_START = (1995, 1)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_observations(spark: SparkSession, path: str, fmt: str = "parquet", **options) -> DataFrame:
    """Observations in any format, with the schema declared."""
    reader = spark.read.format(fmt).options(**options)
    return reader.load(path) if fmt in ("parquet", "orc") else reader.schema("t int, region_id long, object_id long, w int").load(path)


def write_observations(obs: DataFrame, path: str, bucket: int = 10, fmt: str = "parquet") -> None:
    """Partitioned by time bucket and sorted by step: an interval reads its buckets alone."""
    from ..operators.exact import steps_to_buckets

    steps_to_buckets(obs, bucket).repartition("t_bucket").sortWithinPartitions("t").write.partitionBy("t_bucket").format(fmt).save(path)


def write_bucketed(obs: DataFrame, name: str, buckets: int = 64) -> None:
    """A table bucketed by region: cell building and joins by region need no shuffle."""
    obs.write.bucketBy(buckets, "region_id").sortBy("region_id", "t").saveAsTable(name)


def day(ts: Column, start: str = START) -> Column:
    return F.datediff(ts, F.lit(start).cast("date")).cast("int")


def hour(ts: Column, start: str = START) -> Column:
    t = ts.cast("timestamp_ntz")
    return (F.datediff(t, F.lit(start).cast("date")) * 24 + F.hour(t)).cast("int")


def month(ts: Column) -> Column:
    return ((F.year(ts) - SHIP_START[0]) * 12 + F.month(ts) - SHIP_START[1]).cast("int")


def click(spark: SparkSession, sf_dir: str, step: str = "day", region: str = "lattice") -> DataFrame:
    """Users in lattice cells (or event types) by day or hour."""
    e = table(spark, sf_dir, "events")
    return click_rows(e, step, region)


def click_rows(e: DataFrame, step: str = "day", region: str = "lattice") -> DataFrame:
    place = F.get_json_object("props", "$.k").cast("long")
    if region == "event_type":
        place = type_id(F.col("event_type"))
    elif region == "type_quadrant":
        quadrant = F.when(place % 10 >= 5, 1).otherwise(0) + F.when(place >= 50, 2).otherwise(0)
        place = type_id(F.col("event_type")) * 4 + quadrant
    t = {"day": day, "hour": hour}[step](F.col("ts"))
    return e.select(t.alias("t"), place.cast("long").alias("region_id"), F.col("user_id").alias("object_id"), (F.col("user_id") % 50 + 1).cast("int").alias("w"))


def type_id(c: Column) -> Column:
    """A small number of an event type: the place of its first letter in the alphabet."""
    return (F.ascii(c) - F.lit(97)).cast("long")


def lattice_regions(spark: SparkSession, side: int = 10) -> DataFrame:
    """``side`` x ``side`` cells of the unit square, cell k at (k mod side, k div side)."""
    k = spark.range(side * side)
    kx, ky = F.col("id") % side, F.floor(F.col("id") / side)
    return k.select(F.col("id").alias("region_id"), (kx / side).alias("x_lo"), ((kx + 1) / side).alias("x_hi"), (ky / side).alias("y_lo"), ((ky + 1) / side).alias("y_hi"))


def point_x(key: Column) -> Column:
    return (key * 433 % 1009) / F.lit(1009.0)


def point_y(key: Column) -> Column:
    return (key * 761 % 1013) / F.lit(1013.0)


def supplier_regions(spark: SparkSession, sf_dir: str, half: float = 0.0) -> DataFrame:
    """Suppliers as points of the unit square, or as overlapping squares of half-side ``half``."""
    s = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("region_id"))
    x, y = point_x(F.col("region_id")), point_y(F.col("region_id"))
    return s.select("region_id", (x - half).alias("x_lo"), (x + half).alias("x_hi"), (y - half).alias("y_lo"), (y + half).alias("y_hi"))


def ship(spark: SparkSession, sf_dir: str, step: str = "month", weight: str = "size") -> DataFrame:
    """Parts at suppliers by month, week or day of shipping; weight: size, price, or 1."""
    l = table(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", "l_shipdate")
    t = {"month": month(F.col("l_shipdate")), "day": day(F.col("l_shipdate"), "1995-01-01"), "week": F.floor(day(F.col("l_shipdate"), "1995-01-01") / 7).cast("int")}[step]
    obs = l.select(t.alias("t"), F.col("l_suppkey").alias("region_id"), F.col("l_partkey").alias("object_id"))
    if weight == "one":
        return obs.withColumn("w", F.lit(1))
    p = table(spark, sf_dir, "part")
    w = F.col("p_size").cast("int") if weight == "size" else F.floor("p_retailprice").cast("int")
    return obs.join(p.select(F.col("p_partkey").alias("object_id"), w.alias("w")), "object_id").select("t", "region_id", "object_id", "w")


def tour(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers at suppliers by month of order: the supplier of an order's lowest line, ties to the lowest supplier."""
    first = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.min(F.struct("l_linenumber", "l_suppkey")).alias("m"))
    o = table(spark, sf_dir, "orders").join(first, F.col("o_orderkey") == F.col("l_orderkey"))
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), (F.pmod(F.floor("c_acctbal"), F.lit(100)) + 1).cast("int").alias("w"))
    return o.join(c, "o_custkey").select(month(F.col("o_orderdate")).alias("t"), F.col("m.l_suppkey").alias("region_id"), F.col("o_custkey").alias("object_id"), "w")
