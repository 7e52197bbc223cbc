"""Exact answers and other baselines: what the sketches are compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .cells import regions_of


def matching(obs: DataFrame, regions: DataFrame, queries: DataFrame, predicate: str = "intersects") -> DataFrame:
    """``qid`` and the observations of the query's regions within its interval."""
    hit = regions_of(regions, queries, predicate)
    rows = obs.filter("object_id IS NOT NULL").join(hit, "region_id")
    return rows.filter(F.col("t").between(F.col("q_t_lo"), F.col("q_t_hi"))).drop("q_t_lo", "q_t_hi")


def exact_distinct_count(obs: DataFrame, regions: DataFrame, queries: DataFrame, predicate: str = "intersects") -> DataFrame:
    """``qid, exact``: the relational way: the interval's tuples, the window's regions, distinct objects."""
    n = matching(obs, regions, queries, predicate).groupBy("qid").agg(F.countDistinct("object_id").alias("exact"))
    return queries.select("qid").join(n, "qid", "left").na.fill(0)


def exact_distinct_sum(obs: DataFrame, regions: DataFrame, queries: DataFrame, predicate: str = "intersects", mode: str = "record") -> DataFrame:
    """``qid, exact``: the sum of w over distinct (object, w), or of each object's largest w."""
    rows = matching(obs, regions, queries, predicate).select("qid", "object_id", "w")
    if mode == "record":
        rows = rows.dropDuplicates(["qid", "object_id", "w"])
    else:
        rows = rows.groupBy("qid", "object_id").agg(F.max("w").alias("w"))
    n = rows.groupBy("qid").agg(F.sum("w").alias("exact"))
    return queries.select("qid").join(n, "qid", "left").na.fill(0)


def exact_ids(obs: DataFrame, regions: DataFrame, queries: DataFrame) -> DataFrame:
    """``qid, object_id``: the matching objects themselves, the linear-space answer."""
    return matching(obs, regions, queries).select("qid", "object_id").distinct()


def approx_distinct_count(obs: DataFrame, regions: DataFrame, queries: DataFrame, rsd: float = 0.05) -> DataFrame:
    """``qid, estimate`` by the engine's own approximate distinct count over the raw tuples."""
    n = matching(obs, regions, queries).groupBy("qid").agg(F.approx_count_distinct("object_id", rsd).alias("estimate"))
    return queries.select("qid").join(n, "qid", "left").na.fill(0)


def cube_distinct(obs: DataFrame, hierarchy: list[str], how: str = "cube") -> DataFrame:
    """Distinct objects along a predefined hierarchy of columns, by ``cube`` or ``rollup``."""
    grouped = obs.cube(*hierarchy) if how == "cube" else obs.rollup(*hierarchy)
    return grouped.agg(F.grouping_id().alias("level"), F.countDistinct("object_id").alias("objects"))


def steps_to_buckets(obs: DataFrame, width: int) -> DataFrame:
    """Adds ``t_bucket``, the partition column of a time-ordered table."""
    return obs.withColumn("t_bucket", F.floor(F.col("t") / F.lit(width)).cast("int"))
