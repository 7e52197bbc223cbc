"""Other sketches that allow unions, in place of bitmaps: the engine's own HLL and theta sketches."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .cells import regions_of

KINDS = {
    "hll": (lambda c, k: F.hll_sketch_agg(c, k or 12), lambda c: F.hll_union_agg(c), F.hll_sketch_estimate),
    "theta": (lambda c, k: F.theta_sketch_agg(c, k or 12), lambda c: F.theta_union_agg(c), F.theta_sketch_estimate),
}


def cell_sketches(obs: DataFrame, kind: str, size: int | None = None) -> DataFrame:
    """``region_id, t, sketch``; size is the base-2 logarithm of the number of entries."""
    make, _, _ = KINDS[kind]
    return obs.filter("object_id IS NOT NULL").groupBy("region_id", "t").agg(make(F.col("object_id"), size).alias("sketch"))


def flat_union(cells: DataFrame, regions: DataFrame, queries: DataFrame, kind: str) -> DataFrame:
    """``qid, estimate, bytes``: union of the cells of each query."""
    _, union, estimate = KINDS[kind]
    got = cells.join(regions_of(regions, queries), "region_id").filter(F.col("t").between(F.col("q_t_lo"), F.col("q_t_hi")))
    u = got.groupBy("qid").agg(union(F.col("sketch")).alias("sketch"))
    out = queries.select("qid").join(u, "qid", "left")
    return out.select("qid", F.round(F.coalesce(estimate(F.col("sketch")).cast("double"), F.lit(0.0)), 4).alias("estimate"), F.coalesce(F.octet_length("sketch"), F.lit(0)).alias("bytes"))


def theta_overlap(obs: DataFrame, left, right) -> DataFrame:
    """``n1, n2, overlap`` of two sets of observations, by a native intersection."""
    a = obs.filter(left).agg(F.theta_sketch_agg("object_id").alias("a"))
    b = obs.filter(right).agg(F.theta_sketch_agg("object_id").alias("b"))
    both = a.crossJoin(b)  # one row each
    return both.select(F.theta_sketch_estimate("a").alias("n1"), F.theta_sketch_estimate("b").alias("n2"), F.theta_sketch_estimate(F.theta_intersection("a", "b")).alias("overlap"))
