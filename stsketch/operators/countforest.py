"""The count-only index: numbers instead of sketches. Fast, and it counts who stays once a step."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .cells import regions_of
from .spatial import ancestors, cover


def number_cells(obs: DataFrame) -> DataFrame:
    """``region_id, t, n, total``: distinct objects of a region and step, and the sum of their weights (the largest, if an object's rows differ)."""
    each = obs.filter("object_id IS NOT NULL").groupBy("region_id", "t", "object_id").agg(F.max("w").alias("w"))
    return each.groupBy("region_id", "t").agg(F.count(F.lit(1)).alias("n"), F.sum("w").alias("total"))


def nondistinct(cells: DataFrame, regions: DataFrame, queries: DataFrame) -> DataFrame:
    """``qid, n, total`` over the flat matrix."""
    hit = regions_of(regions, queries)
    got = cells.join(hit, "region_id").filter(F.col("t").between(F.col("q_t_lo"), F.col("q_t_hi")))
    s = got.groupBy("qid").agg(F.sum("n").alias("n"), F.sum("total").alias("total"))
    return queries.select("qid").join(s, "qid", "left").na.fill(0)


def count_forest(cells: DataFrame, snodes: DataFrame) -> DataFrame:
    """``snode, t, upto_n, upto_total, next_t``: prefix sums over time at every node of the spatial tree."""
    node = cells.join(ancestors(snodes), "region_id").groupBy("snode", "t").agg(F.sum("n").alias("n"), F.sum("total").alias("total"))
    w = Window.partitionBy("snode").orderBy("t")
    run = w.rowsBetween(Window.unboundedPreceding, 0)
    return node.select("snode", "t", F.lead("t").over(w).alias("next_t"), F.sum("n").over(run).alias("upto_n"), F.sum("total").over(run).alias("upto_total"))


def forest_counts(forest: DataFrame, snodes: DataFrame, queries: DataFrame) -> DataFrame:
    """``qid, n, total``: two prefix sums of each covered node, whatever the interval."""
    c = cover(snodes, queries)
    ends = c.select("qid", "snode", F.explode(F.array(F.struct(F.col("q_t_hi").alias("at"), F.lit(1).alias("sign")), F.struct((F.col("q_t_lo") - 1).alias("at"), F.lit(-1).alias("sign")))).alias("e")).select("qid", "snode", "e.*")
    hit = forest.join(ends, "snode").filter((F.col("t") <= F.col("at")) & (F.col("next_t").isNull() | (F.col("next_t") > F.col("at"))))
    s = hit.groupBy("qid").agg(F.sum(F.col("upto_n") * F.col("sign")).alias("n"), F.sum(F.col("upto_total") * F.col("sign")).alias("total"))
    return queries.select("qid").join(s, "qid", "left").na.fill(0)
