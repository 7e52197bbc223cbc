"""A packed tree of boxes over (t, x, y) points: the exact competitor of the grid index."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..shared import cut
from .cells import as_queries

AXES = ("t", "x", "y")


#: Buckets of an axis that a group's points are counted by before they are ranked.
BUCKETS = 64


def ranked(points: DataFrame, keys: list[str], major: str | None, axis: str) -> DataFrame:
    """Adds ``rank``, from 0, within ``keys``: by ``major``, then ``axis`` (in the unit interval), then ``object_id``."""
    bucket = F.least(F.greatest(F.floor(F.col(axis) * BUCKETS), F.lit(0)), F.lit(BUCKETS - 1)).cast("int")
    at = [*([major] if major else []), "__bucket"]
    p = cut(points.withColumn("__bucket", bucket), "bucketed-points")
    counts = p.groupBy(*keys, *at).agg(F.count(F.lit(1)).alias("__n"))
    before = (Window.partitionBy(*keys) if keys else Window.partitionBy(F.lit(0))).orderBy(*at).rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(*keys, *at, F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__from"))  # steps or groups times BUCKETS rows
    inside = F.row_number().over(Window.partitionBy(*keys, *at).orderBy(axis, "object_id")) - 1
    return p.withColumn("__in", inside).join(offsets, [*keys, *at]).withColumn("rank", F.col("__from") + F.col("__in")).drop("__bucket", "__from", "__in")


class BoxTree:
    """Points with their leaf page, and a table of nodes: ``level, node, box``."""

    def __init__(self, points: DataFrame, nodes: DataFrame, height: int) -> None:
        self.points, self.nodes, self.height = points, nodes, height

    @classmethod
    def build(cls, points: DataFrame, page_points: int = 64, fanout: int = 36) -> BoxTree:
        """Sort-tile packing; ties are in the order of ``object_id``.

        A rank is the points before the point's bucket, from a small table of
        counts, and its rank within the bucket, so no task ranks a whole slab.
        """
        points = points.filter("t IS NOT NULL AND x IS NOT NULL AND y IS NOT NULL AND object_id IS NOT NULL")
        n = points.count()
        pages = max(1, math.ceil(n / page_points))
        cuts = max(1, math.ceil(pages ** (1 / 3)))
        slab = math.ceil(pages / cuts) * page_points
        strip = math.ceil(math.ceil(pages / cuts) / cuts) * page_points
        p = ranked(points.select(*AXES, "object_id"), [], "t", "x").withColumn("a", F.floor(F.col("rank") / slab).cast("long")).drop("rank")
        p = ranked(p, ["a"], None, "x").withColumn("b", F.floor(F.col("rank") / strip).cast("long")).drop("rank")
        p = ranked(p, ["a", "b"], None, "y").withColumn("c", F.floor(F.col("rank") / page_points).cast("long")).drop("rank")
        width = math.ceil(strip / page_points)
        p = p.withColumn("leaf", (F.col("a") * math.ceil(slab / strip) + F.col("b")) * width + F.col("c"))
        p = cut(p.select(*AXES, "object_id", "leaf"), "boxed-points")
        box = [f(c).alias(f"{c}_{s}") for c in AXES for f, s in ((F.min, "lo"), (F.max, "hi"))]
        up = [f(f"{c}_{s}").alias(f"{c}_{s}") for c in AXES for f, s in ((F.min, "lo"), (F.max, "hi"))]
        level = p.groupBy(F.col("leaf").alias("node")).agg(*box)
        nodes, height = level.withColumn("level", F.lit(0)), 1
        count = level.count()
        while count > 1:
            level = level.groupBy(F.floor(F.col("node") / fanout).cast("long").alias("node")).agg(*up)
            nodes = nodes.unionByName(level.withColumn("level", F.lit(height)))
            height += 1
            new = level.count()
            count = 1 if new == 1 else new
        return cls(p, cut(nodes, "boxes"), height)

    def _meets(self):
        test = F.lit(True)
        for c in AXES:
            test = test & (F.col(f"{c}_lo") <= F.col(f"q_{c}_hi")) & (F.col(f"{c}_hi") >= F.col(f"q_{c}_lo"))
        return test

    def pages(self, queries: DataFrame) -> DataFrame:
        """``qid, pages``: nodes whose box meets the query's, root included."""
        hit = self.nodes.join(F.broadcast(as_queries(queries)), self._meets()).groupBy("qid").agg(F.count(F.lit(1)).alias("pages"))
        return queries.select("qid").join(hit, "qid", "left").na.fill(1)

    def count(self, queries: DataFrame) -> DataFrame:
        """``qid, exact``: leaves that meet the box, their points in it, distinct objects."""
        q = F.broadcast(as_queries(queries))
        leaves = self.nodes.filter("level = 0").join(q, self._meets()).select(F.col("node").alias("leaf"), "qid", *[f"q_{c}_{s}" for c in AXES for s in ("lo", "hi")])
        got = self.points.join(leaves, "leaf")
        for c in AXES:
            got = got.filter(F.col(c).between(F.col(f"q_{c}_lo"), F.col(f"q_{c}_hi")))
        n = got.groupBy("qid").agg(F.countDistinct("object_id").alias("exact"))
        return queries.select("qid").join(n, "qid", "left").na.fill(0)
