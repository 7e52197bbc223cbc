"""The spatial tree over regions, as a table of nodes, and roll-up along it."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bits import union_exprs
from ..shared import cut
from ..spec import SketchSpec
from .cells import as_queries, contained, intersects

#: Ids of nodes at level l start at l times this.
LEVEL = 1 << 40
MBR = ("x_lo", "x_hi", "y_lo", "y_hi")


def pack_regions(regions: DataFrame, fanout: int) -> DataFrame:
    """Sort-tile packing: ``snode, parent, slevel, is_leaf, region_id``, the rectangle, and the parent's (``p_..``).

    Level 0 holds a row for each region, upper levels the nodes, up to one root.
    Regions are a dimension table; their ranks are windows over that table.
    """
    level = regions.select(F.col("region_id").alias("snode"), *MBR)
    n, depth, levels = regions.count(), 0, []
    while True:
        if n <= 1 and depth:
            levels.append(level.withColumn("parent", F.lit(None).cast("long")).withColumn("slevel", F.lit(depth)))
            break
        pages = max(1, math.ceil(n / fanout))
        slices = max(1, math.ceil(math.sqrt(pages)))
        size = math.ceil(pages / slices) * fanout
        x = F.row_number().over(Window.orderBy((F.col("x_lo") + F.col("x_hi")), "snode")) - 1
        level = level.withColumn("__slice", F.floor(x / F.lit(size)).cast("long"))
        y = F.row_number().over(Window.partitionBy("__slice").orderBy((F.col("y_lo") + F.col("y_hi")), "snode")) - 1
        pages_in = math.ceil(size / fanout)
        parent = F.lit(LEVEL * (depth + 1)) + F.col("__slice") * pages_in + F.floor(y / F.lit(fanout)).cast("long")
        level = level.withColumn("parent", parent).drop("__slice")
        levels.append(level.withColumn("slevel", F.lit(depth)))
        level = level.groupBy(F.col("parent").alias("snode")).agg(F.min("x_lo").alias("x_lo"), F.max("x_hi").alias("x_hi"), F.min("y_lo").alias("y_lo"), F.max("y_hi").alias("y_hi"))
        full = n // size
        rest = n - full * size
        n, depth = full * pages_in + math.ceil(rest / fanout), depth + 1
    nodes = levels[0]
    for more in levels[1:]:
        nodes = nodes.unionByName(more)
    above = nodes.select(F.col("snode").alias("parent"), *[F.col(c).alias("p_" + c) for c in MBR])
    nodes = nodes.join(above, "parent", "left")
    leaf = F.col("slevel") == 0
    return nodes.select("snode", "parent", "slevel", leaf.alias("is_leaf"), F.when(leaf, F.col("snode")).alias("region_id"), *MBR, *["p_" + c for c in MBR])


def ancestors(snodes: DataFrame) -> DataFrame:
    """``region_id, snode``: each region with itself and every node above it."""
    height = snodes.agg(F.max("slevel")).first()[0] or 0
    step = snodes.select("snode", "parent")
    now = snodes.filter("is_leaf").select("region_id", F.col("snode"))
    out = now
    for _ in range(height):
        now = now.join(step, "snode").filter("parent IS NOT NULL").select("region_id", F.col("parent").alias("snode"))
        out = out.unionByName(now)
    return out


def rollup_space(cells: DataFrame, snodes: DataFrame, spec: SketchSpec) -> DataFrame:
    """``snode, t, words``: at each node the OR of all regions below it; a node's from its children's, one table a level."""
    tree = cut(snodes.select("snode", "parent", "slevel", "is_leaf", "region_id"), "tree")
    height = tree.agg(F.max("slevel")).first()[0] or 0
    regions = tree.filter("is_leaf").select("region_id", F.col("snode").alias("__node"))
    now = cells.join(regions, "region_id").groupBy(F.col("__node").alias("snode"), "t").agg(*union_exprs(spec))
    levels = [cut(now, "node-cells")]
    for _ in range(height):
        up = levels[-1].join(tree.select("snode", "parent"), "snode").filter("parent IS NOT NULL")
        levels.append(cut(up.groupBy(F.col("parent").alias("snode"), "t").agg(*union_exprs(spec)), "node-cells"))
    return reduce(DataFrame.unionByName, levels)


def member_changes(cells: DataFrame, snodes: DataFrame, spec: SketchSpec, t_min: int, t_max: int) -> DataFrame:
    """``snode, t`` at which some region below a node changes."""
    from .cells import lifespans

    runs = lifespans(cells, spec, t_min, t_max).select("region_id", F.col("t_from").alias("t"))
    return runs.join(ancestors(snodes), "region_id").select("snode", "t").distinct()


def cover(snodes: DataFrame, queries: DataFrame) -> DataFrame:
    """``qid, snode, q_t_lo, q_t_hi``: the nodes whose temporal trees a query reads.

    A node is one if it lies within the window, or is a region that meets it,
    and its parent doesn't lie within. What lies in the window lies below a
    node that does, so the parent alone decides, without a descent.
    """
    own = contained() | (F.col("is_leaf") & intersects())
    above = F.coalesce(contained("p_"), F.lit(False))
    return snodes.join(F.broadcast(as_queries(queries)), own & ~above).select("qid", "snode", "q_t_lo", "q_t_hi")


def spatial_pages(snodes: DataFrame, queries: DataFrame) -> DataFrame:
    """``qid, spatial_pages``: inner nodes that a descent reads: the root, and those that meet the window in part."""
    inner = snodes.filter("NOT is_leaf")
    read = F.col("parent").isNull() | (intersects() & ~contained())
    hit = inner.join(F.broadcast(as_queries(queries)), read).groupBy("qid").agg(F.count(F.lit(1)).alias("spatial_pages"))
    return queries.select("qid").join(hit, "qid", "left").na.fill(0)


def morton(x, y, bits: int = 16):
    """The Z-order code of two coordinates in [0, 1]: a locality-keeping sort key for files."""

    def spread(v):
        cell = F.least(F.floor(v * F.lit(float(1 << bits))), F.lit((1 << bits) - 1)).cast("long")
        for shift, mask in ((8, 0x00FF00FF), (4, 0x0F0F0F0F), (2, 0x33333333), (1, 0x55555555)):
            cell = cell.bitwiseOR(F.shiftleft(cell, shift)).bitwiseAND(F.lit(mask))
        return cell

    return spread(x).bitwiseOR(F.shiftleft(spread(y), 1))
