"""Points snapped to a grid, and a pyramid of grids that needs no spatial tree."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.bits import union_exprs
from ..shared import cut
from ..spec import PageModel, SketchSpec
from .cells import as_queries, lifespans
from .forest import Forest, build_forest, history
from .sketches import count_sketches
from .temporal import build_time_tree

#: A cell's code: level, then its two indices.
AXIS = 20


def levels_of(res: int) -> int:
    """The finest level: its grid of 2^level cells an axis holds ``res`` cells; the rest is padding."""
    return max(0, (res - 1).bit_length())


def to_grid(points: DataFrame, res: int) -> DataFrame:
    """Adds ``ix, iy``: cells are half-open, the far edge belongs to the last one."""
    cell = lambda c: F.least(F.greatest(F.floor(F.col(c) * res), F.lit(0)), F.lit(res - 1)).cast("int")
    return points.withColumn("ix", cell("x")).withColumn("iy", cell("y"))


def code(level: Column | int, ix: Column, iy: Column) -> Column:
    at = F.lit(level) if isinstance(level, int) else level
    return at.cast("long") * (1 << (2 * AXIS)) + ix.cast("long") * (1 << AXIS) + iy.cast("long")


def grid_regions(spark, res: int) -> DataFrame:
    """The cells as regions: ``region_id`` and rectangles."""
    ids = spark.range(res * res).select(F.floor(F.col("id") / res).cast("long").alias("ix"), (F.col("id") % res).alias("iy"))
    return ids.select((F.col("ix") * res + F.col("iy")).alias("region_id"), (F.col("ix") / res).alias("x_lo"), ((F.col("ix") + 1) / res).alias("x_hi"), (F.col("iy") / res).alias("y_lo"), ((F.col("iy") + 1) / res).alias("y_hi"))


def grid_cells(points: DataFrame, res: int, spec: SketchSpec) -> DataFrame:
    """``ix, iy, t, words``."""
    return count_sketches(to_grid(points, res), ["ix", "iy", "t"], "object_id", spec)


def grid_union(cells: DataFrame, res: int, spec: SketchSpec) -> DataFrame:
    """``ix, iy, t, words`` from sketches that stand at points: ``x, y, t, words``."""
    return to_grid(cells, res).groupBy("ix", "iy", "t").agg(*union_exprs(spec))


def grid_forest(points: DataFrame, res: int, spec: SketchSpec, pages: PageModel | None = None) -> Forest:
    """The sketch index over grid cells as regions."""
    cells = grid_cells(points, res, spec).withColumn("region_id", F.col("ix").cast("long") * res + F.col("iy")).drop("ix", "iy")
    return build_forest(cells, grid_regions(points.sparkSession, res), spec, pages)


def pyramid_cells(cells: DataFrame, res: int, spec: SketchSpec) -> DataFrame:
    """``snode, t, words`` of all levels: each from the one below by halving the indices."""
    top = levels_of(res)
    now, out = cells, None
    for level in range(top, -1, -1):
        if level < top:
            now = now.groupBy(F.shiftright("ix", 1).alias("ix"), F.shiftright("iy", 1).alias("iy"), "t").agg(*union_exprs(spec))
        named = now.select(code(level, F.col("ix"), F.col("iy")).alias("snode"), "t", *spec.words)
        out = named if out is None else out.unionByName(named)
    return out


def grid_pyramid(points: DataFrame, res: int, spec: SketchSpec, pages: PageModel | None = None, t_min: int | None = None, t_max: int | None = None) -> Forest:
    """A forest without a spatial tree: nodes are known from their codes."""
    return pyramid_of(grid_cells(points, res, spec), res, spec, pages, t_min, t_max)


def pyramid_of(cells: DataFrame, res: int, spec: SketchSpec, pages: PageModel | None = None, t_min: int | None = None, t_max: int | None = None) -> Forest:
    """The same from ``ix, iy, t, words``."""
    pages = pages or PageModel()
    cells = cut(cells, "grid-cells")
    lo, hi = history(cells, t_min, t_max)
    nodes = cut(pyramid_cells(cells, res, spec), "pyramid-cells")
    trees = cut(build_time_tree(lifespans(nodes, spec, lo, hi, "snode"), spec, pages.fanout(spec)), "tnodes")
    return Forest(spec, pages, None, trees, nodes, lo, hi)


def grid_cover(queries: DataFrame, res: int) -> DataFrame:
    """``qid, snode, q_t_lo, q_t_hi, level, ix, iy``: by arithmetic alone.

    At each level the cells within the window are a rectangle; those whose parent
    lies within it, too, are the hole of a frame. Only frames are listed, so the
    cells made grow with the window's outline. At the finest level the outer
    rectangle is that of cells that meet the window: those that share an inner
    point with it, or hold its low edge, as cells are half-open.
    """
    top = levels_of(res)
    q = as_queries(queries)
    edge = lambda side: F.least(F.greatest(F.col(side), F.lit(0.0)), F.lit(1.0))
    index = lambda side: F.least(F.floor(edge(side) * res), F.lit(res - 1)).cast("int")
    # the window in cells of the finest level: those it meets, and those it covers wholly
    q = q.filter("q_x_hi >= 0 AND q_x_lo <= 1 AND q_y_hi >= 0 AND q_y_lo <= 1")
    for a in ("x", "y"):
        q = q.withColumn(f"m{a}0", index(f"q_{a}_lo")).withColumn(f"m{a}1", index(f"q_{a}_hi"))
        q = q.withColumn(f"c{a}0", F.ceil(edge(f"q_{a}_lo") * res).cast("int")).withColumn(f"c{a}1", F.when(F.col(f"q_{a}_hi") >= 1, F.lit((1 << top) - 1)).otherwise(F.floor(edge(f"q_{a}_hi") * res).cast("int") - 1))
    each = q.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(top)))).withColumn("size", F.call_function("shiftleft", F.lit(1), F.lit(top) - F.col("level")))
    up = lambda v, size: F.floor((F.col(v) + size - 1) / size).cast("int")
    down = lambda v, size: F.floor((F.col(v) + 1) / size).cast("int") - 1
    size, parent = F.col("size"), F.col("size") * 2
    for a in ("x", "y"):
        finest = F.col("level") == top
        each = each.withColumn(f"{a}0", F.when(finest, F.col(f"m{a}0")).otherwise(up(f"c{a}0", size)))
        each = each.withColumn(f"{a}1", F.when(finest, F.col(f"m{a}1")).otherwise(F.least(down(f"c{a}1", size), F.floor(F.col(f"m{a}1") / size).cast("int"))))
        each = each.withColumn(f"h{a}0", up(f"c{a}0", parent) * 2).withColumn(f"h{a}1", down(f"c{a}1", parent) * 2 + 1)
    hole = (F.col("level") > 0) & (F.col("hx0") < F.col("hx1")) & (F.col("hy0") < F.col("hy1"))
    run = lambda lo, hi: F.when(lo <= hi, F.sequence(lo, hi)).otherwise(F.array().cast("array<int>"))
    each = each.filter("x0 <= x1 AND y0 <= y1").withColumn("iy", F.explode(F.sequence("y0", "y1")))
    around = F.concat(run(F.col("x0"), F.least(F.col("x1"), F.col("hx0") - 1)), run(F.greatest(F.col("x0"), F.col("hx1") + 1), F.col("x1")))
    each = each.withColumn("ix", F.explode(F.when(hole & F.col("iy").between(F.col("hy0"), F.col("hy1")), around).otherwise(F.sequence("x0", "x1"))))
    return each.select("qid", code(F.col("level"), F.col("ix"), F.col("iy")).alias("snode"), "q_t_lo", "q_t_hi", "level", "ix", "iy")


def pyramid_words(forest: Forest, queries: DataFrame, res: int) -> DataFrame:
    """``qid, words`` without pruning."""
    from .search import reads

    c = grid_cover(queries, res).select("qid", "snode", "q_t_lo", "q_t_hi")
    return reads(forest, queries, c).filter("kind = 'take'").groupBy("qid").agg(*union_exprs(forest.spec))


def pyramid_pruned(forest: Forest, queries: DataFrame, res: int, **how) -> DataFrame:
    """As ``pruned_heap``; there are no spatial pages. Cells without any object have no tree, and cost no page."""
    from .search import pruned_heap

    c = grid_cover(queries, res).select("qid", "snode", "q_t_lo", "q_t_hi")
    c = c.join(forest.cells.select("snode").distinct(), "snode", "left_semi")
    return pruned_heap(forest, queries, covered=c, spatial=False, **how)


def exact_points(points: DataFrame, queries: DataFrame) -> DataFrame:
    """``qid, exact``: distinct objects with a point in the window within the interval."""
    q = F.broadcast(as_queries(queries))
    inside = F.col("x").between(F.col("q_x_lo"), F.col("q_x_hi")) & F.col("y").between(F.col("q_y_lo"), F.col("q_y_hi")) & F.col("t").between(F.col("q_t_lo"), F.col("q_t_hi"))
    n = points.join(q, inside).groupBy("qid").agg(F.countDistinct("object_id").alias("exact"))
    return queries.select("qid").join(n, "qid", "left").na.fill(0)


def exact_cells(points: DataFrame, queries: DataFrame, res: int) -> DataFrame:
    """``qid, exact``: distinct objects in cells that meet the window: the grid's error alone."""
    snapped = to_grid(points, res)
    index = lambda c: F.least(F.greatest(F.floor(F.col(c) * res), F.lit(0)), F.lit(res - 1))
    q = as_queries(queries)
    for a in ("x", "y"):
        for s in ("lo", "hi"):
            q = q.withColumn(f"g_{a}_{s}", index(f"q_{a}_{s}"))
    inside = F.col("ix").between(F.col("g_x_lo"), F.col("g_x_hi")) & F.col("iy").between(F.col("g_y_lo"), F.col("g_y_hi")) & F.col("t").between(F.col("q_t_lo"), F.col("q_t_hi"))
    n = snapped.join(F.broadcast(q), inside).groupBy("qid").agg(F.countDistinct("object_id").alias("exact"))
    return queries.select("qid").join(n, "qid", "left").na.fill(0)
