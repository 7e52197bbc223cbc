"""Temporal trees as tables of entries.

An entry stands on ``page`` of level ``tlevel`` of its node's tree; entry e of a
level above 0 points to page e of the level below, and its words are the OR of
that page. ``top`` is the level of the root page. ``p_from, p_to`` are the
lifespan of the entry that points to the page, null on the root page. ``open``
marks the entries of each level's last page: more steps change these alone.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bits import ones, union_exprs
from ..shared import cut
from ..spec import SketchSpec


def finish(levels: list[DataFrame], spec: SketchSpec) -> DataFrame:
    """Entries of all levels with the lifespan of the entry above their page."""
    out = levels[0]
    for more in levels[1:]:
        out = out.unionByName(more)
    parents = out.filter("tlevel > 0").select("snode", (F.col("tlevel") - 1).alias("tlevel"), F.col("entry").alias("page"), F.col("t_from").alias("p_from"), F.col("t_to").alias("p_to"))
    out = out.join(parents, ["snode", "tlevel", "page"], "left")
    return out.select("snode", "tlevel", "page", "entry", "top", "t_from", "t_to", "p_from", "p_to", ones(spec).alias("ones"), *spec.words, "open")


def build_time_tree(runs: DataFrame, spec: SketchSpec, fanout: int, persist: bool = True) -> DataFrame:
    """Trees whose leaf pages hold ``fanout`` consecutive changes each; from ``snode, t_from, t_to, words``."""
    by_time = Window.partitionBy("snode").orderBy("t_from")
    n = F.count(F.lit(1)).over(Window.partitionBy("snode"))
    level = runs.withColumn("entry", (F.row_number().over(by_time) - 1).cast("long")).withColumn("__n", n)
    if persist:
        level = cut(level, "time-leaves")
    # Levels above the leaves until one page holds all: a function of the count, the same for each row.
    steps, size = [], fanout
    most = level.agg(F.max("__n")).first()[0] or 1
    top = F.lit(0)
    while size < most:
        steps.append(size)
        top = top + F.when(F.col("__n") > size, 1).otherwise(0)
        size *= fanout
    level = level.withColumn("top", top.cast("int"))
    page = lambda e: F.floor(e / F.lit(fanout)).cast("long")
    is_open = page(F.col("entry")) == page(F.col("__n") - 1)
    level = level.select("snode", F.lit(0).alias("tlevel"), page(F.col("entry")).alias("page"), "entry", "top", "t_from", "t_to", *spec.words, is_open.alias("open"))
    levels = [level]
    for k in range(1, len(steps) + 1):
        below = levels[-1].filter(F.col("top") >= k)
        # the last page of a level holds the entry that points to the last page below
        up = below.groupBy("snode", F.col("page").alias("entry"), "top").agg(F.min("t_from").alias("t_from"), F.max("t_to").alias("t_to"), *union_exprs(spec), F.max("open").alias("__last"))
        up = up.withColumn("page", page(F.col("entry")))
        newest = up.filter("__last").select("snode", F.col("page").alias("__page"))
        levels.append(up.join(newest, "snode").select("snode", F.lit(k).alias("tlevel"), "page", "entry", "top", "t_from", "t_to", *spec.words, (F.col("page") == F.col("__page")).alias("open")))
    return finish(levels, spec)


def time_pyramid(cells: DataFrame, spec: SketchSpec, fanout: int, t_max: int, t_min: int = 0) -> DataFrame:
    """Trees aligned to the calendar: entry e of level l covers the steps ``e f^l .. (e + 1) f^l - 1`` from ``t_min``.

    No ranking, the same height for all nodes, and a new step touches one entry
    of each level. From ``snode, t, words``.
    """
    height = aligned_height(t_min, t_max, fanout)
    step = F.col("t") - t_min
    levels = []
    level = cells.select("snode", step.cast("long").alias("entry"), *spec.words)
    for k in range(height + 1):
        if k:
            level = level.groupBy("snode", F.floor(F.col("entry") / F.lit(fanout)).cast("long").alias("entry")).agg(*union_exprs(spec))
        levels.append(aligned_entries(level, k, height, spec, fanout, t_min, t_max))
    return finish(levels, spec)


def aligned_height(t_min: int, t_max: int, fanout: int) -> int:
    """The level of the root page."""
    level = 0
    while fanout ** (level + 1) < t_max - t_min + 1:
        level += 1
    return level


def aligned_entries(level: DataFrame, k: int, height: int, spec: SketchSpec, fanout: int, t_min: int, t_max: int) -> DataFrame:
    """Entries of level ``k`` from ``snode, entry, words``."""
    width = fanout**k
    page = F.floor(F.col("entry") / F.lit(fanout)).cast("long")
    return level.select(
        "snode", F.lit(k).alias("tlevel"), page.alias("page"), "entry", F.lit(height).alias("top"),
        (F.col("entry") * width + t_min).cast("int").alias("t_from"), F.least((F.col("entry") + 1) * width - 1 + t_min, F.lit(t_max)).cast("int").alias("t_to"), *spec.words,
        (page == (t_max - t_min) // (width * fanout)).alias("open"),
    )


def within(lo: str = "q_t_lo", hi: str = "q_t_hi") -> Column:
    return (F.col("t_from") >= F.col(lo)) & (F.col("t_to") <= F.col(hi))


def meets(lo: str = "q_t_lo", hi: str = "q_t_hi") -> Column:
    return (F.col("t_from") <= F.col(hi)) & (F.col("t_to") >= F.col(lo))


def lifespan_class() -> Column:
    """``contained``, ``intersects`` or ``disjoint``, of an entry's lifespan and the query's interval."""
    return F.when(within(), "contained").when(meets(), "intersects").otherwise("disjoint")
