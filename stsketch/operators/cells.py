"""The region x time matrix of sketches and its compression by change."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bits import union_exprs, zeros
from ..functions.hashing import id_hash
from ..shared import cut
from ..spec import SketchSpec
from .sketches import count_sketches, fold, with_estimate


def cell_sketches(obs: DataFrame, spec: SketchSpec) -> DataFrame:
    """``region_id, t, words`` from observations; rows with a null region, step or object take no part."""
    return count_sketches(obs.filter("region_id IS NOT NULL AND t IS NOT NULL"), ["region_id", "t"], "object_id", spec)


def cells_of_specs(obs: DataFrame, specs: list[SketchSpec]) -> list[DataFrame]:
    """``cell_sketches`` of each spec, as tables. The specs share a hash, which is taken once; a region's rows are brought together before."""
    if len({spec.scheme for spec in specs}) != 1:
        raise ValueError("the specs must share a hash")
    rows = obs.filter("region_id IS NOT NULL AND t IS NOT NULL AND object_id IS NOT NULL")
    hashed = cut(rows.select("region_id", "t", id_hash(F.col("object_id"), specs[0].scheme).alias("h")).repartition("region_id"), "hashed")
    return [cut(fold(hashed, ["region_id", "t"], F.col("h"), spec), "cells") for spec in specs]


def dropped(obs: DataFrame) -> DataFrame:
    """How many observations have a null key, by column."""
    return obs.agg(*[F.count(F.when(F.col(c).isNull(), 1)).alias(c) for c in ("region_id", "t", "object_id")])


def cell_counts(cells: DataFrame, spec: SketchSpec) -> DataFrame:
    return with_estimate(cells, spec)


def lifespans(cells: DataFrame, spec: SketchSpec, t_min: int, t_max: int, key: str = "region_id", log: DataFrame | None = None) -> DataFrame:
    """Runs ``key, t_from, t_to, words`` in which a sketch doesn't change, over all of ``t_min..t_max``.

    Steps without a cell are runs of zeros. ``log`` names further (key, t) at
    which a run begins although the value stays: the changes of members.
    """
    inside = cells.filter(F.col("t").between(t_min, t_max))
    by_time = Window.partitionBy(key).orderBy("t")
    ahead = inside.withColumn("__next", F.lead("t").over(by_time)).withColumn("__prev", F.lag("t").over(by_time))
    row = lambda t, words: F.struct(t.cast("int").alias("t"), *words)
    own = row(F.col("t"), [F.col(w) for w in spec.words])
    gap = F.when((F.coalesce("__next", F.lit(t_max + 1)) > F.col("t") + 1), row(F.col("t") + 1, zeros(spec)))
    start = F.when(F.col("__prev").isNull() & (F.col("t") > t_min), row(F.lit(t_min), zeros(spec)))
    dense = ahead.select(key, F.explode(F.array_compact(F.array(own, gap, start))).alias("e")).select(key, "e.*")
    if log is not None:
        marks = log.select(key, F.col("t").cast("int").alias("t")).distinct().withColumn("__mark", F.lit(True))
        dense = dense.join(marks, [key, "t"], "full")
        filled = [F.last(w, ignorenulls=True).over(by_time).alias(w) for w in spec.words]
        dense = dense.select(key, "t", *filled, F.coalesce("__mark", F.lit(False)).alias("__mark"))
    else:
        dense = dense.withColumn("__mark", F.lit(False))
    changed = reduce(lambda a, b: a | b, [F.col(w) != F.lag(w).over(by_time) for w in spec.words])
    marked = dense.withColumn("__new", F.col("__mark") | F.lag("t").over(by_time).isNull() | changed)
    return marked.filter("__new").select(key, F.col("t").alias("t_from"), (F.coalesce(F.lead("t").over(by_time), F.lit(t_max + 1)) - 1).cast("int").alias("t_to"), *spec.words)


def expand(runs: DataFrame, spec: SketchSpec, key: str = "region_id") -> DataFrame:
    """The cells again, zeros included."""
    return runs.select(key, F.explode(F.sequence("t_from", "t_to")).alias("t"), *spec.words)


def in_force(runs: DataFrame, moments: DataFrame, spec: SketchSpec, key: str = "region_id") -> DataFrame:
    """As-of join: for each (key, t) of ``moments`` the words of the run that holds t."""
    m = moments.withColumnRenamed(key, "__k").withColumnRenamed("t", "__t")
    got = m.join(runs, (F.col("__k") == F.col(key)) & F.col("__t").between(F.col("t_from"), F.col("t_to")))
    return got.select(key, F.col("__t").alias("t"), *spec.words)


def intersects(prefix: str = "", q: str = "q_") -> Column:
    """Closed rectangles that share a point."""
    p = prefix
    return (F.col(p + "x_lo") <= F.col(q + "x_hi")) & (F.col(p + "x_hi") >= F.col(q + "x_lo")) & (F.col(p + "y_lo") <= F.col(q + "y_hi")) & (F.col(p + "y_hi") >= F.col(q + "y_lo"))


def contained(prefix: str = "", q: str = "q_") -> Column:
    """The first rectangle lies within the second, edges included."""
    p = prefix
    return (F.col(p + "x_lo") >= F.col(q + "x_lo")) & (F.col(p + "x_hi") <= F.col(q + "x_hi")) & (F.col(p + "y_lo") >= F.col(q + "y_lo")) & (F.col(p + "y_hi") <= F.col(q + "y_hi"))


def as_queries(queries: DataFrame) -> DataFrame:
    """Query columns under names of their own: ``qid, q_x_lo .. q_t_hi``; reversed ranges are left out."""
    names = ("x_lo", "x_hi", "y_lo", "y_hi", "t_lo", "t_hi")
    q = queries.select("qid", *[F.col(n).alias("q_" + n) for n in names])
    return q.filter("q_x_lo <= q_x_hi AND q_y_lo <= q_y_hi AND q_t_lo <= q_t_hi")


def regions_of(regions: DataFrame, queries: DataFrame, predicate: str = "intersects") -> DataFrame:
    """``qid, region_id, q_t_lo, q_t_hi``: the regions of each query. Queries are the broadcast side, a batch of them."""
    test = {"intersects": intersects, "contained": contained}[predicate]
    return regions.join(F.broadcast(as_queries(queries)), test()).select("qid", "region_id", "q_t_lo", "q_t_hi")


def answers(queries: DataFrame, found: DataFrame, spec: SketchSpec) -> DataFrame:
    """``qid, k_total, estimate`` for every query; one that finds nothing has zeros."""
    full = queries.select("qid").join(found, "qid", "left").na.fill(0, spec.words)
    return with_estimate(full.select("qid", *spec.words), spec)


def flat_union(cells: DataFrame, regions: DataFrame, queries: DataFrame, spec: SketchSpec) -> DataFrame:
    """``qid, words``: OR of all cells whose region meets the window within the interval."""
    hit = regions_of(regions, queries)
    got = cells.join(hit, "region_id").filter(F.col("t").between(F.col("q_t_lo"), F.col("q_t_hi")))
    return got.groupBy("qid").agg(*union_exprs(spec))


def average_per_step(obs: DataFrame, regions: DataFrame, queries: DataFrame) -> DataFrame:
    """``qid, average``: distinct objects a step, over all steps of the interval."""
    hit = regions_of(regions, queries)
    got = obs.filter("object_id IS NOT NULL").join(hit, "region_id").filter(F.col("t").between(F.col("q_t_lo"), F.col("q_t_hi")))
    step = got.groupBy("qid", "q_t_lo", "q_t_hi", "t").agg(F.countDistinct("object_id").alias("n"))
    mean = step.groupBy("qid").agg((F.sum("n") / F.first(F.col("q_t_hi") - F.col("q_t_lo") + 1)).alias("average"))
    return queries.select("qid").join(mean, "qid", "left").select("qid", F.round(F.coalesce("average", F.lit(0.0)), 4).alias("average"))


def turnover(distinct: DataFrame, average: DataFrame, column: str = "estimate") -> DataFrame:
    """``qid, turnover``: distinct objects over the average presence, those that came and went."""
    return distinct.join(average, "qid").select("qid", F.round(F.col(column) - F.col("average"), 4).alias("turnover"))
