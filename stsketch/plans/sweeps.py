"""The experiments' sweeps as queries: every window side and interval length, each number of bitmaps and resolution.

The workloads of a sweep are one batch of queries, so a sweep is one pass over
the cells of each number of bitmaps.
"""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import boxtree, cells as C, exact, grid, measures, search, spatial, sumsketch
from ..operators.forest import build_forest
from ..shared import cut
from ..sources import carriers
from ..spec import PageModel, SketchSpec
from . import catalogue, workload

SIDES, LENGTHS, BITMAPS, RESOLUTIONS = (0.05, 0.1, 0.15, 0.2, 0.25), (1, 5, 10, 15, 20), (8, 16, 32), (25, 50, 100)
POINTS = [("side", side, 10) for side in SIDES] + [("length", 0.15, length) for length in LENGTHS]
#: A workload has fewer queries than this.
EACH = 1000


def queries(spark, t_min: int, t_max: int) -> DataFrame:
    """All workloads: ``qid`` is the workload's number times ``EACH`` and the query's."""
    work = [workload.make_queries(spark, 100, side, length, t_min, t_max).withColumn("qid", (F.col("qid") + k * EACH).cast("int")) for k, (_, side, length) in enumerate(POINTS)]
    return reduce(DataFrame.unionByName, work)


def by_point(rows: DataFrame, *aggregates, **names) -> DataFrame:
    """Rows with ``qid`` by workload: ``sweep, qrlen, qtlen``, further names, aggregates."""
    pick = lambda i: F.element_at(F.array(*[F.lit(p[i]) for p in POINTS]), F.floor(F.col("qid") / EACH).cast("int") + 1)
    named = rows.select("*", pick(0).alias("sweep"), pick(1).alias("qrlen"), pick(2).alias("qtlen"), *[F.lit(v).alias(k) for k, v in names.items()])
    return named.groupBy("sweep", "qrlen", "qtlen", *names).agg(*aggregates)


def by_error(estimates: DataFrame, truth: DataFrame, **names) -> DataFrame:
    errors = measures.relative_errors(estimates, truth)
    return by_point(errors, F.count(F.lit(1)).alias("queries"), F.count(F.when(F.col("rel_error").isNull(), 1)).alias("empty"), F.round(F.avg("rel_error"), 6).alias("mean_error"), **names)


def all_of(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def count_error_by_window(spark, d):
    """Mean errors of counts over window sides and interval lengths, by number of bitmaps."""
    obs, regions, q = catalogue.click(spark, d), carriers.lattice_regions(spark), queries(spark, *catalogue.DAYS)
    truth = cut(exact.exact_distinct_count(obs, regions, q), "truth")
    specs = [replace(catalogue.SPEC, m=m) for m in BITMAPS]
    return all_of([by_error(C.answers(q, C.flat_union(C.cell_sketches(obs, s), regions, q, s), s), truth, m=s.m) for s in specs])


def sum_cells(spark, d, spec: SketchSpec) -> DataFrame:
    return sumsketch.cells_from_patterns(carriers.ship(spark, d), ["region_id", "t"], "object_id", "w", spec)


def sum_error_by_window(spark, d):
    """The same of sums."""
    obs, regions, q = carriers.ship(spark, d), catalogue.ship_regions(spark, d), queries(spark, *catalogue.MONTHS)
    truth = cut(exact.exact_distinct_sum(obs, regions, q), "truth")
    specs = [replace(catalogue.SPEC, m=m) for m in BITMAPS]
    return all_of([by_error(C.answers(q, C.flat_union(sum_cells(spark, d, s), regions, q, s), s), truth, m=s.m) for s in specs])


def grid_error_by_window(spark, d):
    """Mean errors of the grid pyramid against the points, by resolution."""
    points, q, spec = catalogue.ship_points(spark, d), queries(spark, *catalogue.MONTHS), catalogue.SPEC
    truth = cut(grid.exact_points(points, q), "truth")
    parts = []
    for res in RESOLUTIONS:
        p = grid.grid_pyramid(points, res, spec, PageModel(), *catalogue.MONTHS)
        parts.append(by_error(C.answers(q, grid.pyramid_words(p, q, res), spec), truth, res=res))
    return all_of(parts)


def ship_forest(spark, d, m: int, sums: bool = False):
    spec = replace(catalogue.SPEC, m=m)
    cells = sum_cells(spark, d, spec) if sums else C.cell_sketches(carriers.ship(spark, d, weight="one"), spec)
    return build_forest(cells, catalogue.ship_regions(spark, d), spec, PageModel(), *catalogue.MONTHS)


def size_by_m(spark, d):
    """Index size against data size, by number of bitmaps, of counts and sums."""
    n = carriers.table(spark, d, "lineitem").count()
    parts = []
    for sums in (False, True):
        for m in BITMAPS:
            f = ship_forest(spark, d, m, sums)
            parts.append(measures.size_report(f.tnodes, n, f.spec, f.pages, snodes=f.snodes).select(F.lit("sum" if sums else "count").alias("kind"), F.lit(m).alias("m"), "*"))
    return all_of(parts)


def pages_by_window(spark, d):
    """Mean pages over window sides and interval lengths: search without pruning by number of bitmaps, relational, box tree."""
    obs, q = carriers.ship(spark, d, weight="one"), queries(spark, *catalogue.MONTHS)
    mean = lambda c: F.round(F.avg(c), 4).alias("pages")
    parts = [by_point(search.scan_cost(ship_forest(spark, d, m), q), mean(F.col("spatial_pages") + F.col("temporal_pages")), method="scan", m=m) for m in BITMAPS]
    parts.append(by_point(measures.relational_pages(obs, q, PageModel()), mean("pages"), method="relational", m=0))
    parts.append(by_point(boxtree.BoxTree.build(catalogue.ship_points(spark, d)).pages(q), mean("pages"), method="box tree", m=0))
    return all_of(parts)


def pruned_pages_by_window(spark, d):
    """Mean pages with pruning, of the index by number of bitmaps and of the pyramid by resolution."""
    q, spec = cut(queries(spark, *catalogue.MONTHS).coalesce(1), "queries"), catalogue.SPEC
    pages = F.round(F.avg(F.col("spatial_pages") + F.col("temporal_pages")), 4).alias("pages")
    by_m = {m: replace(spec, m=m) for m in BITMAPS}
    cells = dict(zip(by_m, C.cells_of_specs(carriers.ship(spark, d, weight="one"), list(by_m.values())), strict=True))
    # one spatial tree, and so one cover, for all numbers of bitmaps
    regions = catalogue.ship_regions(spark, d)
    snodes = cut(spatial.pack_regions(regions, PageModel().spatial_fanout()), "snodes")
    covered = cut(spatial.cover(snodes.repartition("snode"), q), "cover")
    parts = []
    for m, s in by_m.items():
        forest = build_forest(cells[m], regions, s, PageModel(), *catalogue.MONTHS, snodes=snodes)
        parts.append(by_point(search.pruned_heap(forest, q, covered=covered), pages, method="pruned", size=m))
    for res in RESOLUTIONS:
        p = grid.pyramid_of(grid.grid_union(workload.unit_points(cells[spec.m], "region_id"), res, spec), res, spec, PageModel(), *catalogue.MONTHS)
        parts.append(by_point(grid.pyramid_pruned(p, q, res), pages, method="pyramid", size=res))
    return all_of(parts)


QUERIES = {f.__name__: f for f in (count_error_by_window, sum_error_by_window, grid_error_by_window, size_by_m, pages_by_window, pruned_pages_by_window)}
