"""The experiments: sizes, page accesses and errors on moving objects, grids and planted rules."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import cells as C
from ..operators import exact, grid, measures, rules, search, sumsketch
from ..operators.boxtree import BoxTree
from ..operators.forest import Forest, build_forest
from ..shared import cut
from ..spec import PageModel, SketchSpec
from . import workload

STEPS = 100
BITMAPS = (16, 8, 32)
SIDES, LENGTHS, RESOLUTIONS, HORIZONS = (0.05, 0.1, 0.15, 0.2, 0.25), (1, 5, 10, 15, 20), (50, 25, 100), (5, 10, 15, 20, 25)


class AirTraffic:
    """Planes that report to their nearest bases, and indexes of them for each number of bitmaps."""

    def __init__(self, spark: SparkSession, sf_dir: str, bases: str = "supplier") -> None:
        self.spark = spark
        s = workload.sites(spark, sf_dir, bases)
        self.points = cut(workload.trace(spark, sf_dir, s, STEPS), "trace")
        self.obs = cut(workload.nearest_site(self.points, s).select("t", "region_id", "object_id", "w"), "flight")
        self.regions = cut(workload.site_regions(s), "sites")
        self.tuples = self.obs.count()
        self._made: dict[tuple, Forest] = {}

    def forest(self, m: int, sums: bool = False) -> Forest:
        if (m, sums) not in self._made:
            spec = SketchSpec(m=m)
            cells = sumsketch.cells_from_patterns(self.obs, ["region_id", "t"], "object_id", "w", spec) if sums else C.cell_sketches(self.obs, spec)
            self._made[m, sums] = build_forest(cells, self.regions, spec, None, 0, STEPS)
        return self._made[m, sums]

    def queries(self, qrlen: float, qtlen: int) -> DataFrame:
        return workload.make_queries(self.spark, 100, qrlen, qtlen, 0, STEPS)

    def point(self, m: int, qrlen: float, qtlen: int, sums: bool = False) -> dict[str, float]:
        """Errors and pages of one workload."""
        f, work = self.forest(m, sums), self.queries(qrlen, qtlen)
        truth = (exact.exact_distinct_sum if sums else exact.exact_distinct_count)(self.obs, self.regions, work)
        heap = cut(search.pruned_heap(f, work), "heap")
        out = {"pages_pruned": pages(heap), "pages_scan": pages(search.scan_cost(f, work))}
        for name, spec in (("error", f.spec), ("error_corrected", SketchSpec(m=m, estimator="corrected"))):
            got = C.answers(work, heap.select("qid", *spec.words), spec)
            out[name] = measures.mean_relative_error(measures.relative_errors(got, truth)).first().mean_error
        return out


def pages(log: DataFrame) -> float:
    return round(measures.page_cost(log).first().pages, 2)


def run(spark: SparkSession, sf_dir: str, full: bool = False, seconds: float = float("inf")) -> dict[str, float]:
    """All experiments, or the main points of each; none is begun after ``seconds``."""
    began, out = time.time(), {}
    late = lambda: time.time() - began > seconds
    air = AirTraffic(spark, sf_dir)

    def point(label: str, *where, **how) -> None:
        out.update({f"{k}_{label}": v for k, v in air.point(*where, **how).items()})

    for m in BITMAPS:
        if late():
            return out
        f = air.forest(m)
        out[f"size_ratio_m{m}"] = measures.size_report(f.tnodes, air.tuples, f.spec, f.pages, snodes=f.snodes).first().ratio
        for qrlen in SIDES if full else (0.25, 0.15):
            if not late():
                point(f"m{m}_side{qrlen}", m, qrlen, 10)
    mean = lambda log: round(log.agg(F.avg("pages")).first()[0], 2)
    places = [(f"side{qrlen}", qrlen, 10) for qrlen in (SIDES if full else (0.25, 0.15))] + [(f"length{qtlen}", 0.15, qtlen) for qtlen in (LENGTHS if full else ())]
    boxes = None if late() else BoxTree.build(air.points)
    for name, qrlen, qtlen in places:
        if not late():
            work = air.queries(qrlen, qtlen)
            out[f"pages_relational_{name}"] = mean(measures.relational_pages(air.obs, work, PageModel()))
            out[f"pages_box_tree_{name}"] = mean(boxes.pages(work))
    truth = None
    for res in RESOLUTIONS if full else RESOLUTIONS[:2]:
        if late():
            return out
        work = air.queries(0.15, 10)
        if truth is None:
            truth = cut(grid.exact_points(air.points, work), "truth")
        spec = SketchSpec()
        p = grid.grid_pyramid(air.points, res, spec, PageModel(), 0, STEPS)
        heap = cut(grid.pyramid_pruned(p, work, res), "heap")
        got = C.answers(work, heap.select("qid", *spec.words), spec)
        out[f"size_ratio_res{res}"] = measures.size_report(p.tnodes, air.tuples, spec, p.pages).first().ratio
        out[f"error_res{res}"] = measures.mean_relative_error(measures.relative_errors(got, truth)).first().mean_error
        out[f"pages_res{res}"] = pages(heap)
    for m in BITMAPS if full else (16,):
        for qtlen in LENGTHS if full else (20, 1):
            if not late():
                point(f"m{m}_length{qtlen}", m, 0.15, qtlen)
        for name, qrlen, qtlen in places if full else (("side0.15", 0.15, 10),):
            if not late():
                point(f"sum_m{m}_{name}", m, qrlen, qtlen, sums=True)
    # all pairs of regions at every step: the registered query has these at a smaller size
    for horizon in HORIZONS if full else ():
        if late():
            return out
        s = workload.sites(spark, sf_dir)
        planted = cut(workload.planted_rules(s), "planted")
        obs = workload.plant_rules(spark, sf_dir, s, planted, horizon, STEPS, 0.95, 0.95)
        for name, spec in (("", SketchSpec()), ("_corrected", SketchSpec(estimator="corrected"))):
            found = rules.mine_rules(cut(C.cell_sketches(obs, spec), "rule-cells"), horizon, 0.9, 0.9, spec, 0, STEPS)
            m = measures.precision_recall(found, planted).first()
            out[f"rule_precision{name}_T{horizon}"], out[f"rule_recall{name}_T{horizon}"] = m.precision, m.recall
    return out
