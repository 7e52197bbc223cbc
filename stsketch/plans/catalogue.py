"""The driver's queries: each method, variant, baseline and measure on the given tables."""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import sql
from ..functions.bits import any_set, k_total, ones, union_exprs
from ..operators import boxtree, cells as C, countforest, exact, grid, measures, plug, rules, search, sketches, spatial, sumsketch, temporal
from ..operators.forest import Forest, build_forest
from ..shared import cut, filesystem
from ..sources import carriers
from ..spec import PageModel, SketchSpec
from ..streaming import stream
from . import workload

#: With the hash that DuckDB can repeat; the library's default is the fast one.
SPEC = SketchSpec(scheme="md5")
DAYS, MONTHS = (0, 29), (0, 82)
RES, HORIZON = 25, 3
_kept: dict[tuple, object] = {}


def stamp(spark: SparkSession, sf_dir: str) -> tuple:
    """The files of a folder, with their lengths and times."""
    fs, at = filesystem(spark, sf_dir)
    return tuple(sorted((f.getPath().getName(), f.getLen(), f.getModificationTime()) for f in fs.listStatus(at)))


def stands(spark: SparkSession, made: object) -> bool:
    """The tables of an index haven't been deleted meanwhile."""
    frames = [v for v in vars(made).values() if isinstance(v, DataFrame)]
    files = [f.inputFiles()[:1] for f in frames]
    return all(fs.exists(at) for f in files for fs, at in (filesystem(spark, x) for x in f))


def once(spark: SparkSession, sf_dir: str, name: str, make):
    """An index that several queries read is built once a session, and again if the folder has changed or its tables are gone."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    now = stamp(spark, sf_dir)
    if key not in _kept or _kept[key][0] != now or not stands(spark, _kept[key][1]):
        _kept[key] = (now, make())
    return _kept[key][1]


def forget() -> None:
    """Indexes are built anew from here on."""
    _kept.clear()


def click(spark, d, **k):
    return carriers.click(spark, d, **k)


def click_queries(spark, qrlen=0.15, qtlen=10):
    return workload.make_queries(spark, 100, qrlen, qtlen, *DAYS).unionByName(workload.edge_queries(spark, *DAYS))


def ship_queries(spark, qrlen=0.15, qtlen=10):
    return workload.make_queries(spark, 100, qrlen, qtlen, *MONTHS)


def ship_regions(spark, d):
    return carriers.supplier_regions(spark, d, 0.05)


def click_forest(spark, d, aligned=False, m=16) -> Forest:
    spec = replace(SPEC, m=m)
    return once(spark, d, f"click-{aligned}-{m}", lambda: build_forest(C.cell_sketches(click(spark, d), spec), carriers.lattice_regions(spark), spec, PageModel(), *DAYS, aligned=aligned))


def ship_forest(spark, d) -> Forest:
    return once(spark, d, "ship", lambda: build_forest(C.cell_sketches(carriers.ship(spark, d, weight="one"), SPEC), ship_regions(spark, d), SPEC, PageModel(), *MONTHS))


def ship_sum_forest(spark, d) -> Forest:
    def make():
        cells = sumsketch.cells_from_patterns(carriers.ship(spark, d), ["region_id", "t"], "object_id", "w", SPEC)
        return build_forest(cells, ship_regions(spark, d), SPEC, PageModel(), *MONTHS)

    return once(spark, d, "ship-sum", make)


def ship_points(spark, d) -> DataFrame:
    return workload.unit_points(carriers.ship(spark, d, weight="one"), "region_id")


def pyramid(spark, d) -> Forest:
    return once(spark, d, "pyramid", lambda: grid.grid_pyramid(ship_points(spark, d), RES, SPEC, PageModel(), *MONTHS))


# sketches


def entry_query(spark, d):
    """Distinct users of each workload window: sketch estimate beside the exact count."""
    obs, regions, q = click(spark, d), carriers.lattice_regions(spark), click_queries(spark)
    found = C.flat_union(C.cell_sketches(obs, SPEC), regions, q, SPEC)
    return C.answers(q, found, SPEC).join(exact.exact_distinct_count(obs, regions, q), "qid")


def cell_sketch_click(spark, d):
    return C.cell_sketches(click(spark, d), SPEC)


def cell_sketch_ship(spark, d):
    return C.cell_sketches(carriers.ship(spark, d, weight="one"), SPEC)


def cell_sketch_tour(spark, d):
    return C.cell_sketches(carriers.tour(spark, d), SPEC)


def cell_sketch_long(spark, d):
    return sketches.count_sketches_long(click(spark, d), ["region_id", "t"], "object_id", SPEC)


def by_type(spark, d, spec):
    return sketches.with_estimate(sketches.count_sketches(click(spark, d, region="event_type"), ["region_id"], "object_id", spec), spec)


def single_bitmap_estimate(spark, d):
    return by_type(spark, d, replace(SPEC, m=1))


def pcsa_estimate(m):
    return lambda spark, d: by_type(spark, d, replace(SPEC, m=m))


def corrected_estimate(spark, d):
    return by_type(spark, d, replace(SPEC, estimator="corrected"))


def cell_counts(spark, d):
    return C.cell_counts(C.cell_sketches(click(spark, d), SPEC), SPEC)


def union_of_cells(spark, d):
    chosen = spark.range(50).select((F.col("id") % 5 + 1).alias("region_id"), (F.floor(F.col("id") / 5) + 12).cast("int").alias("t"))
    return sketches.union_estimate(cell_sketch_ship(spark, d), chosen, SPEC)


def overlap_estimate(spark, d):
    s = sketches.count_sketches(click(spark, d, region="event_type"), ["region_id"], "object_id", SPEC)
    a = s.select(F.col("region_id").alias("r_a"), *[F.col(w).alias("a_" + w) for w in SPEC.words])
    b = s.select(F.col("region_id").alias("r_b"), *[F.col(w).alias("b_" + w) for w in SPEC.words])
    out = sketches.overlap(a.join(b, F.col("r_a") < F.col("r_b")), SPEC)
    return out.select("r_a", "r_b", *[F.round(c, 4).alias(c) for c in ("n1", "n2", "n3", "overlap")])


# cells and trees


def lifespan_runs(spark, d):
    return C.lifespans(cell_sketch_click(spark, d), SPEC, *DAYS)


def as_of_sketch(spark, d):
    """The sketch in force on every seventh day, by an as-of join with the runs."""
    runs = lifespan_runs(spark, d)
    moments = runs.select("region_id").distinct().withColumn("t", F.explode(F.sequence(F.lit(0), F.lit(29), F.lit(7))))
    return C.in_force(runs, moments, SPEC)


def region_pack(spark, d):
    """All levels of the packed tree."""
    return spatial.pack_regions(ship_regions(spark, d), 8).select("snode", "parent", "slevel", *spatial.MBR)


def space_rollup(spark, d):
    rolled = spatial.rollup_space(cell_sketch_ship(spark, d), spatial.pack_regions(ship_regions(spark, d), 8), SPEC)
    return rolled.select("snode", "t", k_total(SPEC).alias("k_total"), ones(SPEC).alias("ones"))


def _entries(tree):
    return tree.select("snode", "tlevel", "entry", "t_from", "t_to", k_total(SPEC).alias("k_total"), "ones")


def time_tree(spark, d):
    runs = lifespan_runs(spark, d).withColumnRenamed("region_id", "snode")
    return _entries(temporal.build_time_tree(runs, SPEC, PageModel().fanout(SPEC)))


def time_pyramid(spark, d):
    cells = cell_sketch_click(spark, d).withColumnRenamed("region_id", "snode")
    return _entries(temporal.time_pyramid(cells, SPEC, PageModel().fanout(SPEC), DAYS[1]))


def cover_regions(spark, d):
    """The regions below the nodes that cover each query."""
    nodes = cut(spatial.pack_regions(ship_regions(spark, d), 8), "snodes")
    c = spatial.cover(nodes, ship_queries(spark))
    return c.join(spatial.ancestors(nodes), "snode").select("qid", "region_id")


# searches


def flat_union_count(spark, d):
    q = click_queries(spark)
    return C.answers(q, C.flat_union(cell_sketch_click(spark, d), carriers.lattice_regions(spark), q, SPEC), SPEC)


def flat_union_sql(spark, d):
    sql.register(spark, SPEC)
    cell_sketch_click(spark, d).createOrReplaceTempView("cells")
    carriers.lattice_regions(spark).createOrReplaceTempView("regions")
    click_queries(spark).createOrReplaceTempView("queries")
    return spark.sql(sql.flat_union_sql(SPEC))


def scan_count(spark, d):
    q = click_queries(spark)
    return C.answers(q, search.scan_search(click_forest(spark, d), q), SPEC)


def scan_count_aligned(spark, d):
    q = click_queries(spark)
    return C.answers(q, search.scan_search(click_forest(spark, d, aligned=True), q), SPEC)


def pruned_count(**how):
    return lambda spark, d: search.distinct_count(click_forest(spark, d), click_queries(spark), **how)


def pruned_count_aligned(spark, d):
    return search.distinct_count(click_forest(spark, d, aligned=True), click_queries(spark))


def pruned_count_ship(spark, d):
    return search.distinct_count(ship_forest(spark, d), ship_queries(spark))


def prune_cost(spark, d):
    """Mean pages by pruning and order, over one workload."""
    f, q = ship_forest(spark, d), ship_queries(spark, 0.25)
    out = measures.page_cost(search.scan_cost(f, q)).select(F.lit("scan").alias("prune"), F.lit("-").alias("order"), "spatial_pages", "temporal_pages", "pages")
    log = search.pruned_costs(f, q, [(prune, order) for prune in search.PRUNES for order in search.ORDERS])
    return out.unionByName(measures.page_cost(log, ["prune", "order"]))


def scan_pages(spark, d):
    """Pages of each query without pruning."""
    return search.scan_cost(ship_forest(spark, d), ship_queries(spark, 0.25))


def forest_entries(spark, d):
    """All entries of all temporal trees."""
    return ship_forest(spark, d).tnodes.select("snode", "tlevel", "entry", "page", "top", "t_from", "t_to", "p_from", "p_to", k_total(SPEC).alias("k_total"), "ones")


def rounds_cost(spark, d):
    """Pages of the search by whole frontiers, and how many rounds."""
    _, log = search.pruned_rounds(ship_forest(spark, d), ship_queries(spark, 0.25))
    return log


# sums


def sum_record_unrolled(spark, d):
    return sketches.with_estimate(sumsketch.sum_sketches(carriers.ship(spark, d).select("region_id", "object_id", "w").distinct(), ["region_id"], "object_id", "w", SPEC), SPEC)


def sum_max_unrolled(spark, d):
    return sketches.with_estimate(sumsketch.sum_sketches(carriers.ship(spark, d).select("region_id", "object_id", "w").distinct(), ["region_id"], "object_id", "w", SPEC, mode="max"), SPEC)


def sum_record_routed(spark, d):
    return sketches.with_estimate(sumsketch.sum_sketches(carriers.ship(spark, d).select("region_id", "object_id", "w").distinct(), ["region_id"], "object_id", "w", SPEC, route="record"), SPEC)


def sum_skip_ahead(spark, d):
    obs = carriers.ship(spark, d, weight="price")
    return sketches.with_estimate(sumsketch.cells_from_patterns(obs, ["region_id"], "object_id", "w", SPEC, skip=True), SPEC)


def sum_skip_ahead_documents(spark, d):
    """Large weights: characters of documents by language and source."""
    docs = carriers.table(spark, d, "documents").select("lang", "source", "doc_id", F.col("n_chars").alias("w"))
    return sketches.with_estimate(sumsketch.cells_from_patterns(docs, ["lang", "source"], "doc_id", "w", SPEC, skip=True), SPEC)


def skip_bits_of_weights(spark, d):
    w = spark.range(1, 2001).select(F.col("id").alias("w"))
    return w.select("w", sumsketch.skip_bits(F.col("w")).alias("x"))


def pruned_sum(spark, d):
    return search.distinct_sum(ship_sum_forest(spark, d), ship_queries(spark))


# exact answers and baselines


def _counted(obs, regions, queries):
    return exact.exact_distinct_count(obs, regions, queries).join(exact.exact_distinct_sum(obs, regions, queries).withColumnRenamed("exact", "exact_sum"), "qid")


def exact_distinct_click(spark, d):
    return _counted(click(spark, d), carriers.lattice_regions(spark), click_queries(spark))


def exact_distinct_ship(spark, d):
    return _counted(carriers.ship(spark, d), ship_regions(spark, d), ship_queries(spark))


def exact_distinct_tour(spark, d):
    return _counted(carriers.tour(spark, d), ship_regions(spark, d), ship_queries(spark))


def exact_contained(spark, d):
    """The relational query's own predicate: regions wholly in the window."""
    return exact.exact_distinct_count(click(spark, d), carriers.lattice_regions(spark), click_queries(spark, 0.35), "contained")


def exact_object_ids(spark, d):
    return exact.exact_ids(click(spark, d), carriers.lattice_regions(spark), click_queries(spark))


def approx_distinct(spark, d):
    return exact.approx_distinct_count(click(spark, d), carriers.lattice_regions(spark), click_queries(spark))


def nondistinct_flat(spark, d):
    return countforest.nondistinct(countforest.number_cells(click(spark, d)), carriers.lattice_regions(spark), click_queries(spark))


def nondistinct_forest(spark, d):
    nodes = cut(spatial.pack_regions(carriers.lattice_regions(spark), 8), "snodes")
    forest = countforest.count_forest(countforest.number_cells(click(spark, d)), nodes)
    return countforest.forest_counts(forest, nodes, click_queries(spark))


def average_per_step(spark, d):
    return C.average_per_step(click(spark, d), carriers.lattice_regions(spark), click_queries(spark))


def turnover(spark, d):
    average = average_per_step(spark, d)
    distinct = exact.exact_distinct_count(click(spark, d), carriers.lattice_regions(spark), click_queries(spark))
    return C.turnover(distinct, average, "exact")


def garage_highway(spark, d):
    """Equal average presence, different distinct counts: only the turnover tells the two apart."""
    obs = workload.garage_and_highway(spark)
    regions = spark.createDataFrame([(0, 0.0, 0.1, 0.0, 0.1), (1, 0.8, 0.9, 0.8, 0.9)], "region_id long, x_lo double, x_hi double, y_lo double, y_hi double")
    q = spark.createDataFrame([(0, 0.0, 0.2, 0.0, 0.2, 0, 19), (1, 0.7, 1.0, 0.7, 1.0, 0, 19)], "qid int, x_lo double, x_hi double, y_lo double, y_hi double, t_lo int, t_hi int")
    average, distinct = C.average_per_step(obs, regions, q), exact.exact_distinct_count(obs, regions, q)
    return distinct.join(average, "qid").join(C.turnover(distinct, average, "exact"), "qid")


def cube_distinct(spark, d):
    s = carriers.table(spark, d, "supplier").select(F.col("s_suppkey").alias("region_id"), "s_nationkey")
    n = carriers.table(spark, d, "nation").select("n_nationkey", "n_regionkey")
    obs = carriers.ship(spark, d, weight="one").join(s, "region_id").join(n, F.col("s_nationkey") == F.col("n_nationkey"))
    return exact.cube_distinct(obs, ["n_regionkey", "s_nationkey"]).na.fill(-1)  # of all


def rollup_distinct(spark, d):
    s = carriers.table(spark, d, "supplier").select(F.col("s_suppkey").alias("region_id"), "s_nationkey")
    n = carriers.table(spark, d, "nation").select("n_nationkey", "n_regionkey")
    obs = carriers.ship(spark, d, weight="one").join(s, "region_id").join(n, F.col("s_nationkey") == F.col("n_nationkey"))
    return exact.cube_distinct(obs, ["n_regionkey", "s_nationkey"], "rollup").na.fill(-1)  # of all


def hll_union_count(spark, d):
    return plug.flat_union(plug.cell_sketches(click(spark, d), "hll"), carriers.lattice_regions(spark), click_queries(spark), "hll")


def theta_union_count(spark, d):
    return plug.flat_union(plug.cell_sketches(click(spark, d), "theta"), carriers.lattice_regions(spark), click_queries(spark), "theta")


def theta_overlap(spark, d):
    obs = click(spark, d, region="event_type")
    types = [r[0] for r in obs.select("region_id").distinct().orderBy("region_id").limit(2).collect()]
    return plug.theta_overlap(obs, F.col("region_id") == types[0], F.col("region_id") == types[-1])


def bitmap_comparison(spark, d):
    """Mean error and bytes of a cell of bitmaps, by formula."""
    obs, regions, q = click(spark, d), carriers.lattice_regions(spark), click_queries(spark)
    truth, out = exact.exact_distinct_count(obs, regions, q), []
    for name, spec in (("fm", SPEC), ("fm corrected", replace(SPEC, estimator="corrected")), ("fm 1/0.77351", replace(SPEC, constant=1.2928))):
        e = C.answers(q, C.flat_union(C.cell_sketches(obs, spec), regions, q, spec), spec)
        out.append(measures.mean_relative_error(measures.relative_errors(e, truth)).select(F.lit(name).alias("sketch"), "queries", "mean_error", "stddev_error", F.lit(spec.bits * spec.m // 8).alias("cell_bytes")))
    return reduce(DataFrame.unionByName, out)


def sketch_comparison(spark, d):
    """Mean error, and mean bytes of a cell, of four sketches on one workload."""
    obs, regions, q = click(spark, d), carriers.lattice_regions(spark), click_queries(spark)
    truth = exact.exact_distinct_count(obs, regions, q)
    out = []
    for name, spec in (("fm", SPEC), ("fm corrected", replace(SPEC, estimator="corrected"))):
        e = C.answers(q, C.flat_union(C.cell_sketches(obs, spec), regions, q, spec), spec)
        out.append((name, measures.relative_errors(e, truth), float(spec.bits * spec.m // 8)))
    for kind in ("hll", "theta"):
        sketched = cut(plug.cell_sketches(obs, kind), f"{kind}-cells")
        e = plug.flat_union(sketched, regions, q, kind)
        out.append((kind, measures.relative_errors(e, truth), float(sketched.agg(F.avg(F.octet_length("sketch"))).first()[0] or 0)))
    rows = [measures.mean_relative_error(e).select(F.lit(n).alias("sketch"), "queries", "mean_error", "stddev_error", F.lit(round(b, 1)).alias("cell_bytes")) for n, e, b in out]
    return reduce(DataFrame.unionByName, rows)


# grids


def grid_snap(spark, d):
    return grid.to_grid(ship_points(spark, d), RES).groupBy("ix", "iy").agg(F.count(F.lit(1)).alias("n"))


def grid_cells(spark, d):
    return grid.grid_cells(ship_points(spark, d), RES, SPEC)


def grid_cover_cells(spark, d):
    """The finest cells below each query's cover."""
    top = grid.levels_of(RES)
    c = grid.grid_cover(ship_queries(spark), RES)
    size = F.call_function("shiftleft", F.lit(1), F.lit(top) - F.col("level"))
    run = lambda a: F.explode(F.sequence(F.col(a) * size, (F.col(a) + 1) * size - 1))
    fine = c.withColumn("fx", run("ix")).withColumn("fy", run("iy")).filter((F.col("fx") < RES) & (F.col("fy") < RES))
    return fine.select("qid", "fx", "fy")


def grid_pyramid_count(spark, d):
    q = ship_queries(spark)
    return C.answers(q, grid.pyramid_words(pyramid(spark, d), q, RES), SPEC)


def grid_pyramid_pruned(spark, d):
    q = ship_queries(spark)
    return C.answers(q, grid.pyramid_pruned(pyramid(spark, d), q, RES).select("qid", *SPEC.words), SPEC)


def grid_forest_count(spark, d):
    """The grid's cells as regions of a spatial tree: closed edges, so a window's edge cells may be more than the pyramid's."""
    f = once(spark, d, "grid-forest", lambda: grid.grid_forest(ship_points(spark, d), RES, SPEC))
    q = ship_queries(spark)
    return C.answers(q, search.scan_search(f, q), SPEC)


def grid_truth_points(spark, d):
    return grid.exact_points(ship_points(spark, d), ship_queries(spark))


def grid_truth_cells(spark, d):
    return grid.exact_cells(ship_points(spark, d), ship_queries(spark), RES)


def box_tree(spark, d):
    return once(spark, d, "box-tree", lambda: boxtree.BoxTree.build(ship_points(spark, d)))


def box_tree_count(spark, d):
    return box_tree(spark, d).count(ship_queries(spark))


def box_tree_pages(spark, d):
    return box_tree(spark, d).pages(ship_queries(spark))


# rules


def rule_cells(spark, d):
    return C.cell_sketches(click(spark, d, region="type_quadrant"), SPEC)


def horizon_union(spark, d):
    out = rules.horizon_union(rule_cells(spark, d), HORIZON, SPEC, *DAYS)
    return out.select("region_id", "t", k_total(SPEC).alias("k_total"), ones(SPEC).alias("ones"))


def horizon_window(spark, d):
    out = rules.horizon_window(rule_cells(spark, d), HORIZON, SPEC)
    return out.select("region_id", "t", k_total(SPEC).alias("k_total"), ones(SPEC).alias("ones"))


def pair_ratios(spark, d):
    out = rules.pair_ratios(rule_cells(spark, d), HORIZON, SPEC, *DAYS)
    return out.select("r_i", "r_j", "t", *[F.round(c, 4).alias(c) for c in ("n1", "n2", "n3", "overlap")])


def follow_count(spark, d):
    cells = rule_cells(spark, d)
    i, j = (r[0] for r in cells.select("region_id").distinct().orderBy("region_id").limit(2).collect())
    out = rules.follow_count(cells, i, j, 5, HORIZON, SPEC)
    return out.select(*[F.round(c, 4).alias(c) for c in ("n1", "n2", "n3", "overlap")])


def mine_rules(spark, d):
    return rules.mine_rules(rule_cells(spark, d), HORIZON, 0.5, 0.3, SPEC, *DAYS)


def mine_rules_pruned(spark, d):
    return rules.mine_rules(rule_cells(spark, d), HORIZON, 0.5, 0.3, SPEC, *DAYS, prune_confidence=True)


def mine_rules_near(spark, d):
    cells = cell_sketch_click(spark, d)
    return rules.mine_rules(cells, HORIZON, 0.5, 0.3, SPEC, *DAYS, regions=carriers.lattice_regions(spark), max_distance=0.15)


def mine_rules_exact(spark, d):
    return rules.mine_rules_exact(click(spark, d, region="type_quadrant"), HORIZON, 0.5, 0.3, *DAYS)


def mine_rules_raw(spark, d):
    """Empty cells by the formula as it is: it sees objects there."""
    return rules.mine_rules(rule_cells(spark, d), HORIZON, 0.5, 0.9, SPEC, *DAYS, empty="raw")


def shared_bit_recall(spark, d):
    """What the filter on shared bits keeps of all pairs, and of the witnesses among them, by least rank."""
    cells = rule_cells(spark, d)
    pairs = cut(rules.pair_ratios(cells, HORIZON, SPEC, *DAYS).select("r_i", "r_j", "t", (F.col("overlap") / F.col("n1") > 0.5).alias("witness")), "pairs")
    out = []
    for rank in (0, 1, 2, 3):
        kept = rules.shared_bit_pairs(cells, HORIZON, SPEC, *DAYS, rank).withColumn("kept", F.lit(1))
        n = lambda test: F.count(F.when(F.expr(test), 1))
        rated = pairs.join(kept, ["r_i", "r_j", "t"], "left")
        out.append(rated.agg(F.count(F.lit(1)).alias("pairs"), n("kept = 1").alias("kept"), n("witness").alias("witnesses"), n("witness AND kept = 1").alias("kept_witnesses")).select(F.lit(rank).alias("least_rank"), "*"))
    return reduce(DataFrame.unionByName, out)


#: Chances that are planted, bounds that are mined, and horizons.
PLANTED, MINED, HORIZONS = 0.95, 0.9, (5, 10, 15, 20, 25)


def rule_precision_recall(spark, d):
    """Planted rules found again, by horizon."""
    s = workload.sites(spark, d)
    planted = cut(workload.planted_rules(s), "planted")
    walks = [cut(w, "walks") for w in workload.walks(spark, d, s, planted, 100, PLANTED, PLANTED)]
    out = []
    for horizon in HORIZONS:
        obs = workload.follow(*walks, horizon)
        cells = cut(C.cell_sketches(obs, SPEC), "rule-cells")
        found = rules.mine_rules(cells, horizon, MINED, MINED, SPEC, 0, 100, screen=True)
        out.append(measures.precision_recall(found, planted).select(F.lit(horizon).alias("horizon"), "*"))
    return reduce(DataFrame.unionByName, out)


# measures


def click_errors(spark, d, spec, qrlen=0.15, qtlen=10):
    obs, regions = click(spark, d), carriers.lattice_regions(spark)
    q = workload.make_queries(spark, 100, qrlen, qtlen, *DAYS)
    e = C.answers(q, C.flat_union(C.cell_sketches(obs, spec), regions, q, spec), spec)
    return measures.relative_errors(e, exact.exact_distinct_count(obs, regions, q))


def workload_error(spark, d):
    return measures.mean_relative_error(click_errors(spark, d, SPEC))


def error_by_m(spark, d):
    """Mean errors by window side, a column for each number of bitmaps."""
    rows = [click_errors(spark, d, replace(SPEC, m=m), qrlen).select(F.lit(qrlen).alias("qrlen"), F.lit(f"m{m:02d}").alias("m"), "rel_error") for m in (8, 16, 32) for qrlen in (0.05, 0.1, 0.15, 0.2, 0.25)]
    return measures.error_profile(reduce(DataFrame.unionByName, rows), "qrlen", "m")


def member_log_sizes(spark, d):
    """Leaf entries of all trees of a level, if a node logs changes of its value, or of its members."""
    f = ship_forest(spark, d)
    value = f.tnodes.filter("tlevel = 0").groupBy("snode").agg(F.count(F.lit(1)).alias("n"))
    member = spatial.member_changes(cell_sketch_ship(spark, d), f.snodes, SPEC, *MONTHS).groupBy("snode").agg(F.count(F.lit(1)).alias("m"))
    both = f.snodes.select("snode", "slevel").join(value, "snode").join(member, "snode")
    return both.groupBy("slevel").agg(F.sum("n").alias("value_entries"), F.sum("m").alias("member_entries"))


def space_bounds(spark, d):
    """Bits of the sketches of all regions and steps, and of exact ids: the bounds on space."""
    obs = carriers.ship(spark, d, weight="one")
    n = obs.agg(F.countDistinct("region_id").alias("regions"), F.countDistinct("t").alias("steps"), F.countDistinct("object_id").alias("objects")).first()
    b = measures.size_bound(SPEC.m, n.regions, n.steps, n.objects)
    return spark.createDataFrame([(SPEC.m, n.regions, n.steps, n.objects, round(b["sketch_bits"], 2), round(b["exact_bits"], 2))], "m int, regions long, steps long, objects long, sketch_bits double, exact_bits double")


def containing_regions(spark, d):
    """Every region that holds a point: regions may overlap."""
    points = workload.unit_points(carriers.table(spark, d, "supplier").select(F.col("s_suppkey").alias("point")), "point")
    return workload.assign(points, ship_regions(spark, d)).select("point", "region_id")


def sum_special_weights(spark, d):
    """Zero and null weights count for nothing; weights in units of five."""
    obs = carriers.ship(spark, d).withColumn("w", F.when(F.col("object_id") % 5 == 0, 0).when(F.col("object_id") % 7 != 0, F.col("w") * 5))
    return sketches.with_estimate(sumsketch.sum_sketches(obs.select("region_id", "object_id", "w").distinct(), ["region_id"], "object_id", "w", SPEC, unit=5), SPEC)


def grid_size_by_res(spark, d):
    """Pyramid size against data size, by resolution."""
    n = carriers.table(spark, d, "lineitem").count()
    sizes = [(res, grid.grid_pyramid(ship_points(spark, d), res, SPEC, PageModel(), *MONTHS)) for res in (25, 50, 100)]
    return reduce(DataFrame.unionByName, [measures.size_report(p.tnodes, n, SPEC, p.pages).select(F.lit(res).alias("res"), "*") for res, p in sizes])


def size_ratio(spark, d):
    f = ship_forest(spark, d)
    return measures.size_report(f.tnodes, carriers.table(spark, d, "lineitem").count(), SPEC, f.pages, snodes=f.snodes)


def tree_heights(spark, d):
    return measures.heights(click_forest(spark, d).tnodes)


def relational_pages(spark, d):
    return measures.relational_pages(carriers.ship(spark, d, weight="one"), ship_queries(spark), PageModel())


# streams and moving objects


EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def stream_cells(spark, d):
    events = stream.observation_stream(spark, f"{d}/events.parquet*", EVENTS, maxFilesPerTrigger=1)
    return stream.stream_cells(events, SPEC, carriers.click_rows)


def flight_positions(spark, d):
    t = workload.trace(spark, d, workload.sites(spark, d))
    return t.select("t", "object_id", F.round("x", 9).alias("x"), F.round("y", 9).alias("y"), "w")


def nearest_base(spark, d):
    return workload.flight(spark, d, workload.sites(spark, d))


def busiest_cells(spark, d):
    """The ten cells with the highest estimates, ties by region and step."""
    return cell_counts(spark, d).orderBy(F.desc("k_total"), "region_id", "t").limit(10)


def empty_regions(spark, d):
    """Regions without any report in the first ten days (anti-join)."""
    seen = click(spark, d).filter(F.col("t") < 10).select("region_id").distinct()
    return carriers.lattice_regions(spark).join(seen, "region_id", "left_anti").select("region_id")


def live_nodes(spark, d):
    """How many entries of all trees hold a bit, by level."""
    return click_forest(spark, d).tnodes.groupBy("tlevel").agg(F.count(F.lit(1)).alias("entries"), F.sum(F.when(any_set(SPEC), 1).otherwise(0)).alias("nonempty"))


def step_unions(spark, d):
    """All regions' sketch of each day: the whole space as one node."""
    got = cell_sketch_click(spark, d).groupBy("t").agg(*union_exprs(SPEC))
    return sketches.with_estimate(got, SPEC)


QUERIES = {
    f.__name__: f
    for f in (
        entry_query, cell_sketch_click, cell_sketch_ship, cell_sketch_tour, cell_sketch_long, single_bitmap_estimate, corrected_estimate, cell_counts, union_of_cells, overlap_estimate,
        lifespan_runs, as_of_sketch, region_pack, space_rollup, time_tree, time_pyramid, cover_regions, flat_union_count, flat_union_sql, scan_count, scan_count_aligned, pruned_count_aligned, pruned_count_ship, prune_cost, scan_pages, forest_entries, rounds_cost,
        sum_record_unrolled, sum_max_unrolled, sum_record_routed, sum_skip_ahead, sum_skip_ahead_documents, skip_bits_of_weights, pruned_sum,
        exact_distinct_click, exact_distinct_ship, exact_distinct_tour, exact_contained, exact_object_ids, approx_distinct, nondistinct_flat, nondistinct_forest, average_per_step, turnover, garage_highway, cube_distinct, rollup_distinct,
        hll_union_count, theta_union_count, theta_overlap, sketch_comparison, bitmap_comparison, member_log_sizes, space_bounds, containing_regions, sum_special_weights, grid_size_by_res, mine_rules_raw, shared_bit_recall, grid_snap, grid_cells, grid_cover_cells, grid_pyramid_count, grid_pyramid_pruned, grid_forest_count, grid_truth_points, grid_truth_cells, box_tree_count, box_tree_pages,
        horizon_union, horizon_window, pair_ratios, follow_count, mine_rules, mine_rules_pruned, mine_rules_near, mine_rules_exact, rule_precision_recall, workload_error, error_by_m, size_ratio, tree_heights, relational_pages,
        stream_cells, flight_positions, nearest_base, busiest_cells, empty_regions, live_nodes, step_unions,
    )
}
QUERIES |= {f"pcsa_estimate_m{m}": pcsa_estimate(m) for m in (8, 16, 32)}
QUERIES |= {
    "pruned_count_rounds": pruned_count(), "pruned_count_subset": pruned_count(prune="subset"), "pruned_count_batched": pruned_count(batch=4),
    "pruned_count_gain": pruned_count(mode="heap", order="gain"), "pruned_count_ones": pruned_count(mode="heap", order="ones"), "pruned_count_fifo": pruned_count(mode="heap", order="fifo"),
}
