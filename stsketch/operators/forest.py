"""The index: a spatial tree whose nodes have a temporal tree of sketches each."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.bits import union_exprs, zeros
from ..shared import cut
from ..spec import PageModel, SketchSpec
from .cells import lifespans
from .spatial import ancestors, member_changes, pack_regions, rollup_space
from .temporal import aligned_entries, aligned_height, build_time_tree, finish, time_pyramid


@dataclass
class Forest:
    """The index.

    ``tnodes`` are a union of tables: those of appends hold what was open when
    they were made. An entry's ``top`` is its tree's root level when it was
    written. ``cells`` (by node and step) are kept for late bits; a node and step
    may have several rows, which count as their OR. ``snodes`` hold no sketch,
    which keeps their pages full.
    """

    spec: SketchSpec
    pages: PageModel
    snodes: DataFrame
    tnodes: DataFrame
    cells: DataFrame
    t_min: int
    t_max: int
    aligned: bool = False
    log: str = "value"

    def register(self, name: str = "forest") -> None:
        """Temporary views of the node tables, for SQL."""
        self.snodes.createOrReplaceTempView(f"{name}_snodes")
        self.tnodes.createOrReplaceTempView(f"{name}_tnodes")


def span(cells: DataFrame) -> tuple[int, int] | None:
    lo, hi = cells.agg(F.min("t"), F.max("t")).first()
    return None if lo is None else (int(lo), int(hi))


def history(cells: DataFrame, t_min: int | None, t_max: int | None) -> tuple[int, int]:
    """The steps of an index: those given, which must hold all cells, or those of the cells."""
    found = span(cells)
    lo, hi = found or (0, 0)
    lo, hi = lo if t_min is None else t_min, hi if t_max is None else t_max
    if found and not lo <= found[0] <= found[1] <= hi:
        raise ValueError(f"cells of steps {found} lie outside of {lo, hi}")
    return lo, hi


def _trees(cells: DataFrame, raw: DataFrame, snodes: DataFrame, spec: SketchSpec, pages: PageModel, t_min: int, t_max: int, aligned: bool, log: str) -> DataFrame:
    fanout = pages.fanout(spec)
    if aligned:
        return time_pyramid(cells, spec, fanout, t_max, t_min)
    marks = member_changes(raw, snodes, spec, t_min, t_max).join(cells.select("snode").distinct(), "snode", "left_semi") if log == "member" else None
    return build_time_tree(lifespans(cells, spec, t_min, t_max, "snode", marks), spec, fanout)


def build_forest(cells: DataFrame, regions: DataFrame, spec: SketchSpec, pages: PageModel | None = None, t_min: int | None = None, t_max: int | None = None, aligned: bool = False, log: str = "value", snodes: DataFrame | None = None) -> Forest:
    """From ``region_id, t, words`` and region rectangles.

    aligned: calendar-aligned temporal trees instead of change-ranked ones.
    log: a node's tree has an entry for each change of its value, or of a member's.
    snodes: the spatial tree, if another index over these regions has it already.
    """
    pages = pages or PageModel()
    lo, hi = history(cells, t_min, t_max)
    snodes = cut(pack_regions(regions, pages.spatial_fanout()), "snodes") if snodes is None else snodes
    rolled = rollup_space(cells, snodes, spec)
    tnodes = cut(_trees(rolled, cells, snodes, spec, pages, lo, hi, aligned, log), "tnodes")
    return Forest(spec, pages, snodes, tnodes, rolled, lo, hi, aligned, log)


def append(forest: Forest, new_cells: DataFrame) -> Forest:
    """The forest after more cells: new steps, or late bits of old ones. OR makes a repeated batch harmless.

    New steps read and write the open pages alone; closed ones stay where they
    are. Nodes with late bits, and nodes first seen, get new trees. ``compact``
    puts the tables of many appends into one.
    """
    spec = forest.spec
    fresh = rollup_space(new_cells, forest.snodes, spec)
    found = span(fresh)
    if found is None:
        return forest
    if found[0] < forest.t_min:
        raise ValueError(f"step {found[0]} lies before the index begins, at {forest.t_min}")
    late = fresh.filter(F.col("t") <= forest.t_max).select("snode").distinct()
    new = fresh.select("snode").distinct().join(forest.tnodes.select("snode").distinct(), "snode", "left_anti")
    touched = cut(late.union(new).distinct(), "touched-nodes")
    hi = max(found[1], forest.t_max)
    cells = forest.cells.unionByName(fresh)
    if not touched.isEmpty():
        whole = cells.join(touched, "snode", "left_semi").groupBy("snode", "t").agg(*union_exprs(spec))
        regions = _regions(whole, forest.snodes, cells, touched, spec) if forest.log == "member" else None
        trees = cut(_trees(whole, regions, forest.snodes, spec, forest.pages, forest.t_min, hi, forest.aligned, forest.log), "new-trees")
        rest = forest.tnodes.join(touched, "snode", "left_anti")
    else:
        trees, rest = None, forest.tnodes
    if hi > forest.t_max:
        ahead = fresh.filter(F.col("t") > forest.t_max).join(touched, "snode", "left_anti")
        grow = _grow_aligned if forest.aligned else _grow
        grown = cut(grow(forest, rest.filter("open"), ahead, fresh.filter(F.col("t") > forest.t_max), hi), "open-pages")
        rest = rest.filter("NOT open").unionByName(grown)
    return replace(forest, cells=cells, tnodes=rest if trees is None else rest.unionByName(trees), t_max=hi)


def _regions(whole: DataFrame, snodes: DataFrame, cells: DataFrame, touched: DataFrame, spec: SketchSpec) -> DataFrame:
    """The cells of all regions below nodes."""
    below = ancestors(snodes).join(touched, "snode", "left_semi").select(F.col("region_id").alias("snode")).distinct()
    return cells.join(below, "snode", "left_semi").groupBy("snode", "t").agg(*union_exprs(spec)).withColumnRenamed("snode", "region_id")


def _grow(forest: Forest, opened: DataFrame, ahead: DataFrame, all_ahead: DataFrame, hi: int) -> DataFrame:
    """The open pages of trees by change after the steps up to ``hi``, and the pages that this closes."""
    spec, fanout = forest.spec, forest.pages.fanout(forest.spec)
    keep = ["snode", "entry", "t_from", "t_to", *spec.words]
    leaves = opened.filter("tlevel = 0").select(*keep)
    newest = Window.partitionBy("snode").orderBy(F.desc("entry"))
    leaves = leaves.withColumn("__newest", F.row_number().over(newest) == 1)
    last = leaves.filter("__newest").select("snode", F.col("entry").alias("__e"), F.col("t_from").alias("__from"), *spec.words)
    # the sketch in force at the last step is where the new runs begin
    state = last.select("snode", F.lit(forest.t_max).alias("t"), *spec.words)
    since = lambda cells, marks: lifespans(cells, spec, forest.t_max, hi, "snode", marks)
    marks = None
    if forest.log == "member":
        leaf = forest.snodes.filter("is_leaf").select("snode")
        region, theirs = state.join(leaf, "snode", "left_semi"), all_ahead.join(leaf, "snode", "left_semi").select("snode", "t", *spec.words)
        seen_first = theirs.select("snode").distinct().join(region.select("snode"), "snode", "left_anti").select("snode", F.lit(forest.t_max).alias("t"), *zeros(spec))
        changes = since(region.unionByName(seen_first).unionByName(theirs), None).filter(F.col("t_from") > forest.t_max)
        marks = changes.select(F.col("snode").alias("region_id"), F.col("t_from").alias("t")).join(ancestors(forest.snodes), "region_id").select("snode", "t").distinct()
        marks = marks.join(last.select("snode"), "snode", "left_semi")
    runs = since(state.unionByName(ahead.select("snode", "t", *spec.words)), marks).join(last.select("snode", "__e", "__from"), "snode")
    rank = F.row_number().over(Window.partitionBy("snode").orderBy("t_from")) - 1
    runs = runs.select("snode", (F.col("__e") + rank).cast("long").alias("entry"), F.when(F.col("t_from") == forest.t_max, F.col("__from")).otherwise(F.col("t_from")).cast("int").alias("t_from"), "t_to", *spec.words)
    rows = leaves.filter("NOT __newest").select(*keep).unionByName(runs)
    page = F.floor(F.col("entry") / F.lit(fanout)).cast("long")
    levels = []
    for k in range(forest.pages.height(hi - forest.t_min + 1, fanout)):
        if k:
            # entries of pages that were opened replace those that pointed to them; a level exists over two pages or more
            some = below.groupBy("snode").agg(F.max("page").alias("__max")).filter("__max > 0").select("snode")
            up = below.join(some, "snode", "left_semi").groupBy("snode", F.col("page").alias("entry")).agg(F.min("t_from").alias("t_from"), F.max("t_to").alias("t_to"), *union_exprs(spec))
            old = opened.filter(F.col("tlevel") == k).select(*keep).join(up.select("snode", "entry"), ["snode", "entry"], "left_anti")
            rows = old.unionByName(up.select(*keep))
        rows = rows.withColumn("page", page).withColumn("tlevel", F.lit(k))
        below = cut(rows.withColumn("open", F.col("page") == F.max("page").over(Window.partitionBy("snode"))), f"open-level-{k}")
        levels.append(below)
    top = reduce(DataFrame.unionByName, levels).groupBy("snode").agg(F.max("tlevel").alias("top"))
    return finish([level.join(top, "snode") for level in levels], spec)


def _grow_aligned(forest: Forest, opened: DataFrame, ahead: DataFrame, all_ahead: DataFrame, hi: int) -> DataFrame:
    """The same of trees by calendar: new steps are merged into the entries that cover them."""
    spec, fanout = forest.spec, forest.pages.fanout(forest.spec)
    height = aligned_height(forest.t_min, hi, fanout)
    was = aligned_height(forest.t_min, forest.t_max, fanout)
    levels = []
    for k in range(height + 1):
        new = ahead.select("snode", F.floor((F.col("t") - forest.t_min) / F.lit(fanout**k)).cast("long").alias("entry"), *spec.words)
        if k <= was:
            old = opened.filter(F.col("tlevel") == k).select("snode", "entry", *spec.words)
        else:
            old = opened.filter(F.col("tlevel") == was).select("snode", F.floor(F.col("entry") / F.lit(fanout ** (k - was))).cast("long").alias("entry"), *spec.words)
        levels.append(aligned_entries(old.unionByName(new).groupBy("snode", "entry").agg(*union_exprs(spec)), k, height, spec, fanout, forest.t_min, hi))
    return finish(levels, spec)


def compact(forest: Forest) -> Forest:
    """The same forest in tables of its own."""
    cells = forest.cells.groupBy("snode", "t").agg(*union_exprs(forest.spec))
    return replace(forest, tnodes=cut(forest.tnodes, "tnodes"), cells=cut(cells, "node-cells"))


def save(forest: Forest, path: str) -> None:
    """Node tables as Parquet: entries by level, sorted by node and time, so that files can be skipped on both."""
    spark = forest.snodes.sparkSession
    forest.snodes.write.parquet(f"{path}/snodes")
    forest.tnodes.repartitionByRange("snode", "t_from").sortWithinPartitions("snode", "t_from").write.partitionBy("tlevel").parquet(f"{path}/tnodes")
    forest.cells.write.parquet(f"{path}/cells")
    meta = [(forest.spec.to_json(), forest.pages.page, forest.t_min, forest.t_max, forest.aligned, forest.log)]
    spark.createDataFrame(meta, "spec string, page int, t_min int, t_max int, aligned boolean, log string").coalesce(1).write.json(f"{path}/meta")


def load(spark: SparkSession, path: str, spec: SketchSpec | None = None) -> Forest:
    """The stored forest; a ``spec`` that doesn't fit its sketches is an error."""
    m = spark.read.schema("spec string, page int, t_min int, t_max int, aligned boolean, log string").json(f"{path}/meta").first()
    stored = SketchSpec.from_json(m.spec)
    if spec is not None:
        spec.require(stored)
        stored = spec
    return Forest(stored, PageModel(m.page), spark.read.parquet(f"{path}/snodes"), spark.read.parquet(f"{path}/tnodes"), spark.read.parquet(f"{path}/cells"), m.t_min, m.t_max, m.aligned, m.log)
