"""Cost and accuracy measures over workloads."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import PageModel, SketchSpec
from .cells import as_queries


def relative_errors(estimates: DataFrame, truth: DataFrame, estimate: str = "estimate", exact: str = "exact") -> DataFrame:
    """``qid, estimate, exact, rel_error``; the error is null where the truth is 0."""
    e, t = F.col(estimate), F.col(exact).cast("double")
    return estimates.join(truth, "qid", "full").select("qid", e.alias("estimate"), t.alias("exact"), F.when(t > 0, F.abs(t - e) / t).alias("rel_error"))


def mean_relative_error(errors: DataFrame, by: list[str] | None = None) -> DataFrame:
    """``queries, empty, mean_error, stddev_error``: queries without an answer are counted apart."""
    return errors.groupBy(*(by or [])).agg(
        F.count(F.lit(1)).alias("queries"), F.count(F.when(F.col("rel_error").isNull(), 1)).alias("empty"),
        F.round(F.avg("rel_error"), 6).alias("mean_error"), F.round(F.coalesce(F.stddev_pop("rel_error"), F.lit(0.0)), 6).alias("stddev_error"),
    )


def error_profile(errors: DataFrame, point: str, by: str) -> DataFrame:
    """The mean error at each point of a sweep, a column for each value of ``by``; and its spread is the stability."""
    return errors.groupBy(point).pivot(by).agg(F.round(F.avg("rel_error"), 6))


def stability(errors: DataFrame, point: str, by: str) -> DataFrame:
    """``by, lowest, highest, spread`` of the mean errors over the points of a sweep."""
    means = errors.groupBy(by, point).agg(F.avg("rel_error").alias("e"))
    return means.groupBy(by).agg(F.round(F.min("e"), 6).alias("lowest"), F.round(F.max("e"), 6).alias("highest"), F.round(F.max("e") - F.min("e"), 6).alias("spread"))


def page_cost(log: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Mean page accesses a query, spatial and temporal."""
    return log.groupBy(*(by or [])).agg(
        F.round(F.avg("spatial_pages"), 4).alias("spatial_pages"), F.round(F.avg("temporal_pages"), 4).alias("temporal_pages"),
        F.round(F.avg(F.col("spatial_pages") + F.col("temporal_pages")), 4).alias("pages"),
    )


def relational_pages(obs: DataFrame, queries: DataFrame, pages: PageModel, tuple_bytes: int = 16) -> DataFrame:
    """``qid, pages``: the height of a tree over time, and the pages of the interval's tuples."""
    per_step = obs.groupBy("t").agg(F.count(F.lit(1)).alias("n"))
    n, steps = per_step.agg(F.sum("n"), F.count(F.lit(1))).first()
    height = pages.height(n or 0, pages.page // 8)
    q = F.broadcast(as_queries(queries))
    got = per_step.join(q, F.col("t").between(F.col("q_t_lo"), F.col("q_t_hi"))).groupBy("qid").agg(F.sum("n").alias("n"))
    out = queries.select("qid").join(got, "qid", "left").na.fill(0)
    return out.select("qid", (F.lit(height - 1) + F.greatest(F.ceil(F.col("n") / pages.tuples(tuple_bytes)), F.lit(1))).cast("long").alias("pages"))


def index_pages(tnodes: DataFrame) -> DataFrame:
    """``tlevel, entries, pages`` of all temporal trees."""
    each = tnodes.groupBy("tlevel", "snode", "page").agg(F.count(F.lit(1)).alias("n"))
    return each.groupBy("tlevel").agg(F.sum("n").alias("entries"), F.count(F.lit(1)).alias("pages"))


def size_report(tnodes: DataFrame, n_tuples: int, spec: SketchSpec, pages: PageModel, tuple_bytes: int = 16, snodes: DataFrame | None = None) -> DataFrame:
    """``index_entries, index_bytes, data_bytes, ratio``: entries of all trees, at their width, against the tuples."""
    inner = (snodes.count() * 20) if snodes is not None else 0
    n = tnodes.agg(F.count(F.lit(1)).alias("index_entries"))
    size = F.col("index_entries") * pages.entry_bytes(spec) + F.lit(inner)
    data = F.lit(n_tuples * tuple_bytes).cast("long")
    return n.select("index_entries", size.cast("long").alias("index_bytes"), data.alias("data_bytes"), F.round(size / data, 6).alias("ratio"))


def heights(tnodes: DataFrame) -> DataFrame:
    """``height, trees``: how many temporal trees have each height."""
    return tnodes.groupBy("snode").agg((F.max("tlevel") + 1).alias("height")).groupBy("height").agg(F.count(F.lit(1)).alias("trees"))


def speedup(slow: DataFrame, fast: DataFrame, column: str = "pages") -> DataFrame:
    """The ratio of two mean costs, each in one row."""
    return slow.select(F.col(column).alias("slow")).crossJoin(fast.select(F.col(column).alias("fast"))).select("slow", "fast", F.round(F.col("slow") / F.col("fast"), 4).alias("speedup"))


def precision_recall(found: DataFrame, planted: DataFrame) -> DataFrame:
    """``found, planted, correct, precision, recall`` of rules, as sets of (r_i, r_j)."""
    f, p = found.select("r_i", "r_j").distinct(), planted.select("r_i", "r_j").distinct()
    marks = f.withColumn("f", F.lit(1)).join(p.withColumn("p", F.lit(1)), ["r_i", "r_j"], "full")
    n = marks.agg(F.count("f").alias("found"), F.count("p").alias("planted"), F.count(F.col("f") * F.col("p")).alias("correct"))
    share = lambda a, b: F.round(F.when(F.col(b) > 0, F.col(a) / F.col(b)), 6)
    return n.select("*", share("correct", "found").alias("precision"), share("correct", "planted").alias("recall"))


def size_bound(m: int, regions: int, steps: int, objects: int) -> dict[str, float]:
    """Bits of the sketch matrix, m R T log n, and of exact ids, n T log n."""
    import math

    lg = math.log2(max(2, objects))
    return {"sketch_bits": m * regions * steps * lg, "exact_bits": objects * steps * lg}


def observed(df: DataFrame, name: str = "rows"):
    """``df`` and an observation that, after an action, holds its number of rows, without a pass of its own."""
    from pyspark.sql import Observation

    o = Observation(name)
    return df.observe(o, F.count(F.lit(1)).alias("rows")), o


def plan_cost(df: DataFrame) -> dict[str, int]:
    """Shuffles, broadcasts, scans and Python steps in the plan of ``df``."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return {k: sum(w in line for line in text.split("\n")) for k, w in (("shuffles", " Exchange "), ("broadcasts", "BroadcastExchange"), ("scans", "FileScan"), ("python", "Pandas"))}


def run_cost(df: DataFrame) -> dict[str, int]:
    """Runs ``df`` and gives what its operators have counted: files, bytes and rows scanned, shuffles with their bytes and rows, broadcast bytes."""
    query = df._jdf.queryExecution()
    query.toRdd().count()
    out = dict.fromkeys(("files", "scanned_bytes", "scanned_rows", "shuffles", "shuffled_bytes", "shuffled_rows", "broadcast_bytes"), 0)
    wanted = {
        "Scan": {"numFiles": "files", "filesSize": "scanned_bytes", "numOutputRows": "scanned_rows"},
        "Exchange": {"shuffleBytesWritten": "shuffled_bytes", "shuffleRecordsWritten": "shuffled_rows"},
        "BroadcastExchange": {"dataSize": "broadcast_bytes"},
    }
    waiting, seen = [query.executedPlan()], set()
    while waiting:
        node = waiting.pop()
        name = node.nodeName()
        if name.startswith("AdaptiveSparkPlan"):
            waiting.append(node.executedPlan())
        elif name.startswith(("ShuffleQueryStage", "BroadcastQueryStage", "ResultQueryStage")):
            waiting.append(node.plan())
        elif not name.startswith("ReusedExchange") and node.id() not in seen:
            seen.add(node.id())
            kind = "Scan" if name.startswith("Scan") else name
            out["shuffles"] += kind == "Exchange"
            for metric, to in wanted.get(kind, {}).items():
                found = node.metrics().get(metric)
                if found.isDefined():
                    out[to] += found.get().value()
        children = node.children()
        waiting += [children.apply(i) for i in range(children.size())]
    return out
