"""Mixing sources to target weights along a time-varying curriculum.

1. Targets. Every source has a weight; a source's target is its share of the
   words asked for, at most ``cap`` times its own words, the excess reshared by
   weight. In closed form: with sources ordered by cap over weight, those up to
   a point stop at their cap and the others take one common multiple of their
   weight.
2. Demand. Along training time t in 0..1, a source's weight is
   ``w (1 + slope (2t - 1))``. Its integral from 0 to t, over the integral to 1,
   is the part of its target that is due by t: ``t + slope (t^2 - t)``.
3. Supply. Documents of a source stand in a fixed hashed order and are read
   round after round; the words before a copy are its place in the source's
   demand, and the inverse of (2) gives its training position.
4. ``ordered`` sorts copies by position with a range partitioning.

Words before a document are found by sums over hash buckets of a source and a
running sum within a bucket, so that a source with a third of all rows is
spread over all tasks, and equal rows are counted before the shuffle.

Defined cases: a null text has size 0; a null source is a source of its own,
the last; documents of size 0 take no words, and stand in the mix once for
each whole round; if no source has a word all targets are 0; a null
``doc_id`` is an id like any other; rows equal in doc_id, source and size are
interchangeable, and each gets the mean of what they take, in whole rounds,
from the lowest place on; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import NOT_SPACE, cut, parts

WEIGHTS = (5.0, 2.0, 1.0)
SLOPES = (0.5, -0.5, 0.0)


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(NOT_SPACE + "+")).cast("long"), F.lit(0).cast("long"))


def source_targets(sized: DataFrame, weights=WEIGHTS, slopes=SLOPES, cap: float = 3.0, share: float = 1.0) -> DataFrame:
    """A row for each source: ``source, source_size, weight, slope, target``.

    The windows run over one row for each source; sources, not documents, must
    fit a task here.
    """
    by_source = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    place = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    pick = lambda xs: F.element_at(F.array(*[F.lit(float(x)) for x in xs]), (place % len(xs) + 1).cast("int"))
    s = by_source.withColumn("weight", pick(weights)).withColumn("slope", pick(slopes))
    s = s.withColumn("cap", F.col("source_size") * F.lit(float(cap)))
    order = Window.orderBy((F.col("cap") / F.col("weight")).asc(), F.col("source").asc_nulls_last())
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy(F.lit(1))
    s = s.withColumn("total", F.sum("source_size").over(everything) * F.lit(float(share)))
    s = s.withColumn("left", F.col("total") - F.coalesce(F.sum("cap").over(before), F.lit(0.0)))
    s = s.withColumn("shares", F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
    # The first source in this order that isn't capped fixes the common multiple for all that follow.
    level = F.when(F.col("cap") / F.col("weight") > F.col("left") / F.col("shares"), F.col("left") / F.col("shares"))
    s = s.withColumn("level", F.first(level, ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, 0)))
    return s.select("source", "source_size", "weight", "slope", F.when(F.col("level").isNull(), F.col("cap")).otherwise(F.col("level") * F.col("weight")).alias("target"))


def due(t: Column, slope: Column) -> Column:
    """The part of a source's target that is due by time ``t``."""
    return t + slope * (t * t - t)


def position(part: Column, slope: Column) -> Column:
    """The inverse of ``due``: the time by which ``part`` of the target is due."""
    b = F.lit(1.0) - slope
    root = F.sqrt(F.greatest(b * b + F.lit(4.0) * slope * part, F.lit(0.0)))
    return F.when((F.abs(slope) < 1e-12) | (part <= 0), part).otherwise(F.lit(2.0) * part / (b + root))


def plan(docs: DataFrame, weights=WEIGHTS, slopes=SLOPES, cap: float = 3.0, share: float = 1.0, size: Column | None = None) -> DataFrame:
    """A row for each distinct (doc_id, source, size) with its number of rows, and what the mix takes of them.

    ``doc_id, source, size, rows, source_size, target, slope, rounds, extra,
    before``: each row is read ``rounds`` times, the first ``extra`` rows once
    more; ``before`` is the words of its source that stand before it.
    """
    thin = docs.select("doc_id", "source", (word_count(F.col("text")) if size is None else size).alias("size"))
    thin = cut(thin.groupBy("doc_id", "source", "size").agg(F.count(F.lit(1)).alias("rows")), "mix-sizes")
    weighed = thin.select("source", (F.col("size") * F.col("rows")).alias("size"))
    targets = cut(source_targets(weighed, weights, slopes, cap, share), "mix-targets")
    buckets = max(64, 2 * parts(docs.sparkSession))
    # an order that other engines can repeat
    hashed = F.conv(F.substring(F.md5(F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit(":"), F.col("size").cast("string")).cast("binary")), 1, 15), 16, 10)
    thin = thin.withColumn("hash", hashed.cast("long"))
    # buckets are ranges of the hash, so they are in its order
    thin = thin.withColumn("bucket", F.floor(F.col("hash") / F.lit(float(2**60)) * buckets).cast("int"))
    words = F.col("size") * F.col("rows")
    sums = thin.groupBy("source", "bucket").agg(F.sum(words).alias("n"))
    earlier = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select(F.col("source").alias("s"), F.col("bucket").alias("b"), F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("from"))
    inside = Window.partitionBy("source", "bucket").orderBy("hash", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    thin = thin.withColumn("at", F.coalesce(F.sum(words).over(inside), F.lit(0)))
    thin = thin.join(offsets, F.col("source").eqNullSafe(F.col("s")) & (F.col("bucket") == F.col("b")))
    targets = targets.withColumnRenamed("source", "t_source")
    out = thin.join(targets, F.col("source").eqNullSafe(F.col("t_source"))).withColumn("before", F.col("from") + F.col("at"))
    rounds = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(1))
    out = out.withColumn("rounds", rounds.cast("long"))
    rest = F.col("target") - F.col("rounds") * F.col("source_size")
    # A row is read once more if the middle of its words lies before the rest of the target.
    extra = F.when(F.col("size") > 0, F.floor((rest - F.col("before")) / F.col("size") + F.lit(0.5))).otherwise(F.lit(0))
    out = out.withColumn("extra", F.least(F.greatest(extra, F.lit(0)), F.col("rows")).cast("long"))
    return out.select("doc_id", "source", "size", "rows", "source_size", "target", "slope", "rounds", "extra", "before")


def _position_of(round_: Column) -> Column:
    part = (round_ * F.col("source_size") + F.col("before") + F.col("k") * F.col("size")).cast("double") / F.greatest(F.col("target"), F.lit(1.0))
    return position(F.least(F.greatest(part, F.lit(0.0)), F.lit(1.0)), F.col("slope"))


def mix_table(docs: DataFrame, **params) -> DataFrame:
    """``doc_id, size, source_size, target, taken, copies, first_position, last_position``, a row for each row.

    Rows come in the order of ``first_position``, range-partitioned.
    """
    p = plan(docs, **params)
    p = p.withColumn("k", F.explode(F.sequence(F.lit(0).cast("long"), F.col("rows") - 1)))
    copies = F.col("rounds") + F.when(F.col("k") < F.col("extra"), 1).otherwise(0)
    p = p.withColumn("copies", copies.cast("long"))
    first = F.when(F.col("copies") > 0, _position_of(F.lit(0)))
    last = F.when(F.col("copies") > 0, _position_of(F.col("copies") - 1))
    p = p.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"), "copies", first.alias("first_position"), last.alias("last_position"))
    p = cut(p, "mix-plan")  # the range partitioning looks at its input twice
    return p.repartitionByRange(parts(docs.sparkSession), "first_position", "doc_id").sortWithinPartitions("first_position", "doc_id")


def _numbered(rows: DataFrame, docs: DataFrame) -> DataFrame:
    """Adds ``__k``, the place of a row among those that share id, source and size.

    They may be very many (a null id): places are counted by ranges of a hash of
    the row, and rows are ranked within a range.
    """
    ranges = max(64, 2 * parts(docs.sparkSession))
    own = F.xxhash64(*[F.col(f"`{f.name}`") for f in docs.schema.fields if "map<" not in f.dataType.simpleString() and f.dataType.typeName() != "variant"])
    rows = rows.withColumn("__h", own).withColumn("__r", F.floor(F.shiftrightunsigned("__h", 1) / F.lit(float(2**63)) * ranges).cast("int"))
    keys = ["doc_id", "source", "__size"]
    sums = rows.groupBy(*keys, "__r").agg(F.count(F.lit(1)).alias("__n"))
    earlier = Window.partitionBy(*keys).orderBy("__r").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select(F.col("doc_id").alias("o_id"), F.col("source").alias("o_source"), F.col("__size").alias("o_size"), F.col("__r").alias("o_r"), F.coalesce(F.sum("__n").over(earlier), F.lit(0)).alias("__from"))
    inside = F.row_number().over(Window.partitionBy(*keys, "__r").orderBy("__h")) - 1
    same = F.col("doc_id").eqNullSafe(F.col("o_id")) & F.col("source").eqNullSafe(F.col("o_source")) & (F.col("__size") == F.col("o_size")) & (F.col("__r") == F.col("o_r"))
    out = rows.withColumn("__in", inside).join(offsets, same)
    return out.withColumn("__k", (F.col("__from") + F.col("__in")).cast("long")).drop("__h", "__r", "__in", "__from", "o_id", "o_source", "o_size", "o_r")


def mix(docs: DataFrame, **params) -> DataFrame:
    """The mix itself: the rows of ``docs``, each as often as it is read, in the order of training.

    Same columns as ``docs``. Rows equal in (doc_id, source, size) are told apart
    by a rank over a hash of the whole row; those equal in all are interchangeable.
    """
    p = plan(docs, **params).select(F.col("doc_id").alias("m_id"), F.col("source").alias("m_source"), F.col("size").alias("m_size"), F.struct("rows", "source_size", "target", "slope", "rounds", "extra", "before").alias("__m"))
    p = cut(p, "mix-places")
    cols = [F.col(f"`{c}`") for c in docs.columns]
    sized = docs.select(*cols, word_count(F.col("text")).alias("__size"))
    one = sized.join(p, F.col("doc_id").eqNullSafe(F.col("m_id")) & F.col("source").eqNullSafe(F.col("m_source")) & (F.col("__size") == F.col("m_size")))
    lone = one.filter("__m.rows = 1").withColumn("__k", F.lit(0).cast("long"))
    # without rows that share id, source and size, texts are dealt out once here
    one = lone if p.filter("__m.rows > 1").isEmpty() else lone.unionByName(_numbered(one.filter("__m.rows > 1"), docs))
    copies = F.col("__m.rounds") + F.when(F.col("__k") < F.col("__m.extra"), 1).otherwise(0)
    one = one.filter(copies > 0).withColumn("__round", F.explode(F.sequence(F.lit(0).cast("long"), copies - 1)))
    part = (F.col("__round") * F.col("__m.source_size") + F.col("__m.before") + F.col("__k") * F.col("__size")).cast("double") / F.greatest(F.col("__m.target"), F.lit(1.0))
    one = one.select(*cols, position(F.least(F.greatest(part, F.lit(0.0)), F.lit(1.0)), F.col("__m.slope")).alias("__position"))
    one = cut(one, "mix-rows")
    return one.repartitionByRange(parts(docs.sparkSession), "__position", "doc_id").sortWithinPartitions("__position", "doc_id").select(*cols)
