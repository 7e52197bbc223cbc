"""Sketches of distinct sums.

A record (o, w) stands for w elements. ``mode="record"`` tells elements apart
by object, weight and number, so the sum runs over distinct (o, w);
``mode="max"`` by object and number, so each object counts with its largest w.

With ``skip`` the first x bits, which w elements set almost surely, are taken
as set, and only elements beyond them are inserted. How many those are, and
where they fall, is a function of the record: repeats change nothing. The
survivors of element i among w are found by jumps with geometric lengths.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import id_hash, rank_of, route_of
from ..spec import SketchSpec


def skip_bits(w: Column) -> Column:
    """How many low bits w elements set almost surely."""
    lg = F.log2(F.greatest(w, F.lit(3)).cast("double"))
    return F.when(w < 3, F.lit(0)).otherwise(F.greatest(F.floor(lg - F.lit(2.0) * F.log2(lg)), F.lit(0))).cast("int")


def _key(obj: Column, w: Column, mode: str) -> Column:
    if mode == "record":
        return F.concat_ws(":", obj.cast("string"), w.cast("string"))
    if mode == "max":
        return obj.cast("string")
    raise ValueError("mode is record or max")


def checked(df: DataFrame, obj: str, w: str, unit: float = 1) -> DataFrame:
    """Rows with integer weights in units; null ids and weights go, a negative weight is an error."""
    value = F.round(F.col(w) / F.lit(unit)).cast("long") if unit != 1 else F.col(w).cast("long")
    rows = df.filter(F.col(obj).isNotNull() & F.col(w).isNotNull()).withColumn("__w", value)
    bad = F.when(F.col("__w") < 0, F.raise_error(F.lit("negative weight")).cast("boolean")).otherwise(F.lit(True))
    return rows.filter(bad).filter("__w > 0")


def elements(df: DataFrame, obj: str, w: str, spec: SketchSpec, mode: str = "record", skip: bool = False, unit: float = 1) -> DataFrame:
    """Adds ``__h`` (the element's hash) and ``__x`` (bits skipped); a row for each element inserted.

    The skipped bits themselves are a row with ``__h`` null.
    """
    rows = checked(df, obj, w, unit)
    o, weight = F.col(obj), F.col("__w")
    key = _key(o, weight, mode)
    if not skip:
        each = rows.withColumn("__i", F.explode(F.sequence(F.lit(1).cast("long"), weight)))
        # an object of weight 1 is its own element, as in a count
        text = F.concat_ws(":", key, F.col("__i").cast("string"))
        text = F.when(weight == 1, o.cast("string")).otherwise(text) if mode == "record" else F.when(F.col("__i") == 1, o.cast("string")).otherwise(text)
        return each.withColumn("__h", id_hash(text, spec.scheme)).withColumn("__x", F.lit(0))
    if mode != "record":
        raise ValueError("skip-ahead draws of different weights aren't nested: mode max is unrolled")
    x = skip_bits(weight)
    rows = rows.withColumn("__x", x)
    small = elements(rows.filter("__x = 0").drop("__w", "__x"), obj, w, spec, mode, False, unit)
    big = rows.filter("__x > 0").withColumn("__key", key)
    # Jumps over elements that set one of the first x bits: lengths are geometric with chance 2^-x.
    big = big.withColumn("__s", survivors(F.col("__key"), weight, F.col("__x"), spec.scheme))
    # never empty; the plain form would have the optimizer evaluate it once more in a filter
    each = big.withColumn("__i", F.explode_outer("__s")).drop("__s")
    each = each.withColumn("__h", F.when(F.col("__i") > 0, id_hash(F.concat_ws(":", F.col("__key"), F.col("__i").cast("string")), spec.scheme)))
    each = each.drop("__key")
    return small.select(*each.columns).unionByName(each)


def survivors(key: Column, w: Column, x: Column, scheme: str) -> Column:
    """0, and the numbers of the elements beyond the first ``x`` bits: their count is binomial (w, 2^-x)."""
    chance = F.pow(F.lit(2.0), -x.cast("double"))
    base = F.log1p(-chance)
    # more jumps than this would pass w but with a chance below 1e-12; the last one is checked
    mean = w.cast("double") * chance
    most = F.ceil(mean + F.lit(8.0) * F.sqrt(mean) + F.lit(32.0)).cast("int")

    def jump(a: Column, i: Column) -> Column:
        u = (id_hash(F.concat_ws("|", key, i.cast("string")), scheme) + F.lit(1)) / F.lit(float(2**60) + 1 if scheme == "md5" else float(2**63))
        at = a["at"] + 1 + F.least(F.floor(F.log(u) / base), w.cast("double")).cast("long")
        step = lambda v: F.struct(F.least(v, w + 1).alias("at"), F.when(v <= w, F.array_append(a["out"], v)).otherwise(a["out"]).alias("out"))
        return F.transform(F.array(at), step)[0]  # so that the hash is evaluated once

    zero = F.struct(F.lit(0).cast("long").alias("at"), F.array(F.lit(0).cast("long")).alias("out"))
    end = F.aggregate(F.sequence(F.lit(1), most), zero, jump)
    return F.transform(F.array(end), lambda e: F.when(e["at"] > w, e["out"]).otherwise(F.raise_error(F.lit("too few jumps")).cast("array<bigint>")))[0]


def sum_sketches(df: DataFrame, keys: list[str], obj: str, w: str, spec: SketchSpec, mode: str = "record", skip: bool = False, route: str = "element", unit: float = 1) -> DataFrame:
    """Words by ``keys``. route: each element picks its bitmap, or the whole record has one.

    Skipped bits belong to the record's bitmap, so skip-ahead routes by record.
    """
    each = elements(df, obj, w, spec, mode, skip, unit)
    if skip:
        route = "record"
    h = F.col("__h")
    rank = F.least(rank_of(h, spec) + F.col("__x"), F.lit(spec.bits - 1))
    if route == "record":
        record = F.when(F.col("__w") == 1, F.col(obj).cast("string")).otherwise(_key(F.col(obj), F.col("__w"), mode))
        number = route_of(id_hash(record, spec.scheme), spec)
    elif route == "element":
        number = route_of(h, spec)
    else:
        raise ValueError("route is element or record")
    one = F.lit(1).cast("long")
    bits = F.when(h.isNull(), F.call_function("shiftleft", one, F.col("__x")) - 1).otherwise(F.call_function("shiftleft", one, rank))
    rows = each.select(*keys, number.alias("__n"), bits.alias("__b"))
    word = F.floor(F.col("__n") / F.lit(spec.per_word)).cast("int")
    shifted = F.call_function("shiftleft", F.col("__b"), ((F.col("__n") % spec.per_word) * spec.bits).cast("int"))
    zero = F.lit(0).cast("long")
    return rows.groupBy(*keys).agg(*[F.bit_or(F.when(word == i, shifted).otherwise(zero)).alias(c) for i, c in enumerate(spec.words)])


def patterns(df: DataFrame, obj: str, w: str, spec: SketchSpec, **how) -> DataFrame:
    """The words of each distinct (object, weight), once; ``obj``, ``w`` and the words.

    A weight is constant over time, so observations can be joined with these
    instead of making every object's elements again at every step.
    """
    return sum_sketches(df.select(obj, w).distinct(), [obj, w], obj, w, spec, **how)


def cells_from_patterns(df: DataFrame, keys: list[str], obj: str, w: str, spec: SketchSpec, **how) -> DataFrame:
    """The same result as ``sum_sketches``, through ``patterns``."""
    from ..functions.bits import union_exprs

    return df.select(*keys, obj, w).join(patterns(df, obj, w, spec, **how), [obj, w]).groupBy(*keys).agg(*union_exprs(spec))
