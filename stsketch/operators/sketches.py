"""Duplicate-insensitive count sketches: building, union, estimates."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.bits import any_set, k_total, union_exprs
from ..functions.hashing import id_hash, rank_of, route_of
from ..spec import SketchSpec


def place(h: Column, spec: SketchSpec) -> tuple[Column, Column]:
    """Word number and bit within the word of a hashed id."""
    route, rank = route_of(h, spec), rank_of(h, spec)
    word = F.floor(route / F.lit(spec.per_word)).cast("int")
    return word, (route % spec.per_word) * spec.bits + rank


def fold(df: DataFrame, keys: list[str], h: Column, spec: SketchSpec) -> DataFrame:
    """Words by ``keys`` from a hash column: one bit for each row, OR-ed before and after the shuffle."""
    if spec.per_word == 1:
        word, bit = route_of(h, spec), rank_of(h, spec)
    else:
        word, bit = place(h, spec)
    rows = df.filter(h.isNotNull()).select(*keys, word.alias("__word"), F.call_function("shiftleft", F.lit(1).cast("long"), bit.cast("int")).alias("__bit"))
    zero = F.lit(0).cast("long")
    words = [F.bit_or(F.when(F.col("__word") == i, F.col("__bit")).otherwise(zero)).alias(w) for i, w in enumerate(spec.words)]
    return rows.groupBy(*keys).agg(*words)


def count_sketches(df: DataFrame, keys: list[str], obj: str | Column, spec: SketchSpec) -> DataFrame:
    """The sketch of the distinct objects of each key; null objects take no part."""
    col = F.col(obj) if isinstance(obj, str) else obj
    return fold(df.filter(col.isNotNull()), keys, id_hash(col, spec.scheme), spec)


def count_sketches_long(df: DataFrame, keys: list[str], obj: str, spec: SketchSpec) -> DataFrame:
    """The same bits as rows ``(keys, sketch_no, bits)``."""
    h = id_hash(F.col(obj), spec.scheme)
    rows = df.filter(F.col(obj).isNotNull()).select(*keys, route_of(h, spec).alias("sketch_no"), rank_of(h, spec).alias("__rank"))
    return rows.groupBy(*keys, "sketch_no").agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("__rank"))).alias("bits"))


def merge(df: DataFrame, keys: list[str], spec: SketchSpec) -> DataFrame:
    """OR of the sketches of each key."""
    return df.groupBy(*keys).agg(*union_exprs(spec))


def estimate_of(k: Column, spec: SketchSpec, empty: Column) -> Column:
    share = k / F.lit(float(spec.m))
    if spec.estimator == "corrected":
        raw = F.lit(1.2928 * spec.m) * (F.pow(F.lit(2.0), share) - F.pow(F.lit(2.0), F.lit(-1.75) * share))
    else:
        raw = F.lit(spec.constant * spec.m) * F.pow(F.lit(2.0), share)
    return F.when(empty, F.lit(0.0)).otherwise(raw) if spec.empty_as_zero else raw


def estimate(spec: SketchSpec, prefix: str = "") -> Column:
    """The estimated number of elements of the words of a row."""
    return estimate_of(k_total(spec, prefix), spec, ~any_set(spec, prefix))


def with_estimate(df: DataFrame, spec: SketchSpec, name: str = "estimate") -> DataFrame:
    """Replaces the words by ``k_total`` and the estimate."""
    keep = [c for c in df.columns if c not in spec.words]
    return df.select(*keep, k_total(spec).alias("k_total"), F.round(estimate(spec), 4).alias(name))


def union_estimate(cells: DataFrame, chosen: DataFrame, spec: SketchSpec) -> DataFrame:
    """The estimate of any set of cells: ``chosen`` names (region_id, t), in any number."""
    return with_estimate(cells.join(F.broadcast(chosen), ["region_id", "t"], "left_semi").agg(*union_exprs(spec)).na.fill(0), spec)


def overlap(pairs: DataFrame, spec: SketchSpec, left: str = "a_", right: str = "b_") -> DataFrame:
    """Adds ``n1, n2, n3, overlap`` to rows with the words of two sketches: both, and their union."""
    both = [F.col(left + w).bitwiseOR(F.col(right + w)).alias("u_" + w) for w in spec.words]
    keep = [c for c in pairs.columns if c not in {p + w for p in (left, right) for w in spec.words}]
    n = pairs.select("*", *both)
    n = n.select(*keep, estimate(spec, left).alias("n1"), estimate(spec, right).alias("n2"), estimate(spec, "u_").alias("n3"))
    return n.withColumn("overlap", F.col("n1") + F.col("n2") - F.col("n3"))
