"""Arithmetic on packed bitmaps, as column expressions over the word columns."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..spec import SketchSpec


def bitmap(spec: SketchSpec, j: int, prefix: str = "") -> Column:
    """Bitmap ``j`` on its own."""
    word = F.col(f"{prefix}w{j // spec.per_word}")
    return F.shiftright(word, spec.bits * (j % spec.per_word)).bitwiseAND(F.lit(2**spec.bits - 1))


def lowest_zero(x: Column) -> Column:
    """The number of ones below the lowest zero."""
    return F.bit_count(F.bitwise_not(x).bitwiseAND(x + 1) - 1)


def first_zeros(spec: SketchSpec, prefix: str = "") -> list[Column]:
    return [lowest_zero(bitmap(spec, j, prefix)) for j in range(spec.m)]


def k_total(spec: SketchSpec, prefix: str = "") -> Column:
    """The sum of the first zeros of all bitmaps."""
    return reduce(lambda a, b: a + b, first_zeros(spec, prefix)).cast("int")


def ones(spec: SketchSpec, prefix: str = "") -> Column:
    return reduce(lambda a, b: a + b, [F.bit_count(F.col(prefix + w)) for w in spec.words]).cast("int")


def any_set(spec: SketchSpec, prefix: str = "") -> Column:
    return reduce(lambda a, b: a | b, [F.col(prefix + w) != 0 for w in spec.words])


def zeros(spec: SketchSpec) -> list[Column]:
    return [F.lit(0).cast("long").alias(w) for w in spec.words]


def union_exprs(spec: SketchSpec, prefix: str = "") -> list[Column]:
    """OR of all rows: the sketch of the union."""
    return [F.bit_or(prefix + w).alias(w) for w in spec.words]


def prefix_mask(spec: SketchSpec, firsts: list[Column]) -> list[Column]:
    """Words with the ``firsts[j]`` lowest bits of each bitmap set."""
    out = []
    for i in range(len(spec.words)):
        word = F.lit(0).cast("long")
        for j in range(i * spec.per_word, min(spec.m, (i + 1) * spec.per_word)):
            low = F.call_function("shiftleft", F.lit(1).cast("long"), firsts[j]) - 1
            word = word.bitwiseOR(F.shiftleft(low, spec.bits * (j % spec.per_word)))
        out.append(word)
    return out


def bit_text(x: Column, bits: int) -> Column:
    """A bitmap as it is printed, lowest bit first."""
    return F.reverse(F.lpad(F.bin(x), bits, "0"))
