"""Ids to hashes, bitmap numbers and geometric ranks, as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..spec import SketchSpec


def id_hash(text: Column, scheme: str = "md5", seed: int = 0) -> Column:
    """A non-negative BIGINT from the text of the id, so that its type doesn't matter; of ``md5`` the first 15 hex digits."""
    if scheme == "xxhash64":
        return F.xxhash64(text.cast("string"), F.lit(seed)).bitwiseAND(F.lit(2**63 - 1))
    plain = text.cast("string") if not seed else F.concat(text.cast("string"), F.lit(f"#{seed}"))
    return F.conv(F.substring(F.md5(plain.cast("binary")), 1, 15), 16, 10).cast("long")


def uniform(*parts: Column | str | int) -> Column:
    """A number in [0, 1), the same on every run and in other engines, from keys."""
    cols = [p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts]
    return id_hash(F.concat_ws(":", *cols), "md5") / F.lit(float(2**60))


def route_of(h: Column, spec: SketchSpec) -> Column:
    """The bitmap an id belongs to, from its hash: stochastic averaging."""
    return (h % spec.m).cast("int")


def rank_of(h: Column, spec: SketchSpec) -> Column:
    """The bit an id sets, from 0: bit i with chance 2^-(i+1), the last takes the rest."""
    g = F.call_function("div", h, F.lit(spec.m).cast("long"))
    return F.least(F.bit_count(g.bitwiseAND(-g) - 1), F.lit(spec.bits - 1))
