"""Jump consistent hashing: a stable key and the number of shards decide the shard.

There is no ring table: the shard follows from the key by arithmetic alone, and
with one more shard only the rows that move into it change place.

Only DataFrame functions are used. The 64-bit steps of the generator are done
on two 32-bit halves, so nothing overflows under ANSI arithmetic.

Defined cases: a null key counts as -1; a null text has size 1 and the CRC of
the empty text; rows that are equal in key, size and CRC are interchangeable
and get neighbouring slots; an empty table gives an empty result. A column of
the input that has the name of a result column is replaced.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import parts

#: Fixed values of the published generator: its multiplier, in high and low 32 bits.
MULTIPLIER_HIGH, MULTIPLIER_LOW = divmod(2862933555777941757, 2**32)
LOW = 2**32 - 1


def jump_shards(key: Column, shards: int) -> Column:
    """``struct(shard, grown)``: the shards of a BIGINT key among ``shards`` and ``shards + 1``.

    The number of jumps is the sum of independent events of chance 1/i, so
    about ln(shards); the bound on steps is the number of shards or 256, and
    exceeding it (chance below 1e-100) is an error rather than a wrong shard.
    """
    n = shards + 1
    k = F.coalesce(key.cast("long"), F.lit(-1))
    start = F.struct(
        F.shiftrightunsigned(k, 32).alias("hi"), k.bitwiseAND(F.lit(LOW)).alias("lo"),
        F.lit(0).cast("long").alias("shard"), F.lit(0).cast("long").alias("grown"), F.lit(0).cast("long").alias("at"),
    )

    def step(a: Column, _: Column) -> Column:
        hi, lo = a["hi"], a["lo"]
        top, bottom = F.shiftright(lo, 16), lo.bitwiseAND(F.lit(0xFFFF))
        t0 = bottom * F.lit(MULTIPLIER_LOW) + F.lit(1)
        t1 = top * F.lit(MULTIPLIER_LOW)
        low = t0 + F.shiftleft(t1.bitwiseAND(F.lit(0xFFFF)), 16)
        crossed = F.shiftleft((F.shiftright(hi, 16) * F.lit(MULTIPLIER_LOW)).bitwiseAND(F.lit(0xFFFF)), 16) + hi.bitwiseAND(F.lit(0xFFFF)) * F.lit(MULTIPLIER_LOW)
        high = F.shiftright(low, 32) + F.shiftright(t1, 16) + (lo * F.lit(MULTIPLIER_HIGH)).bitwiseAND(F.lit(LOW)) + crossed.bitwiseAND(F.lit(LOW))
        new_hi = high.bitwiseAND(F.lit(LOW))
        draw = F.shiftright(new_hi, 1) + F.lit(1)
        jump = F.floor((a["at"] + 1).cast("double") * (F.lit(float(2**31)) / draw.cast("double"))).cast("long")
        moved = F.struct(
            new_hi.alias("hi"), low.bitwiseAND(F.lit(LOW)).alias("lo"),
            F.when(a["at"] < shards, a["at"]).otherwise(a["shard"]).alias("shard"), a["at"].alias("grown"), jump.alias("at"),
        )
        return F.when(a["at"] >= n, a).otherwise(moved)

    steps = min(n, 256)
    end = F.aggregate(F.sequence(F.lit(1), F.lit(steps + 1)), start, step)
    done = F.when(end["at"] >= n, end).otherwise(F.raise_error(F.lit("jump hash did not end")).cast("struct<hi:bigint,lo:bigint,shard:bigint,grown:bigint,at:bigint>"))
    return F.transform(F.array(done), lambda e: F.struct(e["shard"].cast("int").alias("shard"), e["grown"].cast("int").alias("grown")))[0]


def shard_key(c: Column, kind: str) -> Column:
    """A BIGINT key: integers as they are, anything else by a hash of its text."""
    return c.cast("long") if kind in ("bigint", "int", "smallint", "tinyint") else F.xxhash64(c.cast("string"))


def assign_shards(docs: DataFrame, shards: int = 16, key: str = "doc_id", slots: bool = True) -> DataFrame:
    """All rows and columns of ``docs``, with ``shard``, ``grown_shard`` and, if asked for, ``slot``.

    ``slot`` counts from 0 without gaps within a shard. Rows are ranked within
    buckets of a shard, whose offsets come from a small table of counts, so no
    task has to hold a whole shard.
    """
    new = {"shard", "grown_shard"} | ({"slot"} if slots else set())
    kept = [c for c in docs.columns if c not in new]
    kind = dict(docs.dtypes)[key]
    out = docs.select(*[F.col(f"`{c}`") for c in kept], jump_shards(shard_key(F.col(key), kind), shards).alias("__jump"))
    out = out.select(*[F.col(f"`{c}`") for c in kept], F.col("__jump.shard").alias("shard"), F.col("__jump.grown").alias("grown_shard"))
    return with_slots(out, kept) if slots else out


def with_slots(rows: DataFrame, by: list[str], count: str | None = None) -> DataFrame:
    """Adds ``slot`` to rows that have ``shard``; ``count``: a column of how many rows a row stands for."""
    buckets = max(64, 2 * parts(rows.sparkSession))
    n = F.col(count) if count else F.lit(1)
    ranked = rows.withColumn("__hash", F.xxhash64(*[F.col(f"`{c}`") for c in by])).withColumn("__bucket", F.pmod("__hash", F.lit(buckets)).cast("int"))
    sums = ranked.groupBy("shard", "__bucket").agg(F.sum(n).alias("__n"))
    # shards x buckets rows at most
    before = Window.partitionBy("shard").orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select("shard", "__bucket", F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__from"))
    inside = Window.partitionBy("shard", "__bucket").orderBy("__hash", *[F.col(f"`{c}`") for c in by]).rowsBetween(Window.unboundedPreceding, -1)
    ranked = ranked.withColumn("__at", F.coalesce(F.sum(n).over(inside), F.lit(0)))
    out = ranked.join(offsets, ["shard", "__bucket"]).withColumn("slot", F.col("__from") + F.col("__at"))
    return out.drop("__hash", "__bucket", "__from", "__at")


def shard_table(docs: DataFrame, shards: int = 16) -> DataFrame:
    """``doc_id, size, text_crc32, law, shard, slot, grown_shard``, a row for each row of ``docs``.

    Equal rows are counted before the shuffle, so that a row repeated any number
    of times is ranked once.
    """
    text = F.coalesce("text", F.lit(""))
    thin = docs.select("doc_id", (F.octet_length(text) + F.lit(1)).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    distinct = thin.groupBy("doc_id", "size", "text_crc32").agg(F.count(F.lit(1)).alias("__copies"))
    jump = assign_shards(distinct, shards, slots=False)
    placed = with_slots(jump, ["doc_id", "size", "text_crc32"], "__copies")
    return placed.select(
        "doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard",
        F.explode(F.sequence(F.col("slot"), F.col("slot") + F.col("__copies") - 1)).alias("slot"), "grown_shard",
    )


def write_shards(placed: DataFrame, path: str) -> None:
    """Writes rows that have ``shard`` and ``slot``: a folder for each shard, rows in the order of slots."""
    n = parts(placed.sparkSession)
    placed.repartitionByRange(n, "shard", "slot").sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)
