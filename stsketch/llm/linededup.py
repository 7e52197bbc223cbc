"""Line deduplication with two Bloom filters.

1. Count lines (native), which sizes the filters, up to ``max_bits``.
2. One scan adds the keys of each document, once each, to two filters: the
   first holds cells seen once, the second cells seen again. Tasks emit the
   cells they touched; blocks of cells are merged in a sorted stream, one block
   in memory at a time. ``again`` of a cell is: again in a part, or once in two.
3. The merged second filter (at most ``max_bits`` / 8 bytes, whatever the
   input) is broadcast. A key all of whose cells are in it is a suspect.
   Documents without suspects are done, without a shuffle. Of the others the
   suspects alone are shuffled: the smallest and the largest document of each
   key confirm it exactly, as text, and name the first holder.
4. Documents with suspects are joined with their confirmed lines.

Full filters make more suspects, never wrong results.

Defined cases: a null or empty text is one empty line; a null ``doc_id`` counts
as an id after all others, one document for all such rows; rows with the same
id are one document; an empty table gives an empty result; a column of the
input named as a result column is replaced.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BinaryType, BooleanType, LongType, StringType, StructField, StructType

from .common import cut, limit_batches, parts

BLOCK = 65_536
HASHES = 2
MIN_CHARS = 10


def line_key(line: bytes) -> bytes:
    return line.strip(b" \t\n\v\f\r").lower()


def long_enough(key: bytes, least: int) -> bool:
    return len(key) >= least and (len(key) >= 4 * least or key.isascii() or len(key.decode("utf-8", "replace")) >= least)


def cells_of(hashes: np.ndarray, bits: int) -> np.ndarray:
    """(keys, HASHES) cells, by double hashing of 64-bit hashes."""
    step = (hashes >> np.uint64(32)) | np.uint64(1)
    return np.stack([(hashes + np.uint64(i) * step) & np.uint64(bits - 1) for i in range(HASHES)], axis=1).astype(np.int64)


def doc_keys(text: bytes, least: int) -> dict[bytes, None]:
    return {k: None for line in text.split(b"\n") if long_enough(k := line_key(line), least)}


def filter_bits(docs: DataFrame, least_bits: int, max_bits: int) -> int:
    """Sixteen cells a line, as a power of two."""
    lines = docs.agg(F.sum(F.length("text") - F.length(F.replace("text", F.lit("\n"), F.lit(""))) + 1)).first()[0] or 0
    return int(min(max_bits, max(least_bits, 1 << (int(lines) * 16 - 1).bit_length()))) if lines else least_bits


def seen_again(docs: DataFrame, bits: int, least: int) -> bytes:
    """The second filter: a bit for every cell that two documents touch."""

    def touched(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out(found: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
            if not found:
                return
            cells, times = np.unique(np.concatenate(found), return_counts=True)
            block = cells // BLOCK
            edges = np.flatnonzero(np.diff(block, prepend=-1))
            low = (cells % BLOCK).astype("<u2")
            once, again = [], []
            for a, b in zip(edges, [*edges[1:], len(cells)], strict=True):
                part, more = low[a:b], times[a:b] > 1
                once.append(part[~more].tobytes())
                again.append(part[more].tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(block[edges]), pa.array(once, pa.binary()), pa.array(again, pa.binary())], names=["block", "once", "again"])

        found, held = [], 0
        for b in batches:
            digests = [xxhash.xxh3_64_intdigest(k) for t in b.column(0) for k in doc_keys(t.as_py(), least)]
            if digests:
                cells = cells_of(np.array(digests, np.uint64), bits)
                # the cells of one key count once
                found.append(np.concatenate([cells[:, 0], cells[cells[:, 1] != cells[:, 0], 1]]))
                held += len(found[-1])
            if held > 4_000_000:
                yield from out(found)
                found, held = [], 0
        yield from out(found)

    schema = StructType([StructField("block", LongType()), StructField("once", BinaryType()), StructField("again", BinaryType())])
    cells = docs.select(F.coalesce("text", F.lit("")).cast("binary").alias("text")).mapInArrow(touched, schema)
    spread = cells.repartition(parts(docs.sparkSession), "block").sortWithinPartitions("block")

    def merged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, once, again = None, np.zeros(BLOCK, bool), np.zeros(BLOCK, bool)

        def out() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([at]), pa.array([np.packbits(again, bitorder="little").tobytes()], pa.binary())], names=["block", "bits"])

        for b in batches:
            for block, one, more in zip(b.column(0).to_pylist(), b.column(1), b.column(2), strict=True):
                if block != at:
                    if at is not None and again.any():
                        yield out()
                    at = block
                    once[:] = False
                    again[:] = False
                x = np.frombuffer(one.as_py(), "<u2")
                again[x[once[x]]] = True
                once[x] = True
                y = np.frombuffer(more.as_py(), "<u2")
                once[y] = True
                again[y] = True
        if at is not None and again.any():
            yield out()

    blocks = spread.mapInArrow(merged, StructType([StructField("block", LongType()), StructField("bits", BinaryType())]))
    whole = bytearray(bits // 8)
    for row in blocks.collect():  # bits / 8 bytes at most
        whole[row.block * BLOCK // 8 : (row.block + 1) * BLOCK // 8] = row.bits
    return bytes(whole)


def dedup_lines(docs: DataFrame, least: int = MIN_CHARS, least_bits: int = 1 << 20, max_bits: int = 1 << 28) -> DataFrame:
    """``docs`` with the kept text in ``text``, and ``n_lines``, ``n_dropped``.

    Keys of at least ``least`` code points that two documents hold lose all
    their lines except in the smallest ``doc_id`` that holds them.
    """
    spark = docs.sparkSession
    limit_batches(spark)
    rest = [c for c in docs.columns if c not in ("text", "n_lines", "n_dropped")]
    docs = docs.select(*[F.col(f"`{c}`") for c in rest], F.coalesce("text", F.lit("")).alias("text"))
    bits = filter_bits(docs, least_bits, max_bits)
    again = spark.sparkContext.broadcast(seen_again(docs, bits, least))

    def suspects(text: bytes, bloom: np.ndarray) -> list[bytes]:
        keys = list(doc_keys(text, least))
        if not keys:
            return []
        cells = cells_of(np.fromiter(map(xxhash.xxh3_64_intdigest, keys), np.uint64, len(keys)), bits)
        hit = ((bloom[cells >> 3] >> (cells & 7).astype(np.uint8)) & 1).all(axis=1)
        return [keys[i] for i in np.flatnonzero(hit)]

    def probe(wanted: bool):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            bloom = np.frombuffer(again.value, np.uint8)
            for b in batches:
                i = b.schema.get_field_index("text")
                found = [suspects(t.as_py().encode() if isinstance(t, pa.StringScalar) else t.as_py(), bloom) for t in b.column(i)]
                take = pa.array([bool(f) == wanted for f in found], pa.bool_())
                out = b.filter(take)
                if wanted:
                    keys = pa.array([f for f in found if f], pa.list_(pa.binary()))
                    out = pa.RecordBatch.from_arrays([*out.columns, keys], names=[*out.schema.names, "__keys"])
                yield out

        return run

    clean = docs.mapInArrow(probe(False), docs.schema)
    clean = clean.withColumn("n_lines", F.size(F.split("text", "\n", -1)).cast("long")).withColumn("n_dropped", F.lit(0).cast("long"))

    marked = StructType([*docs.schema.fields, StructField("__keys", ArrayType(BinaryType()))])
    dirty = cut(docs.mapInArrow(probe(True), marked).withColumn("__row", F.monotonically_increasing_id()), "line-suspects")
    # in this order a null id comes after all others, and is one document
    holder = F.struct(F.col("doc_id").isNull().alias("no_id"), F.col("doc_id").alias("id")).alias("holder")
    held = dirty.select("__row", holder, F.explode("__keys").alias("key"))
    confirmed = held.groupBy("key").agg(F.min("holder").alias("first"), F.max("holder").alias("last")).filter("first < last").select("key", "first")
    # as a table of its own it is dealt anew for the join, and Spark can then split a key with very many holders
    confirmed = cut(confirmed, "line-first")
    drop = held.join(confirmed, "key").filter("holder > first").groupBy("__row").agg(F.collect_list("key").alias("__drop"))
    ready = dirty.drop("__keys").join(drop, "__row", "left").drop("__row")

    def remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts, before, dropped = [], [], []
            i, j = b.schema.get_field_index("text"), b.schema.get_field_index("__drop")
            for t, d in zip(b.column(i), b.column(j), strict=True):
                lines = t.as_py().encode().split(b"\n")
                gone = set(d.as_py() or ())
                kept = [x for x in lines if line_key(x) not in gone] if gone else lines
                texts.append(b"\n".join(kept).decode())
                before.append(len(lines))
                dropped.append(len(lines) - len(kept))
            cols = [c for k, c in enumerate(b.columns) if k not in (i, j)]
            names = [n for n in b.schema.names if n not in ("text", "__drop")]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(texts, pa.string()), pa.array(before, pa.int64()), pa.array(dropped, pa.int64())], names=[*names, "text", "n_lines", "n_dropped"])

    fields = [f for f in docs.schema.fields if f.name != "text"]
    shape = StructType([*fields, StructField("text", StringType()), StructField("n_lines", LongType()), StructField("n_dropped", LongType())])
    return clean.unionByName(ready.mapInArrow(remove, shape))
