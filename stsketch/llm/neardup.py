"""Near duplicates of word shingles: every pair of texts at Jaccard similarity 4/5 or more, without loss.

The method of ``simhash`` comes first, on all texts: 64-bit fingerprints (here
of five-word shingles), segment counts, grids, exact check, star contractions.
It links the fingerprints within ``DISTANCE``, of which the whole sets are
verified. At this similarity some ten of 64 bits differ, too many for grids that
lose nothing; so an exact join on the sets themselves, on a fingerprint of 2^64
bits of which a text sets those of its shingles' hashes, adds the rest:

1. A text is the set of its distinct five-word shingles (64-bit hashes; a
   shorter text is one shingle). Equal texts are one node.
2. Of a pair at 4/5 or more, the sets of sizes m and n differ in (m + n) / 9
   shingles at most, and in no more than m / 4.
3. The fingerprint is cut into as many segments as the power of two at or below
   the size; a set of a size within a fifth of the next power is cut by that
   one too, so the ends of a link meet in one cut at least. Segments in which
   the two differ are no more than the shingles in which they do, so all but
   m / 4 of those with a bit agree wholly. A cell is the content of a segment,
   and by prefix filter the first m / 4 + 1 of a set, those with the most bits
   first, hold a common one. Sets under ``FEW`` have a segment for each shingle.
4. Cells are packed into blocks by range for the shuffle; one that several texts
   of a task share leaves the task once, its texts aside. Only cells of two
   texts or more go on ("inside").
5. A cell of over ``HOT`` texts (a passage that many share) is left out, and its
   texts are dealt once more among themselves with the hot cells last: a pair
   all of whose common cells are hot has both ends there, and under that order
   shares a cell again.
6. Links: within a few cells of each text that leads its class of the grids the
   first is compared with the others; what that connects is one class. Then classes that meet in a cell, by one
   text of each; then all texts of different classes that do. The parity of
   counts in 1024 segments (never over the number of shingles in which the two
   differ) passes a pair, the whole sets verify it. A cell is split into blocks
   of ``BLOCK`` texts.
7. Components by star contractions, as in ``simhash``; few links are one task's,
   as each round would else cost a task for each shuffle partition.

Step 3 needs more than m / 4 segments with a bit. It is sure under ``FEW``;
above, hashes would have to fall into well under the 0.43 m expected.

Defined cases: null and empty texts are equal to each other; rows with a null
or shared ``doc_id`` are rows like any other; an empty table gives an empty
result; further columns are kept.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import simhash
from .common import batches, collect_garbage, cut, limit_batches, parts, scratch

SHINGLE, FEW, HASH_BITS = 5, 32, 64
#: Bits by which linked fingerprints differ at most; links up to which star contractions are one task's.
DISTANCE, ONE_TASK = 4, 500_000
WIDE = 1024
#: Texts from which on a cell is hot; texts of a cell in one task; cells of each text in the first round of links.
HOT, BLOCK, FIRST = 256, 16_384, 8
#: Rows up to which a side is broadcast; over it Spark joins by shuffle. Hot cells that are told apart: the most frequent.
BROADCAST_ROWS, MAX_HOT = 250_000, 2_000_000
#: Cells that a task holds before it sends them, in a row at most, and bytes of text for each block of cells.
HELD, IN_ROW, BLOCK_BYTES = 200_000, 16_384, 64 << 20


def mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0x9FB21C651E98DF25)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0xD6E8FEB86659FD93)
    return h ^ (h >> np.uint64(32))


def shingle_set(text: bytes) -> np.ndarray:
    """The distinct shingles' hashes, in order."""
    words = text.lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(xxhash.xxh64_intdigest, words), np.uint64, len(words))
    size = min(SHINGLE, len(words))
    out = np.full(len(words) - size + 1, size, np.uint64)
    for k in range(size):
        out = mixed(out + h[k : len(h) - size + 1 + k])
    return np.unique(out)


def fingerprint(h: np.ndarray) -> int:
    """The bits that are set in over half of the hashes, as a signed number."""
    counts = np.zeros(64, np.int64)
    for at in range(0, len(h), simhash.CHUNK):
        counts += np.unpackbits(h[at : at + simhash.CHUNK].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * counts > len(h), bitorder="little").view("<i8")[0])


def packed(h: np.ndarray) -> bytes:
    return h.astype("<u8").tobytes()


def unpacked(b: bytes) -> np.ndarray:
    return np.frombuffer(b, "<u8")


def cells(h: np.ndarray, hot: np.ndarray | None = None) -> np.ndarray:
    """The cells of a set, over the cuts of its size; those in ``hot`` (sorted) come last."""
    n = len(h)
    if n < 4:  # only equal sets are that similar
        return mixed(np.array([mixed(h + np.uint64(1)).sum(dtype=np.uint64) + np.uint64(n << 8)])).view(np.int64)
    level = n.bit_length() - 1
    out = []
    for bits in (level, level + 1) if 5 * n >= 4 << (level + 1) else (level,):
        few = 1 << bits < FEW
        segment = h if few else h >> np.uint64(HASH_BITS - bits)
        starts = np.flatnonzero(np.concatenate(([True], segment[1:] != segment[:-1])))
        count = np.diff(np.concatenate((starts, [n])))
        token = mixed(np.add.reduceat(mixed(h + np.uint64(1)), starts) + np.uint64(0 if few else bits))
        late = np.zeros(len(token), bool) if hot is None or not len(hot) else hot[np.minimum(np.searchsorted(hot, token.view(np.int64)), len(hot) - 1)] == token.view(np.int64)
        out.append(token[np.lexsort((token, -count, late))[: n // 4 + 1]])
    return np.concatenate(out).view(np.int64)


def wide_parity(h: np.ndarray) -> bytes:
    return np.packbits((np.bincount((h & np.uint64(WIDE - 1)).astype(np.int64), minlength=WIDE) & 1).astype(np.uint8)).tobytes()


def may_be_near(n: np.ndarray, p: np.ndarray, m: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Bounds that every pair at 4/5 or more keeps, on sizes ``n, m`` and parities ``p, q`` (a row of words each)."""
    return (5 * np.minimum(n, m) >= 4 * np.maximum(n, m)) & (9 * np.bitwise_count(p ^ q).sum(axis=1, dtype=np.int64) <= n + m)


def are_near(a: bytes, b: bytes) -> bool:
    both = len(np.intersect1d(unpacked(a), unpacked(b), assume_unique=True))
    return 5 * both >= 4 * (len(a) // 8 + len(b) // 8 - both)


def text_hash() -> Column:
    return F.xxhash64(F.coalesce("text", F.lit("")))


def row_hash(docs: DataFrame) -> Column:
    """Over all columns that Spark can hash."""
    return F.xxhash64(*[F.col(f"`{f.name}`") for f in docs.schema.fields if "map<" not in f.dataType.simpleString() and f.dataType.typeName() != "variant"])


def small(df: DataFrame) -> DataFrame:
    """``df``, a written table, to be broadcast if it is small."""
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


# cells


PACKED = "block int, kind int, cells binary, nodes binary"


def sent(cell: np.ndarray, node: np.ndarray, blocks: int) -> Iterator[tuple[int, int, bytes, bytes]]:
    """Rows of a task: by block of cells, those of one text (kind 0) and one text of each that several share (1); and all such texts (2)."""
    order = np.argsort(cell.view(np.uint64), kind="stable")
    cell, node = cell[order], node[order]
    first = np.concatenate(([True], cell[1:] != cell[:-1]))
    size = np.diff(np.concatenate((np.flatnonzero(first), [len(cell)])))
    alone = np.repeat(size == 1, size)
    if not alone.all():
        c, v = cell[~alone], node[~alone]
        for at in range(0, len(c), IN_ROW):
            yield int(v[at].view(np.uint64) % np.uint64(blocks)), 2, c[at : at + IN_ROW].tobytes(), v[at : at + IN_ROW].tobytes()
    for kind, chosen in ((0, alone), (1, first & ~alone)):
        c, v = cell[chosen], node[chosen]
        if not len(c):
            continue
        block = ((c.view(np.uint64) >> np.uint64(32)) * np.uint64(blocks) >> np.uint64(32)).astype(np.int64)  # in order, as the cells are
        edges = np.flatnonzero(np.diff(block, prepend=-1))
        for a, z in zip(edges, [*edges[1:], len(c)], strict=True):
            yield int(block[a]), kind, c[a:z].tobytes(), v[a:z].tobytes()


def shared_cells(sets: DataFrame, of_row, blocks: int) -> DataFrame:
    """``cell, node`` of cells that two texts or more have; ``of_row`` gives a row's cells from its second column."""

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out() -> pa.RecordBatch:
            cell = np.concatenate(found)
            node = np.repeat(np.array(names, np.int64), [len(f) for f in found])
            rows = list(zip(*sent(cell, node, blocks), strict=True)) or [()] * 4
            kinds = (pa.int32(), pa.int32(), pa.binary(), pa.binary())
            return pa.RecordBatch.from_arrays([pa.array(r, t) for r, t in zip(rows, kinds, strict=True)], names=["block", "kind", "cells", "nodes"])

        seen: set[int] = set()
        found, names, held = [], [], 0
        for b in batches:
            for node, x in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                if node in seen:
                    continue
                seen.add(node)
                found.append(of_row(x.as_py()))
                names.append(node)
                held += len(found[-1])
                if held >= HELD:
                    yield out()
                    found, names, held = [], [], 0
        if held:
            yield out()

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out(cell: np.ndarray, node: np.ndarray) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(cell), pa.array(node)], names=["cell", "node"])

        def block(held: list[tuple[int, np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
            cell, node = (np.concatenate([h[k] for h in held]) for k in (1, 2))
            known = np.repeat([h[0] == 1 for h in held], [len(h[1]) for h in held])
            order = np.lexsort((node, cell))
            cell, node, known = cell[order], node[order], known[order]
            starts = np.flatnonzero(np.concatenate(([True], cell[1:] != cell[:-1])))
            again = np.concatenate(([False], (cell[1:] == cell[:-1]) & (node[1:] == node[:-1]) & ~known[1:] & ~known[:-1]))
            size = np.diff(np.concatenate((starts, [len(cell)])))
            several = np.repeat((np.add.reduceat((~again).astype(np.int64), starts) > 1) | np.logical_or.reduceat(known, starts), size)
            keep = several & ~known & ~again
            if keep.any():
                yield out(cell[keep], node[keep])

        at, held = None, []
        for b in batches:
            for key, kind, c, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), b.column(3), strict=True):
                c, v = (np.frombuffer(x.as_buffer(), np.int64) for x in (c, v))
                if kind == 2:
                    yield out(c, v)
                    continue
                if key != at and held:
                    yield from block(held)
                    held = []
                at = key
                held.append((kind, c, v))
        if held:
            yield from block(held)

    dealt = sets.mapInArrow(deal, PACKED).repartition(parts(sets.sparkSession), "block").sortWithinPartitions("block")
    return dealt.mapInArrow(meet, "cell long, node long")


def full_sets(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """``node, n, wide, shingles`` of the texts in ``wanted``."""
    thin = docs.select(text_hash().alias("node"), F.coalesce("text", F.lit("")).cast("binary").alias("text"))
    thin = thin.join(small(wanted), "node", "left_semi").dropDuplicates(["node"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sets = [shingle_set(t.as_py()) for t in b.column(1)]
            made = [pa.array([len(s) for s in sets], pa.int32()), pa.array([wide_parity(s) for s in sets], pa.binary()), pa.array([packed(s) for s in sets], pa.binary())]
            yield pa.RecordBatch.from_arrays([b.column(0), *made], names=["node", "n", "wide", "shingles"])

    return thin.mapInArrow(run, "node long, n int, wide binary, shingles binary")


def meetings(docs: DataFrame) -> tuple[DataFrame, DataFrame, bool]:
    """Where texts meet, ``cell, node``; the sets of these texts; whether a cell is still hot."""
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = max(parts(docs.sparkSession), -(-size // BLOCK_BYTES))
    texts = docs.select(text_hash().alias("node"), F.coalesce("text", F.lit("")).cast("binary").alias("text"))
    spark = docs.sparkSession
    limit_batches(spark)
    inside = cut(shared_cells(texts, lambda t: cells(shingle_set(t)), blocks), "cells")
    full = cut(full_sets(docs, cut(inside.select("node").distinct(), "wanted")), "sets")
    hot = inside.groupBy("cell").agg(F.count(F.lit(1)).alias("times")).filter(F.col("times") > HOT)
    # an order of cells alone hangs on this: with fewer of them told apart, no pair is lost
    listed = cut(hot.orderBy(F.desc("times"), "cell").limit(MAX_HOT).select("cell"), "hot")
    known = np.sort(listed.toArrow().column("cell").to_numpy())  # MAX_HOT longs at most
    if not len(known):
        return inside, full, False
    listed = F.broadcast(listed) if len(known) <= BROADCAST_ROWS else listed
    late = spark.sparkContext.broadcast(known)
    again = full.select("node", "shingles").join(inside.join(listed, "cell", "left_semi").select("node").distinct(), "node", "left_semi")
    anew = shared_cells(again, lambda s: cells(unpacked(s), late.value), blocks)
    met = cut(inside.join(listed, "cell", "left_anti").union(anew), "cells-dealt-anew")
    late.destroy()
    return met, full, True


# links


def fingerprints(docs: DataFrame) -> DataFrame:
    """``node, fp`` of all texts; a text may stand once for each task."""
    texts = docs.select(text_hash().alias("node"), F.coalesce("text", F.lit("")).cast("binary").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for b in batches:
            new = {node: at for at, node in enumerate(b.column(0).to_pylist()) if node not in seen}
            seen.update(new)
            fps = [fingerprint(shingle_set(b.column(1)[at].as_py())) for at in new.values()]
            yield pa.RecordBatch.from_arrays([pa.array(list(new), pa.int64()), pa.array(fps, pa.int64())], names=["node", "fp"])

    return texts.mapInArrow(run, "node long, fp long")


def within_distance(docs: DataFrame) -> DataFrame:
    """``a, b``: pairs of texts that connect all fingerprints within ``DISTANCE``, through the grids over segment counts."""
    limit_batches(docs.sparkSession)
    each = cut(fingerprints(docs), "fingerprints")
    same = cut(each.groupBy("fp").agg(F.min("node").alias("node")), "distinct-fingerprints")
    groups = simhash.groups_for(same.count(), DISTANCE)
    with batches(docs.sparkSession):
        pairs = cut(simhash.links(same.select("node", "fp"), DISTANCE, groups), "grid-pairs")
    equal = each.join(same.withColumnRenamed("node", "first"), "fp").filter("node <> first").select(F.col("first").alias("a"), F.col("node").alias("b"))
    return pairs.union(equal).distinct()


def components(edges: DataFrame) -> DataFrame:
    """Of a written table."""
    return cut(simhash.components(edges, edges.count() <= ONE_TASK), "components")


def by_key(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Whole groups of ``cell, block``, from batches in their order: the last one of a batch may go on in the next."""
    held: list[pd.DataFrame] = []
    for b in batches:
        if not len(b):
            continue
        cell, block = b["cell"].to_numpy(), b["block"].to_numpy()
        last = np.flatnonzero((cell != cell[-1]) | (block != block[-1]))
        first = int(last[-1]) + 1 if len(last) else 0
        if first == 0 and held and (held[-1]["cell"].iloc[-1], held[-1]["block"].iloc[-1]) == (cell[0], block[0]):
            held.append(b)
            continue
        yield pd.concat([*held, b.iloc[:first]], ignore_index=True)
        held = [b.iloc[first:]]
    if held:
        yield pd.concat(held, ignore_index=True)


def starts_of(b: pd.DataFrame) -> np.ndarray:
    cell, block = b["cell"].to_numpy(), b["block"].to_numpy()
    return np.concatenate(([0], np.flatnonzero((cell[1:] != cell[:-1]) | (block[1:] != block[:-1])) + 1, [len(b)]))


def led(starts: np.ndarray, n: np.ndarray, p: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Places of pairs, second and first: each group's first text with those within the bounds, which go; then again, of what is left."""
    group = np.repeat(np.arange(len(starts) - 1), np.diff(starts))
    rest = np.arange(len(group))
    while len(rest):
        g = group[rest]
        leads = np.concatenate(([True], g[1:] != g[:-1]))
        at = np.flatnonzero(leads)
        lead = np.repeat(rest[at], np.diff(np.concatenate((at, [len(rest)]))))
        others = ~leads
        x, y = rest[others], lead[others]
        ok = np.concatenate([may_be_near(n[x[i : i + 65_536]], p[x[i : i + 65_536]], n[y[i : i + 65_536]], p[y[i : i + 65_536]]) for i in range(0, len(x), 65_536)] or [np.zeros(0, bool)])
        if ok.any():
            yield x[ok], y[ok]
        rest = x[~ok]


def apart(starts: np.ndarray, n: np.ndarray, p: np.ndarray, label: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Places of all pairs in one group within the bounds and of different labels."""
    size = np.diff(starts)
    left, last = np.arange(len(label)), np.repeat(starts[1:], size)
    for step in range(1, int(size.max(initial=1))):
        more = left + step < last
        left, last = left[more], last[more]
        for at in range(0, len(left), 65_536):
            i = left[at : at + 65_536]
            j = i + step
            ok = label[i] != label[j]
            i, j = i[ok], j[ok]
            ok = may_be_near(n[i], p[i], n[j], p[j])
            if ok.any():
                yield i[ok], j[ok]


def candidates(rows: DataFrame, sets: DataFrame, all_pairs: bool) -> DataFrame:
    """``a, b`` with their labels ``la, lb``, from ``cell, block, node, label``."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in by_key(batches):
            if not len(b):
                continue
            # repeated texts of a group stand side by side
            b = b[~((b["cell"] == b["cell"].shift()) & (b["block"] == b["block"].shift()) & (b["node"] == b["node"].shift()))]
            p = np.frombuffer(b"".join(b["wide"]), np.uint64).reshape(len(b), -1)
            n, node, label = b["n"].to_numpy().astype(np.int64), b["node"].to_numpy(), b["label"].to_numpy()
            for x, y in apart(starts_of(b), n, p, label) if all_pairs else led(starts_of(b), n, p):
                low = node[x] < node[y]
                x, y = np.where(low, x, y), np.where(low, y, x)
                yield pd.DataFrame({"a": node[x], "b": node[y], "la": label[x], "lb": label[y]})

    dealt = rows.join(sets.select("node", "n", "wide"), "node").select("cell", "block", "node", "label", "n", "wide")
    dealt = dealt.repartition(parts(sets.sparkSession), "cell", "block").sortWithinPartitions("cell", "block", "node")
    return dealt.mapInPandas(run, "a long, b long, la long, lb long")


def verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs whose whole sets have a similarity of 4/5 or more."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b.filter(pa.array([are_near(x.as_py(), y.as_py()) for x, y in zip(b.column(2), b.column(3), strict=True)], pa.bool_())).select(["a", "b"])

    with batches(sets.sparkSession):
        pairs = cut(pairs.select("a", "b"), "candidates")
    ends = pairs.select(F.explode(F.array("a", "b")).alias("node"))
    few = pairs.count() <= BROADCAST_ROWS // 2  # then one task tells their ends apart, without a shuffle
    wanted = cut((ends.coalesce(1) if few else ends).distinct(), "wanted")
    wanted = F.broadcast(wanted) if few else small(wanted)
    sets = cut(sets.select("node", "shingles").join(wanted, "node", "left_semi"), "wanted-sets")
    whole = lambda node, s: sets.select(F.col("node").alias(node), F.col("shingles").alias(s))
    links = cut(pairs.join(whole("b", "y"), "b").join(whole("a", "x"), "a").select("a", "b", "x", "y").mapInArrow(run, "a long, b long"), "links")
    collect_garbage(sets.sparkSession)
    return links


def labels(docs: DataFrame) -> DataFrame:
    """``node, component`` of texts that have a near duplicate; ``component`` is the smallest node reachable."""
    with scratch(docs.sparkSession):
        pairs = within_distance(docs)
        inside, sets, hot = meetings(docs)
        return cut(linked(inside, sets, hot, by_fingerprint(pairs, sets)), "components", keep=True)


def by_fingerprint(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """``node, component`` over those of the grids' pairs whose whole sets are near; texts without a set meet no other in a cell, so have no link."""
    return components(verified(pairs, sets))


def linked(inside: DataFrame, sets: DataFrame, hot: bool, label: DataFrame) -> DataFrame:
    """``node, component`` from the texts of cells, their sets and the classes that are known (``label``)."""
    block = F.lit(0)
    # a class is led by its smallest node
    few = inside.join(small(label.filter("node <> component").select("node")), "node", "left_anti")
    few = few.withColumn("place", F.row_number().over(Window.partitionBy("node").orderBy("cell"))).filter(F.col("place") <= FIRST).select("cell", "node")
    if hot:
        large = few.groupBy("cell").agg(F.count(F.lit(1)).alias("times")).filter(F.col("times") > BLOCK).select("cell", F.ceil(F.col("times") / BLOCK).cast("int").alias("blocks"))
        few = few.join(small(cut(large, "large-cells")), "cell", "left")
        block = F.coalesce(F.pmod(F.xxhash64("node"), F.col("blocks")), F.lit(0))
    rows = few.select("cell", block.cast("int").alias("block"), "node", F.col("node").alias("label"))
    pairs = candidates(rows, sets, False).groupBy("b").agg(F.min("a").alias("a"))
    label = joined(label, verified(pairs, sets))
    # by classes, then by texts
    for whole in (False, True):
        known = inside.join(small(label), "node", "left").select("cell", "node", F.coalesce("component", "node").alias("label"))
        classes = known.groupBy("cell", "label").agg(F.min("node").alias("node"), F.count(F.lit(1)).alias("times"))
        meets = classes.groupBy("cell").agg(F.count(F.lit(1)).alias("classes"), F.max(F.struct("times", "label")).alias("most")).filter("classes > 1")
        if whole:
            # texts of the largest class of a cell in blocks, each with all texts of the others
            meets = meets.select("cell", F.col("most.label").alias("largest"), F.ceil(F.col("most.times") / BLOCK).cast("int").alias("blocks"))
            rows = known.join(meets, "cell")
            own = F.array(F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
            blocks = F.when(F.col("label") == F.col("largest"), own).otherwise(F.sequence(F.lit(0), F.col("blocks") - 1))
            rows = rows.select("cell", F.explode(blocks).alias("block"), "node", "label")
        else:
            rows = classes.join(meets.select("cell"), "cell", "left_semi").select("cell", F.lit(0).alias("block"), "node", "label")
        pairs = candidates(rows, sets, True)
        if whole:
            pairs = pairs.select("a", "b").distinct()
        else:
            low = F.col("la") < F.col("lb")
            pairs = pairs.groupBy(F.when(low, F.col("la")).otherwise(F.col("lb")).alias("l"), F.when(low, F.col("lb")).otherwise(F.col("la")).alias("r")).agg(F.min(F.struct("a", "b")).alias("m")).select("m.a", "m.b")
        label = joined(label, verified(pairs, sets))
    return label


def joined(label: DataFrame, more: DataFrame) -> DataFrame:
    """``label`` with the links ``more``."""
    return label if more.isEmpty() else components(label.select(F.col("node").alias("a"), F.col("component").alias("b")).union(more))


def near_duplicates(docs: DataFrame) -> DataFrame:
    """``doc_id, h, row_h, component`` for every row: ``h`` is the text's hash, ``component`` the smallest one reachable."""
    known = labels(docs).select(F.col("node").alias("h"), "component")
    rows = docs.select("doc_id", text_hash().alias("h"), row_hash(docs).alias("row_h"))
    return rows.join(small(known), "h", "left").select("doc_id", "h", "row_h", F.coalesce("component", "h").alias("component"))


def keep_one(docs: DataFrame) -> DataFrame:
    """Exactly one row of each group of near duplicates stays; same columns.

    It is the first by ``doc_id`` (nulls last), the text's hash and the row's
    hash; of rows that are equal in all of these, one. Rows that go are listed,
    and the list is broadcast if it is small, so that texts needn't be shuffled.
    """
    # equal rows are counted: they are of one text, so of one component
    rows = near_duplicates(docs).groupBy("component", "doc_id", "h", "row_h").agg(F.count(F.lit(1)).alias("times"))
    rows = cut(rows.withColumn("o", F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "h", "row_h")), "near")
    several = rows.groupBy("component").agg(F.min("o").alias("first"), F.sum("times").alias("all")).filter("all > 1").drop("all")
    several = small(cut(several, "groups"))
    named = [F.col("doc_id").alias("__id"), F.col("h").alias("__h"), F.col("row_h").alias("__row")]
    placed = rows.join(several, "component")
    gone = small(cut(placed.filter("o <> first").select(*named), "gone"))
    repeated = cut(placed.filter("o = first AND times > 1").select(*named), "repeated")
    cols = [F.col(f"`{c}`") for c in docs.columns]
    hashes = docs.withColumn("__text_h", text_hash()).withColumn("__row_h", row_hash(docs))
    same = F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("__text_h") == F.col("__h")) & (F.col("__row_h") == F.col("__row"))
    out = hashes.join(gone, same, "left_anti")
    if repeated.isEmpty():
        return out.select(*cols)
    equal = out.join(small(repeated), same, "left_semi").dropDuplicates(["doc_id", "__text_h", "__row_h"]).select(*cols)
    return out.join(small(repeated), same, "left_anti").select(*cols).unionByName(equal)
