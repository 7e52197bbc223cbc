"""SimHash near-duplicates through an embedding of fingerprints as bit counts.

1. A document's fingerprint has 64 bits: bit i is set if it is set in over half
   of the hashes of its word shingles.
2. The fingerprint is cut into ``SEGMENTS`` segments and mapped to the vector of
   their bit counts. The Manhattan distance of two such vectors is never over
   the Hamming distance of the fingerprints, so links lie within ``distance``
   of each other in this space.
3. Grid range-join: the axes are dealt into ``groups`` of neighbouring
   segments. A pair within Manhattan distance d differs in at most d groups, so
   it agrees wholly in at least groups - d of them: each choice of that many
   groups is one grid, a cell is the counts there, and every link's ends share
   a cell of one grid at least. No pair of cells has to be probed. More
   fingerprints are dealt into more groups, so that cells stay small.
4. Within a cell the links are verified exactly, on the fingerprints. A cell is
   searched breadth first from seed to seed: each fingerprint taken from the
   queue is compared with those not reached yet, and only the links that reach
   a new one are kept. A cell of n fingerprints gives n - 1 links at most, and
   has the same components as all its links.
5. Components over the links by alternating star contractions.

Equal fingerprints are one node from step 2 on. Fingerprints, not texts, are
shuffled. Defined cases: a null or empty text has fingerprint zero, linked like
any other; a null ``doc_id`` doesn't count as the smallest id, and a component
of such rows alone has a null id; repeated rows stay; an empty table gives an
empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations
from math import comb

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import batches, cut, limit_batches, parts, scratch

SEGMENTS, SEGMENT_BITS = 32, 2
#: What dealing a fingerprint into one grid costs, in comparisons of two fingerprints.
DEALING = 100
#: Shingles hashed at a time, which bounds the memory of very long texts.
CHUNK = 65_536


def fingerprint(text: bytes, shingle: int) -> int:
    words = text.lower().split()
    if not words:
        return 0
    n = max(1, len(words) - shingle + 1)
    counts, digest = np.zeros(64, np.int64), xxhash.xxh64_intdigest
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
    starts = np.concatenate(([0], ends[:-1]))[:n].tolist()
    stops = (ends[-n:] - 1).tolist()
    for at in range(0, n, CHUNK):
        hashes = np.array([digest(joined[a:b], 42) for a, b in zip(starts[at : at + CHUNK], stops[at : at + CHUNK], strict=True)], np.uint64)
        counts += np.unpackbits(hashes.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * counts > n, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, shingle: int = 4) -> DataFrame:
    """``doc_id, fp``: fp holds the 64 bits as a BIGINT."""
    limit_batches(docs.sparkSession)
    kind = docs.schema["doc_id"].dataType
    thin = docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).cast("binary").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = [fingerprint(t.as_py(), shingle) for t in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(np.array(fps, np.uint64).view(np.int64))], names=["doc_id", "fp"])

    from pyspark.sql.types import LongType, StructField, StructType

    return thin.mapInArrow(run, StructType([StructField("doc_id", kind), StructField("fp", LongType())]))


def segment_counts(fp: Column) -> list[Column]:
    """The embedding: the number of set bits of each segment."""
    mask = (1 << SEGMENT_BITS) - 1
    return [F.bit_count(F.shiftrightunsigned(fp, SEGMENT_BITS * i).bitwiseAND(F.lit(mask))) for i in range(SEGMENTS)]


def packed_counts(fp: Column) -> Column:
    """The same vector in one BIGINT, two bits an axis: the sums of neighbouring bits."""
    pairs = 0x5555555555555555
    a, b = fp.bitwiseAND(F.lit(pairs)), F.shiftrightunsigned(fp, 1).bitwiseAND(F.lit(pairs))
    return a.bitwiseXOR(b).bitwiseOR(F.shiftleft(a.bitwiseAND(b), 1))  # the sum, without a carry past the sign


def grids(distance: int, groups: int) -> list[int]:
    """A mask of the packed vector for each grid: the axes that must agree."""
    edges = [SEGMENTS * g // groups for g in range(groups + 1)]
    masks = [sum(0b11 << (2 * i) for i in range(edges[g], edges[g + 1])) for g in range(groups)]
    return [sum(masks[g] for g in chosen) for chosen in combinations(range(groups), groups - distance)]


def signed(x: int) -> int:
    return x - 2**64 if x >= 2**63 else x


def reach(fps: np.ndarray, nodes: np.ndarray, distance: int) -> Iterator[tuple[int, int]]:
    """Links between ``nodes`` that connect what lies within ``distance``, as a forest."""
    rest = np.arange(len(fps))
    while len(rest) > 1:
        queue, rest = [rest[0]], rest[1:]
        while queue and len(rest):
            at = queue.pop()
            near = np.bitwise_count(fps[rest] ^ fps[at]) <= distance
            if near.any():
                for x in rest[near]:
                    yield int(nodes[at]), int(nodes[x])
                queue.extend(rest[near])
                rest = rest[~near]


def links(nodes: DataFrame, distance: int, groups: int) -> DataFrame:
    """``a, b``: links that connect all fingerprints within ``distance``, from ``node, fp`` (fp distinct)."""
    counts = nodes.select("node", "fp", packed_counts(F.col("fp")).alias("v"))
    cells = F.array(*[F.struct(F.lit(k).alias("grid"), F.col("v").bitwiseAND(F.lit(signed(m))).alias("cell")) for k, m in enumerate(grids(distance, groups))])
    dealt = counts.select("node", "fp", F.explode(cells).alias("c")).select("c.grid", "c.cell", "node", "fp")
    dealt = dealt.repartition(parts(nodes.sparkSession), "grid", "cell").sortWithinPartitions("grid", "cell")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        # Cells come one after another; the last one of a batch may go on in the next.
        key, held = None, []
        for b in batches:
            grid, cell, fp, node = (b[c].to_numpy() for c in ("grid", "cell", "fp", "node"))
            change = np.flatnonzero((grid[1:] != grid[:-1]) | (cell[1:] != cell[:-1])) + 1
            edges = np.concatenate(([0], change, [len(b)]))
            last = len(edges) - 2
            found: list[tuple[int, int]] = []
            # a cell of one fingerprint has no links; the first and last may have more
            for k in np.unique(np.concatenate((np.flatnonzero(np.diff(edges) > 1), [0, last]))) if len(b) else ():
                a, z = edges[k], edges[k + 1]
                if (grid[a], cell[a]) != key:
                    found += forest(held)
                    key, held = (grid[a], cell[a]), []
                held.append((fp[a:z], node[a:z]))
            if found:
                yield pd.DataFrame(found, columns=["a", "b"])
        if found := forest(held):
            yield pd.DataFrame(found, columns=["a", "b"])

    def forest(pieces: list[tuple[np.ndarray, np.ndarray]]) -> list[tuple[int, int]]:
        if sum(len(p[0]) for p in pieces) < 2:
            return []
        fps = np.concatenate([p[0] for p in pieces]).view(np.uint64)
        return list(reach(fps, np.concatenate([p[1] for p in pieces]), distance))

    return dealt.mapInPandas(run, "a long, b long")


def stars(links: DataFrame) -> bool:
    """Each greater end ``u`` has one smaller end ``v``, which has none itself."""
    ends = links.select(F.col("u").alias("k"), F.lit(1).alias("up"), F.lit(0).alias("down")).union(links.select("v", F.lit(0), F.lit(1)))
    return ends.groupBy("k").agg(F.sum("up").alias("up"), F.max("down").alias("down")).filter("up > 1 OR (up > 0 AND down > 0)").isEmpty()


def contracted(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nodes and components of the links of ``components``, by the same contractions in memory."""
    names, ends = np.unique(np.concatenate((a, b)), return_inverse=True)
    x, y = ends[: len(a)], ends[len(a) :]
    u, v = np.maximum(x, y)[x != y], np.minimum(x, y)[x != y]
    while True:
        u, v = np.divmod(np.unique(u * len(names) + v), max(1, len(names)))
        if (u[1:] > u[:-1]).all() and not np.isin(v, u).any():
            break
        least = np.arange(len(names))
        np.minimum.at(least, u, v)
        v = least[v]  # large star
        least = np.arange(len(names))
        np.minimum.at(least, u, v)
        more = v != least[u]  # small star
        u, v = np.concatenate((v[more], u)), np.concatenate((least[u][more], least[u]))
    centres = np.unique(v)
    return names[np.concatenate((u, centres))], names[np.concatenate((v, centres))]


def components(edges: DataFrame, one_task: bool = False) -> DataFrame:
    """``node, component`` for every node of ``edges`` (``a, b``): the smallest node it is connected with.

    Large and small star contractions take turns until all links form stars;
    each keeps the components and moves links towards the smallest
    node. A star's centre is found by a minimum with map-side combine.
    ``one_task``: the same on few links in the memory of one task, in one job.
    """
    if one_task:

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = [[c.to_numpy(zero_copy_only=False) for c in b.columns] for b in batches if len(b)]
            if held:
                node, component = contracted(*(np.concatenate(c) for c in zip(*held, strict=True)))
                yield pa.RecordBatch.from_arrays([pa.array(node), pa.array(component)], names=["node", "component"])

        return edges.select(F.col("a").cast("long"), F.col("b").cast("long")).coalesce(1).mapInArrow(run, "node long, component long")
    now = cut(edges.select(F.least("a", "b").alias("v"), F.greatest("a", "b").alias("u")).filter("u <> v").distinct(), "links")
    while not stars(now):
        both = now.select("u", "v").union(now.select(F.col("v"), F.col("u")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.filter("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        large = cut(large, "large-star")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v")
        now = cut(small.union(least.select("u", F.col("m").alias("v"))).distinct(), "small-star")
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).union(now.select("v", F.col("v")).distinct())


def groups_for(fingerprints: int, distance: int) -> int:
    """How many groups to deal the axes into: the number for which dealing and comparing cost least together.

    Two unrelated fingerprints agree on an axis with a chance of 3/8: of all
    segments half count one bit, a quarter none and a quarter two.
    """

    def cost(g: int) -> float:
        dealt = comb(g, distance)
        meets = 0.375 ** (SEGMENTS * (g - distance) / g)
        return fingerprints * dealt * DEALING + fingerprints * fingerprints / 2 * dealt * meets

    return min(range(distance + 3, SEGMENTS + 1), key=cost)


def near_duplicates(docs: DataFrame, shingle: int = 4, distance: int = 4, groups: int | None = None) -> DataFrame:
    """``doc_id, fp, component_id`` for every row; ``component_id`` is the smallest ``doc_id`` reachable."""
    with scratch(docs.sparkSession):
        each = cut(fingerprints(docs, shingle), "fingerprints", keep=True)
        same = cut(each.groupBy("fp").agg(F.min("doc_id").alias("least")), "classes")
        groups = groups or groups_for(same.count(), distance)
        # Nodes are numbered by fingerprint: an id may be null or shared by several rows.
        nodes = same.select(F.col("fp").alias("node"), "fp")
        with batches(docs.sparkSession):
            comp = components(links(nodes, distance, groups))
        grouped = cut(same.join(comp, same["fp"] == comp["node"], "left").select("fp", "least", F.coalesce("component", "fp").alias("component")), "joined", keep=True)
    smallest = grouped.groupBy("component").agg(F.min("least").alias("component_id"))
    known = grouped.join(smallest, "component").select(F.col("fp").alias("k"), "component_id")
    return each.join(known, each["fp"] == known["k"]).select("doc_id", "fp", "component_id")
