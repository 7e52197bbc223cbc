"""Approximate nearest neighbours by inner product, on a hierarchical k-means tree.

1. The tree is fitted on the driver on a sample of at most ``sample_rows``
   vectors (a documented bound): k-means with ``branch`` centres, again within
   each part, down to parts of ``leaf_rows`` sample vectors.
2. Every vector is assigned to a leaf by descent.
3. A query goes through the tree best bin first: a priority queue of nodes by
   the inner product with their centres; leaves are visited as they come out.
4. The number of leaf visits is widened, on a sample of the queries against the
   whole sample, until ``recall`` of the true nearest is reached.
5. Each visited leaf is searched in blocks of about ``block_rows`` vectors and
   queries, and the best of each block are merged by query.

A leaf with any number of vectors is split by a hash of their ids, as are the
queries that visit it; a block is the most that a task holds. The search is
exact within the leaves visited; scores are sums in the order of components in
double precision, so equal vectors have equal scores.

Defined cases: vectors that are null, zero, or hold a null or non-finite
component take no part. Inner products need one length: vectors of another than
the most frequent (ties: the longer) take no part either, as a choice. A query
with fewer candidates gets them all, with none no row. Each row is a query and
a candidate of its own, whatever its id, and no candidate of itself; ties go to
the smaller id. A null id takes no part; an empty table gives an empty result;
further columns are ignored.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, scratch


class Tree:
    """Nodes in arrays: centres, children (none: a leaf) and leaf numbers."""

    def __init__(self, x: np.ndarray, branch: int, leaf_rows: int, seed: int = 7) -> None:
        self.centres: list[np.ndarray] = []
        self.children: list[list[int]] = []
        self.leaf: list[int] = []
        self.leaves = 0
        rng = np.random.default_rng(seed)
        self._grow(x, x.mean(axis=0) if len(x) else np.zeros(x.shape[1]), branch, leaf_rows, rng)

    def _grow(self, x: np.ndarray, centre: np.ndarray, branch: int, leaf_rows: int, rng) -> int:
        me = len(self.centres)
        self.centres.append(centre)
        self.children.append([])
        self.leaf.append(-1)
        parts = self._split(x, branch, rng) if len(x) > leaf_rows else []
        if len(parts) < 2:
            self.leaf[me] = self.leaves
            self.leaves += 1
        else:
            for part, c in parts:
                self.children[me].append(self._grow(part, c, branch, leaf_rows, rng))
        return me

    @staticmethod
    def _split(x: np.ndarray, branch: int, rng, rounds: int = 8) -> list[tuple[np.ndarray, np.ndarray]]:
        centres = np.unique(x[rng.choice(len(x), min(branch, len(x)), replace=False)], axis=0)
        for _ in range(rounds):
            near = nearest(x, centres)
            used = np.unique(near)
            centres = np.stack([x[near == k].mean(axis=0) for k in used])
        near = nearest(x, centres)
        return [(x[near == k], centres[k]) for k in np.unique(near)]

    def assign(self, x: np.ndarray) -> np.ndarray:
        out = np.zeros(len(x), np.int64)
        stack = [(0, np.arange(len(x)))]
        while stack:
            node, rows = stack.pop()
            if self.leaf[node] >= 0:
                out[rows] = self.leaf[node]
            elif len(rows):
                kids = self.children[node]
                near = nearest(x[rows], np.stack([self.centres[k] for k in kids]))
                stack += [(k, rows[near == i]) for i, k in enumerate(kids)]
        return out

    def visits(self, q: np.ndarray) -> Iterator[int]:
        """Leaves, best bin first."""
        queue = [(0.0, 0)]
        while queue:
            _, node = heapq.heappop(queue)
            if self.leaf[node] >= 0:
                yield self.leaf[node]
                continue
            kids = self.children[node]
            for k, s in zip(kids, self.stacked(node) @ q, strict=True):
                heapq.heappush(queue, (-float(s), k))

    def stacked(self, node: int) -> np.ndarray:
        cache = self.__dict__.setdefault("_stacked", {})
        if node not in cache:
            cache[node] = np.stack([self.centres[k] for k in self.children[node]])
        return cache[node]


def nearest(x: np.ndarray, centres: np.ndarray) -> np.ndarray:
    """The nearest centre in Euclidean distance, in bounded pieces."""
    half = (centres * centres).sum(axis=1) / 2
    return np.concatenate([np.argmax(x[i : i + 8192] @ centres.T - half, axis=1) for i in range(0, max(len(x), 1), 8192)]) if len(x) else np.zeros(0, np.int64)


def exact_scores(x: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Inner products, components added one after another."""
    return np.cumsum(x * q, axis=1)[:, -1]


def best_of(ids: np.ndarray, rows: np.ndarray, vs: np.ndarray, asked: np.ndarray, qs: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The ``k`` best of each query: places of queries and of vectors, and exact scores, ties to the smaller id."""
    s = qs @ vs.T
    s[asked[:, None] == rows[None, :]] = -np.inf
    bar = np.full((len(asked), 1), -np.inf)
    if len(ids) > k:
        # equal vectors may differ in the last place here: all that could be among the best are scored exactly
        bar = np.partition(s, len(ids) - k, axis=1)[:, [len(ids) - k]]
        bar = np.where(np.isfinite(bar), bar - 1e-9 * np.maximum(1.0, np.abs(bar)), bar)
    row, col = np.nonzero((s >= bar) & (s > -np.inf))
    exact = np.concatenate([exact_scores(vs[col[i : i + 65_536]], qs[row[i : i + 65_536]]) for i in range(0, len(row), 65_536)] or [np.zeros(0)])
    order = np.lexsort((rows[col], ids[col], -exact, row))
    row, col, exact = row[order], col[order], exact[order]
    first = np.searchsorted(row, row)  # where the query's own begin
    take = np.arange(len(row)) - first < k
    return row[take], col[take], exact[take]


def usable(vectors: DataFrame, vector: str) -> DataFrame:
    """``vec_id, v``: the vectors that take part, a row for each."""
    v = F.col(vector)
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    good = vectors.select("vec_id", v.cast("array<double>").alias("v")).filter(F.col("vec_id").isNotNull() & v.isNotNull() & finite & F.exists(v, lambda x: x != 0))
    length = good.groupBy(F.size("v").alias("n")).agg(F.count(F.lit(1)).alias("c")).orderBy(F.desc("c"), F.desc("n")).first()
    return good.filter(F.size("v") == (length[0] if length else -1))


def sample(vectors: DataFrame, rows: int, salt: str) -> np.ndarray:
    got = vectors.orderBy(F.xxhash64("vec_id", F.lit(salt)), "vec_id").limit(rows).select("v").toArrow()
    flat = got.column(0).combine_chunks()
    return np.asarray(flat.flatten()).reshape(len(got), -1) if len(got) else np.zeros((0, 1))


def calibrate(tree: Tree, x: np.ndarray, queries: np.ndarray, k: int, recall: float) -> int:
    """The fewest leaf visits by which ``recall`` of the true nearest in ``x`` are found."""
    leaf = tree.assign(x)
    needed = []
    for q in queries:
        s = x @ q
        s[(x == q).all(axis=1)] = -np.inf  # not itself
        best = np.argsort(-s)[:k]
        order = {l: i + 1 for i, l in enumerate(tree.visits(q))}
        needed += [order[l] for l in leaf[best]]
    if not needed:
        return tree.leaves
    needed.sort()
    return int(needed[min(len(needed) - 1, int(np.ceil(recall * len(needed))) - 1)])


def search(
    vectors: DataFrame, wanted: Column, vector: str = "embedding", k: int = 20, recall: float = 0.98,
    sample_rows: int = 20_000, calibration_rows: int = 300, branch: int = 8, leaf_rows: int = 64, block_rows: int = 4096,
) -> DataFrame:
    """``query_id, rank, vec_id, score``: the ``k`` nearest found of each vector for which ``wanted`` holds."""
    with scratch(vectors.sparkSession):
        good = cut(usable(vectors, vector).withColumn("row", F.monotonically_increasing_id()), "vectors")
        x = sample(good, sample_rows, "fit")
        tree = Tree(x, branch, leaf_rows)
        visits = calibrate(tree, x, sample(good.filter(wanted), calibration_rows, "calibrate"), k, recall)
        return cut(visited(good, wanted, tree, visits, x.shape[1], k, block_rows), "nearest", keep=True)


def visited(good: DataFrame, wanted: Column, tree: Tree, visits: int, width: int, k: int, block_rows: int) -> DataFrame:
    """The nearest in the leaves that each query visits."""
    spark = good.sparkSession
    shared = spark.sparkContext.broadcast(tree)  # nodes are bounded by the sample

    def to_leaf(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            v = np.asarray(b.column(1).flatten()).reshape(b.num_rows, -1) if b.num_rows else np.zeros((0, width))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(shared.value.assign(v), pa.int64())], names=["vec_id", "v", "row", "leaf"])

    index = cut(good.select("vec_id", "v", "row").mapInArrow(to_leaf, "vec_id long, v array<double>, row long, leaf long"), "leaves")
    sizes = {r.leaf: r.n for r in index.groupBy("leaf").agg(F.count(F.lit(1)).alias("n")).collect()}  # a row for each leaf
    vector_blocks = {leaf: -(-n // block_rows) for leaf, n in sizes.items()}

    def to_visits(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            leaves, at = [], []
            for i, v in enumerate(b.column(1)):
                held = 0  # the query's own row is one of them at most
                for n, leaf in enumerate(shared.value.visits(np.array(v.as_py()))):
                    if n >= visits and held > k:
                        break
                    held += sizes.get(leaf, 0)
                    at.append(i)
                    leaves.append(leaf)
            take = pa.array(at, pa.int64())
            yield pa.RecordBatch.from_arrays([*(c.take(take) for c in b.columns), pa.array(leaves, pa.int64())], names=["query_id", "q", "q_row", "leaf"])

    asked = cut(good.filter(wanted).select("vec_id", "v", "row").mapInArrow(to_visits, "query_id long, q array<double>, q_row long, leaf long"), "visits")
    query_blocks = {r.leaf: -(-r.n // block_rows) for r in asked.groupBy("leaf").agg(F.count(F.lit(1)).alias("n")).collect()}
    split = spark.createDataFrame([(leaf, nv, query_blocks[leaf]) for leaf, nv in vector_blocks.items() if leaf in query_blocks], "leaf long, nv int, nq int")
    split = F.broadcast(split)  # a row for each leaf
    both = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    rows = index.join(split, "leaf").select("leaf", F.pmod(F.xxhash64("row"), F.col("nv")).cast("int").alias("vb"), both("nq").alias("qb"), "vec_id", "v", "row")
    queries = asked.join(split, "leaf").select("leaf", both("nv").alias("vb"), F.pmod(F.xxhash64("q_row"), F.col("nq")).cast("int").alias("qb"), "query_id", "q", "q_row")

    def block(left: pa.Table, right: pa.Table) -> pa.Table:
        found = [(np.zeros(0, np.int64),) * 4 + (np.zeros(0),)]
        if left.num_rows and right.num_rows:
            ids, own = (left.column(c).to_numpy() for c in ("vec_id", "row"))
            vs = np.asarray(left.column("v").combine_chunks().flatten()).reshape(len(ids), -1)
            named, asked = (right.column(c).to_numpy() for c in ("query_id", "q_row"))
            qs = np.asarray(right.column("q").combine_chunks().flatten()).reshape(len(asked), -1)
            for at in range(0, len(asked), 64):
                q, v, score = best_of(ids, own, vs, asked[at : at + 64], qs[at : at + 64], k)
                found.append((named[at + q], asked[at + q], ids[v], own[v], score))
        names = ("query_id", "q_row", "vec_id", "row", "score")
        return pa.table({n: pa.array(np.concatenate(c)) for n, c in zip(names, zip(*found, strict=True), strict=True)})

    keys = ["leaf", "vb", "qb"]
    found = rows.groupBy(*keys).cogroup(queries.groupBy(*keys)).applyInArrow(block, "query_id long, q_row long, vec_id long, row long, score double")
    return ranked(found, k)


def ranked(found: DataFrame, k: int) -> DataFrame:
    w = Window.partitionBy("q_row").orderBy(F.desc("score"), "vec_id", "row")
    return found.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def brute_force(vectors: DataFrame, wanted: Column, vector: str = "embedding", k: int = 20) -> DataFrame:
    """The exact answer, for measuring recall: every query against every row, by expressions."""
    good = cut(usable(vectors, vector).withColumn("row", F.monotonically_increasing_id()), "all-vectors")
    q = good.filter(wanted).select(F.col("vec_id").alias("query_id"), F.col("v").alias("q"), F.col("row").alias("q_row"))
    pairs = q.join(good, F.col("q_row") != F.col("row"))
    score = F.aggregate(F.zip_with("v", "q", lambda a, b: a * b), F.lit(0.0), lambda a, b: a + b)
    return ranked(pairs.select("query_id", "q_row", "vec_id", "row", score.alias("score")), k)
