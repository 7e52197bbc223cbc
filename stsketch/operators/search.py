"""Answering window queries from a forest: without and with pruning."""

from __future__ import annotations

import heapq
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bits import first_zeros, ones, prefix_mask, union_exprs
from ..shared import cut, delete, folder
from ..spec import SketchSpec
from .cells import answers
from .forest import Forest
from .spatial import cover, spatial_pages
from .temporal import meets, within

ORDERS, PRUNES = ("ones", "gain", "fifo"), ("none", "subset", "prefix")


def reads(forest: Forest, queries: DataFrame, covered: DataFrame | None = None) -> DataFrame:
    """All entries that a search without pruning looks at and that meet the interval.

    ``qid``, the entry, and ``kind``: ``take`` (contained, or a leaf) or
    ``descend``. Pages below an entry that is contained, or disjoint, aren't read;
    that the parent meets the interval follows from the entry.
    """
    c = cover(forest.snodes, queries) if covered is None else covered
    above = F.col("p_from").isNull() | ~((F.col("p_from") >= F.col("q_t_lo")) & (F.col("p_to") <= F.col("q_t_hi")))
    got = forest.tnodes.join(c, "snode").filter(meets() & above)
    return got.withColumn("kind", F.when(within() | (F.col("tlevel") == 0), "take").otherwise("descend"))


def scan_search(forest: Forest, queries: DataFrame) -> DataFrame:
    """``qid, words``: by spatial and temporal predicates alone, in one join."""
    return reads(forest, queries).filter("kind = 'take'").groupBy("qid").agg(*union_exprs(forest.spec))


def scan_cost(forest: Forest, queries: DataFrame) -> DataFrame:
    """``qid, spatial_pages, temporal_pages`` of the search without pruning."""
    trees = cover(forest.snodes, queries).groupBy("qid").agg(F.count(F.lit(1)).alias("roots"))
    below = reads(forest, queries).groupBy("qid").agg(F.count(F.when(F.col("kind") == "descend", 1)).alias("below"))
    pages = spatial_pages(forest.snodes, queries).join(trees, "qid", "left").join(below, "qid", "left").na.fill(0)
    return pages.select("qid", "spatial_pages", (F.col("roots") + F.col("below")).alias("temporal_pages"))


def _useless(spec: SketchSpec, mask: list[Column] | None) -> Column:
    """The entry adds no bit to the result, or none under the mask."""
    fresh = [F.col(w).bitwiseAND(F.bitwise_not(F.col("r_" + w))) for w in spec.words]
    if mask is not None:
        fresh = [f.bitwiseAND(m) for f, m in zip(fresh, mask, strict=True)]
    return reduce(lambda a, b: a & b, [f == 0 for f in fresh])


def pruned_rounds(forest: Forest, queries: DataFrame, prune: str = "prefix", order: str = "ones", batch: int | None = None) -> tuple[DataFrame, DataFrame]:
    """``qid, words`` and ``qid, spatial_pages, temporal_pages, rounds``: a whole frontier a round.

    In each round, of every query: the first zeros that are still possible are
    those of the result OR all that pends; entries that add nothing below them
    go; the children of the ``batch`` best (None: all) are read. Result and
    frontier are one table, written once a round in place of the last one, so the
    plan stays small and no executor is needed twice.
    """
    spec = forest.spec
    if prune not in PRUNES or order not in ORDERS:
        raise ValueError(f"prune is one of {PRUNES}, order of {ORDERS}")
    covered = cut(cover(forest.snodes, queries), "cover")
    entry = ["snode", "tlevel", "entry", "q_t_lo", "q_t_hi"]
    first = reads(forest, queries, covered).filter("p_from IS NULL")
    roots = covered.groupBy("qid").agg(F.count(F.lit(1)).alias("pages"))
    nothing = [F.lit(None).cast(t).alias(c) for c, t in zip(entry, ("long", "int", "long", "int", "int"), strict=True)]

    def state(result: DataFrame, pages: DataFrame, pending: DataFrame) -> DataFrame:
        """A query's result, with its pages so far, and its frontier, as rows of one table."""
        done = pages.join(result, "qid", "left").na.fill(0, spec.words)
        done = done.select("qid", *nothing, *spec.words, "pages")
        return cut(done.unionByName(pending.select("qid", *[F.col(c).cast(t).alias(c) for c, t in zip(entry, ("long", "int", "long", "int", "int"), strict=True)], *spec.words, F.lit(None).cast("long").alias("pages"))), "search-round")

    now = state(first.filter("kind = 'take'").groupBy("qid").agg(*union_exprs(spec)), roots, first.filter("kind = 'descend'"))
    rounds = 0
    while True:
        result, pend = now.filter("pages IS NOT NULL"), now.filter("pages IS NULL")
        r = result.select("qid", *[F.col(w).alias("r_" + w) for w in spec.words])
        possible = now.groupBy("qid").agg(*[F.bit_or(w).alias("s_" + w) for w in spec.words])
        rated = pend.join(possible, "qid").join(r, "qid")
        mask = prefix_mask(spec, first_zeros(spec, "s_")) if prune == "prefix" else None
        if prune != "none":
            rated = rated.filter(~_useless(spec, mask))
        gain = reduce(lambda a, b: a + b, [F.bit_count(F.col(w).bitwiseAND(F.bitwise_not(F.col("r_" + w)))) for w in spec.words])
        rank = {"ones": ones(spec).desc(), "gain": gain.desc(), "fifo": F.col("tlevel").desc()}[order]
        rated = rated.select("qid", *entry, *spec.words, F.row_number().over(Window.partitionBy("qid").orderBy(rank, "snode", "tlevel", "entry")).alias("__place"))
        chosen = rated if batch is None else rated.filter(F.col("__place") <= batch)
        want = chosen.select("qid", "snode", (F.col("tlevel") - 1).alias("tlevel"), F.col("entry").alias("page"), "q_t_lo", "q_t_hi")
        read = forest.tnodes.join(want, ["snode", "tlevel", "page"]).filter(meets())
        read = read.withColumn("kind", F.when(within() | (F.col("tlevel") == 0), "take").otherwise("descend"))
        found = result.select("qid", *spec.words).unionByName(read.filter("kind = 'take'").select("qid", *spec.words)).groupBy("qid").agg(*union_exprs(spec))
        more = chosen.groupBy("qid").agg(F.count(F.lit(1)).alias("more"))
        pages = result.select("qid", "pages").join(more, "qid", "left").select("qid", (F.col("pages") + F.coalesce("more", F.lit(0))).alias("pages"))
        left = read.filter("kind = 'descend'").select("qid", *entry, *spec.words)
        if batch is not None:
            left = left.unionByName(rated.filter(F.col("__place") > batch).select("qid", *entry, *spec.words))
        after = state(found, pages, left)
        sums = F.sum("pages"), F.count(F.when(F.col("pages").isNull(), 1))
        read_before, read_now, waiting = now.agg(sums[0]).first()[0], *after.agg(*sums).first()
        if read_before != read_now:
            rounds += 1
        if (old := folder(now)) is not None:
            delete(forest.tnodes.sparkSession, old)
        now = after
        if not waiting:
            break
    result = now.filter("pages IS NOT NULL")
    log = spatial_pages(forest.snodes, queries).join(result.select("qid", F.col("pages").alias("temporal_pages")), "qid", "left").na.fill(0).withColumn("rounds", F.lit(rounds))
    return result.select("qid", *spec.words), log


def pruned_costs(forest: Forest, queries: DataFrame, ways: list[tuple[str, str]], covered: DataFrame | None = None, spatial: bool = True) -> DataFrame:
    """``prune, order, qid, words, temporal_pages, pruned_subset, pruned_prefix, spatial_pages``: one entry at a time, in several ways.

    The exact sequence of a priority queue, for costs. A query's group holds
    what a search without pruning may look at: two paths of each covered tree
    at most, whatever the interval. What is taken from a page is OR-ed into one
    row before it gets there. All ways run over the same group. How many
    entries that wait have a bit is counted, so an entry costs its own bits, not
    all that wait; gains only shrink, so a stale one is looked at again when its
    turn comes.
    """
    spec, words = forest.spec, forest.spec.words
    if any(prune not in PRUNES or order not in ORDERS for prune, order in ways):
        raise ValueError(f"prune is one of {PRUNES}, order of {ORDERS}")
    c = cut(cover(forest.snodes, queries) if covered is None else covered, "cover")
    entries = reads(forest, queries, c).select("qid", "snode", "tlevel", "page", "entry", F.col("p_from").isNull().alias("root"), (F.col("kind") == "take").alias("take"), *words)
    # a page's taken entries are read at once, and count for nothing but their union; no page has an entry -1
    entries = entries.withColumn("entry", F.when(F.col("take"), F.lit(-1).cast("long")).otherwise(F.col("entry")))
    entries = entries.groupBy("qid", "snode", "tlevel", "page", "entry", "root", "take").agg(*union_exprs(spec))
    per, bits, m, width = spec.per_word, spec.bits, spec.m, 8 * len(words)

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        qid = rows["qid"].iloc[0]
        at = np.lexsort([rows[k].to_numpy() for k in ("entry", "page", "tlevel", "snode")])
        snode, level, page, entry, root, take = (rows[k].to_numpy()[at] for k in ("snode", "tlevel", "page", "entry", "root", "take"))
        bit = np.ascontiguousarray(rows[words].to_numpy(np.int64)[at])
        octets, weight = bit.view(np.uint8).reshape(len(at), width), np.bitwise_count(bit).sum(axis=1, dtype=np.int64).tolist()
        raw = octets.tobytes()
        tree = np.unique(snode, return_inverse=True)[1].astype(np.int64)
        levels, most = int(level.max()) + 1, int(max(page.max(), entry.max())) + 1
        place = (tree * levels + level) * most + page
        below = np.where(take, -1, (tree * levels + level - 1) * most + entry)  # the page that an entry points to
        first, last = np.searchsorted(place, below, "left").tolist(), np.searchsorted(place, below, "right").tolist()
        start, take = np.flatnonzero(root).tolist(), take.tolist()
        roots = [i for i in start if not take[i]]
        # where bit b of bitmap j stands
        spot = np.array([[64 * (j // per) + bits * (j % per) + b for b in range(bits)] for j in range(m)])

        def value(i: int) -> int:
            return int.from_bytes(raw[i * width : (i + 1) * width], "little")

        def spread(i: int) -> np.ndarray:
            return np.unpackbits(octets[i], bitorder="little")

        known = {i: value(i) for i in roots}
        pending = sum((np.unpackbits(octets[roots[k : k + 4096]], axis=1, bitorder="little").sum(axis=0, dtype=np.int64) for k in range(0, len(roots), 4096)), np.zeros(8 * width, np.int64))

        def possible(result: int, waiting: np.ndarray) -> int:
            """The ones below the first zero of each bitmap that the result and all that waits have together."""
            reach = ((waiting > 0) | np.unpackbits(np.frombuffer(result.to_bytes(width, "little"), np.uint8), bitorder="little").astype(bool))[spot]
            out = np.zeros(8 * width, np.uint8)
            out[spot[np.logical_and.accumulate(reach, axis=1)]] = 1
            return int.from_bytes(np.packbits(out, bitorder="little").tobytes(), "little")

        def search(prune: str, order: str) -> list:
            result, count, cut_subset, cut_prefix = 0, 0, 0, 0
            waiting, mask, stale = pending.copy() if prune == "prefix" else None, 0, True
            for i in start:
                if take[i]:
                    result |= value(i)
            queue = [(-weight[i] if order in ("ones", "gain") else 0, k, i) for k, i in enumerate(roots)]
            heapq.heapify(queue)
            turn = len(queue)
            while queue:
                rank, mine, i = heapq.heappop(queue)
                v = known.get(i)
                if v is None:
                    v = known[i] = value(i)
                fresh = v & ~result
                if order == "gain":
                    gain = -fresh.bit_count()
                    if gain != rank and queue and (gain, mine) > queue[0][:2]:
                        heapq.heappush(queue, (gain, mine, i))
                        continue
                if prune != "none" and not fresh:
                    cut_subset += 1
                    continue
                if prune == "prefix":
                    if stale:
                        mask, stale = possible(result, waiting), False
                    mine_bits = spread(i)
                    waiting -= mine_bits
                    stale = bool((mine_bits[waiting == 0]).any())
                    if not fresh & mask:
                        cut_prefix += 1
                        continue
                    stale = True
                count += 1
                for j in range(first[i], last[i]):
                    if take[j]:
                        result |= value(j)
                    else:
                        heapq.heappush(queue, (-weight[j] if order in ("ones", "gain") else 0, turn, j))
                        turn += 1
                        if prune == "prefix":
                            waiting += spread(j)
            parts = [result >> (64 * k) & ((1 << 64) - 1) for k in range(len(words))]
            return [prune, order, qid, *parts, count, cut_subset, cut_prefix]

        return pd.DataFrame([search(*way) for way in ways], columns=["prune", "order", "qid", *words, "below", "pruned_subset", "pruned_prefix"])

    shape = ", ".join(["prune string, order string, qid int", *[f"{w} long" for w in words], "below long", "pruned_subset long", "pruned_prefix long"])
    got = entries.withColumn("qid", F.col("qid").cast("int")).groupBy("qid").applyInPandas(run, shape)
    roots = c.groupBy("qid").agg(F.count(F.lit(1)).alias("roots"))
    each = F.explode(F.array(*[F.struct(F.lit(prune).alias("prune"), F.lit(order).alias("order")) for prune, order in ways])).alias("way")
    out = queries.select("qid").join(roots, "qid", "left").select("*", each).select("way.*", "qid", "roots")
    out = out.join(got, ["prune", "order", "qid"], "left").na.fill(0)
    out = out.withColumn("temporal_pages", F.col("roots") + F.col("below")).drop("roots", "below")
    return out.join(spatial_pages(forest.snodes, queries), "qid") if spatial else out.withColumn("spatial_pages", F.lit(0).cast("long"))


def pruned_heap(forest: Forest, queries: DataFrame, prune: str = "prefix", order: str = "ones", covered: DataFrame | None = None, spatial: bool = True) -> DataFrame:
    """``qid, words, temporal_pages, pruned_subset, pruned_prefix, spatial_pages``: as ``pruned_costs``, in one way."""
    return pruned_costs(forest, queries, [(prune, order)], covered, spatial).drop("prune", "order")


def pruned_search(forest: Forest, queries: DataFrame, mode: str = "rounds", **how) -> DataFrame:
    """``qid, words`` by either mode; first zeros of all bitmaps equal those of a full union."""
    if mode == "heap":
        return pruned_heap(forest, queries, **how).select("qid", *forest.spec.words)
    return pruned_rounds(forest, queries, **how)[0]


def distinct_count(forest: Forest, queries: DataFrame, mode: str = "rounds", **how) -> DataFrame:
    """``qid, k_total, estimate`` for every query."""
    return answers(queries, pruned_search(forest, queries, mode, **how), forest.spec)


#: A forest of sum sketches is searched in the same way.
distinct_sum = distinct_count
