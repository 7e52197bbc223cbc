"""Movement rules between regions: who is here at a step is there within the next ``horizon``."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bits import any_set, union_exprs
from ..shared import cut
from ..spec import SketchSpec
from .cells import expand, lifespans
from .sketches import overlap


def horizon_union(cells: DataFrame, horizon: int, spec: SketchSpec, t_min: int, t_max: int, partial: bool = False) -> DataFrame:
    """``region_id, t, words``: OR over t+1 .. t+horizon, for every t that has such a cell; whole horizons unless ``partial``.

    A cell serves the ``horizon`` steps before it. OR forgives overlap, so the
    window is put together from windows of doubled lengths: log2(horizon)
    passes in which each row serves two steps, instead of one of ``horizon``
    copies. A region's rows are moved once.
    """
    span, now = 1, cells.select("region_id", (F.col("t") - 1).alias("t"), *spec.words).repartition("region_id")
    while span < horizon:
        step = min(span, horizon - span)
        both = now.select("region_id", F.explode(F.array("t", F.col("t") - step)).alias("t"), *spec.words)
        now = both.groupBy("region_id", "t").agg(*union_exprs(spec))
        span += step
    last = t_max - 1 if partial else t_max - horizon
    return now.filter(F.col("t").between(t_min, last)).withColumn("t", F.col("t").cast("int"))


def horizon_window(cells: DataFrame, horizon: int, spec: SketchSpec) -> DataFrame:
    """The same by a range frame, at the steps that have a cell themselves."""
    ahead = Window.partitionBy("region_id").orderBy("t").rangeBetween(1, horizon)
    return cells.select("region_id", "t", *[F.coalesce(F.bit_or(w).over(ahead), F.lit(0)).alias(w) for w in spec.words])


def pair_ratios(cells: DataFrame, horizon: int, spec: SketchSpec, t_min: int, t_max: int, regions: DataFrame | None = None, max_distance: float | None = None, include_self: bool = False, partial: bool = False, shared_rank: int | None = None, skip_empty: bool = True, listed: DataFrame | None = None) -> DataFrame:
    """``r_i, r_j, t, n1, n2, n3, overlap`` for pairs with objects on both sides, or, without ``skip_empty``, of all cells given.

    ``listed`` names the pairs ``r_i, r_j`` to make; by default all are.

    ``shared_rank`` keeps pairs that share a bit of that rank or more, which can
    lose some (see ``shared_bit_pairs``).

    With ``max_distance`` only pairs of regions whose centres are that near are
    made, by an equi-join on square blocks of that side.
    """
    kept = any_set(spec) if skip_empty else F.lit(True)
    here = cells.filter(kept).select(F.col("region_id").alias("r_i"), "t", *[F.col(w).alias("a_" + w) for w in spec.words])
    targets = cells if listed is None else cells.join(listed.select(F.col("r_j").alias("region_id")).distinct(), "region_id", "left_semi")
    there = horizon_union(targets, horizon, spec, t_min, t_max, partial)
    there = there.filter(kept).select(F.col("region_id").alias("r_j"), "t", *[F.col(w).alias("b_" + w) for w in spec.words])
    here = here.filter(F.col("t").between(t_min, t_max - (1 if partial else horizon)))
    if listed is not None:
        pairs = here.join(listed, "r_i").join(there, ["r_j", "t"])
    elif max_distance is not None:
        near = near_pairs(regions, max_distance)
        pairs = here.join(near, "r_i").join(there, ["r_j", "t"])
    else:
        # all regions of a step meet: one side is dealt out by region, the other goes to each part
        spread = max(1, -(-int(cells.sparkSession.conf.get("spark.sql.shuffle.partitions")) // max(1, t_max - t_min + 1)))
        here = here.withColumn("__part", F.pmod(F.xxhash64("r_i"), F.lit(spread)).cast("int"))
        there = there.withColumn("__part", F.explode(F.sequence(F.lit(0), F.lit(spread - 1))))
        pairs = here.join(there, ["t", "__part"]).drop("__part")
    if not include_self:
        pairs = pairs.filter("r_i <> r_j")
    if shared_rank is not None:
        pairs = pairs.join(shared_bit_pairs(cells, horizon, spec, t_min, t_max, shared_rank), ["r_i", "r_j", "t"], "left_semi")
    return overlap(pairs, spec)


def near_pairs(regions: DataFrame, distance: float) -> DataFrame:
    """``r_i, r_j`` whose centres are at most ``distance`` apart, a region with itself included."""
    c = regions.select("region_id", ((F.col("x_lo") + F.col("x_hi")) / 2).alias("x"), ((F.col("y_lo") + F.col("y_hi")) / 2).alias("y"))
    c = c.withColumn("bx", F.floor(F.col("x") / distance)).withColumn("by", F.floor(F.col("y") / distance))
    around = F.explode(F.array(*[F.struct((F.col("bx") + i).alias("bx"), (F.col("by") + j).alias("by")) for i in (-1, 0, 1) for j in (-1, 0, 1)]))
    a = c.select(F.col("region_id").alias("r_i"), F.col("x").alias("x1"), F.col("y").alias("y1"), around.alias("b")).select("r_i", "x1", "y1", "b.bx", "b.by")
    b = c.select(F.col("region_id").alias("r_j"), F.col("x").alias("x2"), F.col("y").alias("y2"), "bx", "by")
    d = F.pow(F.col("x1") - F.col("x2"), F.lit(2.0)) + F.pow(F.col("y1") - F.col("y2"), F.lit(2.0))
    return a.join(b, ["bx", "by"]).filter(d <= distance * distance).select("r_i", "r_j")


#: Regions of a block, and rows of one that are compared at once.
BLOCK, ROWS = 1000, 256


def estimates(spec: SketchSpec) -> np.ndarray:
    """The estimate by the sum of first zeros, monotone in it."""
    share = np.arange(spec.m * spec.bits + 1) / float(spec.m)
    if spec.estimator == "corrected":
        return 1.2928 * spec.m * (2.0**share - 2.0 ** (-1.75 * share))
    return spec.constant * spec.m * 2.0**share


def possible_pairs(cells: DataFrame, horizon: int, p: float, c: float, spec: SketchSpec, t_min: int, t_max: int, steps: str = "seen", include_self: bool = False, partial: bool = False, block: int = BLOCK) -> DataFrame:
    """``r_i, r_j``: all pairs whose confidence can exceed ``c``, and few others.

    A bitmap of the target grows by the source if the source has the target's
    lowest zero set. The bitmaps that do are a lower bound of the union's growth,
    so they tell steps that are no witness from a few bits a region. A pair goes
    with the step that leaves it too few others, which most pairs reach early;
    only those left are looked at further. Blocks of regions meet in a task each.
    """
    last = t_max - (1 if partial else horizon)
    here = cells.filter(any_set(spec) & F.col("t").between(t_min, last)).select("region_id", "t", *spec.words)
    there = horizon_union(cells, horizon, spec, t_min, t_max, partial).filter(any_set(spec)).select("region_id", "t", *spec.words)
    blocks = max(1, -(-cells.select("region_id").distinct().count() // block), round((2 * int(cells.sparkSession.conf.get("spark.sql.shuffle.partitions"))) ** 0.5))
    own, each = F.pmod(F.xxhash64("region_id"), F.lit(blocks)).cast("int"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    bits, per, low, length = spec.bits, spec.per_word, (1 << spec.bits) - 1, last - t_min + 1
    n_of, m, words, rows_at_once = estimates(spec), spec.m, spec.words, ROWS  # workers needn't have this module

    def lanes(rows: pd.DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The regions; whether each has a row at a step; its bitmaps there."""
        ids, at = np.unique(rows["region_id"].to_numpy(), return_inverse=True)
        t = rows["t"].to_numpy() - t_min
        seen, maps = np.zeros((length, len(ids)), bool), np.zeros((length, m, len(ids)), np.int64)
        seen[t, at] = True
        for j in range(m):
            maps[t, j, at] = rows[words[j // per]].to_numpy() >> (bits * (j % per)) & low
        return ids, seen, maps

    def packed(here_maps: np.ndarray, zeros: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Words of both with only those bits that are some target's lowest zero."""
        used, a, z, at = np.bitwise_or.reduce(zeros, axis=1), [], [], 63
        for j in range(m):
            if not used[j]:
                continue
            first, width = int(used[j] & -used[j]).bit_length() - 1, int(used[j]).bit_length()
            if at + width - first > 63:
                a.append(np.zeros(here_maps.shape[1], np.int64))
                z.append(np.zeros(zeros.shape[1], np.int64))
                at = 0
            a[-1] |= (here_maps[j] & used[j]) >> first << at
            z[-1] |= zeros[j] >> first << at
            at += width - first
        return a, z

    def screen(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        none = pd.DataFrame({"r_i": np.zeros(0, np.int64), "r_j": np.zeros(0, np.int64)})
        if left.empty or right.empty:
            return none
        (a_ids, a_seen, a_maps), (b_ids, b_seen, b_maps) = lanes(left), lanes(right)
        # by both sums: by how much the union's may exceed the target's in a witness, -1 for not at all; wider than rounding
        most = n_of[:, None] * (1 - p + 1e-9) + n_of[None, :] * (1 + 1e-12)
        bound = np.maximum(np.searchsorted(n_of, most, side="right") - 1 - np.arange(len(n_of))[None, :], -1).astype(np.int16)
        ones_below = lambda x: np.bitwise_count((~x & (x + 1)) - 1).sum(axis=0, dtype=np.int64)
        count = a_seen.sum(axis=0)
        samples = count if steps == "seen" else np.full(len(a_ids), length)
        enough = np.arange(length + 2)[None, :] / np.maximum(samples, 1)[:, None] > c
        spare = (count - np.maximum(enough.argmax(axis=1), 1)).astype(np.int16)
        spare[~enough.any(axis=1)] = -1
        order = np.random.default_rng(0).permutation(length)
        steps_of = []
        for t in order:
            zeros = ~b_maps[t] & (b_maps[t] + 1) & low
            zeros[:, ~b_seen[t]] = 0
            steps_of.append((*packed(a_maps[t], zeros), ones_below(a_maps[t]), ones_below(b_maps[t]), a_seen[t], b_seen[t]))
        out = []
        for start in range(0, len(a_ids), rows_at_once):
            part = slice(start, start + rows_at_once)
            failed, left_over = np.zeros((len(a_ids[part]), len(b_ids)), np.int16), None
            room = spare[part][:, None]
            k = 0
            for k, (a, z, k1, k2, here_seen, there_seen) in enumerate(steps_of):
                hits = np.zeros(failed.shape, np.uint8)
                for x, y in zip(a, z, strict=True):
                    hits += np.bitwise_count(x[part][:, None] & y[None, :])
                bad = (hits > bound[k1[part]][:, k2]) | ~there_seen[None, :]
                failed += bad & here_seen[part][:, None]
                if k % 4 == 3 and np.count_nonzero(failed <= room) * 16 < failed.size:
                    break
            i, j = np.nonzero(failed <= room)
            left_over = failed[i, j]
            i += start
            for a, z, k1, k2, here_seen, there_seen in steps_of[k + 1 :]:
                hits = np.zeros(len(i), np.uint8)
                for x, y in zip(a, z, strict=True):
                    hits += np.bitwise_count(x[i] & y[j])
                left_over = left_over + (((hits > bound[k1[i], k2[j]]) | ~there_seen[j]) & here_seen[i])
                alive = left_over <= spare[i]
                i, j, left_over = i[alive], j[alive], left_over[alive]
            out.append(pd.DataFrame({"r_i": a_ids[i], "r_j": b_ids[j]}))
        return pd.concat(out or [none])

    a = here.withColumn("bi", own).withColumn("bj", each).groupBy("bi", "bj")
    b = there.withColumn("bj", own).withColumn("bi", each).groupBy("bi", "bj")
    found = a.cogroup(b).applyInPandas(screen, "r_i long, r_j long")
    return found if include_self else found.filter("r_i <> r_j")


def mine_rules(cells: DataFrame, horizon: int, p: float, c: float, spec: SketchSpec, t_min: int, t_max: int, empty: str = "skip", steps: str = "seen", prune_confidence: bool = False, screen: bool = False, **pairs) -> DataFrame:
    """``r_i, r_j, horizon, p, samples, witnesses, confidence`` of pairs whose confidence exceeds ``c``.

    samples: steps with objects in r_i (``steps="seen"``) or all steps of whole
    horizons (``"all"``). Steps at which r_i is empty witness nothing, unless
    ``empty="raw"``: then an empty cell is estimated by the formula as it is, which
    sees objects there, and all steps are samples.
    ``prune_confidence`` mines the two halves of time one after the other and
    leaves out of the second the pairs that can no longer exceed ``c``.
    ``screen`` makes only those of all pairs that can exceed ``c``, with the same
    rules as a result: for many regions and a high ``c``.
    """
    if screen and (empty == "raw" or prune_confidence or not set(pairs) <= {"include_self", "partial"}):
        raise ValueError("only whole sets of pairs of seen steps are screened")
    if empty not in ("skip", "raw") or (empty == "raw" and prune_confidence):
        raise ValueError("empty is skip or raw; raw isn't pruned")
    if empty == "raw":
        spec, steps, pairs = replace(spec, empty_as_zero=False), "all", pairs | {"skip_empty": False}
        cells = expand(lifespans(cells, spec, t_min, t_max), spec)
    if screen:
        listed = cut(possible_pairs(cells, horizon, p, c, spec, t_min, t_max, steps, **pairs), "possible-pairs")
        pairs = pairs | {"listed": listed}
    last = t_max - (1 if pairs.get("partial") else horizon)
    middle = (t_min + last) // 2
    late = F.count(F.when(F.col("t") > middle, 1)).alias("late")
    have = cells.filter((any_set(spec) if empty == "skip" else F.lit(True)) & F.col("t").between(t_min, last)).groupBy(F.col("region_id").alias("r_i")).agg(F.count(F.lit(1)).alias("seen"), late)
    total = F.col("seen") if steps == "seen" else F.lit(last - t_min + 1)
    witness = F.col("overlap") / F.col("n1") > p

    def count(ratios: DataFrame) -> DataFrame:
        return ratios.filter(witness).groupBy("r_i", "r_j").agg(F.count(F.lit(1)).alias("witnesses"))

    if prune_confidence:
        early = cells.filter(F.col("t") <= middle + horizon)
        first = cut(count(pair_ratios(early, horizon, spec, t_min, t_max, **pairs).filter(F.col("t") <= middle)), "first-half")
        ratios = pair_ratios(cells.filter(F.col("t") > middle), horizon, spec, middle + 1, t_max, **pairs)
        # every later step with objects could be a witness, and still not be enough
        so_far = first.withColumnRenamed("witnesses", "so_far")
        later = ratios.join(have, "r_i").join(so_far, ["r_i", "r_j"], "left")
        later = later.filter(F.coalesce("so_far", F.lit(0)) + F.col("late") > F.lit(c) * total)
        found = first.unionByName(count(later)).groupBy("r_i", "r_j").agg(F.sum("witnesses").alias("witnesses"))
    else:
        found = count(pair_ratios(cells, horizon, spec, t_min, t_max, **pairs))
    out = found.join(have, "r_i").withColumn("samples", total.cast("long"))
    out = out.withColumn("confidence", F.col("witnesses") / F.col("samples")).filter(F.col("confidence") > c)
    return out.select("r_i", "r_j", F.lit(horizon).alias("horizon"), F.lit(p).alias("p"), "samples", "witnesses", F.round("confidence", 6).alias("confidence"))


def follow_count(cells: DataFrame, i: int, j: int, t: int, horizon: int, spec: SketchSpec) -> DataFrame:
    """``n1, n2, n3, overlap`` of one pair and step."""
    a = cells.filter((F.col("region_id") == i) & (F.col("t") == t)).agg(*[F.coalesce(F.bit_or(w), F.lit(0)).alias("a_" + w) for w in spec.words])
    b = cells.filter((F.col("region_id") == j) & F.col("t").between(t + 1, t + horizon)).agg(*[F.coalesce(F.bit_or(w), F.lit(0)).alias("b_" + w) for w in spec.words])
    return overlap(a.crossJoin(b), spec)  # one row each


def exact_ratios(obs: DataFrame, horizon: int, t_min: int, t_max: int, include_self: bool = False) -> DataFrame:
    """``r_i, r_j, t, n1, movers`` from ids: an interval self-join on the object."""
    o = obs.filter("object_id IS NOT NULL").select("region_id", "t", "object_id").distinct()
    last = t_max - horizon
    a = o.filter(F.col("t").between(t_min, last))
    n1 = a.groupBy(F.col("region_id").alias("r_i"), "t").agg(F.count(F.lit(1)).alias("n1"))
    b = o.select(F.col("region_id").alias("r_j"), F.col("t").alias("t2"), "object_id")
    # by stretches of a horizon's length, so that an object with very many reports is spread: the step after may lie in this one or the next
    stretch = lambda c: F.floor(F.col(c) / F.lit(horizon)).cast("int")
    a = a.withColumnRenamed("region_id", "r_i").withColumn("s", F.explode(F.array(stretch("t"), stretch("t") + 1)))
    moved = a.join(b.withColumn("s", stretch("t2")), ["object_id", "s"]).filter((F.col("t2") > F.col("t")) & (F.col("t2") <= F.col("t") + horizon))
    if not include_self:
        moved = moved.filter("r_i <> r_j")
    m = moved.groupBy("r_i", "r_j", "t").agg(F.countDistinct("object_id").alias("movers"))
    return m.join(n1, ["r_i", "t"])


def mine_rules_exact(obs: DataFrame, horizon: int, p: float, c: float, t_min: int, t_max: int, include_self: bool = False) -> DataFrame:
    """The rules that hold of the ids."""
    ratios = exact_ratios(obs, horizon, t_min, t_max, include_self)
    seen = obs.filter(F.col("object_id").isNotNull() & F.col("t").between(t_min, t_max - horizon)).groupBy(F.col("region_id").alias("r_i")).agg(F.countDistinct("t").alias("samples"))
    w = ratios.filter(F.col("movers") / F.col("n1") > p).groupBy("r_i", "r_j").agg(F.count(F.lit(1)).alias("witnesses"))
    out = w.join(seen, "r_i").withColumn("confidence", F.col("witnesses") / F.col("samples")).filter(F.col("confidence") > c)
    return out.select("r_i", "r_j", F.lit(horizon).alias("horizon"), F.lit(p).alias("p"), "samples", "witnesses", F.round("confidence", 6).alias("confidence"))


def shared_bit_pairs(cells: DataFrame, horizon: int, spec: SketchSpec, t_min: int, t_max: int, least_rank: int = 2) -> DataFrame:
    """``r_i, r_j, t``: pairs whose sketches share a bit of rank ``least_rank`` or more in some bitmap.

    A filter before ``pair_ratios``, by an equi-join on (t, bitmap, bit). It can
    lose pairs whose common objects are all of lower rank, so it is off by default.
    """
    there = horizon_union(cells, horizon, spec, t_min, t_max)
    high = F.array(*[F.lit(j * spec.bits + b) for j in range(spec.m) for b in range(least_rank, spec.bits)])

    def bits(df: DataFrame, name: str) -> DataFrame:
        words = F.array(*[F.col(w) for w in spec.words])
        def is_set(k):  # noqa: ANN001, ANN202
            j = F.floor(k / F.lit(spec.bits)).cast("int")
            word = F.element_at(words, F.floor(j / F.lit(spec.per_word)).cast("int") + 1)
            at = (j % spec.per_word) * spec.bits + k % spec.bits
            return F.call_function("shiftright", word, at.cast("int")).bitwiseAND(F.lit(1)) == 1

        return df.select(F.col("region_id").alias(name), "t", F.explode(F.filter(high, is_set)).alias("bit"))

    return bits(cells, "r_i").join(bits(there, "r_j"), ["t", "bit"]).filter("r_i <> r_j").select("r_i", "r_j", "t").distinct()
