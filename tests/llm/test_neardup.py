"""The pipeline's near-duplicate stage against all pairs of shingle sets."""

from collections import defaultdict
from itertools import combinations

import numpy as np
import pytest

import corpus_pipeline
from stsketch.llm import neardup


def shingles(text):
    w = (text or "").encode().lower().split()
    k = min(5, len(w))
    return frozenset(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if w else frozenset()


def copies():
    """Texts of 3 to 700 words, each with copies in which a few words are changed."""
    rng = np.random.default_rng(3)
    rows = [(0, None), (1, ""), (2, " \n")]
    for n in (3, 4, 5, 8, 9, 12, 20, 30, 36, 37, 60, 70, 130, 300, 700):
        text = [f"w{x}" for x in rng.integers(0, 400, n)]
        for changes in (0, 0, 1, 1, 2, 3, n // 60, n // 45, n // 30):
            now = list(text)
            for at in rng.integers(0, n, changes):
                now[at] = f"new{rng.integers(0, 1000)}"
            rows.append((len(rows), " ".join(now)))
        rows.append((len(rows), " ".join([*text, *["tail"] * (n // 5)])))
    return rows


def groups(sets):
    """Components over all pairs of ``{id: set}`` at 4/5 or more."""
    of = {i: i for i in sets}
    for a, b in combinations(sets, 2):
        x, y = sets[a], sets[b]
        if x == y or 5 * len(x & y) >= 4 * len(x | y):
            old, new = of[a], of[b]
            of = {i: new if g == old else g for i, g in of.items()}
    out = defaultdict(set)
    for i, g in of.items():
        out[g].add(i)
    return sorted(map(sorted, out.values()))


def test_all_pairs_at_four_fifths_are_linked(spark):
    df = spark.createDataFrame(copies(), "doc_id long, text string").repartition(3)
    found = defaultdict(set)
    for r in neardup.near_duplicates(df).collect():
        found[r.component].add(r.doc_id)
    expected = groups({i: shingles(t) for i, t in copies()})
    assert sorted(map(sorted, found.values())) == expected and len(expected) < len(copies()) / 2


def test_stage_removes_a_copy_with_changed_words(spark, sf001):
    words = [f"w{i}" for i in range(100)]
    changed = [*words[:50], "another", *words[51:]]  # 91 of 101 shingles
    df = spark.createDataFrame([(5, " ".join(words)), (3, " ".join(changed)), (9, " ".join(words[:60]))], "doc_id long, text string")
    stage = dict(corpus_pipeline.STAGES)["near_duplicates"]
    assert sorted(r.doc_id for r in stage(spark, df, sf001).collect()) == [3, 9]


@pytest.mark.parametrize("n", [4, 5, 7, 8, 15, 25, 26, 31, 32, 51, 52, 64, 102, 103, 1000])
def test_a_pair_at_the_bound_shares_a_cell(n):
    rng = np.random.default_rng(n)
    top = 2**64
    for _ in range(50):
        a = np.unique(rng.integers(0, top, n, dtype=np.uint64))
        b = np.unique(np.concatenate((a, rng.integers(0, top, n // 4, dtype=np.uint64))))
        assert np.isin(neardup.cells(a), neardup.cells(b)).any()
        # under any common order of cells, too
        hot = np.sort(rng.choice(np.concatenate((neardup.cells(a), neardup.cells(b))), n // 3 + 1))
        assert np.isin(neardup.cells(a, hot), neardup.cells(b, hot)).any()
        assert neardup.are_near(neardup.packed(a), neardup.packed(b))
        wide = lambda h: np.frombuffer(neardup.wide_parity(h), np.uint64)[None, :]
        assert neardup.may_be_near(np.array([len(a)]), wide(a), np.array([len(b)]), wide(b)).all()


def passages():
    """Texts that share a long passage, some with near copies, one with many."""
    rng = np.random.default_rng(11)
    shared = [f"p{x}" for x in range(40)]
    rows = []
    for k in range(60):
        own = [f"o{k}x{x}" for x in range(int(rng.integers(10, 200)))]
        rows.append(own[: len(own) // 2] + shared + own[len(own) // 2 :])
        if k % 7 == 0:
            rows += [[*rows[-1][:-1], f"end{k}"], [f"start{k}", *rows[-1]], ["two", "more", *rows[-1]]]
    base = [f"b{x}" for x in range(90)]
    for k in range(80):
        now = list(base)
        now[int(rng.integers(90))] = f"c{k}"
        rows.append(now if k % 2 else [*now, *shared])
    rows += [shared, [*shared, "x"], [*shared, "x"]]
    return [(i, " ".join(r)) for i, r in enumerate(rows)]


@pytest.mark.parametrize(("hot", "block", "first", "held"), [(256, 16_384, 8, 1_000_000), (4, 5, 1, 500), (1, 2, 2, 50)])
def test_hot_cells_and_blocks_lose_no_pair(spark, monkeypatch, hot, block, first, held):
    for name, value in (("HOT", hot), ("BLOCK", block), ("FIRST", first), ("HELD", held)):
        monkeypatch.setattr(neardup, name, value)
    rows = passages()
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    found = defaultdict(set)
    for r in neardup.near_duplicates(df).collect():
        found[r.component].add(r.doc_id)
    expected = groups({i: shingles(t) for i, t in rows})
    assert sorted(map(sorted, found.values())) == expected and 50 < len(expected) < len(rows)


def test_one_row_of_each_group_stays_whatever_its_id(spark):
    a, b, c, d = (" ".join(f"{k}{i}" for i in range(30)) for k in "abcd")
    rows = [(1, a, "s")] * 3 + [(1, b, "s"), (2, b, "s"), (2, c, "s"), (None, c, "t"), (None, d, "s"), (None, d, "s"), (None, d + " more", "s"), (None, "alone here", None), (3, a, "s")]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = sorted((str(r.doc_id), r.text) for r in neardup.keep_one(df).collect())
    ends = [g for g in got if g[1].startswith("d")]
    assert [g for g in got if g not in ends] == [("1", a), ("1", b), ("2", c), ("None", "alone here")]
    assert len(ends) == 1 and ends[0][0] == "None"


def test_the_grids_over_fingerprints_come_first_and_the_exact_join_adds_the_rest(spark, monkeypatch):
    rows = copies()
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    sets = {i: neardup.shingle_set((t or "").encode()) for i, t in rows}
    expected = groups({i: shingles(t) for i, t in rows})
    seen = []
    by_fingerprint = neardup.by_fingerprint

    def watched(pairs, full):
        out = by_fingerprint(pairs, full)
        seen.append((pairs.collect(), out.collect()))
        return out

    monkeypatch.setattr(neardup, "by_fingerprint", watched)
    found = defaultdict(set)
    for r in neardup.near_duplicates(df).collect():
        found[r.component].add(r.doc_id)
    assert sorted(map(sorted, found.values())) == expected
    ((pairs, known),) = seen
    fps = {r.node: r.fp for r in neardup.fingerprints(df).collect()}
    assert {neardup.fingerprint(s) for s in sets.values()} == set(fps.values())
    # what the grids link is all that lies within the distance
    near = lambda a, b: ((fps[a] ^ fps[b]) & (2**64 - 1)).bit_count() <= neardup.DISTANCE
    of = {n: n for n in fps}
    for a, b in combinations(fps, 2):
        if near(a, b):
            of = {n: of[b] if g == of[a] else g for n, g in of.items()}
    by = {n: n for n in fps}
    for r in pairs:
        assert near(r.a, r.b)
        by = {n: by[r.b] if g == by[r.a] else g for n, g in by.items()}
    classes = lambda d: {frozenset(n for n in d if d[n] == g) for g in set(d.values())}
    assert classes(of) == classes(by)
    # some near copies are linked by them, not all
    assert 0 < len({r.node for r in known}) < len(fps)


def test_few_links_are_one_task_s(spark):
    rng = np.random.default_rng(5)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 300, (200, 2))] + [(1000 + i, 1001 + i) for i in range(40)]
    df = neardup.cut(spark.createDataFrame(edges, "a long, b long"), "edges")
    sc, before = spark.sparkContext, spark.conf.get("spark.sql.shuffle.partitions")
    coalesce = "spark.sql.adaptive.coalescePartitions.enabled"
    merges = spark.conf.get(coalesce)
    spark.conf.set("spark.sql.shuffle.partitions", "211")
    spark.conf.set(coalesce, "false")
    sc.setJobGroup("few-links", "few links")
    try:
        got = sorted((r.node, r.component) for r in neardup.components(df).collect())
    finally:
        sc._jsc.sc().clearJobGroup()
        spark.conf.set("spark.sql.shuffle.partitions", before)
        spark.conf.set(coalesce, merges)
    status = sc.statusTracker()
    stages = {s for j in status.getJobIdsForGroup("few-links") for s in status.getJobInfo(j).stageIds}
    assert stages and max(status.getStageInfo(s).numTasks for s in stages if status.getStageInfo(s)) < 211
    assert got == sorted((r.node, r.component) for r in neardup.simhash.components(df).collect())
    assert dict(got)[1040] == 1000


def test_few_links_take_one_job_s_plans(spark):
    # long chains need many contractions; each one was a few jobs, whose plans stay in the driver's memory
    rng = np.random.default_rng(6)
    edges = [(i, i + 1) for i in range(200)] + [(5000 - 7 * i, 5007 - 7 * i) for i in range(90)] + [(9, 9), (-3, 7), (2**63 - 1, -(2**63)), (8000, 8000)]
    edges += [(int(a), int(b)) for a, b in rng.integers(10_000, 11_000, (900, 2))]
    df = neardup.cut(spark.createDataFrame(edges, "a long, b long").repartition(5), "edges")
    sc = spark.sparkContext
    sc.setJobGroup("chains", "chains")
    try:
        got = sorted((r.node, r.component) for r in neardup.components(df).collect())
    finally:
        sc._jsc.sc().clearJobGroup()
    assert got == sorted((r.node, r.component) for r in neardup.simhash.components(df).collect())
    assert dict(got)[200] == dict(got)[-3] == -3 and 8000 not in dict(got)
    assert len(sc.statusTracker().getJobIdsForGroup("chains")) <= 5
    none = neardup.cut(df.limit(0), "none")
    assert neardup.components(none).collect() == []
