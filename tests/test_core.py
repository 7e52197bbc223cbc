"""Worked examples and invariants of the sketch index."""

import math
from collections import defaultdict

import pytest
from pyspark.errors import PySparkException
from pyspark.sql import functions as F

from stsketch.functions.bits import bit_text, k_total, lowest_zero, ones
from stsketch.operators import boxtree, cells as C, countforest, exact, grid, measures, plug, rules, search, sketches, spatial, sumsketch, temporal
from stsketch.operators.forest import Forest, append, build_forest, load, save
from stsketch.plans import workload
from stsketch.sources import carriers
from stsketch.shared import cut
from stsketch.spec import PageModel, SketchSpec

ONE = SketchSpec(bits=5, m=1)
SPEC = SketchSpec()
Q = "qid int, x_lo double, x_hi double, y_lo double, y_hi double, t_lo int, t_hi int"


def rows(df, *cols):
    return sorted(tuple(r) for r in (df.select(*cols) if cols else df).collect())


# worked example: five steps of four regions, one bitmap of five bits

MATRIX = {1: [1, 6, 6, 7, 5], 2: [5, 1, 1, 3, 17], 3: [2, 1, 1, 1, 31], 4: [1, 3, 1, 5, 5]}
NODE_A, NODE_B = 101, 102


@pytest.fixture(scope="module")
def matrix(spark):
    return spark.createDataFrame([(r, t + 1, b) for r, bs in MATRIX.items() for t, b in enumerate(bs)], "region_id long, t int, w0 long")


@pytest.fixture(scope="module")
def places(spark):
    box = {1: (0.0, 0.1, 0.0, 0.1), 2: (0.2, 0.3, 0.2, 0.3), 3: (0.7, 0.75, 0.0, 0.1), 4: (0.5, 0.6, 0.2, 0.3)}
    return spark.createDataFrame([(r, *b) for r, b in box.items()], "region_id long, x_lo double, x_hi double, y_lo double, y_hi double")


@pytest.fixture(scope="module")
def example(spark, places):
    """The example's trees, entry by entry."""
    a, b = (0.0, 0.3, 0.0, 0.3), (0.5, 0.75, 0.0, 0.3)
    root = (0.0, 0.75, 0.0, 0.3)
    none = (None,) * 4
    leaf = {r.region_id: (r.x_lo, r.x_hi, r.y_lo, r.y_hi) for r in places.collect()}
    nodes = [(r, NODE_A if r < 3 else NODE_B, 0, True, r, *leaf[r], *(a if r < 3 else b)) for r in leaf]
    nodes += [(NODE_A, 100, 1, False, None, *a, *root), (NODE_B, 100, 1, False, None, *b, *root), (100, None, 2, False, None, *root, *none)]
    box = "x_lo double, x_hi double, y_lo double, y_hi double"
    snodes = spark.createDataFrame(nodes, f"snode long, parent long, slevel int, is_leaf boolean, region_id long, {box}, {box.replace('x_', 'p_x_').replace('y_', 'p_y_')}")
    trees = {
        NODE_A: [((1, 3, 7), [(1, 1, 5), (2, 3, 7)]), ((4, 5, 23), [(4, 4, 7), (5, 5, 21)])],
        3: [((1, 5, 31), [(1, 1, 2), (2, 4, 1), (5, 5, 31)])],
        4: [((1, 2, 3), [(1, 1, 1), (2, 2, 3)]), ((3, 5, 5), [(3, 3, 1), (4, 5, 5)])],
    }
    entries = []
    for snode, tops in trees.items():
        at = 0
        for k, ((lo, hi, bits), below) in enumerate(tops):
            entries.append((snode, 1, 0, k, 1, lo, hi, None, None, bits.bit_count(), bits))
            for f, t, b in below:
                entries.append((snode, 0, k, at, 1, f, t, lo, hi, b.bit_count(), b))
                at += 1
    tnodes = spark.createDataFrame(entries, "snode long, tlevel int, page long, entry long, top int, t_from int, t_to int, p_from int, p_to int, ones int, w0 long")
    return Forest(ONE, PageModel(), snodes, tnodes, None, 1, 5)


FIRST = (0, 0.0, 0.6, 0.0, 0.3, 1, 4)  # holds regions 1, 2 and meets 4 only
SECOND = (1, 0.0, 0.7, 0.0, 0.3, 1, 4)  # meets all regions, holds the first node


def test_first_zero_and_text(spark):
    df = spark.createDataFrame([(7, 3), (5, 1), (0, 0), (31, 5), (23, 3)], "x long, k int")
    assert all(r.k == r.z for r in df.withColumn("z", lowest_zero(F.col("x"))).collect())
    assert df.filter("x = 7").select(bit_text(F.col("x"), 5)).first()[0] == "11100"


def test_flat_union_of_the_example(spark, matrix, places):
    q = spark.createDataFrame([FIRST], Q)
    got = C.answers(q, C.flat_union(matrix, places, q, ONE), ONE).first()
    assert (got.k_total, got.estimate) == (3, 10.32)
    assert sketches.with_estimate(matrix.filter("region_id = 1 AND t = 4"), ONE).first().estimate == 10.32


def test_lifespans_and_rollup_of_the_example(spark, matrix, places):
    runs = C.lifespans(matrix, ONE, 1, 5)
    assert rows(runs.filter("region_id = 1"), "t_from", "t_to", "w0") == [(1, 1, 1), (2, 3, 6), (4, 4, 7), (5, 5, 5)]
    assert rows(C.expand(runs, ONE), "region_id", "t", "w0") == rows(matrix, "region_id", "t", "w0")
    pairs = spark.createDataFrame([(1, 101), (2, 101), (3, 102), (4, 102)], "region_id long, snode long")
    up = matrix.join(pairs, "region_id").groupBy("snode", "t").agg(F.bit_or("w0").alias("w0"))
    assert [w for _, w in rows(up.filter("snode = 101"), "t", "w0")] == [5, 7, 7, 7, 21]


def test_search_traces(spark, example):
    for query, cover, scan, pruned in ((FIRST, {NODE_A, 4}, 4, 2), (SECOND, {NODE_A, 3, 4}, 6, 4)):
        q = spark.createDataFrame([query], Q)
        assert {r.snode for r in spatial.cover(example.snodes, q).collect()} == cover
        assert search.scan_search(example, q).first().w0 == 7
        assert search.scan_cost(example, q).first().temporal_pages == scan
        for order in ("ones", "gain"):
            heap = search.pruned_heap(example, q, order=order).first()
            assert (heap.w0, heap.temporal_pages) == (7, pruned)
        words, log = search.pruned_rounds(example, q)
        assert words.first().w0 & 15 == 7
        words, log = search.pruned_rounds(example, q, batch=1)
        assert words.first().w0 & 15 == 7 and log.first().temporal_pages == pruned
    subset = search.pruned_heap(example, spark.createDataFrame([FIRST], Q), prune="subset").first()
    assert subset.pruned_subset == 1 and subset.temporal_pages == 3


def test_orders_differ(spark):
    """With bits 1, 2 set, three ones bring one new bit, two ones bring two."""
    word = spark.createDataFrame([(7, 3), (12, 3)], "w0 long, r_w0 long")
    got = word.select("w0", ones(ONE).alias("ones"), F.bit_count(F.col("w0").bitwiseAND(F.bitwise_not("r_w0"))).alias("gain"))
    assert got.orderBy(F.desc("ones")).first().w0 == 7 and got.orderBy(F.desc("gain")).first().w0 == 12


# invariants


@pytest.fixture(scope="module")
def obs(spark, sf001):
    return carriers.click(spark, sf001).cache()


@pytest.fixture(scope="module")
def lattice(spark):
    return carriers.lattice_regions(spark).cache()


@pytest.fixture(scope="module")
def forest(obs, lattice):
    return build_forest(C.cell_sketches(obs, SPEC), lattice, SPEC, PageModel(page=448), 0, 29)


@pytest.fixture(scope="module")
def queries(spark):
    return workload.make_queries(spark, 40, 0.3, 10, 0, 29).unionByName(workload.edge_queries(spark, 0, 29)).cache()


def test_union_duplicates_and_order(spark, obs):
    whole = rows(sketches.count_sketches(obs, ["region_id"], "object_id", SPEC))
    twice = sketches.count_sketches(obs.unionAll(obs).orderBy(F.rand(3)), ["region_id"], "object_id", SPEC)
    assert rows(twice) == whole
    parts = sketches.count_sketches(obs.filter("t < 9"), ["region_id"], "object_id", SPEC).unionAll(sketches.count_sketches(obs.filter("t >= 5"), ["region_id"], "object_id", SPEC))
    assert rows(sketches.merge(parts, ["region_id"], SPEC), "region_id", *SPEC.words) == [tuple(r) for r in whole]


@pytest.mark.parametrize("spec", [SPEC, SketchSpec(scheme="xxhash64"), SketchSpec(bits=32, m=8), SketchSpec(bits=16, m=5)])
def test_specs(obs, spec):
    s = sketches.with_estimate(sketches.count_sketches(obs, ["region_id"], "object_id", spec), spec)
    assert s.count() == obs.select("region_id").distinct().count() and s.filter("k_total <= 0").count() < s.count()


def test_nulls_are_dropped_and_counted(spark):
    o = spark.createDataFrame([(None, 1, 1, 1), (1, None, 1, 1), (1, 1, None, 1), (1, 1, 1, 1)], "t int, region_id long, object_id long, w int")
    assert C.cell_sketches(o, SPEC).count() == 1
    assert tuple(C.dropped(o).first()) == (1, 1, 1)
    assert C.cell_sketches(o.limit(0), SPEC).count() == 0


def test_lifespans_expand_back(spark, obs):
    cells = C.cell_sketches(obs, SPEC)
    runs = C.lifespans(cells, SPEC, 0, 29)
    full = C.expand(runs, SPEC)
    assert full.count() == 30 * cells.select("region_id").distinct().count()
    assert rows(full.filter(" OR ".join(f"{w} <> 0" for w in SPEC.words)), "region_id", "t", *SPEC.words) == rows(cells, "region_id", "t", *SPEC.words)
    assert runs.filter("t_to < t_from").count() == 0


def test_cover_is_what_touches(forest, lattice, queries):
    below = spatial.cover(forest.snodes, queries).join(spatial.ancestors(forest.snodes), "snode")
    assert rows(below, "qid", "region_id") == rows(C.regions_of(lattice, queries), "qid", "region_id")


def test_cover_in_sql(spark, forest, queries):
    from stsketch import sql

    forest.register("forest")
    queries.createOrReplaceTempView("queries")
    assert rows(spark.sql(sql.cover_sql()), "qid", "snode") == rows(spatial.cover(forest.snodes, queries), "qid", "snode")


def test_costs_of_plans(spark, forest, queries):
    df, seen = measures.observed(search.scan_search(forest, queries))
    n = len(df.collect())
    assert seen.get["rows"] == n
    assert measures.plan_cost(search.scan_search(forest, queries))["python"] == 0


def test_costs_of_runs(spark, sf001):
    e = carriers.table(spark, sf001, "events").select("user_id", "event_type")
    got = measures.run_cost(e.filter("user_id > 0").groupBy("event_type").agg(F.countDistinct("user_id").alias("n")))
    assert got["files"] == 1 and got["scanned_rows"] == e.count() and 0 < got["scanned_bytes"]
    assert got["shuffles"] == 2 and got["shuffled_bytes"] > 0 and got["shuffled_rows"] > 0
    joined = measures.run_cost(e.join(F.broadcast(e.select("event_type").distinct()), "event_type"))
    assert joined["broadcast_bytes"] > 0


def test_readers_and_writers(spark, obs, tmp_path):
    want = rows(obs, "t", "region_id", "object_id", "w")
    for fmt in ("parquet", "orc", "json", "csv"):
        path = str(tmp_path / fmt)
        if fmt in ("parquet", "orc"):
            carriers.write_observations(obs, path, 10, fmt)
        else:
            obs.write.format(fmt).save(path)
        assert rows(carriers.read_observations(spark, path, fmt), "t", "region_id", "object_id", "w") == want


def test_inner_nodes_are_ors(forest):
    up = forest.tnodes.filter("tlevel > 0").select("snode", "tlevel", "entry", *SPEC.words)
    down = forest.tnodes.select("snode", (F.col("tlevel") + 1).alias("tlevel"), F.col("page").alias("entry"), "top", *SPEC.words).filter("tlevel <= top")
    ors = down.groupBy("snode", "tlevel", "entry").agg(*[F.bit_or(w).alias(w) for w in SPEC.words])
    assert rows(up) == rows(ors)


@pytest.mark.parametrize("aligned", [False, True])
def test_searches_agree(obs, lattice, queries, forest, aligned):
    f = forest if not aligned else build_forest(C.cell_sketches(obs, SPEC), lattice, SPEC, PageModel(page=448), 0, 29, aligned=True)
    flat = C.flat_union(C.cell_sketches(obs, SPEC), lattice, queries, SPEC)
    assert rows(search.scan_search(f, queries), "qid", *SPEC.words) == rows(flat, "qid", *SPEC.words)
    truth = rows(C.answers(queries, flat, SPEC), "qid", "k_total")
    costs = {r.qid: r.temporal_pages for r in search.scan_cost(f, queries).collect()}
    per_tree = search.reads(f, queries).groupBy("qid", "snode", "tlevel").agg(F.countDistinct("page").alias("n"))
    assert per_tree.agg(F.max("n")).first()[0] <= 2
    for prune in search.PRUNES:
        for order in search.ORDERS:
            got = search.pruned_heap(f, queries, prune=prune, order=order).cache()
            assert rows(C.answers(queries, got.select("qid", *SPEC.words), SPEC), "qid", "k_total") == truth
            for r in got.collect():
                assert r.temporal_pages <= costs[r.qid]
                assert prune != "none" or r.temporal_pages == costs[r.qid]
    for how in ({}, {"prune": "subset"}, {"batch": 2, "order": "gain"}):
        words, log = search.pruned_rounds(f, queries, **how)
        assert rows(C.answers(queries, words, SPEC), "qid", "k_total") == truth
        assert all(r.temporal_pages <= costs[r.qid] for r in log.collect())


def queue_by_definition(rows, words, spec, prune, order):
    """Result, pages below the roots and both cuts of one query, with all that waits looked at before each entry."""
    def first_zero(v, j):
        x = v[j // spec.per_word] >> (spec.bits * (j % spec.per_word)) & ((1 << spec.bits) - 1)
        return next(b for b in range(spec.bits + 1) if not x >> b & 1)

    rows = sorted(rows, key=lambda r: (r.snode, r.tlevel, r.entry))
    value = {id(r): [r[w] for w in words] for r in rows}
    result, waiting, read, cuts = [0] * len(words), [], 0, [0, 0]
    look = [r for r in rows if r.p_from is None]
    while look or waiting:
        for r in look:
            if r.kind == "take":
                result = [a | b for a, b in zip(result, value[id(r)], strict=True)]
            else:
                waiting.append(r)
        look = []
        if not waiting:
            break
        reach = list(result)
        for r in waiting:
            reach = [a | b for a, b in zip(reach, value[id(r)], strict=True)]
        new = lambda r: [v & ~a for v, a in zip(value[id(r)], result, strict=True)]  # noqa: B023, E731
        worth = {"ones": lambda r: sum(v.bit_count() for v in value[id(r)]), "gain": lambda r: sum(v.bit_count() for v in new(r)), "fifo": lambda r: 0}[order]
        best = max(range(len(waiting)), key=lambda k: (worth(waiting[k]), -k))  # noqa: B023
        r = waiting.pop(best)
        below = [[new(r)[j // spec.per_word] >> (spec.bits * (j % spec.per_word)) & ((1 << first_zero(reach, j)) - 1) for j in range(spec.m)]]
        if prune != "none" and not any(new(r)):
            cuts[0] += 1
        elif prune == "prefix" and not any(below[0]):
            cuts[1] += 1
        else:
            read += 1
            look = [x for x in rows if (x.snode, x.tlevel, x.page) == (r.snode, r.tlevel - 1, r.entry)]
    return (*result, read, *cuts)


@pytest.mark.parametrize("m", [3, 16])
def test_queue_is_as_defined(obs, lattice, queries, m):
    spec = SketchSpec(m=m, bits=12)
    f = build_forest(C.cell_sketches(obs, spec), lattice, spec, PageModel(page=160), 0, 29)
    rows_of = defaultdict(list)
    for r in search.reads(f, queries).collect():
        rows_of[r.qid].append(r)
    roots = {r.qid: r["count"] for r in spatial.cover(f.snodes, queries).groupBy("qid").count().collect()}
    ways = [(prune, order) for prune in search.PRUNES for order in search.ORDERS]
    got = search.pruned_costs(f, queries, ways).collect()
    assert len(got) == len(ways) * queries.count() and max(r.pruned_prefix for r in got) > 0
    for r in got:
        want = queue_by_definition(rows_of[r.qid], spec.words, spec, r.prune, r.order)
        assert (*[r[w] for w in spec.words], r.temporal_pages - roots.get(r.qid, 0), r.pruned_subset, r.pruned_prefix) == want


def test_many_waiting_entries_take_no_square(spark):
    """Trees of a root entry and two leaves each; looking at all that waits for each of them takes minutes."""
    import time

    n = 30_000
    k = spark.range(n).select(F.col("id").alias("snode"))
    box = [F.lit(v).alias(c) for c, v in (("x_lo", 0.4), ("x_hi", 0.4), ("y_lo", 0.4), ("y_hi", 0.4))]
    snodes = k.select("snode", F.lit(-1).cast("long").alias("parent"), F.lit(0).alias("slevel"), F.lit(True).alias("is_leaf"), F.col("snode").alias("region_id"), *box, *[F.lit(None).cast("double").alias(f"p_{c}") for c in ("x_lo", "x_hi", "y_lo", "y_hi")])
    word = F.call_function("shiftleft", F.lit(1).cast("long"), F.least(F.floor(F.col("snode") / 10), F.lit(4)).cast("int"))
    entry = lambda level, e, lo, hi, up: k.select("snode", F.lit(level).alias("tlevel"), F.lit(0).cast("long").alias("page"), F.lit(e).cast("long").alias("entry"), F.lit(lo).alias("t_from"), F.lit(hi).alias("t_to"), *[F.lit(v).cast("int").alias(c) for c, v in zip(("p_from", "p_to"), up, strict=True)], word.alias("w0"))
    tnodes = entry(1, 0, 0, 9, (None, None)).unionByName(entry(0, 0, 0, 2, (0, 9))).unionByName(entry(0, 1, 3, 9, (0, 9)))
    f = Forest(ONE, PageModel(), cut(snodes, "snodes"), cut(tnodes, "tnodes"), tnodes, 0, 9)
    q = spark.createDataFrame([(1, 0.0, 1.0, 0.0, 1.0, 2, 5)], Q)
    begun = time.monotonic()
    for prune, order, pages in (("none", "ones", 2 * n), ("subset", "gain", n + 5), ("prefix", "ones", n + 5)):
        got = search.pruned_heap(f, q, prune=prune, order=order, spatial=False).first()
        assert (got.w0, got.temporal_pages, got.pruned_subset) == (31, pages, 2 * n - pages)
    assert time.monotonic() - begun < 60


def test_all_ways_share_one_pass(spark, sf001):
    from stsketch.plans import catalogue

    assert measures.plan_cost(catalogue.prune_cost(spark, sf001))["python"] == 1


def test_member_log_has_more_entries(obs, lattice, queries):
    cells = C.cell_sketches(obs, SPEC)
    a = build_forest(cells, lattice, SPEC, PageModel(page=448), 0, 29)
    b = build_forest(cells, lattice, SPEC, PageModel(page=448), 0, 29, log="member")
    assert b.tnodes.count() >= a.tnodes.count()
    assert rows(search.scan_search(a, queries), "qid", *SPEC.words) == rows(search.scan_search(b, queries), "qid", *SPEC.words)


ENTRY = ("snode", "tlevel", "page", "entry", "t_from", "t_to", "p_from", "p_to", "open", *SPEC.words)


def sorted_rows(df, *cols):
    return sorted((tuple(r) for r in df.select(*cols).collect()), key=repr)


@pytest.mark.parametrize(("aligned", "log"), [(False, "value"), (False, "member"), (True, "value")])
def test_append_is_rebuild(obs, lattice, aligned, log):
    cells = C.cell_sketches(obs, SPEC).filter("region_id <> 55 OR t >= 22")  # one region is seen late
    how = {"aligned": aligned, "log": log}
    pages = PageModel(page=200)  # 3 entries a page
    f = build_forest(cells.filter("t < 8 AND NOT (region_id = 7 AND t = 3)"), lattice, SPEC, pages, 0, 7, **how)
    f = append(f, cells.filter("t = 8"))
    f = append(f, cells.filter("t BETWEEN 9 AND 19"))
    f = append(f, cells.filter("t = 20 OR (region_id = 7 AND t = 3)"))
    f = append(append(f, cells.filter("t > 20")), cells.filter("t = 25"))
    whole = build_forest(cells, lattice, SPEC, pages, 0, 29, **how)
    assert sorted_rows(f.tnodes, *ENTRY) == sorted_rows(whole.tnodes, *ENTRY)
    from stsketch.operators.forest import compact

    assert sorted_rows(compact(f).tnodes, *ENTRY) == sorted_rows(whole.tnodes, *ENTRY)


@pytest.mark.parametrize("aligned", [False, True])
def test_append_touches_open_pages_only(obs, lattice, monkeypatch, aligned):
    from stsketch.operators import forest as module

    cells = C.cell_sketches(obs, SPEC)
    pages = PageModel(page=200)
    f = build_forest(cells.filter("t < 29"), lattice, SPEC, pages, 0, 28, aligned=aligned)
    written = {}
    monkeypatch.setattr(module, "cut", lambda df, name: written.setdefault(name, cut(df, name)))
    append(f, cells.filter("t = 29"))
    assert written["open-pages"].count() < 0.5 * f.tnodes.count()
    assert "new-trees" not in written and "node-cells" not in written


def test_cells_outside_of_the_history_are_an_error(obs, lattice):
    with pytest.raises(ValueError):
        build_forest(C.cell_sketches(obs, SPEC), lattice, SPEC, None, 0, 20)


def test_save_load(forest, queries, spark, tmp_path):
    save(forest, str(tmp_path / "f"))
    back = load(spark, str(tmp_path / "f"))
    assert rows(search.scan_search(back, queries)) == rows(search.scan_search(forest, queries))
    with pytest.raises(ValueError):
        load(spark, str(tmp_path / "f"), SketchSpec(m=8))
    back.register("f")
    assert spark.sql("SELECT count(*) FROM f_tnodes").first()[0] == forest.tnodes.count()


def test_bounds_of_distinct_counts(obs, lattice, queries):
    d = {r.qid: r.exact for r in exact.exact_distinct_count(obs, lattice, queries).collect()}
    n = {r.qid: r.n for r in countforest.nondistinct(countforest.number_cells(obs), lattice, queries).collect()}
    a = {r.qid: r.average for r in C.average_per_step(obs, lattice, queries).collect()}
    assert all(a[q] <= d[q] + 1e-9 and d[q] <= n[q] for q in d)
    assert d[1000] == 0 and d[1004] == 0 and len(d) == 45


def test_reversed_queries_are_left_out(spark, obs, lattice):
    q = spark.createDataFrame([(0, 1.0, 0.0, 0.0, 1.0, 0, 9), (1, 0.0, 1.0, 0.0, 1.0, 9, 0)], Q)
    assert C.flat_union(C.cell_sketches(obs, SPEC), lattice, q, SPEC).count() == 0
    with pytest.raises(ValueError):
        workload.make_queries(spark, 1, -0.5, 3)


# sums


def test_sum_of_ones_is_count(obs):
    one = obs.withColumn("w", F.lit(1))
    count = rows(sketches.count_sketches(obs, ["region_id"], "object_id", SPEC))
    for mode in ("record", "max"):
        for route in ("element", "record"):
            assert rows(sumsketch.sum_sketches(one, ["region_id"], "object_id", "w", SPEC, mode=mode, route=route)) == count


def test_sum_modes(spark):
    spec = SketchSpec(m=1)
    df = spark.createDataFrame([(1, 10, 3), (1, 10, 3), (1, 10, 5), (2, 10, 5), (3, 10, 0)], "k int, o long, w int")
    record = {r.k: r.w0 for r in sumsketch.sum_sketches(df, ["k"], "o", "w", spec).collect()}
    most = {r.k: r.w0 for r in sumsketch.sum_sketches(df, ["k"], "o", "w", spec, mode="max").collect()}
    assert set(record) == {1, 2} and most[1] == most[2]
    with pytest.raises(PySparkException):
        sumsketch.sum_sketches(spark.createDataFrame([(1, 1, -1)], "k int, o long, w int"), ["k"], "o", "w", spec).collect()
    with pytest.raises(ValueError):
        sumsketch.sum_sketches(df, ["k"], "o", "w", spec, mode="max", skip=True)


def test_skip_bits(spark):
    df = spark.createDataFrame([(w,) for w in (1, 2, 3, 79, 80, 255, 256, 721, 722, 1897, 1898, 100_000, 1_000_000)], "w long")
    assert [r.x for r in df.withColumn("x", sumsketch.skip_bits(F.col("w"))).collect()] == [0, 0, 0, 0, 1, 1, 2, 2, 3, 3, 4, 8, 11]


def test_skip_ahead_is_close_and_stable(spark):
    df = spark.range(300).select(F.lit(1).alias("k"), F.col("id").alias("o"), (F.col("id") * 37 % 5000 + 100).alias("w"))
    total = df.agg(F.sum("w")).first()[0]
    a = sumsketch.sum_sketches(df, ["k"], "o", "w", SPEC, skip=True)
    b = sumsketch.sum_sketches(df.unionAll(df).orderBy(F.desc("o")), ["k"], "o", "w", SPEC, skip=True)
    assert rows(a) == rows(b) == rows(sumsketch.cells_from_patterns(df, ["k"], "o", "w", SPEC, skip=True))
    assert abs(sketches.with_estimate(a, SPEC).first().estimate / total - 1) < 0.5


def test_accuracy_bands(spark):
    sets = spark.range(60 * 3000).select((F.col("id") % 60).alias("k"), F.concat(F.lit("o"), F.col("id")).alias("o"))
    for m, most in ((8, 0.30), (16, 0.20), (32, 0.13)):
        spec = SketchSpec(m=m)
        e = sketches.with_estimate(sketches.count_sketches(sets, ["k"], "o", spec), spec)
        error = e.agg(F.avg(F.abs(F.col("estimate") - 3000) / 3000)).first()[0]
        assert error < most and abs(error - spec.expected_error()) < 0.09


# grids, boxes, places


def test_pyramid_is_forest(spark, sf001):
    points = workload.unit_points(carriers.ship(spark, sf001, weight="one"), "region_id").filter("t < 20")
    q = workload.make_queries(spark, 20, 0.37, 6, 0, 19, seed=5)
    p = grid.grid_pyramid(points, 8, SPEC, t_min=0, t_max=19)
    f = grid.grid_forest(points, 8, SPEC)
    assert rows(grid.pyramid_words(p, q, 8), "qid", *SPEC.words) == rows(search.scan_search(f, q), "qid", *SPEC.words)
    heap = grid.pyramid_pruned(p, q, 8)
    assert rows(C.answers(q, heap.select("qid", *SPEC.words), SPEC), "qid", "k_total") == rows(C.answers(q, grid.pyramid_words(p, q, 8), SPEC), "qid", "k_total")
    assert heap.agg(F.sum("spatial_pages")).first()[0] == 0


@pytest.mark.parametrize("res", [1, 5, 8, 25])
def test_grid_cover(spark, res):
    q = spark.createDataFrame([(0, 0.1, 0.62, 0.33, 0.4, 0, 1), (1, 0.0, 1.0, 0.0, 1.0, 0, 1), (2, 0.5, 0.5, 0.5, 0.5, 0, 1), (3, -1.0, 2.0, 0.99, 3.0, 0, 1), (4, 2.0, 3.0, 0.0, 1.0, 0, 1), (5, 0.2, 0.4, 0.2, 0.4, 0, 1)], Q)
    top = grid.levels_of(res)
    got = defaultdict(set)
    for r in grid.grid_cover(q, res).collect():
        s = 1 << (top - r.level)
        for x in range(r.ix * s, (r.ix + 1) * s):
            for y in range(r.iy * s, (r.iy + 1) * s):
                assert (x, y) not in got[r.qid]
                if x < res and y < res:
                    got[r.qid].add((x, y))
    cell = lambda v: min(max(math.floor(v * res), 0), res - 1)
    for r in q.filter("qid <> 4").collect():
        assert got[r.qid] == {(x, y) for x in range(cell(r.x_lo), cell(r.x_hi) + 1) for y in range(cell(r.y_lo), cell(r.y_hi) + 1)}
    assert not got[4]


def test_box_tree(spark, sf001):
    points = workload.unit_points(carriers.ship(spark, sf001, weight="one"), "region_id")
    q = workload.make_queries(spark, 20, 0.4, 8, 0, 82)
    tree = boxtree.BoxTree.build(points, 32, 8)
    assert rows(tree.count(q)) == rows(grid.exact_points(points, q))
    assert tree.points.groupBy("leaf").count().agg(F.max("count")).first()[0] <= 32
    assert all(r.pages >= 1 for r in tree.pages(q).collect())


def test_nearest_and_contains(spark):
    import random

    rng = random.Random(4)
    s = [(i, i, rng.random() ** 3, rng.random()) for i in range(40)]
    p = [(k, rng.random(), rng.random()) for k in range(300)]
    sites = spark.createDataFrame(s, "site long, ord long, x double, y double")
    points = spark.createDataFrame(p, "k long, x double, y double")
    got = {r.k: r.region_id for r in workload.assign(points, sites, "nearest").collect()}
    assert got == {k: min(((a - x) ** 2 + (b - y) ** 2, i) for i, _, a, b in s)[1] for k, x, y in p}
    regions = spark.createDataFrame([(i, x, x + 0.2, y, y + 0.3) for i, _, x, y in s], "region_id long, x_lo double, x_hi double, y_lo double, y_hi double")
    assert rows(workload.assign(points, regions), "k", "region_id") == sorted((k, i) for k, x, y in p for i, _, a, b in s if a <= x <= a + 0.2 and b <= y <= b + 0.3)


def test_flight_covers_all_steps(spark, sf001):
    t = workload.trace(spark, sf001, workload.sites(spark, sf001))
    n = carriers.table(spark, sf001, "customer").count()
    assert t.groupBy("object_id").agg(F.countDistinct("t").alias("n"), F.count(F.lit(1)).alias("c")).filter("n = 101 AND c = 101").count() == n
    assert t.filter("x NOT BETWEEN 0 AND 1 OR y NOT BETWEEN 0 AND 1").count() == 0


# rules


def test_horizons(spark, matrix):
    a = rules.horizon_union(matrix, 3, ONE, 1, 5, partial=True)
    b = rules.horizon_window(matrix, 3, ONE).filter("t < 5")
    assert rows(a, "region_id", "t", "w0") == rows(b, "region_id", "t", "w0")
    assert rules.horizon_union(matrix, 3, ONE, 1, 5).agg(F.max("t")).first()[0] == 2


def test_rules_prune_and_distance(obs, lattice):
    cells = C.cell_sketches(obs, SPEC)
    plain = rows(rules.mine_rules(cells, 3, 0.5, 0.5, SPEC, 0, 29, regions=lattice, max_distance=0.2), "r_i", "r_j", "witnesses")
    cut = rows(rules.mine_rules(cells, 3, 0.5, 0.5, SPEC, 0, 29, prune_confidence=True, regions=lattice, max_distance=0.2), "r_i", "r_j", "witnesses")
    assert plain == cut
    near = rules.near_pairs(lattice, 0.15)
    c = {r.region_id: (r.x_lo + 0.05, r.y_lo + 0.05) for r in lattice.collect()}
    assert near.count() == sum(math.dist(a, b) <= 0.15 for a in c.values() for b in c.values())
    shared = rules.shared_bit_pairs(cells, 3, SPEC, 0, 29, 0)
    assert shared.count() > 0


def test_planted_rules_are_found_exactly(spark, sf001):
    s = spark.range(40).select(F.col("id").alias("site"))
    planted = workload.planted_rules(s)
    assert planted.count() == 4 and len({x for r in planted.collect() for x in r}) == 8
    obs = workload.plant_rules(spark, sf001, s, planted, 5, 60, p=0.97, c=1.0)
    found = rules.mine_rules_exact(obs, 5, 0.8, 0.5, 0, 60)
    m = measures.precision_recall(found, planted).first()
    assert m.recall == 1.0 and m.precision > 0.5


def test_screened_rules_are_all_rules(spark, sf001):
    s = spark.range(40).select(F.col("id").alias("site"))
    planted = workload.planted_rules(s)
    cells = cut(C.cell_sketches(workload.plant_rules(spark, sf001, s, planted, 5, 40, p=0.97, c=0.97), SPEC), "cells")
    for p, c, how in ((0.9, 0.8, {}), (0.7, 0.3, {"include_self": True}), (0.9, 0.6, {"steps": "all", "partial": True}), (1.0, 0.1, {})):
        plain = rows(rules.mine_rules(cells, 5, p, c, SPEC, 0, 40, **how))
        assert plain == rows(rules.mine_rules(cells, 5, p, c, SPEC, 0, 40, screen=True, **how))
        assert plain or p == 1.0
    assert rules.possible_pairs(cells, 5, 0.9, 0.8, SPEC, 0, 40, block=7).count() < 40 * 39 / 4
    with pytest.raises(ValueError, match="screened"):
        rules.mine_rules(cells, 5, 0.9, 0.8, SPEC, 0, 40, empty="raw", screen=True)


def test_horizon_union_reads_its_cells_once(matrix):
    plan = measures.plan_cost(rules.horizon_union(matrix, 25, ONE, 1, 40, partial=True))
    assert plan["shuffles"] == 1


def test_turnover_tells_garage_from_highway(spark):
    o = workload.garage_and_highway(spark, 30, 10)
    counts = {r.region_id: (r.n, r.a) for r in o.groupBy("region_id").agg(F.countDistinct("object_id").alias("n"), (F.count(F.lit(1)) / 10).alias("a")).collect()}
    assert counts == {0: (30, 30.0), 1: (300, 30.0)}


# measures, other sketches, pages


def test_pages_and_heights():
    p = PageModel()
    assert [p.fanout(SketchSpec(m=m)) for m in (8, 16, 32)] == [32, 18, 9]
    assert [p.height(100, p.fanout(SketchSpec(m=m))) for m in (8, 16, 32)] == [2, 2, 3]
    b = measures.size_bound(16, 10_000, 100, 100_000)
    assert b["sketch_bits"] / b["exact_bits"] == pytest.approx(1.6)


def test_error_measures(spark):
    e = spark.createDataFrame([(1, 90.0), (2, 3.0), (3, 110.0)], "qid int, estimate double")
    t = spark.createDataFrame([(1, 100), (2, 0), (3, 100)], "qid int, exact long")
    m = measures.mean_relative_error(measures.relative_errors(e, t)).first()
    assert (m.queries, m.empty, m.mean_error) == (3, 1, 0.1)
    a = spark.createDataFrame([(1, 2), (3, 4)], "r_i int, r_j int")
    b = spark.createDataFrame([(1, 2), (5, 6), (7, 8)], "r_i int, r_j int")
    assert tuple(measures.precision_recall(a, b).first()) == (2, 3, 1, 0.5, pytest.approx(1 / 3, abs=1e-6))


def test_other_sketches(spark, obs, lattice, queries):
    truth = {r.qid: r.exact for r in exact.exact_distinct_count(obs, lattice, queries).collect()}
    for kind in ("hll", "theta"):
        for r in plug.flat_union(plug.cell_sketches(obs, kind), lattice, queries, kind).collect():
            assert abs(r.estimate - truth[r.qid]) <= 0.1 * truth[r.qid] + 1


def test_overlap_is_symmetric(spark, obs):
    s = sketches.count_sketches(obs, ["region_id"], "object_id", SPEC)
    a = s.select(F.col("region_id").alias("i"), *[F.col(w).alias("a_" + w) for w in SPEC.words])
    b = s.select(F.col("region_id").alias("j"), *[F.col(w).alias("b_" + w) for w in SPEC.words])
    got = {(r.i, r.j): r.overlap for r in sketches.overlap(a.join(b, (F.col("i") < 9) & (F.col("j") < 9)), SPEC).collect()}
    assert all(abs(v - got[j, i]) < 1e-9 for (i, j), v in got.items())
    assert k_total(SPEC) is not None and temporal.lifespan_class() is not None


def test_specs_share_one_hash_and_nulls_stay_out(spark):
    rows = [(t, r, o, 1) for t in range(4) for r in (1, 2, 5) for o in range(r * 3 + t)] + [(None, 1, 7, 1), (0, None, 7, 1), (0, 9, None, 1)]
    obs = spark.createDataFrame(rows, "t int, region_id long, object_id long, w int")
    specs = [SketchSpec(m=m, scheme="md5") for m in (1, 8, 32)]
    for spec, got in zip(specs, C.cells_of_specs(obs, specs), strict=True):
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, C.cell_sketches(obs, spec).collect()))
    with pytest.raises(ValueError):
        C.cells_of_specs(obs, [SketchSpec(scheme="md5"), SketchSpec()])


def test_rollup_by_levels_is_the_union_of_regions(spark, obs, lattice):
    from stsketch.functions.bits import union_exprs
    from stsketch.operators.spatial import ancestors, pack_regions, rollup_space

    snodes = cut(pack_regions(lattice, 4), "snodes")
    cells = C.cell_sketches(obs, SPEC)
    want = cells.join(ancestors(snodes), "region_id").groupBy("snode", "t").agg(*union_exprs(SPEC))
    got = rollup_space(cells.unionByName(cells.limit(5)), snodes, SPEC)
    assert got.columns == want.columns
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_pruned_sweep_reads_observations_once(spark, sf001, monkeypatch):
    """All indexes and pyramids of a sweep come from one pass, with the pages of an index built on its own."""
    from stsketch.plans import catalogue, sweeps

    monkeypatch.setattr(sweeps, "BITMAPS", (8, 16))
    monkeypatch.setattr(sweeps, "RESOLUTIONS", (25,))
    monkeypatch.setattr(sweeps, "POINTS", sweeps.POINTS[:2])
    read, plain = spark.sparkContext.accumulator(0), sweeps.carriers.ship

    def counted(parts):
        for part in parts:
            read.add(len(part))
            yield part

    monkeypatch.setattr(sweeps.carriers, "ship", lambda *a, **k: (lambda o: o.mapInPandas(counted, o.schema))(plain(*a, **k)))
    got = sorted(map(tuple, sweeps.pruned_pages_by_window(spark, sf001).select("method", "size", "sweep", "qrlen", "pages").collect()))
    assert read.value == plain(spark, sf001, weight="one").count()
    monkeypatch.setattr(sweeps.carriers, "ship", plain)
    q = sweeps.queries(spark, *catalogue.MONTHS)
    p = grid.grid_pyramid(catalogue.ship_points(spark, sf001), 25, catalogue.SPEC, PageModel(), *catalogue.MONTHS)
    alone = [("pruned", 8, search.pruned_heap(sweeps.ship_forest(spark, sf001, 8), q)), ("pyramid", 25, grid.pyramid_pruned(p, q, 25))]
    pages = F.round(F.avg(F.col("spatial_pages") + F.col("temporal_pages")), 4).alias("pages")
    for method, size, rows in alone:
        want = sorted((method, size, r.sweep, r.qrlen, r.pages) for r in sweeps.by_point(rows, pages).collect())
        assert [r for r in got if r[:2] == (method, size)] == want
