"""The driver's contract, and a part of the catalogue against DuckDB."""

import math

import duckdb
import pytest

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
KEYS = ["entry_query", "cell_sketch_click", "lifespan_runs", "time_tree", "cover_regions", "scan_count", "pruned_count_rounds", "pruned_count_ones", "pruned_sum", "sum_record_unrolled", "exact_distinct_tour", "nondistinct_forest", "grid_pyramid_count", "box_tree_count", "mine_rules", "stream_cells", "nearest_base", "flat_union_sql", "region_pack", "space_rollup", "forest_entries", "scan_pages", "live_nodes", "tree_heights", "box_tree_pages", "follow_count", "sum_skip_ahead", "bitmap_comparison", "member_log_sizes", "shared_bit_recall", "mine_rules_raw", "containing_regions", "count_error_by_window"]


def test_contract(spark):
    assert entry.entry(spark).count() > 0
    q, o = entry.queries(), entry.oracle_sql()
    assert set(o) <= set(q) and len(q) >= 70


@pytest.mark.parametrize("key", KEYS)
def test_against_duckdb(spark, sf001, key):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf001}/{t}.parquet'")
    got = entry.queries()[key](spark, sf001)
    want = c.execute(entry.oracle_sql()[key])
    names = [d[0] for d in want.description]
    assert sorted(names) == sorted(got.columns)
    plain = lambda v: None if v is None or (isinstance(v, float) and math.isnan(v)) else float(v) if not isinstance(v, str) else v
    a = sorted(tuple(map(plain, r)) for r in got.select(*names).collect())
    assert a == sorted(tuple(map(plain, r)) for r in want.fetchall())
