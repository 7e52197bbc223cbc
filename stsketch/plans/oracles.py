"""DuckDB SQL for the catalogue's queries, built from common pieces."""

from __future__ import annotations

BITS, M = 24, 16


def h(text: str) -> str:
    return f"('0x' || substr(md5({text}), 1, 15))::BIGINT"


def u(*parts: str) -> str:
    return f"({h(' || chr(58) || '.join(parts))} / 1152921504606846976.0::DOUBLE)"


CLICK = "SELECT date_diff('day', DATE '2024-01-01', ts::DATE)::INT AS t, {place} AS region_id, user_id AS object_id, (user_id % 50 + 1)::INT AS w FROM events"
_K = "json_extract_string(props, '$.k')::BIGINT"
_TYPE = "(ascii(event_type) - 97)::BIGINT"
OBS = {
    "click": CLICK.format(place=_K),
    "type": CLICK.format(place=_TYPE),
    "quadrant": CLICK.format(place=f"({_TYPE} * 4 + CASE WHEN {_K} % 10 >= 5 THEN 1 ELSE 0 END + CASE WHEN {_K} >= 50 THEN 2 ELSE 0 END)"),
    "ship": "SELECT ((year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1)::INT AS t, l_suppkey AS region_id, l_partkey AS object_id, p_size::INT AS w FROM lineitem JOIN part ON p_partkey = l_partkey",
    "ship_all": "SELECT ((year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1)::INT AS t, l_suppkey AS region_id, l_partkey AS object_id, 1 AS w FROM lineitem",
    "tour": """SELECT ((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1)::INT AS t, m.l_suppkey AS region_id, o_custkey AS object_id, ((floor(c_acctbal)::BIGINT % 100 + 100) % 100 + 1)::INT AS w
        FROM orders JOIN (SELECT l_orderkey, min({'l_linenumber': l_linenumber, 'l_suppkey': l_suppkey}) AS m FROM lineitem GROUP BY 1) ON l_orderkey = o_orderkey JOIN customer ON c_custkey = o_custkey""",
}
LATTICE = "SELECT k AS region_id, (k % 10) / 10.0::DOUBLE AS x_lo, (k % 10 + 1) / 10.0::DOUBLE AS x_hi, (k // 10) / 10.0::DOUBLE AS y_lo, (k // 10 + 1) / 10.0::DOUBLE AS y_hi FROM range(100) AS r(k)"
_X, _Y = "(s_suppkey * 433 % 1009) / 1009.0::DOUBLE", "(s_suppkey * 761 % 1013) / 1013.0::DOUBLE"
SUPPLIERS = f"SELECT s_suppkey AS region_id, {_X} - 0.05::DOUBLE AS x_lo, {_X} + 0.05::DOUBLE AS x_hi, {_Y} - 0.05::DOUBLE AS y_lo, {_Y} + 0.05::DOUBLE AS y_hi FROM supplier"
EDGES = "(1000, 2.0, 3.0, 2.0, 3.0, {a}, {b}), (1001, 0.0, 1.0, 0.0, 1.0, {a}, {b}), (1002, 0.2, 0.6, 0.2, 0.6, {a}, {a}), (1003, 0.0, 0.5, 0.0, 0.5, {a}, {b}), (1004, 0.0, 1.0, 0.0, 1.0, {b} + 1, {b} + 9)"


def queries(t_min: int, t_max: int, qrlen: float = 0.15, qtlen: int = 10, edges: bool = False) -> str:
    steps = max(1, t_max - t_min + 1 - qtlen + 1)
    lo = lambda k: u("'q'", "'1'", "qid::VARCHAR", f"'{k}'") + f" * {1.0 - qrlen!r}::DOUBLE"
    q = f"""SELECT qid::INT AS qid, x_lo, x_lo + {qrlen!r}::DOUBLE AS x_hi, y_lo, y_lo + {qrlen!r}::DOUBLE AS y_hi, t_lo, (t_lo + {qtlen - 1})::INT AS t_hi FROM
        (SELECT qid, {lo(1)} AS x_lo, {lo(2)} AS y_lo, (floor({u("'q'", "'1'", "qid::VARCHAR", "'3'")} * {steps}) + {t_min})::INT AS t_lo FROM range(100) AS r(qid))"""
    if edges:
        q += f" UNION ALL SELECT a::INT, b::DOUBLE, c::DOUBLE, d::DOUBLE, e::DOUBLE, f::INT, g::INT FROM (VALUES {EDGES.format(a=t_min, b=t_max)}) AS v(a, b, c, d, e, f, g)"
    return q


CLICK_Q, SHIP_Q = queries(0, 29, edges=True), queries(0, 82)


def rank(g: str, bits: int = BITS) -> str:
    return f"least(bit_count((({g}) & -({g})) - 1)::INT, {bits - 1})"


def bits_of(obs: str, keys: str, m: int = M, text: str = "object_id::VARCHAR") -> str:
    """``keys, sketch_no, bits``."""
    return f"""SELECT {keys}, sketch_no, bit_or(1::BIGINT << r) AS bits FROM
        (SELECT {keys}, (hh % {m})::INT AS sketch_no, {rank(f"hh // {m}")} AS r FROM (SELECT {keys}, {h(text)} AS hh FROM ({obs}) WHERE object_id IS NOT NULL)) GROUP BY {keys}, sketch_no"""


def words(keys: str, m: int = M) -> str:
    """Packed words from rows ``keys, sketch_no, bits`` of a table b."""
    cols = ", ".join(f"coalesce(bit_or(CASE WHEN sketch_no // 2 = {i} THEN bits << ({BITS} * (sketch_no % 2)) ELSE 0 END), 0)::BIGINT AS w{i}" for i in range(-(-m // 2)))
    return f"SELECT {keys}, {cols} FROM b GROUP BY {keys}"


K = "bit_count((~bits & (bits + 1)) - 1)::INT"


def raw(k: str, m: int = M) -> str:
    return f"{1.29 * m!r}::DOUBLE * pow(2.0::DOUBLE, {k} / {float(m)}::DOUBLE)"


def corrected(k: str, m: int = M) -> str:
    return f"{1.2928 * m!r}::DOUBLE * (pow(2.0::DOUBLE, {k} / {float(m)}::DOUBLE) - pow(2.0::DOUBLE, -1.75::DOUBLE * ({k} / {float(m)}::DOUBLE)))"


def estimated(keys: str, m: int = M, formula=raw) -> str:
    """``keys, k_total, estimate`` from rows of b."""
    return f"SELECT {keys}, sum({K})::INT AS k_total, round({formula(f'sum({K})', m)}, 4) AS estimate FROM b GROUP BY {keys}"


MEETS = "r.x_lo <= q.x_hi AND r.x_hi >= q.x_lo AND r.y_lo <= q.y_hi AND r.y_hi >= q.y_lo"
INSIDE = "r.x_lo >= q.x_lo AND r.x_hi <= q.x_hi AND r.y_lo >= q.y_lo AND r.y_hi <= q.y_hi"


def hits(regions: str, q: str, test: str = MEETS) -> str:
    return f"q AS ({q}), r AS ({regions}), hit AS (SELECT q.qid, r.region_id, q.t_lo, q.t_hi FROM r JOIN q ON {test})"


def flat(obs: str, regions: str, q: str, m: int = M, bits: str | None = None) -> str:
    """``qid, k_total, estimate`` of the union of all cells a query meets."""
    return f"""WITH {hits(regions, q)}, c AS ({bits or bits_of(obs, 'region_id, t', m)}),
        b AS (SELECT qid, sketch_no, bit_or(bits) AS bits FROM c JOIN hit USING (region_id) WHERE t BETWEEN t_lo AND t_hi GROUP BY qid, sketch_no),
        e AS ({estimated('qid', m)})
        SELECT q.qid, coalesce(k_total, 0)::INT AS k_total, coalesce(estimate, 0.0) AS estimate FROM q LEFT JOIN e USING (qid)"""


def counted(obs: str, regions: str, q: str) -> str:
    return f"""WITH {hits(regions, q)}, o AS ({obs}),
        g AS (SELECT DISTINCT qid, object_id, w FROM o JOIN hit USING (region_id) WHERE t BETWEEN t_lo AND t_hi),
        s AS (SELECT qid, count(DISTINCT object_id) AS exact, sum(w)::BIGINT AS exact_sum FROM g GROUP BY qid)
        SELECT q.qid, coalesce(exact, 0)::BIGINT AS exact, coalesce(exact_sum, 0)::BIGINT AS exact_sum FROM q LEFT JOIN s USING (qid)"""


def distinct(obs: str, regions: str, q: str, test: str = MEETS) -> str:
    return f"""WITH {hits(regions, q, test)}, o AS ({obs}),
        s AS (SELECT qid, count(DISTINCT object_id) AS exact FROM o JOIN hit USING (region_id) WHERE t BETWEEN t_lo AND t_hi GROUP BY qid)
        SELECT q.qid, coalesce(exact, 0)::BIGINT AS exact FROM q LEFT JOIN s USING (qid)"""


_AVERAGE = f"""{hits(LATTICE, CLICK_Q)}, o AS ({OBS['click']}),
    p AS (SELECT qid, t_lo, t_hi, t, count(DISTINCT object_id) AS n FROM o JOIN hit USING (region_id) WHERE t BETWEEN t_lo AND t_hi GROUP BY ALL),
    s AS (SELECT qid, round(sum(n)::DOUBLE / any_value(t_hi - t_lo + 1), 4) AS average FROM p GROUP BY qid),
    a AS (SELECT q.qid, coalesce(average, 0.0) AS average FROM q LEFT JOIN s USING (qid))"""

_DENSE = f"""WITH b AS ({bits_of(OBS['click'], 'region_id, t')}), c AS ({words('region_id, t')}),
    g AS (SELECT region_id, s::INT AS t FROM (SELECT DISTINCT region_id FROM c), range(30) AS r(s)),
    f AS (SELECT region_id, t, {', '.join(f'coalesce(w{i}, 0) AS w{i}' for i in range(8))} FROM g LEFT JOIN c USING (region_id, t)),
    n AS (SELECT *, lag(t) OVER w IS NULL OR {' OR '.join(f'w{i} <> lag(w{i}) OVER w' for i in range(8))} AS fresh FROM f WINDOW w AS (PARTITION BY region_id ORDER BY t)),
    runs AS (SELECT region_id, t AS t_from, (coalesce(lead(t) OVER (PARTITION BY region_id ORDER BY t), 30) - 1)::INT AS t_to, {', '.join(f'w{i}' for i in range(8))} FROM n WHERE fresh)"""


def k_words() -> str:
    low = 2**BITS - 1
    x = lambda j: f"((w{j // 2} >> {BITS * (j % 2)}) & {low})"
    return "(" + " + ".join(f"bit_count((~{x(j)} & ({x(j)} + 1)) - 1)::INT" for j in range(M)) + ")::INT"


ONES = "(" + " + ".join(f"bit_count(w{i})::INT" for i in range(8)) + ")::INT"
ORS = ", ".join(f"bit_or(w{i}) AS w{i}" for i in range(8))
W = ", ".join(f"w{i}" for i in range(8))

def elements(text: str, keys: str = "region_id", route: str = "hh") -> str:
    """Sketch rows of the elements of distinct (region, part, size)."""
    return f"""SELECT {keys}, sketch_no, bit_or(1::BIGINT << r) AS bits FROM (SELECT {keys}, ({route} % {M})::INT AS sketch_no, {rank(f"hh // {M}")} AS r FROM
        (SELECT {keys}, {h(text)} AS hh, {h("CASE WHEN w = 1 THEN object_id::VARCHAR ELSE object_id || ':' || w END")} AS rr FROM (SELECT DISTINCT {keys}, object_id, w FROM ({OBS['ship']})), unnest(range(1, w + 1)) AS g(i))) GROUP BY {keys}, sketch_no"""


RECORD = "CASE WHEN w = 1 THEN object_id::VARCHAR ELSE object_id || ':' || w || ':' || i END"
MAX = "CASE WHEN i = 1 THEN object_id::VARCHAR ELSE object_id || ':' || i END"
_SUM_CELLS = f"""SELECT region_id, t, sketch_no, bit_or(bits) AS bits FROM ({OBS['ship']}) JOIN
    ({elements(RECORD, 'object_id, w').replace('DISTINCT object_id, w, object_id, w', 'DISTINCT object_id, w')}) USING (object_id, w) GROUP BY ALL"""

POINTS = f"SELECT t, object_id, {_X.replace('s_suppkey', 'region_id')} AS x, {_Y.replace('s_suppkey', 'region_id')} AS y FROM ({OBS['ship_all']})"
_CELL = lambda v, res=25: f"least(greatest(floor({v} * {res}), 0), {res - 1})::INT"
_SNAP = f"SELECT t, object_id, {_CELL('x')} AS ix, {_CELL('y')} AS iy FROM ({POINTS})"
_GRID_Q = f"SELECT *, {_CELL('x_lo')} AS gx0, {_CELL('x_hi')} AS gx1, {_CELL('y_lo')} AS gy0, {_CELL('y_hi')} AS gy1 FROM ({SHIP_Q})"
_GRID_FLAT = f"""WITH q AS ({_GRID_Q}), c AS ({bits_of(_SNAP, 'ix, iy, t')}),
    b AS (SELECT qid, sketch_no, bit_or(bits) AS bits FROM c JOIN q ON ix BETWEEN gx0 AND gx1 AND iy BETWEEN gy0 AND gy1 AND t BETWEEN t_lo AND t_hi GROUP BY qid, sketch_no),
    e AS ({estimated('qid')}) SELECT q.qid, coalesce(k_total, 0)::INT AS k_total, coalesce(estimate, 0.0) AS estimate FROM q LEFT JOIN e USING (qid)"""

H = 3
_RULE_BITS = f"c AS ({bits_of(OBS['quadrant'], 'region_id, t')})"
_HORIZON = f"hz AS (SELECT region_id, s::INT AS t, sketch_no, bit_or(bits) AS bits FROM c, range(0, {30 - H}) AS r(s) WHERE c.t BETWEEN s + 1 AND s + {H} GROUP BY ALL)"


def est(table: str, keys: str) -> str:
    return f"SELECT {keys}, {raw(f'sum({K})')} AS n FROM {table} GROUP BY {keys}"


def ratios(near: str = "i.region_id <> j.region_id", bits: str = _RULE_BITS, extra: str = "") -> str:
    return f"""WITH {bits}, {_HORIZON}{extra},
    pr AS (SELECT DISTINCT i.region_id AS r_i, j.region_id AS r_j, i.t FROM (SELECT DISTINCT region_id, t FROM c WHERE t < {30 - H}) i JOIN (SELECT DISTINCT region_id, t FROM hz) j ON i.t = j.t AND {near}),
    un AS (SELECT r_i, r_j, t, sketch_no, bit_or(bits) AS bits FROM
      (SELECT pr.*, sketch_no, bits FROM pr JOIN c ON c.region_id = r_i AND c.t = pr.t UNION ALL SELECT pr.*, sketch_no, bits FROM pr JOIN hz ON hz.region_id = r_j AND hz.t = pr.t) GROUP BY ALL),
    e1 AS ({est('c', 'region_id, t')}), e2 AS ({est('hz', 'region_id, t')}), e3 AS ({est('un', 'r_i, r_j, t')}),
    ra AS (SELECT pr.*, e1.n AS n1, e2.n AS n2, e3.n AS n3 FROM pr JOIN e1 ON e1.region_id = r_i AND e1.t = pr.t JOIN e2 ON e2.region_id = r_j AND e2.t = pr.t JOIN e3 ON e3.r_i = pr.r_i AND e3.r_j = pr.r_j AND e3.t = pr.t)"""


_RULES = f"""SELECT r_i, r_j, {H} AS horizon, 0.5::DOUBLE AS p, seen AS samples, wit AS witnesses, round(wit / seen::DOUBLE, 6) AS confidence FROM
    (SELECT r_i, r_j, count(*) AS wit FROM ra WHERE (n1 + n2 - n3) / n1 > 0.5 GROUP BY ALL) JOIN (SELECT region_id AS r_i, count(DISTINCT t) AS seen FROM c WHERE t < {30 - H} GROUP BY 1) USING (r_i) WHERE wit / seen::DOUBLE > 0.3"""
_NEAR = """, lt AS (SELECT k AS region_id, (k % 10 + 0.5::DOUBLE) / 10 AS x, (k // 10 + 0.5::DOUBLE) / 10 AS y FROM range(100) AS r(k)),
    nb AS (SELECT a.region_id AS a, b.region_id AS b FROM lt a, lt b WHERE pow(a.x - b.x, 2) + pow(a.y - b.y, 2) <= 0.15 * 0.15)"""

_NEAR_TEST = "i.region_id <> j.region_id AND EXISTS (SELECT 1 FROM nb WHERE a = i.region_id AND b = j.region_id)"
_LATTICE_BITS = f"c AS ({bits_of(OBS['click'], 'region_id, t')})"

_SITES = f"SELECT s_suppkey AS site, row_number() OVER (ORDER BY s_suppkey) - 1 AS ord, {u("'x'", "s_suppkey::VARCHAR")} AS x, {u("'y'", "s_suppkey::VARCHAR")} AS y FROM (SELECT DISTINCT s_suppkey::BIGINT AS s_suppkey FROM supplier)"
_TRACE = f"""s AS ({_SITES}), n AS (SELECT count(*) AS n FROM s),
    l0 AS (SELECT c_custkey::BIGINT AS plane, leg, {h("'base:' || c_custkey || ':0'")} % n AS first, {h("'leg:' || c_custkey || ':' || leg")} % greatest(1, n - 1) + 1 AS step, n FROM customer, range(40) AS r(leg), n),
    l1 AS (SELECT plane, leg, first, ((first + sum(step) OVER (PARTITION BY plane ORDER BY leg)) % n)::BIGINT AS dest FROM l0),
    l2 AS (SELECT *, coalesce(lag(dest) OVER (PARTITION BY plane ORDER BY leg), first) AS orig FROM l1),
    l3 AS (SELECT plane, leg, a.x AS x0, a.y AS y0, b.x AS x1, b.y AS y1,
      greatest(round(sqrt((b.x - a.x) * (b.x - a.x) + (b.y - a.y) * (b.y - a.y)) / (0.02::DOUBLE + 0.02::DOUBLE * {u("'speed'", "plane::VARCHAR", "leg::VARCHAR")}) * 1000000), 1)::BIGINT AS len FROM l2 JOIN s a ON a.ord = orig JOIN s b ON b.ord = dest),
    l4 AS (SELECT *, coalesce(sum(len) OVER (PARTITION BY plane ORDER BY leg ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS st FROM l3),
    l5 AS (SELECT *, ceil(st / 1e6::DOUBLE)::INT AS a, least(ceil((st + len) / 1e6::DOUBLE)::INT - 1, 100) AS z FROM l4 WHERE st <= 100000000),
    tr AS (SELECT t::INT AS t, plane AS object_id, x0 + (x1 - x0) * ((t * 1000000 - st) / len::DOUBLE) AS x, y0 + (y1 - y0) * ((t * 1000000 - st) / len::DOUBLE) AS y FROM l5, unnest(range(a, z + 1)) AS g(t)),
    cw AS (SELECT c_custkey::BIGINT AS object_id, ((floor(c_acctbal)::BIGINT % 100 + 100) % 100 + 1)::INT AS w FROM customer)"""

_FLAT_CLICK, _FLAT_SHIP = flat(OBS["click"], LATTICE, CLICK_Q), flat(OBS["ship_all"], SUPPLIERS, SHIP_Q)
_TREE = f"{_DENSE}, lf AS (SELECT *, row_number() OVER (PARTITION BY region_id ORDER BY t_from) - 1 AS e, count(*) OVER (PARTITION BY region_id) AS n FROM runs)"
_NUMBERS = f"""WITH {hits(LATTICE, CLICK_Q)}, o AS (SELECT DISTINCT * FROM ({OBS['click']})),
    s AS (SELECT qid, count(*) AS n, sum(w)::BIGINT AS total FROM o JOIN hit USING (region_id) WHERE t BETWEEN t_lo AND t_hi GROUP BY qid)
    SELECT q.qid, coalesce(n, 0)::BIGINT AS n, coalesce(total, 0)::BIGINT AS total FROM q LEFT JOIN s USING (qid)"""
_NATIONS = f"SELECT n_regionkey, s_nationkey, object_id FROM ({OBS['ship_all']}) JOIN supplier ON s_suppkey = region_id JOIN nation ON n_nationkey = s_nationkey"

ORACLES: dict[str, str] = {
    "entry_query": f"SELECT a.qid, k_total, estimate, exact FROM ({_FLAT_CLICK}) a JOIN ({distinct(OBS['click'], LATTICE, CLICK_Q)}) b USING (qid)",
    "cell_sketch_click": f"WITH b AS ({bits_of(OBS['click'], 'region_id, t')}) {words('region_id, t')}",
    "cell_sketch_ship": f"WITH b AS ({bits_of(OBS['ship_all'], 'region_id, t')}) {words('region_id, t')}",
    "cell_sketch_tour": f"WITH b AS ({bits_of(OBS['tour'], 'region_id, t')}) {words('region_id, t')}",
    "cell_sketch_long": bits_of(OBS["click"], "region_id, t"),
    "single_bitmap_estimate": f"WITH b AS ({bits_of(OBS['type'], 'region_id', 1)}) {estimated('region_id', 1)}",
    "corrected_estimate": f"WITH b AS ({bits_of(OBS['type'], 'region_id')}) {estimated('region_id', M, corrected)}",
    "cell_counts": f"WITH b AS ({bits_of(OBS['click'], 'region_id, t')}) {estimated('region_id, t')}",
    "busiest_cells": f"WITH b AS ({bits_of(OBS['click'], 'region_id, t')}), e AS ({estimated('region_id, t')}) SELECT * FROM e ORDER BY k_total DESC, region_id, t LIMIT 10",
    "step_unions": f"WITH b AS ({bits_of(OBS['click'], 't')}) {estimated('t')}",
    "union_of_cells": f"WITH b AS (SELECT 1 AS one, sketch_no, bit_or(bits) AS bits FROM ({bits_of(OBS['ship_all'], 'region_id, t')}) WHERE region_id BETWEEN 1 AND 5 AND t BETWEEN 12 AND 21 GROUP BY ALL) SELECT k_total, estimate FROM ({estimated('one')})",
    "overlap_estimate": f"""WITH b AS ({bits_of(OBS['type'], 'region_id')}), e AS ({est('b', 'region_id')}),
        u AS (SELECT i.region_id AS r_a, j.region_id AS r_b, sketch_no, bit_or(bits) AS bits FROM (SELECT DISTINCT region_id FROM b) i JOIN (SELECT DISTINCT region_id FROM b) j ON i.region_id < j.region_id JOIN b ON b.region_id IN (i.region_id, j.region_id) GROUP BY ALL),
        e3 AS ({est('u', 'r_a, r_b')})
        SELECT r_a, r_b, round(a.n, 4) AS n1, round(c.n, 4) AS n2, round(e3.n, 4) AS n3, round(a.n + c.n - e3.n, 4) AS overlap FROM e3 JOIN e a ON a.region_id = r_a JOIN e c ON c.region_id = r_b""",
    "lifespan_runs": f"{_DENSE} SELECT * FROM runs",
    "as_of_sketch": f"{_DENSE} SELECT region_id, t, {W} FROM f WHERE t % 7 = 0",
    "time_tree": f"""{_TREE}, up AS (SELECT region_id, e // 18 AS e, min(t_from) AS t_from, max(t_to) AS t_to, {ORS} FROM lf WHERE n > 18 GROUP BY 1, 2)
        SELECT region_id AS snode, 0 AS tlevel, e::BIGINT AS entry, t_from, t_to, {k_words()} AS k_total, {ONES} AS ones FROM lf UNION ALL
        SELECT region_id, 1, e::BIGINT, t_from, t_to, {k_words()}, {ONES} FROM up""",
    "time_pyramid": f"""WITH b AS ({bits_of(OBS['click'], 'region_id, t')}), c AS ({words('region_id, t')}), up AS (SELECT region_id, t // 18 AS e, {ORS} FROM c GROUP BY 1, 2)
        SELECT region_id AS snode, 0 AS tlevel, t::BIGINT AS entry, t AS t_from, t AS t_to, {k_words()} AS k_total, {ONES} AS ones FROM c UNION ALL
        SELECT region_id, 1, e::BIGINT, (e * 18)::INT, least(e * 18 + 17, 29)::INT, {k_words()}, {ONES} FROM up""",
    "cover_regions": f"WITH {hits(SUPPLIERS, SHIP_Q)} SELECT qid, region_id FROM hit",
    "pruned_count_ship": _FLAT_SHIP,
    "sum_record_unrolled": f"WITH b AS ({elements(RECORD)}) {estimated('region_id')}",
    "sum_max_unrolled": f"WITH b AS ({elements(MAX)}) {estimated('region_id')}",
    "sum_record_routed": f"WITH b AS ({elements(RECORD, route='rr')}) {estimated('region_id')}",
    "skip_bits_of_weights": "SELECT w, CASE WHEN w < 3 THEN 0 ELSE greatest(floor(log2(w) - 2 * log2(log2(w))), 0) END::INT AS x FROM range(1, 2001) AS r(w)",
    "pruned_sum": flat("", SUPPLIERS, SHIP_Q, bits=_SUM_CELLS),
    "exact_distinct_click": counted(OBS["click"], LATTICE, CLICK_Q),
    "exact_distinct_ship": counted(OBS["ship"], SUPPLIERS, SHIP_Q),
    "exact_distinct_tour": counted(OBS["tour"], SUPPLIERS, SHIP_Q),
    "exact_contained": distinct(OBS["click"], LATTICE, queries(0, 29, 0.35, edges=True), INSIDE),
    "exact_object_ids": f"WITH {hits(LATTICE, CLICK_Q)}, o AS ({OBS['click']}) SELECT DISTINCT qid, object_id FROM o JOIN hit USING (region_id) WHERE t BETWEEN t_lo AND t_hi",
    "nondistinct_flat": _NUMBERS,
    "nondistinct_forest": _NUMBERS,
    "average_per_step": f"WITH {_AVERAGE} SELECT * FROM a",
    "turnover": f"WITH {_AVERAGE}, d AS ({distinct(OBS['click'], LATTICE, CLICK_Q)}) SELECT qid, round(exact - average, 4) AS turnover FROM a JOIN d USING (qid)",
    "garage_highway": "SELECT * FROM (VALUES (0, 50::BIGINT, 50.0::DOUBLE, 0.0::DOUBLE), (1, 1000::BIGINT, 50.0::DOUBLE, 950.0::DOUBLE)) AS v(qid, exact, average, turnover)",
    "cube_distinct": f"SELECT coalesce(n_regionkey, -1) AS n_regionkey, coalesce(s_nationkey, -1) AS s_nationkey, level, objects FROM (SELECT n_regionkey, s_nationkey, grouping(n_regionkey, s_nationkey)::BIGINT AS level, count(DISTINCT object_id) AS objects FROM ({_NATIONS}) GROUP BY CUBE (n_regionkey, s_nationkey))",
    "rollup_distinct": f"SELECT coalesce(n_regionkey, -1) AS n_regionkey, coalesce(s_nationkey, -1) AS s_nationkey, level, objects FROM (SELECT n_regionkey, s_nationkey, grouping(n_regionkey, s_nationkey)::BIGINT AS level, count(DISTINCT object_id) AS objects FROM ({_NATIONS}) GROUP BY ROLLUP (n_regionkey, s_nationkey))",
    "grid_snap": f"SELECT ix, iy, count(*) AS n FROM ({_SNAP}) GROUP BY ix, iy",
    "grid_cells": f"WITH b AS ({bits_of(_SNAP, 'ix, iy, t')}) {words('ix, iy, t')}",
    "grid_cover_cells": f"SELECT qid, fx::INT AS fx, fy::INT AS fy FROM ({_GRID_Q}), range(25) AS a(fx), range(25) AS b(fy) WHERE fx BETWEEN gx0 AND gx1 AND fy BETWEEN gy0 AND gy1",
    "grid_pyramid_count": _GRID_FLAT,
    "grid_pyramid_pruned": _GRID_FLAT,
    "grid_truth_points": f"WITH q AS ({SHIP_Q}), p AS ({POINTS}), s AS (SELECT qid, count(DISTINCT object_id) AS n FROM p JOIN q ON x BETWEEN x_lo AND x_hi AND y BETWEEN y_lo AND y_hi AND t BETWEEN t_lo AND t_hi GROUP BY qid) SELECT qid, coalesce(n, 0)::BIGINT AS exact FROM q LEFT JOIN s USING (qid)",
    "grid_truth_cells": f"WITH q AS ({_GRID_Q}), p AS ({_SNAP}), s AS (SELECT qid, count(DISTINCT object_id) AS n FROM p JOIN q ON ix BETWEEN gx0 AND gx1 AND iy BETWEEN gy0 AND gy1 AND t BETWEEN t_lo AND t_hi GROUP BY qid) SELECT qid, coalesce(n, 0)::BIGINT AS exact FROM q LEFT JOIN s USING (qid)",
    "horizon_union": f"WITH {_RULE_BITS}, {_HORIZON} SELECT region_id, t, sum({K})::INT AS k_total, sum(bit_count(bits))::INT AS ones FROM hz GROUP BY region_id, t",
    "horizon_window": f"""WITH {_RULE_BITS}, k AS (SELECT DISTINCT region_id, t FROM c), a AS (SELECT k.region_id, k.t, sketch_no, bit_or(bits) AS bits FROM k LEFT JOIN c ON c.region_id = k.region_id AND c.t BETWEEN k.t + 1 AND k.t + {H} GROUP BY ALL)
        SELECT region_id, t, coalesce(sum({K}), 0)::INT AS k_total, coalesce(sum(bit_count(bits)), 0)::INT AS ones FROM a GROUP BY region_id, t""",
    "pair_ratios": f"{ratios()} SELECT r_i, r_j, t, round(n1, 4) AS n1, round(n2, 4) AS n2, round(n3, 4) AS n3, round(n1 + n2 - n3, 4) AS overlap FROM ra",
    "mine_rules": f"{ratios()} {_RULES}",
    "mine_rules_pruned": f"{ratios()} {_RULES}",
    "mine_rules_near": f"{ratios(_NEAR_TEST, _LATTICE_BITS, _NEAR)} {_RULES}",
    "mine_rules_exact": f"""WITH o AS (SELECT DISTINCT region_id, t, object_id FROM ({OBS['quadrant']})), a AS (SELECT * FROM o WHERE t < {30 - H}), n AS (SELECT region_id AS r_i, t, count(*) AS n1 FROM a GROUP BY ALL),
        m AS (SELECT a.region_id AS r_i, b.region_id AS r_j, a.t, count(DISTINCT a.object_id) AS mv FROM a JOIN o b ON a.object_id = b.object_id AND b.t > a.t AND b.t <= a.t + {H} AND a.region_id <> b.region_id GROUP BY ALL),
        w AS (SELECT r_i, r_j, count(*) AS wit FROM m JOIN n USING (r_i, t) WHERE mv / n1::DOUBLE > 0.5 GROUP BY ALL), s AS (SELECT r_i, count(DISTINCT t) AS seen FROM n GROUP BY r_i)
        SELECT r_i, r_j, {H} AS horizon, 0.5::DOUBLE AS p, seen AS samples, wit AS witnesses, round(wit / seen::DOUBLE, 6) AS confidence FROM w JOIN s USING (r_i) WHERE wit / seen::DOUBLE > 0.3""",
    "workload_error": f"""WITH a AS ({flat(OBS['click'], LATTICE, queries(0, 29))}), b AS ({distinct(OBS['click'], LATTICE, queries(0, 29))}), e AS (SELECT CASE WHEN exact > 0 THEN abs(exact - estimate) / exact END AS r FROM a JOIN b USING (qid))
        SELECT count(*) AS queries, count(*) FILTER (r IS NULL) AS empty, round(avg(r), 6) AS mean_error, round(coalesce(stddev_pop(r), 0), 6) AS stddev_error FROM e""",
    "relational_pages": f"""WITH o AS ({OBS['ship_all']}), q AS ({SHIP_Q}), z AS (SELECT count(*) AS n FROM o), hgt AS (SELECT 1 + ceil(log(greatest(1, ceil(n / 128.0))) / log(128.0) - 1e-9)::INT AS h FROM z),
        s AS (SELECT qid, count(*) AS n FROM q JOIN o ON t BETWEEN t_lo AND t_hi GROUP BY qid) SELECT q.qid, (h - 1 + greatest(ceil(coalesce(s.n, 0) / 64.0), 1))::BIGINT AS pages FROM q LEFT JOIN s USING (qid), hgt""",
    "flight_positions": f"WITH {_TRACE} SELECT t, object_id, round(x, 9) AS x, round(y, 9) AS y, w FROM tr JOIN cw USING (object_id)",
    "nearest_base": f"""WITH {_TRACE}, nn AS (SELECT t, object_id, min({{'d': (s.x - tr.x) * (s.x - tr.x) + (s.y - tr.y) * (s.y - tr.y), 'site': site}}) AS m FROM tr, s GROUP BY t, object_id)
        SELECT t, m.site AS region_id, object_id, w FROM nn JOIN cw USING (object_id)""",
    "empty_regions": f"SELECT k AS region_id FROM range(100) AS r(k) WHERE k NOT IN (SELECT region_id FROM ({OBS['click']}) WHERE t < 10)",
}
ORACLES |= {k: _FLAT_CLICK for k in ("flat_union_count", "flat_union_sql", "scan_count", "scan_count_aligned", "pruned_count_aligned", "pruned_count_rounds", "pruned_count_subset", "pruned_count_batched", "pruned_count_gain", "pruned_count_ones", "pruned_count_fifo")}
ORACLES |= {"stream_cells": ORACLES["cell_sketch_click"], "box_tree_count": ORACLES["grid_truth_points"]}
ORACLES |= {f"pcsa_estimate_m{m}": f"WITH b AS ({bits_of(OBS['type'], 'region_id', m)}) {estimated('region_id', m)}" for m in (8, 16, 32)}
