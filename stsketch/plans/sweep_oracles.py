"""DuckDB SQL for whole indexes, costs and sweeps: trees of regions and of lifespans, and what a search reads of them."""

from __future__ import annotations

from . import oracles as o
from .oracles import BITS, LATTICE, OBS, SUPPLIERS, bits_of, estimated, h, hits, raw

BOX = ("x_lo", "x_hi", "y_lo", "y_hi")
SIDES, LENGTHS, BITMAPS = (0.05, 0.1, 0.15, 0.2, 0.25), (1, 5, 10, 15, 20), (8, 16, 32)
LEVEL = 1 << 40


def names(m: int) -> list[str]:
    return [f"w{i}" for i in range(-(-m // 2))]


def first_zeros(m: int, word=lambda i: f"w{i}") -> str:
    """The sum of the first zeros of packed words."""
    low = 2**BITS - 1
    x = lambda j: f"(({word(j // 2)} >> {BITS * (j % 2)}) & {low})"
    return "(" + " + ".join(f"bit_count((~{x(j)} & ({x(j)} + 1)) - 1)::INT" for j in range(m)) + ")::INT"


def count_ones(m: int) -> str:
    return "(" + " + ".join(f"bit_count({w})::INT" for w in names(m)) + ")::INT"


def packed_tree(regions: str, fanout: int, levels: int) -> str:
    """``nodes``: the packed tree over regions, level by level until one node holds all."""
    box = ", ".join(BOX)
    out = [f"n0 AS (SELECT region_id AS snode, {box} FROM ({regions}))"]
    for k in range(levels):
        out += [
            f"z{k} AS (SELECT count(*) AS n, greatest(1, ceil(count(*) / {fanout}.0))::BIGINT AS pages FROM n{k})",
            f"v{k} AS (SELECT n, (ceil(pages / greatest(1, ceil(sqrt(pages)))) * {fanout})::BIGINT AS size FROM z{k})",
            f"s{k} AS (SELECT n{k}.*, n, size, (row_number() OVER (ORDER BY x_lo + x_hi, snode) - 1) // size AS sl FROM n{k}, v{k})",
            f"""p{k} AS (SELECT snode, {box}, {k} AS slevel, CASE WHEN n > 1 OR {k} = 0 THEN
                ({LEVEL * (k + 1)} + sl * (size // {fanout}) + (row_number() OVER (PARTITION BY sl ORDER BY y_lo + y_hi, snode) - 1) // {fanout})::BIGINT END AS parent FROM s{k})""",
            f"n{k + 1} AS (SELECT parent AS snode, min(x_lo) AS x_lo, max(x_hi) AS x_hi, min(y_lo) AS y_lo, max(y_hi) AS y_hi FROM p{k} WHERE parent IS NOT NULL GROUP BY parent)",
        ]
    out.append("nodes AS (" + " UNION ALL ".join(f"SELECT * FROM p{k}" for k in range(levels)) + ")")
    out.append("a0 AS (SELECT snode AS region_id, snode, parent FROM p0)")
    for k in range(1, levels):
        out.append(f"a{k} AS (SELECT region_id, p{k}.snode, p{k}.parent FROM a{k - 1} JOIN p{k} ON p{k}.snode = a{k - 1}.parent)")
    out.append("above AS (" + " UNION ALL ".join(f"SELECT region_id, snode FROM a{k}" for k in range(levels)) + ")")
    return ", ".join(out)


def node_cells(m: int, bits: str) -> str:
    """``nc``: the words of each node of the spatial tree and step, from the bits of regions."""
    cells = ", ".join(f"coalesce(bit_or(CASE WHEN sketch_no // 2 = {i} THEN bits << ({BITS} * (sketch_no % 2)) ELSE 0 END), 0)::BIGINT AS w{i}" for i in range(-(-m // 2)))
    ors = ", ".join(f"bit_or({w}) AS {w}" for w in names(m))
    return f"rc AS (SELECT region_id, t, {cells} FROM ({bits}) GROUP BY region_id, t), nc AS (SELECT snode, t, {ors} FROM rc JOIN above USING (region_id) GROUP BY snode, t)"


def time_trees(m: int, t_min: int, t_max: int, fanout: int, levels: int = 3) -> str:
    """``en``: all entries of the temporal trees over ``nc``, with their page and the lifespan of the entry above it."""
    w = names(m)
    ws, ors = ", ".join(w), ", ".join(f"bit_or({x}) AS {x}" for x in w)
    out = [
        f"dn AS (SELECT snode, s::INT AS t FROM (SELECT DISTINCT snode FROM nc), range({t_min}, {t_max + 1}) AS r(s))",
        f"fl AS (SELECT snode, t, {', '.join(f'coalesce({x}, 0) AS {x}' for x in w)} FROM dn LEFT JOIN nc USING (snode, t))",
        f"ch AS (SELECT *, lag(t) OVER k IS NULL OR {' OR '.join(f'{x} <> lag({x}) OVER k' for x in w)} AS fresh FROM fl WINDOW k AS (PARTITION BY snode ORDER BY t))",
        f"""rn AS (SELECT snode, t AS t_from, (coalesce(lead(t) OVER (PARTITION BY snode ORDER BY t), {t_max + 1}) - 1)::INT AS t_to,
            row_number() OVER (PARTITION BY snode ORDER BY t) - 1 AS entry, count(*) OVER (PARTITION BY snode) AS n, {ws} FROM ch WHERE fresh)""",
        "e0 AS (SELECT snode, 0 AS tlevel, entry, (" + " + ".join(f"(n > {fanout**k})::INT" for k in range(1, levels + 1)) + f") AS top, t_from, t_to, {ws} FROM rn)",
    ]
    for k in range(1, levels + 1):
        out.append(f"e{k} AS (SELECT snode, {k} AS tlevel, entry // {fanout} AS entry, any_value(top) AS top, min(t_from) AS t_from, max(t_to) AS t_to, {ors} FROM e{k - 1} WHERE top >= {k} GROUP BY snode, entry // {fanout})")
    out.append("ee AS (" + " UNION ALL ".join(f"SELECT * FROM e{k}" for k in range(levels + 1)) + ")")
    out.append(f"en AS (SELECT c.*, c.entry // {fanout} AS page, p.t_from AS p_from, p.t_to AS p_to FROM ee c LEFT JOIN ee p ON p.snode = c.snode AND p.tlevel = c.tlevel + 1 AND p.entry = c.entry // {fanout})")
    return ", ".join(out)


def forest(obs: str, regions: str, t_min: int, t_max: int, m: int = 16, bits: str | None = None, spatial: int = 51) -> str:
    fanout = 1024 // (8 + 3 * m)
    return f"{packed_tree(regions, spatial, 4)}, {node_cells(m, bits or bits_of(obs, 'region_id, t', m))}, {time_trees(m, t_min, t_max, fanout)}"


CLICK_FOREST, SHIP_FOREST = forest(OBS["click"], LATTICE, 0, 29), forest(OBS["ship_all"], SUPPLIERS, 0, 82)


def sweep(t_min: int, t_max: int) -> str:
    """All workloads of the sweeps: ``qid`` is the workload's number times 1000 and the query's."""
    points = [(side, 10) for side in SIDES] + [(0.15, length) for length in LENGTHS]
    return " UNION ALL ".join(f"SELECT ({k * 1000} + qid)::INT AS qid, x_lo, x_hi, y_lo, y_hi, t_lo, t_hi FROM ({o.queries(t_min, t_max, *p)})" for k, p in enumerate(points))


POINT = (
    "CASE WHEN k < 5 THEN 'side' ELSE 'length' END AS sweep, "
    f"CASE {' '.join(f'WHEN k = {k} THEN {s!r}::DOUBLE' for k, s in enumerate(SIDES))} ELSE 0.15::DOUBLE END AS qrlen, "
    f"CASE {' '.join(f'WHEN k = {k + 5} THEN {n}' for k, n in enumerate(LENGTHS))} ELSE 10 END::INT AS qtlen"
)


def errors(obs: str, regions: str, t_min: int, t_max: int, m: int, bits: str | None, truth: str) -> str:
    q = sweep(t_min, t_max)
    return f"""SELECT {POINT}, {m} AS m, count(*) AS queries, count(*) FILTER (r IS NULL) AS empty, round(avg(r), 6) AS mean_error FROM
        (SELECT a.qid // 1000 AS k, CASE WHEN exact > 0 THEN abs(exact - estimate) / exact END AS r FROM ({o.flat(obs, regions, q, m, bits)}) a JOIN ({truth}) b USING (qid)) GROUP BY k"""


def sum_cells(m: int) -> str:
    """The bits of regions and steps, of elements (object, weight, number)."""
    patterns = f"""SELECT object_id, w, sketch_no, bit_or(1::BIGINT << r) AS bits FROM (SELECT object_id, w, (hh % {m})::INT AS sketch_no, {o.rank(f"hh // {m}")} AS r FROM
        (SELECT object_id, w, {h(o.RECORD)} AS hh FROM (SELECT DISTINCT object_id, w FROM ({OBS['ship']})), unnest(range(1, w + 1)) AS g(i))) GROUP BY object_id, w, sketch_no"""
    return f"SELECT region_id, t, sketch_no, bit_or(bits) AS bits FROM ({OBS['ship']}) JOIN ({patterns}) USING (object_id, w) GROUP BY region_id, t, sketch_no"


COVER = """cv AS (SELECT q.qid, n.snode, q.t_lo, q.t_hi FROM nodes n LEFT JOIN nodes u ON u.snode = n.parent JOIN q ON
    ((n.x_lo >= q.x_lo AND n.x_hi <= q.x_hi AND n.y_lo >= q.y_lo AND n.y_hi <= q.y_hi) OR (n.slevel = 0 AND n.x_lo <= q.x_hi AND n.x_hi >= q.x_lo AND n.y_lo <= q.y_hi AND n.y_hi >= q.y_lo))
    AND NOT coalesce(u.x_lo >= q.x_lo AND u.x_hi <= q.x_hi AND u.y_lo >= q.y_lo AND u.y_hi <= q.y_hi, FALSE))"""


def scan_pages(trees: str, q: str) -> str:
    """``qid, spatial_pages, temporal_pages`` of a search without pruning."""
    return f"""WITH q AS ({q}), {trees}, {COVER},
        sp AS (SELECT q.qid, count(*) AS n FROM nodes n JOIN q ON n.slevel > 0 AND (n.parent IS NULL OR (n.x_lo <= q.x_hi AND n.x_hi >= q.x_lo AND n.y_lo <= q.y_hi AND n.y_hi >= q.y_lo
            AND NOT (n.x_lo >= q.x_lo AND n.x_hi <= q.x_hi AND n.y_lo >= q.y_lo AND n.y_hi <= q.y_hi))) GROUP BY q.qid),
        ro AS (SELECT qid, count(*) AS n FROM cv GROUP BY qid),
        de AS (SELECT qid, count(*) AS n FROM en JOIN cv USING (snode) WHERE tlevel > 0 AND t_from <= t_hi AND t_to >= t_lo AND NOT (t_from >= t_lo AND t_to <= t_hi)
            AND (p_from IS NULL OR NOT (p_from >= t_lo AND p_to <= t_hi)) GROUP BY qid)
        SELECT q.qid, coalesce(sp.n, 0) AS spatial_pages, coalesce(ro.n, 0) + coalesce(de.n, 0) AS temporal_pages FROM q LEFT JOIN sp USING (qid) LEFT JOIN ro USING (qid) LEFT JOIN de USING (qid)"""


def relational(obs: str, q: str) -> str:
    return f"""WITH o AS ({obs}), q AS ({q}), z AS (SELECT count(*) AS n FROM o), hgt AS (SELECT 1 + ceil(log(greatest(1, ceil(n / 128.0))) / log(128.0) - 1e-9)::INT AS h FROM z),
        s AS (SELECT qid, count(*) AS n FROM q JOIN o ON t BETWEEN t_lo AND t_hi GROUP BY qid) SELECT q.qid, (h - 1 + greatest(ceil(coalesce(s.n, 0) / 64.0), 1))::BIGINT AS pages FROM q LEFT JOIN s USING (qid), hgt"""


def index_size(trees: str, m: int, kind: str) -> str:
    return f"""SELECT '{kind}' AS kind, {m} AS m, index_entries, index_bytes, data_bytes, round(index_bytes / data_bytes::DOUBLE, 6) AS ratio FROM
        (WITH {trees} SELECT (SELECT count(*) FROM en) AS index_entries, ((SELECT count(*) FROM en) * {8 + 3 * m} + (SELECT count(*) FROM nodes) * 20)::BIGINT AS index_bytes, (SELECT count(*) * 16 FROM lineitem)::BIGINT AS data_bytes)"""


def box_tree(points: str, page: int = 64, fanout: int = 36, levels: int = 4) -> str:
    """``bx``: the boxes of all levels of the packed tree over (t, x, y)."""
    box = ", ".join(f"{f}({c}) AS {c}_{s}" for c in "txy" for f, s in (("min", "lo"), ("max", "hi")))
    up = ", ".join(f"{f}({c}_{s}) AS {c}_{s}" for c in "txy" for f, s in (("min", "lo"), ("max", "hi")))
    out = [
        f"bp AS ({points})", f"b0 AS (SELECT count(*) AS n, greatest(1, ceil(count(*) / {page}.0))::BIGINT AS pages FROM bp)",
        "b1 AS (SELECT pages, greatest(1, ceil(pow(pages::DOUBLE, 1 / 3.0::DOUBLE)))::BIGINT AS cuts FROM b0)",
        f"b2 AS (SELECT (ceil(pages / cuts::DOUBLE) * {page})::BIGINT AS slab, (ceil(ceil(pages / cuts::DOUBLE) / cuts) * {page})::BIGINT AS strip FROM b1)",
        "q1 AS (SELECT bp.*, slab, strip, (row_number() OVER (ORDER BY t, x, object_id) - 1) // slab AS a FROM bp, b2)",
        "q2 AS (SELECT *, (row_number() OVER (PARTITION BY a ORDER BY x, object_id) - 1) // strip AS b FROM q1)",
        f"q3 AS (SELECT *, (row_number() OVER (PARTITION BY a, b ORDER BY y, object_id) - 1) // {page} AS c FROM q2)",
        f"q4 AS (SELECT t, x, y, ((a * ceil(slab / strip::DOUBLE)::BIGINT + b) * ceil(strip / {page}.0)::BIGINT + c)::BIGINT AS leaf FROM q3)",
        f"l0 AS (SELECT leaf AS node, {box} FROM q4 GROUP BY leaf)",
    ]
    for k in range(1, levels + 1):
        out.append(f"l{k} AS (SELECT node // {fanout} AS node, {up} FROM l{k - 1} WHERE (SELECT count(*) FROM l{k - 1}) > 1 GROUP BY 1)")
    out.append("bx AS (" + " UNION ALL ".join(f"SELECT * FROM l{k}" for k in range(levels + 1)) + ")")
    return ", ".join(out)


def box_pages(points: str, q: str) -> str:
    return f"""WITH {box_tree(points)}, q AS ({q}), hb AS (SELECT qid, count(*) AS n FROM bx JOIN q ON bx.t_lo <= q.t_hi AND bx.t_hi >= q.t_lo AND bx.x_lo <= q.x_hi AND bx.x_hi >= q.x_lo AND bx.y_lo <= q.y_hi AND bx.y_hi >= q.y_lo GROUP BY qid)
        SELECT q.qid, coalesce(n, 1)::BIGINT AS pages FROM q LEFT JOIN hb USING (qid)"""


def grid_errors(res: int, q: str) -> str:
    """Errors of the pyramid's answers against the points, by workload."""
    cell = lambda v: o._CELL(v, res)
    snap = f"SELECT t, object_id, {cell('x')} AS ix, {cell('y')} AS iy FROM ({o.POINTS})"
    gq = f"SELECT *, {cell('x_lo')} AS gx0, {cell('x_hi')} AS gx1, {cell('y_lo')} AS gy0, {cell('y_hi')} AS gy1 FROM ({q})"
    return f"""SELECT {POINT}, {res} AS res, count(*) AS queries, count(*) FILTER (r IS NULL) AS empty, round(avg(r), 6) AS mean_error FROM (
        WITH q AS ({gq}), c AS ({bits_of(snap, 'ix, iy, t')}),
        b AS (SELECT qid, sketch_no, bit_or(bits) AS bits FROM c JOIN q ON ix BETWEEN gx0 AND gx1 AND iy BETWEEN gy0 AND gy1 AND t BETWEEN t_lo AND t_hi GROUP BY qid, sketch_no), e AS ({estimated('qid')}),
        p AS ({o.POINTS}), x AS (SELECT qid, count(DISTINCT object_id) AS exact FROM p JOIN q ON x BETWEEN x_lo AND x_hi AND y BETWEEN y_lo AND y_hi AND t BETWEEN t_lo AND t_hi GROUP BY qid)
        SELECT q.qid // 1000 AS k, CASE WHEN exact > 0 THEN abs(exact - coalesce(estimate, 0)) / exact END AS r FROM q LEFT JOIN e USING (qid) LEFT JOIN x USING (qid)) GROUP BY k"""


SHIP_SWEEP, CLICK_SWEEP = sweep(0, 82), sweep(0, 29)
_GRID_CELLS = f"SELECT t, ix::BIGINT * 25 + iy AS region_id, object_id FROM ({o._SNAP})"
_GRID_REGIONS = "SELECT k AS region_id, (k // 25) / 25.0::DOUBLE AS x_lo, (k // 25 + 1) / 25.0::DOUBLE AS x_hi, (k % 25) / 25.0::DOUBLE AS y_lo, (k % 25 + 1) / 25.0::DOUBLE AS y_hi FROM range(625) AS r(k)"


def survivors(obs: str, keys: str, text: str) -> str:
    """Sketch rows ``keys, sketch_no, bits`` of skip-ahead sums: all elements of small weights, and the jumps of large ones."""
    skip = "CASE WHEN w < 3 THEN 0 ELSE greatest(floor(log2(w) - 2 * log2(log2(w))), 0) END::INT"
    draw = f"({h('ky || chr(124) || i')} + 1) / 1152921504606846977.0::DOUBLE"
    route = f"({h(f'CASE WHEN w = 1 THEN {text} ELSE ky END')} % 16)::INT"
    return f"""WITH ob AS ({obs}), rec AS (SELECT DISTINCT object_id, w, {text} || ':' || w AS ky, {skip} AS x FROM ob WHERE object_id IS NOT NULL AND w > 0),
        sm AS (SELECT object_id, w, ky, x, {h(f"CASE WHEN w = 1 THEN {text} ELSE ky || ':' || i END")} AS hh FROM rec, unnest(range(1, w + 1)) AS g(i) WHERE x = 0),
        bg AS (SELECT *, w * pow(2.0::DOUBLE, -x) AS mean FROM rec WHERE x > 0),
        ju AS (SELECT object_id, w, ky, x, sum(1 + least(floor(ln({draw}) / ln(1 - pow(2.0::DOUBLE, -x))), w)::BIGINT) OVER (PARTITION BY object_id, w ORDER BY i) AS pos
            FROM bg, unnest(range(1, ceil(mean + 8 * sqrt(mean) + 32)::BIGINT + 1)) AS g(i)),
        el AS (SELECT object_id, w, ky, x, hh FROM sm UNION ALL SELECT object_id, w, ky, x, {h("ky || ':' || pos")} FROM ju WHERE pos <= w),
        pt AS (SELECT object_id, w, {route} AS sketch_no, bit_or(1::BIGINT << least({o.rank('hh // 16')} + x, {BITS - 1})) AS bits FROM el GROUP BY object_id, w, ky
            UNION ALL SELECT object_id, w, {route}, (1::BIGINT << x) - 1 FROM bg),
        b AS (SELECT {keys}, sketch_no, bit_or(bits) AS bits FROM ob JOIN pt USING (object_id, w) GROUP BY ALL) {estimated(keys)}"""


def planted_rules(horizon: int, chance: float = 0.95, bound: float = 0.9, steps: int = 100) -> str:
    """``horizon, found, planted, correct, precision, recall`` of rules planted by hashed draws."""
    m, last = 16, steps - horizon
    w = names(m)
    one = lambda *k: o.h(" || ':' || ".join(k))
    either = first_zeros(m, lambda i: f"(i.w{i} | j.w{i})")
    ors = ", ".join(f"bit_or(x.{c}) AS {c}" for c in w)
    return f"""WITH st AS ({o._SITES}), sn AS (SELECT count(*) AS n FROM st),
        rk AS (SELECT site, row_number() OVER (ORDER BY {one("'rule'", 'site::VARCHAR')}, site) - 1 AS k FROM st),
        pl AS (SELECT a.site AS r_i, b.site AS r_j FROM rk a JOIN rk b ON a.k % 2 = 0 AND b.k = a.k + 1 WHERE b.k < 2 * (SELECT n // 10 FROM sn)),
        ev AS (SELECT c_custkey::BIGINT AS ob, t, {one("'at'", 'c_custkey::VARCHAR', 't::VARCHAR')} % n AS ord FROM customer, range({steps + 1}) AS r(t), sn),
        ea AS (SELECT ob, t, site FROM ev JOIN st USING (ord)),
        mv AS (SELECT ob, t + 1 + {one("'due'", 'ob::VARCHAR', 't::VARCHAR')} % {horizon} AS t, min({{'t': t, 'r': r_j}}) AS m FROM ea JOIN pl ON r_i = site
            WHERE {o.u("'active'", 'site::VARCHAR', 't::VARCHAR')} < {chance!r}::DOUBLE AND {o.u("'follow'", 'ob::VARCHAR', 't::VARCHAR')} < {chance!r}::DOUBLE GROUP BY 1, 2),
        ob AS (SELECT t::INT AS t, coalesce(m.r, site) AS region_id, ob AS object_id FROM ea LEFT JOIN mv USING (ob, t)),
        b AS ({bits_of('SELECT * FROM ob', 'region_id, t', m)}), cw AS ({o.words('region_id, t', m)}),
        hz AS (SELECT x.region_id, s::INT AS t, {ors} FROM cw x, range(0, {last + 1}) AS r(s) WHERE x.t BETWEEN s + 1 AND s + {horizon} GROUP BY ALL),
        pr AS (SELECT i.region_id AS r_i, j.region_id AS r_j, {raw(first_zeros(m, lambda i: f'i.w{i}'), m)} AS n1, {raw(first_zeros(m, lambda i: f'j.w{i}'), m)} AS n2, {raw(either, m)} AS n3
            FROM cw i JOIN hz j ON i.t = j.t AND i.region_id <> j.region_id WHERE i.t <= {last}),
        wt AS (SELECT r_i, r_j, count(*) AS wit FROM pr WHERE (n1 + n2 - n3) / n1 > {bound!r}::DOUBLE GROUP BY ALL),
        fd AS (SELECT r_i, r_j FROM wt JOIN (SELECT region_id AS r_i, count(*) AS seen FROM cw WHERE t <= {last} GROUP BY 1) USING (r_i) WHERE wit / seen::DOUBLE > {bound!r}::DOUBLE),
        nu AS (SELECT (SELECT count(*) FROM fd) AS found, (SELECT count(*) FROM pl) AS planted, (SELECT count(*) FROM fd JOIN pl USING (r_i, r_j)) AS correct)
        SELECT {horizon} AS horizon, found, planted, correct, round(CASE WHEN found > 0 THEN correct / found::DOUBLE END, 6) AS precision, round(CASE WHEN planted > 0 THEN correct / planted::DOUBLE END, 6) AS recall FROM nu"""


def grid_size(res: int) -> str:
    """The pyramid's size: trees over the cells of all levels."""
    top = max(0, (res - 1).bit_length())
    cell = lambda v: o._CELL(v, res)
    snap = f"SELECT t, object_id, {cell('x')} AS ix, {cell('y')} AS iy FROM ({o.POINTS})"
    ors = ", ".join(f"bit_or({w}) AS {w}" for w in names(16))
    level = lambda k: f"SELECT ({k}::BIGINT << 40) + ((ix >> {top - k})::BIGINT << 20) + (iy >> {top - k}) AS snode, t, {ors} FROM gc GROUP BY 1, 2"
    return f"""SELECT {res} AS res, n AS index_entries, (n * 56)::BIGINT AS index_bytes, (SELECT count(*) * 16 FROM lineitem)::BIGINT AS data_bytes, round(n * 56 / (SELECT count(*) * 16 FROM lineitem)::DOUBLE, 6) AS ratio FROM
        (WITH b AS ({bits_of(snap, 'ix, iy, t')}), gc AS ({o.words('ix, iy, t')}), nc AS ({' UNION ALL '.join(level(k) for k in range(top + 1))}), {time_trees(16, 0, 82, 18)} SELECT count(*) AS n FROM en)"""


def formula_errors(name: str, formula) -> str:
    return f"""SELECT '{name}' AS sketch, count(*) AS queries, round(avg(r), 6) AS mean_error, round(coalesce(stddev_pop(r), 0), 6) AS stddev_error, 48 AS cell_bytes FROM (
        WITH a AS (WITH {hits(LATTICE, o.CLICK_Q)}, c AS ({bits_of(OBS['click'], 'region_id, t')}), b AS (SELECT qid, sketch_no, bit_or(bits) AS bits FROM c JOIN hit USING (region_id) WHERE t BETWEEN t_lo AND t_hi GROUP BY qid, sketch_no),
            e AS ({estimated('qid', 16, formula)}) SELECT q.qid, coalesce(estimate, 0.0) AS estimate FROM q LEFT JOIN e USING (qid)), x AS ({o.distinct(OBS['click'], LATTICE, o.CLICK_Q)})
        SELECT CASE WHEN exact > 0 THEN abs(exact - estimate) / exact END AS r FROM a JOIN x USING (qid))"""


def shared_bits(rank: int) -> str:
    return f"""SELECT {rank} AS least_rank, count(*) AS pairs, count(*) FILTER (kept) AS kept, count(*) FILTER (wit) AS witnesses, count(*) FILTER (kept AND wit) AS kept_witnesses FROM (
        {o.ratios()}, sh AS (SELECT DISTINCT i.region_id AS r_i, j.region_id AS r_j, i.t FROM c i JOIN hz j ON i.t = j.t AND i.sketch_no = j.sketch_no AND i.region_id <> j.region_id WHERE ((i.bits & j.bits) >> {rank}) <> 0)
        SELECT (n1 + n2 - n3) / n1 > 0.5 AS wit, sh.r_i IS NOT NULL AS kept FROM ra LEFT JOIN sh USING (r_i, r_j, t))"""


_RAW_RULES = f"""WITH c AS ({bits_of(OBS['quadrant'], 'region_id, t')}), k AS (SELECT region_id, s::INT AS t FROM (SELECT DISTINCT region_id FROM c), range(30) AS r(s)),
    x AS (SELECT region_id, t, {o.K} AS z FROM c), n1 AS (SELECT k.region_id AS r_i, k.t, {raw('coalesce(sum(z), 0)')} AS n1 FROM k LEFT JOIN x USING (region_id, t) WHERE k.t < {30 - o.H} GROUP BY ALL),
    hz AS (SELECT k.region_id, k.t, c.sketch_no, bit_or(c.bits) AS bits FROM k JOIN c ON c.region_id = k.region_id AND c.t BETWEEN k.t + 1 AND k.t + {o.H} WHERE k.t < {30 - o.H} GROUP BY ALL),
    n2 AS (SELECT k.region_id AS r_j, k.t, {raw('coalesce(sum(z), 0)')} AS n2 FROM k LEFT JOIN (SELECT region_id, t, {o.K} AS z FROM hz) y USING (region_id, t) WHERE k.t < {30 - o.H} GROUP BY ALL),
    pr AS (SELECT r_i, r_j, n1.t, n1, n2 FROM n1 JOIN n2 ON n1.t = n2.t AND r_i <> r_j),
    un AS (SELECT r_i, r_j, t, sketch_no, bit_or(bits) AS bits FROM (SELECT r_i, r_j, pr.t, sketch_no, bits FROM pr JOIN c ON c.region_id = r_i AND c.t = pr.t UNION ALL SELECT r_i, r_j, pr.t, sketch_no, bits FROM pr JOIN hz ON hz.region_id = r_j AND hz.t = pr.t) GROUP BY ALL),
    n3 AS (SELECT r_i, r_j, t, sum({o.K}) AS z FROM un GROUP BY ALL),
    wt AS (SELECT r_i, r_j, count(*) AS wit FROM pr LEFT JOIN n3 USING (r_i, r_j, t) WHERE (n1 + n2 - {raw('coalesce(z, 0)')}) / n1 > 0.5 GROUP BY ALL)
    SELECT r_i, r_j, {o.H} AS horizon, 0.5::DOUBLE AS p, {30 - o.H}::BIGINT AS samples, wit AS witnesses, round(wit / {float(30 - o.H)}::DOUBLE, 6) AS confidence FROM wt WHERE wit / {float(30 - o.H)}::DOUBLE > 0.9"""

_SPECIAL = f"SELECT region_id, object_id, w FROM (SELECT region_id, object_id, CASE WHEN object_id % 5 = 0 THEN 0 WHEN object_id % 7 <> 0 THEN w END AS w FROM ({OBS['ship']})) WHERE w > 0"

_PRICE = OBS["ship"].replace("p_size::INT AS w", "floor(p_retailprice)::INT AS w")
_DOCS = "SELECT lang, source, doc_id AS object_id, n_chars AS w FROM documents"
_M16 = ", ".join(names(16))


def _lines(*parts: str) -> str:
    return " UNION ALL ".join(f"({p})" for p in parts)


ORACLES: dict[str, str] = {
    "region_pack": f"WITH {packed_tree(SUPPLIERS, 8, 6)} SELECT snode, parent, slevel, {', '.join(BOX)} FROM nodes",
    "space_rollup": f"WITH {packed_tree(SUPPLIERS, 8, 6)}, {node_cells(16, bits_of(OBS['ship_all'], 'region_id, t'))} SELECT snode, t, {first_zeros(16)} AS k_total, {count_ones(16)} AS ones FROM nc",
    "forest_entries": f"WITH {SHIP_FOREST} SELECT snode, tlevel, entry::BIGINT AS entry, page::BIGINT AS page, top, t_from, t_to, p_from, p_to, {first_zeros(16)} AS k_total, {count_ones(16)} AS ones FROM en",
    "tree_heights": f"WITH {CLICK_FOREST} SELECT (top + 1)::INT AS height, count(DISTINCT snode) AS trees FROM en GROUP BY top",
    "live_nodes": f"WITH {CLICK_FOREST} SELECT tlevel, count(*) AS entries, sum(CASE WHEN {' | '.join(names(16))} <> 0 THEN 1 ELSE 0 END)::BIGINT AS nonempty FROM en GROUP BY tlevel",
    "size_ratio": f"SELECT index_entries, index_bytes, data_bytes, ratio FROM ({index_size(SHIP_FOREST, 16, 'count')})",
    "size_by_m": _lines(*[index_size(forest(OBS["ship_all"], SUPPLIERS, 0, 82, m), m, "count") for m in BITMAPS], *[index_size(forest("", SUPPLIERS, 0, 82, m, sum_cells(m)), m, "sum") for m in BITMAPS]),
    "scan_pages": scan_pages(SHIP_FOREST, o.queries(0, 82, 0.25)),
    "pages_by_window": _lines(
        *[f"SELECT {POINT}, 'scan' AS method, {m} AS m, round(avg(spatial_pages + temporal_pages), 4) AS pages FROM (SELECT *, qid // 1000 AS k FROM ({scan_pages(forest(OBS['ship_all'], SUPPLIERS, 0, 82, m), SHIP_SWEEP)})) GROUP BY k" for m in BITMAPS],
        f"SELECT {POINT}, 'relational' AS method, 0 AS m, round(avg(pages), 4) AS pages FROM (SELECT *, qid // 1000 AS k FROM ({relational(OBS['ship_all'], SHIP_SWEEP)})) GROUP BY k",
        f"SELECT {POINT}, 'box tree' AS method, 0 AS m, round(avg(pages), 4) AS pages FROM (SELECT *, qid // 1000 AS k FROM ({box_pages(o.POINTS, SHIP_SWEEP)})) GROUP BY k",
    ),
    "box_tree_pages": box_pages(o.POINTS, o.SHIP_Q),
    "count_error_by_window": _lines(*[errors(OBS["click"], LATTICE, 0, 29, m, None, o.distinct(OBS["click"], LATTICE, CLICK_SWEEP)) for m in BITMAPS]),
    "sum_error_by_window": _lines(*[errors("", SUPPLIERS, 0, 82, m, sum_cells(m), f"SELECT qid, exact_sum AS exact FROM ({o.counted(OBS['ship'], SUPPLIERS, SHIP_SWEEP)})") for m in BITMAPS]),
    "grid_error_by_window": _lines(*[grid_errors(res, SHIP_SWEEP) for res in (25, 50, 100)]),
    "error_by_m": f"""PIVOT (SELECT qrlen, CASE m WHEN 8 THEN 'm08' WHEN 16 THEN 'm16' ELSE 'm32' END AS mm, mean_error FROM
        ({_lines(*[errors(OBS['click'], LATTICE, 0, 29, m, None, o.distinct(OBS['click'], LATTICE, CLICK_SWEEP)) for m in BITMAPS])}) WHERE sweep = 'side') ON mm IN ('m08', 'm16', 'm32') USING any_value(mean_error) GROUP BY qrlen""",
    "grid_forest_count": o.flat(_GRID_CELLS, _GRID_REGIONS, o.SHIP_Q),
    "follow_count": f"""WITH c AS ({bits_of(OBS['quadrant'], 'region_id, t')}), z AS (SELECT DISTINCT region_id FROM c ORDER BY region_id LIMIT 2), i AS (SELECT min(region_id) AS a, max(region_id) AS b FROM z),
        x AS (SELECT 1 AS side, sketch_no, bits FROM c, i WHERE region_id = a AND t = 5 UNION ALL SELECT 2, sketch_no, bits FROM c, i WHERE region_id = b AND t BETWEEN 6 AND 8),
        y AS (SELECT side, sketch_no, bit_or(bits) AS bits FROM x GROUP BY ALL UNION ALL SELECT 3, sketch_no, bit_or(bits) FROM x GROUP BY sketch_no),
        n AS (SELECT side, {raw(f'sum({o.K})')} AS n FROM y GROUP BY side), v AS (SELECT coalesce(max(n) FILTER (side = 1), 0) AS n1, coalesce(max(n) FILTER (side = 2), 0) AS n2, coalesce(max(n) FILTER (side = 3), 0) AS n3 FROM n)
        SELECT round(n1, 4) AS n1, round(n2, 4) AS n2, round(n3, 4) AS n3, round(n1 + n2 - n3, 4) AS overlap FROM v""",
    "rule_precision_recall": _lines(*[planted_rules(t) for t in (5, 10, 15, 20, 25)]),
    "mine_rules_raw": _RAW_RULES,
    "shared_bit_recall": _lines(*[shared_bits(r) for r in (0, 1, 2, 3)]),
    "bitmap_comparison": _lines(formula_errors("fm", raw), formula_errors("fm corrected", o.corrected), formula_errors("fm 1/0.77351", lambda k, m=16: f"{1.2928 * m!r}::DOUBLE * pow(2.0::DOUBLE, {k} / {float(m)}::DOUBLE)")),
    "grid_size_by_res": _lines(*[grid_size(res) for res in (25, 50, 100)]),
    "member_log_sizes": f"""WITH {SHIP_FOREST}, lv AS (SELECT snode, slevel FROM nodes), va AS (SELECT snode, count(*) AS n FROM en WHERE tlevel = 0 GROUP BY snode),
        me AS (SELECT ab.snode, count(DISTINCT rn.t_from) AS m FROM rn JOIN lv ON lv.snode = rn.snode AND lv.slevel = 0 JOIN above ab ON ab.region_id = rn.snode GROUP BY ab.snode)
        SELECT slevel, sum(n)::BIGINT AS value_entries, sum(m)::BIGINT AS member_entries FROM lv JOIN va USING (snode) JOIN me USING (snode) GROUP BY slevel""",
    "space_bounds": f"SELECT 16 AS m, r AS regions, t AS steps, n AS objects, round(16 * r * t * log2(n), 2) AS sketch_bits, round(n * t * log2(n), 2) AS exact_bits FROM (SELECT count(DISTINCT region_id) AS r, count(DISTINCT t) AS t, count(DISTINCT object_id) AS n FROM ({OBS['ship_all']}))",
    "containing_regions": f"WITH p AS (SELECT s_suppkey AS point, {o._X} AS x, {o._Y} AS y FROM supplier), r AS ({SUPPLIERS}) SELECT point, region_id FROM p JOIN r ON x BETWEEN x_lo AND x_hi AND y BETWEEN y_lo AND y_hi",
    "sum_special_weights": f"WITH b AS ({o.elements(o.RECORD).replace(OBS['ship'], _SPECIAL)}) {estimated('region_id')}",
    "sum_skip_ahead": survivors(_PRICE, "region_id", "object_id::VARCHAR"),
    "sum_skip_ahead_documents": survivors(_DOCS, "lang, source", "object_id::VARCHAR"),
}
