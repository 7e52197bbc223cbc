"""DuckDB SQL for the queries that SQL can express.

The others rest on a trained model (op2, op10, the pipeline), an approximate
search (op4), an HTML parser (op8), or CRC-32 and XXH64, which DuckDB lacks
(op6, op7); they are tested against plain Python versions.
"""

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
PROBE = "</s>[INST] ok [/INST]"
CONTROL = ("<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>", "<|", "|>")


def _added(col: str, chars: tuple[str, ...]) -> str:
    return " + ".join(f"length({col}) - length(replace({col}, {c}, ''))" for c in chars)


_BODY = ("'\\'", "'<'", "'['", "'|'")
_HOLDS = " OR ".join(f"contains({c}, '{w}')" for c in ("role", "text") for w in CONTROL)

OP1 = f"""
WITH r AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT * FROM (VALUES (-7::BIGINT, 0::BIGINT, 'user', '{PROBE}'), (-7::BIGINT, 1::BIGINT, 'assistant', '{PROBE}'))),
c AS (
  SELECT *, CASE WHEN {_HOLDS} OR contains(role, chr(10)) OR starts_with(role, '~') OR starts_with(role, '#')
    THEN 10 + length(role) + {_added("role", (*_BODY, "chr(10)", "'~'", "'#'"))} + length(text) + {_added("text", _BODY)}
    ELSE 9 + length(role) + length(text) END AS n FROM r)
SELECT conv_id, count(*)::BIGINT AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  sum(n)::BIGINT AS formatted_chars
FROM c GROUP BY conv_id
"""

OP3 = f"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
l AS (SELECT rid, coalesce(doc_id, 9223372036854775807) AS id, ls[i] AS line, i,
  translate(trim(ls[i], ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), '{UPPER}', '{LOWER}') AS k
  FROM d, unnest(range(1, len(ls) + 1)) AS u(i)),
f AS (SELECT k, min(id) AS first FROM l WHERE length(k) >= 10 GROUP BY k HAVING count(DISTINCT id) > 1),
m AS (SELECT l.*, coalesce(l.id > f.first, false) AS gone FROM l LEFT JOIN f USING (k)),
s AS (SELECT rid, count(*) AS n, count(*) FILTER (gone) AS g, coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (NOT gone), '') AS t FROM m GROUP BY rid)
SELECT doc_id, n::BIGINT AS n_lines, g::BIGINT AS n_dropped, sha256(t) AS kept_sha256 FROM s JOIN d USING (rid)
"""

OP5 = r"""
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size FROM documents),
t AS (SELECT doc_id, source, size, count(*) AS rws, ('0x' || substr(md5(coalesce(doc_id::VARCHAR, '') || ':' || size), 1, 15))::BIGINT AS h FROM d GROUP BY ALL),
s0 AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
s1 AS (SELECT *, (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 AS k FROM s0),
s2 AS (SELECT *, [5.0, 2.0, 1.0][k + 1]::DOUBLE AS weight, [0.5, -0.5, 0.0][k + 1]::DOUBLE AS slope, source_size * 3.0::DOUBLE AS cap, sum(source_size) OVER ()::DOUBLE AS total FROM s1),
s3 AS (SELECT *, total - coalesce(sum(cap) OVER w, 0) AS rest, sum(weight) OVER () - coalesce(sum(weight) OVER w, 0) AS shares FROM s2
  WINDOW w AS (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
s4 AS (SELECT *, CASE WHEN cap / weight > rest / shares THEN rest / shares END AS lv FROM s3),
s5 AS (SELECT *, first_value(lv IGNORE NULLS) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS level FROM s4),
s AS (SELECT source, source_size, slope, CASE WHEN level IS NULL THEN cap ELSE level * weight END AS target FROM s5),
b AS (SELECT t.*, coalesce(sum(size * rws) OVER (PARTITION BY source ORDER BY h, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS bef FROM t),
p AS (SELECT b.*, s.source_size, s.slope, s.target, CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 1 END::BIGINT AS rounds FROM b JOIN s ON b.source IS NOT DISTINCT FROM s.source),
e AS (SELECT *, least(greatest(CASE WHEN size > 0 THEN floor((target - rounds * source_size - bef) / size + 0.5::DOUBLE) ELSE 0 END, 0), rws)::BIGINT AS extra FROM p),
c AS (SELECT *, rounds + CASE WHEN k < extra THEN 1 ELSE 0 END AS copies FROM e, unnest(range(0, rws)) AS u(k)),
f AS (SELECT *, least(greatest((bef + k * size)::DOUBLE / greatest(target, 1), 0), 1) AS p0, least(greatest(((copies - 1) * source_size + bef + k * size)::DOUBLE / greatest(target, 1), 0), 1) AS p1 FROM c)
SELECT doc_id, size, source_size, target, (copies * size)::BIGINT AS taken, copies::BIGINT AS copies,
  CASE WHEN copies > 0 THEN CASE WHEN abs(slope) < 1e-12 OR p0 <= 0 THEN p0 ELSE 2.0::DOUBLE * p0 / (1.0::DOUBLE - slope + sqrt(greatest((1.0::DOUBLE - slope) * (1.0::DOUBLE - slope) + 4.0::DOUBLE * slope * p0, 0))) END END AS first_position,
  CASE WHEN copies > 0 THEN CASE WHEN abs(slope) < 1e-12 OR p1 <= 0 THEN p1 ELSE 2.0::DOUBLE * p1 / (1.0::DOUBLE - slope + sqrt(greatest((1.0::DOUBLE - slope) * (1.0::DOUBLE - slope) + 4.0::DOUBLE * slope * p1, 0))) END END AS last_position
FROM f
"""

_WORDS = rf"regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
OP9 = f"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, {_WORDS} AS w FROM documents),
i AS (SELECT item_id, {_WORDS} AS w FROM benchmark),
x AS (SELECT DISTINCT item_id, least(10, len(w)) AS n, array_to_string(w[s:s + 9], ' ') AS g FROM i, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS u(s) WHERE len(w) > 0),
p AS (SELECT rid, s, n, array_to_string(w[s:s + n - 1], ' ') AS g FROM d, (SELECT DISTINCT n FROM x), unnest(range(1, len(w) - n + 2)) AS u(s)),
m AS (SELECT p.rid, p.s, p.n, x.item_id FROM p JOIN x USING (n, g)),
h AS (SELECT rid, count(DISTINCT q) AS n_hit FROM m, unnest(range(s, s + n)) AS u(q) GROUP BY rid),
t AS (SELECT rid, count(*) AS n_items, string_agg(id, ',' ORDER BY id) AS ids FROM (SELECT DISTINCT rid, item_id::VARCHAR AS id FROM m WHERE item_id IS NOT NULL) GROUP BY rid)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN h USING (rid) LEFT JOIN t USING (rid)
"""

ORACLES: dict[str, str] = {"op1_chat_format": OP1, "op3_line_dedup": OP3, "op5_mix": OP5, "op9_decontaminate": OP9}
