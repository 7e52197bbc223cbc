"""Scalar SQL functions over sketches; the analyzer inlines them, so the optimizer sees plain expressions."""

from __future__ import annotations

from pyspark.sql import SparkSession

from .spec import SketchSpec


def register(spark: SparkSession, spec: SketchSpec) -> None:
    """``fm_first_zero(x)`` of a bitmap, ``fm_estimate(k)`` of a sum of first zeros, ``fm_k(w0, ..)`` and ``fm_empty(w0, ..)`` of the words of a sketch."""
    bits, per, low = spec.bits, spec.per_word, 2**spec.bits - 1
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION fm_first_zero(x BIGINT) RETURNS INT RETURN bit_count((~x & (x + 1)) - 1)")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION fm_estimate(k INT) RETURNS DOUBLE RETURN {spec.constant!r} * {spec.m} * pow(2D, k / {float(spec.m)}D)")
    args = ", ".join(f"{w} BIGINT" for w in spec.words)
    each = " + ".join(f"fm_first_zero(shiftright(w{j // per}, {bits * (j % per)}) & {low}L)" for j in range(spec.m))
    whole = " | ".join(spec.words)
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION fm_empty({args}) RETURNS BOOLEAN RETURN ({whole}) = 0")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION fm_k({args}) RETURNS INT RETURN {each}")


def flat_union_sql(spec: SketchSpec) -> str:
    """One statement for a batch of window queries, over views ``cells``, ``regions`` and ``queries``; a query that meets no cell has zeros."""
    words = ", ".join(spec.words)
    ors = ", ".join(f"coalesce(bit_or({w}), 0) AS {w}" for w in spec.words)
    return f"""
        WITH hit AS (
          SELECT /*+ BROADCAST(q) */ q.qid, r.region_id, q.t_lo, q.t_hi FROM regions r JOIN queries q
          ON r.x_lo <= q.x_hi AND r.x_hi >= q.x_lo AND r.y_lo <= q.y_hi AND r.y_hi >= q.y_lo),
        found AS (SELECT h.qid, {ors} FROM cells c JOIN hit h ON c.region_id = h.region_id AND c.t BETWEEN h.t_lo AND h.t_hi GROUP BY h.qid),
        every AS (SELECT q.qid, {', '.join(f'coalesce({w}, 0) AS {w}' for w in spec.words)} FROM queries q LEFT JOIN found f ON f.qid = q.qid)
        SELECT qid, fm_k({words}) AS k_total, CASE WHEN fm_empty({words}) THEN 0D ELSE round(fm_estimate(fm_k({words})), 4) END AS estimate FROM every"""


def cover_sql() -> str:
    """The nodes whose trees each query reads, as a lateral join over views ``forest_snodes`` and ``queries``."""
    own = "n.x_lo >= q.x_lo AND n.x_hi <= q.x_hi AND n.y_lo >= q.y_lo AND n.y_hi <= q.y_hi"
    meets = "n.is_leaf AND n.x_lo <= q.x_hi AND n.x_hi >= q.x_lo AND n.y_lo <= q.y_hi AND n.y_hi >= q.y_lo"
    above = "coalesce(n.p_x_lo >= q.x_lo AND n.p_x_hi <= q.x_hi AND n.p_y_lo >= q.y_lo AND n.p_y_hi <= q.y_hi, false)"
    return f"SELECT q.qid, c.snode FROM queries q, LATERAL (SELECT n.snode FROM forest_snodes n WHERE (({own}) OR ({meets})) AND NOT {above}) c"
