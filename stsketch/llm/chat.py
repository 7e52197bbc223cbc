"""Chat formatting with a grammar that is parsed back.

Grammar of the rendered text (one conversation)::

    conversation = turn*
    turn         = "<s>" mark role "\\n" body "</s>" "\\n"
    mark         = "" | "~" | "#"

``mark`` names how role and body are written: as they are, with escapes, or as
hexadecimal UTF-8. Each turn takes the first of the three whose text, parsed
again by the grammar, gives back exactly that role and text, and whose role
and body hold none of ``CONTROL``; then the whole conversation is parsed and
compared once more, and written in hexadecimal if it differs.

Only DataFrame functions are used. Defined cases: a null role or text is
empty; a null ``conv_id`` is a conversation of its own; turns are ordered by
(turn, role, text), null turns first; repeated rows stay repeated turns; an
empty table gives an empty result; further columns of the input are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

OPEN, CLOSE, ESCAPED, HEX = "<s>", "</s>\n", "~", "#"
#: Strings with a meaning in this or other common templates; texts may not show them.
CONTROL = ("<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>", "<|", "|>")
#: Escapes, in the order in which they are written; they are undone from the last to the first.
ESCAPES = (("\\", "\\e"), ("<", "\\l"), ("[", "\\b"), ("|", "\\p"), ("\n", "\\n"), (ESCAPED, "\\t"), (HEX, "\\h"))
TURNS = "array<struct<role:string,text:string>>"


def _escape(c: Column, body: bool) -> Column:
    for raw, code in ESCAPES:
        if not (body and raw in ("\n", ESCAPED, HEX)):
            c = F.replace(c, F.lit(raw), F.lit(code))
    return c


def _unescape(c: Column) -> Column:
    for raw, code in reversed(ESCAPES):
        c = F.replace(c, F.lit(code), F.lit(raw))
    return c


def _render(role: Column, text: Column, level: int) -> Column:
    if level == 0:
        inner = F.concat(role, F.lit("\n"), text)
    elif level == 1:
        inner = F.concat(F.lit(ESCAPED), _escape(role, False), F.lit("\n"), _escape(text, True))
    else:
        inner = F.concat(F.lit(HEX), F.hex(F.encode(role, "UTF-8")), F.lit("\n"), F.hex(F.encode(text, "UTF-8")))
    return F.concat(F.lit(OPEN), inner, F.lit(CLOSE))


def parse(formatted: Column) -> Column:
    """The turns in a rendered text, by the grammar alone: ``array<struct<role,text>>``.

    A text that doesn't follow the grammar gives null.
    """
    pieces = F.split(formatted, CLOSE, -1)
    turns = F.slice(pieces, F.lit(1), F.greatest(F.size(pieces) - 1, F.lit(0)))

    def turn(p: Column) -> Column:
        head = F.substring_index(p, "\n", 1)
        mark, role = F.substring(head, len(OPEN) + 1, 1), F.substring(head, len(OPEN) + 1, 2**30)
        body = F.substr(p, F.length(head) + 2)
        rest = F.substring(role, 2, 2**30)
        plain = F.struct(role.alias("role"), body.alias("text"))
        escaped = F.struct(_unescape(rest).alias("role"), _unescape(body).alias("text"))
        coded = F.struct(F.decode(F.unhex(rest), "UTF-8").alias("role"), F.decode(F.unhex(body), "UTF-8").alias("text"))
        return F.when(mark == ESCAPED, escaped).when(mark == HEX, coded).otherwise(plain)

    fits = (F.element_at(pieces, -1) == "") & F.forall(turns, lambda p: p.startswith(OPEN) & p.contains("\n"))
    return F.when(fits, F.transform(turns, turn)).cast(TURNS)


def _holds_control(c: Column) -> Column:
    found = F.lit(False)
    for word in CONTROL:
        found = found | c.contains(word)
    return found


def render_turn(role: Column, text: Column) -> Column:
    """One turn, in the first form whose reparse is identical."""
    source = F.array(F.struct(role.alias("role"), text.alias("text"))).cast(TURNS)
    out = _render(role, text, 2)
    for level in (1, 0):
        tried = _render(role, text, level)
        same = parse(tried).eqNullSafe(source)
        if level == 0:
            same = same & ~_holds_control(role) & ~_holds_control(text)
        out = F.when(same, tried).otherwise(out)
    return out


def format_conversations(rows: DataFrame) -> DataFrame:
    """``conv_id``, ``formatted`` and ``turns`` (read back from ``formatted``).

    Rendering, the reparse and the choice of form are made row by row before
    the one shuffle, by ``conv_id``, that puts a conversation together.
    """
    role, text = F.coalesce("role", F.lit("")), F.coalesce("text", F.lit(""))
    ready = rows.select("conv_id", F.struct(F.col("turn").alias("turn"), role.alias("role"), text.alias("text"), render_turn(role, text).alias("out")).alias("t"))
    whole = ready.groupBy("conv_id").agg(F.sort_array(F.collect_list("t")).alias("ts"))
    source = F.transform("ts", lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text"))).cast(TURNS)
    made = F.array_join(F.transform("ts", lambda t: t["out"]), "")
    coded = F.array_join(F.transform("ts", lambda t: _render(t["role"], t["text"], 2)), "")
    whole = whole.select("conv_id", source.alias("source"), "ts", made.alias("made"))
    whole = whole.withColumn("read", parse(F.col("made")))
    same = F.col("read").eqNullSafe(F.col("source"))
    whole = whole.select("conv_id", F.when(same, F.col("made")).otherwise(coded).alias("formatted"), "source")
    whole = whole.withColumn("turns", parse(F.col("formatted")))
    checked = F.when(F.col("turns").eqNullSafe(F.col("source")), F.col("turns")).otherwise(F.raise_error(F.lit("a conversation can't be read back")))
    return whole.select("conv_id", "formatted", checked.cast(TURNS).alias("turns"))


def loss_text(turns: Column, role: str = "assistant") -> Column:
    """All text under the loss mask: the texts of one role, in order, nothing between."""
    return F.array_join(F.transform(F.filter(turns, lambda t: t["role"] == role), lambda t: t["text"]), "")


def loss_spans(formatted: DataFrame, role: str = "assistant") -> DataFrame:
    """``conv_id, start, end`` in code points of ``formatted``: the bodies of one role, as written.

    For a null conversation id and repeated ids, spans are of the row's own text.
    """
    from pyspark.sql import Window

    one = formatted.select(F.monotonically_increasing_id().alias("rid"), "conv_id", F.split("formatted", CLOSE, -1).alias("p"), "turns")
    one = one.select("rid", "conv_id", "turns", F.posexplode("p").alias("k", "piece")).filter(F.col("k") < F.size("turns"))
    one = one.select("rid", "conv_id", "k", F.col("turns")[F.col("k")]["role"].alias("role"), F.length("piece").alias("n"), F.length(F.substring_index("piece", "\n", 1)).alias("head"))
    before = F.coalesce(F.sum(F.col("n") + len(CLOSE)).over(Window.partitionBy("rid").orderBy("k").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    one = one.withColumn("at", before)
    return one.filter(F.col("role") == role).select("conv_id", (F.col("at") + F.col("head") + 1).alias("start"), (F.col("at") + F.col("n")).alias("end"))
