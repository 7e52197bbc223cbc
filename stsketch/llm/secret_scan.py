"""Secret scans: fixed patterns, and two character Markov models.

A span that the patterns don't give is a run of token characters that the model
of random strings explains better than the model of ordinary identifiers, by a
log-likelihood ratio for each transition over ``threshold``; of a run that
isn't one, or that meets a pattern's span, the pieces between ``=/_-`` are
tried. Both models are first-order, over ``ALPHABET``, with add-one smoothing,
and are trained from labelled samples by a count over character pairs; the
result has as many entries as there are pairs, whatever the samples. The
ordinary samples are identifiers put together from consecutive words of texts.

Only DataFrame functions are used. Places are in code points, ends exclusive;
they follow from the texts before, between and after the matches of a pattern.
What is used several times is bound to a name of a lambda, and running sums are
made in two levels, so a text of n characters, and a run of n, takes time in n.

Defined cases: a null text is empty; a null ``doc_id`` stays null and repeated
rows stay; an empty table gives an empty result; without labelled samples of a
kind its transitions are equally likely; further columns are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The patterns of the base scan, in the order of kinds, and the least length of what they must match.
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]{32,}"  # runs of 32 and more: what is left of all runs once shorter ones are dropped
LEAST_ASSIGN, LEAST_ACCESS = 8, 16
KINDS = ("assign", "access", "hex", "random")
TOKEN = r"[A-Za-z0-9+/_=-]{20,}"
ALPHABET = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_=-"
SPAN = "array<struct<start:int,kind:int,end:int>>"
PIECE, LEAST_PIECE = r"[=/_-]", 20
#: Values whose running sums are made at once.
CHUNK = 256


def samples(texts: DataFrame, n: int = 20_000) -> DataFrame:
    """``token, random``: labelled samples: ``n`` digests in three alphabets, and identifiers in five styles from all words of ``texts``."""
    ids = texts.sparkSession.range(n)
    digest = lambda salt: F.sha2(F.concat(F.lit(salt), F.col("id").cast("string")).cast("binary"), 256)
    coded = F.base64(F.unhex(digest("r")))
    random = F.when(F.col("id") % 3 == 0, digest("h").substr(1, 40)).when(F.col("id") % 3 == 1, coded.substr(1, 40)).otherwise(F.regexp_replace(coded, "[+/=]", ""))
    found = texts.select(F.regexp_extract_all(F.coalesce("text", F.lit("")), F.lit("[A-Za-z]{2,}"), F.lit(0)).alias("w")).filter(F.size("w") > 0)
    groups = F.transform(F.sequence(F.lit(0), F.floor((F.size("w") - 1) / 4).cast("int")), lambda k: F.slice("w", k * 4 + 1, 4))
    words = found.select(F.explode(groups).alias("p")).select(F.transform("p", lambda x: F.lower(x)).alias("p"))
    h = F.xxhash64("p")
    style = F.pmod(h, F.lit(5))
    joined = lambda sep: F.array_join("p", sep)
    camel = F.concat(F.get("p", F.lit(0)), F.array_join(F.transform(F.slice("p", 2, 3), lambda x: F.initcap(x)), ""))
    number = F.pmod(F.shiftrightunsigned(h, 8), F.lit(3000)).cast("string")
    ordinary = F.when(style == 0, joined("_")).when(style == 1, camel).when(style == 2, F.upper(joined("_"))).when(style == 3, F.concat(joined("-"), F.lit("-"), number)).otherwise(F.concat(joined("/"), number))
    return ids.select(random.alias("token"), F.lit(True).alias("random")).union(words.select(ordinary.alias("token"), F.lit(False).alias("random")))


def train(labelled: DataFrame) -> list[int]:
    """The log-likelihood ratios of all pairs of characters, in thousandths, row by row.

    Rows with a null token or label and pairs with other characters take no part.
    """
    k = len(ALPHABET)
    pairs = labelled.filter("token IS NOT NULL AND random IS NOT NULL").select("random", "token", F.explode(F.sequence(F.lit(1), F.greatest(F.length("token") - 1, F.lit(1)))).alias("i"))
    place = lambda at: F.instr(F.lit(ALPHABET), F.substr("token", at, F.lit(1)))
    pairs = pairs.select("random", place(F.col("i")).alias("a"), F.when(F.length("token") > F.col("i"), place(F.col("i") + 1)).otherwise(0).alias("b")).filter("a > 0 AND b > 0")
    got = {(r.random, r.a, r.b): r.n for r in pairs.groupBy("random", "a", "b").agg(F.count(F.lit(1)).alias("n")).collect()}  # 2 k^2 rows at most
    out = []
    for a in range(1, k + 1):
        sums = {c: sum(got.get((c, a, b), 0) for b in range(1, k + 1)) + k for c in (True, False)}
        out += [round(1000 * math.log((got.get((True, a, b), 0) + 1) / sums[True] * sums[False] / (got.get((False, a, b), 0) + 1))) for b in range(1, k + 1)]
    return out


def bind(value: Column, use) -> Column:
    """``use`` of a value that is evaluated once."""
    return F.transform(F.array(value), use)[0]


def ratio(token: Column, model: list[int]) -> Column:
    """The mean log-likelihood ratio of a transition, in thousandths: over 0, the token looks random."""
    table = F.expr(f"array({','.join(map(str, model))})")
    k = len(ALPHABET)
    step = lambda a, b: F.when((a > 0) & (b > 0), F.element_at(table, F.greatest((a - 1) * k + b, F.lit(1)))).otherwise(F.lit(0))

    def mean(p: Column) -> Column:
        steps = F.zip_with(F.slice(p, 1, F.greatest(F.size(p) - 1, F.lit(0))), F.slice(p, 2, F.size(p)), step)
        return F.aggregate(steps, F.lit(0).cast("long"), lambda acc, x: acc + x) / F.greatest(F.size(p) - 1, F.lit(1))

    return bind(F.transform(F.split(token, ""), lambda c: F.instr(F.lit(ALPHABET), c)), mean)


def running(values: Column, op, zero: Column) -> Column:
    """``op`` over all values before each; in chunks, as an array that grows is copied."""

    def scan(xs: Column, start: Column) -> Column:
        begin = F.struct(start.alias("at"), F.array().cast("array<int>").alias("out"))
        return F.aggregate(xs, begin, lambda a, x: F.struct(op(a["at"], x).alias("at"), F.array_append(a["out"], a["at"]).alias("out")), lambda a: a["out"])

    def whole(v: Column) -> Column:
        chunks = F.transform(F.sequence(F.lit(0), F.floor((F.size(v) - 1) / CHUNK).cast("int")), lambda c: F.slice(v, c * CHUNK + 1, CHUNK))

        def together(cs: Column) -> Column:
            totals = F.transform(cs, lambda c: F.aggregate(c, zero, op))
            return F.flatten(F.zip_with(cs, scan(totals, zero), scan))

        return bind(chunks, together)

    none = F.array().cast("array<int>")
    return bind(values, lambda v: F.when(F.size(v) > 0, whole(v)).otherwise(none))


FOUND = "array<struct<start:int,match:string>>"


def placed(found: Column, gaps: Column) -> Column:
    """``array<struct<start,match>>`` from the matches of a pattern and the texts between them; places in code points from 0."""
    lengths = F.zip_with(F.slice(gaps, 1, F.size(found)), found, lambda g, m: F.length(g) + F.length(m))
    before = running(lengths, lambda a, x: a + x, F.lit(0))
    each = F.transform(F.arrays_zip(before.alias("at"), F.slice(gaps, 1, F.size(found)).alias("g"), found.alias("m")), lambda e: F.struct((e["at"] + F.length(e["g"])).alias("start"), e["m"].alias("match")))
    return F.when(F.size(found) > 0, each).otherwise(F.array()).cast(FOUND)


def _spans(found: Column, kind: int) -> Column:
    return F.transform(found, lambda e: F.struct(e["start"].alias("start"), F.lit(kind).alias("kind"), (e["start"] + F.length(e["match"])).alias("end"))).cast(SPAN)


def below(ordered: Column, x: Column) -> Column:
    """How many of the ordered values are less than x, by halving."""

    def half(a: Column, _: Column) -> Column:
        middle = F.floor((a["lo"] + a["hi"]) / 2).cast("int")
        less = F.get(ordered, middle) < x
        return F.when(a["lo"] >= a["hi"], a).otherwise(F.struct(F.when(less, middle + 1).otherwise(a["lo"]).alias("lo"), F.when(less, a["hi"]).otherwise(middle).alias("hi")))

    begin = F.struct(F.lit(0).alias("lo"), F.size(ordered).alias("hi"))
    return F.aggregate(F.sequence(F.lit(1), F.ceil(F.log2(F.size(ordered) + F.lit(1.0))).cast("int") + 1), begin, half, lambda a: a["lo"])


def scan(docs: DataFrame, model: list[int], threshold: int = 1000) -> DataFrame:
    """``doc_id, base, extra``: spans of the patterns and those that the models add, each in order."""
    patterns = {"a": ASSIGN, "k": ACCESS, "h": HEX, "t": TOKEN}
    d = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    empty = F.array().cast("array<string>")
    d = d.select("doc_id", "text", *[F.when(F.col("text").rlike(p), F.regexp_extract_all("text", F.lit(p), F.lit(0))).otherwise(empty).alias(c) for c, p in patterns.items()])
    d = d.select("doc_id", *patterns, *[F.when(F.size(c) > 0, F.split("text", p, -1)).otherwise(empty).alias(f"{c}_gaps") for c, p in patterns.items()])
    d = d.select("doc_id", *[placed(F.col(c), F.col(f"{c}_gaps")).alias(c) for c in patterns])
    value = lambda m: F.regexp_extract(m, ASSIGN, 2)
    assign = F.filter("a", lambda e: F.length(value(e["match"])) >= LEAST_ASSIGN)
    access = F.filter("k", lambda e: F.length(e["match"]) >= LEAST_ACCESS)
    base = F.array_sort(F.concat(_spans(assign, 0), _spans(access, 1), _spans(F.col("h"), 2)))
    d = d.select("doc_id", "t", base.alias("base"))
    # of the base spans in order: where each begins, and the farthest end up to it
    ends = F.transform("base", lambda b: b["end"])
    farthest = F.zip_with(running(ends, lambda a, x: F.greatest(a, x), F.lit(0)), ends, lambda a, x: F.greatest(a, x))
    d = d.select("doc_id", "t", "base", F.transform("base", lambda b: b["start"]).alias("starts"), farthest.alias("farthest"))
    free = lambda start, end: bind(below(F.col("starts"), end), lambda i: (i == 0) | (F.get("farthest", i - 1) <= start))
    looks = lambda m: (F.length(m) >= LEAST_PIECE) & m.rlike("[0-9]") & m.rlike("[A-Za-z]") & (ratio(m, model) > threshold)
    span = lambda start, m: F.struct(start.alias("start"), F.lit(3).alias("kind"), (start + F.length(m)).alias("end"))

    def pieces(e: Column) -> Column:
        def of(ps: Column) -> Column:
            at = running(F.transform(ps, lambda p: F.length(p) + 1), lambda a, x: a + x, F.lit(0))
            each = F.filter(F.arrays_zip(at.alias("at"), ps.alias("p")), lambda x: (F.length(x["p"]) >= LEAST_PIECE) & free(e["start"] + x["at"], e["start"] + x["at"] + F.length(x["p"])))
            return F.transform(F.filter(each, lambda x: looks(x["p"])), lambda x: span(e["start"] + x["at"], x["p"]))

        return bind(F.split(e["match"], PIECE, -1), of).cast(SPAN)

    mixed = lambda m: m.rlike("[0-9]") & m.rlike("[A-Za-z]")
    whole = lambda e: free(e["start"], e["start"] + F.length(e["match"])) & looks(e["match"])
    extra = F.flatten(F.transform(F.filter("t", lambda e: mixed(e["match"])), lambda e: F.when(whole(e), F.array(span(e["start"], e["match"])).cast(SPAN)).otherwise(pieces(e))))
    return d.select("doc_id", "base", F.when(F.size("t") > 0, extra).otherwise(F.array()).cast(SPAN).alias("extra"))


def spans_text(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"].cast("string"), s["end"].cast("string"))), ",")


def secrets_table(docs: DataFrame, threshold: int = 1000, labelled: DataFrame | None = None) -> DataFrame:
    """``doc_id, n_assign, n_access, n_hex, n_random, base_sha256, spans`` for every row.

    Without ``labelled`` (``token, random``) the samples are made from the words of ``docs``.
    """
    model = train(samples(docs) if labelled is None else labelled)
    found = scan(docs, model, threshold)
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long")
    return found.select(
        "doc_id", count(0).alias("n_assign"), count(1).alias("n_access"), count(2).alias("n_hex"), F.size("extra").cast("long").alias("n_random"),
        F.sha2(spans_text(F.col("base")).cast("binary"), 256).alias("base_sha256"), spans_text(F.array_sort(F.concat("base", "extra"))).alias("spans"),
    )
