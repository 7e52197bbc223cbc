"""Benchmark decontamination as a prefix-filtered set join.

An item is cut into windows of ``window`` words; a window is the set of its
shingles of ``SHINGLE`` words (a shorter window is one shingle). A window
occurs in a document only if all its shingles do, so its prefix under any
order is one shingle.

1. One scan of the documents turns words into shingle hashes and keeps the
   positions of those that occur in the benchmark (a broadcast semi-join in the
   same generated stage, after which everything is as small as the overlap),
   each with the words around it.
2. Counts of these over all documents order shingles by rarity; each window's
   prefix is its rarest shingle.
3. Positions are joined with prefixes by shingle. The positional bound is that
   the window's start, from the prefix's place in it, lies at or after the
   document's first word, and the length bound that its end is not past the
   last.
4. Candidates are verified word by word.

Only DataFrame functions are used. The lookup set has one hash for each
shingle of the benchmark; over ``max_lookup`` of them, hashes are cut to as
many bits as keep the set within that bound, which passes more positions on to
the join, never fewer. Whether a document is kept by ``clean`` depends on its
text alone, so rows go by their text's hash: ids may be null or shared.

Defined cases: a null text has no words; a null ``doc_id`` is a document like
any other, and repeated rows are documents of their own; items without words
have no windows; a null ``item_id`` marks words as hit but isn't listed; items
that share an id are one; an empty table, of documents or items, gives no hits;
further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, cut, scratch, sha256

WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
SHINGLE = 5
MAX_LOOKUP = 1_000_000
#: Rows up to which the benchmark's side of a join is broadcast; over it Spark joins by shuffle.
BROADCAST_ROWS = 200_000


def words(text: Column) -> Column:
    return F.regexp_extract_all(ascii_lower(F.coalesce(text, F.lit(""))), F.lit(WORD), F.lit(0))


def shingle_hashes(w: Column, size: int) -> Column:
    """The hash of each run of ``size`` words, by position."""
    last = F.size(w) - size + 1
    return F.when(last >= 1, F.transform(F.sequence(F.lit(1), F.greatest(last, F.lit(1))), lambda i: F.xxhash64(F.slice(w, i, size)))).otherwise(F.array().cast("array<long>"))


def windows(items: DataFrame, window: int = 10) -> DataFrame:
    """``window_id, w, n, items, shingles``: distinct windows with their words, items and shingle hashes."""
    w = items.select("item_id", words(F.col("text")).alias("all")).filter(F.size("all") > 0)
    starts = F.sequence(F.lit(1), F.greatest(F.size("all") - window + 1, F.lit(1)))
    each = w.select("item_id", F.explode(F.transform(starts, lambda i: F.slice("all", i, window))).alias("w"))
    each = each.groupBy("w").agg(F.collect_set("item_id").alias("items"))
    each = each.select(F.monotonically_increasing_id().alias("window_id"), "w", F.size("w").alias("n"), "items")
    grams = F.coalesce(*[F.when(F.least(F.col("n"), F.lit(SHINGLE)) == k, shingle_hashes(F.col("w"), k)) for k in range(1, SHINGLE + 1)])
    return each.withColumn("shingles", grams).withColumn("size", F.least(F.col("n"), F.lit(SHINGLE)))


def around(size: Column, reach: Column) -> Column:
    """The words of a place as far as any window that holds its shingle reaches."""
    return F.slice("w", F.greatest(F.col("p") - reach, F.lit(1)), F.least(F.col("p") - 1, reach) + size + reach)


def positions(docs: DataFrame, known: DataFrame, sizes: list[int], bits: int, window: int) -> DataFrame:
    """``row, doc_id, n_words, p, size, h, around``: the places of benchmark shingles; and for each document a place 0.

    Words are exploded, hashed with those that follow them and looked up in one
    generated stage; what isn't in ``known`` (hashes cut to ``bits``) never leaves it.
    """
    named = docs.select(F.monotonically_increasing_id().alias("row"), "doc_id", words(F.col("text")).alias("w"))
    each = named.select("row", "doc_id", "w", F.size("w").alias("n_words"), F.posexplode(F.concat(F.array(F.lit("")), "w")).alias("p", "word"))
    after = [F.get("w", F.col("p") + k) for k in range(max(sizes, default=1) - 1)]
    hashes = [F.when((F.col("p") > 0) & (F.col("p") + size - 1 <= F.col("n_words")), F.xxhash64("word", *after[: size - 1])) for size in sizes]
    if len(sizes) == 1:
        each = each.select("row", "doc_id", "w", "n_words", "p", F.lit(sizes[0]).alias("size"), hashes[0].alias("h"))
    else:
        of_size = F.explode(F.array(*[F.struct(F.lit(size).alias("size"), h.alias("h")) for size, h in zip(sizes or [1], hashes or [F.lit(None).cast("long")], strict=True)]))
        each = each.select("row", "doc_id", "w", "n_words", "p", of_size.alias("s")).select("row", "doc_id", "w", "n_words", "p", "s.size", "s.h")
        each = each.filter((F.col("p") > 0) | (F.col("size") == (sizes or [1])[0]))
    low = F.col("h") if bits == 64 else F.col("h").bitwiseAND(F.lit((1 << bits) - 1))
    each = each.withColumn("key", F.when(F.col("p") == 0, F.lit(-1).cast("long")).otherwise(low))
    known = known.select(low.alias("key")).union(docs.sparkSession.range(1).select(F.lit(-1).cast("long"))).distinct()
    found = each.join(F.broadcast(known), "key", "left_semi")  # a bounded number of longs
    return found.select("row", "doc_id", F.col("n_words").cast("long").alias("n_words"), "p", "size", "h", F.when(F.col("p") > 0, around(F.col("size"), window - F.col("size"))).alias("around"))


def occurrences(docs: DataFrame, items: DataFrame, window: int = 10, max_lookup: int = MAX_LOOKUP) -> tuple[DataFrame, DataFrame]:
    """All rows as ``row, doc_id, n_words``, and where windows occur: ``row, start, n, items`` (start from 1)."""
    wins = cut(windows(items, window), "windows")
    known = cut(wins.select("size", F.explode("shingles").alias("h")).distinct(), "shingles")
    by_size = {r["size"]: r.n for r in known.groupBy("size").agg(F.count(F.lit(1)).alias("n")).collect()}  # SHINGLE rows at most
    n = sum(by_size.values())
    bits = 64 if n <= max_lookup else max_lookup.bit_length() - 1
    at = cut(positions(docs, known, sorted(by_size), bits, window), "positions")
    each = at.filter("p > 0").drop("doc_id")
    small = n <= BROADCAST_ROWS
    hint = F.broadcast if small else (lambda d: d)
    spots = each.join(hint(known), ["size", "h"], "left_semi") if bits < 64 else each
    counts = spots.groupBy("size", "h").agg(F.count(F.lit(1)).alias("times"))
    grams = wins.select("window_id", "size", F.posexplode("shingles").alias("offset", "h"))
    ranked = grams.join(hint(counts), ["size", "h"], "left").withColumn("times", F.coalesce("times", F.lit(0)))
    rarest = ranked.groupBy("window_id").agg(F.min(F.struct("times", "h", "offset", "size")).alias("m")).filter("m.times > 0")
    prefixes = rarest.select("window_id", "m.offset", "m.h", "m.size").join(hint(wins.select("window_id", "w", "n", "items")), "window_id")
    cand = each.join(hint(prefixes), ["size", "h"])
    cand = cand.withColumn("start", F.col("p") - F.col("offset")).filter("start >= 1 AND start + n - 1 <= n_words")
    reach = F.lit(window) - F.col("size")
    first = F.col("p") - F.least(F.col("p") - 1, reach)
    same = F.slice("around", F.col("start") - first + 1, F.col("n")) == F.col("w")
    return at.filter("p = 0").select("row", "doc_id", "n_words"), cand.filter(same).select("row", "start", "n", "items")


def contamination(docs: DataFrame, items: DataFrame, window: int = 10, max_lookup: int = MAX_LOOKUP) -> DataFrame:
    """``doc_id, n_words, n_hit, n_items, items, contaminated`` for every row of ``docs``."""
    with scratch(docs.sparkSession):
        return cut(by_document(*occurrences(docs, items, window, max_lookup)), "contamination", keep=True)


def by_document(rows: DataFrame, found: DataFrame) -> DataFrame:
    by_row = found.groupBy("row").agg(F.array_sort(F.collect_set(F.struct("start", "n"))).alias("spans"), F.array_distinct(F.flatten(F.collect_set("items"))).alias("items"))
    # spans in order of start: each adds the words after the end reached so far
    zero = F.struct(F.lit(0).cast("long").alias("hit"), F.lit(0).alias("end"))
    total = F.aggregate("spans", zero, lambda a, s: F.struct(
        (a["hit"] + F.greatest(s["start"] + s["n"] - 1 - F.greatest(a["end"], s["start"] - 1), F.lit(0))).cast("long").alias("hit"),
        F.greatest(a["end"], s["start"] + s["n"] - 1).alias("end"),
    ), lambda a: a["hit"])
    by_row = by_row.select("row", total.alias("n_hit"), F.array_sort(F.transform("items", lambda i: i.cast("string"))).alias("items"))
    none = F.array().cast("array<string>")
    out = rows.join(by_row, "row", "left").select("doc_id", "n_words", F.coalesce("n_hit", F.lit(0).cast("long")).alias("n_hit"), F.coalesce("items", none).alias("items"))
    return out.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), "items", (F.col("n_hit") > 0).alias("contaminated"))


def clean(docs: DataFrame, items: DataFrame, window: int = 10) -> DataFrame:
    """The rows of ``docs`` in which no window occurs; same columns.

    Whether one occurs depends on the text alone, so rows go by their text's
    hash: ids may be null or shared.
    """
    cols = [F.col(f"`{c}`") for c in docs.columns]
    digest = sha256(F.coalesce(F.col("text"), F.lit("")))
    with scratch(docs.sparkSession):
        rows, found = occurrences(docs.select(digest.alias("doc_id"), "text"), items, window)
        hit = rows.join(found.select("row").distinct(), "row", "left_semi").select(F.col("doc_id").alias("__hit")).distinct()
        hit = cut(hit, "contaminated", keep=True)
    hit = F.broadcast(hit) if hit.count() <= BROADCAST_ROWS else hit
    return docs.join(hit, digest == F.col("__hit"), "left_anti").select(*cols)
