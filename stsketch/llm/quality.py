"""Quality classifier: a sparse ensemble of rules from trees.

1. Statistics of whole texts (``FEATURES``), in one pass.
2. On at most ``sample_rows`` labelled documents (a documented bound, taken by
   a hash of the id) boosted trees are grown; each path from a root to a node is
   a rule, a conjunction of bounds on statistics.
3. A lasso logistic regression on the rules, along a path of penalties, keeps
   few of them; the penalty is chosen on a part of the sample.
4. The rules are compiled into one column expression over the statistics: a
   fold of a literal table of rules, whose plan doesn't grow with their number.

Labels come only from rows whose CRC-32 of the id's text leaves a remainder
modulo ``FOLDS``; the rest is held out. Labels, language, source and id are not
inputs of a score.

Defined cases: a null text is empty and is scored like any other; a null
``doc_id`` is no labelled row and isn't held out; an id with several labels
takes the lowest; null labels are left out; repeated rows stay; without labels
of both kinds the score is the share of label 1, or 0.5; an empty table gives
an empty result; further columns stay, those named as results are replaced.
"""

from __future__ import annotations

from collections import Counter
from operator import eq

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType

from .common import limit_batches

FOLDS = 5
THRESHOLD = 0.3
FEATURES = (
    "chars", "words", "lines", "word_length", "line_words", "distinct_words", "distinct_lines", "top_word", "repeats",
    "upper", "digits", "spaces", "symbols", "stops", "upper_words", "symbol_words", "bars", "long_words",
)
UPPER, DIGITS, BLANK = bytes(range(65, 91)), bytes(range(48, 58)), b" \t\n\v\f\r"
STOPS = b".,;:!?"
SYMBOLS = bytes(c for c in range(33, 127) if not chr(c).isalnum() and c not in STOPS)


def statistics(text: bytes) -> list[float]:
    """The statistics of one text; shares are of its bytes, words or lines."""
    n = max(1, len(text))
    words, lines = text.split(), text.split(b"\n")
    m, k = max(1, len(words)), len(lines)
    share = lambda chars: (len(text) - len(text.translate(None, chars))) / n
    counts = Counter(words)
    clean = sum(len(w.translate(None, SYMBOLS)) == len(w) for w in counts)
    return [
        float(len(text)), float(len(words)), float(k), (len(text) - share(BLANK) * n) / m, len(words) / k,
        len(counts) / m, len(set(lines)) / k, max(counts.values(), default=0) / m, sum(map(eq, words, words[1:])) / m,
        share(UPPER), share(DIGITS), share(BLANK), share(SYMBOLS), share(STOPS),
        sum(c for w, c in counts.items() if w.isupper() and len(w) > 1) / m, (len(counts) - clean) / max(1, len(counts)), text.count(b"|") / m, sum(c for w, c in counts.items() if len(w) > 20) / m,
    ]


def with_statistics(docs: DataFrame) -> DataFrame:
    """Adds ``__f``, the array of statistics; the text isn't sent back."""
    limit_batches(docs.sparkSession)

    @F.pandas_udf(ArrayType(DoubleType()))
    def run(texts):  # noqa: ANN001, ANN202
        return texts.map(statistics)

    return docs.withColumn("__f", run(F.coalesce("text", F.lit("")).cast("binary")))


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % FOLDS == 0, F.lit(False))


def labelled_sample(docs: DataFrame, labels: DataFrame, sample_rows: int) -> tuple[np.ndarray, np.ndarray]:
    """Statistics and labels of at most ``sample_rows`` labelled documents that aren't held out."""
    l = labels.filter("quality IS NOT NULL AND doc_id IS NOT NULL").filter(~held_out(F.col("doc_id")))
    l = l.groupBy("doc_id").agg(F.min("quality").alias("quality"))
    l = l.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample_rows).select(F.col("doc_id").alias("l_id"), "quality")
    rows = docs.select("doc_id", "text").join(F.broadcast(l), F.col("doc_id") == F.col("l_id"))  # sample_rows ids at most
    got = with_statistics(rows).select("doc_id", "__f", "quality").orderBy("doc_id", "__f").limit(2 * sample_rows).toArrow()
    x = np.asarray(got.column("__f").combine_chunks().flatten()).reshape(-1, len(FEATURES)) if len(got) else np.zeros((0, len(FEATURES)))
    return x, got.column("quality").to_numpy().astype(float)


Rule = tuple[tuple[int, bool, float], ...]  # statistic, at most (else over), bound


def grow(x: np.ndarray, codes: np.ndarray, cuts: list[np.ndarray], g: np.ndarray, h: np.ndarray, rows: np.ndarray, depth: int, path: Rule, rules: dict[Rule, None], least: int) -> list[tuple[np.ndarray, float]]:
    """A regression tree on gradients; adds its paths to ``rules``, returns its leaves."""
    if path:
        rules[path] = None
    if depth and len(rows) >= 2 * least:
        best = (1e-9, -1, -1)
        gs, hs = g[rows], h[rows]
        whole = gs.sum() ** 2 / (hs.sum() + 1)
        for f, c in enumerate(cuts):
            if not len(c):
                continue
            k = codes[rows, f]
            size = len(c) + 1
            cg, ch, cn = (np.cumsum(np.bincount(k, w, size))[:-1] for w in (gs, hs, np.ones(len(rows))))
            gain = cg**2 / (ch + 1) + (gs.sum() - cg) ** 2 / (hs.sum() - ch + 1) - whole
            gain[(cn < least) | (len(rows) - cn < least)] = -1
            j = int(np.argmax(gain))
            if gain[j] > best[0]:
                best = (gain[j], f, j)
        _, f, j = best
        if f >= 0:
            left = codes[rows, f] <= j
            return [
                leaf
                for side, at_most in ((left, True), (~left, False))
                for leaf in grow(x, codes, cuts, g, h, rows[side], depth - 1, (*path, (f, at_most, float(cuts[f][j]))), rules, least)
            ]
    return [(rows, -g[rows].sum() / (h[rows].sum() + 1))]


def tree_rules(x: np.ndarray, y: np.ndarray, trees: int, depth: int, rate: float, bins: int, least: int) -> list[Rule]:
    cuts = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, bins + 1)[1:-1])) for f in range(x.shape[1])]
    cuts = [c[c < x[:, f].max()] for f, c in enumerate(cuts)]
    codes = np.stack([np.searchsorted(c, x[:, f], side="left") for f, c in enumerate(cuts)], axis=1)
    score = np.full(len(y), np.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6)))
    rules: dict[Rule, None] = {}
    for _ in range(trees):
        p = 1 / (1 + np.exp(-score))
        for rows, step in grow(x, codes, cuts, p - y, p * (1 - p), np.arange(len(y)), depth, (), rules, least):
            score[rows] += rate * step
    return list(rules)


def holds(rule: Rule, x: np.ndarray) -> np.ndarray:
    out = np.ones(len(x), bool)
    for f, at_most, bound in rule:
        out &= (x[:, f] <= bound) == at_most
    return out


def patterns(m: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The distinct rows of a 0/1 matrix, how often each stands, and with how many labels of 1."""
    _, first, which = np.unique(np.packbits(m, axis=1), axis=0, return_index=True, return_inverse=True)
    which = which.reshape(-1)
    return m[first].astype(np.float32), np.bincount(which, minlength=len(first)).astype(np.float32), np.bincount(which, y, len(first)).astype(np.float32)


def lasso(m: np.ndarray, times: np.ndarray, hits: np.ndarray, penalty: float, w: np.ndarray, b: float, rounds: int) -> tuple[np.ndarray, float]:
    """Logistic regression with an L1 penalty by accelerated proximal gradient steps."""
    n = times.sum()
    step = np.float32(4.0 / (1.0 + (times @ (m.sum(axis=1) + 1)) / n))
    v, vb, t = w.copy(), b, 1.0
    for _ in range(rounds):
        r = (times / (1 + np.exp(-(m @ v + np.float32(vb)))) - hits) / n
        nw = v - step * (m.T @ r)
        nw = np.sign(nw) * np.maximum(np.abs(nw) - step * np.float32(penalty), 0)
        nb = vb - float(step) * float(r.sum())
        nt = (1 + np.sqrt(1 + 4 * t * t)) / 2
        v, vb = nw + np.float32((t - 1) / nt) * (nw - w), nb + (t - 1) / nt * (nb - b)
        w, b, t = nw, nb, nt
    return w, b


def log_loss(m: np.ndarray, times: np.ndarray, hits: np.ndarray, w: np.ndarray, b: float) -> float:
    z = m @ w + np.float32(b)
    return float((times @ np.logaddexp(0, z) - hits @ z) / times.sum())


Model = tuple[list[tuple[Rule, float]], float]


def fit_rules(x: np.ndarray, y: np.ndarray, trees: int = 40, depth: int = 3, rate: float = 0.3, bins: int = 32, least: int = 10, most: int = 400) -> Model:
    """Weighted rules and an intercept; rules are kept in scaled form, so a weight is for the rule as it is."""
    if not len(y) or y.min() == y.max():
        share = float(np.clip(y.mean(), 1e-3, 1 - 1e-3)) if len(y) else 0.5
        return [], float(np.log(share / (1 - share)))
    rules = tree_rules(x, y, trees, depth, rate, bins, least)[:most]
    m = np.stack([holds(r, x) for r in rules], axis=1) if rules else np.zeros((len(y), 0), bool)
    _, unique = np.unique(np.packbits(m, axis=0), axis=1, return_index=True)
    rules = [rules[i] for i in sorted(unique)]
    m = m[:, sorted(unique)]
    test = np.arange(len(y)) % 5 == 0
    train, check, whole = patterns(m[~test], y[~test]), patterns(m[test], y[test]), patterns(m, y)
    b0 = float(np.log(y.mean() / (1 - y.mean())))
    top = float(np.abs(whole[0].T @ (whole[1] * y.mean() - whole[2])).max() / len(y)) if rules else 0.0
    path = top * np.geomspace(0.5, 0.0005, 8)
    none = np.zeros(len(rules), np.float32)
    w, b, best = none, b0, (np.inf, path[0])
    for penalty in path:
        w, b = lasso(*train, penalty, w, b, 150)
        loss = log_loss(*check, w, b)
        if loss < best[0] * 0.995:
            best = (loss, penalty)
    w, b = none, b0
    for penalty in path[path >= best[1]]:
        w, b = lasso(*whole, penalty, w, b, 250)
    return [(r, float(v)) for r, v in zip(rules, w, strict=True) if v], float(b)


def compiled(model: Model, f: Column) -> Column:
    """The score as a column expression over the array of statistics.

    The rules are one literal, folded in their order: a tree of terms, which is
    copied at each step of planning, takes the driver some hundred MB.
    """
    rules, intercept = model
    z = F.lit(intercept)
    if rules:
        tests = lambda rule: ", ".join(f"struct({k} AS k, {bool(at_most)} AS at_most, {float(bound)!r}D AS bound)" for k, at_most, bound in rule)
        listed = F.expr("array(" + ", ".join(f"struct({float(w)!r}D AS w, array({tests(rule)}) AS tests)" for rule, w in rules) + ")")
        held = lambda rule: F.forall(rule["tests"], lambda t: (F.get(f, t["k"]) <= t["bound"]) == t["at_most"])
        z = F.aggregate(listed, z, lambda s, rule: s + F.when(held(rule), rule["w"]).otherwise(F.lit(0.0)))
    return F.lit(1.0) / (F.lit(1.0) + F.exp(-z))


def describe(model: Model) -> list[str]:
    rules, intercept = model
    return [f"{intercept:+.4f}", *(f"{w:+.4f} if " + " and ".join(f"{FEATURES[k]} {'<=' if a else '>'} {c:.6g}" for k, a, c in r) for r, w in rules)]


def fit(docs: DataFrame, labels: DataFrame, sample_rows: int = 20_000, **params) -> Model:
    return fit_rules(*labelled_sample(docs, labels, sample_rows), **params)


def score(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """``docs`` with ``held_out``, ``score`` and ``predicted``."""
    docs = docs.select(*[F.col(f"`{c}`") for c in docs.columns if c not in ("held_out", "score", "predicted")])
    out = with_statistics(docs).withColumn("score", compiled(model, F.col("__f"))).drop("__f")
    return out.withColumn("held_out", held_out(F.col("doc_id"))).withColumn("predicted", F.when(F.col("score") >= threshold, 1).otherwise(0))


def keep_good(docs: DataFrame, labels: DataFrame, **params) -> DataFrame:
    """The rows of ``docs`` that the classifier doesn't reject; same columns."""
    cols = [F.col(f"`{c}`") for c in docs.columns]
    flagged = with_statistics(docs)
    return flagged.filter(compiled(fit(docs, labels, **params), F.col("__f")) >= THRESHOLD).select(*cols)
