"""Plain Python versions of the operators, for comparison."""

import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict
from itertools import groupby

import xxhash

SPACE = " \t\n\v\f\r"
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def sha(s):
    return hashlib.sha256(s.encode()).hexdigest()


def chat(rows):
    out = {}
    key = lambda r: (r[0] is not None, r[0] or 0)
    for cid, turns in groupby(sorted(rows, key=lambda r: (key(r), r[1] is not None, r[1] or 0, r[2] or "", r[3] or "")), key=lambda r: r[0]):
        turns = [(r[2] or "", r[3] or "") for r in turns]
        loss = "".join(t for r, t in turns if r == "assistant")
        out[cid] = (len(turns), sha("".join(f"{r}\n{t}\n" for r, t in turns)), len(loss), sha(loss))
    return out


def line_dedup(docs):
    first, last = {}, {}
    for i, t in docs:
        for line in (t or "").split("\n"):
            k = line.strip(SPACE).translate(LOWER)
            if len(k) >= 10:
                i2 = 2**63 - 1 if i is None else i
                first[k], last[k] = min(first.get(k, i2), i2), max(last.get(k, i2), i2)
    out = []
    for i, t in docs:
        lines = (t or "").split("\n")
        i2 = 2**63 - 1 if i is None else i
        keys = [x.strip(SPACE).translate(LOWER) for x in lines]
        kept = [x for x, k in zip(lines, keys) if not (len(k) >= 10 and first[k] < last[k] and first[k] < i2)]
        out.append((i, len(lines), len(lines) - len(kept), sha("\n".join(kept))))
    return out


def jump(key, n):
    b, j = -1, 0
    key &= 2**64 - 1
    while j < n:
        b = j
        key = (key * 2862933555777941757 + 1) % 2**64
        j = int((b + 1) * (float(1 << 31) / float((key >> 33) + 1)))
    return b


def shards(docs):
    out = []
    for i, t in docs:
        b = (t or "").encode()
        k = -1 if i is None else i
        out.append((i, len(b) + 1, zlib.crc32(b), jump(k, 16), jump(k, 17)))
    return out


def fingerprint(t, shingle=4):
    words = [w for w in re.split(r"[\x20\x09-\x0D]+", (t or "").translate(LOWER)) if w]
    if not words:
        return 0
    grams = [" ".join(words[i : i + shingle]) for i in range(max(1, len(words) - shingle + 1))]
    hs = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def near_duplicates(docs, distance=4):
    fps = [(i, fingerprint(t)) for i, t in docs]
    distinct = sorted({f for _, f in fps})
    root = {f: f for f in distinct}

    def find(x):
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for a, x in enumerate(distinct):
        for y in distinct[a + 1 :]:
            if (x ^ y).bit_count() <= distance:
                root[find(x)] = find(y)
    least = {}
    for i, f in fps:
        if i is not None:
            least[find(f)] = min(least.get(find(f), i), i)
    return [(i, f"{f:016x}", least.get(find(f))) for i, f in fps]


WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def words(t):
    return WORD.findall((t or "").translate(LOWER))


def decontam(docs, items, window=10):
    wins = defaultdict(set)
    for item, t in items:
        w = words(t)
        for s in range(max(1, len(w) - window + 1)) if w else ():
            wins[tuple(w[s : s + window])].add(item)
    sizes = {len(w) for w in wins}
    out = []
    for i, t in docs:
        w = words(t)
        hit, found = set(), set()
        for n in sizes:
            for s in range(len(w) - n + 1):
                if (x := tuple(w[s : s + n])) in wins:
                    hit |= set(range(s, s + n))
                    found |= wins[x]
        found.discard(None)
        out.append((i, len(w), len(hit), len(found), sha(",".join(sorted(map(str, found)))), bool(hit)))
    return out


ASSIGN = re.compile(r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")


def secrets(docs):
    out = []
    for i, t in docs:
        t = t or ""
        spans = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(t) if len(m[2]) >= 8]
        spans += [(m.start(), 1, m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", t) if len(m[0]) >= 16]
        spans += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9a-f]+", t) if len(m[0]) >= 32]
        spans.sort()
        n = [sum(k == x for _, k, _ in spans) for x in range(3)]
        out.append((i, *n, sha(",".join(f"{('assign', 'access', 'hex')[k]}:{s}:{e}" for s, k, e in spans))))
    return out


def quality(text, model, features):
    """The statistics of a text by their definitions, and the score of a model of rules."""
    text = (text or "").encode()
    words, lines = re.findall(rb"[^ \t\n\v\f\r]+", text), re.split(rb"\n", text)
    n, m, k = max(1, len(text)), max(1, len(words)), len(lines)
    chars = Counter(text)
    share = lambda test: sum(v for c, v in chars.items() if test(chr(c))) / n
    stops = ".,;:!?"
    symbol = lambda c: "!" <= c <= "~" and not c.isalnum() and c not in stops
    blank = lambda c: c in " \t\n\v\f\r"
    kinds = Counter(words)
    got = {
        "chars": len(text), "words": len(words), "lines": k, "word_length": (len(text) - share(blank) * n) / m, "line_words": len(words) / k,
        "distinct_words": len(kinds) / m, "distinct_lines": len(set(lines)) / k, "top_word": max(kinds.values(), default=0) / m, "repeats": sum(a == b for a, b in zip(words, words[1:])) / m,
        "upper": share(lambda c: "A" <= c <= "Z"), "digits": share(lambda c: "0" <= c <= "9"), "spaces": share(blank), "symbols": share(symbol), "stops": share(lambda c: c in stops),
        "upper_words": sum(w.isupper() and len(w) > 1 for w in words) / m, "symbol_words": sum(any(symbol(chr(c)) for c in w) for w in kinds) / max(1, len(kinds)),
        "bars": text.count(b"|") / m, "long_words": sum(len(w) > 20 for w in words) / m,
    }
    f = [got[name] for name in features]
    rules, z = model
    for rule, weight in rules:
        if all((f[i] <= bound) == at_most for i, at_most, bound in rule):
            z += weight
    return f, 1 / (1 + math.exp(-z))


def secret_spans(docs, model, alphabet, threshold=1000):
    """All spans of each text: those of the patterns, and those that a table of ratios of character pairs adds."""

    def looks(m):
        if len(m) < 20 or not re.search("[0-9]", m) or not re.search("[A-Za-z]", m):
            return False
        steps = [model[alphabet.index(a) * len(alphabet) + alphabet.index(b)] for a, b in zip(m, m[1:])]
        return sum(steps) / len(steps) > threshold

    out = []
    for i, t in docs:
        t = t or ""
        base = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(t) if len(m[2]) >= 8]
        base += [(m.start(), 1, m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", t) if len(m[0]) >= 16]
        base += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9a-f]+", t) if len(m[0]) >= 32]
        free = lambda a, b: not any(s < b and a < e for s, _, e in base)  # noqa: E731,B023
        extra = []
        for m in re.finditer(r"[A-Za-z0-9+/_=-]{20,}", t):
            if free(*m.span()) and looks(m[0]):
                extra.append((m.start(), 3, m.end()))
            else:
                extra += [(m.start() + p.start(), 3, m.start() + p.end()) for p in re.finditer(r"[^=/_-]+", m[0]) if free(m.start() + p.start(), m.start() + p.end()) and looks(p[0])]
        out.append((i, ",".join(f"{('assign', 'access', 'hex', 'random')[k]}:{s}:{e}" for s, k, e in sorted(base + extra))))
    return out


def mix(docs):
    sizes = [(i, s, len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))) for i, t, s in docs]
    by = defaultdict(int)
    for _, s, n in sizes:
        by[s] += n
    order = sorted(by, key=lambda s: (s is None, (s or "").encode()))
    weight = {s: (5, 2, 1)[k % 3] for k, s in enumerate(order)}
    total, target, free = sum(by.values()), {}, set(order)
    left = total
    while free:
        unit = left / sum(weight[s] for s in free)
        over = {s for s in free if unit * weight[s] >= 3 * by[s]}
        if not over:
            target |= {s: unit * weight[s] for s in free}
            break
        for s in over:
            target[s] = 3.0 * by[s]
            left -= target[s]
        free -= over
    return sizes, dict(by), target
