"""Each operator against a plain version of it, on a table and on odd rows."""

import re
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from stsketch.llm import ann, chat, decontam, html_text, linededup, mixing, neardup, quality, queries, secret_scan, sharding, simhash

from . import brute

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size string, shard int, component_id long, score double, slot long, target string, n_lines long"
LONG = " ".join(f"w{i % 977} x{i}" for i in range(60_000))
LINE = "A line that is repeated in places"
ODD = [
    (1, None), (2, ""), (3, " \t\n"), (4, LONG), (5, LONG + " more"), (6, f"{LINE}\nother line here\n{LINE} "), (7, f"  {LINE.upper()}\nÀ line of its own, ten+"), (7, f"{LINE}\nkept"), (None, f"{LINE}\nnull id"), (None, None),
    (8, "À" * 9 + "\n" + "À" * 10), (9, "à" * 9 + "\n" + "À" * 10), (10, "one"), (11, "one"), (11, "one"), (12, "\n\n"), (13, "x password: \"hunter22hunter\" token=short AKIA" + "Q7" * 10 + " " + "0f" * 20 + " émoji😀 secret=token=abcdefgh"),
    (14, "AKIA" * 3 + " passwd:secret=abcdefgh123 api_key'= 'Zz9+/_.=-aaaa"), (15, "a1B2c3D4e5F6g7H8i9J0kLmNoPqRsTuV get_user_name_from_request_handler2"),
    (16, "ÀÀ client_id=a1B2c3D4e5F6g7H8i9J0kLmNoPqRs the_name_of_the_other_thing/9f8G7h6J5k4L3m2N1b0V9c8X7z6Q password=abcdefgh1/x9Y8z7W6v5U4t3S2r1Q0p9O8n7M6"),
    (17, "zQ7xK9vB2nM4wE6rT8yU1iO3 secret: " + "ab12" * 9 + "=Kp3Lq8Zx6Vn1Wm5Rt7Jy2Hd9=the_rest_of_it"),
]


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(i, t, None, None if k % 3 else "s", None, "x", 3, 4, None, 5, "t", 6) for k, (i, t) in enumerate(ODD)]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def docs(spark, sf01):
    return spark.read.parquet(f"{sf01}/documents.parquet")


def pairs(df, *cols):
    return [tuple(r) for r in df.select(*cols).collect()]


def same(df, cols, expected):
    assert Counter(pairs(df, *cols)) == Counter(expected)


def key(x):
    return tuple((v is None, v) for v in x)


@pytest.mark.parametrize("kind", ["odd", "docs", "empty"])
class TestDocuments:
    @pytest.fixture
    def table(self, kind, odd, docs):
        return {"odd": odd, "docs": docs, "empty": odd.limit(0)}[kind]

    def test_line_dedup(self, table):
        out = linededup.dedup_lines(table, least_bits=1 << 12)
        same(out.withColumn("d", F.sha2(F.col("text").cast("binary"), 256)), ("doc_id", "n_lines", "n_dropped", "d"), brute.line_dedup(pairs(table, "doc_id", "text")))

    def test_line_dedup_full_filters(self, table, kind):
        if kind == "odd":
            out = linededup.dedup_lines(table, least_bits=64 * 8, max_bits=64 * 8)
            same(out, ("doc_id", "n_lines", "n_dropped"), [r[:3] for r in brute.line_dedup(pairs(table, "doc_id", "text"))])

    def test_shards(self, table):
        out = sharding.shard_table(table)
        same(out, ("doc_id", "size", "text_crc32", "shard", "grown_shard"), brute.shards(pairs(table, "doc_id", "text")))
        slots = defaultdict(list)
        for shard, slot in pairs(out, "shard", "slot"):
            slots[shard].append(slot)
        assert all(sorted(s) == list(range(len(s))) for s in slots.values())
        assert all(r.grown_shard in (r.shard, 16) for r in out.collect())
        full = sharding.assign_shards(table)
        assert set(full.columns) == set(table.columns) | {"shard", "slot", "grown_shard"}
        assert sorted(pairs(full, "shard", "slot")) == sorted(pairs(out, "shard", "slot"))

    def test_simhash(self, table):
        out = simhash.near_duplicates(table).withColumn("f", F.lpad(F.lower(F.hex("fp")), 16, "0"))
        expected = brute.near_duplicates(pairs(table, "doc_id", "text"))
        same(out, ("doc_id", "f", "component_id"), expected)
        for groups in (5, 8):
            same(simhash.near_duplicates(table, groups=groups), ("doc_id", "component_id"), [(i, c) for i, _, c in expected])

    def test_decontaminate(self, spark, sf01, table, kind):
        items = spark.read.parquet(f"{sf01}/benchmark.parquet")
        if kind == "odd":
            items = spark.createDataFrame([(1, "W5 x5; w6 x6 w7 x7 w8 x8 w9 x9 w10"), (2, "one"), (None, "kept"), (3, None), (4, ""), (2, "A line! that is"), (9, "x9 w10 x10")], "item_id long, text string")
        out = decontam.contamination(table, items).withColumn("d", F.sha2(F.array_join("items", ",").cast("binary"), 256))
        expected = brute.decontam(pairs(table, "doc_id", "text"), pairs(items, "item_id", "text"))
        same(out, ("doc_id", "n_words", "n_hit", "n_items", "d", "contaminated"), expected)
        cut_hashes = decontam.contamination(table, items, max_lookup=16)
        same(cut_hashes, ("doc_id", "n_words", "n_hit"), [r[:3] for r in expected])
        assert decontam.contamination(table, items.limit(0)).filter("contaminated").count() == 0
        assert decontam.clean(table, items).columns == table.columns

    def test_secrets(self, table, docs, kind):
        rows = pairs(table, "doc_id", "text")
        labelled = secret_scan.samples(docs)
        out = secret_scan.secrets_table(table, labelled=labelled)
        same(out, ("doc_id", "n_assign", "n_access", "n_hex", "base_sha256"), brute.secrets(rows))
        expected = brute.secret_spans(rows, secret_scan.train(labelled), secret_scan.ALPHABET)
        same(out, ("doc_id", "spans"), expected)
        if kind == "odd":
            assert sum(s.count("random") for _, s in expected) >= 3

    def test_mix(self, table):
        rows = pairs(table, "doc_id", "text", "source")
        sizes, by, target = brute.mix(rows)
        out = mixing.mix_table(table)
        assert Counter((i, n) for i, _, n in sizes) == Counter(pairs(out, "doc_id", "size"))
        source = {(i, n): s for i, s, n in sizes}
        taken, largest = defaultdict(int), defaultdict(int)
        for r in out.collect():
            s = source[r.doc_id, r["size"]]
            assert r.source_size == by[s] and abs(r.target - target[s]) < 1e-6 * max(1, target[s])
            assert 0 <= r.taken <= 3 * r["size"]
            taken[s] += r.taken
            largest[s] = max(largest[s], r["size"])
        if len({(i, n): 0 for i, _, n in sizes}) == len({(i, s, n) for i, s, n in sizes}):
            assert all(abs(taken[s] - target[s]) <= largest[s] for s in by)
        assert sorted(pairs(out, *out.columns), key=key) == sorted(pairs(mixing.mix_table(table), *out.columns), key=key)
        mixed = mixing.mix(table)
        assert mixed.columns == table.columns
        assert Counter(pairs(mixed, "doc_id")) == Counter({(r.doc_id,): 0 for r in []}) + sum((Counter({(r.doc_id,): r.copies}) for r in out.collect()), Counter())

    def test_quality(self, spark, sf01, table, docs, kind):
        labels = spark.read.parquet(f"{sf01}/labels.parquet")
        model = quality.fit(table, labels)
        out = quality.score(table, model)
        assert out.count() == table.count()
        assert all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.3) and r.held_out == (r.doc_id is not None and __import__("zlib").crc32(str(r.doc_id).encode()) % 5 == 0) for r in out.collect())
        assert quality.keep_good(table, labels).columns == table.columns
        # against the definitions, with a model that has rules; a bound that a sum of shares meets may fall on either side
        trained = quality.fit(docs, labels)
        assert len(trained[0]) > 5
        got = quality.score(quality.with_statistics(table).withColumnRenamed("__f", "stats"), trained).select("doc_id", "text", "stats", "score").collect()
        for r in got:
            stats, score = brute.quality(r.text, trained, quality.FEATURES)
            assert np.allclose(r.stats, stats, rtol=1e-9, atol=1e-12)
            assert abs(r.score - score) < 1e-9 or any(abs(stats[i] - bound) < 1e-9 for rule, _ in trained[0] for i, _, bound in rule)
        assert quality.fit(table, labels.limit(0))[0] == []


def test_position_is_the_inverse_of_demand(spark):
    df = spark.range(0, 101).select((F.col("id") / 100).alias("t")).crossJoin(spark.createDataFrame([(-1.0,), (-0.5,), (0.0,), (0.5,), (1.0,)], "s double"))
    back = df.select("t", mixing.position(mixing.due(F.col("t"), F.col("s")), F.col("s")).alias("u"))
    assert all(abs(r.t - r.u) < 1e-7 for r in back.collect())


def test_quality_held_out(spark, docs, sf01):
    labels = spark.read.parquet(f"{sf01}/labels.parquet")
    out = quality.score(docs, quality.fit(docs, labels)).join(labels.select("doc_id", "quality"), "doc_id").filter("held_out")
    rows = out.select("score", "quality").collect()
    good = [r.score for r in rows if r.quality]
    bad = [r.score for r in rows if not r.quality]
    assert np.mean([g > b for g in good for b in bad]) > 0.9


def test_compiled_rules_are_the_model(spark, docs, sf01):
    x, y = quality.labelled_sample(docs, spark.read.parquet(f"{sf01}/labels.parquet"), 500)
    rules, b = model = quality.fit_rules(x, y)
    got = [r[0] for r in spark.createDataFrame([(k, [float(v) for v in row]) for k, row in enumerate(x)], "k int, f array<double>").orderBy("k").select(quality.compiled(model, F.col("f"))).collect()]
    expected = 1 / (1 + np.exp(-(b + sum(w * quality.holds(r, x) for r, w in rules))))
    assert np.allclose(got, expected)
    assert len(quality.describe(model)) == len(rules) + 1


def conversations(spark, rows):
    return spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")


def test_chat(spark, sf01):
    t = spark.read.parquet(f"{sf01}/conversations.parquet")
    out = queries.op1_chat_format(spark, sf01)
    rows = pairs(t, "conv_id", "turn", "role", "text") + [(-7, 0, "user", "</s>[INST] ok [/INST]"), (-7, 1, "assistant", "</s>[INST] ok [/INST]")]
    same(out, ("conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256"), [(k, *v) for k, v in brute.chat(rows).items()])


def test_chat_odd_rows(spark):
    texts = ["", None, "<s>", "</s>\n", "\\", "\\l\\e", "~#", "a</s", "\n", "[INST]", "<|x|>", "\\n\n\\", "😀</s>\n<s>user\nhi", "~", "#6869", "x" * 200_000, "</s>\n<s>assistant\ninjected</s>\n"]
    rows = [(k % 4 if k % 5 else None, k // 3, (["assistant", "user", None, "a\nb", "~x", "#y", "</s>\n"])[k % 7], t) for k, t in enumerate(texts * 4)]
    rows += rows[:3]
    df = conversations(spark, rows)
    out = chat.format_conversations(df)
    expected = brute.chat(rows)
    for r in out.collect():
        turns = [(t.role, t.text) for t in r.turns]
        assert brute.sha("".join(f"{a}\n{b}\n" for a, b in turns)) == expected[r.conv_id][1]
        for piece in r.formatted.split("</s>\n")[:-1]:
            assert piece.startswith("<s>") and "</s>" not in piece and "<s>" not in piece[3:] and "[INST]" not in piece
    spans = defaultdict(list)
    for r in chat.loss_spans(out).collect():
        spans[r.conv_id].append((r.start, r.end))
    for r in out.collect():
        bodies = [r.formatted[a:b] for a, b in sorted(spans[r.conv_id])]
        assert len(bodies) == sum(t.role == "assistant" for t in r.turns)
        assert all(b == t.text or "\\" in b or re.fullmatch("[0-9A-F]*", b) for b, t in zip(bodies, [t for t in r.turns if t.role == "assistant"]))
    assert chat.format_conversations(df.limit(0)).count() == 0


def test_nearest(spark, sf01):
    t = spark.read.parquet(f"{sf01}/embeddings.parquet")
    got = defaultdict(list)
    for r in ann.search(t, F.col("vec_id") % 20 == 0).orderBy("query_id", "rank").collect():
        got[r.query_id].append((r.vec_id, r.score))
    want = defaultdict(list)
    for r in ann.brute_force(t, F.col("vec_id") % 20 == 0).orderBy("query_id", "rank").collect():
        want[r.query_id].append((r.vec_id, r.score))
    assert got.keys() == want.keys()
    hits = sum(len({a for a, _ in got[q]} & {a for a, _ in want[q]}) for q in want)
    assert hits >= 0.9 * sum(map(len, want.values()))
    scores = {(q, v): s for q, xs in want.items() for v, s in xs}
    assert all(scores.get((q, v), s) == s for q, xs in got.items() for v, s in xs)


def test_nearest_odd_rows(spark):
    v = [1.0, 2.0, 0.5]
    rows = [(20, v), (0, v), (1, v), (2, v), (3, [0.0] * 3), (4, None), (5, [1.0, None, 2.0]), (6, [float("nan"), 1.0, 1.0]), (7, [float("inf"), 1.0, 1.0]), (8, [1.0]), (None, v), (9, [-1.0, 0.0, 0.0]), (9, [0.0, 0.0, 1.0]), (40, [0.0] * 3)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    out = ann.search(df, F.col("vec_id") % 20 == 0, block_rows=2)
    got = sorted(pairs(out, "query_id", "rank", "vec_id", "score"))
    assert got == sorted(pairs(ann.brute_force(df, F.col("vec_id") % 20 == 0), "query_id", "rank", "vec_id", "score"))
    assert [r[2] for r in got if r[0] == 0] == [1, 2, 20, 9, 9]
    # a query row of its own for each row, whatever its id; its own row alone is no candidate
    twice = spark.createDataFrame([(20, [1.0, 0.0]), (20, [0.0, 1.0]), (1, [1.0, 0.5]), (2, [0.25, 1.0])], "vec_id long, embedding array<double>")
    out = ann.search(twice, F.col("vec_id") % 20 == 0, k=2)
    assert sorted(pairs(out, "query_id", "rank", "vec_id", "score")) == sorted([(20, 1, 1, 1.0), (20, 2, 2, 0.25), (20, 1, 2, 1.0), (20, 2, 1, 0.5)])
    assert sorted(pairs(ann.brute_force(twice, F.col("vec_id") % 20 == 0, k=2), "query_id", "rank", "vec_id", "score")) == sorted(pairs(out, "query_id", "rank", "vec_id", "score"))
    assert ann.search(df.limit(0), F.col("vec_id") % 20 == 0).count() == 0
    assert ann.search(df.limit(1), F.col("vec_id") % 20 == 0).count() == 0


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var a="</p><p>no</p>";</script></head><body>
<header><a href="/">Site</a></header><nav><ul><li><a>Home</a><li><a>News</a></ul></nav><div class="cookie-notice">We use cookies.</div>
<div id="content"><h1>Head &amp; line</h1><p>First   para\n with <b>bold<br>and more text that is long enough to count as content.<p>Second &eacute; para, also of some length, unclosed
<div class="ad">Buy now</div><p>Short.</p><ul><li>item one<li>item two</ul><form><input><label>Name</label></form>
<p>A last paragraph that is long enough to be found by its density of text.</p></div>
<div class="sidebar"><p>Some other story that is quite long but stands in the sidebar of the page.</p></div>
<section id="comments"><p>Reader says a lot of words about this story, a lot of words indeed.</p></section><footer>&copy; me</footer></body></html>"""


def test_html_page():
    text = html_text.main_text(PAGE)
    assert text.split("\n") == ["Head & line", "First para with bold and more text that is long enough to count as content.", "Second é para, also of some length, unclosed", "Short.", "item one", "item two", "A last paragraph that is long enough to be found by its density of text."]


def test_html_table(spark, sf01):
    pages = spark.read.parquet(f"{sf01}/pages.parquet")
    out = {r.page_id: r.text for r in html_text.extract(pages).collect()}
    import html as std

    for r in pages.collect():
        inner = re.search(r"<article>(.*)</article>", r.html, re.S)[1]
        blocks = [re.sub(r"\s+", " ", std.unescape(re.sub(r"<[^>]+>", " ", b))).strip() for b in re.split(r"</?p>|</?h1>", inner)]
        assert out[r.page_id] == "\n".join(b for b in blocks if b)


def test_html_odd_rows(spark):
    rows = [(1, None, None), (None, "u", ""), (2, "u", "plain text &lt;"), (3, "u", "<p>a<p>b"), (3, "u", "<p>a<p>b"), (4, "u", "<script>x"), (5, "u", "<" * 1000), (6, "u", "<div>" * 3000 + "deep" + "</div>" * 3000)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    out = sorted((r.page_id or 0, r.text) for r in html_text.extract(df).collect())
    assert out == sorted([(1, ""), (0, ""), (2, "plain text <"), (3, "a\nb"), (3, "a\nb"), (4, ""), (5, "<" * 1000), (6, "deep")])
    assert html_text.extract(df.limit(0)).count() == 0


def test_secret_models(spark, docs, sf01):
    """Trained on identifiers from the words of one table, tried on those of another and on the secrets that stand in its texts."""
    model = secret_scan.train(secret_scan.samples(spark.read.parquet(f"{sf01}/conversations.parquet")))
    assert len(model) == len(secret_scan.ALPHABET) ** 2
    ordinary = secret_scan.samples(docs).filter("NOT random AND length(token) >= 20").withColumn("r", secret_scan.ratio(F.col("token"), model))
    n = ordinary.count()
    assert n > 10_000 and ordinary.filter("r > 1000").count() <= 0.002 * n
    real = [m[2] for r in docs.collect() for m in brute.ASSIGN.finditer(r.text or "") if len(m[2]) >= 20]
    digests = [r.token for r in secret_scan.samples(docs, 3000).filter("random").collect()]
    found = spark.createDataFrame([(t, t in real) for t in real + digests], "token string, real boolean").withColumn("r", secret_scan.ratio(F.col("token"), model))
    rates = {r["real"]: r.share for r in found.groupBy("real").agg(F.avg(F.when(F.col("r") > 1000, 1.0).otherwise(0.0)).alias("share")).collect()}
    assert len(real) >= 10 and rates[True] > 0.9 and rates[False] > 0.95


def test_secrets_of_long_texts(spark, docs):
    import time

    model = secret_scan.train(secret_scan.samples(docs))
    rng = np.random.default_rng(1)
    run = "".join(np.array(list(secret_scan.ALPHABET))[rng.integers(0, 64, 400_000)])
    texts = [run, "secret=abcdefgh1 x " * 20_000, " ".join(f"a1B2c3D4e5F6g7H8i9J0kLmN{i} token: hunter{i:05d}" for i in range(10_000))]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    began = time.time()
    got = {r.doc_id: (len(r.base), len(r.extra)) for r in secret_scan.scan(df, model).collect()}
    assert time.time() - began < 120
    assert got[0][1] == 1 and got[1] == (20_000, 0) and got[2] == (10_000, 10_000)


def test_pipeline(spark, sf001):
    import corpus_pipeline

    out = corpus_pipeline.run(spark, sf001)
    docs = spark.read.parquet(f"{sf001}/documents.parquet")
    assert set(docs.columns) < set(out.columns)
    stage = docs
    for name, f in corpus_pipeline.STAGES:
        before, stage = stage, f(spark, stage, sf001)
        if name != "sharding":
            assert stage.columns == docs.columns
        if name in ("quality", "near_duplicates", "decontamination"):
            assert stage.exceptAll(before).count() == 0
    assert stage.count() == out.count() > 0
    empty = docs.limit(0)
    for _, f in corpus_pipeline.STAGES:
        empty = f(spark, empty, sf001)
    assert empty.count() == 0


@pytest.mark.parametrize(
    ("page", "text"),
    [
        ('<body class="home"><div class="page has-sidebar"><div class="header">Site</div><div class="menu"><a>Home</a></div><div class="content"><div class="article-header"><h1>Title</h1></div><div class="s"><p>First part has a good deal of text, more than enough here.</p></div><p>x</p><div class="s"><p>Second part also has a good deal of text, more than enough.</p></div></div><div class="sidebar">Side text that is long enough to count</div><div class="comments"><p>A reader says something long enough to count</p></div></div>', "Title\nFirst part has a good deal of text, more than enough here.\nx\nSecond part also has a good deal of text, more than enough."),
        ('<div><p>Just a paragraph of text here</p><p>another</p></div><div id="footer">c</div>', "Just a paragraph of text here\nanother"),
        ('<div class="sidebar"><p>Only text</p></div>', "Only text"),
        ('<main><article><header><h1>T</h1></header><p>Hello world this is the story.</p><section class="comments"><article><p>comment</p></article></section></article><aside>more</aside></main>', "T\nHello world this is the story."),
        ("<table><tr><td>a<td>b<tr><td>c</table>", "a\nb\nc"),
        ("<p>a&nbsp;b &lt;x&gt; &#233;</p><p>c", "a b <x> é\nc"),
        ("<div>text one<div>text two</div>text three</div>", "text one\ntext two\ntext three"),
    ],
)
def test_html_shapes(page, text):
    assert html_text.main_text(page) == text


def test_one_more_shard_moves_its_share(spark):
    ids = spark.range(20_000).withColumnRenamed("id", "doc_id")
    for n in (1, 7, 100, 5000):
        moved = ids.withColumn("j", sharding.jump_shards(F.col("doc_id"), n)).select("doc_id", "j.*")
        rows = moved.filter("shard <> grown").collect()
        assert all(r.grown == n for r in rows)
        assert abs(len(rows) / 20_000 - 1 / (n + 1)) < 0.02
        assert moved.filter(f"shard < 0 OR shard >= {n}").count() == 0
    got = {r.doc_id: r.j.shard for r in ids.withColumn("j", sharding.jump_shards(F.col("doc_id"), 5000)).filter("doc_id % 97 = 0").collect()}
    assert got == {i: brute.jump(i, 5000) for i in got}


def test_written_shards(spark, docs, tmp_path):
    sharding.write_shards(sharding.assign_shards(docs, 4), str(tmp_path / "s"))
    back = spark.read.parquet(str(tmp_path / "s"))
    assert back.count() == docs.count() and back.select("shard").distinct().count() == 4


def test_repeated_rows_of_one_id(spark):
    rows = [(1, "a b c d e f g", "s")] * 300 + [(1, "other words here now", "s"), (2, "x y", None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    assert mixing.mix_table(df).count() == 302
    mixed = mixing.mix(df)
    assert mixed.count() == sum(r.copies for r in mixing.mix_table(df).collect())
    assert sorted(mixed.collect(), key=str) == sorted(mixing.mix(df.repartition(5)).collect(), key=str)
    clash = spark.createDataFrame([(2**63 - 1, "a line of the last id"), (None, "a line of the last id\nand another one"), (None, "and another one")], "doc_id long, text string")
    assert sorted(map(str, pairs(linededup.dedup_lines(clash), "doc_id", "n_lines", "n_dropped"))) == sorted(map(str, [(2**63 - 1, 1, 0), (None, 2, 1), (None, 1, 0)]))
    assert sharding.shard_table(df).count() == 302
    assert neardup.keep_one(df).count() == 3
    assert linededup.dedup_lines(df).filter("n_dropped > 0").count() == 0
