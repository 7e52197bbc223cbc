"""Pages without <article> or <main>: no part of the text is lost."""

import re
import time

import pytest

from stsketch.llm import html_text

LONG = " ".join(f"Sentence {i} of the long part goes on for a while." for i in range(21))
SHORT = " ".join(f"Sentence {i} of the other part goes on, too." for i in range(5))


@pytest.mark.parametrize(
    ("page", "text"),
    [
        (f"<body><div><p>{LONG}</p></div><div><p>{SHORT}</p></div></body>", [LONG, SHORT]),
        (f"<body><div><p>{SHORT}</p></div><div><p>{LONG}</p></div></body>", [SHORT, LONG]),
        (f"<body><section><p>{SHORT}</p></section><section><p>{LONG}</p></section><div class='footer'><p>{SHORT}</p></div></body>", [SHORT, LONG]),
        (f"<table><tr><td><p>{LONG}</p></td></tr><tr><td><p>{SHORT}</p></td></tr></table>", [LONG, SHORT]),
        (f"<body><div class='content'><p>{LONG}</p></div><div><h2>Last part</h2><p>{SHORT}</p></div></body>", [LONG, "Last part", SHORT]),
        (f"<body><div><p>{LONG}</p></div>" + "<div><a>x</a> <a>y</a></div>" * 8 + f"<div><p>{SHORT}</p></div></body>", [LONG, SHORT]),
        (f"<body><form action='/'><div><p>{LONG}</p></div><div><p>{SHORT}</p></div></form></body>", [LONG, SHORT]),
        (f"<body><p>Site</p><form action='/'><div><p>{LONG}</p></div><input></form></body>", [LONG]),
        (f"<body><div><p>{LONG}</p></div><form><p>{SHORT}</p></form></body>", [LONG]),
    ],
)
def test_regions_without_article(page, text):
    got = html_text.main_text(page).split("\n")
    assert [line for line in got if line in text] == text
    assert len([line for line in got if len(line) > 100]) == len([line for line in text if len(line) > 100])


def plain(page):
    """The page with nothing but ``div`` for its parts, and without names."""
    return re.sub(r' class="ad"', "", re.sub(r"<(/?)(article|main|nav|footer)>", r"<\1div>", page))


MENU = "<div><ul>" + "<li><a href='/'>A place to go</a></li>" * 8 + "</ul></div>"
FOOT = "<div><a>About</a> <a>Terms</a> <a>Privacy</a> <a>Help</a></div>"


def test_ratios_decide_without_telling_names():
    body = "".join(f"<p>{LONG[i * 90 : i * 90 + 90]}</p>" for i in range(8)) + "<p>Short end.</p>"
    page = f"<body>{MENU}<div><h1>The title of it</h1>{body}</div>{MENU}{FOOT}</body>"
    text = ["The title of it", *[LONG[i * 90 : i * 90 + 90].strip() for i in range(8)], "Short end."]
    assert html_text.main_text(page).split("\n") == text
    # with the bar near the floor everything is content; with one wide smoothing, too
    assert len(html_text.main_text(page, threshold=0.01).split("\n")) > len(text) + 8
    assert html_text.main_text(page, sigma=40.0) != html_text.main_text(page)


def test_words_alone_drop_nothing():
    page = f"<body><div class='sidebar'><p>{LONG}</p></div></body>"
    assert html_text.main_text(page) == LONG
    notice = f"<body><div><p>{LONG}</p><div class='notice'><p>{SHORT}</p></div></div></body>"
    assert html_text.main_text(notice) == LONG
    assert html_text.main_text(notice, threshold=0.001) == f"{LONG}\n{SHORT}"


def test_table_pages_without_their_marks(spark, sf01):
    pages = [(r.html, html_text.main_text(r.html)) for r in spark.read.parquet(f"{sf01}/pages.parquet").collect()]
    renamed = [re.sub(r"<(/?)article>", r"<\1div>", h) for h, _ in pages]
    assert [html_text.main_text(h) for h in renamed] == [t for _, t in pages]
    # an advert without a name next to the text can't always be told from it
    unnamed = [html_text.main_text(h.replace(' class="ad"', "")) for h in renamed]
    assert sum(u == t for u, (_, t) in zip(unnamed, pages, strict=True)) > 0.9 * len(pages)
    for sigma, threshold in ((0.01, 0.0), (1.0, 3.0), (40.0, 0.5)):
        assert sum(html_text.main_text(plain(h), sigma, threshold) != html_text.main_text(plain(h)) for h, _ in pages) > 0.1 * len(pages)


@pytest.mark.parametrize("piece", ["<i>", "<div>t", "<p>t", "<table><tr><td>t", "<li>t", "<header>", "<a b='", "<!--", "<![CDATA[", "</", "&", "x</u>"])
def test_long_junk_takes_linear_time(piece):
    began = time.process_time()
    html_text.main_text("<u><p>" + "<i>" * 100_000 + piece * (1_000_000 // len(piece)))
    assert time.process_time() - began < 30
