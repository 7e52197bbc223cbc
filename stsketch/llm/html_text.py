"""Main text of web pages.

1. Standard-library parser events build lines (blocks) of text, each with the
   tags that stand in it and the containers around it. What HTML itself marks as
   no main text (menus, forms, scripts, footers, asides, hidden elements) gives
   no line that can be kept.
2. A line's ratio is its text over its tags, times the evidence against it: the
   words in its elements' class, id, role and label, and that it stands outside
   the page's article or main element. Evidence weakens a line (``WEAK``); no
   word drops one by itself.
3. Ratios are smoothed with a Gaussian. Lines over ``threshold`` times the mean
   (at most half the largest) form clusters; those with half the text of the largest, or more, are content.
4. The content region is the innermost container that holds all lines of content
   clusters whose own ratio is over the bar. Its lines are the main text, short
   ones too; so are those of other containers with a line over the bar, and
   headings that smoothing draws into a cluster. A line with evidence against it
   stays only if its own weakened ratio is over the bar.

Defined cases: a null or empty page has an empty text; a page without any tag
is its own text; unclosed and misnested tags end with the element that holds
them; a null id or url stays null; repeated rows stay; an empty table gives an
empty result; further columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from html import unescape
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StringType, StructField, StructType

from .common import limit_batches

#: Elements of the HTML standard by what they mean here.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead title tr ul".split()
)
SKIPPED = frozenset("script style noscript template head title iframe object embed svg canvas math audio video select option button input textarea label fieldset form nav aside footer menu dialog".split())
CLOSED_BY_BLOCK = frozenset(("p",))
SAME_KIND = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
SCOPES = frozenset("html body article section main div td th table ul ol dl blockquote aside nav header footer form figure".split())
CONTAINERS = frozenset("html body article section main div td".split())
#: Words in class, id, role and aria-label that speak against an element.
BOILERPLATE = re.compile(
    r"(?:^|(?<!has)(?<!with)(?<!no)(?<!without)(?<!article)(?<!entry)(?<!post)[\s_-]|(?<=article)-(?!header)|(?<=entry)-(?!header)|(?<=post)-(?!header))(?:nav|navbar|navigation|menu|menubar|breadcrumb|breadcrumbs|header|masthead|banner|footer|sidebar|side-bar|aside|widget|related|recommended|share|sharing|social|ad|ads|advert|adverts|advertisement|advertising|sponsor|sponsored|promo|promotion|cookie|cookies|consent|gdpr|notice|alert|popup|modal|overlay|newsletter|subscribe|subscription|signup|login|search|form|comment|comments|commentlist|disqus|discussion|replies|reply|respond|pagination|pager|toolbar|complementary|contentinfo|dialog|skip-link|copyright|disclaimer|announcement|legal|paywall|interstitial|toast|toc)(?=$|[\s_-]|\d)",
    re.IGNORECASE,
)
SPACES = re.compile(r"\s+")
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
SIGMA, THRESHOLD = 1.0, 0.5
#: What is left of a ratio by evidence against a line; and of the bar for a line's own ratio, if smoothing has lifted it over the bar.
WEAK, TRIM = 0.01, 0.25


@dataclass
class Line:
    text: str
    tags: int
    off: bool  # HTML says that it is no main text
    named: bool  # words speak against it
    marked: bool  # within an article or main element
    heading: bool
    at: int  # its container

    evidence: float = 1.0

    @property
    def ratio(self) -> float:
        return self.evidence * len(self.text) / max(1, self.tags)


class Blocks(HTMLParser):
    """Lines of text, from the parser's events.

    Open elements are counted by tag within the innermost scope, and over all,
    so an end without its start costs no search.
    """

    def __init__(self, skip_forms: bool = True) -> None:
        super().__init__(convert_charrefs=True)
        self.skip_forms, self.forms = skip_forms, 0
        self.open: list[tuple[str, bool, bool, bool, int]] = []  # tag, off, named, marked, container
        self.scopes: list[Counter[str]] = [Counter()]  # of each open scope: its own elements by tag
        self.count: Counter[str] = Counter()
        self.parents = [-1]  # of each container
        self.lines: list[Line] = []
        self.pieces: list[str] = []
        self.tags, self.heading = 0, False

    def top(self) -> tuple[str, bool, bool, bool, int]:
        return self.open[-1] if self.open else ("", False, False, False, 0)

    def end_line(self) -> None:
        text = SPACES.sub(" ", "".join(self.pieces)).strip()
        if text:
            _, off, named, marked, at = self.top()
            self.lines.append(Line(text, self.tags, off, named, marked, self.heading, at))
            self.tags = 0
        self.pieces = []
        self.heading = False

    def push(self, entry: tuple[str, bool, bool, bool, int]) -> None:
        self.open.append(entry)
        self.count[entry[0]] += 1
        if entry[0] in SCOPES:
            self.scopes.append(Counter())
        else:
            self.scopes[-1][entry[0]] += 1

    def pop_to(self, tags: tuple[str, ...]) -> None:
        """Ends the innermost of these elements, and what stands in it; one is open."""
        while True:
            tag = self.open.pop()[0]
            self.count[tag] -= 1
            if tag in SCOPES:
                self.scopes.pop()
            else:
                self.scopes[-1][tag] -= 1
            if tag in tags:
                return

    def handle_starttag(self, tag: str, attrs: list) -> None:
        self.tags += 1
        if tag == "br":
            self.pieces.append(" ")
        if tag in VOID:
            if tag == "hr":
                self.end_line()
            return
        if tag in BLOCKS:
            self.end_line()
            self.close_implied(tag)
        self.heading = self.heading or tag in HEADINGS
        _, off, against, marked, at = self.top()
        words = " ".join(str(v) for k, v in attrs if k in ("class", "id", "role", "aria-label") and v)
        hidden = any(k == "hidden" or (k == "aria-hidden" and v == "true") or (k == "style" and v and re.search(r"display\s*:\s*none", v)) for k, v in attrs)
        # A header that stands in an article holds its title; the page's own header doesn't.
        own_header = tag == "header" and not (self.count["article"] or self.count["main"])
        self.forms += tag == "form"
        off = off or hidden or (tag in SKIPPED and (self.skip_forms or tag != "form")) or own_header
        against = against or (bool(words) and tag not in ("html", "body", "article", "main") and bool(BOILERPLATE.search(words)))
        if tag in CONTAINERS:
            self.parents.append(at)
            at = len(self.parents) - 1
        self.push((tag, off, against, marked or tag in ("article", "main"), at))

    def close_implied(self, tag: str) -> None:
        """A block ends an open paragraph, and a list item, row or cell ends its sibling."""
        ends = (*CLOSED_BY_BLOCK, *SAME_KIND.get(tag, ()))
        # the innermost scope's own elements, or that scope itself
        if any(self.scopes[-1][e] for e in ends):
            self.pop_to(ends)
        elif len(self.scopes) > 1 and any(e in SCOPES and self.count[e] for e in ends):
            for entry in reversed(self.open):
                if entry[0] in SCOPES:
                    if entry[0] in ends:
                        self.pop_to(ends)
                    return

    def handle_startendtag(self, tag: str, attrs: list) -> None:
        self.handle_starttag(tag, attrs)
        if tag not in VOID:
            self.handle_endtag(tag)

    def handle_endtag(self, tag: str) -> None:
        self.tags += 1
        if tag == "br":
            self.pieces.append(" ")
            return
        if tag in BLOCKS:
            self.end_line()
        if self.count[tag] if tag in BLOCKS else self.scopes[-1][tag]:
            self.pop_to((tag,))

    def handle_data(self, data: str) -> None:
        self.pieces.append(data)


def smooth(values: list[float], sigma: float) -> np.ndarray:
    half = max(1, math.ceil(3 * sigma))
    kernel = np.exp(-(np.arange(-half, half + 1) ** 2) / (2 * sigma * sigma))
    whole = lambda v: np.convolve(v, kernel)[half : half + len(v)]
    return whole(np.array(values)) / whole(np.ones(len(values)))


def weigh(p: Blocks) -> None:
    """Evidence against lines: words, and that the page has an article or main element that this one is outside of."""
    plain = sum(len(x.text) for x in p.lines if not x.off and not x.named)
    inside = sum(len(x.text) for x in p.lines if not x.off and not x.named and x.marked)
    outside_counts = 2 * inside >= plain > 0
    for x in p.lines:
        x.evidence = 0.0 if x.off else WEAK ** (x.named + (outside_counts and not x.marked))


def region(p: Blocks, sigma: float, threshold: float) -> set[int]:
    """The lines that are main text."""
    weigh(p)
    level = smooth([x.ratio for x in p.lines], sigma)
    bar = min(threshold * float(level[[not x.off for x in p.lines]].mean()), 0.5 * float(level.max()))
    clusters: list[list[int]] = []
    now: list[int] = []
    for i in [*range(len(level)), None]:
        if i is not None and p.lines[i].off:
            continue  # what can't be kept neither belongs to a cluster nor ends it
        if i is not None and level[i] > bar:
            now.append(i)
            continue
        if now:
            clusters.append(now)
        now = []
    strong = [[i for i in c if p.lines[i].ratio > TRIM * bar] for c in clusters]
    mass = [sum(p.lines[i].evidence * len(p.lines[i].text) for i in c) for c in strong]
    most = max(mass, default=0.0)
    content = [i for c, m in zip(strong, mass, strict=True) if 2 * m >= most for i in c]
    # how many lines of the content each container holds: parents stand before their children
    holds = [0] * len(p.parents)
    for i in content:
        holds[p.lines[i].at] += 1
    for c in range(len(holds) - 1, 0, -1):
        holds[p.parents[c]] += holds[c]
    chosen = max((c for c, n in enumerate(holds) if n == len(content)), default=0)
    above, at = set(), p.parents[chosen]
    while at >= 0:
        above.add(at)
        at = p.parents[at]
    alone = {i for c in strong for i in c} | {i for c in clusters for i in c if p.lines[i].heading and p.lines[i].evidence == 1.0}
    also = {p.lines[i].at for c in strong for i in c if p.lines[i].evidence == 1.0} - above
    inner = within(p, {chosen} | also)
    return {i for i, x in enumerate(p.lines) if not x.off and (x.ratio > bar or x.evidence == 1.0) and (x.at in inner or i in alone)}


def within(p: Blocks, inner: set[int]) -> set[int]:
    """The given containers and all within them."""
    inner = set(inner)
    for c in range(min(inner) + 1, len(p.parents)):
        if p.parents[c] in inner:
            inner.add(c)
    return inner


def kept_chars(p: Blocks) -> int:
    return sum(len(x.text) for x in p.lines if not x.off)


def parsed(html: str, skip_forms: bool) -> Blocks:
    """The page's lines.

    The parser searches to the end of the page for each comment or tag that
    doesn't end; so the marks of such comments go, and what stands after the
    page's last tag is given to it as text.
    """
    comment = html.find("<!--", html.rfind("-->") + 1)
    if comment >= 0:
        html = html[:comment] + html[comment:].replace("<!--", "")
    last = html.rfind(">") + 1
    tail = html[last:] if "<" in html[last:] else ""
    p = Blocks(skip_forms)
    p.feed(html[: len(html) - len(tail)])
    p.close()
    if tail and p.cdata_elem is None:
        p.handle_data(unescape(tail))
    p.end_line()
    return p


def read(html: str) -> Blocks:
    """The page's lines; a form that holds nearly all text is a wrapper, not a form."""
    p = parsed(html, True)
    if p.forms:
        wrapped = parsed(html, False)
        if kept_chars(p) < 0.1 * kept_chars(wrapped):
            return wrapped
    return p


def main_text(html: str | None, sigma: float = SIGMA, threshold: float = THRESHOLD) -> str:
    if not html:
        return ""
    p = read(html)
    if all(x.off for x in p.lines):
        return ""
    kept = region(p, sigma, threshold)
    return "\n".join(x.text for i, x in enumerate(p.lines) if i in kept)


def extract(pages: DataFrame, sigma: float = SIGMA, threshold: float = THRESHOLD) -> DataFrame:
    """``page_id, url, text``: the main text of every page."""
    limit_batches(pages.sparkSession)
    thin = pages.select("page_id", "url", "html")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = [main_text(h.as_py(), sigma, threshold) for h in b.column(2)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(texts, pa.string())], names=["page_id", "url", "text"])

    out = thin.mapInArrow(run, StructType([*thin.schema.fields[:2], StructField("text", StringType())]))
    return out.select("page_id", "url", F.col("text"))
