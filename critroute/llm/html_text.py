"""Main text of web pages by the maximum-scoring subsequence.

A page is a sequence of words and tags. Each word scores by the kind of
element it stands in and each tag by its name; the weights are log odds
learnt from labelled pages. One linear scan finds the contiguous run of
tokens with the largest sum. Blocks of that run are the text; what stands in
elements that the labelled pages show to be surroundings (menus, notices,
adverts, forms, comments and so on) is left out of it.

Edge cases: a null, empty or tagless page gives its plain words or the empty
text; unclosed and crossing tags, comments and broken markup are read as
browsers do in the main; ties of the scan go to the longer, earlier run;
nulls in other columns, repeated rows and further columns pass by; an empty
table gives an empty result.

Scale: one pass without shuffle; a page is handled alone.
"""

from __future__ import annotations

import html
import math
import re
from collections import Counter, defaultdict
from collections.abc import Iterator
from typing import NamedTuple

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

# Element names of the markup language, and words of names for surroundings.
RAW = {"script", "style", "noscript", "template", "iframe", "textarea", "svg", "math", "title", "object", "canvas", "audio", "video", "select"}
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
INLINE = {"a", "abbr", "acronym", "b", "bdi", "bdo", "big", "cite", "code", "data", "del", "dfn", "em", "font", "i", "img", "ins", "kbd", "label", "mark", "q", "rp", "rt", "ruby", "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt", "u", "var", "wbr", "br"}
AROUND = {"nav": "nav", "footer": "footer", "aside": "aside", "form": "form", "menu": "nav", "dialog": "notice", "button": "form", "fieldset": "form", "head": "head"}
HINTS = {
    "nav": "nav navbar navigation menu breadcrumb breadcrumbs pagination pager toc tabs topbar skip",
    "header": "header masthead siteheader pageheader",
    "footer": "footer copyright colophon legal",
    "aside": "sidebar aside related recommended widget rail share sharing social promo newsletter subscribe signup tags trending popular more",
    "ad": "ad ads adv advert adverts advertisement advertising sponsor sponsored banner dfp promoted",
    "notice": "cookie cookies consent gdpr notice alert popup modal overlay paywall disclaimer toast",
    "comment": "comment comments disqus reply replies respond discussion responses",
    "form": "form login search searchbox",
}
#: Words that say where or what shape surroundings are: a name marks if all its words are hints or of these, and one is a hint.
PLACES = set("site page main global primary secondary top bottom left right upper lower inner outer side box block wrapper wrap container holder list links link bar panel item items section area slot unit button buttons field fields posts articles stories widget module region row col column post article user reader js".split())
HEADINGS = {"h1", "h2", "h3", "h4", "h5", "h6"}
_HINT = {word: kind for kind, words in HINTS.items() for word in words.split()}
_ROLE = {"navigation": "nav", "banner": "header", "contentinfo": "footer", "complementary": "aside", "search": "form", "form": "form", "alert": "notice", "dialog": "notice", "menu": "nav", "menubar": "nav"}
SURROUNDINGS = {*HINTS, "head", "hidden"}
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|</?[a-zA-Z][^\s>/]*(?:\"[^\"]*\"|'[^']*'|[^'\">])*(?:>|\Z)", re.S)
_NAME = re.compile(r"</?([a-zA-Z][^\s>/]*)")
_ATTR = re.compile(r"([a-zA-Z_:][-\w:.]*)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.S)
_PART = re.compile(r"[a-z]+|[A-Z]+(?![a-z])|[A-Z][a-z]+")
_CLOSES_P = {"p", "div", "h1", "h2", "h3", "h4", "h5", "h6", "ul", "ol", "li", "table", "section", "article", "aside", "header", "footer", "nav", "form", "blockquote", "pre", "hr", "main", "figure", "dl", "fieldset", "address"}


def _kind(name: str, tag: str, inside: str | None) -> str | None:
    """The kind of surroundings that an element opens, or None."""
    if name in AROUND:
        return AROUND[name]
    found = None
    if name == "header":
        found = None if inside == "article" else "header"
    attrs = {m[1].lower(): next((x for x in m.groups()[1:] if x is not None), "") for m in _ATTR.finditer(tag)} if "=" in tag else {}
    if "hidden" in attrs or re.search(r"\shidden[\s>]", tag) or attrs.get("aria-hidden") == "true" or re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", attrs.get("style", "")):
        return "hidden"
    if name in ("article", "main", "body", "html", "p") or name in HEADINGS:
        return found
    if attrs.get("role", "").lower() in _ROLE:
        found = _ROLE[attrs["role"].lower()]
    # A section's id is the aim of links to it and names its topic.
    for whole in f"{attrs.get('class', '')} {'' if name == 'section' else attrs.get('id', '')}".split():
        words = [w.lower() for w in _PART.findall(whole) if len(w) > 1]
        if all(w in _HINT or w in PLACES for w in words):
            for word in words:
                if word in _HINT and not (word in ("header", "more", "tags") and inside == "article"):
                    found = _HINT[word]
    return found


class _Open(NamedTuple):
    """An open element, with what holds inside it."""

    name: str
    around: str | None  # the kind of surroundings
    block: str  # the nearest element that is not inline
    linked: bool
    article: bool
    paragraph: int  # place among the open elements of the paragraph that a block would end


def tokens(page: str) -> Iterator[tuple[str, str, str, bool]]:
    """(sort, kind, text, starts a block): sort is "tag" or "text"; kind is a tag name or the element kind of the text."""
    open_ = [_Open("", None, "", False, False, -1)]
    named: Counter[str] = Counter()  # how many of a name are open
    fresh, at, n = True, 0, len(page)

    def cut(length: int) -> None:
        while len(open_) > length:
            named[open_.pop().name] -= 1

    def said(raw: str) -> Iterator[tuple[str, str, str, bool]]:
        nonlocal fresh
        if raw:
            top = open_[-1]
            yield "text", top.around or ("link" if top.linked else top.block or "page"), html.unescape(raw), fresh
            fresh = False

    while at < n:
        m = _TOKEN.search(page, at)
        if m is None:
            yield from said(page[at:])
            return
        yield from said(page[at : m.start()])
        tag, at = m[0], m.end()
        if tag.startswith("<![CDATA["):
            yield from said(html.escape(tag[9:].removesuffix("]]>")))
            continue
        found = _NAME.match(tag)
        if found is None:
            continue
        name = found[1].lower()
        if name not in INLINE:
            fresh = True
        if tag.startswith("</"):
            if named[name]:
                while open_[-1].name != name:
                    cut(len(open_) - 1)
                cut(len(open_) - 1)
            yield "tag", name, "", False
            continue
        yield "tag", name, " " if name == "br" else "", False
        if name == "br":
            yield "text", "space", " ", fresh
        if name in ("svg", "math") and tag.endswith("/>"):
            continue
        if name in RAW:
            end = re.compile(rf"</{name}\s*>", re.I).search(page, at)
            at = end.end() if end else n
            continue
        if name in VOID or tag.endswith("/>"):
            continue
        if name in _CLOSES_P and open_[-1].paragraph > 0:
            cut(open_[-1].paragraph)
        if name in ("li", "dt", "dd", "tr", "td", "th", "option") and open_[-1].name == name:
            cut(len(open_) - 1)
        top, inline = open_[-1], name in INLINE
        around = None if name in ("article", "main") else top.around
        around = around or _kind(name, tag, "article" if top.article else None)
        paragraph = len(open_) if name == "p" else top.paragraph if inline else -1
        open_.append(_Open(name, around, top.block if inline else name, top.linked or name == "a", top.article or name in ("article", "main"), paragraph))
        named[name] += 1


# Labelled pages: own examples; of each, the words in double braces are content.
LABELLED = (
    "<html><head><title>x y</title></head><body><header>site name</header><nav><ul><li><a>home</a></li><li><a>news</a></li></ul></nav>"
    "<div class='ad'>buy this now</div><article><h1>{{a long title here}}</h1><p>{{first words of a story that goes on}}</p><p>{{more of it}} <b>{{bold words}}</b> {{and a}} <a>{{link}}</a></p>"
    "<ul><li>{{one item of a list}}</li><li>{{another}}</li></ul><blockquote>{{what was said}}</blockquote></article>"
    "<aside>see also this page</aside><div id='comments'><p>nice one</p><p>i agree with you</p></div><footer>all rights reserved</footer></body></html>",
    "<html><body><div id='menu'><a>start</a><a>about</a></div><div class='cookie-notice'>we use cookies ok</div><div class='content'><h2>{{a heading}}</h2>"
    "<div>{{plain words in a division of the page and more of them}}</div><table><tr><td>{{cell one}}</td><td>{{cell two}}</td></tr></table><pre>{{some code}}</pre></div>"
    "<div class='sidebar'><a>link a</a><a>link b</a></div><form><label>your name</label></form><div class='footer'>imprint contact</div></body></html>",
    "<body><div class='header'>logo claim</div><main><section><h1>{{title}}</h1><h3>{{part}}</h3><p>{{text of the part with several words}}</p><dl><dt>{{term}}</dt><dd>{{meaning of the term}}</dd></dl></section></main>"
    "<div style='display:none'>hidden words here</div><section class='related'><p>other pages you may like</p></section></body>",
)


def learn(pages: tuple[str, ...] = LABELLED) -> tuple[dict[str, float], dict[str, float]]:
    """Weights of words by element kind, and of tags by name."""
    words, tags = defaultdict(lambda: [1.0, 1.0]), defaultdict(lambda: [1.0, 1.0])
    total = [1.0, 1.0]
    for page in pages:
        inside, waiting = False, []
        for sort, kind, text, _ in tokens(page):
            if sort == "tag":
                waiting.append(kind)
                continue
            for piece in re.findall(r"\{\{|\}\}|[^\s{}]+", text):
                if piece in ("{{", "}}"):
                    inside = piece == "{{"
                    continue
                words[kind][inside] += 1
                total[inside] += 1
                for tag in waiting:
                    tags[tag][inside] += 1
                waiting = []
    clip = lambda x, low, high: min(high, max(low, x))
    word_weight = {k: math.log(c / b) for k, (b, c) in words.items()}
    tag_weight = {k: clip(math.log(c / b) - math.log(total[1] / total[0]), -1.0, -0.1) * 0.2 for k, (b, c) in tags.items()}
    return {k: clip(w, -0.25, -0.1) if k in SURROUNDINGS else clip(w, 1.0, 2.0) if w > 0 else clip(w, -0.25, 0.2) for k, w in word_weight.items()}, tag_weight


_WORD, _TAG = learn()


def best_run(scores: list[float]) -> tuple[int, int]:
    """The contiguous [start, stop) of the largest sum; (0, 0) if none is positive."""
    best, span, total, start = 0.0, (0, 0), 0.0, 0
    for i, s in enumerate(scores):
        if total < 0:
            total, start = 0.0, i
        total += s
        if total > best:
            best, span = total, (start, i + 1)
    return span


def extract(page: str | None, words: dict[str, float] | None = None, tags: dict[str, float] | None = None) -> str:
    """The main text of a page, its blocks joined by an empty line."""
    words, tags = words or _WORD, tags or _TAG
    parts = list(tokens(page or ""))
    scores = []
    for sort, kind, text, _ in parts:
        if sort == "tag":
            scores.append(tags.get(kind, -0.05))
        else:
            scores.append(len(text.split()) * words.get(kind, -0.25 if kind in SURROUNDINGS else 0.5))
    i, j = best_run(scores)
    while i > 0 and parts[i][0] == "text" and not parts[i][3] and parts[i - 1][0] == "text":
        i -= 1
    blocks: list[list[str]] = []
    for sort, kind, text, fresh in parts[i:j]:
        if sort == "text" and kind not in SURROUNDINGS:
            if fresh or not blocks:
                blocks.append([])
            blocks[-1].append(text)
        elif sort == "text" and fresh:
            blocks.append([])
    clean = (" ".join("".join(b).split()) for b in blocks)
    return "\n\n".join(b for b in clean if b)


def extract_pages(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars), a row a page."""

    @F.pandas_udf("string")
    def run(column: pd.Series) -> pd.Series:
        return column.map(extract)

    text = run(F.coalesce("html", F.lit("")))
    return pages.select("page_id", "url", text.alias("text")).select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_pages(common.load(spark, sf_dir, "pages"))
