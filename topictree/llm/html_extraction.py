"""Main text of web pages by tag-path ratios.

A page becomes a sequence of text blocks (text between block-level tags), each with its
root-to-leaf path of tags and their class or id words. Per path the text length (links count
against it) and the punctuation marks are summed and divided by the number of the path's blocks.
Both series are smoothed over the page's blocks, fused by their product and averaged for each path; a
heading takes the score of what it stands above. Tags, roles and class words that name a menu, header,
footer, sidebar, advert, notice, form or comments are a prior: they scale a path's score by
``OUTSIDE_PRIOR``; so does, less, standing beside a page's article or main elements. Paths whose score reaches ``share`` of the page's mean (weighted by text) are
content; nothing is kept for its tag's sake alone.

The smallest element that holds nearly all of the content's weight is the article: what stands in it
between the content's blocks (short list items, captions, cells) is kept too, unless it is
mostly links or has a prior; content outside it stays as well.

Defined results: null or empty html and pages without content give an empty text; so does an
empty table an empty result. Broken markup (open tags, stray ``<``, an end inside a tag) is read as
far as it goes. Of equal scores none is preferred: all paths that reach the threshold are content. Extra
columns are ignored; rows that repeat give repeated rows; null ids and urls stay. Texts are never
shortened, however long.
"""

from __future__ import annotations

import html
import re
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from topictree.llm import kernel

# Element names of HTML by how their text flows.
RAW = "script style noscript template svg iframe select textarea button object canvas audio video math head"
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var".split())
PROSE = frozenset("p h1 h2 h3 h4 h5 h6 li blockquote pre td th dd dt figcaption caption".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
OUTSIDE = frozenset("nav footer aside form menu dialog fieldset".split())
OUTSIDE_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert menu menubar toolbar".split())
#: Words of class and id values that name what stands around an article.
OUTSIDE_WORDS = re.compile(
    r"(?:^|[^a-z])(?:nav(?:bar|igation)?|menu|breadcrumbs?|header|masthead|topbar|footer|foot|side-?bar|aside|widget|ads?|advert\w*|adsense|banner|sponsor\w*|promo\w*|cookies?|consent|notices?|gdpr|popup|modal|overlay|newsletter|"
    r"subscribe|subscription|signup|login|search|share|sharing|social|related|recommend\w*|comments?|comment-?list|replies|reply|respond|discussion|disqus|pagination|pager|copyright|legal|disclaimer|toolbar|skip|hidden)(?:$|[^a-z])"
)
#: What a path's score is worth when its tags or class words name something around an article.
OUTSIDE_PRIOR = 0.02
#: The same beside the article or main elements of a page that has them.
UNFRAMED_PRIOR = 0.2
#: End tags that another tag's start implies.
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}

TOKEN = re.compile(
    r"<!--.*?(?:--!?>|\Z)"
    rf"|<(?P<raw>{'|'.join(RAW.split())})\b(?:[^>\"']|\"[^\"]*\"|'[^']*')*>.*?(?:</(?P=raw)\s*>|\Z)"
    r"|<(?P<end>/?)(?P<tag>[a-zA-Z][^\s/>]*)(?P<attr>(?:[^>\"']|\"[^\"]*\"|'[^']*')*)>"
    r"|<[!?/][^>]*(?:>|\Z)|<[a-zA-Z/][^<>]*\Z",
    re.S | re.I,
)
ATTR = re.compile(r"\b(class|id|role|hidden|aria-hidden|style)\b(?:\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+))?", re.I)
PUNCTUATION = re.compile(r"[.,;:!?。，！？、…]")


@dataclass(slots=True)
class Element:
    tag: str
    up: "Element | None"
    path: str
    outside: bool
    weight: float = 0.0
    order: int = 0
    depth: int = 0

    framed: bool = False  # in an article or main element
    prior: float = 1.0


@dataclass(slots=True)
class Block:
    text: str
    owner: Element
    link: int = 0
    heading: bool = False


@dataclass(slots=True)
class Page:
    blocks: list[Block] = field(default_factory=list)
    elements: list[Element] = field(default_factory=list)


def names(attr: str) -> tuple[str, bool]:
    """Class and id words of a tag, and whether they (or role, hidden) put it outside the article."""
    words, out = "", False
    for m in ATTR.finditer(attr):
        key, value = m[1].lower(), (m[2] or "").strip("\"'").lower()
        if key in ("class", "id"):
            words += " " + re.sub(r"\d+", "", value)
        elif key == "role":
            out |= value in OUTSIDE_ROLES
        elif key == "hidden":
            out |= m.start() > 0 and attr[m.start() - 1].isspace()
        elif key == "aria-hidden":
            out |= value == "true"
        else:
            out |= "display:none" in value.replace(" ", "")
    words = words.strip()
    return words, out or bool(words and OUTSIDE_WORDS.search(words.replace("_", "-")))


def read_page(source: str) -> Page:
    """Blocks and elements of a page in order."""
    page = Page()
    root = Element("", None, "", False)
    page.elements.append(root)
    at, buffer, link, links, last = root, [], 0, 0, 0

    def flush():
        nonlocal buffer, links
        if buffer:
            text = " ".join(html.unescape("".join(buffer)).split())
            if text:
                page.blocks.append(Block(text, at, links))
            buffer, links = [], 0

    def say(part: str):
        nonlocal links
        if part:
            buffer.append(part)
            if link:
                links += len(part)

    for m in TOKEN.finditer(source):
        say(source[last : m.start()])
        last = m.end()
        tag = m["tag"]
        if tag is None:
            continue
        tag = tag.lower()
        if m["end"]:
            if tag in INLINE:
                link -= tag == "a" and link > 0
                continue
            x = at
            while x is not root and x.tag != tag:
                x = x.up
            if tag == "br" or tag == "p" and x is root:
                flush() if tag == "p" else buffer.append(" ")
            elif x is not root:
                flush()
                at, link = x.up, 0
            continue
        if tag == "br":
            buffer.append(" ")
            continue
        if tag in INLINE:
            link += tag == "a"
            continue
        flush()
        if tag in VOID:
            continue
        link = 0
        x = at
        while x is not root and x.tag == "p":  # no block stands in a paragraph
            x = x.up
        if tag in CLOSES:
            y, stop = x, {"ul", "ol", "dl", "table", "tbody", "div", "article", "section", "main", "body"}
            while y is not root and y.tag not in stop:
                if y.tag in CLOSES[tag]:
                    x = y.up
                y = y.up
        words, out = names(m["attr"]) if m["attr"] else ("", False)
        if tag in ("html", "body", "main") or tag == "article" and not re.search("comment|reply|teaser|card|related|promo", words):
            out = False  # a page's frame may carry any class
        inner = False
        if tag == "header":
            y = x
            while y is not root and y.tag not in ("article", "main"):
                y = y.up
            out, inner = y is root or out, y is not root
        e = Element(tag, x, f"{x.path}/{tag}" + (f".{words}" if words else ""), x.outside or out or tag in OUTSIDE, order=len(page.elements), depth=x.depth + 1)
        if not inner and x.tag == "header" and not x.outside:
            e.outside = e.outside or tag not in HEADINGS
        e.framed = x.framed or tag in ("article", "main") and not e.outside
        page.elements.append(e)
        at = e
    say(source[last:])
    flush()
    frames = any(b.owner.framed and not b.owner.outside for b in page.blocks)
    for e in page.elements:
        e.prior = OUTSIDE_PRIOR if e.outside else UNFRAMED_PRIOR if frames and not e.framed else 1.0
    return page


def smooth(series: list[float]) -> list[float]:
    """Each value with half of its neighbours' weight."""
    n = len(series)
    return [(series[k] + 0.5 * (series[k - 1] if k else series[k]) + 0.5 * (series[k + 1] if k + 1 < n else series[k])) / 2 for k in range(n)]


def path_ratios(blocks: list[Block]) -> tuple[dict[str, float], dict[str, float]]:
    """For each path the characters outside links and the punctuation marks, by the number of its blocks."""
    chars: dict[str, float] = {}
    marks: dict[str, float] = {}
    count: dict[str, int] = {}
    for b in blocks:
        p = b.owner.path
        own = max(0, len(b.text) - 2 * b.link)
        chars[p] = chars.get(p, 0) + own
        marks[p] = marks.get(p, 0) + (len(PUNCTUATION.findall(b.text)) if own else 0)
        count[p] = count.get(p, 0) + 1
    return {p: v / count[p] for p, v in chars.items()}, {p: v / count[p] for p, v in marks.items()}


def path_scores(blocks: list[Block]) -> dict[str, float]:
    """Each path's score: the mean of the smoothed, fused ratios of its blocks, times its prior."""
    chars, marks = path_ratios(blocks)
    text, mark = smooth([chars[b.owner.path] for b in blocks]), smooth([marks[b.owner.path] for b in blocks])
    total: dict[str, float] = {}
    count: dict[str, int] = {}
    for b, t, m in zip(blocks, text, mark, strict=True):
        p = b.owner.path
        total[p] = total.get(p, 0) + t * (1 + m)
        count[p] = count.get(p, 0) + 1
    score = {p: v / count[p] for p, v in total.items()}
    after = None
    lead: dict[str, float] = {}
    for b in reversed(blocks):  # a heading goes with what it stands above
        if b.owner.tag not in HEADINGS:
            after = score[b.owner.path]
        elif after is not None:
            lead[b.owner.path] = max(lead.get(b.owner.path, 0), after)
    prior = {b.owner.path: b.owner.prior for b in blocks}
    return {p: max(v, lead.get(p, 0)) * prior[p] for p, v in score.items()}


def main_text(source: str | None, *, share: float = 0.5, held: float = 0.9) -> str:
    """The article's text: its blocks in page order, joined by one space."""
    if not source:
        return ""
    page = read_page(source)
    blocks = page.blocks
    if not blocks:
        return ""
    score = path_scores(blocks)
    chars = sum(len(b.text) * b.owner.prior for b in blocks)
    threshold = share * sum(score[b.owner.path] * len(b.text) * b.owner.prior for b in blocks) / chars
    content = {p for p, s in score.items() if s >= threshold and s > 0}
    for b in blocks:
        if b.owner.path in content:
            e, w = b.owner, score[b.owner.path] * len(b.text)
            while e is not None:
                e.weight += w
                e = e.up
    root = page.elements[0]
    if not root.weight:
        return ""
    article = max((e for e in page.elements if e.weight >= held * root.weight and e.tag not in PROSE), key=lambda e: (e.depth, -e.order), default=root)
    kept = []
    for b in blocks:
        e = b.owner
        if b.owner.path not in content:  # what stands between the content's blocks belongs to it, menus don't
            if e.prior < 1 or b.link > 0.6 * len(b.text) and e.tag not in HEADINGS or article is root:
                continue
            while e is not None and e is not article:
                e = e.up
            if e is not article:
                continue
        kept.append(b.text)
    return " ".join(kept)


def extracted(pages: DataFrame, **how) -> DataFrame:
    """page_id, url, text, n_chars of every page."""

    def run(batches):
        for batch in batches:
            texts = [main_text(h, **how) for h in batch["html"].tolist()]
            yield pd.DataFrame({"page_id": batch["page_id"], "void": batch["void"], "url": batch["url"], "text": texts, "n_chars": [len(t) for t in texts]})

    rows = kernel.plain_rows(pages, "page_id", "html", F.col("url").cast("string").alias("url"))
    return kernel.with_nulls(rows.mapInPandas(run, "page_id bigint, void boolean, url string, text string, n_chars bigint"), "page_id")


def op3_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The main text of every page."""
    return extracted(spark.read.parquet(f"{sf_dir}/pages.parquet"))
