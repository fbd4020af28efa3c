"""Main text of web pages by tag-path ratios.

A page is read once into text nodes, each with its root-to-leaf path of tags (with class and id). Text length and
punctuation are aggregated per path and divided by the path's nodes; both ratios are smoothed along the page's sequence of paths,
fused by their product and compared with the page's spread: paths at or over the threshold are content paths. On every page the
text of content paths decides which element holds the article: from the root, the search goes down as long as one child has
``SHARE`` of the content, then up to the article or main element, or to the parent with the title, that the content lies in.

Inside that element all blocks stay but two kinds: what an element or class names as no content (menus, footers, forms,
adverts, comments), unless the named element itself holds over half of the page's content, and blocks of links alone on
paths that are no content paths. Class names count by their first part (``menu-top``, but not ``no-menu`` or ``article-header``),
after words of place such as ``site`` or ``left`` by the next one.

Reading takes time linear in the page, also for broken markup: a quote opens a value only after an equals sign, and one that
is never closed ends with its tag.
Defined cases: null or empty html gives the empty string; broken markup is read as far as it goes; repeated rows repeat;
a page without any content path gives all text that is not named apart; other columns are ignored.
"""

from __future__ import annotations

import html
import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

TOKEN = re.compile(r"<!--|<[!?]|<(/?)([a-zA-Z][^\s/>]*)")
VALUE = re.compile(r">|=\s*[\"']")
MARK = re.compile(r"(?<![\w-])(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>\"']+))", re.I)
PUNCTUATION = re.compile(r"[.,;:!?…。，；：！？]")
#: Element names of HTML.
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
RAW = frozenset("script style noscript template textarea title svg iframe select".split())
BLOCK = frozenset(
    "address article aside blockquote body caption dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html li main nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
INLINE = frozenset("a abbr b bdi bdo big cite code em font i kbd mark q s small span strong sub sup tt u var".split())
#: Elements that hold blocks, into which the search for the article goes down.
HOLDERS = frozenset("article body center div form html main section table tbody td tr".split())
APART = frozenset("nav header footer aside form button dialog head menu".split())
#: First parts of class names, ids and roles that are no content, and words of place before them.
NAMES = frozenset(
    "ad ads advert adverts advertisement advertising banner breadcrumb breadcrumbs comment comments complementary consent contentinfo cookie cookies disqus footer header login masthead menu menubar modal nav navbar navigation newsletter notice notices popup promo promos promotion related replies search share sharing sidebar signup social sponsor sponsored subscribe toolbar widget widgets".split()
)
PLACES = frozenset("blog bottom desktop global left main mobile page post primary reader right secondary site sub top user".split())
#: Share of the content that a child needs for the search to go down into it.
SHARE = 0.6


@dataclass(slots=True)
class Element:
    tag: str
    label: str
    parent: int
    named: bool  # by its element or class, no content
    score: int = 0


@dataclass(slots=True)
class Node:
    path: int  # number of the root-to-leaf path of labels
    element: int
    block: int
    text: str


def named_apart(tag: str, marks: str, in_article: bool) -> bool:
    if tag in APART and not (tag == "header" and in_article):
        return True
    for name in marks.lower().split():
        parts = re.split(r"[-_]+", name)
        while len(parts) > 1 and parts[0] in PLACES:
            del parts[0]
        if parts[0] in NAMES:
            return True
    return False


def tag_end(page: str, at: int, last: dict[str, int]) -> tuple[int, int]:
    """(end of the attributes, first place after the tag). ``last`` has the last place of each quote in the page."""
    while m := VALUE.search(page, at):
        if m.group() == ">":
            return m.start(), m.end()
        quote = m.group()[-1]
        if last[quote] < m.end():  # never closed
            end = page.find(">", m.end())
            return (end, end + 1) if end >= 0 else (len(page), len(page))
        at = page.index(quote, m.end()) + 1
    return len(page), len(page)


def read(page: str) -> tuple[list[Element], list[Node]]:
    """Elements (0 is the root) and text nodes in order."""
    elements, nodes = [Element("", "", -1, False)], []
    stack: list[int] = [0]
    paths: list[int] = [0]
    numbers: dict[tuple[int, str], int] = {}
    last = {q: page.rfind(q) for q in "\"'"}
    block, at, n = 0, 0, len(page)

    def close(i: int) -> None:
        del stack[i:], paths[i:]

    def node(text: str) -> None:
        nodes.append(Node(paths[-1], stack[-1], block, html.unescape(text)))

    while at < n:
        m = TOKEN.search(page, at)
        if not m:
            node(page[at:])
            break
        if m.start() > at:
            node(page[at : m.start()])
        if m.group(2) is None:
            mark = "-->" if m.group() == "<!--" else ">"
            end = page.find(mark, m.end())
            at = end + len(mark) if end >= 0 else n
            continue
        tag = m.group(2).lower()
        end, at = tag_end(page, m.end(), last)
        attributes = page[m.end() : end]
        if tag in BLOCK:
            block += 1
        if m.group(1):
            for i in range(len(stack) - 1, 0, -1):
                if elements[stack[i]].tag == tag:
                    close(i)
                    break
                if tag in INLINE and elements[stack[i]].tag in BLOCK:
                    break
            continue
        if tag in RAW:
            shut = re.compile(rf"</{re.escape(tag)}\b[^>]*(?:>|\Z)", re.I).search(page, at)
            at = shut.end() if shut else n
            continue
        if tag == "br":
            node(" ")
        if tag in VOID or attributes.endswith("/"):
            continue
        if tag in BLOCK:  # an open paragraph, or list item before a list item, ends here
            for i in range(len(stack) - 1, 0, -1):
                open_tag = elements[stack[i]].tag
                if open_tag == "p" or (tag in ("li", "dd", "dt", "tr", "td", "th") and open_tag == tag):
                    close(i)
                    break
                if open_tag in BLOCK:
                    break
        marks = " ".join(x for g in MARK.findall(attributes) for x in g if x)
        inside = any(elements[i].tag in ("article", "main") for i in stack) if tag == "header" else False
        elements.append(Element(tag, f"{tag}.{marks}" if marks else tag, stack[-1], named_apart(tag, marks, inside)))
        stack.append(len(elements) - 1)
        paths.append(numbers.setdefault((paths[-1], elements[-1].label), len(numbers) + 1))
    return elements, nodes


def content_paths(nodes: list[Node], strength: float) -> set[int]:
    paths: dict[int, list[float]] = {}
    for x in nodes:
        if x.text.strip():
            s = paths.setdefault(x.path, [0, 0, 0])
            s[0] += len(x.text)
            s[1] += len(PUNCTUATION.findall(x.text))
            s[2] += 1
    if not paths:
        return set()
    ratio = np.array([[a / c, b / c] for a, b, c in paths.values()])
    kernel = np.array([0.25, 0.5, 0.25])
    smooth = np.stack([np.convolve(np.pad(ratio[:, i], 1, mode="edge"), kernel, "valid") for i in (0, 1)], 1)
    fused = np.sqrt((ratio[:, 0] + smooth[:, 0]) / 2 * (1 + (ratio[:, 1] + smooth[:, 1]) / 2))
    return {p for p, f in zip(paths, fused) if f >= strength * fused.std()}


def scored(elements: list[Element], nodes: list[Node], good: set, skip: list[bool] | None = None) -> int:
    """Gives every element the length of the content paths' text inside it; returns that of the page."""
    for e in elements:
        e.score = 0
    for x in nodes:
        if x.path in good and not (skip and skip[x.element]):
            elements[x.element].score += len(x.text.strip())
    for i in range(len(elements) - 1, 0, -1):  # children come after their parents
        elements[elements[i].parent].score += elements[i].score
    return elements[0].score


def main_text(page: str, strength: float = 0.5) -> str:
    elements, nodes = read(page)
    good = content_paths(nodes, strength)
    total = scored(elements, nodes, good)
    apart = [False] * len(elements)
    for i, e in enumerate(elements[1:], 1):
        apart[i] = apart[e.parent] or (e.named and not (2 * e.score > total and e.tag not in ("nav", "footer", "aside", "head")))
    total = scored(elements, nodes, good, apart)
    best: dict[int, int] = {}  # the heaviest child of each element
    for i, e in enumerate(elements[1:], 1):
        if e.tag in HOLDERS and not apart[i] and e.score > (elements[best[e.parent]].score if e.parent in best else 0):
            best[e.parent] = i
    top = 0
    while total and top in best and elements[best[top]].score >= SHARE * total:
        top = best[top]
    up = top
    while up > 0 and elements[up].tag not in ("article", "main"):
        up = elements[up].parent
    titles = {elements[i].parent for i, e in enumerate(elements) if e.tag == "h1" and not apart[i]} if up <= 0 else set()
    if up > 0:
        top = up
    elif elements[top].parent in titles and top not in titles:
        top = elements[top].parent
    inside, linked, article = [False] * len(elements), [False] * len(elements), [False] * len(elements)
    for i, e in enumerate(elements):
        inside[i] = i == top or (i > 0 and inside[e.parent])
        linked[i] = e.tag == "a" or (i > 0 and linked[e.parent])
        article[i] = e.tag in ("article", "main") or (i > 0 and article[e.parent])
    blocks: dict[int, list[str]] = {}
    links: dict[int, bool] = {}
    for x in nodes:
        if inside[x.element] and not apart[x.element]:
            blocks.setdefault(x.block, []).append(x.text)
            if x.text.strip():
                only = linked[x.element] and x.path not in good and not article[x.element]
                links[x.block] = links.get(x.block, True) and only
    lines = (" ".join("".join(parts).split()) for b, parts in blocks.items() if not links.get(b))
    return "\n".join(x for x in lines if x)


def extract(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars)."""

    def run(batches):
        for batch in common.slices(batches, 200):
            texts = [main_text(x) for x in common.as_text(batch.column(2))]
            yield pa.record_batch([batch.column(0).cast(pa.int64()), batch.column(1).cast(pa.string()), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    return rows.mapInArrow(run, "page_id bigint, url string, text string, n_chars bigint")
