"""Main text of HTML pages by tag-path ratios.

A page is read into text nodes in page order, each with its root-to-leaf path of block elements.
Per path, text length and punctuation are summed and divided by the path's nodes; the two
ratios, given to each node of the path, are smoothed along the page, multiplied (links count
against), and paths above a threshold are content. The outermost article (or else main) that holds most of
that text, or else the smallest element that holds all of it, is returned with what stands in it, short
headings too, but for parts that HTML or their names mark as menus, adverts, notices, forms or
comments. A part of a name marks an element only if most of the page's text is elsewhere; so does a
whole name where another one names content ("entry-content share"). A form is left out unless it
holds nearly all text, as a form around a whole page does.

A tag ends at the first > outside the quoted values of its attributes. Where quotes would hide every
> up to the end of the page, they count as plain characters from there on, so that reading is
linear.

Text: character references decoded; within a block white space becomes one space; blocks are
joined by one space in page order. Defined results: a null or empty page, or one without text,
gives an empty text; unclosed, stray and crossing tags are tolerated; a page without tags is its
text. page_id and url pass through, null or repeated; other columns are not read.
"""

from __future__ import annotations

import html as entities
import math
import re
from collections import defaultdict

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

_START = re.compile(r"<!--|<!\[CDATA\[|<[!?]|<(/?)([a-zA-Z][^\s/>]*)")
_STOP = re.compile(r"""[>"']""")
_NAMES = re.compile(r"""(?:^|\s)(class|id|role)\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+)""", re.I)
_HIDDEN = re.compile(r"""(?:^|\s)hidden(?=[\s=/]|$)|aria-hidden\s*=\s*["']?true|display\s*:\s*none""", re.I)
_PUNCTUATION = re.compile(r"[.,;:!?…。，、；：！？]")

# HTML element kinds.
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
INLINE = set(
    "a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr".split()
)
SILENT = set("head script style noscript template svg math iframe object canvas audio video select datalist textarea button nav aside footer dialog menu".split())
RAW = set("script style textarea title noscript iframe template xmp".split())
PARAGRAPHS = set("p h1 h2 h3 h4 h5 h6 li dt dd td th pre blockquote figcaption caption".split())
# A start tag of the key closes an open element of its values.
CLOSES = {
    "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"},
    "option": {"option"}, "body": {"head"},
}
# Name parts of elements that are not the article.
ASIDE = set(
    "ad ads advert advertisement advertising sponsor sponsored banner promo promotion cookie cookies consent gdpr notice alert popup modal overlay "
    "nav navbar navigation menu breadcrumb breadcrumbs sidebar widget toolbar pagination pager footer masthead topbar "
    "comment comments disqus reply replies respond share sharing social related recommended newsletter subscribe subscription signup login search".split()
)
# Name parts of elements that may be the article.
CONTENT = set("article body content entry layout main page post site story text wrapper".split())
# A name with one of these says how the page is, not what the element is.
STATES = set("no not without with has is open closed enabled disabled".split())
_PARTS = re.compile(r"[A-Za-z]+")
SPREAD = 1.0  # of the smoothing along the page, in nodes
SHARE = 0.2  # of the strongest node's score that makes content
MOST, NEARLY_ALL = 0.5, 0.9  # of the page's text that a marked element, a form must hold to be no part beside it
ARTICLE = 0.6  # of the content that an article or main element must hold to be preferred


class _Open:
    __slots__ = ("tag", "label", "silent", "number", "weak")

    def __init__(self, tag: str, label: str, silent: bool, number: int, weak: tuple[tuple[int, float], ...]):
        self.tag, self.label, self.silent, self.number, self.weak = tag, label, silent, number, weak


def _opened(tag: str, attributes: str, stack: list[_Open], number: int) -> _Open:
    whole = [w for _, v in _NAMES.findall(attributes) for w in v.lower().strip("\"'").split()] if attributes else []
    names = [n for w in whole for n in _PARTS.findall(w)]
    silent = stack[-1].silent if stack else False
    named = tag not in ("body", "html", "article", "main")
    doubted = any(not CONTENT.isdisjoint(_PARTS.findall(w)) for w in whole)
    silent = silent or tag in SILENT or named and not doubted and any(w in ASIDE for w in whole)
    weak = stack[-1].weak if stack else ()
    if tag == "form":
        weak = (*weak, (number, NEARLY_ALL))
    elif named and any(not parts.isdisjoint(ASIDE) and parts.isdisjoint(STATES) for parts in (set(_PARTS.findall(w)) for w in whole)):
        weak = (*weak, (number, MOST))
    silent = silent or tag == "header" and not any(x.tag in ("article", "main") for x in stack)
    silent = silent or bool(attributes) and tag != "body" and bool(_HIDDEN.search(attributes))
    return _Open(tag, f"{tag}.{names[0]}" if names else tag, silent, number, weak)


class _Tags:
    """Reads the tags of a page from left to right."""

    def __init__(self, page: str):
        self.page, self.quotes, self.unclosed = page, True, set()

    def _end(self, at: int) -> int:
        """Where the tag that is open at `at` ends; -1 if nowhere."""
        page, start = self.page, at
        while self.quotes and (m := _STOP.search(page, at)):
            at = m.end()
            if m[0] == ">":
                return m.start()
            if m[0] not in self.unclosed and page[max(start, m.start() - 50) : m.start()].rstrip().endswith("="):  # a value begins
                close = page.find(m[0], at)
                if close < 0:
                    self.unclosed.add(m[0])  # none further on either
                else:
                    at = close + 1
        end = page.find(">", start)
        if end >= 0:
            self.quotes = False
        return end

    def next(self, at: int) -> tuple[int, int, str, str, str] | None:
        """(start, end, "/" of an end tag, name, attributes) of the next tag; no name for comments and the like."""
        m = _START.search(self.page, at)
        if not m:
            return None
        if m[2]:
            end = self._end(m.end())
            return None if end < 0 else (m.start(), end + 1, m[1], m[2].lower(), self.page[m.end() : end])
        close = {"<!--": "-->", "<![CDATA[": "]]>"}.get(m[0], ">")
        end = self.page.find(close, m.end())
        return m.start(), len(self.page) if end < 0 else end + len(close), "", "", ""


def text_nodes(page: str) -> list[tuple[tuple[int, ...], str, str, int]]:
    """(numbers of the open elements, path, text, characters in links) of every text that no
    marked part holds, a node per run between block tags."""
    nodes, stack, piece, weak = [], [], [], []
    number = links = linked = 0

    def end_node():
        nonlocal linked
        text = " ".join(entities.unescape("".join(piece)).split())
        if text and not (stack and stack[-1].silent):
            nodes.append((tuple(x.number for x in stack), "/".join(x.label for x in stack), text, min(linked, len(text))))
            weak.append(stack[-1].weak if stack else ())
        piece.clear()
        linked = 0

    def take(raw: str):
        nonlocal linked
        if raw:
            piece.append(raw)
            linked += len(raw) * (links > 0)

    at, size, tags = 0, len(page), _Tags(page)
    while at < size:
        found = tags.next(at)
        if not found:
            take(page[at:])
            break
        start, end, close, tag, attributes = found
        take(page[at:start])
        at = end
        if not tag:
            continue
        if tag in INLINE and tag not in RAW:
            if tag == "a":
                links = 0 if close else 1
            continue
        end_node()
        if tag == "br" or tag in VOID:
            continue
        if close:
            for i in range(len(stack) - 1, -1, -1):
                if stack[i].tag == tag:
                    del stack[i:]
                    break
        else:
            links = 0
            if stack and stack[-1].tag == "p":
                stack.pop()
            while stack and stack[-1].tag in CLOSES.get(tag, ()):
                stack.pop()
            if tag in RAW:  # nothing inside is markup
                m = re.compile(rf"</{re.escape(tag)}\s*>", re.I).search(page, at)
                at = m.end() if m else size
                continue
            number += 1
            stack.append(_opened(tag, attributes, stack, number))
    end_node()
    inside: dict[int, int] = defaultdict(int)
    for marks, node in zip(weak, nodes, strict=True):
        for n, _ in marks:
            inside[n] += len(node[2])
    total = sum(len(node[2]) for node in nodes)
    return [node for marks, node in zip(weak, nodes, strict=True) if all(inside[n] > share * total for n, share in marks)]


def path_scores(nodes: list[tuple]) -> list[float]:
    """Fused and smoothed ratio of every node."""
    length, marks, count, linked = defaultdict(int), defaultdict(int), defaultdict(int), defaultdict(int)
    for _, path, text, inside in nodes:
        length[path] += len(text)
        marks[path] += len(_PUNCTUATION.findall(text))
        linked[path] += inside
        count[path] += 1
    raw = [(length[p] / count[p], (1 + marks[p]) / count[p], 1 - linked[p] / length[p]) for _, p, _, _ in nodes]
    reach = math.ceil(3 * SPREAD)
    weights = [math.exp(-(d * d) / (2 * SPREAD * SPREAD)) for d in range(-reach, reach + 1)]
    scores = []
    for i in range(len(raw)):
        near = [(w, raw[i + d]) for d, w in zip(range(-reach, reach + 1), weights, strict=True) if 0 <= i + d < len(raw)]
        total = sum(w for w, _ in near)
        size, punctuation = (sum(w * r[j] for w, r in near) / total for j in (0, 1))
        scores.append(size * punctuation * raw[i][2])
    return scores


def main_text(page: str | None) -> str:
    nodes = text_nodes(page) if page else []
    if not nodes:
        return ""
    scores = path_scores(nodes)
    best: dict[str, float] = defaultdict(float)
    for (_, path, _, _), s in zip(nodes, scores, strict=True):
        best[path] = max(best[path], s)
    top = max(best.values())
    content = {p for p, s in best.items() if s >= SHARE * top}
    held: dict[int, int] = defaultdict(int)
    tags: dict[int, str] = {}
    for numbers, path, text, _ in nodes:
        if path in content:
            kinds = [label.partition(".")[0] for label in path.split("/")] if numbers else []
            leaf = bool(kinds) and kinds[-1] in PARAGRAPHS  # a paragraph is no container
            for n, kind in list(zip(numbers, kinds, strict=True))[: len(numbers) - leaf]:
                held[n] += len(text)
                tags[n] = kind
    total = sum(len(t) for _, p, t, _ in nodes if p in content)
    # Elements that hold more than half are nested in each other; the first opened is the outermost.
    preferred = (min((n for n, size in held.items() if tags[n] == kind and size >= ARTICLE * total), default=None) for kind in ("article", "main"))
    covering = max((n for n, size in held.items() if size == total), default=None)
    article = next((n for n in preferred if n is not None), covering)
    return " ".join(t for numbers, _, t, _ in nodes if article is None or article in numbers)


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text and n_chars of every page."""

    def run(batches):
        for pdf in batches:
            texts = [main_text(h) for h in pdf.html]
            yield pd.DataFrame({"page_id": pdf.page_id.astype("Int64"), "url": pdf.url, "text": texts, "n_chars": [len(t) for t in texts]})

    return pages.select(F.col("page_id").cast("long"), "url", "html").mapInPandas(run, "page_id long, url string, text string, n_chars long")
