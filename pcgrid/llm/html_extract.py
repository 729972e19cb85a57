"""Main text of web pages by tag-path ratios.

A page is cut into blocks, each with its root-to-leaf tag path. Text length,
punctuation and link text are summed by path, divided by the path's blocks,
smoothed over neighbouring paths in page order and fused into one weight. What a
page says about a path scales its weight: elements made for menus, footers, side
notes and forms, class and id words that speak of such things, page headers, and
lying outside the page's largest article. Blocks of paths that weigh a set share
of the heaviest path are content; the threshold decides everywhere, and no block
goes by its name alone. Only what a browser does not show (scripts, styles, hidden
elements) is left out before.

Nulls: a null page is empty and has an empty text. Ties: equal weights are chosen
or left together. Very long pages are read whole, in time linear in their length.
Repeated rows are extracted each; empty tables give empty results; extra columns
are not read.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from html import unescape

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ship

ship(__name__)

# Kinds of elements.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr keygen".split())
SKIPPED = "script style noscript template iframe textarea title canvas audio video datalist annotation"
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var math semantics mi mn mo mrow msup msub mfrac msqrt mtext mspace svg g text tspan object".split())
AWAY = frozenset("nav footer aside form dialog menu fieldset select button".split())
AWAY_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alertdialog alert menu menubar toolbar".split())
# Words of classes and ids. OTHERS stand for texts of other authors, AROUND for what lies around an article, INSIDE speaks for the article; a word behind a MODIFIER says nothing about the element itself.
OTHERS = frozenset("ad ads advert adverts advertisement advertising adsense sponsor sponsored promo promotion comment comments commentlist disqus respond reply replies related recommended outbrain taboola".split())
AROUND = frozenset("banner cookie cookies consent gdpr notice notices notification alert sidebar sidebars menu menus nav navbar navigation footer share sharing social newsletter subscribe signup popup modal overlay breadcrumb breadcrumbs pagination pager widget widgets masthead toolbar login search copyright".split())
INSIDE = frozenset("content article main post entry story body text".split())
MODIFIERS = frozenset("has with no without is show hide".split())
#: Factors of a path's weight.
BY_ELEMENT, BY_OTHERS, BY_NAME, BY_HEADER, BY_ZONE = 0.05, 0.05, 0.25, 0.25, 0.5
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
CLOSED_BY = {"p": frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section table ul".split()),
             "li": frozenset(["li"]), "dt": frozenset(["dt", "dd"]), "dd": frozenset(["dt", "dd"]), "td": frozenset(["td", "th", "tr"]), "th": frozenset(["td", "th", "tr"]), "tr": frozenset(["tr"]), "option": frozenset(["option"])}
NO_SCOPES, TABLE, CELLS = frozenset(), frozenset(["table"]), frozenset(("td", "th", "table"))
SCOPES = frozenset("ul ol dl table td th body html article section div main blockquote".split())

_TOKEN = re.compile(
    r"<!--(?:.*?-->|.*)|<(" + SKIPPED.replace(" ", "|") + r")\b[^>]*>(?:.*?</\1\s*>|.*)"
    r"|<(/?)([a-zA-Z][^\s/>]*)([^>\"']*+(?:\"[^\"]{0,4096}+\"[^>\"']*+|'[^']{0,4096}+'[^>\"']*+){0,64}+)>|<(/?)([a-zA-Z][^\s/>]*)([^>]*)>|<[!?/][^>]*>", re.S | re.I)
_ATTRIBUTE = re.compile(r"\b(class|id|role|hidden|aria-hidden|style)\b\s*(?:=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?", re.I)
_QUOTE_OR_END = re.compile(r"[>\"']")
_UNFINISHED = re.compile(r"<(?:!--|/?[a-zA-Z])")
_MAIN = re.compile(r"role\s*=\s*[\"']?main\b")
_NAME_PART = re.compile(r"[A-Z]?[a-z]+|[A-Z]+|\d+")
_PUNCTUATION = re.compile(r"[.,;:!?。、，！？…»«]")


def _hidden(attributes: str) -> bool:
    for m in _ATTRIBUTE.finditer(attributes):
        key, value = m[1].lower(), m[2] or m[3] or m[4] or ""
        if key == "hidden" or key == "aria-hidden" and value.lower() == "true" or key == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I):
            return True
    return False


def _roles(attributes: str) -> set[str]:
    return {w for m in _ATTRIBUTE.finditer(attributes) if m[1].lower() == "role" for w in (m[2] or m[3] or m[4] or "").lower().split()}


def _names(attributes: str) -> set[str]:
    """Words of class and id, without those behind a modifier."""
    found = set()
    for m in _ATTRIBUTE.finditer(attributes):
        if m[1].lower() in ("class", "id"):
            for name in (m[2] or m[3] or m[4] or "").split():
                words = [part.lower() for part in _NAME_PART.findall(name)]
                found.update(w for before, w in zip(["", *words], words) if before not in MODIFIERS)
    return found


def _factors(tag: str, attributes: str) -> tuple[float, float]:
    """What an element's kind, and its names, make of the weights inside it."""
    element = BY_ELEMENT if tag in AWAY or attributes and AWAY_ROLES & _roles(attributes) else 1.0
    if not attributes or tag in ("html", "body", "main"):
        return element, 1.0
    names = _names(attributes)
    if names & OTHERS:
        return element * BY_OTHERS, 1.0
    return element, BY_NAME if names & AROUND and not names & INSIDE and tag != "article" else 1.0


def _tag_end(html: str, at: int, end: int, dead: set[int]) -> int:
    """The bracket that ends the tag whose attributes start at ``at``, behind quotes of any length; -1 if there is none.

    ``dead`` keeps the quotes that lead to none, so that a page is looked through once.
    """
    seen = []
    while m := _QUOTE_OR_END.search(html, at, end):
        i = m.start()
        if html[i] == ">":
            return i
        if i in dead:
            break
        seen.append(i)
        at = html.find(html[i], i + 1, end) + 1
        if not at:
            break
    dead.update(seen)
    return -1


class Block:
    __slots__ = ("path", "parts", "links", "zone", "factor", "own", "head", "heading", "para")

    def __init__(self, place: Place):
        self.path, self.zone, self.factor, self.head, self.heading, self.para = place.path, place.zone, place.element * place.named, place.head, place.heading, place.para
        self.own, self.parts, self.links = place.own, [], 0

    def text(self) -> str:
        return " ".join("".join(self.parts).split())


class Place:
    """An open element and what holds inside it; paths are numbers, so that deep nesting costs no more than flat."""

    __slots__ = ("tag", "path", "zone", "element", "named", "own", "hidden", "head", "heading", "para", "link")

    def __init__(self, tag: str = "", path: int = 0, zone: int = 0, element: float = 1.0, named: float = 1.0, own: float = 1.0, hidden: bool = False, head: bool = False, heading: bool = False, para: bool = False, link: bool = False):
        self.tag, self.path, self.zone, self.element, self.named, self.own, self.hidden, self.head, self.heading, self.para, self.link = tag, path, zone, element, named, own, hidden, head, heading, para, link


def blocks_of(html: str) -> list[Block]:
    """Blocks in page order. zone: number of the article or main element around it, 0 outside."""
    out: list[Block] = []
    stack, open_tags, paths = [Place()], {}, {}
    here: Block | None = None
    zones = at = 0

    def put(raw: str) -> None:
        nonlocal here
        if not raw or stack[-1].hidden or here is None and not raw.strip():
            return
        if here is None:
            here = Block(stack[-1])
            out.append(here)
        decoded = unescape(raw) if "&" in raw else raw
        here.parts.append(decoded)
        if stack[-1].link:
            here.links += len(decoded)

    def close(tag: str, scopes: frozenset) -> None:
        if not open_tags.get(tag):
            return
        for i in range(len(stack) - 1, 0, -1):
            if stack[i].tag == tag:
                for gone in stack[i:]:
                    open_tags[gone.tag] -= 1
                del stack[i:]
                return
            if stack[i].tag in scopes:
                return

    end = html.rfind(">") + 1  # no tag ends behind the last bracket
    dead: set[int] = set()
    while m := _TOKEN.search(html, at, end):
        put(html[at:m.start()])
        at = m.end()
        if at == end and (m[1] and not re.search(rf"</{m[1]}\s*>$", m[0], re.I) or m[0].startswith("<!--") and not m[0].endswith("-->")):
            return out  # a script or comment that never ends takes the rest
        tag = (m[3] or m[6] or "").lower()
        if not tag:
            continue
        ends, attributes = bool(m[2] or m[5]), m[4] or m[7] or ""
        if m[6] and ("'" in attributes or '"' in attributes) and (stop := _tag_end(html, m.start(7), end, dead)) >= 0:
            attributes, at = html[m.start(7):stop], stop + 1
        if tag not in INLINE:
            here = None
        if ends:
            close(tag, CELLS if tag in ("p", "li", "span", "b", "a") else NO_SCOPES)
            continue
        if tag in VOID:
            continue
        for kind, closers in CLOSED_BY.items():
            if tag in closers:
                close(kind, SCOPES if kind != "tr" else TABLE)
        top = stack[-1]
        hidden = top.hidden or bool(attributes) and _hidden(attributes)
        element, named = _factors(tag, attributes)
        zone, inner = top.zone, tag in ("article", "main") or "role" in attributes and bool(_MAIN.search(attributes))
        own = top.own
        if not zone and not hidden and inner:
            zones += 1
            zone = zones
            if element < 1.0 and not AWAY_ROLES & _roles(attributes):  # its own names count unless it turns out to be the page's largest article
                element, own = 1.0, element
        # the names of what lies around an article say nothing about it
        element, named = max(1e-6, top.element * element), 1.0 if inner else min(top.named, named)
        path = top.path if tag in INLINE and (element, named) == (top.element, top.named) else paths.setdefault((top.path, tag, element, named, own), len(paths) + 1)
        head = not inner and (top.head or tag == "header" or "header" in attributes and "header" in _names(attributes))
        stack.append(Place(tag, path, zone, element, named, own, hidden, head, top.heading or tag in HEADINGS, top.para or tag == "p", top.link or tag == "a"))
        open_tags[tag] = open_tags.get(tag, 0) + 1
    put(_UNFINISHED.split(html[at:], maxsplit=1)[0])
    return out


def path_weights(blocks: list[tuple[Block, str]], inside: int, width: float = 1.0) -> dict[tuple[int, bool, bool], float]:
    """The weight of each path, by (path, whether in the zone ``inside``, whether in a page header)."""
    sums: dict[tuple[int, bool, bool], list[float]] = {}
    for b, t in blocks:
        s = sums.setdefault(_key(b, inside), [0, 0, 0, 0, b.factor if b.zone == inside else b.factor * b.own])
        s[0] += 1
        s[1] += len(t)
        s[2] += len(_PUNCTUATION.findall(t))
        s[3] += min(len(t), b.links)
    # the two ratios of a path, text and punctuation by block, are fused with its share of plain text
    fused = [math.log1p((text - link) / n) * (1 + math.log1p(marks / n)) * (1 - link / text) for n, text, marks, link, _ in sums.values()]
    # and smoothed over the paths that come before and after it
    nearby = [(d, math.exp(-d * d / (2 * width * width)) * (1.0 if d == 0 else 0.5)) for d in range(-2, 3)]
    weights = {}
    for i, (key, (*_, factor)) in enumerate(sums.items()):
        near = [(w, fused[i + d]) for d, w in nearby if 0 <= i + d < len(fused)]
        weights[key] = factor * (BY_HEADER if key[2] else 1.0) * (BY_ZONE if inside and not key[1] else 1.0) * sum(w * f for w, f in near) / sum(w for w, _ in near)
    return weights


def _key(b: Block, inside: int) -> tuple[int, bool, bool]:
    return b.path, b.zone == inside, b.head and not (b.zone and b.heading)


def largest_zone(blocks: list[tuple[Block, str]]) -> int:
    """The article or main element with the most plain text, 0 if there is none; what other authors wrote weighs less."""
    by_zone: dict[int, float] = {}
    for b, t in blocks:
        if b.zone:
            by_zone[b.zone] = by_zone.get(b.zone, 0.0) + b.factor * b.own * (len(t) - min(len(t), b.links))
    return max(by_zone, key=lambda z: by_zone[z], default=0)


def content_blocks(blocks: list[Block], width: float = 1.0, threshold: float = 0.3) -> list[str]:
    """Texts of the blocks whose tag path weighs at least ``threshold`` of the heaviest path, and is not mostly links."""
    usable = [(b, t) for b in blocks if (t := b.text())]
    inside = largest_zone(usable)
    weights = path_weights(usable, inside, width)
    limit = threshold * max(weights.values(), default=0.0)
    text, link = Counter(), Counter()
    for b, t in usable:
        text[_key(b, inside)] += len(t)
        link[_key(b, inside)] += min(len(t), b.links)

    def chosen(b: Block, t: str) -> bool:
        key = _key(b, inside)
        return weights[key] >= limit and (2 * link[key] <= text[key] or key[1] and b.para and b.links < len(t))

    return [t for b, t in usable if chosen(b, t)]


def main_text(html: str | None) -> str:
    return " ".join(content_blocks(blocks_of(html or "")))


def extract_pages(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars of every page."""
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for at in range(0, len(batch), 200):
                part = batch.iloc[at:at + 200]
                texts = [main_text(h) for h in part["html"]]
                yield pd.DataFrame({"page_id": part["page_id"].to_numpy(), "url": part["url"].to_numpy(), "text": texts, "n_chars": [len(t) for t in texts]})

    return pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html")).mapInPandas(run, "page_id long, url string, text string, n_chars long")
