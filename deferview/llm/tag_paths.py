"""Main text of HTML pages by tag-path ratios.

A page is read once into text blocks; a block belongs to the path of block-level
tags (with class words) from the root to it.  Per path, text length and punctuation
per block are aggregated, smoothed over neighbouring paths in page order (the more, the
more of their tags they share), fused with the share of text outside links, and
thresholded.  The nearest common ancestor of the chosen paths' blocks is the content node.
Every block below it is kept, but for paths of links and for marked ones that are not
chosen themselves.

Tags and class words are one factor of a path's score: above 1 for those that say
content, small for those that say side matter (footers, asides, notices, adverts,
comments).  They choose nothing by themselves: menus go because they are links, and a
page whose names mean nothing is cut by its ratios alone.  Class words say nothing on
html, body, main and article, nor on an element that holds most of the page's text.
What a browser does not show (scripts, styles, hidden elements, form controls) is no text.

Null or empty html: empty text.  Broken markup: unclosed blocks end where HTML lets
them end, stray "<" is text.  Long pages are read whole, in time proportional to their
length.  Equal scores: all that reach the threshold are chosen.  Repeated rows give repeated
results; columns other than page_id, url and html are ignored.  An empty table
gives no rows.
"""

from __future__ import annotations

import html as _html
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field
from math import exp, log1p

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deferview.llm.common import lean

#: HTML element names and common class words.
INLINE = frozenset(
    "a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark q ruby rb rp rt s samp small span strike strong sub sup time tt u var wbr".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe template xmp noembed noframes svg math".split())
HIDDEN = frozenset("head button select menu dialog object canvas audio video map".split())
SIDE_TAGS = frozenset("aside footer form fieldset header".split())
ENDS_P = frozenset(
    (
        "address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form "
        "h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section table ul"
    ).split()
)
SAME = {
    "li": ("li",),
    "dt": ("dt", "dd"),
    "dd": ("dt", "dd"),
    "tr": ("tr", "td", "th"),
    "td": ("td", "th"),
    "th": ("td", "th"),
    "option": ("option",),
    "tbody": ("tr", "td", "th", "thead", "tbody"),
    "tfoot": ("tr", "td", "th", "tbody"),
}
SCOPE = {"li": ("ul", "ol", "menu"), "dt": ("dl",), "dd": ("dl",), "option": ("select",), **dict.fromkeys(("tr", "td", "th", "tbody", "tfoot"), ("table",))}
JUNK = frozenset(
    (
        "ad ads adv advert advertisement advertising adsense sponsor sponsored promo promotion banner sidebar rail footer "
        "comment comments commentlist disqus reply replies respond notice alert cookie cookies consent gdpr subscribe newsletter signup "
        "share sharing social related recommended breadcrumb breadcrumbs pagination pager popup modal overlay toolbar widget login search skip "
        "masthead topbar copyright header"
    ).split()
)
GOOD = frozenset("article content main post entry story".split())
JUNK_ROLES = frozenset("banner contentinfo complementary search form dialog alert".split())
STOPS = re.compile(r"[.,;:!?…。，、；：！？]")
TAG = re.compile(r"</?[A-Za-z][^\s/>]*")
PART = re.compile(r"[^>\"'=]*(?:=\s*(?:\"[^\"]*\"|'[^']*')?)?")  # of a tag: up to and with one quoted value
ATTR = re.compile(r"([^\s\"'<>/=]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?")
WHOLE = frozenset("html body main article".split())  # class words never mark these
GOOD_FACTOR, SIDE_FACTOR = 1.25, 0.02  # of the score of a path that tags or class words mark
OUTSIDE = 20  # an element holds the main text unless a 20th of the page is content words' text elsewhere
KEEP_SHARE = 0.7  # of the best path's fused score
KIN = 4  # power of the share of tags that two neighbouring paths have in common
LINKS = 0.5  # a path is one of links if they hold more of its text


@dataclass
class Path:
    parent: int
    tag: str
    depth: int = 0
    hidden: bool = False
    good: bool = False
    side_tag: bool = False
    side: bool = False
    blocks: int = 0
    chars: int = 0
    stops: int = 0
    link: int = 0

    @property
    def factor(self) -> float:
        return SIDE_FACTOR if self.side or self.side_tag else GOOD_FACTOR if self.good else 1.0


@dataclass
class Page:
    paths: list[Path] = field(default_factory=lambda: [Path(-1, "")])
    blocks: list[tuple[int, int, str]] = field(default_factory=list)  # path, element, text
    parents: list[int] = field(default_factory=lambda: [-1])  # of each element; a parent comes before its children
    tags: list[str] = field(default_factory=lambda: [""])


def marks(tag: str, attrs: str, inside_good: bool) -> tuple[str, bool, bool, bool, bool]:
    """Path label of a tag, whether it is hidden, says content, says side matter by its name, by class words."""
    hidden, good, side_tag, side, label = tag in HIDDEN, tag in ("article", "main"), tag in SIDE_TAGS, False, tag
    for name, *values in ATTR.findall(attrs) if attrs and not attrs.isspace() else ():
        name, value = name.lower(), "".join(values)
        if name == "hidden" or (name == "aria-hidden" and value.lower() == "true"):
            hidden, label = True, f"{label}[hidden]"
        elif name == "role":
            side, good = side or value.lower() in JUNK_ROLES, good or value.lower() in ("main", "article")
            label = f"{label}[{value.lower()}]"
        elif name in ("class", "id"):
            words = [w for w in re.split(r"[^a-z]+", re.sub(r"(?<=[a-z])(?=[A-Z])", " ", value).lower()) if w]
            found = JUNK.intersection(words)
            side, good = side or bool(found - {"header"} or (found and not inside_good)), good or not GOOD.isdisjoint(words)
            label += "." + ".".join(sorted(value.split()))
    if tag == "header" and inside_good:
        side_tag = False
    return label, hidden, good, side_tag, side and tag not in WHOLE


def scan(html: str) -> Iterator[tuple[str, str, str]]:
    """(text, tag, attributes) in page order, each once; an end tag's name begins with "/".

    One step forward after the other: no part of the page is looked at twice.
    """
    at, n, ends = 0, len(html), {}
    text: list[str] = []

    def find(what: str, start: int) -> int:
        """Where ``what`` is next, n if nowhere; a search that found nothing is not repeated."""
        if ends.get(what, -1) < start:
            found = html.find(what, start)
            ends[what] = n if found < 0 else found
        return ends[what]

    while at < n:
        open_ = find("<", at)
        text.append(html[at:open_])
        if open_ >= n:
            break
        m = TAG.match(html, open_)
        if m is None:
            at = open_ + 1
            if html.startswith("<!--", open_):
                at = find("-->", open_ + 4) + 3
            elif html.startswith("<![CDATA[", open_):
                at = find("]]>", open_ + 9)
                text.append(_html.escape(html[open_ + 9 : at]))
                at += 3
            elif html[at : at + 1] in ("!", "?"):
                at = find(">", open_) + 1
            else:
                text.append("<")
            continue
        at, close = m.end(), find(">", m.end())
        if close >= n:  # never closed: text
            text.append(html[open_:at])
            continue
        while at < n and html[at] != ">":  # quoted values may hold ">"
            quoted = PART.match(html, at, close + 1)
            step = quoted.end()
            if step < n and html[step] in "\"'" and html[at:step].rstrip().endswith("="):  # its end lies beyond ">"
                end = find(html[step], step + 1)
                step = close if end >= n else end + 1
                close = max(close, find(">", step) if step > close else close)
            at = step if step > at else at + 1
        yield "".join(text), m[0][1:], html[m.end() : at]
        text.clear()
        at += 1
    if text:
        yield "".join(text), "", ""


def read(html: str) -> Page:
    """Blocks of text in page order with their paths, and each path's totals."""
    page, known = Page(), {}
    stack: list[tuple[str, int, int]] = [("", 0, 0)]  # tag, path, element
    held = Counter()  # tags on the stack
    text: list[str] = []
    link = link_chars = 0
    raw = ""

    def flush() -> None:
        nonlocal link_chars
        if text:
            s = " ".join(_html.unescape("".join(text)).split())
            text.clear()
            if s:
                p = page.paths[stack[-1][1]]
                p.blocks, p.chars, p.stops, p.link = p.blocks + 1, p.chars + len(s), p.stops + len(STOPS.findall(s)), p.link + min(len(s), link_chars)
                page.blocks.append((*stack[-1][1:], s))
        link_chars = 0

    def close(names: tuple[str, ...], scope: tuple[str, ...] = ()) -> bool:
        if not any(held[t] for t in names):
            return False
        for i in range(len(stack) - 1, 0, -1):
            if stack[i][0] in scope:
                return False
            if stack[i][0] in names:
                flush()
                held.subtract(t for t, _, _ in stack[i:])
                del stack[i:]
                return True
        return False

    for piece, name, attrs in scan(html):
        tag = name.lower()
        if raw:  # text up to its end tag is none
            if tag == f"/{raw}":
                raw = ""
            continue
        if piece:
            text.append(piece)
            link_chars += len(piece) if link else 0
        if not tag:
            continue
        if tag[0] == "/":
            tag = tag[1:]
            if tag == "a":
                link = max(0, link - 1)
            elif tag not in INLINE and tag not in VOID:
                flush()
                close((tag,))
            continue
        if tag in RAW:
            raw = tag
            continue
        if tag in INLINE:
            if tag == "br":
                text.append(" ")
            elif tag == "a":
                link = 1  # links do not nest
            continue
        flush()
        link = 0
        if tag in ENDS_P:
            close(("p",), ("td", "th", "li", "div", "section", "article", "body", "blockquote", "button", "table"))
        if tag in SAME:
            while close(SAME[tag], SCOPE[tag]):
                pass
        if tag in VOID:
            continue
        up = page.paths[stack[-1][1]]
        key = (stack[-1][1], tag, attrs)
        if key not in known:
            label, hidden, good, side_tag, side = marks(tag, attrs, up.good)
            by_label = (stack[-1][1], label)
            if by_label not in known:
                known[by_label] = len(page.paths)
                page.paths.append(Path(stack[-1][1], tag, up.depth + 1, hidden or up.hidden, good or up.good, side_tag or up.side_tag, side))
            known[key] = known[by_label]
        page.parents.append(stack[-1][2])
        page.tags.append(tag)
        stack.append((tag, known[key], len(page.parents) - 1))
        held[tag] += 1
    flush()
    settle_sides(page.paths)
    return page


def settle_sides(paths: list[Path]) -> None:
    """Side marks that stand, handed down to descendants.

    A mark falls on an element that holds over half of the page's text, unless a path
    that says content, and that no mark covers, has text elsewhere.
    """
    if not any(p.side for p in paths):
        return
    held = [0 if p.hidden or p.side_tag else p.chars for p in paths]
    for i in range(len(paths) - 1, 0, -1):  # parents come before children
        held[paths[i].parent] += held[i]
    for i, p in enumerate(paths):
        if p.side and i and not paths[p.parent].side and 2 * held[i] > held[0]:
            covered, elsewhere = [False] * len(paths), 0
            for k, q in enumerate(paths):
                covered[k] = q.side or (k > 0 and covered[q.parent])
                elsewhere += q.chars if q.good and not q.hidden and not covered[k] else 0
            p.side = OUTSIDE * elsewhere >= held[0]
        p.side = p.side or (i > 0 and paths[p.parent].side)


def kinship(paths: list[Path], i: int, k: int) -> float:
    """Share of their tags that two paths have in common from the root."""
    a, b = i, k
    while a != b:
        a, b = (paths[a].parent, b) if paths[a].depth >= paths[b].depth else (a, paths[b].parent)
    return (1 + paths[a].depth) / (1 + max(paths[i].depth, paths[k].depth))


def ratios(paths: list[Path]) -> list[float]:
    """Of each path: smoothed text and punctuation per block, fused with its text outside links."""
    seen = [i for i, p in enumerate(paths) if p.blocks and not p.hidden]
    raw = [(paths[i].chars / paths[i].blocks, paths[i].stops / paths[i].blocks) for i in seen]
    kernel = [(d, exp(-d * d / 2)) for d in (-1, 0, 1)]
    out = [0.0] * len(paths)
    for k, i in enumerate(seen):
        p = paths[i]
        near = [(raw[k + d], w * kinship(paths, i, seen[k + d]) ** KIN) for d, w in kernel if 0 <= k + d < len(seen) and paths[seen[k + d]].factor == p.factor]
        total = sum(w for _, w in near)
        chars, stops = (sum(x[j] * w for x, w in near) / total for j in (0, 1))
        out[i] = log1p(chars) * (1 + log1p(stops)) * log1p(p.chars) * (1 - 0.9 * p.link / p.chars)
    return out


def fused(paths: list[Path]) -> list[float]:
    """Score of each path: its ratios times the factor of its marks."""
    return [x * p.factor for x, p in zip(ratios(paths), paths, strict=True)]


def content(page: Page) -> list[str]:
    """Blocks below the content node; paths of links and marked ones that are not chosen left out."""
    paths, score = page.paths, fused(page.paths)
    best = max(score)
    if best <= 0:
        return []
    picked = {i for i, x in enumerate(score) if x >= KEEP_SHARE * best}
    node = -1
    for path, element, _ in page.blocks:
        while path in picked and node != element:  # the nearest common ancestor; ids grow downwards
            if node < 0:
                node = element
            elif node > element:
                node = page.parents[node]
            else:
                element = page.parents[element]
    if len(picked) == 1 and page.tags[node] not in ("article", "main", "body", "td", "div", "section") and page.parents[node] > 0:
        node = page.parents[node]  # one block: its siblings belong to the same node
    under = [i == node for i in range(len(page.parents))]
    for i in range(node + 1, len(under)):
        under[i] = under[page.parents[i]] or i == node
    keep = [not p.hidden and (i in picked or (p.factor >= 1 and p.link <= LINKS * p.chars)) for i, p in enumerate(paths)]
    return [s for i, element, s in page.blocks if under[element] and keep[i]]


def main_text(html: str) -> str:
    return "\n\n".join(content(read(html)))


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars (code points) of every row's whole html."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = [main_text(h.as_py()) for h in b.column("html")]
            cols = [b.column("page_id"), b.column("url"), pa.array(got, pa.string()), pa.array([len(g) for g in got], pa.int64())]
            yield pa.RecordBatch.from_arrays(cols, names=["page_id", "url", "text", "n_chars"])

    rows = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html"))
    kind = rows.schema["page_id"].dataType.simpleString()
    return rows.mapInArrow(lean(run), f"page_id {kind}, url string, text string, n_chars long")
