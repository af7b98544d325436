"""Main text of web pages: parser events, text-to-tag ratios of lines, smoothing, clustering.

The standard library's parser streams events. A line ends at a line break of the source or
at a block-level tag, so that pages written in one line have lines too. Each line has its
characters and tags; their ratios are smoothed with a Gaussian and split by a threshold,
the standard deviation of the smoothed ratios. A block (the text between two block-level
tags) with a line above it is content.

Regions. Where article or main elements hold half of the content's characters or more, the
regions are all such elements that hold content. Else they are, inside the innermost
container around all content: blocks that lie in it directly, and its child containers
that hold content, lie between others that do, hold the heading in front of them, or are
sections beside such sections. Short
paragraphs and headings inside a region belong to it, so nothing of an article is
dropped for being short.

Tags are hints. Menus, asides, forms, footers and the like by their tag or role are left out
before ratios are taken, and so are elements whose class or id consists of known boilerplate words
only ("comment-list", not "search-method"); if nothing else is left, the latter stay. Menus
without such a mark are lists whose items are all links, and blocks of three or more short links.

Edge cases: null or empty html gives an empty text; html cut off in the middle keeps
what came before (an unfinished tag or comment is markup); markup without any block is
one block; an article inside a menu or header that was never closed ends it; equal and very
long pages need no special care; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import picked

#: Fixed values of HTML: tags that end a block, that have no content, and that show no article text.
BLOCK = set("address article aside blockquote body center caption dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol optgroup option p pre section summary table tbody td tfoot th thead title tr ul".split())
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
HIDDEN = set("aside audio button canvas datalist dialog embed footer form head iframe input map menu nav noscript object option script search select style svg template textarea title video".split())
ROLES = {"navigation", "banner", "contentinfo", "complementary", "search", "form", "dialog", "alert", "alertdialog", "menu", "menubar", "toolbar"}
#: Elements that an article never lies in: it ends them.
BEFORE_ARTICLE = {"nav", "menu", "header", "form"}
#: Containers that can be a region.
REGION = set("article main section div body td html".split())
HEADINGS = {"h1", "h2"}
#: Words of class names and ids that mark boilerplate, words that only go with them, and whole names.
NOUNS = set("ad ads advert adverts advertisement advertising banner sponsor sponsored promo promotion comment comments commentlist disqus replies reply respond cookie cookies consent gdpr notice popup modal newsletter subscribe subscription signup share sharing social sidebar menu nav navbar navigation breadcrumb breadcrumbs pager pagination footer masthead toolbar widget widgets related recommended login searchform".split())
BOXES = set("area articles bar block bottom box buttons column container foot form global head header heading holder icons inner item items left line link links list main menu news outer page panel posts primary reader readers right secondary section site small sticky stories text this thread title top user wrap wrapper".split())
WHOLE = set("search search-form search-box search-bar site-header page-header global-header side side-bar side-column side-panel foot toc skip skip-link".split())
SPACE = re.compile(r"\s+")
CAMEL = re.compile(r"(?<=[a-z])(?=[A-Z])")


def boilerplate_name(names: str) -> bool:
    """Whether one of the class names (or the id) is made of boilerplate words only."""
    for name in CAMEL.sub("-", names).lower().split():
        words = [w.rstrip("0123456789") for w in re.split(r"[-_]+", name) if w.rstrip("0123456789")]
        if "-".join(words) in WHOLE or (words and all(w in NOUNS or w in BOXES for w in words) and any(w in NOUNS for w in words)):
            return True
    return False


@dataclass
class Block:
    path: tuple[int, ...]  # numbers of the open containers
    tag: str  # of the innermost block-level element
    soft: bool  # marked as boilerplate by a class name or id
    group: int  # number of the open list, 0 for none
    text: str = ""
    linked: int = 0  # characters inside links
    links: int = 0
    lines: list[int] = field(default_factory=list)


class Blocks(HTMLParser):
    """Collects blocks and the characters and tags of lines."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.stack: list[tuple[str, bool, bool, int]] = []  # tag, hidden, soft, number
        self.numbers = self.hidden = self.soft = self.articles = self.anchors = 0
        self.blocks: list[Block] = []
        self.parts: list[str] = []
        self.linked = self.links = 0
        self.chars, self.tags, self.off = [0], [0], [False]  # of lines; off: belongs to left-out markup
        self.used: list[int] = []
        self.path: list[int] = [0]
        self.kinds: dict[int, str] = {0: "root"}
        self.lists: list[int] = []

    def end_line(self) -> None:
        self.chars.append(0)
        self.tags.append(0)
        self.off.append(bool(self.soft))

    def flush(self) -> None:
        text = SPACE.sub(" ", "".join(self.parts)).strip() if self.parts else ""
        if text:
            tag = next((t for t, *_ in reversed(self.stack) if t in BLOCK), "")
            self.blocks.append(Block(tuple(self.path), tag, bool(self.soft), self.lists[-1] if self.lists else 0, text, self.linked, self.links, self.used))
        self.parts, self.linked, self.links, self.used = [], 0, 0, []
        if self.chars[-1] or self.tags[-1]:
            self.end_line()

    def hides(self, tag: str, attrs: dict[str, str | None]) -> bool:
        if tag in HIDDEN or "hidden" in attrs or (attrs.get("aria-hidden") or "").lower() == "true":
            return True
        if tag == "header" and not self.articles:
            return True
        if tag in ("html", "body", "article", "main"):
            return False
        return (attrs.get("role") or "").lower() in ROLES or bool(re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", attrs.get("style") or "", re.I))

    def handle_starttag(self, tag, attrs):
        if tag == "br" or tag == "wbr":
            if not self.hidden:
                self.tags[-1] += 1
                self.parts.append(" " if tag == "br" else "")
            return
        if tag in ("article", "main") and self.hidden:
            for i, (open_tag, gone, _, _) in enumerate(self.stack):
                if gone and open_tag in BEFORE_ARTICLE:
                    self.pop_to(i)
                    break
        if tag in BLOCK:
            self.flush()
            if tag == "p" or self.stack and self.stack[-1][0] == "p":
                self.close_open("p", {"article", "body", "div", "section", "td", "li", "main", "blockquote"})
        if not self.hidden:
            self.tags[-1] += 1
        if tag in VOID:
            return
        known = dict(attrs)
        gone = self.hides(tag, known)
        soft = tag not in ("html", "body", "main") and any(boilerplate_name(known.get(k) or "") for k in ("class", "id"))
        self.numbers += 1
        self.stack.append((tag, gone, soft, self.numbers))
        self.hidden += gone
        self.soft += soft
        self.off[-1] = self.off[-1] or bool(soft)
        self.articles += tag in ("article", "main")
        self.anchors += tag == "a"
        self.links += tag == "a" and not self.hidden
        if tag in REGION:
            self.path.append(self.numbers)
            self.kinds[self.numbers] = tag
        if tag in ("ul", "ol", "dl"):
            self.lists.append(self.numbers)

    def handle_startendtag(self, tag, attrs):
        self.handle_starttag(tag, attrs)
        if tag not in VOID:
            self.handle_endtag(tag)

    def close_open(self, tag: str, fence: set[str]) -> None:
        for i in range(len(self.stack) - 1, -1, -1):
            if self.stack[i][0] == tag:
                self.pop_to(i)
                return
            if self.stack[i][0] in fence:
                return

    def pop_to(self, i: int) -> None:
        while len(self.stack) > i:
            tag, gone, soft, number = self.stack.pop()
            self.hidden -= gone
            self.soft -= soft
            self.articles -= tag in ("article", "main")
            self.anchors -= tag == "a"
            if self.path[-1] == number:
                self.path.pop()
            if self.lists and self.lists[-1] == number:
                self.lists.pop()
        self.off[-1] = bool(self.soft)

    def handle_endtag(self, tag):
        if tag in BLOCK:
            self.flush()
        if tag in VOID:
            return
        for i in range(len(self.stack) - 1, -1, -1):
            if self.stack[i][0] == tag:
                self.pop_to(i)
                return
            # an inline end tag doesn't reach out of the block it is in
            if tag not in BLOCK and self.stack[i][0] in BLOCK:
                return

    def handle_data(self, data):
        if self.hidden:
            return
        self.parts.append(data)
        for k, piece in enumerate(data.split("\n")):
            if k and (self.chars[-1] or self.tags[-1]):
                self.end_line()
            if n := len(piece.strip()):
                self.chars[-1] += n
                self.linked += n if self.anchors else 0
                if not self.used or self.used[-1] != len(self.chars) - 1:
                    self.used.append(len(self.chars) - 1)

    def unknown_decl(self, data):
        pass


def smooth(ratios: np.ndarray, sigma: float = 1.0) -> np.ndarray:
    reach = int(3 * sigma)
    kernel = np.exp(-np.square(np.arange(-reach, reach + 1)) / (2 * sigma * sigma))
    total = np.convolve(ratios, kernel, "full")[reach : reach + len(ratios)]
    return total / np.convolve(np.ones(len(ratios)), kernel, "full")[reach : reach + len(ratios)]


def link_menus(blocks: list[Block]) -> list[Block]:
    """blocks without lists of two and more items that are all links, and blocks of three and more short links."""
    all_link = lambda b: b.links and b.linked >= 0.95 * len(b.text.replace(" ", ""))
    items: dict[int, list[bool]] = {}
    for b in blocks:
        if b.group:
            items.setdefault(b.group, []).append(bool(all_link(b)))
    menus = {g for g, x in items.items() if len(x) > 1 and all(x)}
    return [b for b in blocks if b.group not in menus and not (b.links > 2 and b.linked >= 0.8 * len(b.text.replace(" ", "")) and len(b.text) <= 30 * b.links)]


def content_blocks(page: Blocks, blocks: list[Block]) -> list[bool]:
    """Whether a line of the block lies above the threshold of the smoothed ratios."""
    soft = any(b.soft for b in blocks)
    lines = [i for i in range(len(page.chars)) if (page.chars[i] or page.tags[i]) and (soft or not page.off[i])]
    ratios = smooth(np.array([page.chars[i] / max(1, page.tags[i]) for i in lines], dtype=float))
    least = min(float(ratios.std()), float(ratios.max()))
    above = {i for i, r in zip(lines, ratios) if r >= least}
    return [not above.isdisjoint(b.lines) for b in blocks]


def regions(page: Blocks, blocks: list[Block], content: list[bool]) -> list[Block]:
    """The blocks of all regions, in page order."""
    whole = sum(len(b.text) for b, c in zip(blocks, content) if c)
    outer = [next((n for n in b.path if page.kinds[n] in ("article", "main")), 0) for b in blocks]
    held = {n for n, c in zip(outer, content) if n and c}
    if held and 2 * sum(len(b.text) for b, n, c in zip(blocks, outer, content) if n and c) >= whole:
        return [b for b, n in zip(blocks, outer) if n in held]
    at = [i for i, c in enumerate(content) if c]
    titles = [i for i in range(at[0]) if blocks[i].tag == "h1"]
    around = blocks[at[0]].path
    for i in (*at, *titles[-1:]):
        p = blocks[i].path
        around = around[: next((k for k, (x, y) in enumerate(zip(around, p)) if x != y), min(len(around), len(p)))]
    child = [b.path[len(around)] if b.path[: len(around)] == around and len(b.path) > len(around) else 0 for b in blocks]
    rich = {child[i] for i in at}
    headed = {child[i] for i in range(at[0]) if blocks[i].tag in HEADINGS}
    if any(page.kinds.get(n) == "section" for n in rich):  # an article in sections: all of them
        rich |= {n for n in child if page.kinds.get(n) == "section"}
    return [b for i, b in enumerate(blocks) if b.path[: len(around)] == around and (not child[i] or child[i] in rich or child[i] in headed or at[0] < i < at[-1])]


def main_text(html: str | None) -> str:
    if not html:
        return ""
    page = Blocks()
    tail = html.rfind("<")
    if tail > html.rfind(">") and re.match(r"<[A-Za-z/!?]", html[tail:]):
        html = html[:tail]  # a tag that the page's end cuts off
    page.feed(html)
    page.close()
    page.flush()
    blocks = [b for b in page.blocks if not b.soft] or page.blocks
    blocks = link_menus(blocks) or blocks
    if not blocks:
        return ""
    content = content_blocks(page, blocks)
    return "\n".join(b.text for b in (regions(page, blocks, content) if any(content) else blocks))


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """page_id, url, text of every page."""
    p = picked(pages, page_id=id_col, url=url_col, html=html_col)

    def run(batches):
        for batch in batches:
            text = pa.array([main_text(h) for h in batch.column(2).to_pylist()], pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), text], names=["page_id", "url", "text"])

    kinds = {c: p.schema[c].dataType.simpleString() for c in ("page_id", "url")}
    return p.mapInArrow(run, f"page_id {kinds['page_id']}, url {kinds['url']}, text string")
