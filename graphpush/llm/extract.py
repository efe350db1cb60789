"""Main text of HTML pages by two-pass block rules.

A tokenizer splits a page into blocks at block-level tags. Pass one scores a block:
a long block with many stop words speaks for text, links that fill it and a
copyright sign against it, and the element that it stands in adds a weight (menus,
footers, sidebars, forms, notices, adverts and reader comments a heavy one, by the
element or by a class, id, role or itemprop that names nothing else; an article or main element a
light one for the blocks inside, and against those outside). A score of 2 is text,
of -2 is not. Pass two gives every block left undecided (short ones, mostly) the
label of the nearest decided block, the earlier one on a tie; a heading takes that of the next one. Blocks of an article look
inside it only, others outside; with none decided there, the sign of the element's weight speaks.

Defined results: a null or empty page gives an empty text; unclosed elements end
with their nearest closed ancestor or the page; a tag that never closes ends the page; unknown character references
stay as they are; repeated rows give equal rows; pages of any length are read whole, in time that follows their length.
"""

from __future__ import annotations

import html as _html
import re
from typing import NamedTuple

from pyspark.sql import DataFrame, SparkSession

from .common import map_texts, table

# Elements of HTML.
RAW = {"script", "style", "textarea", "title", "iframe", "noscript", "noembed", "noframes", "xmp"}
SKIPPED = RAW | {"template", "svg", "object", "select", "button", "canvas", "math", "audio", "video", "map", "datalist"}
BOILERPLATE = {"nav", "header", "footer", "aside", "form", "menu", "dialog", "fieldset", "head"}
CONTENT = {"article", "main"}
HEADINGS = {"h1", "h2", "h3", "h4", "h5", "h6", "hgroup"}
BLOCKS = {"address", "article", "aside", "blockquote", "body", "br", "caption", "center", "dd", "details", "dialog", "dir", "div", "dl", "dt", "fieldset", "figcaption", "figure", "footer", "form", "h1", "h2", "h3", "h4", "h5", "h6", "head", "header", "hgroup", "hr", "html", "legend", "li", "main", "menu", "nav", "ol", "option", "p", "pre", "section", "summary", "table", "tbody", "td", "tfoot", "th", "thead", "tr", "ul"}
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
#: Words that name what is not text, in a class, id, role or itemprop made of them and LAYOUT words alone.
NAMES = {"ad", "ads", "adv", "advert", "adverts", "advertisement", "advertising", "alert", "banner", "banners", "breadcrumb", "breadcrumbs", "comment", "comments", "complementary", "consent", "contentinfo", "cookie", "cookies", "disclaimer", "disqus", "footer", "form", "gdpr", "header", "login", "masthead", "menu", "menubar", "modal", "nav", "navbar", "navigation", "newsletter", "notice", "pager", "pagination", "popup", "privacy", "promo", "promotion", "related", "replies", "reply", "search", "share", "sharing", "sidebar", "signup", "skip", "social", "sponsor", "sponsored", "subscribe", "subscription", "tags", "toolbar", "widget"}
LAYOUT = {"a", "area", "bar", "block", "body", "bottom", "box", "cell", "col", "column", "container", "content", "foot", "fixed", "global", "group", "head", "heading", "info", "inner", "item", "items", "left", "link", "links", "list", "main", "message", "outer", "overlay", "page", "panel", "post", "reader", "right", "row", "section", "site", "sticky", "text", "thread", "title", "to", "top", "user", "wrap", "wrapper"}
# Frequent function words of the four languages.
STOP_WORDS = set("the of and a to in is it that for on with as was at by this be are from or an not he she they have had his her but which you der die das und in den von zu mit sich des auf für ist im dem nicht ein eine als auch es an werden aus er hat dass sie nach wird bei le la les de du des et à en un une est que qui dans pour par sur au avec ne se pas plus ce il elle sont el los las y del se por con no una su para al lo como más o pero sus".split())
#: Weight of an element that is no text, of one that holds the text, and of standing outside the latter.
AGAINST, INSIDE, OUTSIDE = -5, 1, -1

_NAME = re.compile(r"[a-zA-Z][^\s/>]*")
_NEXT = re.compile(r"[>\"']")
_ATTR = re.compile(r"(?:^|\s|[\"'])(class|id|role|itemprop|hidden|aria-hidden|style)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?(?=[\s/]|$)", re.I)
_PART = re.compile(r"[A-Z]?[a-z]+|[A-Z]+(?![a-z])")
_WORD = re.compile(r"[^\W\d_]+")
_HIDING = re.compile(r"display\s*:\s*none|visibility\s*:\s*hidden", re.I)
_END = {name: re.compile(rf"</{name}(?=[\s/>])[^>]*>", re.I) for name in SKIPPED}


class Block(NamedTuple):
    text: str
    linked: int  #: characters inside links
    weight: int  #: of the elements around
    content: int  #: number of the article or main element around, 0 for none
    heading: bool


def _named(token: str) -> bool:
    """Whether a class token names what is not text, and nothing besides."""
    parts = [p.lower() for p in _PART.findall(token)]
    return any(p in NAMES for p in parts) and all(p in NAMES or p in LAYOUT for p in parts)


def _against(attributes: str) -> bool:
    """Whether the attributes say that the element is hidden or no part of the text."""
    for m in _ATTR.finditer(attributes):
        key, value = m[1].lower(), m[2] or m[3] or m[4] or ""
        if key == "hidden" or key == "aria-hidden" and value.lower() == "true":
            return True
        if key == "style":
            if _HIDING.search(value):
                return True
        elif key in ("class", "id", "role", "itemprop") and any(_named(t) for t in value.split()):
            return True
    return False


class Tokens:
    """(text, None, None) or (None, name, attributes) of a page in order; a closing tag's name starts with a slash."""

    def __init__(self, page: str):
        self.page, self.plain, self.endless = page, False, set()

    def _tag_end(self, at: int) -> int:
        """Index of the > that ends the tag, quoted ones skipped; -1 if there is none."""
        page = self.page
        if self.plain:
            return page.find(">", at)
        i = at
        while True:
            m = _NEXT.search(page, i)
            if m is None:
                break
            if m[0] == ">":
                return m.start()
            # Only a quote that opens a value hides a >.
            if not page[max(at, m.start() - 8) : m.start()].rstrip().endswith("="):
                i = m.end()
                continue
            i = page.find(m[0], m.end()) + 1
            if not i:
                break
        self.plain = True  # a quote that never closes: from here on the first > ends a tag
        return page.find(">", at)

    def __iter__(self):
        page, at, n = self.page, 0, len(self.page)
        while at < n:
            lt = page.find("<", at)
            if lt < 0:
                yield page[at:], None, None
                return
            if lt > at:
                yield page[at:lt], None, None
            nxt = page[lt + 1 : lt + 2]
            closing = nxt == "/"
            if nxt in ("!", "?") or closing and not page[lt + 2 : lt + 3].isalpha():
                at = self._declaration(lt)
                if page.startswith("<![CDATA[", lt):
                    yield _html.escape(page[lt + 9 : at].removesuffix("]]>")), None, None
                continue
            m = _NAME.match(page, lt + 1 + closing)
            if m is None:
                yield "<", None, None
                at = lt + 1
                continue
            end = self._tag_end(m.end())
            if end < 0:
                return
            name, at = m[0].lower(), end + 1
            yield None, "/" + name if closing else name, page[m.end() : end]
            if name in SKIPPED and not closing and page[end - 1] != "/" and name not in self.endless:
                e = _END[name].search(page, at)
                if e is not None:
                    at = e.end()
                elif name in RAW:
                    return
                else:
                    self.endless.add(name)

    def _declaration(self, lt: int) -> int:
        page = self.page
        if page.startswith("<!--", lt):
            if page.startswith(("<!-->", "<!--->"), lt):
                return page.index(">", lt) + 1
            end, size = page.find("-->", lt + 4), 3
        elif page.startswith("<![CDATA[", lt):
            end, size = page.find("]]>", lt), 3
        else:
            end, size = page.find(">", lt), 1
        return end + size if end >= 0 else len(page)


def blocks(page: str) -> list[Block]:
    """The blocks of a page in order."""
    out: list[Block] = []
    stack: list[tuple[str, int, int, bool]] = []  # name, weight, content element, inside a heading
    opened: dict[str, int] = {}
    parts: list[str] = []
    linked = in_link = elements = 0

    def close() -> None:
        nonlocal linked
        if parts:
            text = " ".join(_html.unescape("".join(parts)).split())
            if text:
                _, weight, content, heading = stack[-1] if stack else ("", 0, 0, False)
                out.append(Block(text, linked, weight, content, heading))
            parts.clear()
        linked = 0

    def pop() -> None:
        opened[stack.pop()[0]] -= 1

    for text, name, attributes in Tokens(page):
        if text is not None:
            parts.append(text)
            if in_link:
                linked += len(text.strip())
            continue
        closing = name[0] == "/"
        name = name.lstrip("/")
        if name in BLOCKS or name in SKIPPED:
            close()
        if closing:
            if name == "a":
                in_link = max(0, in_link - 1)
            if opened.get(name):
                while stack[-1][0] != name:
                    pop()
                pop()
            continue
        if name == "a":
            in_link += 1
        if name not in BLOCKS or name in VOID or attributes.rstrip().endswith("/"):
            continue
        if name == "p" and stack and stack[-1][0] == "p" or name in ("li", "td", "tr", "dd", "dt", "option") and stack and stack[-1][0] == name:
            pop()
        _, weight, content, heading = stack[-1] if stack else ("", 0, 0, False)
        # An article within an article is a comment on it, as HTML defines it.
        bad = name in BOILERPLATE or name == "article" and opened.get("article") or name not in ("body", "html") and _against(attributes)
        if name in HEADINGS:
            heading = True
            if content and weight < 0 and stack[-1][0] == "header" and sum(x[1] < 0 for x in stack) == 1:
                weight = 0  # the headline in an article's own header
        if bad:
            weight = AGAINST
        elif name in CONTENT and weight >= 0:
            elements += 1
            weight, content = INSIDE, elements
        stack.append((name, weight, content, heading))
        opened[name] = opened.get(name, 0) + 1
    close()
    return out


def score(block: Block, articles: bool, long: int = 80, rich: float = 0.15, links: float = 0.34) -> int:
    """Pass one's evidence for a block; ``articles``: whether the page has an article or main element with blocks in it."""
    words = _WORD.findall(block.text.lower())
    stops = sum(w in STOP_WORDS for w in words) >= rich * max(1, len(words))
    out = block.weight + (OUTSIDE if articles and not block.content else 0)
    if len(block.text) >= long:
        out += 1 + stops
    if block.linked > links * len(block.text):
        out -= 1 if block.heading else 3 if block.content else 4
    if "\N{COPYRIGHT SIGN}" in block.text and not block.content:  # as footers have it
        out -= 4
    return out


def decided(found: list[Block], **rules) -> list[bool | None]:
    """Pass one: text, no text, or undecided."""
    articles = any(b.content and b.weight > 0 for b in found)
    return [True if s >= 2 else False if s <= -2 else None for s in (score(b, articles, **rules) for b in found)]


def labels(found: list[Block], **rules) -> list[bool]:
    """True for blocks of text: both passes."""
    first = decided(found, **rules)
    articles = any(b.content and b.weight > 0 for b in found)
    before, after = [], []
    for side, order in ((before, range(len(found))), (after, range(len(found) - 1, -1, -1))):
        last: dict[int, int] = {}  # the last decided block of each article, and of what stands outside
        for i in order:
            # What stands in an article by its element against it says nothing of the text around.
            if first[i] is not None and not (found[i].content and found[i].weight < 0):
                last[found[i].content] = i
            side.append(last.get(found[i].content))
    after.reverse()
    out = []
    for i, (x, block) in enumerate(zip(first, found, strict=True)):
        if x is None:
            near = [j for j in (before[i], after[i]) if j is not None]
            if block.heading and after[i] is not None:
                x = first[after[i]]
            elif near:
                x = first[min(near, key=lambda j: abs(j - i))]
            else:
                x = block.weight > 0 or not articles
        out.append(bool(x))
    return out


def main_text(page: str | None) -> str:
    if not page:
        return ""
    found = blocks(page)
    return " ".join(b.text for b, keep in zip(found, labels(found), strict=True) if keep)


def extract(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars) of every page."""

    def fn(ids, texts):
        out = [main_text(t) for t in texts]
        return {"page_id": ids[0], "url": ids[1], "text": out, "n_chars": [len(t) for t in out]}

    kind = pages.schema["page_id"].dataType.simpleString()
    return map_texts(pages.select("page_id", "url", "html"), fn, f"page_id {kind}, url string, text string, n_chars long")


def op1_html_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages", "page_id", "url", "html"))
