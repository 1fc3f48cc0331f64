"""Main text of a web page by scoring its element tree.

Paragraphs give points for their length and commas to their ancestors, less with
distance; a container's points are discounted by the share of its text that
lies in links. The best container is kept, with those siblings that look like
parts of the same text: headings, paragraphs, lists and the like of any length,
and containers that score well or hold paragraphs. If it is part of an article or
main element, or of one without furniture and with few links, that element is
kept whole. Menus, headers, footers, side bars, notices, adverts, forms, scripts,
styles and comments are cut out wherever they stand, however much of the page
they fill. What names only suggest gives way to structure: an element named like
furniture stays if the page's main, article or first heading is in it, and names
count for nothing on a page that has no paragraph without them.
"""

from __future__ import annotations

import html
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Element names of HTML by their part in the layout.
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
_INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q ruby rt rp s samp small span strike strong sub sup time tt u var".split())
_CUT = frozenset("script style noscript template iframe object embed applet svg canvas audio video map nav footer aside form button select option textarea input dialog menu head title".split())
_CONTAINER = frozenset("div section article main body td center blockquote details".split())
_CLOSES_P = frozenset("address article aside blockquote center details dialog div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
_SAME = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",), "tbody": ("thead", "tbody", "tr", "td", "th")}
_SCOPE = {"li": ("ul", "ol", "menu"), "dt": ("dl",), "dd": ("dl",), "tr": ("table",), "td": ("table",), "th": ("table",), "option": ("select",), "tbody": ("table",)}
# Words in class and id attributes that name page furniture, and those that name the text.
_FURNITURE = frozenset(
    "ad ads advert adverts advertisement advertising adsense adslot banner sponsor sponsored promo promos promotion cookie cookies consent gdpr notice notices notification alert "
    "popup modal overlay newsletter subscribe subscription signup signin login paywall sidebar sidebars aside widget widgets nav navbar navigation menu menus submenu breadcrumb breadcrumbs "
    "share sharing social related recommended recommendations more-from comment comments commentlist discussion replies respond disqus pagination pager legal disclaimer search toolbar topbar skip "
    "masthead tracking hidden outbrain taboola".split()
)
_EDGE = frozenset("header footer foot copyright head".split())
_TEXT = frozenset("article content post entry main body text story prose".split())
_TALK = frozenset("comment comments commentlist discussion replies respond disqus related recommended recommendations sidebar sidebars aside widget widgets".split())
_PART = frozenset("h1 h2 h3 h4 h5 h6 p pre ul ol dl table figure blockquote".split())
_COMMAS = re.compile("[,\u060C\u3001\uFF0C]")
_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())

_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)>|<(/?)([a-zA-Z][^\s/>]*)([^>]*)>|<[!?][^>]*>|<[/a-zA-Z!?][^<>]*\Z", re.S)
_ATTR = re.compile(r"([a-zA-Z_:][-\w:.]*)\s*(?:=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
_NAME = re.compile(r"[A-Za-z]+")
_BLANK = re.compile(r"\s+")


class _Page:
    """Elements in page order, each with its parent; pieces of text with their element and block."""

    def __init__(self) -> None:
        self.tag, self.parent, self.last = ["#page"], [-1], [0]
        self.cut, self.bonus, self.in_text = [False], [0.0], [False]
        self.by_name, self.talk = [False], [False]
        self.pieces: list[tuple[int, int, int, bool, str]] = []  # element, block element, block number, in a link, text

    def open(self, tag: str, attrs: str, parent: int) -> int:
        at = len(self.tag)
        self.tag.append(tag)
        self.parent.append(parent)
        self.last.append(at)
        in_text = self.in_text[parent] or tag in ("article", "main")
        cut, by_name, talk, bonus = tag in _CUT or (tag == "header" and not in_text), False, False, 0.0
        if tag == "article":
            bonus = 25.0
        elif tag == "main":
            bonus = 15.0
        elif tag in ("div", "section", "td", "blockquote"):
            bonus = 3.0
        elif tag in ("ul", "ol", "dl", "table"):
            bonus = -3.0
        if attrs and not attrs.isspace():
            names: set[str] = set()
            for key, a, b, c in _ATTR.findall(attrs):
                key, value = key.lower(), a or b or c
                if key in ("class", "id"):
                    names.update(_NAME.findall(re.sub(r"(?<=[a-z])(?=[A-Z])", " ", value).lower()))
                elif key == "role" and value.lower() in _ROLES or key == "hidden" or key == "aria-hidden" and value.lower() == "true":
                    cut = cut or tag not in ("body", "html")
                elif key == "style" and "display:none" in value.replace(" ", "").lower():
                    cut = True
            if names and tag not in ("html", "body", "article", "main"):
                by_name = bool(names & _FURNITURE) or (bool(names & _EDGE) and not in_text)
                talk = bool(names & _TALK)
            if names & _TEXT and tag in _CONTAINER:
                bonus += 10.0
        self.cut.append(cut)
        self.by_name.append(by_name)
        self.talk.append(talk)
        self.bonus.append(bonus)
        self.in_text.append(in_text)
        return at


def _parse(source: str) -> _Page:
    page = _Page()
    stack = [0]
    block = [0]  # block element of each open element
    link = [False]
    number = 0
    at = 0

    def pop() -> None:
        nonlocal number
        x = stack.pop()
        block.pop()
        link.pop()
        page.last[x] = len(page.tag) - 1
        if page.tag[x] not in _INLINE:
            number += 1

    def text(piece: str) -> None:
        if piece:
            page.pieces.append((stack[-1], block[-1], number, link[-1], piece))

    size = len(source)
    while at < size:
        m = _TOKEN.search(source, at)
        if not m:
            text(html.unescape(source[at:]))
            break
        if m.start() > at:
            text(html.unescape(source[at : m.start()]))
        at = m.end()
        tag = (m[2] or m[5] or "").lower()
        if not tag:
            continue
        if m[1] or m[4]:
            for k in range(len(stack) - 1, 0, -1):
                own = page.tag[stack[k]]
                if own == tag:
                    while len(stack) > k:
                        pop()
                    break
                if tag in _INLINE and own not in _INLINE:
                    break
            continue
        attrs = m[3] if m[2] else m[6]
        if tag in _VOID:
            if tag in ("br", "hr"):
                number += 1
            continue
        closes, scope = _SAME.get(tag), _SCOPE.get(tag, ())
        if tag in _CLOSES_P:
            closes, scope = ("p",), ("td", "th", "li", *_CONTAINER)
        if closes:
            for k in range(len(stack) - 1, 0, -1):
                own = page.tag[stack[k]]
                if own in closes:
                    while len(stack) > k:
                        pop()
                    if tag not in ("tr", "tbody"):
                        break
                elif own in scope:
                    break
        x = page.open(tag, attrs, stack[-1])
        if tag in _RAW:
            end = re.compile(rf"</{tag}\s*>", re.I).search(source, at)
            at = end.end() if end else size
            continue
        if attrs.endswith("/") and tag in ("svg", "path"):
            continue
        stack.append(x)
        block.append(block[-1] if tag in _INLINE else x)
        link.append(link[-1] or tag == "a")
        if tag not in _INLINE:
            number += 1
    while len(stack) > 1:
        pop()
    page.last[0] = len(page.tag) - 1
    return page


def _lengths(page: _Page) -> tuple[list[int], list[int]]:
    """Text and link text below each element, without what is cut."""
    n = len(page.tag)
    total, linked = [0] * n, [0] * n
    for x, _, _, link, piece in page.pieces:
        if not page.cut[x]:
            size = len(piece) - piece.count(" ") // 8 if not piece.isspace() else 0
            total[x] += size
            if link:
                linked[x] += size
    for x in range(n - 1, 0, -1):
        total[page.parent[x]] += total[x]
        linked[page.parent[x]] += linked[x]
    return total, linked


def _whole(page: _Page, best: int, total: list[int], linked: list[int]) -> int:
    """The element whose text ``best`` is a part of: the article or else the main around it, or a parent with nothing but text; or ``best``."""
    around, x = {}, best
    while x > 0 and page.tag[x] not in ("body", "html"):
        around.setdefault(page.tag[x], x)
        x = page.parent[x]
    for tag in ("article", "main"):
        if tag in around:
            return around[tag]
    up = page.parent[best]
    if up <= 0 or page.tag[best] in ("body", "html"):
        return best
    furnished = any(page.cut[x] and page.tag[x] not in _RAW for x in range(up + 1, page.last[up] + 1))
    return best if furnished or linked[up] >= 0.25 * total[up] else up


def _choose(page: _Page, names: bool) -> list[int] | None:
    """The elements, in page order, whose text is the page's; marks what is cut. None if nothing scores."""
    n = len(page.tag)
    # the text's own elements inside each element, those of reader comments and the like left out
    core = [False] * n
    first_heading = page.tag.index("h1") if "h1" in page.tag else -1
    for x in range(n - 1, 0, -1):
        own = page.tag[x] in ("main", "article") or x == first_heading
        if (own or core[x]) and not page.talk[x]:
            core[page.parent[x]] = True
    for x in range(1, n):
        page.cut[x] = page.cut[x] or page.cut[page.parent[x]] or (names and page.by_name[x] and not core[x])
    total, linked = _lengths(page)
    for x in range(1, n):
        page.cut[x] = page.cut[x] or page.cut[page.parent[x]]
        if page.tag[x] in ("ul", "ol") and total[x] and linked[x] >= 0.95 * total[x] and sum(t == "a" for t in page.tag[x : page.last[x] + 1]) >= 4:
            page.cut[x] = True
    total, linked = _lengths(page)
    if not total[0]:
        return None
    own, commas = [0] * n, [0] * n
    for x, b, _, link, piece in page.pieces:
        if not page.cut[x] and not link:
            own[b] += len(piece.strip())
            commas[b] += len(_COMMAS.findall(piece))
    points = list(page.bonus)
    fed = [page.tag[x] in ("article", "main") and total[x] > 0 for x in range(n)]
    for x in range(n):
        if own[x] < 25:
            continue
        gift = 1 + commas[x] + min(own[x] / 100, 3.0)
        up, share = (x, 1.0) if page.tag[x] in _CONTAINER or not x else (page.parent[x], 1.0)
        for _ in range(4):
            if up < 0:
                break
            points[up] += gift * share
            fed[up] = True
            up, share = page.parent[up], share / 2
    score = [p * (1 - linked[x] / total[x]) if fed[x] and total[x] and not page.cut[x] else float("-inf") for x, p in enumerate(points)]
    best = max(range(n), key=lambda x: (score[x], -x))
    if score[best] == float("-inf"):
        return None
    limit = max(10.0, score[best] * 0.2)
    best = _whole(page, best, total, linked)
    if page.parent[best] < 0 or page.tag[best] in ("body", "html"):
        return [best]
    chosen = []
    # an article or main says itself where it ends; beside it only long paragraphs count
    bare = page.tag[best] not in ("article", "main")
    for x in range(1, n):
        if page.parent[x] != page.parent[best] or page.cut[x]:
            continue
        part = linked[x] < 0.5 * total[x] and page.tag[x] in _PART and (bare or page.tag[x] == "p" and own[x] > 80)
        texts = bare and page.tag[x] in _CONTAINER and linked[x] < 0.25 * total[x] and any(page.tag[y] == "p" and own[y] for y in range(x + 1, page.last[x] + 1))
        if x == best or score[x] >= limit or part or texts:
            chosen.append(x)
    return chosen


def extract(source: str | None) -> str:
    """The page's main text; empty if there is none. Each block's white space is one space; blocks are joined by one."""
    if not source:
        return ""
    page = _parse(source)
    tagged = list(page.cut)
    chosen = _choose(page, True)
    if chosen is None:
        # no paragraph is left: the names were those of the layout
        page.cut = tagged
        chosen = _choose(page, False)
    if chosen is None:
        chosen = [0]
    out: list[str] = []
    held: list[str] = []
    number, k = -1, 0
    for x, _, block, _, piece in page.pieces:
        while k < len(chosen) and x > page.last[chosen[k]]:
            k += 1
        if k == len(chosen):
            break
        if x < chosen[k] or page.cut[x]:
            continue
        if block != number and held:
            out.append("".join(held))
            held = []
        number = block
        held.append(piece)
    out.append("".join(held))
    return " ".join(y for y in (_BLANK.sub(" ", b).strip() for b in out) if y)


def main_text(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """``(page_id, url, text, n_chars)`` for every row; null or empty html gives an empty text.

    Ids and urls are handed through as they are, nulls and repeats included;
    other columns are ignored.
    """

    def run(parts):
        for part in parts:
            for at in range(0, part.num_rows, 500):
                own = part.slice(at, 500)
                texts = [extract(x) for x in own.column(2).to_pylist()]
                yield pa.RecordBatch.from_arrays([own.column(0), own.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    rows = pages.select(F.col(id_col).cast("bigint").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html"))
    return rows.mapInArrow(run, "page_id bigint, url string, text string, n_chars bigint")
