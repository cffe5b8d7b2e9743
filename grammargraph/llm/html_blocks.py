"""Main text of web pages by two passes of block rules.

Pages are cut into blocks at block-level tags. The first pass classifies each block by its share of function
words, its length and its share of link text; menus, forms, comments and the like are bad whatever they say.
The second pass gives short and undecided blocks the label of their nearest decided neighbours. An article or
main element is evidence only: outside of it a block must show more running text to count as decided.
"""

from __future__ import annotations

import html
import re
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grammargraph.llm.common import map_texts
from grammargraph.llm.line_features import STOP_WORDS

_TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*>?|</?[a-zA-Z](?:[^<>"']|"[^"]*"|'[^']*')*>|</?[a-zA-Z][^<>]*(?:>|\Z)""", re.S)
_NAME = re.compile(r"</?([a-zA-Z][a-zA-Z0-9:-]*)")
_ATTR = re.compile(r"""\b(?:class|id|role|aria-label)\s*=\s*("[^"]*"|'[^']*'|[^\s>]+)""", re.I)
#: Words of a class or id that name a container which never holds the article, and words beside them that name a state of the page.
_MARKS = frozenset("ad ads advert adverts advertisement advertising banner sponsor sponsored promo promotion sidebar widget widgets comment comments commentlist disqus reply replies respond cookie cookies consent notice newsletter subscribe breadcrumb breadcrumbs menu nav navbar navigation header masthead footer share sharing social related recommended popup modal toolbar login signup pagination pager copyright search contentinfo complementary".split())
_DENIED = frozenset("has no not with without is hide".split())
_STATES = frozenset("fixed sticky open closed visible hidden enabled disabled active layout page body top".split())
_CLASS_WORDS = re.compile(r"[A-Za-z0-9]+")
# Fixed sets of tag names.
SKIP = frozenset("script style noscript template svg iframe object embed canvas audio video map math head title select option textarea button datalist".split())
OUTSIDE = frozenset("nav header footer aside form dialog menu fieldset".split())
BLOCKS = frozenset("p div article main section h1 h2 h3 h4 h5 h6 ul ol li dl dt dd table tr td th thead tbody tfoot caption blockquote pre body html address figure figcaption hr nav header footer aside form dialog menu fieldset details summary center br".split())
INSIDE = frozenset("article main".split())
VOID = frozenset("br hr img input meta link area base col embed source track wbr".split())

#: Function-word shares from which a block counts as running text, and below which it does not.
STOP_HIGH, STOP_LOW = 0.20, 0.12
#: Characters below which a block is short, and from which running text is surely good.
SHORT, LONG = 70, 140
#: Characters from which running text is surely good although the page has an article elsewhere.
FAR_LONG = 1000
MOST_LINKS = 0.33
_STOP = frozenset(STOP_WORDS)
_SPACE = re.compile(r"\s+")
GOOD, NEAR, UNSURE, BAD = "good", "near", "unsure", "bad"


@dataclass
class Block:
    text: str
    link_chars: int
    outside: bool
    inside: bool
    heading: bool
    label: str = UNSURE


def _names_container(value: str, in_article: bool) -> bool:
    """Whether a class, id or role value names a container of menus, comments, adverts and so on."""
    for name in value.strip("\"'").lower().split():
        words = _CLASS_WORDS.findall(name)
        if words and words[0] not in _DENIED and words[-1] not in _STATES and any(w in _MARKS and not (in_article and w == "header") for w in words):
            return True
    return False


class _Open:
    """An open element: its name, the innermost boilerplate container around its content, and what it switched on."""

    __slots__ = ("name", "container", "inside")

    def __init__(self, name: str, container: int, inside: bool) -> None:
        self.name, self.container, self.inside = name, container, inside


def blocks_of(page: str) -> list[Block]:
    """Blocks in page order. Line breaks end a block; unclosed and unbalanced tags are closed by what encloses them.

    A container that encloses an article or main element is a layout of the page and none of boilerplate; so is
    a form that holds over half of the page's text.
    """
    found: list[tuple[str, int, int, bool, bool]] = []
    stack: list[_Open] = []
    open_names: dict[str, int] = {}
    parts: list[str] = []
    containers: list[tuple[int, bool]] = [(0, False)]  # (enclosing container, is a form); 0 is the page
    layout = [True]
    unsettled: list[int] = []
    skip = inside = links = link_chars = at = 0
    heading = False

    def flush() -> None:
        nonlocal link_chars
        raw = "".join(parts)
        parts.clear()
        if raw and not raw.isspace():
            text = _SPACE.sub(" ", raw).strip()
            if text:
                found.append((text, min(link_chars, len(text)), stack[-1].container if stack else 0, inside > 0, heading))
        link_chars = 0

    def add(raw: str) -> None:
        nonlocal link_chars
        if raw and not skip:
            text = html.unescape(raw) if "&" in raw else raw
            parts.append(text)
            if links:
                link_chars += len(text)

    def leave() -> None:
        nonlocal skip, inside, links
        gone = stack.pop()
        open_names[gone.name] -= 1
        skip -= gone.name in SKIP
        inside -= gone.inside
        links -= gone.name == "a"
        now = stack[-1].container if stack else 0
        while unsettled and unsettled[-1] > now:
            unsettled.pop()

    for m in _TOKEN.finditer(page):
        if m.start() < at:
            continue
        add(page[at : m.start()])
        at, tag = m.end(), m[0]
        named = _NAME.match(tag)
        if named is None:
            continue
        name = named[1].lower()
        if name in BLOCKS:
            flush()
        if tag[1] == "/":
            if open_names.get(name):
                while stack[-1].name != name:
                    leave()
                leave()
        elif name not in VOID and not tag.endswith("/>"):
            if name in _RAW:
                end = _RAW[name].search(page, at)
                at = end.end() if end else len(page)
                continue
            if name in ("p", "li", "tr", "td", "th", "dt", "dd", "option") and stack and stack[-1].name == name:
                leave()
            container = stack[-1].container if stack else 0
            if name in INSIDE:
                for k in unsettled:
                    layout[k] = True
                unsettled.clear()
            elif name not in ("body", "html"):
                marks = _ATTR.findall(tag) if " " in tag or "\n" in tag else []
                if name in OUTSIDE and not (name == "header" and inside) or any(_names_container(x, inside > 0) for x in marks):
                    containers.append((container, name == "form"))
                    layout.append(False)
                    container = len(containers) - 1
                    unsettled.append(container)
            stack.append(_Open(name, container, name in INSIDE))
            open_names[name] = open_names.get(name, 0) + 1
            skip += name in SKIP
            inside += name in INSIDE
            links += name == "a"
        if name in BLOCKS:
            heading = any(x.name in ("h1", "h2", "h3", "h4", "h5", "h6") for x in stack[-2:])
    add(page[at:])
    flush()
    held = [0] * len(containers)
    for text, _, container, _, _ in found:
        held[container] += len(text)
    total = sum(held)
    for k in range(len(containers) - 1, 0, -1):
        held[containers[k][0]] += held[k]
    outside = [False] * len(containers)
    for k, (around, form) in enumerate(containers):
        outside[k] = k > 0 and (outside[around] or not layout[k] and not (form and 2 * held[k] > total))
    return [Block(text, link, outside[container], within, head) for text, link, container, within, head in found]


_RAW = {name: re.compile(rf"</{name}\s*>", re.I) for name in ("script", "style", "textarea", "title")}


def first_pass(blocks: list[Block]) -> None:
    """Label blocks by container, links, length and function words; where a page has an article, text outside of it must be long to be good."""
    article = any(b.inside and not b.outside for b in blocks)
    for b in blocks:
        words = b.text.split()
        stop = sum(w.strip(".,;:!?\"'()|").lower() in _STOP for w in words) / max(1, len(words))
        links, size = b.link_chars / len(b.text), len(b.text)
        if b.outside or links > MOST_LINKS and not (b.inside and size < SHORT) or b.text.startswith("©"):
            b.label = BAD
        elif size < SHORT:
            b.label = UNSURE
        elif stop >= STOP_HIGH:
            b.label = GOOD if size >= LONG and (b.inside or not article) or size >= FAR_LONG else NEAR
        elif stop >= STOP_LOW:
            b.label = NEAR
        else:
            b.label = UNSURE if b.inside else BAD


def second_pass(blocks: list[Block]) -> None:
    """Undecided blocks take the label of the nearest decided neighbours on both sides; where these differ, the nearer one decides.

    Neighbours stand on the same side of an article's border, so that text around it is no evidence for what is
    inside. Headings follow the block after them. A page or article without any good block takes its near ones
    as good, and an article without those its undecided ones.
    """
    article = any(b.inside and not b.outside for b in blocks)
    for inner in (True, False) if article else (False,):
        side = [b for b in blocks if (b.inside if article else False) == inner]
        if not any(b.label == GOOD for b in side):
            wanted = NEAR if any(b.label == NEAR for b in side) else UNSURE
            for b in side:
                if b.label == wanted and (inner or not article and wanted == NEAR):
                    b.label = GOOD
        _inherit(side)


def _inherit(side: list[Block]) -> None:
    decided = [b.label in (GOOD, BAD) and not b.outside for b in side]
    before: list[tuple[int, str | None]] = []
    last: tuple[int, str | None] = (-1, None)
    for i, b in enumerate(side):
        before.append(last)
        if decided[i]:
            last = (i, b.label)
    after: list[tuple[int, str | None]] = [(-1, None)] * len(side)
    last = (-1, None)
    for i in range(len(side) - 1, -1, -1):
        after[i] = last
        if decided[i]:
            last = (i, side[i].label)
    for i, b in enumerate(side):
        if b.label in (GOOD, BAD):
            continue
        (p, left), (n, right) = before[i], after[i]
        if b.heading and right or not left:
            b.label = right or BAD
        elif not right or left == right:
            b.label = left
        elif b.label == NEAR:
            b.label = GOOD
        else:
            b.label = left if i - p <= n - i else right


def main_text(raw: bytes) -> str:
    blocks = blocks_of(raw.decode("utf-8", "replace"))
    first_pass(blocks)
    second_pass(blocks)
    return " ".join(b.text for b in blocks if b.label == GOOD)


def _extract(raw: bytes) -> tuple:
    text = main_text(raw)
    return (text, len(text))


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(id, url, text, n_chars) per row: the blocks judged good, joined by spaces; null and empty pages have an empty text."""
    make: Callable = lambda: _extract
    return map_texts(pages, make, "text string, n_chars long", (id_col, url_col), html_col)


def list_blocks(pages: DataFrame, id_col: str = "page_id", html_col: str = "html") -> DataFrame:
    """(id, position, text, link_chars, label) of every block, for tuning."""

    def blocks(raw: bytes) -> tuple:
        found = blocks_of(raw.decode("utf-8", "replace"))
        first_pass(found)
        second_pass(found)
        return ([(i, b.text, b.link_chars, b.label) for i, b in enumerate(found)],)

    rows = map_texts(pages, lambda: blocks, "blocks array<struct<position:int,text:string,link_chars:int,label:string>>", (id_col,), html_col)
    return rows.select(id_col, F.explode("blocks").alias("_b")).select(id_col, "_b.*")
