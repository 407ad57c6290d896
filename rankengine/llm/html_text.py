"""Main text of web pages by tag-path ratios.

A page is read as a sequence of text blocks, each with the path of block-level tags from the
root. For every path the lengths of its texts, their punctuation and their link texts are
summed and divided by the number of its blocks. Both ratios are smoothed over the blocks in
page order, fused into one score for each path, and paths over a threshold are content; what
stands in an article or main only scores higher. The text is the smallest element that holds
all content blocks, or the article or main around it, so that titles, lists, quotes, tables and
short sections between content stay whatever they score. If just the body holds all of them,
it is what stands from the first to the last of its children with content. A title right
before the text belongs to it. Paths that are links by four fifths go, except in an article or
main. What scores low and stands in a container of its own after that element is not found.

Menus, headers, footers, sidebars, notices, adverts, forms, scripts, styles and comments are
left out by their tags, roles, and class or id words, whatever their ratios.

Defined cases: a null page is empty and has the empty text; broken markup (tags never closed
or cut off at the end) is read as browsers do in the common cases; repeated rows and null ids
give a row each; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import html as entities
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_or_empty

#: Fixed lists of the HTML standard and of common class and id words.
BLOCK_TAGS = frozenset("html body address article aside blockquote center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
VOID_TAGS = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW_TAGS = frozenset("script style textarea title xmp iframe noembed noframes".split())
DROPPED_TAGS = frozenset("head nav aside footer form script style noscript template select option button iframe object svg canvas audio video dialog menu textarea title datalist map".split())
DROPPED_ROLES = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog menu menubar toolbar form".split())
DROPPED_WORDS = frozenset("ad ads adv advert adverts advertisement advertising adsense sponsor sponsored promo promotion banner nav navbar navigation menu breadcrumb breadcrumbs sidebar sidenav aside footer masthead topbar toolbar cookie cookies consent gdpr notice notices notification alert popup modal overlay newsletter subscribe subscription signup login comment comments respond disqus share sharing social related recommended recirculation widget pagination pager skip copyright disclaimer".split())
PARAGRAPH_ENDS = BLOCK_TAGS - {"html", "body", "tbody", "td", "tfoot", "th", "thead", "tr"}
OPEN_SAME = {"li": ("ul", "ol", "menu"), "dt": ("dl",), "dd": ("dl",), "tr": ("table",), "td": ("tr", "table"), "th": ("tr", "table"), "p": (), "option": ("select",)}
PUNCTUATION = re.compile(r"[.,;:!?…。、，！？؛،]")

_TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<!\[CDATA\[(.*?)(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']|"[^"]*"|'[^']*')*)(?:>|\Z)|</[^a-zA-Z][^>]*>""", re.S)
_ATTRIBUTE = re.compile(r"""([a-zA-Z_:][-\w:.]*)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""")
_WORD = re.compile(r"[a-z]+")
_WHITE = re.compile(r"\s+")


@dataclass
class Block:
    path: str
    tags: tuple[str, ...]  # of the open elements, the root first
    inside: tuple[int, ...]  # numbers of the open elements, the root first
    declared: int  # number of the outermost article or main, 0 without one
    text: str
    link_chars: int


@dataclass
class _Open:
    tag: str
    number: int
    dropped: bool
    label: str
    declared: int


@dataclass
class _Reader:
    blocks: list[Block] = field(default_factory=list)
    text: list[str] = field(default_factory=list)
    link_chars: int = 0


def _attributes(source: str) -> dict[str, str]:
    return {m[1].lower(): entities.unescape(m[2] or m[3] or m[4] or "") for m in _ATTRIBUTE.finditer(source)}


def _is_dropped(tag: str, attributes: dict[str, str], inside_declared: bool) -> bool:
    if tag in DROPPED_TAGS or tag == "header" and not inside_declared:
        return True
    if "hidden" in attributes or attributes.get("aria-hidden") == "true" or attributes.get("role", "").lower() in DROPPED_ROLES:
        return True
    if tag in ("html", "body", "article", "main"):
        return False
    named = f"{attributes.get('class', '')} {attributes.get('id', '')}".lower()
    words = set(_WORD.findall(named))
    return bool(words & DROPPED_WORDS) or "header" in words and not inside_declared and tag not in ("h1", "h2", "h3", "h4", "h5", "h6")


def read_blocks(page: str) -> list[Block]:
    """The page's text blocks outside what is always left out, in page order."""
    stack = [_Open("", 0, False, "", 0)]
    inline: list[str] = []  # open inline tags, for links
    reader = _Reader()
    number = 0
    links = 0

    def flush() -> None:
        text = _WHITE.sub(" ", "".join(reader.text)).strip()
        if text:
            top = stack[-1]
            reader.blocks.append(Block("/".join(o.label for o in stack[1:]), tuple(o.tag for o in stack), tuple(o.number for o in stack), top.declared, text, reader.link_chars))
        reader.text, reader.link_chars = [], 0

    def say(raw: str) -> None:
        if raw and not stack[-1].dropped:
            text = entities.unescape(raw) if "&" in raw else raw
            reader.text.append(text)
            if links:
                reader.link_chars += len(text)

    def close(depth: int) -> None:
        if depth < len(stack):
            flush()
            del stack[depth:]

    at, n = 0, len(page)
    while at < n:
        m = _TOKEN.search(page, at)
        if not m:
            say(page[at:])
            break
        say(page[at : m.start()])
        at = m.end()
        if m[1] is not None:
            say(m[1])
            continue
        if not m[3]:
            continue
        tag, closing = m[3].lower(), bool(m[2])
        if at == n and not page.endswith(">"):
            break  # a tag cut off at the end
        if closing:
            if tag == "a":
                links = max(0, links - 1)
            if tag == "p" and not any(o.tag == "p" for o in stack):
                flush()
                continue
            if tag in BLOCK_TAGS or tag in DROPPED_TAGS:
                for depth in range(len(stack) - 1, 0, -1):
                    if stack[depth].tag == tag:
                        close(depth)
                        break
            else:
                for depth in range(len(stack) - 1, 0, -1):
                    if stack[depth].tag == tag:
                        close(depth)
                        break
                    if stack[depth].tag in BLOCK_TAGS:
                        break
            continue
        attributes = _attributes(m[4]) if m[4].strip(" /") else {}
        if tag in RAW_TAGS:
            end = re.compile(rf"</{tag}\b[^>]*>?", re.I).search(page, at)
            at = end.end() if end else n
            continue
        if tag in ("br", "hr", "wbr"):
            if tag == "hr":
                flush()
            elif tag == "br" and not stack[-1].dropped:
                reader.text.append(" ")
            continue
        if tag in VOID_TAGS:
            continue
        if tag in PARAGRAPH_ENDS:
            for depth in range(len(stack) - 1, 0, -1):
                if stack[depth].tag == "p":
                    close(depth)
                    break
                if stack[depth].tag in ("td", "th", "table", "button", "object"):
                    break
        if tag in OPEN_SAME and tag != "p":
            for depth in range(len(stack) - 1, 0, -1):
                if stack[depth].tag == tag or tag in ("dt", "dd") and stack[depth].tag in ("dt", "dd") or tag in ("td", "th") and stack[depth].tag in ("td", "th"):
                    close(depth)
                    break
                if stack[depth].tag in OPEN_SAME[tag]:
                    break
        top = stack[-1]
        inside = any(o.tag in ("article", "main") for o in stack)
        dropped = top.dropped or _is_dropped(tag, attributes, inside)
        if tag in BLOCK_TAGS or dropped and not top.dropped:
            if tag in BLOCK_TAGS:
                flush()
            number += 1
            declared = top.declared
            if not declared and (tag in ("article", "main") or attributes.get("role") in ("article", "main") or attributes.get("itemprop") == "articleBody"):
                declared = number
            names = (attributes.get("class") or "").split()
            if not m[4].rstrip().endswith("/") or tag in BLOCK_TAGS:
                stack.append(_Open(tag, number, dropped, tag + (f".{names[0]}" if names else ""), declared))
        elif tag == "a":
            links += 1
    flush()
    return reader.blocks


def path_scores(blocks: list[Block], radius: int = 2) -> tuple[dict[str, float], dict[str, float]]:
    """For each path its score, smoothed text and punctuation ratio fused, and its share of link text, which counts against it."""
    paths = {p: k for k, p in enumerate(dict.fromkeys(b.path for b in blocks))}
    of = np.array([paths[b.path] for b in blocks])
    count = np.bincount(of)
    chars = np.bincount(of, weights=[len(b.text) for b in blocks]) / count
    marks = np.bincount(of, weights=[len(PUNCTUATION.findall(b.text)) for b in blocks]) / count
    links = np.bincount(of, weights=[min(b.link_chars, len(b.text)) for b in blocks]) / np.maximum(chars * count, 1)
    kernel = np.exp(-0.5 * (np.arange(-radius, radius + 1) / max(1, radius / 2)) ** 2)
    weight = np.convolve(np.ones(len(of)), kernel, "same")[: len(of)] if len(of) >= len(kernel) else None

    def smooth(values: np.ndarray) -> np.ndarray:
        own = values[of]
        if weight is not None:
            own = np.convolve(own, kernel, "same") / weight
        return np.bincount(of, weights=own) / count

    fused = np.sqrt(smooth(chars) * (1 + smooth(marks))) * (1 - np.minimum(links, 1))
    return {p: float(fused[k]) for p, k in paths.items()}, {p: float(links[k]) for p, k in paths.items()}


#: How much more a block in an article or main scores, and the share of links that makes a path a menu.
DECLARED_BONUS = 1.5
MENU_LINKS = 0.8
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
#: Elements that are a part of a text, so that what stands beside them belongs to it too.
TEXT_PARTS = HEADINGS | frozenset("p pre blockquote ul ol menu li dl dt dd table thead tbody tfoot tr td th figure figcaption section hgroup header details summary address".split())


def _holder(block: Block, depth: int | None = None) -> tuple[int, ...]:
    """The nearest element around the block's first `depth` ones that isn't a part of a text."""
    depth = depth or len(block.tags)
    while depth > 1 and block.tags[depth - 1] in TEXT_PARTS:
        depth -= 1
    return block.inside[:depth]


def _title_start(blocks: list[Block], menu: list[bool], first: int) -> int:
    """Where the title before block `first` starts: at an h1 not behind a menu, else at the headings right before."""
    if not any("h1" in b.tags for b in blocks[first:]):
        for k in range(first - 1, -1, -1):
            if menu[k]:
                break
            if "h1" in blocks[k].tags:
                return k
    while first and not menu[first - 1] and HEADINGS & set(blocks[first - 1].tags):
        first -= 1
    return first


def main_text(page: str, strength: float = 0.8) -> str:
    """The blocks around and between the content paths, joined by one space."""
    blocks = read_blocks(page)
    if not blocks:
        return ""
    scores, links = path_scores(blocks)
    values = np.array([scores[b.path] * (DECLARED_BONUS if b.declared else 1) for b in blocks])
    content = np.nonzero(values >= strength * float(np.sqrt(np.mean(values**2))))[0].tolist()
    menu = [links[b.path] >= MENU_LINKS and not b.declared for b in blocks]
    one = blocks[content[0]]
    depth = min(sum(x == y for x, y in zip(one.inside, blocks[k].inside)) for k in content)  # numbers occur once in a page
    common = _holder(one, depth)
    if one.declared and one.declared in one.inside[:depth]:
        common = one.inside[: one.inside.index(one.declared) + 1]
    depth = len(common)
    chosen = [k for k, b in enumerate(blocks) if b.inside[:depth] == common]
    if set(one.tags[:depth]) <= {"", "html", "body"} and not any(_holder(blocks[k]) == common for k in content):
        children = {blocks[k].inside[depth] for k in content}
        ends = [k for k in chosen if len(blocks[k].inside) > depth and blocks[k].inside[depth] in children]
        chosen = list(range(ends[0], ends[-1] + 1))
    taken = set(content)
    return " ".join(blocks[k].text for k in [*range(_title_start(blocks, menu, chosen[0]), chosen[0]), *chosen] if k in taken or not menu[k])


def extract(df: DataFrame, id_column: str = "page_id", url_column: str = "url", html_column: str = "html") -> DataFrame:
    """page_id, url, text, n_chars of every page."""
    pages = df.select(F.col(id_column).cast("long").alias("page_id"), F.col(url_column).cast("string").alias("url"), text_or_empty(html_column).alias("html"))

    @F.pandas_udf("string")
    def text(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for pages in batches:
            yield pages.map(main_text)

    return pages.select("page_id", "url", text("html").alias("text")).withColumn("n_chars", F.length("text").cast("long"))
