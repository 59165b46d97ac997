"""Main text of web pages by two-pass block rules.

A page is cut into blocks at block-level tags. The first pass calls a block bad if it stands in
page furniture (navigation, header, footer, sidebar, notice, advert, form, reader comments) or is
mostly links, and good if it is long with many stop words; the rest stay short or near good. The
second pass lets undecided blocks inherit the label of the nearest decided neighbours. Where the
page marks its article, undecided blocks inside it look to neighbours inside only and blocks
outside it are no part of the text.

Defined cases: null and empty pages give an empty text of zero characters; repeated rows are
extracted each for itself; unclosed tags, comments and scripts end with the page; an empty table
gives an empty table; further columns are ignored.
"""

from __future__ import annotations

import html as entities
import re
from collections import Counter

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ctxseek.llm.common import read, stream_rows, type_of

#: Words from which a block is long, stop-word shares of good and near-good blocks, share of linked characters.
LONG_WORDS, STOP_HIGH, STOP_LOW, LINK_SHARE = 20, 0.25, 0.12, 0.5
#: Stop words of the corpus languages.
STOP_WORDS = frozenset(
    (
        "the of and to in a is that for on with as was it by be are this or from at an not "
        "de la le les et des du un une en que qui pour dans est par sur pas au il elle avec "
        "der die das und den von zu mit sich auf für ist im dem nicht ein eine als auch es "
        "el los las y del se por con su para al lo como más pero sus no"
    ).split()
)
RAW_TAGS = frozenset("script style noscript template svg iframe object textarea canvas audio video".split())
BLOCK_TAGS = frozenset(
    "address article aside blockquote body br caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split()
)
VOID_TAGS = frozenset("area base br col embed hr img input link meta param source track wbr".split())
FURNITURE_TAGS = frozenset("nav header footer aside form menu head dialog button".split())
#: Words in a class, id or role that mark furniture.
FURNITURE_WORDS = frozenset(
    "ad ads advert adverts advertisement advertising banner sponsor sponsored promo promotion nav navbar navigation menu breadcrumb breadcrumbs sidebar side aside footer foot header masthead topbar cookie cookies consent gdpr notice notices alert popup modal newsletter subscribe subscription signup login comment comments reply replies disqus respond share sharing social related recommended widget toolbar pagination pager search copyright legal disclaimer contentinfo complementary".split()
)
#: A quote counts only after an equals sign; a tag that is not closed ends before the next one.
_MARKUP = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[|<[!?][^>]*(?:>|\Z)"
    r"|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:=\s*\"[^\"]*\"|=\s*'[^']*'|[^<>])*+)(?:>|\Z|(?=<))",
    re.DOTALL,
)
_ATTRIBUTE = re.compile(r"(class|id|role|hidden|aria-hidden|style)\s*(?:=\s*(\"[^\"]*\"|'[^']*'|[^\s\"'>]+))?", re.IGNORECASE)
_NAME = re.compile(r"[a-z]+")
_SPACE = re.compile(r"\s+")


def _is_furniture(tag: str, attributes: str) -> bool:
    if tag in FURNITURE_TAGS:
        return True
    if not attributes:
        return False
    for name, value in _ATTRIBUTE.findall(attributes):
        name, value = name.lower(), value.strip("\"'").lower()
        if name in ("class", "id", "role") and FURNITURE_WORDS.intersection(_NAME.findall(value)):
            return True
        if name == "hidden" or name == "aria-hidden" and value == "true" or name == "style" and "display:none" in value.replace(" ", ""):
            return True
    return False


class Block:
    __slots__ = ("text", "linked", "furniture", "article", "heading", "label")

    def __init__(self, text: str, linked: int, furniture: bool, article: int, heading: bool):
        self.text, self.linked, self.furniture, self.article, self.heading = text, linked, furniture, article, heading
        self.label = ""


def blocks_of(page: str) -> list[Block]:
    """The non-empty blocks of a page in order, each with its place in the page's structure."""
    out: list[Block] = []
    parts: list[tuple[str, bool]] = []
    stack: list[tuple[str, bool, bool]] = []  # tag, begins furniture, begins an article
    opened: Counter[str] = Counter()  # so that stray closing tags don't search a deep stack
    furniture = article = links = headings = 0

    def close() -> None:
        nonlocal parts
        if parts:
            text = _SPACE.sub(" ", entities.unescape("".join(t for t, _ in parts))).strip()
            if text:
                linked = len(_SPACE.sub(" ", entities.unescape("".join(t for t, a in parts if a))).strip())
                out.append(Block(text, linked, furniture > 0, article, headings > 0))
            parts = []

    at, n, lower = 0, len(page), None
    while at < n:
        m = _MARKUP.search(page, at)
        if m is None:
            parts.append((page[at:], links > 0))
            break
        if m.start() > at:
            parts.append((page[at : m.start()], links > 0))
        at = m.end()
        tag = (m[2] or "").lower()
        if not tag:
            continue
        closing = m[1] == "/"
        if tag in RAW_TAGS:
            if not closing and not m[3].rstrip().endswith("/"):
                lower = lower if lower is not None else page.lower()
                if len(lower) != n:  # a letter whose lower form is longer
                    lower = "".join(c.lower() if len(c.lower()) == 1 else c for c in page)
                end = lower.find(f"</{tag}", at)
                at = n if end < 0 else end
            continue
        if tag in BLOCK_TAGS:
            close()
        if closing:
            for i in range(len(stack) - 1, -1, -1) if opened[tag] else ():
                if stack[i][0] == tag:
                    for t, f, a in stack[i:]:
                        opened[t] -= 1
                        furniture -= f
                        article -= a
                        links -= t == "a"
                        headings -= t in ("h1", "h2", "h3", "h4", "h5", "h6")
                    del stack[i:]
                    break
        elif tag not in VOID_TAGS:
            inside = article > 0
            f = _is_furniture(tag, m[3]) and not (tag == "header" and inside) and tag not in ("body", "html", "article", "main")
            a = tag in ("article", "main")
            if tag in ("p", "li", "a", "option", "tr", "td", "dt", "dd") and stack and stack[-1][0] == tag:
                t = stack.pop()
                opened[tag] -= 1
                furniture -= t[1]
                links -= tag == "a"
            stack.append((tag, f, a))
            opened[tag] += 1
            furniture += f
            article += a
            links += tag == "a"
            headings += tag in ("h1", "h2", "h3", "h4", "h5", "h6")
    close()
    return out


def classify(blocks: list[Block]) -> None:
    """First pass by the block's own measures, second pass by its decided neighbours."""
    marked = any(b.article and not b.furniture for b in blocks)
    for b in blocks:
        words = b.text.lower().split()
        stops = sum(w.strip(".,;:!?") in STOP_WORDS for w in words) / len(words)
        if b.furniture or marked and not b.article:
            b.label = "bad"
        elif b.linked > LINK_SHARE * len(b.text) and not b.article:
            b.label = "bad"
        elif b.heading:
            b.label = "short"
        elif len(words) >= LONG_WORDS and stops >= STOP_HIGH:
            b.label = "good"
        elif len(words) >= LONG_WORDS and stops < STOP_LOW and not b.article:
            b.label = "bad"
        else:
            b.label = "near" if stops >= STOP_LOW else "short"
    before: list[str | None] = []
    last: str | None = None
    for b in blocks:
        before.append(last)
        # furniture between the parts of a marked article doesn't speak for the article's own blocks
        if b.label == "good" or b.label == "bad" and not marked:
            last = b.label
    after: list[str | None] = []
    last = None
    for b in reversed(blocks):
        after.append(last)
        if b.label == "good" or b.label == "bad" and not marked:
            last = b.label
    after.reverse()
    for b, x, y in zip(blocks, before, after):
        if b.label in ("near", "short"):
            sides = {x, y} - {None}
            if sides == {"good"}:
                b.label = "good"
            elif sides == {"bad"}:
                b.label = "bad"
            elif not sides:
                b.label = "good" if marked or b.label == "near" else "bad"
            else:
                b.label = "good" if b.label == "near" or b.heading and y == "good" else "bad"


def main_text(page: str | None) -> str:
    """The kept blocks' texts in page order, joined by one space."""
    if not page:
        return ""
    blocks = blocks_of(page)
    classify(blocks)
    return " ".join(b.text for b in blocks if b.label == "good")


def extract(pages: DataFrame, key: str = "page_id", html: str = "html") -> DataFrame:
    """(key, url, text) of every page."""

    def make():
        return lambda k, u, h: [(k, u, main_text(h))]

    return stream_rows(pages, [F.col(key), F.col("url"), F.col(html)], make, f"{key} {type_of(pages, key)}, url string, text string")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(read(spark, sf_dir, "pages")).withColumn("n_chars", F.length("text").cast("bigint"))
