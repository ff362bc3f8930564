"""Main text of web pages by two-pass block rules.

A page is cut into blocks at block-level tags. The first pass labels each block by the share of its characters that are link text,
its length and its density of stop words: good (long and dense), bad (mostly links; outside an article also sparse ones), or undecided: short, or near-good. The
second pass gives undecided blocks the label of their nearest decided neighbours. The page's own marks only exclude: what stands in menus,
headers of the page, footers, asides, forms, scripts, styles, adverts, notices and reader comments (by tag, role, class or id), and, where a page has an
article or main element, what stands beside it. In an article the neighbours are the article's own blocks; there a block of few stop words is undecided, not bad, since
lists, tables and other languages are text too, and an undecided block goes only if decided bad ones stand on both sides. An excluded element inside a line (an icon, an advert, a
share link) takes nothing with it: the paragraph goes on after it. Stop words are those of the languages at hand, by their most frequent function words.

Null and empty html give an empty text. Null ids and urls are kept. Repeated rows give equal rows. Broken markup never fails:
unclosed tags close at the end. Very long pages are read whole, in time linear in their length whatever their tags. Ties do not occur: each block has one nearest
neighbour a side. Extra columns, of any name, are ignored. An empty table gives an empty result.
"""

from __future__ import annotations

import html as entities
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import table

# Frequent function words of English, German, French and Spanish.
STOP_WORDS = frozenset(
    "the of and to in a is that for it as was with be by on not he his but at are this have from or had an they which you were all we when there their "
    "der die und den von zu das mit sich des auf für ist im dem nicht ein eine als auch es an werden aus er hat dass sie nach wird bei einer um am sind noch wie "
    "le la les des et un une du est que dans qui pour par sur au pas plus ne se ce il sont avec ou son "
    "el los las del y en por con una su para al lo como más pero sus".split()
)
# HTML elements that begin and end blocks.
BLOCK_TAGS = frozenset(
    "address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol option p pre section select summary table tbody td tfoot th thead title tr ul".split()
)
# Elements whose content is never main text. Those that are no blocks leave the paragraph around them whole.
DROPPED_TAGS = frozenset("head script style noscript template iframe object svg math canvas video audio map nav footer aside form button select textarea input dialog menu".split())
RAW_TAGS = frozenset("script style textarea title xmp noembed noframes".split())
VOID_TAGS = frozenset("area base br col embed hr img input link meta param source track wbr".split())
MARKED = re.compile(
    r"(?:^|[\s_-])(?:ads?|adsbygoogle|adsense|adverts?|advertisement|advertising|sponsor(?:ed)?|promo(?:tion)?s?|banner|nav(?:bar|igation)?|menu|breadcrumbs?|sidebar|side|footer|foot|comments?|commentlist|disqus|respond|replies|reply|"
    r"cookies?|consent|notice|gdpr|popup|modal|overlay|newsletter|subscribe|subscription|signup|login|share|sharing|social|related|recommend(?:ed|ations)?|popular|trending|widget|toolbar|pager|pagination|copyright|legal|disclaimer|skip(?:-?link)?|tags?|byline-ad|hidden)(?:$|[\s_-])",
    re.I,
)
#: Marks of the page's own head; inside an article they mark the article's.
HEADS = re.compile(r"(?:^|[\s_-])(?:header|masthead|topbar)(?:$|[\s_-])", re.I)
HUMP = re.compile(r"(?<=[a-z0-9])(?=[A-Z])")
ROLES = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog form menu menubar toolbar".split())
# one token: a comment or declaration, or a tag with its attributes (quoted values may hold ">")
TOKEN = re.compile(r"<!--.*?(?:-->|$)|<[!?][^>]*>?|<(/?)([a-zA-Z][\w:-]*)((?:[^<>\"']|\"[^\"]*\"|'[^']*')*)>?", re.S)
ATTRIBUTE = re.compile(r"([\w:-]+)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))")
# an opening tag closes the innermost open one of the first set, unless one of the second stands further in
HOLDS = frozenset("ul ol dl menu table td th caption article section main nav aside footer header form blockquote body".split())
CLOSES = {
    "li": ({"li"}, HOLDS),
    "dt": ({"dt", "dd"}, HOLDS),
    "dd": ({"dt", "dd"}, HOLDS),
    "tr": ({"tr"}, {"table"}),
    "td": ({"td", "th"}, {"tr", "table"}),
    "th": ({"td", "th"}, {"tr", "table"}),
    "tbody": ({"thead", "tbody", "tfoot"}, {"table"}),
    "tfoot": ({"thead", "tbody", "tfoot"}, {"table"}),
    "option": ({"option"}, {"select"}),
    "body": ({"head"}, ()),
}
PARAGRAPH = ({"p"}, {"table", "td", "th", "caption", "button", "object"})
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
SPACE = re.compile(r"[\s\x00-\x1f\x7f​﻿]+")

#: Length in characters and stop-word share at which a block is good or near-good, and link share at which it is bad, beside an article and in it.
SHORT, LONG, STOPS_LOW, STOPS_HIGH, LINKS, ALL_LINKS = 70, 200, 0.08, 0.16, 0.4, 0.9
BAD, UNDECIDED_SHORT, NEAR, GOOD = range(4)


class Block:
    __slots__ = ("heading", "inside", "linked", "out", "parts", "size")

    def __init__(self, out: bool, inside: bool, heading: bool):
        self.parts, self.linked, self.size, self.out, self.inside, self.heading = [], 0, 0, out, inside, heading

    def text(self) -> str:
        return SPACE.sub(" ", entities.unescape("".join(self.parts))).strip()


def _marked(tag: str, attributes: str, in_article: bool) -> bool:
    if tag in DROPPED_TAGS or tag == "header" and not in_article:
        return True
    if not attributes or tag in ("html", "body", "article", "main"):
        return False
    for name, a, b, c in ATTRIBUTE.findall(attributes):
        name, value = name.lower(), a or b or c
        if name in ("class", "id"):
            parts = HUMP.sub("-", value)
            if MARKED.search(parts) or not in_article and HEADS.search(parts):
                return True
        if name == "role" and value.lower() in ROLES or name == "aria-hidden" and value.lower() == "true":
            return True
        if name == "style" and re.search(r"display\s*:\s*none", value, re.I):
            return True
    return bool(re.search(r"(?:^|\s)hidden(?:\s|$)", attributes))


class _Open:
    """The open elements. Each tag's places are at hand and marks are counted, so no tag costs a look through the whole stack."""

    def __init__(self):
        self.stack: list[list] = []  # [tag, excluded by a mark of its own, article, still open]
        self.places: dict[str, list[int]] = {}
        self.blocks: list[int] = []
        self.excluded = self.articles = 0

    def top(self, tags) -> int:
        places = self.places
        return max([p[-1] for t in tags if (p := places.get(t))], default=-1)

    def push(self, tag: str, excluded: bool, article: bool) -> None:
        self.places.setdefault(tag, []).append(len(self.stack))
        if tag in BLOCK_TAGS:
            self.blocks.append(len(self.stack))
        self.stack.append([tag, excluded, article, True])
        self.excluded += excluded
        self.articles += article

    def _leave(self, entry: list) -> None:
        entry[3] = False
        self.excluded -= entry[1]
        self.articles -= entry[2]

    def cut(self, at: int) -> None:
        """Closes the element at this place and all in it."""
        while len(self.stack) > at:
            entry = self.stack.pop()
            if entry[3]:
                self.places[entry[0]].pop()
                self._leave(entry)
        while self.blocks and self.blocks[-1] >= at:
            self.blocks.pop()

    def lift(self, at: int) -> None:
        """Closes an inline element that was opened around blocks still open."""
        entry = self.stack[at]
        self.places[entry[0]].pop()
        self._leave(entry)


def blocks_of(page: str) -> list[Block]:
    """The page's blocks in order, each with what encloses it. Time is linear in the page, however its tags nest."""
    blocks: list[Block] = []
    open_ = _Open()
    now: Block | None = None
    links = at = 0

    def add(raw: str) -> None:
        nonlocal now
        if not raw:
            return
        out = open_.excluded > 0
        if now is not None and now.out and not out:
            now = None
        if now is None:
            if raw.isspace():
                return
            now = Block(out, open_.articles > 0, open_.top(HEADINGS) >= 0)
            blocks.append(now)
        elif out and not now.out:
            return  # an excluded element inside a line: the line goes on after it
        now.parts.append(raw)
        n = len(raw.strip())
        now.size += n
        if links:
            now.linked += n

    while m := TOKEN.search(page, at):
        add(page[at : m.start()])
        at = m.end()
        if not (tag := m[2]):
            continue
        tag = tag.lower()
        block = tag in BLOCK_TAGS
        if block:
            now, links = None, 0
        if m[1]:
            if tag == "a":
                links = max(0, links - 1)
            if (place := open_.top((tag,))) >= 0:
                if block or not open_.blocks or place > open_.blocks[-1]:
                    open_.cut(place)
                else:
                    open_.lift(place)
            continue
        if tag == "br":
            add(" ")
            continue
        if block:
            for closed, holds in (PARAGRAPH, CLOSES.get(tag)) if tag in CLOSES else (PARAGRAPH,):
                if (place := open_.top(closed)) >= 0 and place > open_.top(holds):
                    open_.cut(place)
        if tag == "a":
            links += 1
        if tag in VOID_TAGS or m[3].rstrip().endswith("/"):
            continue
        if tag in RAW_TAGS:
            end = re.compile(rf"</{tag}\b[^>]*>", re.I).search(page, at)
            at = end.end() if end else len(page)
            continue
        article = tag in ("article", "main") or 'role="main"' in m[3] or 'itemprop="articleBody"' in m[3]
        open_.push(tag, _marked(tag, m[3], open_.articles > 0), article)
    add(page[at:])
    return blocks


def first_pass(text: str, block: Block, article: bool) -> int:
    """By link share, length and stop-word density. article: whether the page marks one."""
    if block.out or article and not block.inside:
        return BAD
    linked = block.linked / max(1, block.size)
    if linked > (ALL_LINKS if block.inside else LINKS):
        return BAD
    if len(text) < SHORT:
        return BAD if linked > 0 and not block.inside else UNDECIDED_SHORT
    words = text.lower().split()
    stops = sum(w.strip(".,;:!?") in STOP_WORDS for w in words) / max(1, len(words))
    if stops >= STOPS_HIGH and linked <= LINKS:
        return GOOD if len(text) >= LONG else NEAR
    return NEAR if stops >= STOPS_LOW or block.inside else BAD


def classify(blocks: list[tuple[str, Block]]) -> list[int]:
    """Both passes over (text, block). In an article only its own blocks are neighbours, and its ends count as good; elsewhere the page's ends count as bad."""
    article = any(b.inside and not b.out for _, b in blocks)
    labels = [first_pass(text, b, article) for text, b in blocks]
    if GOOD not in labels:  # nothing long stands on the page: the near-good blocks are decided good
        labels = [GOOD if x == NEAR else x for x in labels]
    own = [k for k, (_, b) in enumerate(blocks) if not article or b.inside and not b.out]
    edge = GOOD if article else BAD
    left, right = {}, {}
    for order, nearest in ((own, left), (own[::-1], right)):
        before = edge
        for k in order:
            nearest[k] = before
            before = labels[k] if labels[k] in (GOOD, BAD) else before
    out = list(labels)
    for k in own:
        if labels[k] in (UNDECIDED_SHORT, NEAR):
            good = (left[k] == GOOD) + (right[k] == GOOD)
            out[k] = GOOD if good == 2 or good and (article or labels[k] == NEAR or blocks[k][1].heading and right[k] == GOOD) else BAD
    if GOOD not in out:
        out = [GOOD if x == UNDECIDED_SHORT else y for x, y in zip(labels, out, strict=True)]
    return out


def main_text(page: str | None) -> str:
    cut = [(t, b) for b in blocks_of(page or "") if (t := b.text())]
    return "\n\n".join(t for (t, _), label in zip(cut, classify(cut), strict=True) if label == GOOD)


def extracted(pages: DataFrame, key: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """(page_id, url, text) of every page."""

    def run(batches):
        for batch in batches:
            texts = pa.array([main_text(v.as_py()) for v in batch.column(2)], pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), texts], ["page_id", "url", "text"])

    return pages.select(F.col(key).cast("long").alias("page_id"), F.col(url).alias("url"), F.col(html).alias("html")).mapInArrow(run, "page_id long, url string, text string")


def op8_main_text(spark, sf_dir: str) -> DataFrame:
    return extracted(table(spark, sf_dir, "pages")).withColumn("n_chars", F.char_length("text").cast("long"))


QUERIES = {"op8_main_text": op8_main_text}
ORACLES: dict[str, str] = {}
