"""Main text of web pages by two passes of block rules.

One scan cuts a page into blocks. The first pass decides each block by its own
link density, stop-word density and length: blocks full of links are out, long
blocks dense in stop words are in, and the rest is open. The second pass gives every
open block the label of its nearest decided neighbours: those of its own kind
(the same element under the same parent) before others, the nearer one where the two
sides differ. At equal distance a block of fair density, a heading, and a short block
that follows text stay in, other short ones go out; a long block that is poor in
stop words needs text on both sides.

The page's structure is further evidence where it has any: blocks inside menus,
headers, footers, sidebars, notices, adverts, forms or comments are out in the
first pass, and inside an article element neighbours are sought in that element
alone, beyond whose ends counts as in. Beyond the ends of the page counts as out.

Defined results: null and empty pages, and pages without any block that is kept,
give the empty string. Character references are decoded, white space inside a
block becomes one space, blocks are joined by one line feed; nothing is capped.
Repeated rows give equal results, empty tables no rows; extra columns are
ignored. Unclosed comments, scripts and styles swallow the rest, as in browsers.
"""

from __future__ import annotations

import html
import re
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from ._common import pieces, table

#: Tags and class words of the page language. Fixed values.
BLOCK_TAGS = frozenset("address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html legend li main nav ol option p pre section select summary table tbody td tfoot th thead tr ul".split())
VOID_TAGS = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW_TAGS = frozenset("script style noscript template textarea iframe object svg math title head canvas audio video".split())
OUT_TAGS = frozenset("nav footer aside form dialog menu select button fieldset label".split())
CONTENT_TAGS = frozenset("article main".split())
CONTENT_WORDS = frozenset("article content main post entry story text body wrapper wrap container page layout row col column".split())
OUT_WORDS = frozenset(
    "ad ads adv advert adverts advertisement advertising adsense banner sponsor sponsored promo promotion promoted nav navbar navigation menu submenu breadcrumb breadcrumbs sidebar sidenav aside rail footer header masthead topbar cookie cookies consent gdpr notice notices notification alert popup modal overlay newsletter subscribe subscription signup login search share sharing social follow related recommended recommendation recommendations trending popular pagination pager widget widgets toolbar copyright disclaimer form paywall skip tags".split()
)
COMMENT_WORDS = frozenset("comment comments commentlist discussion disqus respond reply replies feedback".split())
#: Frequent words of English, French, German and Spanish. Fixed values.
STOP_WORDS = frozenset(
    "a about an and are as at be been but by can for from had has have he her his i if in is it its more not of on one or our she so that the their there they this to up was we were what when which who will with would you your "
    "au aux avec ce ces cette dans de des du elle en est et il ils je la le les leur lui mais ne nous on ou par pas plus pour qu que qui sa se ses son sur un une vous "
    "als am auch auf aus bei bis das dass dem den der die durch ein eine einem einen einer er es für hat ich im ist mit nach nicht noch nur oder sich sie sind so über um und von vor war wenn werden wie wird zu zum zur "
    "al como con del el ella ellos entre era esta este ha hay las lo los me muy más no para pero por se si sin sobre su sus también tiene una uno y ya".split()
)

SHORT, LONG = 70, 120
STOP_LOW, STOP_HIGH = 0.15, 0.20  # for lists of some 45 words a language
LINKS = 0.2
GOOD, BAD, FAIR, BRIEF, POOR = "good", "bad", "fair", "brief", "poor"
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())

NAME = re.compile(r"/?[A-Za-z][^\s/>]*+")
UNQUOTED = re.compile(r"""[^>"']*+""")
MARKED = re.compile(r"""\b(?:class|id|role|aria-label)\s*+=\s*+(?:"([^"]*+)"|'([^']*+)'|([^\s>"']++))""", re.I)
HIDDEN = re.compile(r"""\shidden(?:\s|=|/|$)|display\s*:\s*none|aria-hidden\s*=\s*["']?true""", re.I)
WORD = re.compile(r"[a-z0-9]+")
LETTERS = re.compile(r"[^\W\d_]+")


@dataclass
class Block:
    text: str
    link_chars: int
    out: bool
    article: int  # running number of the article element it is in, 0: none
    kind: tuple[int, str] = (0, "")  # running number of the parent element, own element


class _Scan:
    def __init__(self, page: str):
        self.page, self.blocks = page, []
        self.parts: list[str] = []
        self.links: list[str] = []
        self.open: list[tuple[str, str, int, int]] = []  # tag, "tag"/"words"/"comment"/"" evidence against it, article, running number
        self.link_depth = -1
        self.articles = self.elements = 0
        self.last_quote = {}

    def run(self) -> list[Block]:
        page, at = self.page, 0
        while True:
            lt = page.find("<", at)
            self.text(page[at:] if lt < 0 else page[at:lt])
            if lt < 0:
                break
            at = self.markup(lt)
        self.close_block()
        return self.blocks

    def text(self, part: str) -> None:
        if part:
            self.parts.append(part)
            if self.link_depth >= 0:
                self.links.append(part)

    def markup(self, lt: int) -> int:
        """Take what begins at this '<'; the place where to go on."""
        page = self.page
        if page.startswith("<!--", lt):
            end = page.find("-->", lt + 4)
            return len(page) if end < 0 else end + 3
        if page[lt + 1 : lt + 2] in ("!", "?"):
            end = page.find(">", lt)
            return len(page) if end < 0 else end + 1
        name = NAME.match(page, lt + 1)
        if not name:
            self.text("<")
            return lt + 1
        end = self.tag_end(name.end())
        if not end:
            return len(page)
        tag = name[0].lower()
        if tag[0] == "/":
            self.end_tag(tag[1:])
            return end
        if tag in RAW_TAGS and page[end - 2] != "/":
            close = re.compile(f"</{re.escape(tag)}(?![A-Za-z0-9-])[^>]*>?", re.I).search(page, end)
            return close.end() if close else (end if tag == "head" else len(page))
        self.start_tag(tag, page[name.end() : end - 1])
        return end

    def tag_end(self, at: int) -> int:
        """Where a tag ends whose name ends here; 0 if nowhere. A '>' inside quotes is no end, unless a quote never closes: then the next '>' is."""
        page, here = self.page, at
        while True:
            m = UNQUOTED.match(page, here)
            here = m.end()
            c = page[here : here + 1]
            if c == ">":
                return here + 1
            if not c:
                break
            if c not in self.last_quote:
                self.last_quote[c] = page.rfind(c)
            if self.last_quote[c] <= here:
                break
            here = page.find(c, here + 1) + 1
        return page.find(">", at) + 1

    def start_tag(self, tag: str, attributes: str) -> None:
        if tag == "br":
            self.text(" ")
        if tag == "a":
            self.link_depth = len(self.open)
        if tag not in BLOCK_TAGS and tag not in OUT_TAGS:
            return
        self.close_block()
        if tag in VOID_TAGS:
            return
        if tag in ("p", "li", "dt", "dd", "option", "tr", "td", "th") and self.open and self.open[-1][0] == tag:
            self.pop(len(self.open) - 1)
        article = self.open[-1][2] if self.open else 0
        if tag in CONTENT_TAGS and not article:
            self.articles += 1
            article = self.articles
        self.elements += 1
        self.open.append((tag, self.evidence(tag, attributes, article), article, self.elements))

    def evidence(self, tag: str, attributes: str, article: int) -> str:
        if tag in OUT_TAGS or tag == "header" and not article:
            return "tag"
        if not attributes:
            return ""
        words: set[str] = set()
        for m in MARKED.finditer(attributes):
            words.update(WORD.findall((m[1] or m[2] or m[3] or "").lower()))
        if words & COMMENT_WORDS:
            return "comment"
        if HIDDEN.search(attributes) and tag not in ("html", "body"):
            return "tag"
        if tag in ("html", "body") or tag in CONTENT_TAGS or words & CONTENT_WORDS:
            return ""
        against = words & OUT_WORDS
        if article:
            against -= {"header"}
        return "words" if against else ""

    def end_tag(self, tag: str) -> None:
        if tag == "a":
            self.link_depth = -1
        if tag not in BLOCK_TAGS and tag not in OUT_TAGS:
            return
        self.close_block()
        for i in range(len(self.open) - 1, -1, -1):
            if self.open[i][0] == tag:
                self.pop(i)
                return

    def pop(self, depth: int) -> None:
        del self.open[depth:]
        if self.link_depth > len(self.open):
            self.link_depth = -1

    def close_block(self) -> None:
        if not self.parts:
            return
        text = _plain("".join(self.parts))
        if text:
            links = len(_plain("".join(self.links))) if self.links else 0
            out = False
            for tag, why, *_ in self.open:
                if tag in CONTENT_TAGS and out == "words":
                    out = False  # an article inside a box with a misleading name
                out = why if why in ("tag", "comment") or why and not out else out
                if out in ("tag", "comment"):
                    break
            kind = (self.open[-2][3] if len(self.open) > 1 else 0, self.open[-1][0]) if self.open else (0, "")
            self.blocks.append(Block(text, links, bool(out), self.open[-1][2] if self.open else 0, kind))
        self.parts, self.links = [], []


def _plain(text: str) -> str:
    return " ".join((html.unescape(text) if "&" in text else text).split())


def own_label(b: Block) -> str:
    """First pass: a label from the block alone."""
    n = len(b.text)
    if b.out or b.link_chars > LINKS * n and (not b.article or b.link_chars > 0.5 * n):
        return BAD
    if not b.article and n < LONG and ("©" in b.text or "copyright" in b.text.lower()):
        return BAD
    if n < SHORT:
        return BAD if b.link_chars and not b.article else BRIEF
    words = LETTERS.findall(b.text.lower())
    density = sum(w in STOP_WORDS for w in words) / max(1, len(words))
    if density >= STOP_HIGH and n > LONG:
        return GOOD
    return FAIR if density >= STOP_LOW or b.article else POOR


def _nearest(blocks: list[Block], first: list[str], order: range) -> tuple[list, list]:
    """For each block the label and place of the last decided block before it in this order: of any kind, and of its own kind."""
    near, same = [None] * len(blocks), [None] * len(blocks)
    last, by_kind, article = None, {}, 0
    for i in order:
        b = blocks[i]
        if b.article != article:
            article = b.article
            if article:
                last = None
        near[i], same[i] = last, by_kind.get(b.kind)
        if first[i] in (GOOD, BAD) and not (b.article and b.out):
            # boxes put out inside an article say nothing about the article around them
            last = by_kind[b.kind] = (first[i], i)
    return near, same


def _open_label(i: int, b: Block, label: str, before, after, strict: bool) -> bool:
    """Whether an open block is in, by the decided neighbours (label, place) found on either side; None: the page's end."""
    x, y = before[0] if before else BAD, after[0] if after else BAD
    if x == y:
        return x == GOOD
    if label == POOR or strict:
        return False
    there = (i - before[1] if before else 1 << 30, after[1] - i if after else 1 << 30)
    if there[0] != there[1]:
        return (x if there[0] < there[1] else y) == GOOD
    return label == FAIR or b.kind[1] in HEADINGS or x == GOOD


def kept(blocks: list[Block]) -> list[bool]:
    """Second pass: open blocks take the label of their nearest decided neighbours."""
    first = [own_label(b) for b in blocks]
    before, before_same = _nearest(blocks, first, range(len(blocks)))
    after, after_same = _nearest(blocks, first, range(len(blocks) - 1, -1, -1))
    structured = any(b.article for b in blocks)
    out = []
    for i, (b, label) in enumerate(zip(blocks, first)):
        if label in (GOOD, BAD):
            out.append(label == GOOD)
        elif b.article:
            x, y = (p[0] if p else GOOD for p in (before[i], after[i]))
            out.append(GOOD in (x, y) if label == FAIR else x == y == GOOD)
        elif before_same[i] or after_same[i]:  # its own kind decides; a side without any agrees with the other
            one, two = before_same[i], after_same[i]
            out.append(_open_label(i, b, label, one, two, structured) if one and two else (one or two)[0] == GOOD)
        else:
            out.append(_open_label(i, b, label, before[i], after[i], structured))
    return out


def main_text(page: str | None) -> str:
    blocks = _Scan(page or "").run()
    return "\n".join(b.text for b, keep in zip(blocks, kept(blocks)) if keep)


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text and its length in code points, from each whole page."""

    def run(batches):
        for batch in pieces(batches, 2):
            texts = [main_text(p) for p in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return pages.select("page_id", "url", "html").mapInArrow(run, "page_id long, url string, text string, n_chars long")


def op2_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
