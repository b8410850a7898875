"""Main-text extraction by two-pass block rules.

The page is read once into blocks (runs of text between block-level tags) with their
length, link share and share of stop words.  Text below navigation, headers and footers
of the page, side columns, forms, scripts and the like, and below elements whose class,
id or role says so, is never content.

First pass: a block is content or not by link share, length and stop-word share; inside
the page's article less evidence is asked for, outside it none suffices.  Short blocks
without evidence stay undecided.  Second pass: an undecided block takes the label of the
nearest decided neighbours; if they differ, headings follow what stands below them, other
blocks need both.  In an article an undecided block without decided neighbours is content.

Character references are decoded after tags are gone; white space inside a block becomes
one space.  Null html gives an empty text.  Unclosed tags end with their parents; broken
markup never fails, and reading takes time linear in the page.  Where no `>` follows, a
`<` and what stands behind it is text.  An empty table gives an empty result; repeated
pages each keep their row.  Of other columns only those in `keep` are returned; text and
n_chars among them are replaced.
"""

from __future__ import annotations

import html as html_lib
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ajx.llm.common import table

# Tag classes of HTML.
RAW = frozenset("script style noscript template textarea title iframe svg math object select option canvas audio video".split())
SKIPPED = frozenset("head nav aside form button footer menu dialog".split()) | RAW
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
BLOCKS = HEADINGS | frozenset(
    "address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer "
    "form header hgroup hr html legend li main menu nav ol optgroup option p pre search section summary table tbody td "
    "tfoot th thead tr ul".split()
)
#: Opening one of these ends an open one of the same group.
SIBLINGS = {"p": {"p"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}}

# Words in class, id or role that mark what is not content.
BAD_NAMES = re.compile(
    r"(?:^|[\s_-])(?:ads?|adverts?|advertisement|advertising|banner|breadcrumbs?|byline|comments?|comment-list|complementary|"
    r"contentinfo|consent|cookies?|disqus|footer|gdpr|header|masthead|menu|modal|nav|navbar|navigation|newsletter|notice|"
    r"pager|pagination|popup|promo|promoted|related|replies|respond|search|share|sharing|sidebar|sidenav|skip|social|"
    r"sponsor|sponsored|subscribe|tags|teaser|toolbar|widget)(?:$|[\s_-])",
    re.I,
)
# Common function words.
STOP_WORDS = frozenset(
    "a about after all also an and are as at be been but by can for from had has have he her his i if in into is it its "
    "more no not of on one or other our out she so some than that the their them then there these they this to up was we "
    "were what when which who will with would you your "
    "au auf aus bei das dass dem den der des die ein eine einem einen einer er es für hat ich ihr im ist man mit nach "
    "nicht noch nur oder sich sie sind über um und uns von vor war wie wir zu zum zur "
    "avec aux ce ces cette dans de du elle en est et il ils je la le les leur mais ne nous ou par pas plus pour qu que "
    "qui sa se ses son sont sur un une vous à "
    "al como con cuando del el ella ellos entre era esta este ha hay las lo los me mi muy más ni o para pero por sin "
    "sobre su sus también todo tu y ya".split()
)

# Names that mark a block inside an article as something else than its text.
BAD_IN_ARTICLE = re.compile(
    r"(?:^|[\s_-])(?:ads?|adverts?|advertisement|advertising|banner|breadcrumbs?|comments?|comment-list|consent|cookies?|disqus|"
    r"footer|gdpr|header|menu|modal|nav|navbar|navigation|newsletter|notice|pager|pagination|popup|promo|promoted|replies|"
    r"respond|sidebar|sidenav|sponsor|sponsored|subscribe|toolbar|widget)(?:$|[\s_-])",
    re.I,
)
START = re.compile(r"<(?:(/?)([a-zA-Z][^\s/><]*)|!--|!\[CDATA\[|[!?])")
QUOTED = re.compile(r"[>\"']")
NAMES = re.compile(r"""\b(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>"']+))""", re.I)
HIDDEN = re.compile(r"""(?:^|\s)hidden(?:\s|=|$)|aria-hidden\s*=\s*["']?true|display\s*:\s*none""", re.I)
WORDS = re.compile(r"[^\W\d_]+").findall


@dataclass
class Block:
    text: str
    links: int
    scope: int  # 0 outside every article, else the article's number
    heading: bool
    banned: bool


class Tags:
    """The page's tags from left to right, each character looked at a bounded number of times, however broken the markup."""

    def __init__(self, page: str):
        self.page, self.quotes, self.closes = page, True, True

    def end_of_tag(self, at: int) -> int:
        """Place of the `>` that ends a tag, one inside quotes not counted; -1 if there is none.

        Where quotes swallow the rest of the page, they count for nothing from then on."""
        if not self.closes:
            return -1
        i = at
        while self.quotes:
            found = QUOTED.search(self.page, i)
            if found and found[0] == ">":
                return found.start()
            i = self.page.find(found[0], found.end()) + 1 if found else 0
            self.quotes = i > 0
        end = self.page.find(">", at)
        self.closes = end >= 0
        return end

    def next(self, at: int) -> tuple[int, int, str, str, str] | None:
        """(start, end, "/" or "", name, attributes) of the next tag, comment (name empty) or the like."""
        while found := START.search(self.page, at):
            start, size = found.start(), len(self.page)
            if found[2]:
                end = self.end_of_tag(found.end())
                if end >= 0:
                    return start, end + 1, found[1], found[2].lower(), self.page[found.end() : end]
                if not self.closes:
                    return None  # no tag ends any more: the rest is text
            close = {"<!--": "-->", "<![CDATA[": "]]>"}.get(found[0], ">")
            end = self.page.find(close, found.end())
            return start, size if end < 0 else end + len(close), "", "", ""
        return None


def read_blocks(page: str) -> list[Block]:
    """Blocks in page order.  The stack holds (tag, banned, scope) of the open elements."""
    blocks: list[Block] = []
    stack: list[tuple[str, bool, int]] = []
    parts: list[str] = []
    links, in_link, articles = 0, 0, 0
    opened: Counter[str] = Counter()  # tags on the stack
    tags = Tags(page)
    heading = False

    def state() -> tuple[bool, int]:
        return (stack[-1][1], stack[-1][2]) if stack else (False, 0)

    def cut(depth: int) -> None:
        for t, _, _ in stack[depth:]:
            opened[t] -= 1
        del stack[depth:]

    def flush() -> None:
        nonlocal links
        text = " ".join(html_lib.unescape("".join(parts)).split())
        if text:
            banned, scope = state()
            blocks.append(Block(text, links, scope, heading, banned))
        parts.clear()
        links = 0

    at, size = 0, len(page)
    while at < size:
        found = tags.next(at)
        end = found[0] if found else size
        if end > at:
            piece = page[at:end]
            parts.append(piece)
            if in_link:
                links += len(piece.strip())
        if not found:
            break
        _, at, closing, tag, attrs = found
        if not tag:
            continue
        if closing:
            if tag == "a":
                in_link = 0
            if tag in BLOCKS or tag in SKIPPED:
                if opened[tag]:
                    flush()
                    cut(next(i for i in range(len(stack) - 1, -1, -1) if stack[i][0] == tag))
                    heading = bool(stack) and stack[-1][0] in HEADINGS
            continue
        if tag == "br":
            parts.append(" ")
        if tag in VOID or attrs.endswith("/") and tag not in BLOCKS:
            if tag == "hr":
                flush()
            continue
        if tag in RAW:
            close = re.compile(rf"</{re.escape(tag)}(?![\w-])", re.I).search(page, at)
            end = page.find(">", close.end()) if close else -1
            at = end + 1 if end >= 0 else size
            parts.append(" ")
            continue
        if tag == "a":
            in_link = 1
            continue
        if tag not in BLOCKS and tag not in SKIPPED:
            continue
        flush()
        if tag in SIBLINGS:
            for i in range(len(stack) - 1, -1, -1) if any(opened[t] for t in SIBLINGS[tag]) else ():
                if stack[i][0] in SIBLINGS[tag]:
                    cut(i)
                    break
                if stack[i][0] not in HEADINGS and stack[i][0] != "p" or tag not in ("p", "li"):
                    break
        elif stack and stack[-1][0] == "p":
            cut(len(stack) - 1)
        banned, scope = state()
        names = " ".join(x for m in NAMES.finditer(attrs) for x in m.groups() if x) if attrs else ""
        if tag in ("article", "main") and not banned and (scope == 0 or tag == "article"):
            articles += 1
            scope = scope or articles
        banned = banned or tag in SKIPPED or (tag == "header" and not scope)
        bad = BAD_IN_ARTICLE if scope else BAD_NAMES
        banned = banned or bool(names and tag not in ("body", "html", "article", "main") and bad.search(names))
        banned = banned or bool(names and tag == "article" and re.search(r"comment|teaser|related|promo", names, re.I))
        banned = banned or bool(attrs and HIDDEN.search(attrs))
        heading = tag in HEADINGS
        stack.append((tag, banned, scope))
        opened[tag] += 1
    flush()
    return blocks


def decide(blocks: list[Block], link_share: float = 0.4, short: int = 70, long: int = 200, few: float = 0.12, many: float = 0.25) -> list[bool]:
    article = any(b.scope and not b.banned for b in blocks)
    labels: list[bool | None] = []
    for b in blocks:
        chars = len(b.text)
        if b.banned or b.links > link_share * chars or (article and not b.scope):
            labels.append(False)
            continue
        words = WORDS(b.text.lower())
        stops = sum(w in STOP_WORDS for w in words) / max(1, len(words))
        if article:
            # less evidence is asked for, but density, length and links can still reject a block
            # (table rows and sentences with rare words are content here)
            dense = stops < few / 2 and short <= chars < long and not any(x in b.text for x in (" | ", ".", ",", "!", "?", ";", ":"))
            linked = stops < few and chars < short and b.links > link_share / 2 * chars
            if not b.heading and (dense or linked):
                labels.append(False)
            else:
                labels.append(True if chars >= short or stops >= few else None)
        elif chars < short:
            labels.append(None if b.links == 0 else False)
        elif stops >= many or (stops >= few and chars >= long):
            labels.append(True)
        else:
            labels.append(False if stops < few / 2 and chars < long else None)
    return inherit(blocks, labels, article)


def inherit(blocks: list[Block], labels: list[bool | None], article: bool) -> list[bool]:
    """Undecided blocks take the labels of their nearest decided neighbours; in an article, of those in it."""
    n = len(blocks)
    usable = [x is not None and not (article and (b.banned or not b.scope)) for x, b in zip(labels, blocks)]
    above, below = [None] * n, [None] * n
    last = None
    for i in range(n):
        above[i] = last
        last = labels[i] if usable[i] else last
    last = None
    for i in range(n - 1, -1, -1):
        below[i] = last
        last = labels[i] if usable[i] else last
    out = []
    for i, b in enumerate(blocks):
        if labels[i] is not None:
            out.append(bool(labels[i]))
        elif above[i] is None and below[i] is None:
            out.append(article)
        elif b.heading:
            out.append(bool(below[i]) if below[i] is not None else bool(above[i]) and article)
        elif article:
            out.append(bool(above[i] or below[i]))
        else:
            out.append(bool(above[i]) and bool(below[i]))
    return out


def extract_text(page: str | None) -> str:
    blocks = read_blocks(page or "")
    return "\n\n".join(b.text for b, keep in zip(blocks, decide(blocks)) if keep)


def extract(pages: DataFrame, keep: list[str], html_col: str = "html") -> DataFrame:
    """The columns `keep`, `text` and `n_chars`."""

    @F.pandas_udf("string")
    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for pages_ in batches:
            yield pd.Series([extract_text(p) for p in pages_], dtype=object)

    keep = [c for c in keep if c not in ("text", "n_chars")]
    return pages.select(*keep, run(F.col(html_col)).alias("text")).withColumn("n_chars", F.length("text").cast("long"))


def op4_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"), ["page_id", "url"])
