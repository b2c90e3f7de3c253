"""Main-text extraction: streaming parser events, text-to-tag ratio per line, Gaussian smoothing, threshold clustering.

The parser turns a page into lines, one for each block of text, each with its length, its number of tags and the
elements that hold it. The ratio of length to tags is smoothed over neighbouring lines with a
Gaussian, and its logarithm is split in two clusters; lines of the upper cluster, outside elements that are
named as menus, adverts and the like, vote with their length for the elements that hold them.
The text is made of several regions, never of lines in such named elements: all article elements
(one whose own class is such a name only if it has most votes), a main in which no article has half
the votes, or, without both, the deepest element that holds nearly all votes, each with its short lines (if that is the whole
page, only lines of the upper cluster: with a high ratio of their own or between such lines); all other lines of the upper cluster whose own ratio is high too and that are not mostly links;
and headings and paragraphs next to those.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from rankjoin.llm.common import table

SIGMA = 1.5
SHARE = 0.9  # of the votes that the element must hold where no element is named as the article
NEAR = 5  # lines that may follow a kept line, as far as the Gaussian reaches

VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
DROPPED = frozenset("nav footer aside form script style noscript template iframe object svg canvas math button select option textarea input dialog menu head title audio video".split())
ARTICLE = frozenset(("article", "main"))
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
TEXTUAL = frozenset("p blockquote pre li dd dt figcaption".split())
CLOSES_P = frozenset("address article aside blockquote div dl fieldset footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())
NAMED = frozenset(
    "ad ads adbox advert adverts advertisement advertising adsense sponsor sponsored promo promotion banner sidebar sidenav menu nav navbar navigation breadcrumb breadcrumbs"
    " footer cookie cookies consent gdpr notice notices notification alert newsletter subscribe subscription signup login comment comments commentlist reply replies respond disqus"
    " share sharing social related recommended recommendations popup modal overlay toolbar pagination pager widget masthead skip copyright legal disclaimer paywall form search".split()
)
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar".split())
_PART = re.compile(r"[a-z0-9]+")
_COMMENT_END = re.compile(r"--!?>")
_TAG = re.compile(r"<[/!?a-zA-Z]")
_CAMEL = re.compile(r"(?<=[a-z])(?=[A-Z])")


def _named(attrs: list[tuple[str, str | None]], in_article: bool) -> bool:
    for name, value in attrs:
        if name == "hidden" or (name == "aria-hidden" and value == "true"):
            return True
        if not value:
            continue
        if name in ("class", "id"):
            parts = _PART.findall(_CAMEL.sub(" ", value).lower())
            if not NAMED.isdisjoint(parts) or ("header" in parts and not in_article) or any(a == "side" and b == "bar" for a, b in zip(parts, parts[1:], strict=False)):
                return True
        elif name == "role" and value.strip().lower() in ROLES:
            return True
        elif name == "style" and "display:none" in value.replace(" ", "").lower():
            return True
    return False


class Lines(HTMLParser):
    """Collects (text, tags, dropped, element) a line: the number of the innermost open element, -1 outside all.

    Elements are numbered as they open, so the elements inside n are n to ``last(n)``. Memory and time grow with the page's length,
    however deep or broken its nesting.
    """

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.lines: list[tuple[str, int, bool, int]] = []
        self.open: list[tuple[str, bool, int]] = []  # tag, dropped here or above, number
        self.blocks: list[int] = []  # places in ``open`` of elements that are not inline
        self.opened: Counter[str] = Counter()  # open elements a tag
        self.tag_of: list[str] = []
        self.parent: list[int] = []
        self.end: list[int] = []  # last element number inside each closed element
        self.text: list[str] = []
        self.has_text = False
        self.tags = 0
        self.in_article = 0
        self.links: list[int] = []  # characters in links a line
        self.linked = self.in_link = 0
        self.endless = -1  # length of the rest of the page in which no comment ends
        self.named: set[int] = set()  # article and main elements with a name that is dropped elsewhere

    def parse_html_declaration(self, i: int) -> int:
        """Doctypes and sections in <![ ... ]> are no content, whatever they hold: read on behind them, as browsers do."""
        at = self.rawdata.find(">", i)
        return at + 1 if at >= 0 else i + 2

    def parse_comment(self, i: int, report: int = 1) -> int:
        """Of a comment that never ends only the mark goes; that none ends further on is remembered, so many marks take linear time."""
        if self.endless == len(self.rawdata):
            return i + 4
        end = _COMMENT_END.search(self.rawdata, i + 2)
        if end is None:
            self.endless = len(self.rawdata)
            return i + 4
        return end.end()

    def end_line(self) -> None:
        if self.has_text:
            dropped = bool(self.open) and self.open[-1][1]
            self.lines.append((" ".join("".join(self.text).split()), max(1, self.tags), dropped, self.open[-1][2] if self.open else -1))
            self.links.append(self.linked)
            self.tags = 0
        self.text.clear()
        self.has_text = False
        self.linked = 0

    def pop_to(self, depth: int) -> None:
        while len(self.open) > depth:
            tag, _, number = self.open.pop()
            self.end[number] = len(self.tag_of) - 1
            self.opened[tag] -= 1
            self.in_article -= tag in ARTICLE
            self.in_link -= tag == "a"
        while self.blocks and self.blocks[-1] >= depth:
            self.blocks.pop()

    def handle_starttag(self, tag: str, attrs: list[tuple[str, str | None]]) -> None:
        if tag not in INLINE:
            self.end_line()
            if tag in CLOSES_P and self.blocks and self.open[self.blocks[-1]][0] == "p":
                self.pop_to(self.blocks[-1])
        elif tag == "br":
            self.text.append(" ")
        self.tags += 1
        if tag in VOID:
            return
        above = bool(self.open) and self.open[-1][1]
        dropped = above or tag in DROPPED or (tag == "header" and not self.in_article) or (tag not in ("html", "body", *ARTICLE) and _named(attrs, self.in_article > 0))
        if dropped and not above and tag in INLINE:
            self.end_line()
        number = len(self.tag_of)
        self.tag_of.append(tag)
        self.parent.append(self.open[-1][2] if self.open else -1)
        self.end.append(-1)
        if tag not in INLINE:
            self.blocks.append(len(self.open))
        self.open.append((tag, dropped, number))
        self.opened[tag] += 1
        self.in_article += tag in ARTICLE
        self.in_link += tag == "a"
        if tag in ARTICLE and _named(attrs, True):
            self.named.add(number)

    def handle_startendtag(self, tag: str, attrs: list[tuple[str, str | None]]) -> None:
        self.handle_starttag(tag, attrs)
        if tag not in VOID:
            self.handle_endtag(tag)

    def handle_endtag(self, tag: str) -> None:
        self.tags += 1
        if not self.opened[tag]:
            if tag not in INLINE:
                self.end_line()
            return
        k = next(k for k in range(len(self.open) - 1, -1, -1) if self.open[k][0] == tag)
        if tag not in INLINE or (self.open[k][1] and not (k and self.open[k - 1][1])):
            self.end_line()
        self.pop_to(k)

    def handle_data(self, data: str) -> None:
        self.text.append(data)
        if not self.has_text and not data.isspace():
            self.has_text = True
        if self.in_link:
            self.linked += len(" ".join(data.split()))

    def finish(self) -> list[tuple[str, int, bool, int]]:
        self.close()
        self.end_line()
        self.pop_to(0)
        return self.lines

    def inside(self, k: int, element: int) -> bool:
        """Whether line k stands in an element."""
        return element <= self.lines[k][3] <= self.end[element]

    def nearest(self, wanted) -> list[int]:
        """For each element the innermost one that is ``wanted``, itself or around it, else -1; the last entry is for no element."""
        out: list[int] = []
        for n, above in enumerate(self.parent):
            out.append(n if wanted(n) else out[above] if above >= 0 else -1)
        return [*out, -1]


def smoothed(values: list[float], sigma: float = SIGMA) -> list[float]:
    """Gaussian average with the kernel cut at three sigma and renewed at the ends."""
    reach = max(1, math.ceil(3 * sigma))
    kernel = [math.exp(-(d * d) / (2 * sigma * sigma)) for d in range(reach + 1)]
    out = []
    for i in range(len(values)):
        total = weight = 0.0
        for j in range(max(0, i - reach), min(len(values), i + reach + 1)):
            k = kernel[abs(i - j)]
            total += k * values[j]
            weight += k
        out.append(total / weight)
    return out


def threshold(values: list[float]) -> float:
    """The middle between the two means of a one-dimensional 2-means clustering."""
    low, high = min(values), max(values)
    while True:
        mid = (low + high) / 2
        a, b = [v for v in values if v < mid], [v for v in values if v >= mid]
        new = (sum(a) / len(a) if a else low, sum(b) / len(b))
        if new == (low, high) or not a:
            return mid
        low, high = new


def main_blocks(html: str | None) -> list[str]:
    """Texts of the article's blocks in page order; empty for null, empty and text-free pages."""
    if not html:
        return []
    parser = Lines()
    if broken := _TAG.search(html, html.rfind(">") + 1):
        html = html[: broken.start()]  # a page that breaks off inside a tag
    parser.feed(html)
    lines = parser.finish()
    usable = [k for k, (_, _, dropped, _) in enumerate(lines) if not dropped]
    if not usable:
        return []
    ratio = smoothed([math.log1p(len(text) / tags) for text, tags, _, _ in lines])
    limit = threshold(ratio)
    dense = [k for k in usable if ratio[k] >= limit] or [max(usable, key=lambda k: (ratio[k], -k))]
    votes = [0] * len(parser.tag_of)
    for k in dense:
        if lines[k][3] >= 0:
            votes[lines[k][3]] += len(lines[k][0])
    for n in range(len(votes) - 1, -1, -1):  # inner elements have greater numbers
        if parser.parent[n] >= 0:
            votes[parser.parent[n]] += votes[n]
    kept, unwanted = _parts(parser, usable, votes, set(dense))
    usable = [k for k in usable if k not in unwanted]
    plain = {k for k in usable if 2 * parser.links[k] <= len(lines[k][0])}
    strong = {k for k in plain if ratio[k] >= limit and math.log1p(len(lines[k][0]) / lines[k][1]) >= limit}
    if not kept:
        kept = _between(usable, strong, {k for k in plain if ratio[k] >= limit}) if strong else set(usable)
    kept |= strong
    kept |= _beside(parser, usable, kept, plain)
    return [lines[k][0] for k in usable if k in kept]


def _parts(parser: Lines, usable: list[int], votes: list[int], dense: set[int]) -> tuple[set[int], set[int]]:
    """Lines of all article and main elements, else the dense or link-poor lines of the deepest element that holds nearly all votes, none if
    that is the whole page; and lines to leave out."""
    lines, tag_of = parser.lines, parser.tag_of
    articles = parser.nearest(lambda n: tag_of[n] == "article")
    around = parser.nearest(lambda n: tag_of[n] in ARTICLE)
    holding = {around[lines[k][3]] for k in usable} - {-1}
    for n in sorted(holding, reverse=True):  # those around them hold lines too
        while parser.parent[n] >= 0 and (n := around[parser.parent[n]]) >= 0 and n not in holding:
            holding.add(n)
    if holding:
        best = max(holding, key=lambda n: (tag_of[n] == "article", votes[n], -n))
        kept, unwanted = set(), set()
        part = parser.nearest(lambda n: n in holding and tag_of[n] == "article" and (n == best or n not in parser.named))
        voted = parser.nearest(lambda n: n in holding and tag_of[n] == "article" and (n == best or (n not in parser.named and votes[n] > 0)))
        for k in usable:
            n = lines[k][3]
            if parser.inside(k, best) and tag_of[best] == "article":
                kept.add(k)
            elif voted[n] >= 0 or (part[n] >= 0 and 2 * parser.links[k] <= len(lines[k][0])):
                kept.add(k)
            inmost = articles[n]
            if inmost >= 0 and inmost != best and inmost in parser.named:
                unwanted.add(k)
        mains = [n for n in holding if tag_of[n] == "main"]
        if mains:
            least = [0] * len(tag_of)  # the most votes of an article part strictly inside
            for n in range(len(tag_of) - 1, -1, -1):
                above = parser.parent[n]
                if above >= 0:
                    own = votes[n] if part[n] == n else 0
                    least[above] = max(least[above], least[n], own)
            whole = parser.nearest(lambda n: n in holding and tag_of[n] == "main" and not (least[n] and least[n] >= 0.5 * votes[n]))
            kept.update(k for k in usable if whole[lines[k][3]] >= 0)
        return kept - unwanted, unwanted
    total = sum(len(lines[k][0]) for k in dense)
    region = max((n for n in range(len(tag_of)) if votes[n] and votes[n] >= SHARE * total and tag_of[n] not in INLINE), default=-1)
    if region >= 0 and tag_of[region] in ("p", "li", "pre", "blockquote", "h1", "h2", "h3") and parser.parent[region] >= 0:
        region = parser.parent[region]
    if region < 0 or tag_of[region] in ("html", "body"):
        return set(), set()
    return {k for k in usable if parser.inside(k, region) and (k in dense or 2 * parser.links[k] <= len(lines[k][0]))}, set()


def _between(usable: list[int], strong: set[int], dense: set[int]) -> set[int]:
    """Lines that only their neighbours make dense, with a strong line at most ``NEAR`` lines before and after."""
    out = set(dense)
    for order in (usable, usable[::-1]):
        left = 0
        for k in order:
            left = NEAR if k in strong else left - 1
            if left < 0:
                out.discard(k)
    return out


def _beside(parser: Lines, usable: list[int], kept: set[int], plain: set[int]) -> set[int]:
    """Headings and paragraphs in a row next to kept lines, at most ``NEAR`` on each side; where elements are named as article or
    main, only those inside a main, and headings that stand before a kept line."""
    lines, tag_of = parser.lines, parser.tag_of
    marked, out = not ARTICLE.isdisjoint(tag_of), set()
    blocks = parser.nearest(lambda n: tag_of[n] not in INLINE)
    mains = parser.nearest(lambda n: tag_of[n] == "main")
    for order, before in ((usable, False), (usable[::-1], True)):
        left = 0
        for k in order:
            if k in kept:
                left = NEAR
                continue
            block = blocks[lines[k][3]]
            tag = tag_of[block] if block >= 0 else ""
            heading = tag in HEADINGS
            near = k in plain and (heading or tag in TEXTUAL) and (not marked or mains[lines[k][3]] >= 0 or (heading and before))
            left = left - 1 if near else 0
            if near and left >= 0:
                out.add(k)
            left = max(left, 0)
    return out


def main_text(html: str | None) -> str:
    return " ".join(main_blocks(html))


def extract(pages: DataFrame, html: str = "html") -> DataFrame:
    """``pages`` without the html column, with text and n_chars (replacing columns of those names).

    Null and empty html give the empty text; very long pages are read whole; repeated rows are rows of their own.
    """
    kept = [c for c in pages.columns if c not in (html, "text", "n_chars")]
    source = pages.select(*kept, html)
    schema = T.StructType([*[pages.schema[c] for c in kept], T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())])

    def run(batches, width=len(kept), names=tuple(schema.names)):
        for batch in batches:
            texts = [main_text(x) for x in batch.column(width).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:width], pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], names=list(names))

    return source.mapInArrow(run, schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
