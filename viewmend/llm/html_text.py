"""Main text of web pages as the maximum-scoring subsequence of words and tags."""

from __future__ import annotations

import html
import re
from collections import Counter
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from viewmend.llm.common import arrow_schema, bound_batches, table

TRAINING_PAGES = 400  #: the weights are fitted on so many labelled pages at most
TRAINING_BYTES = 100_000  #: longer pages are not used for fitting
WORD_WEIGHT = 1.0
LEAST_COST = 0.05  #: each tag costs at least this
UNSEEN_COST = 1.0
TEXT_COST = 0.25  #: of elements of running text that no labelled page shows
ASIDE_SHARE = 0.05  #: a mark sets words aside if at most this share of the words under it is main text
ASIDE_PAGES = 3  #: labelled pages that must show it
_EPOCHS = 6

#: Fixed values of the HTML standard: elements without readable text, elements without content, elements whose text is
#: not markup, elements within a line of text, elements that end an open paragraph, elements that the next of them ends.
UNREAD = frozenset("head title script style noscript template iframe object svg canvas audio video select option textarea datalist".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title iframe".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr".split())
ENDS_PARAGRAPH = frozenset(
    "address article aside blockquote center details dialog dd dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr li main menu nav ol p pre search section summary table ul".split()
)
ENDED_BY = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
_LISTS = frozenset("ul ol menu dl table".split())  # an element within one of them doesn't end one outside

#: What is expected of marks that no labelled page shows: elements that the standard doesn't count as main content, and
#: names that sites give to such parts. Labelled pages overrule it.
EXPECTED_ELEMENTS = frozenset("nav footer aside form dialog menu button".split())
EXPECTED_NAMES = frozenset(
    "ad ads advert adverts advertisement advertising alert alerts aside banner breadcrumb breadcrumbs comments comment commentlist complementary consent contentinfo cookie cookies cta discussion disqus footer gdpr login menu modal "
    "nav navbar navigation newsletter notice notices overlay pager pagination popup promo recommendations recommended related replies reply respond search share sharing sidebar sidenav signin signup skip social sponsor sponsored "
    "subnav subscribe toolbar topbar topnav trending widget widgets".split()
)
TEXT_ELEMENTS = (INLINE - {"a"}) | frozenset("p h1 h2 h3 h4 h5 h6 br blockquote pre article main header".split())
HEADER_NAMES = frozenset("header masthead site-header main-header top-header page-header".split())  # like a header element: not within an article
_MODIFIERS = frozenset("has is no not with without js hide show".split())
_WHOLE = frozenset("html body main".split())  # never set aside

_NAME = re.compile(r"[a-zA-Z][^\s/>]*")
_STOP = re.compile(r""">|=\s*["']""")
_ATTRIBUTE = re.compile(r"""([^\s"'<>/=]+)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""")
_NO_DISPLAY = re.compile(r"(?:^|;)\s*display\s*:\s*none\b", re.I)
_RAW_ENDS = {name: re.compile(rf"</{name}(?=[\s/>])", re.I) for name in RAW}


@dataclass
class Weights:
    """costs: of each tag; aside: marks (element, element.name, #name) that set words aside; shown: all marks with evidence."""

    costs: dict[str, float] = field(default_factory=dict)
    aside: frozenset[str] = frozenset()
    shown: frozenset[str] = frozenset()


@dataclass
class Token:
    """A tag ("p", "/p") without words or a text with its number of words, and the innermost element around it (-1: none)."""

    tag: str
    text: str
    words: int
    inside: int


@dataclass
class Element:
    name: str
    marks: tuple[str, ...]
    hidden: bool
    parent: int
    holds: bool = False  # is or holds the page's first article, or a main element


@dataclass
class Page:
    tokens: list[Token]
    elements: list[Element]

    def around(self, token: Token):
        """The elements that are open around a token."""
        i = token.inside
        while i >= 0:
            yield self.elements[i]
            i = self.elements[i].parent


def _marks(name: str, attributes: str) -> tuple[tuple[str, ...], bool]:
    """(marks that an element carries, whether its attributes hide it)."""
    marks, hidden = [name], False
    for key, *values in _ATTRIBUTE.findall(attributes) if attributes else ():
        key, value = key.lower(), next((v for v in values if v), "")
        if key in ("class", "id", "role"):
            marks += [f"{name}.{x}" for x in value.lower().split()]
        elif key == "hidden" or (key == "aria-hidden" and value.strip().lower() == "true") or (key == "style" and _NO_DISPLAY.search(value)):
            hidden = True
    return tuple(marks), hidden


def _scan(page: str):
    """(tag name, whether it ends, attributes, "") or ("", False, "", text) in page order, in time linear in the page.

    A quote opens a value only after an equals sign; if it never closes, tags from there on end at the next
    angle bracket.
    """
    at, size, strict = 0, len(page), True
    while at < size:
        begin = page.find("<", at)
        if begin < 0:
            break
        after = begin + 2 if page.startswith("/", begin + 1) else begin + 1
        if page.startswith("<!--", begin):
            stop = page.find("-->", begin + 4)
            yield "", False, "", page[at:begin]
            yield "!", False, "", ""
            at = size if stop < 0 else stop + 3
            continue
        if page.startswith(("!", "?"), begin + 1):
            stop = page.find(">", begin)
            yield "", False, "", page[at:begin]
            at = size if stop < 0 else stop + 1
            continue
        name = _NAME.match(page, after)
        if name is None:
            yield "", False, "", page[at : begin + 1]
            at = begin + 1
            continue
        stop, look = -1, name.end()
        while strict:
            m = _STOP.search(page, look)
            if m is None:
                strict = False
            elif m[0] == ">":
                stop = m.start()
                break
            else:
                close = page.find(m[0][-1], m.end())
                strict, look = close >= 0, close + 1
        if stop < 0:
            stop = page.find(">", name.end())
        if stop < 0:  # no tag ends any more
            yield "", False, "", page[at:]
            return
        yield "", False, "", page[at:begin]
        yield name[0].lower(), after == begin + 2, page[name.end() : stop], ""
        at = stop + 1
        lower = name[0].lower()
        if lower in RAW and after == begin + 1:  # up to its end tag, there is no markup
            end = _RAW_ENDS[lower].search(page, at)
            stop = end.start() if end else size
            yield "", False, "", page[at:stop]
            at = stop
    yield "", False, "", page[at:]


def parse(page: str) -> Page:
    """The tokens of a page; text that is never shown is left out. End tags may be missing, as the standard allows.

    Where each name is open is kept by name, so a tag costs the same at any depth but for what it closes.
    """
    out = Page([], [])
    stack: list[int] = []
    places: dict[str, list[int]] = {}  # depths at which a name is open
    blocks: list[int] = []  # depths at which others than inline elements are
    unread, found = 0, False

    def token(tag: str, text: str = "") -> None:
        if not unread:
            out.tokens.append(Token(tag, text, len(text.split()), stack[-1] if stack else -1))

    def place(names) -> int:
        return max((places[n][-1] for n in names if places.get(n)), default=-1)

    def pop(to: int) -> None:
        nonlocal unread
        while len(stack) > to:
            name = out.elements[stack[-1]].name
            token("/" + name)
            stack.pop()
            places[name].pop()
            if name not in INLINE:
                blocks.pop()
            unread -= name in UNREAD

    for name, ends, attributes, text in _scan(page):
        if not name:
            if text:
                token("", html.unescape(text))
        elif name == "!":
            continue
        elif ends:
            at = place((name,))
            if at >= 0 and (name not in INLINE or not blocks or at > blocks[-1]):
                pop(at)
        else:
            if name in ENDED_BY and (at := place(ENDED_BY[name])) > place(_LISTS):
                pop(at)
            if name in ENDS_PARAGRAPH and blocks and blocks[-1] == place("p"):
                pop(blocks[-1])
            if name in VOID:
                token(name)
                continue
            marks, hidden = _marks(name, attributes)
            holds = name == "main" or (name == "article" and not found)  # later articles may be readers'
            found = found or name == "article"
            if holds:
                i = stack[-1] if stack else -1
                while i >= 0 and not out.elements[i].holds:
                    out.elements[i].holds = True
                    i = out.elements[i].parent
            places.setdefault(name, []).append(len(stack))
            if name not in INLINE:
                blocks.append(len(stack))
            out.elements.append(Element(name, marks, hidden, stack[-1] if stack else -1, holds))
            stack.append(len(out.elements) - 1)
            unread += name in UNREAD
            token(name)
            if attributes.endswith("/") and name in UNREAD:
                pop(len(stack) - 1)
    pop(0)
    return out


def _expected(mark: str) -> bool:
    """Whether a mark that no labelled page shows is taken to set words aside."""
    name = mark.partition(".")[2]
    if not name:
        return mark in EXPECTED_ELEMENTS
    parts = re.split(r"[-_]+", name)
    return name in EXPECTED_NAMES or (parts[0] not in _MODIFIERS and (parts[-1] in EXPECTED_NAMES or parts[0] in EXPECTED_NAMES))


def set_aside(page: Page, weights: Weights) -> list[int]:
    """Of each token, whether an element around it sets it aside: 0 no, 1 yes, 2 yes within an article or main element.

    What holds the page's first article or a main element doesn't set anything aside.

    A header is the page's, and set aside, unless it is within an article or main element.
    """
    known: dict[str, bool] = {}

    def says(mark: str) -> bool:
        if mark not in known:
            known[mark] = mark in weights.aside if mark in weights.shown else _expected(mark)
        return known[mark]

    out, within = [], []  # of each element: set aside; in an article
    for e in page.elements:  # an element's parent comes before it
        above = (out[e.parent], within[e.parent]) if e.parent >= 0 else (False, False)
        header = not above[1] and (e.name == "header" or any(m.partition(".")[2] in HEADER_NAMES for m in e.marks))
        own = not e.holds and e.name not in _WHOLE and (e.hidden or header or any(map(says, e.marks)))
        out.append(above[0] or own)
        within.append(above[1] or e.name in ("article", "main"))
    return [(2 if within[t.inside] else 1) if t.inside >= 0 and out[t.inside] else 0 for t in page.tokens]


def best_region(scores: list[float]) -> tuple[int, int]:
    """Begin and end of the contiguous tokens with the largest sum, in one scan; the first of several; (0, 0) if none is above 0."""
    best, found, total, begin = 0.0, (0, 0), 0.0, 0
    for i, s in enumerate(scores):
        if total <= 0:
            total, begin = 0.0, i
        total += s
        if total > best:
            best, found = total, (begin, i + 1)
    return found


def unseen_cost(tag: str) -> float:
    return TEXT_COST if tag.lstrip("/") in TEXT_ELEMENTS else UNSEEN_COST


def score(page: Page, aside: list[int], costs: dict[str, float]) -> list[float]:
    """Words score positive, tags negative.

    Words that are set aside count against a region that reaches over them, but those within an article, which only
    interrupt it, count nothing.
    """
    out = []
    for t, side in zip(page.tokens, aside, strict=True):
        if side == 2:
            out.append(0.0)
        elif t.tag:
            out.append(-(costs[t.tag] if t.tag in costs else unseen_cost(t.tag)))
        else:
            out.append(WORD_WEIGHT * t.words * (-1 if side else 1))
    return out


def labelled_region(page: Page) -> tuple[int, int] | None:
    """What a page says of itself: the inside of its only article element, if it has just one that ends."""
    opens = [i for i, t in enumerate(page.tokens) if t.tag == "article"]
    ends = [i for i, t in enumerate(page.tokens) if t.tag == "/article"]
    if len(opens) != 1 or len(ends) != 1 or ends[0] < opens[0]:
        return None
    return opens[0] + 1, ends[0]


def fit(pages: list[str]) -> Weights:
    """Weights from pages with a label.

    A mark sets words aside if hardly any word under it is in a labelled region; plain elements (paragraphs, list
    items, links) have costs only. The cost of a tag is raised where it lets a wrong part in and lowered where it
    keeps a right one out.
    """
    labelled = [(page, gold) for page in map(parse, pages) if (gold := labelled_region(page)) is not None]
    right, all_, shown_by = Counter(), Counter(), Counter()
    for page, (a, b) in labelled:
        mine = set()
        for i, t in enumerate(page.tokens):
            if t.words:
                for mark in {m for e in page.around(t) for m in e.marks if "." in m or m in EXPECTED_ELEMENTS}:
                    all_[mark] += t.words
                    right[mark] += t.words if a <= i < b else 0
                    mine.add(mark)
        shown_by.update(mine)
    shown = frozenset(m for m, n in shown_by.items() if n >= ASIDE_PAGES)
    weights = Weights({}, frozenset(m for m in shown if right[m] <= ASIDE_SHARE * all_[m]), shown)
    sides = [set_aside(page, weights) for page, _ in labelled]
    for page, (a, b) in labelled:
        for i, t in enumerate(page.tokens):
            if t.tag:
                weights.costs.setdefault(t.tag, unseen_cost(t.tag))
                if a <= i < b:
                    weights.costs[t.tag] = LEAST_COST
    for _ in range(_EPOCHS):
        wrong = 0
        for (page, (a, b)), aside in zip(labelled, sides, strict=True):
            x, y = best_region(score(page, aside, weights.costs))
            words = lambda i, j: [k for k in range(i, j) if page.tokens[k].words and not aside[k]]  # noqa: B023, E731
            if words(x, y) == words(a, b):
                continue
            wrong += 1
            for i, t in enumerate(page.tokens):
                if t.tag:
                    step = (x <= i < y) - (a <= i < b)
                    weights.costs[t.tag] = max(LEAST_COST, weights.costs[t.tag] + step)
        if not wrong:
            break
    return weights


def main_text(html_text: str, weights: Weights) -> str:
    """The best region's blocks without what is set aside in it, white space within each as one space, joined by one space."""
    page = parse(html_text)
    aside = set_aside(page, weights)
    begin, end = best_region(score(page, aside, weights.costs))
    blocks, now = [], []
    for t, out in zip(page.tokens[begin:end], aside[begin:end], strict=True):
        if t.text and not out:
            now.append(t.text)
        elif t.tag and t.tag.lstrip("/") not in INLINE and now:
            blocks.append("".join(now))
            now = []
    blocks.append("".join(now))
    return " ".join(x for x in (" ".join(b.split()) for b in blocks) if x)


def fit_on(pages: DataFrame, html_col: str = "html") -> Weights:
    """Fit on a bounded sample: the distinct labelled pages with the least digests. Digests are chosen before pages move."""
    text = F.coalesce(F.col(html_col), F.lit(""))
    labelled = pages.select(text.alias("html")).where((F.octet_length("html") <= TRAINING_BYTES) & F.col("html").rlike(r"(?i)<article[\s>]")).withColumn("h", F.xxhash64("html"))
    chosen = F.broadcast(labelled.select("h").distinct().orderBy("h").limit(TRAINING_PAGES))  # TRAINING_PAGES numbers
    sample = labelled.join(chosen, "h").groupBy("h").agg(F.min("html").alias("html")).orderBy("h")
    return fit([r["html"] for r in sample.collect()])


def extract(pages: DataFrame, weights: Weights | None = None, html_col: str = "html") -> DataFrame:
    """page_id, url, text, n_chars for each page.

    Words score positive and tags negative, by weights from labelled pages; words under elements that are set aside
    (menus, forms, adverts, comments, hidden parts) count against. The contiguous tokens with the largest sum are
    the main text, without what is set aside inside them. Scripts, styles and other unread elements have no tokens.
    Null and empty html give the empty text, ties the first region. Pages are independent: repeated rows give
    repeated rows, null ids and urls pass through, long pages cost time in proportion to their length, an
    empty table gives no rows, other columns are ignored.
    """
    bound_batches(pages.sparkSession)
    weights = fit_on(pages, html_col) if weights is None else weights
    out = "page_id long, url string, text string, n_chars long"
    schema = arrow_schema(out)

    def run(batches):
        for b in batches:
            texts = [main_text(p or "", weights) for p in b.column("html").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("page_id").cast(pa.int64()), b.column("url").cast(pa.string()), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], schema=schema)

    return pages.select(F.col("page_id").cast("long").alias("page_id"), "url", F.col(html_col).alias("html")).mapInArrow(run, out)


def op6_html_text(spark, sf_dir):
    """extract() of every page, with weights fitted on a bounded sample of them; nulls and the rest as there."""
    return extract(table(spark, sf_dir, "pages"))
