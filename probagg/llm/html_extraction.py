"""Main text of HTML pages by tag-path ratios.

Every block of text (what stands between two block-level tags) has a root-to-leaf path: the names of the block elements
around it, each with the words of its class, id and role. Per path the text's length, its punctuation, the length of its
links and the number of its blocks are added up. Three ratios come of that: characters a block, marks a block, and the
share of the text that is no link. The first two are smoothed along the page, all are fused by their product, and a path
is content if its fused ratio is above the page's threshold. Element names and words that say that an element is no
article text (menus, footers, adverts ...) are one more factor of that product, LIGHT in place of 1: they lower a path's
ratio, and the threshold decides. What is content within a page of nothing else is so still.

The blocks of content paths are the content nodes. With them come the other blocks of the smallest element that has all
content nodes, such as headings, unless their path is light or mostly links. Scripts, styles, forms and hidden elements
never are text.

Character references are decoded, white space inside a block becomes one blank, blocks are trimmed and joined by one
blank. Nulls: a null or empty page, or one without text, gives an empty text. An empty table gives an empty one. Ties:
a ratio that equals the threshold is content. Broken markup (unclosed elements, stray end tags, unclosed comments) is
read as browsers do in the common cases: an element that must not be read as text, and that is never closed, is not
opened. Nothing recurses, so nesting may be as deep as the page is long. Rows with equal ids are extracted each on its
own; extra columns are ignored. Whole pages, no cap.
"""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Element names of the HTML standard.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Their content is characters up to the end tag, or the page's end.
RAW = "script|style|textarea|title|iframe|xmp"
#: Never text, if closed.
NEVER = frozenset("head noscript template svg math select object canvas audio video map datalist form button dialog fieldset option".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark nobr q rp rt ruby s samp small span strike strong sub sup time tt u var wbr img".split())
#: Start tags that end an open element of the second kind.
CLOSES = {
    "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"},
    "tbody": {"tr", "td", "th", "thead", "tbody"}, "tfoot": {"tr", "td", "th", "tbody"},
}
SCOPES = frozenset("ul ol dl table article section div body html main aside nav header footer form".split())
ENDS_P = frozenset("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
#: Elements that say what they are: evidence against their paths.
APART = frozenset("nav footer aside menu".split())
#: Words in class, id or role that say the same.
WORDS = frozenset(
    "ad ads advert adverts advertisement adsense banner sponsor sponsored promo cookie cookies consent gdpr notice notices alert popup modal overlay newsletter subscribe signup "
    "sidebar aside widget related recommended share sharing social follow comment comments disqus replies respond nav navbar navigation menu breadcrumb breadcrumbs pagination pager "
    "footer foot masthead topbar toolbar legal copyright complementary contentinfo search".split()
)
#: The same, but not within an article.
OUTSIDE = frozenset(("header",))
TOKEN = re.compile(
    rf"<!--.*?(?:-->|\Z)|<({RAW})\b(?:\"[^\"]*\"|'[^']*'|[^>\"'])*+>.*?(?:</\1\s*>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^>\"'])*+)>|<[!?/][^>]*>",
    re.S | re.I,
)
NAMED = re.compile(r"""\b(class|id|role|style)\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+)""", re.I)
HIDDEN = re.compile(r"display\s*:\s*none|visibility\s*:\s*hidden", re.I)
MARKS = re.compile(r"[.,;:!?…。、，！？»«\"”“]")
#: The factor of paths with evidence against them.
LIGHT = 0.01
#: Share of the deviation of the fused ratios above which a path is content.
CUT = 0.5
#: Share of link text from which on a block that is not content itself does not come with its neighbours.
LINKS = 0.5


@dataclass
class Element:
    """order, end: its place among all elements, and that of the last inside of it."""

    name: str
    parent: Element | None
    path: int = 0
    order: int = 0
    end: int = 0
    never: bool = False
    light: bool = False
    article: bool = False
    link: bool = False


@dataclass
class Block:
    """A run of text nodes without a block-level tag between them."""

    element: Element
    parts: list[str] = field(default_factory=list)
    linked: int = 0
    text: str = ""


def _words(name: str, attrs: str) -> tuple[list[str], bool]:
    """The words of an element's class, id and role, and whether it is hidden."""
    words, hidden = [], False
    for key, value in NAMED.findall(attrs) if "=" in attrs else ():
        value = value.strip("\"'").lower()
        if key.lower() == "style":
            hidden = hidden or bool(HIDDEN.search(value))
        else:
            words += re.findall(r"[^\W_]+", value)
    return words, hidden or "hidden" in attrs.lower().split()


class Page:
    """The blocks of a page, in order, and the paths' names."""

    def __init__(self, page: str):
        self.blocks: list[Block] = []
        self.numbers: dict[tuple[int, str], int] = {}  # (path of the parent, label) -> path
        self.light: dict[int, bool] = {}
        root = here = Element("", None)
        open_: Counter[str] = Counter()  # of the elements that are open now
        ends = {m.lower(): at for at, m in ((m.start(), m.group(1)) for m in re.finditer(r"</([a-zA-Z][^\s/>]*)", page))}  # last end tag of each name
        count, fresh, at = 0, True, 0

        def text(raw: str) -> None:
            nonlocal fresh
            if not raw or here.never:
                return
            if fresh:
                holder = here
                while holder.name in INLINE:
                    holder = holder.parent
                self.blocks.append(Block(holder))
                fresh = False
            raw = html.unescape(raw) if "&" in raw else raw
            self.blocks[-1].parts.append(raw)
            if here.link:
                self.blocks[-1].linked += len("".join(raw.split()))

        def up_to(x: Element) -> Element:
            """Ends all elements up to x."""
            e = here
            while True:
                e.end = count
                open_[e.name] -= 1
                if e is x:
                    return x.parent
                e = e.parent

        for m in TOKEN.finditer(page):
            text(page[at : m.start()])
            at = m.end()
            raw, closing, name, attrs = m.groups()
            if name is None:
                continue
            name = name.lower()
            if name not in INLINE:
                fresh = True
            if closing:
                if open_[name]:
                    x = here
                    while x.name != name:
                        x = x.parent
                    here = up_to(x)
                continue
            ended = CLOSES.get(name, ("p",) if name in ENDS_P else ())
            if any(open_[n] for n in ended):
                x = here
                while x is not root and x.name not in ended and x.name not in SCOPES:
                    x = x.parent
                if x is not root and x.name in ended:
                    here = up_to(x)
            if name in VOID or attrs.endswith("/") and name not in INLINE and name not in ENDS_P:
                continue
            if name in NEVER and ends.get(name, -1) < at:
                continue
            here, count = self._open(here, name, attrs, count + 1), count + 1
            open_[name] += 1
        text(page[at:])
        while here is not root:
            here.end, here = count, here.parent
        root.end = count
        for b in self.blocks:
            b.text = " ".join("".join(b.parts).split())
        self.blocks = [b for b in self.blocks if b.text]

    def _open(self, parent: Element, name: str, attrs: str, order: int) -> Element:
        words, hidden = _words(name, attrs) if attrs else ([], False)
        never = parent.never or name in NEVER or hidden
        link = parent.link or name == "a"
        article = parent.article or name in ("article", "main")
        if name in INLINE:
            return Element(name, parent, parent.path, order, 0, never, parent.light, article, link)
        against = name in APART or not parent.article and (name in OUTSIDE or not OUTSIDE.isdisjoint(words))
        against = against or name not in ("html", "body", "article", "main") and not WORDS.isdisjoint(words)
        key = (parent.path, " ".join((name, *words)))
        path = self.numbers.setdefault(key, len(self.numbers) + 1)
        return Element(name, parent, path, order, 0, never, parent.light or against, article, link)


def _smooth(x: np.ndarray) -> np.ndarray:
    """A Gaussian mean over the neighbours in page order."""
    if len(x) < 3:
        return x
    weights = np.exp(-0.5 * np.arange(-1, 2) ** 2)
    return np.convolve(np.pad(x, 1, mode="edge"), weights / weights.sum(), mode="valid")


def fused_ratios(blocks: list[Block]) -> np.ndarray:
    """The fused ratio of each block's path."""
    path, local = np.unique([b.element.path * 2 + b.element.light for b in blocks], return_inverse=True)
    total = lambda values: np.bincount(local, values, len(path))
    n = total(np.ones(len(blocks)))
    chars, linked = total([len(b.text) for b in blocks]), total([b.linked for b in blocks])
    marks = total([len(MARKS.findall(b.text)) for b in blocks])
    long, marked = _smooth((chars / n)[local]), _smooth(((1 + marks) / n)[local])
    plain = np.maximum(0.0, 1 - linked / chars)
    weight = np.where(path % 2 == 1, LIGHT, 1.0)
    return total(long * marked)[local] / n[local] * (plain * weight)[local]


def content(blocks: list[Block]) -> np.ndarray:
    """Whether each block is a content node, or comes with them."""
    fused = fused_ratios(blocks)
    cut = min(CUT * float(fused.std()), float(fused.max()))
    chosen = fused >= cut
    first, last = min(b.element.order for b, c in zip(blocks, chosen, strict=True) if c), max(b.element.order for b, c in zip(blocks, chosen, strict=True) if c)
    top = next(b.element for b, c in zip(blocks, chosen, strict=True) if c)
    while not top.order <= first <= last <= top.end:  # the smallest element that has them all
        top = top.parent
    # a lone paragraph's neighbours are in the element around it
    while top.name in LEAVES and top.parent is not None and top.parent.name not in ("body", "html", ""):
        top = top.parent
    links: Counter[int] = Counter()
    chars: Counter[int] = Counter()
    for b in blocks:
        links[b.element.path] += b.linked
        chars[b.element.path] += len("".join(b.text.split()))
    near = [top.order <= b.element.order <= top.end and b.element.light <= top.light and links[b.element.path] <= LINKS * chars[b.element.path] for b in blocks]
    return chosen | np.array(near)


#: Elements that hold one block or a list, not an article.
LEAVES = frozenset("p li h1 h2 h3 h4 h5 h6 td th tr tbody table blockquote pre ul ol dl dd dt".split())


def extract(page: str | None) -> str:
    """The main text of a page."""
    blocks = Page(page).blocks if page else []
    if not blocks:
        return ""
    return " ".join(b.text for b, c in zip(blocks, content(blocks), strict=True) if c)


def extract_pages(pages: DataFrame, text: str = "html") -> DataFrame:
    """page_id, url, text, n_chars; one row for each row of pages."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for at in range(0, len(b), 256):
                c = b.iloc[at : at + 256]
                made = [extract(p) for p in c["html"]]
                yield pd.DataFrame({"page_id": c["page_id"], "url": c["url"], "text": made, "n_chars": np.array([len(t) for t in made], np.int64)})

    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col(text).cast("string").alias("html"))
    return rows.mapInPandas(run, "page_id long, url string, text string, n_chars long")


def query(spark, sf_dir: str) -> DataFrame:
    return extract_pages(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html"))
