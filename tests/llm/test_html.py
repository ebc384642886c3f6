import html
import re
from collections import Counter
from html.parser import HTMLParser

import duckdb
import numpy as np
import pytest

from probagg.llm import html_extraction as X
from probagg.llm.html_extraction import extract, extract_pages

LONG = "This is a sentence of the article, with marks; it goes on. " * 4
CASES = {
    "": "",
    "<p>": "",
    "just text": "just text",
    "<p>a&amp;b&lt;c&#233; &nbsp; d\n e</p>": "a&b<cé d e",
    f"<nav><a href=x>Menu</a></nav><article><h1>T</h1><p>{LONG}<br>x<p><b>y</b>z</article><footer>f</footer>": f"T {LONG.strip()} x yz",
    f"<header><h1>Site</h1></header><main><header><h1>T</h1></header><p>{LONG}</p><aside>no</aside><form>no<input></form></main>": f"T {LONG.strip()}",
    f"<body><div class='cookie-notice'>We use cookies, and more.</div><div id=c><h2>T</h2><p>{LONG}</p><ul><li>one<li>two</ul></div><div class=sidebar>x</div>": f"T {LONG.strip()} one two",
    f"<article><p>{LONG}</p><section id='comments'><p>{LONG}</p></section><div style='display: none'>h</div></article>": LONG.strip(),
    f"<article><p>{LONG}</p><script>if (a < b) '</p>'</script><style>p {{}}</style><!-- c <p>x</p> --></article>": LONG.strip(),
    f"<article><p>{LONG}<!-- open": LONG.strip(),
    f"<div class=menu><div><p>no</div></div></div><article><p>{LONG}</i></u></article>": LONG.strip(),
    "<article>a <b>b</b> <i>c</i>d</article>": "a b cd",
    "<article><table><tr><td>1<td>2<tr><td>3</table></article>": "1 2 3",
}


@pytest.mark.parametrize("page", CASES)
def test_extract(page):
    assert extract(page) == CASES[page]


def test_pages(spark):
    rows = [(i, "u", p, 1) for i, p in enumerate(CASES)] + [(99, None, None, 1), (99, None, "<p>" + "long text. " * 50000, 1)]
    got = extract_pages(spark.createDataFrame(rows, "page_id long, url string, html string, n_chars int")).collect()
    assert sorted((r.page_id, r.n_chars) for r in got) == sorted((i, len(extract(p))) for i, _, p, _ in rows)


SPLIT = {
    f"<div id=wrap><h1>Title</h1><div class=lead>A lead, short.</div><div class=text>{LONG * 9}</div><div class=text>Its end; {LONG}</div></div>": f"Title A lead, short. {(LONG * 9).strip()} Its end; {LONG.strip()}",
    f"<article><h2>One</h2><p>{LONG}x.</article><article><h2>Two</h2><p>{LONG}</article>": f"One {LONG}x. Two {LONG.strip()}",
}


@pytest.mark.parametrize("page", SPLIT)
def test_all_parts_of_a_split_article(page):
    assert extract(page) == SPLIT[page]


# ---------------------------------------------------------------- by a plain re-implementation, over trees and path strings


class Tree(HTMLParser):
    """Blocks as (path, ancestors' numbers, text, linked, light, number of the element); for pages whose elements are all closed."""

    def __init__(self, page):
        super().__init__(convert_charrefs=True)
        self.open, self.blocks, self.fresh, self.n = [("", "", False, False, False, False, 0)], [], True, 0
        self.feed(page)
        self.close()

    def handle_starttag(self, name, attrs):
        self.fresh = self.fresh or name not in X.INLINE
        if name in X.VOID:
            return
        _, path, light, never, article, link, _ = self.open[-1]
        words = [w for k, v in attrs if k in ("class", "id", "role") for w in re.findall(r"[^\W_]+", (v or "").lower())]
        never = never or name in X.NEVER or name in X.RAW.split("|") or any(k == "hidden" or k == "style" and X.HIDDEN.search(v or "") for k, v in attrs)
        against = name in X.APART or not article and (name == "header" or "header" in words) or name not in ("html", "body", "article", "main") and bool(X.WORDS & set(words))
        self.n += 1
        if name in X.INLINE:
            self.open.append((name, path, light, never, article, link or name == "a", self.n))
        else:
            self.open.append((name, path + "/" + " ".join((name, *words)), light or against, never, article or name in ("article", "main"), link, self.n))

    def handle_endtag(self, name):
        self.fresh = self.fresh or name not in X.INLINE
        if any(e[0] == name for e in self.open):
            while self.open.pop()[0] != name:
                pass

    def handle_data(self, data):
        *_, (name, path, light, never, article, link, _) = self.open
        if never:
            return
        if self.fresh:
            holders = [e for e in self.open if e[0] not in X.INLINE]
            self.blocks.append([path, [e[6] for e in holders], "", 0, light, [e[0] for e in holders]])
            self.fresh = False
        self.blocks[-1][2] += data
        self.blocks[-1][3] += len("".join(data.split())) * link


def plain(page):
    blocks = [b for b in Tree(page).blocks if b[2].split()]
    if not blocks:
        return ""
    for b in blocks:
        b[2] = " ".join(b[2].split())
    by = {}
    for b in blocks:
        by.setdefault((b[0], b[4]), []).append(b)
    size = lambda k: sum(len(b[2]) for b in by[k]) / len(by[k])
    marks = lambda k: (1 + sum(len(X.MARKS.findall(b[2])) for b in by[k])) / len(by[k])
    keys = [(b[0], b[4]) for b in blocks]

    def smooth(values):
        if len(values) < 3:
            return values
        side, mid = np.exp(-0.5), 1.0
        around = lambda i: values[min(max(i, 0), len(values) - 1)]
        return [(side * around(i - 1) + mid * values[i] + side * around(i + 1)) / (mid + 2 * side) for i in range(len(values))]

    long, mark = smooth([size(k) for k in keys]), smooth([marks(k) for k in keys])
    fused = {}
    for k in by:
        of = [a * b for a, b, x in zip(long, mark, keys) if x == k]
        links = sum(b[3] for b in by[k]) / sum(len(b[2]) for b in by[k])
        fused[k] = sum(of) / len(of) * max(0.0, 1 - links) * (X.LIGHT if k[1] else 1)
    values = [fused[k] for k in keys]
    cut = min(X.CUT * float(np.std(values)), max(values))
    chosen = [v >= cut for v in values]
    lines = [b[1] for b, c in zip(blocks, chosen) if c]
    depth = max(d for d in range(1, len(lines[0]) + 1) if all(x[:d] == lines[0][:d] for x in lines))
    names, at = next((b[5], b) for b, c in zip(blocks, chosen) if c)
    while names[depth - 1] in X.LEAVES and depth > 1 and names[depth - 2] not in ("body", "html", ""):
        depth -= 1
    top, top_light = lines[0][depth - 1], None
    share = {}
    for b in blocks:
        x = share.setdefault(b[0], [0, 0])
        x[0] += b[3]
        x[1] += len("".join(b[2].split()))
    tree_light = {n: light for b in blocks for n, light in [(b[1][-1], b[4])]}
    top_light = tree_light.get(top, all(b[4] for b in blocks if top in b[1]))
    near = [top in b[1] and b[4] <= top_light and share[b[0]][0] <= X.LINKS * share[b[0]][1] for b in blocks]
    return " ".join(b[2] for b, c, n in zip(blocks, chosen, near) if c or n)


def bare(page):
    """A page without marks: no article, no names that say anything, no classes."""
    return re.sub(r"(</?)(article|nav|footer|header|aside|main)\b[^>]*>", r"\1div>", page).replace(' class="ad"', "")


def given(sf="sf0.01"):
    return [p for (p,) in duckdb.sql(f"SELECT html FROM '/root/testdata/{sf}/pages.parquet' ORDER BY page_id").fetchall()]


def truth(page):
    inside = page[page.index("<article>") + 9 : page.rindex("</article>")]
    blocks = re.split(r"<[^>]+>", re.sub(r"</?(?:b|i|em|strong|a|span)\b[^>]*>", "", re.sub(r"<!--.*?-->", "", inside, flags=re.S)))
    return " ".join(filter(None, (" ".join(html.unescape(x).split()) for x in blocks)))


def closed(page):
    """The given pages leave one paragraph and its bold text open before the next one."""
    return re.sub(r"<p><b>(.*?)<br><p>", r"<p><b>\1</b></p><p>", page, flags=re.S)


def test_given_pages_give_their_articles():
    for p in given():
        assert extract(p) == truth(p)


def test_against_the_plain_form():
    for p in given():
        for q in (closed(p), bare(closed(p))):
            assert extract(q) == plain(q)


def score(pages):
    out = []
    for p in pages:
        got, want = Counter(extract(bare(p)).split()), Counter(truth(p).split())
        both = sum((got & want).values())
        out.append(2 * both / max(1, sum(got.values()) + sum(want.values())))
    return np.mean(out)


def test_ratios_find_the_article_of_bare_pages(monkeypatch):
    """Without any mark the ratios alone decide; with equal ratios for all blocks, menus and adverts come along."""
    pages = given()
    good = score(pages)
    monkeypatch.setattr(X, "fused_ratios", lambda blocks: np.ones(len(blocks)))
    assert good > 0.94 and score(pages) < good - 0.01


def test_ratios_cut_link_lists_and_short_blocks(monkeypatch):
    links = "".join(f"<li><a href=x>Item {i}</a></li>" for i in range(9))
    page = f"<div><ul>{links}</ul><div><p>{LONG}<a href=y>a link</a> inside.</p><ul>{links}</ul><p>{LONG}</p></div></div>"
    assert extract(page) == f"{LONG}a link inside. {LONG.strip()}"
    monkeypatch.setattr(X, "fused_ratios", lambda blocks: np.ones(len(blocks)))
    assert "Item 3" in extract(page)


def test_names_weigh_and_do_not_decide():
    """A page that is all sidebar by its names still has a text."""
    assert extract(f"<div class=sidebar><p>{LONG}</p></div>") == LONG.strip()
    assert extract(f"<div class=sidebar><p>{LONG}</p></div><div><p>{LONG}x</p></div>") == f"{LONG}x"


@pytest.mark.parametrize("name", ["svg", "math", "select", "object", "canvas", "form", "noscript", "template"])
def test_unclosed_elements_do_not_swallow_the_page(name):
    assert extract(f"<article><p>{LONG}</p><{name}><p>{LONG}second.</p></article>") == f"{LONG}{LONG}second."
    assert extract(f"<article><p>{LONG}</p><{name}>gone</{name}><p>{LONG}second.</p></article>") == f"{LONG}{LONG}second."


@pytest.mark.parametrize("page", ["<div>" * 100_000 + "deep", "<div>a" * 20_000, "<b>a</i>" * 20_000, "<p><b>" * 20_000 + "x", "</div>" * 100_000 + "x", "<ul><li>" * 20_000 + "x"])
def test_deep_and_broken_pages(page):
    assert extract(page)


def test_no_pages(spark):
    df = spark.createDataFrame([], "page_id long, url string, html string")
    assert extract_pages(df).count() == 0
