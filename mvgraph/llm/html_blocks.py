"""Main text of web pages: flat text blocks, described by themselves and their neighbours, judged by a decision tree."""

from __future__ import annotations

import functools
import html
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvgraph.llm import arrays as A

_TAG = re.compile(r"""<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^<>"']|"[^"]*"|'[^']*')*)(?:>|\Z|(?=<))|<(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z)""", re.S)
_CLASS = re.compile(r"""\b(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
_PART = re.compile(r"[A-Z]?[a-z]+|[A-Z]+(?![a-z])|[0-9]+")
#: How a sentence ends, in several scripts, with what may follow its mark.
_END = re.compile(r"[.!?…。！？؟।:][\"'”’»)\]]*$")

#: Elements of HTML by how they are laid out.
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q ruby rb rp rt s samp small span strike strong sub sup time tt u var wbr".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title iframe noembed noframes xmp".split())
#: Left out with all they hold where they are closed; the tag alone where they are not.
SKIPPED = frozenset("noscript template svg math select object canvas audio video button datalist".split())
BOILER = frozenset("nav header footer aside form menu dialog fieldset address figcaption".split())
MAIN = frozenset("article main".split())
#: Words that turn a name about: what has one beside another word names something else ("with-sidebar", "no-comments").
MODIFIERS = frozenset("with without no not non has have had by is are after before open closed enabled disabled full count free".split())
#: Words of class, id and role attributes that name what is not the article.
BOILER_WORDS = frozenset("ad ads advert advertisement adverts advertising sponsor sponsored promo promotion banner cookie cookies consent notice notification alert gdpr popup modal overlay sidebar side menu nav navbar navigation breadcrumb breadcrumbs header masthead footer comment comments disqus reply replies discussion share sharing social related recommended widget newsletter subscribe subscription signup login pagination pager copyright legal disclaimer toolbar search hidden contentinfo complementary".split())
MAIN_WORDS = frozenset("article content entry post story main body text".split())
_CLOSES_P = frozenset("p div ul ol li table tr td th h1 h2 h3 h4 h5 h6 section article aside header footer nav form blockquote pre dl dt dd figure main hr".split())

#: Of a block and of the blocks before and after it; what its containers are called comes last.
FEATURES = ("words", "link_density", "words_before", "links_before", "words_after", "links_after", "ended", "ended_before", "ended_after", "listed", "heading", "in_boiler", "in_main")


class Block:
    __slots__ = ("boiler", "ended", "heading", "link_words", "listed", "main", "text", "words")

    def __init__(self, text: str, link_words: int, boiler: bool, main: bool, heading: bool, listed: bool):
        self.text, self.words, self.link_words, self.boiler, self.main, self.heading, self.listed = text, text.count(" ") + 1, link_words, boiler, main, heading, listed
        self.ended = bool(_END.search(text))


def _named(attributes: str, words: frozenset) -> bool:
    """Whether a name in class, id or role is one of words, or begins or ends with one ("site-footer") and has no modifier."""
    for found in _CLASS.findall(attributes):
        for name in " ".join(found).split():
            parts = [p.lower() for p in _PART.findall(name)]
            if parts and (parts[0] in words or parts[-1] in words) and MODIFIERS.isdisjoint(parts):
                return True
    return False


def blocks(page: str) -> list[Block]:
    """Text blocks in page order. A block ends at any tag that is not inline; br is white space."""
    out: list[Block] = []
    stack: list[tuple[str, int, int]] = []  # element, boiler depth, main depth
    text: list[str] = []
    links: list[str] = []
    in_link, heading, at, n = 0, False, 0, len(page)
    boiler = main = 0

    def flush() -> None:
        nonlocal heading
        if text:
            if whole := " ".join(html.unescape("".join(text)).split()):
                listed = any(e[0] in ("li", "td", "dt", "dd", "option") for e in stack)
                out.append(Block(whole, len(html.unescape(" ".join(links)).split()) if links else 0, boiler > 0, main > 0, heading, listed))
            text.clear()
            links.clear()
        heading = bool(stack) and stack[-1][0] in ("h1", "h2", "h3", "h4", "h5", "h6")

    while at < n:
        m = _TAG.search(page, at)
        end = m.start() if m else n
        if end > at:
            text.append(page[at:end])
            if in_link:
                links.append(page[at:end])
        if not m:
            break
        at = m.end()
        name = (m[2] or m[5] or "").lower()
        if not name:
            continue
        closing, attributes = (m[1] or m[4]) == "/", m[3] or m[6] or ""
        if name in RAW and not closing:
            if not attributes.rstrip().endswith("/"):
                close = re.compile(rf"</{re.escape(name)}\s*>", re.I).search(page, at)
                at = close.end() if close else n
            text.append(" ")
            continue
        if name in SKIPPED:
            if not closing and (close := re.compile(rf"</{re.escape(name)}\s*>", re.I).search(page, at)):
                at = close.end()
            text.append(" ")
            continue
        if name == "br":
            text.append(" ")
            continue
        if name in INLINE:
            if name == "a":
                in_link = 0 if closing else 1
            continue
        flush()
        in_link = 0
        if name in VOID:
            continue
        if closing:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == name:
                    del stack[k:]
                    break
        else:
            if name in _CLOSES_P and stack and stack[-1][0] == "p":
                stack.pop()
            b, a = (stack[-1][1], stack[-1][2]) if stack else (0, 0)
            whole = name in MAIN or name in ("body", "html")
            if not whole and (name in BOILER and not (name == "header" and a) or "=" in attributes and _named(attributes, BOILER_WORDS)):
                b += 1
            elif name in MAIN or name in ("div", "section", "td") and "=" in attributes and _named(attributes, MAIN_WORDS):
                a += 1
            stack.append((name, b, a))
        boiler, main = (stack[-1][1], stack[-1][2]) if stack else (0, 0)
        heading = bool(stack) and stack[-1][0] in ("h1", "h2", "h3", "h4", "h5", "h6")
    flush()
    return out


def features(found: list[Block]) -> np.ndarray:
    x = np.zeros((len(found), len(FEATURES)))
    for i, b in enumerate(found):
        x[i, 0], x[i, 1], x[i, 6], x[i, 9:] = b.words, b.link_words / b.words, b.ended, (b.listed, b.heading, b.boiler, b.main)
    if len(found) > 1:
        x[1:, 2:4], x[:-1, 4:6], x[1:, 7], x[:-1, 8] = x[:-1, :2], x[1:, :2], x[:-1, 6], x[1:, 6]
    return x


def grow(x: np.ndarray, y: np.ndarray, depth: int = 6, least: int = 1):
    """Binary tree by Gini impurity: (feature, threshold, at most, above) or a leaf's share of ones. Ties: first feature, least threshold."""
    p = y.mean()
    if depth == 0 or p in (0.0, 1.0) or len(y) < 2 * least:
        return float(p)
    best = (p * (1 - p) * len(y) - 1e-9, None, None)
    for j in range(x.shape[1]):
        order = np.argsort(x[:, j], kind="stable")
        v, ones = x[order, j], np.cumsum(y[order])
        k = np.flatnonzero(v[1:] > v[:-1]) + 1
        k = k[(k >= least) & (k <= len(v) - least)]
        if not len(k):
            continue
        left, right = ones[k - 1], ones[-1] - ones[k - 1]
        cost = left * (k - left) / k + right * (len(v) - k - right) / (len(v) - k)
        i = int(np.argmin(cost))
        if cost[i] < best[0] - 1e-12:
            best = (cost[i], j, (v[k[i] - 1] + v[k[i]]) / 2)
    if best[1] is None:
        return float(p)
    low = x[:, best[1]] <= best[2]
    return best[1], best[2], grow(x[low], y[low], depth - 1, least), grow(x[~low], y[~low], depth - 1, least)


def judge(tree, row) -> bool:
    while isinstance(tree, tuple):
        tree = tree[2] if row[tree[0]] <= tree[1] else tree[3]
    return tree >= 0.5


_LONG = "Rain had fallen on the hills for most of the week and the river stood well above the stones where people used to cross it in summer."
_MID = "Nobody in the village had seen the water this high before."
#: The labelled table: pages whose blocks are marked + (article) or - in page order. A bounded sample, part of the code.
LABELLED: tuple[tuple[str, str], ...] = (
    (f"<nav><ul><li><a href=/>Home</a><li><a href=/n>News</a></ul></nav><article><h1>High water</h1><p>{_LONG}<p>{_MID}<p>So.<p>{_LONG}</article><footer>Copyright held by us. {_MID}</footer>", "--+++++-"),
    (f"<header><h1>The Daily Page</h1><p>{_MID}</p></header><main><h1>On rivers</h1><p>{_LONG}</p><p>No.</p></main><aside><p>{_LONG}</p><a href=/x>More of this</a></aside>", "--+++--"),
    (f"<div class=cookie-notice>{_MID} We use cookies.</div><div class=content><h2>High water</h2><p>{_LONG}</p><p><a href=/map>A map</a> shows the reach of it.</p></div><div id=comments><p>{_LONG}</p><p>Nice.</p></div>", "-+++--"),
    (f"<div class=ad>{_MID}</div><article><p>{_MID}</p><div class=ad>{_LONG}</div><p>Yes.</p><ul><li>{_MID}</li><li>Two</li></ul></article><form><p>Your name</p></form>", "-+-+++-"),
    (f"<table><tr><td><a href=/a>Front</a></td><td><a href=/b>Sport</a></td><td>{_LONG}<br>{_LONG}</td></tr></table><p>{_LONG}</p><p>Contact | Imprint</p>", "--++-"),
    (f"<body><div><a href=/1>One</a> <a href=/2>Two</a> <a href=/3>Three</a></div><div>{_LONG}</div><div>{_LONG}</div><div>{_MID}</div><div>{_LONG}</div><div><a href=/n>Next page</a></div><div>All rights reserved</div>", "-++++--"),
    (f"<div><a href=/s>{_MID}</a></div><div><a href=/t>{_LONG}</a></div><p>{_LONG}</p><h2>Later</h2><p>{_LONG}</p><div><a href=/u>{_MID}</a></div>", "--+++-"),
    (f"<nav><a href=/>Home</a></nav><article><h1>Short</h1><p>{_LONG}</p><p>{_MID}</p><p>Yes.</p></article>", "-++++"),
    (f"<p>{_LONG}</p><p>{_MID}</p><p>{_LONG}</p>", "+++"),
    (f"<h1>High water</h1><div>{_LONG}</div><div>{_MID}</div>", "+++"),
    (f"<main><p>{_MID}</p><p>Yes.</p></main>", "++"),
    (f"<article><p>{_LONG}</p><p>Go on <a href=/p>to the next part of this</a></p></article>", "++"),
    (f"<p>{_MID}</p><div class=sidebar><p>{_LONG}</p></div>", "+-"),
    (f"<article><p>{_MID}</p></article><footer>Imprint</footer>", "+-"),
    ("<article><p>Ok.</p></article>", "+"),
    ("<article><h1>Go</h1><p>No.</p></article>", "++"),
    ("<article><p>Ok.</p><p>Yes, it is so.</p></article>", "++"),
    (f"<div class=content>{_MID}</div>", "+"),
    (f"<div>{_MID}</div>", "+"),
    ("<article><p>Two words</p><p>Three words here</p><p>All of it was so.</p></article>", "+++"),
    (f"<article><header><h1>Title here</h1></header><p>{_MID}</p><p><a href=/q>{_MID}</a></p><p>End.</p></article><section class=related><h3>Related</h3><p>{_LONG}</p></section>", "++++--"),
    # what no tag and no name marks: menus, by-lines, notices, owners' lines
    (f"<div>Popular</div><div>Weather today</div><div>Sport</div><h1>High water</h1><p>{_LONG}</p><p>{_MID}</p><div>Share this</div><div>Imprint</div>", "---+++--"),
    (f"<ul><li>Popular<li>Weather today<li>Money<li>Travel</ul><p>{_LONG}</p><p>{_MID}</p><p>{_LONG}</p><div>Our other sites</div><div>Example Media Ltd</div>", "----+++--"),
    (f"<div><div>Home</div><div>World</div></div><div><h2>On rivers</h2><p>{_LONG}</p><ul><li>{_MID}</li><li>{_LONG}</li></ul><p>{_MID}</p></div><div>2024 Example Media</div>", "--+++++-"),
    (f"<table><tr><td>News</td><td>Shop</td><td>About us</td></tr></table><p>{_LONG}</p><p>Yes.</p><p>{_MID}</p><p>Back to top</p>", "---+++-"),
    (f"<p>{_LONG}</p><p>It rose. It fell.</p><p>{_MID}</p><h3>The next day</h3><p>{_LONG}</p><p>Why?</p><p>{_LONG}</p>", "+++++++"),
    (f"<div><a href=/l>Log in</a> <a href=/j>Join</a></div><div>Menu</div><h1>The mill</h1><p>{_MID}</p><p>{_MID}</p><div><a href=/m>Read more</a></div><div>Contact</div>", "--+++--"),
    (f"<div class='content with-sidebar'><p>{_LONG}</p><p>{_MID}</p></div><div class=site-footer><p>{_MID}</p></div>", "++-"),
    (f"<div class='page no-comments'><h1>The mill</h1><p>{_LONG}</p></div><div id=comment-list><p>{_MID}</p><p>{_LONG}</p></div>", "++--"),
    (f"<div id=side-by-side><p>{_MID}</p><p>{_LONG}</p></div><div class=main-nav>Front page</div>", "++-"),
    (f"<h1>The mill</h1><p>{_LONG}</p><ol><li>Take the path.</li><li>Cross the stones.</li><li>Go up the hill.</li></ol><p>{_MID}</p>", "++++++"),
    (f"<h1>The mill</h1><p>{_LONG}</p><blockquote>{_MID}</blockquote><p>No.</p><pre>one two</pre><p>{_LONG}</p>", "++++++"),
    (f"<div>Terms</div><div>Privacy</div><p>{_LONG}</p><p>{_LONG}</p>", "--++"),
    (f"<p>{_LONG}</p><p>{_LONG}</p><div>Terms</div><div>Privacy</div><div>Cookies</div>", "++---"),
    (f"<div class=entry><h1>Short</h1><p>Yes.</p></div><div class=promo><p>{_LONG}</p><p>{_LONG}</p></div>", "++--"),
)


@functools.lru_cache(1)
def default_tree():
    return fitted(LABELLED)


def fitted(labelled):
    """Tree of a labelled table of (page, marks); a page with another number of blocks than marks is an error."""
    x, y = [], []
    for page, marks in labelled:
        f = features(blocks(page))
        if len(f) != len(marks):
            raise ValueError(f"{len(f)} blocks, {len(marks)} marks: {page[:80]}")
        x.append(f)
        y.append(np.array([m == "+" for m in marks], float))
    return grow(np.concatenate(x), np.concatenate(y))


def main_text(page: str, tree=None) -> str:
    tree = tree or default_tree()
    found = blocks(page)
    return "\n\n".join(b.text for b, row in zip(found, features(found).tolist(), strict=True) if judge(tree, row))


def _extract(tree):
    def run(batches):
        for batch in A.small(batches):
            pages = batch.column(2).to_pylist()
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([main_text(p, tree) if p else "" for p in pages], pa.string())], ["id", "url", "text"])

    return run


def extract_main_text(pages: DataFrame, labelled=LABELLED, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(id, url, text) of every page: the blocks that the tree takes for the article, joined by blank lines.

    Whole pages are read, cut ones to their end; nothing is shuffled. Null or empty html, or no article: empty text.
    Null id or url: kept. Repeated rows: one row each. Other columns are ignored. An empty table gives an empty result.
    """
    tree = fitted(labelled)
    base = pages.select(F.col(id_col).cast("long").alias("id"), F.col(url_col).alias("url"), F.col(html_col).cast("string").alias("html"))
    return base.mapInArrow(_extract(tree), "id long, url string, text string")
