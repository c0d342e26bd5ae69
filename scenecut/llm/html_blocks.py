"""HTML extraction: a page becomes flat text blocks, which a decision tree on word counts and link densities of a block, its neighbours and its container sorts into main text and the rest."""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# quotes hold a value only after an equals sign; atomic parts, so a tag that never ends is given up after one pass
_TAG = re.compile(r"<(/?)([a-zA-Z][^\s/>]*+)((?>[^>=]++|=\s*+(?>\"[^\"]*+\"|'[^']*+')?+)*+)>")
_PLAIN = re.compile(r"<(/?)([a-zA-Z][^\s/>]*+)([^>]*+)>")
_MARK = re.compile(r"<(?=[a-zA-Z/!?])")
_NAMED = re.compile(r"(?:class|id|role)\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+)", re.IGNORECASE)
_BLANK = re.compile(r"\s+")
_TOKEN = re.compile(r"[a-z]+")
# Elements whose text is never shown as text, elements without markup inside, elements within a block, without an end, and those that hold blocks together.
_SILENT = frozenset(["script", "style", "noscript", "template", "title", "head", "form", "select", "button", "textarea", "iframe", "svg", "object", "datalist"])
_RAW = frozenset(["script", "style", "textarea", "title", "iframe", "noscript"])
_INLINE = frozenset(
    ["a", "abbr", "acronym", "b", "bdi", "bdo", "big", "br", "cite", "code", "data", "del", "dfn", "em", "font", "i", "img", "ins", "kbd", "label", "mark", "math", "mfrac", "mi", "mn", "mo", "mrow", "msqrt", "msub", "msup", "q", "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt", "u", "var", "wbr"]
)
_VOID = frozenset(["area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"])
_HOLDER = frozenset(["body", "article", "main", "section", "div", "aside", "nav", "header", "footer", "menu", "dialog", "td"])
_SIDE = frozenset(["nav", "aside", "footer", "header", "menu", "dialog"])
_COMMENT_NAMES = frozenset(["comment", "comments", "disqus", "replies"])
_SIDE_NAMES = frozenset(["ad", "ads", "advert", "advertisement", "sponsor", "sponsored", "promo", "cookie", "cookies", "consent", "notice", "sidebar", "related", "newsletter", "share", "sharing", "breadcrumb", "breadcrumbs", "navigation", "complementary", "contentinfo", "banner"])


@dataclass
class Block:
    """words: of text; links: share of them inside anchors; holder: number of the nearest element that holds blocks together; main: whether it is in an article or main;
    side: whether an element for other than main text holds it (inside of the nearest article or main, if any); named: 1 if one with a name for other than main text does, 2 if for comments."""

    text: str
    words: int
    links: float
    heading: bool
    holder: int
    main: bool
    side: bool
    named: int


def blocks(page: str) -> tuple[list[Block], list[int]]:
    """The text blocks of a page in order, and for each holder the one around it (the first has itself). Any string is a page; elements left open end with what holds them; a
    tag that never ends is text no more. Each character is looked at a bounded number of times."""
    out: list[Block] = []
    around = [0]
    stack: list[tuple[str, bool, int, bool, bool, int]] = []  # name, silent, holder, main, side, named
    opened: Counter[str] = Counter()
    parts: list[str] = []
    linked: list[str] = []
    anchors = 0
    heading = False

    def flush() -> None:
        nonlocal heading
        text = _BLANK.sub(" ", html.unescape("".join(parts))).strip()
        parts.clear()
        if text:
            words, links = text.count(" ") + 1, len(html.unescape(" ".join(linked)).split())
            out.append(Block(text, words, min(1.0, links / words), heading, *(stack[-1][2:] if stack else (0, False, False, 0))))
        linked.clear()
        heading = False

    def cut(k: int) -> None:
        for s in stack[k:]:
            opened[s[0]] -= 1
        del stack[k:]

    at, n, tag = 0, len(page), _TAG
    while at < n:
        mark = _MARK.search(page, at)
        piece = page[at : mark.start() if mark else n]
        if piece and not (stack and stack[-1][1]):
            parts.append(piece)
            if anchors:
                linked.append(piece)
        if not mark:
            break
        at = mark.start()
        if page[at + 1] in "!?":
            closes = "-->" if page.startswith("<!--", at) else "]]>" if page.startswith("<![CDATA[", at) else ">"
            end = page.find(closes, at + 2)
            at = n if end < 0 else end + len(closes)
            continue
        m = tag.match(page, at)
        if not m and tag is _TAG:  # a quote is open to the end of the page: from here on quotes count for nothing
            tag = _PLAIN
            m = tag.match(page, at)
        if not m:
            end = page.find(">", at)
            at = n if end < 0 else end + 1
            continue
        at = m.end()
        name = m[2].lower()
        if m[1]:
            if name == "a":
                anchors = max(0, anchors - 1)
            if name not in _INLINE:
                flush()
                anchors = 0
                if opened[name]:
                    k = len(stack) - 1
                    while stack[k][0] != name:
                        k -= 1
                    cut(k)
            continue
        if name == "a":
            anchors += 1
        if name == "br" or name == "img":
            parts.append(" ")
        if name in _INLINE:
            continue
        flush()
        anchors = 0
        heading = len(name) == 2 and name[0] == "h" and name[1].isdigit()
        if name in _VOID:
            continue
        if name in ("body", "article", "main"):  # a head or title left open ends here
            while stack and stack[-1][1]:
                cut(len(stack) - 1)
        if name in ("p", "li", "dt", "dd", "tr", "td", "th", "option") and stack and stack[-1][0] == name:
            cut(len(stack) - 1)
        _, quiet, holder, main, side, named = stack[-1] if stack else ("", False, 0, False, False, 0)
        quiet = quiet or name in _SILENT
        if name in _HOLDER:
            around.append(holder)
            holder = len(around) - 1
            names = {t for x in _NAMED.findall(m[3]) for t in _TOKEN.findall(x.lower())} if m[3] else set()
            own = 2 if names & _COMMENT_NAMES else int(bool(names & _SIDE_NAMES))
            if name in ("article", "main") and not main:  # what a wrapper is named says nothing of it, unless that holds comments
                main, side, named = True, False, max(own, named - named % 2)
            elif name != "body":
                side = side or (name in _SIDE and not (name == "header" and main))
                named = max(own, named)
        if m[3].endswith("/") and name in ("svg", "path", "use"):
            continue
        stack.append((name, quiet, holder, main, side, named))
        opened[name] += 1
        if name in _RAW:  # its text has no markup
            end = re.compile(rf"</{name}\s*>", re.IGNORECASE).search(page, at)
            at = end.start() if end else n
    flush()
    return out, around


#: What the tree sees of a block. Of splits that part the labelled blocks equally well the first of these is taken, so names decide only where numbers do not.
FEATURES = ("words", "links", "words before", "links before", "words after", "links after", "links of holder", "heading", "in main", "in side", "named")


def features(found: list[Block], around: list[int]) -> list[tuple[float, ...]]:
    """FEATURES of each block. Numbers of a holder count all that is in it, blocks of inner holders too; those of no neighbour are 0 words, 0 links."""
    words, links = [0] * len(around), [0.0] * len(around)
    for b in found:
        words[b.holder] += b.words
        links[b.holder] += b.words * b.links
    for k in range(len(around) - 1, 0, -1):  # an inner holder has a greater number than the one around it
        words[around[k]] += words[k]
        links[around[k]] += links[k]
    sides = [(0, 0.0), *((b.words, b.links) for b in found), (0, 0.0)]
    return [tuple(map(float, (b.words, b.links, *sides[k], *sides[k + 2], links[b.holder] / words[b.holder], b.heading, b.main, b.side, b.named > 0))) for k, b in enumerate(found)]


#: The labelled table: pages cut to their counts, fixed values. @n stands for n words; a block that begins with § is main text. The first five have the counts of blocks of given pages; the others are drawn
#: up for layouts that those lack: no semantic elements, wrappers, notices, sidebars, link lists inside and outside of articles, captions, formulas, tables, adverts inside, comments.
LABELLED: tuple[str, ...] = (
    "<nav><ul><li><a>@1</a><li><a>@1</a><li><a>@1</a><li><a>@1</a></ul></nav><div class=ad>@8</div><article><h1>§@10</h1><p>§@42<p>§@8</p><p>§@20</p><p>§@35</p><p>§@60</p><p>§@51</p></article><footer>@13</footer>",
    "<nav><ul><li><a>@1</a><li><a>@1</a></ul></nav><div class=ad>@8</div><article><h1>§@11</h1><p>§@15<p>§@170</p><p>§@41</p><p>§@99</p></article><footer>@12</footer>",
    "<nav><ul><li><a>@1</a><li><a>@1</a><li><a>@1</a></ul></nav><div class=ad>@4</div><article><h1>§@6</h1><p>§@6<p>§@10</p></article><footer>@18</footer>",
    "<nav><ul><li><a>@1</a><li><a>@1</a></ul></nav><div class=ad>@11</div><article><h1>§@1</h1><p>§@1</p></article><footer>@9</footer>",
    "<nav><ul><li><a>@1</a></ul></nav><div class=ad>@6</div><article><h1>§@3</h1><p>§@3<p>§@2</p><p>§@400</p></article><footer>@21</footer>",
    "<div id=top><a>@1</a> <a>@1</a> <a>@1</a></div><div id=c><h1>§@7</h1><p>§@60</p><p>§@33</p><p>§@5</p><ul><li>§@6</li><li>§@4</li></ul><p>§@45</p></div><div><h3>@2</h3><ul><li><a>@4</a></li><li><a>@5</a></li></ul></div><div>@9 <a>@2</a></div>",
    "<div class=header-layout><article><h2>§@5</h2><p>§@80</p><figure><img><figcaption>§@7</figcaption></figure><p>§@30 <math>@3</math> @9</p><table><tr><td>§@2</td><td>§@3</td></tr></table><pre>§@14</pre><p>§@25 <a>@3</a> @4</p></article></div>",
    "<div class=cookie-notice><p>@22</p></div><header><h1>@3</h1><p>@6</p></header><main><h2>§@8</h2><p>§@4</p><p>§@38</p><p>§@12</p><blockquote>§@19</blockquote></main><aside><p>@30</p><p><a>@5</a></p></aside><footer><p>@25</p></footer>",
    "<p>§@40</p><p>§@25</p><p>§@9</p><p>§@52</p>",
    "<p>§@3</p>",
    "<div><p>§@12</p><p>§@5</p></div>",
    "<div class=header-layout><article><h1>§@3</h1><p>§@9</p><p>§@4</p></article></div>",
    "<main><p>§@14</p><ul><li>§@2</li><li>§@3</li></ul><p>§@6</p></main><footer>@4</footer>",
    "<nav><a>@1</a> <a>@1</a></nav><main><p>§@7</p><p>§@3 <a>@2</a></p></main>",
    "<div><a>@1</a> <a>@2</a> <a>@1</a></div><div><p>§@11</p><p>§@30</p><p>§@8</p></div>",
    "<article><header><h1>§@9</h1></header><p>§@55</p><div class=advert>@12</div><p>§@47</p><p>§@18</p><ul><li><a>@6</a></li><li><a>@7</a></li><li><a>@5</a></li></ul></article><section class=comments><h3>@1</h3><p>@12</p><p>@45</p><p>@8</p></section><footer>@7</footer>",
    "<table><tr><td><a>@1</a><br><a>@2</a></td><td><h1>§@6</h1><p>§@70</p><p>§@31</p></td></tr></table>",
    "<nav><a>@1</a> <a>@1</a></nav><article><p>§@50</p><p>§@22</p></article>",
    "<ul><li><a>@1</a></li><li><a>@1</a></li></ul><div><p>§@34</p><p>§@41</p><p>§@16</p></div>",
    "<header><a>@2</a></header><main><p>§@18</p><p>§@65</p><p>§@3</p></main>",
    "<article><h1>§@4</h1><p>§@6 <a>@4</a></p><p>§@9</p><p>§@5 <a>@4</a></p></article>",
    "<article><p>§@20 <a>@6</a> @2</p><p>§@30</p><p><a>@5</a></p><p><a>@7</a></p></article>",
    "<main><article><h1>§@6</h1><p>§@21</p><p>§@64</p><p>§@7 <a>@2</a></p></article><div id=comments><article><p>@15</p></article><div><p>@33</p></div></div><div class=related><h4>@2</h4><p>@20</p><p><a>@6</a></p></div></main>",
    "<ul><li><a>@1</a></li><li><a>@2</a></li></ul><h1>§@8</h1><p>§@90</p><h2>§@3</h2><p>§@28</p><p><a>@2</a> <a>@3</a> @1</p><aside class=newsletter><p>@14</p></aside><p>§@36</p><div class=comments><p>@40</p></div>",
)


def labelled_rows(pages: tuple[str, ...] = LABELLED) -> list[tuple[float, ...]]:
    """FEATURES and label of every block of labelled pages."""
    rows = []
    for page in pages:
        found, around = blocks(re.sub(r"@(\d+)", lambda m: " ".join(["w"] * int(m[1])), page))
        rows += [(*f, float(b.text.startswith("§"))) for f, b in zip(features(found, around), found, strict=True)]
    return rows


def grown(rows: list[tuple[float, ...]], depth: int = 8) -> tuple:
    """A tree by least Gini impurity: (feature, at most, low branch, high branch), or (share of ones,) at a leaf. Of equal splits the first feature and value stay."""
    ones = sum(r[-1] for r in rows)
    if depth == 0 or ones in (0, len(rows)):
        return (ones / len(rows),)
    best = None
    for f in range(len(rows[0]) - 1):
        values = sorted({r[f] for r in rows})
        for a, b in zip(values, values[1:], strict=False):
            cut = (a + b) / 2
            low, high = [r for r in rows if r[f] <= cut], [r for r in rows if r[f] > cut]
            cost = sum(len(p) * (q := sum(r[-1] for r in p) / len(p)) * (1 - q) for p in (low, high))
            if best is None or cost < best[0] - 1e-12:
                best = (cost, f, cut, low, high)
    if best is None:
        return (ones / len(rows),)
    return (best[1], best[2], grown(best[3], depth - 1), grown(best[4], depth - 1))


def _leaf(tree: tuple, row: tuple[float, ...]) -> float:
    while len(tree) > 1:
        tree = tree[2] if row[tree[0]] <= tree[1] else tree[3]
    return tree[0]


def main_text(page: str, tree: tuple) -> str:
    found, around = blocks(page)
    return "\n".join(b.text for b, row in zip(found, features(found, around), strict=True) if _leaf(tree, row) >= 0.5)


def extracted(pages: DataFrame, labelled: tuple[str, ...] = LABELLED) -> DataFrame:
    """(page_id LONG, url STRING, text STRING, n_chars LONG), a row for each row of pages(page_id, url, html).

    Null html is empty; a page without main text has the empty text; repeated rows are pages of their own; other columns are not read. Works on whole pages of any length
    and on broken markup, in time that grows with a page's length; the tree is fitted on the driver to labelled (a fixed table) and goes with the tasks. Nothing is shuffled.
    """
    tree = grown(labelled_rows(labelled))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = [main_text(x.as_py() or "", tree) for x in b.column(2)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return pages.select(F.col("page_id").cast("long"), "url", "html").mapInArrow(run, "page_id long, url string, text string, n_chars long")
