"""Main text of web pages: the contiguous region with the largest score.

A page is a row of words and tags. A word scores by the elements around it and a tag costs by its name;
both weights are log odds of standing in the main text, learned from labelled pages. One scan finds the
contiguous part with the largest sum; from it the words of elements that are no main text, such as an
advert inside an article, are left out. Such an element inside a main one costs the scan nothing, whatever its length.

Defined cases: null or empty html gives an empty text; html without tags is one block; unclosed and crossed
tags close what they can; ties go to the earlier, longer region; a page without positive words is empty;
repeated rows and further columns are independent of the result.
"""

from __future__ import annotations

import html
import math
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .stage import has, ready

# No part of a tag reaches past the next "<", so that broken markup costs no more than its length.
TOKEN = re.compile(
    r"<!--.*?(?:-->|$)|<![^<>]*>|<\?[^<>]*>|<(script|style|noscript|template|textarea|select|option|svg|iframe)\b.*?(?:</\1\s*>|$)"
    r"|<(/?)([a-zA-Z][a-zA-Z0-9]*)((?:[^<>\"']|\"[^\"<]*\"|'[^'<]*')*+|[^<>]*+)>|[^<]+|<",
    re.S,
)
NAMED = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
PART = re.compile(r"[a-z]+")
INLINE = frozenset("a abbr b bdi bdo cite code data del dfn em font i ins kbd mark q s samp small span strong sub sup time tt u var wbr".split())
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
#: Elements that may stay open: they end with the next block and never hold another's words.
LOOSE = INLINE | frozenset("p li dt dd tr td th thead tbody tfoot option h1 h2 h3 h4 h5 h6 blockquote pre".split())
MAIN = frozenset("article main".split())

# Labelled pages: html in which the main text is marked by data-main. They stand for common layouts.
LABELLED = (
    '<head><title>site | Name</title></head><header class="site-header top">brand logo</header><nav class="menu"><ul><li><a href=x>home</a><li><a href=y>news</a></ul></nav><main data-main><h1>Long title here</h1><p>Body words of a first paragraph here.</p><p>More words, <a href=z>a link</a> too.</p></main><aside class="sidebar related"><a>other story</a></aside><footer>copyright terms</footer>',
    '<title>t</title><nav>home about contact</nav><div class="ad">buy now cheap offer</div><article data-main><header><h1>Head line</h1></header><p>Words in text.</p><div class="ad advert banner">sponsored</div><ul><li>item one<li>item two</ul></article><section class="comments"><p>nice post thanks</p></section><footer>all rights</footer>',
    '<div id="cookie" class="cookie notice consent">we use cookies accept</div><div class="header">logo</div><div class="breadcrumb breadcrumbs">home news</div><div class="content" data-main><h2>Head</h2><p>Text words go here and there.</p><form class="newsletter signup subscribe">your mail</form><p>and on.</p></div><div class="footer">imprint</div>',
    '<title>x</title><div class="navigation navbar nav">a b c</div><div id="main" class="post entry" data-main><p>Words of a post.</p><blockquote>quoted words</blockquote><table><tr><td>cell</table></div><div class="share social">share tweet</div><div id="comments" class="comment reply disqus"><p>first comment</p></div><div class="ads promo popup modal newsletter">promo words</div>',
    '<form class="search login"><label>search</label><button>go</button></form><article data-main><h1>Title</h1><p>Some text.</p><aside>related things</aside><nav>on this page</nav><footer>written by</footer><form>vote</form></article><div class="widget sponsored">widget</div><div class="sidebar">side</div>',
    '<div class="alert notification">notice words</div><div class="menu">m</div><section class="body text" data-main><h3>Part</h3><p>Words words words.</p></section><div class="pagination pager">next</div><section class="recommended related">more</section><div role="banner">b</div><div role="navigation">n</div><div role="complementary">c</div><div role="contentinfo">i</div>',
)


def parse(page: str, enter, outside, labelled: bool = False) -> Iterator[tuple[str, str, object]]:
    """(kind, value, state around): kind is ``text`` (characters), ``tag`` or ``gap`` (a tag that parts blocks).

    ``enter(state, features)`` is the state inside an element, ``outside`` that of the page; an element's own tags count as
    inside it. Only in ``labelled`` pages the mark of the main text is read. One pass: open elements are looked through
    only to be closed.
    """
    stack: list[tuple[str, object, bool]] = []  # name, state, whether inside a main element
    opened: Counter = Counter()
    for m in TOKEN.finditer(page):
        name = m[3]
        around, inside = (stack[-1][1], stack[-1][2]) if stack else (outside, False)
        if name is None:
            whole = m[0]
            if m[1] or (whole[0] == "<" and len(whole) > 1):
                yield ("gap" if m[1] and m[1].lower() not in INLINE else "tag"), (m[1] or "comment").lower(), around
            else:
                yield "text", whole, around
            continue
        name = name.lower()
        if m[2]:
            while opened[name]:
                last = stack.pop()[0]
                opened[last] -= 1
                if last == name:
                    break
        elif name not in VOID and not m[4].endswith("/"):
            names = {name} if name not in LOOSE else set()
            for a, b, c in NAMED.findall(m[4]):
                names.update("." + p for p in PART.findall((a or b or c).lower()))
            found = {("in:" if inside else "") + n for n in names}
            if labelled and "data-main" in m[4]:
                found.add("*")
            if found or name not in LOOSE:
                around = enter(around, frozenset(found))
                stack.append((name, around, inside or name in MAIN))
                opened[name] += 1
        yield ("tag" if name in INLINE else "gap"), name, around


def fit(pages=LABELLED, smooth: float = 0.25) -> tuple[dict[str, float], dict[str, float]]:
    """(weight of each feature around a word, cost of each tag) as smoothed log odds over labelled pages."""
    word, tag = {True: Counter(), False: Counter()}, {True: Counter(), False: Counter()}
    for page in pages:
        main = False
        for kind, value, around in parse(page, frozenset.union, frozenset(), labelled=True):
            if kind == "text":
                main = "*" in around
                n = len(value.split())
                # Words of foreign elements inside the main text are no main text.
                foreign = main and any(plain(f) in FOREIGN for f in around)
                for f in around - {"*"}:
                    word[main and not foreign][f] += n
            else:
                tag[main][value] += 1
    odds = lambda c, f: math.log((c[True][f] + smooth) / (c[False][f] + smooth))
    cost = {t: 0.02 + max(0.0, -odds(tag, t)) for t in {*tag[True], *tag[False]}}
    return {f: odds(word, f) for f in {*word[True], *word[False]} if plain(f) not in NEUTRAL}, cost


#: Names of elements whose words the labels count as foreign wherever they stand.
FOREIGN = frozenset("ad ads advert banner aside form newsletter signup subscribe nav footer comments comment sidebar promo notice".split())
_weights: list = []


#: Elements that hold main text and anything else alike.
NEUTRAL = frozenset("div section body html ul ol dl table center figure figcaption details".split())


def plain(feature: str) -> str:
    """The name in a feature: ``in:`` marks elements inside the main text, a dot names of classes, ids and roles."""
    return feature.removeprefix("in:").removeprefix(".")


def weights() -> tuple[dict[str, float], dict[str, float]]:
    if not _weights:
        _weights.append(fit())
    return _weights[0]


def cost_of(features: frozenset, weight: dict[str, float]) -> float:
    """What speaks most against main text in an element's features."""
    return min((weight.get(f, weight.get(f.removeprefix("in:"), 0.0) if plain(f) in FOREIGN else 0.0) for f in features), default=0.0)


def entering(weight: dict[str, float]):
    """The state in an element: (least weight around, whether a main element is around, whether words cost nothing).

    Words cost nothing if the outermost element that speaks against main text stands inside one that speaks for it; a page's body is none.
    """
    known: dict = {}

    def enter(state: tuple, features: frozenset) -> tuple:
        if features not in known:
            main = features.isdisjoint(("html", "body")) and any(weight.get(f, 0.0) > 0.5 or plain(f) in MAIN for f in features)
            known[features] = cost_of(features, weight), main
        cost, main = known[features]
        least, inside, free = state
        if least <= -0.5:  # an outer element has settled it
            return min(least, cost), inside, free
        return min(least, cost), inside or (main and cost > -0.5), inside and cost <= -0.5

    return enter


def extract(page: str | None, learned=None) -> str:
    """The main text of one page."""
    if not page:
        return ""
    weight, cost = learned or weights()
    items: list[tuple[float, str]] = []  # (score, characters; a space where blocks part)
    bare = True
    for kind, value, (least, _, free) in parse(page, entering(weight), (0.0, False, False)):
        if kind == "text":
            good = least > -0.5
            items.append((0.0 if free else (1.0 if good else least) * len(value.split()), value if good else " "))
        else:
            bare = False
            items.append((0.0 if free else -cost.get(value, 0.1), " " if kind == "gap" else ""))
    if bare:
        return " ".join(html.unescape(page).split())
    start, end = best_region([s for s, _ in items])
    return " ".join(html.unescape("".join(t for _, t in items[start:end])).split())


def best_region(scores: list[float]) -> tuple[int, int]:
    """The first contiguous part with the largest positive sum, by one scan; (0, 0) if there is none."""
    best = run = 0.0
    start, region = 0, (0, 0)
    for i, s in enumerate(scores):
        if run <= 0:
            run, start = 0.0, i
        run += s
        if run > best:
            best, region = run, (start, i + 1)
    return region


def extracted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts = [extract(h) for h in batch.column("html").to_pylist()]
        keep = [c for c in batch.schema.names if c != "html"]
        yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), pa.array(texts, pa.string())], [*keep, "main_text"])


def main_texts(pages: DataFrame) -> DataFrame:
    """All columns but ``html``, and ``main_text``; a column of that name stays as ``own_main_text``."""
    has(pages, "html")
    ready(pages.sparkSession)
    pages = pages.withColumnRenamed("main_text", "own_main_text")
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in pages.schema.fields if f.name != "html")
    return pages.mapInArrow(extracted, f"{kinds}, main_text string" if kinds else "main_text string")


def digest(pages: DataFrame) -> DataFrame:
    """The fixed columns of the operator's query."""
    out = main_texts(pages.select("page_id", "url", "html"))
    return out.select("page_id", "url", F.col("main_text").alias("text"), F.length("main_text").cast("long").alias("n_chars"))
