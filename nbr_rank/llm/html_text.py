"""Main text of web pages: flat text blocks, classified by a decision tree.

A page is cut into blocks at every tag that isn't inline. A block is described by its own word count and link
density, those of the blocks before and after it, and by where it stands (inside an article or main element, or on a
page that has one; inside navigation, side bars, footers, forms; inside an element whose class, id or role says so; a
heading). A decision tree, grown here by Gini impurity on the blocks of a small labelled table, keeps or drops each
block. The table holds the written pages below and pages made by rule, half of them without any element or class
word that names a part: there only word counts and link densities, own and neighbours', can decide.

Defined results: null and empty html give empty text; a page without content blocks gives empty text; an unclosed
comment, script or tag runs to the end of the page; stray '<' are text; repeated rows give one row each; an empty
table gives an empty result; only page_id, url and html are read.
"""

from __future__ import annotations

import random
import re
from html import unescape

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

# Element names by their part in a page.
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
HIDDEN = frozenset("script style noscript template svg iframe object select textarea title button canvas audio video math datalist".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
ASIDE = frozenset("nav aside footer form menu dialog fieldset".split())
CUES = frozenset(
    "ad ads advert adverts advertisement advertising banner breadcrumb breadcrumbs comment comments respond replies reply cookie cookies consent disclaimer footer foot header masthead menu "
    "modal nav navbar navigation newsletter notice notices pager pagination popup promo promoted promotion recommended related share sharing sidebar social sponsor sponsored subscribe "
    "subscription tags toolbar widget widgets skip login signup search copyright legal alert hidden overlay disqus feedback".split()
)

_TAG = re.compile(
    r"<!--.*?(?:-->|\Z)"
    r"|<(script|style|noscript|template|svg|iframe|object|select|textarea|title|button|canvas|audio|video|math|datalist)\b[^>]*(?<!/)>.*?(?:</\1\s*>|\Z)"
    r"|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*+|[^>]*)(?:>|\Z)"
    r"|<[!?][^>]*(?:>|\Z)",
    re.S | re.I,
)
_ATTR = re.compile(r"""\b(class|id|role|hidden|style|aria-hidden)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""", re.I)
_WORDS = re.compile(r"[a-z]+")


def _flag(name: str, attrs: str) -> int:
    """Bit 1: article or main; 2: an aside part; 4: a class, id or role that says so; 8: heading; 16: page header."""
    bits = 1 if name in ("article", "main") else 2 if name in ASIDE else 8 if name in ("h1", "h2", "h3", "h4", "h5", "h6") else 16 if name == "header" else 0
    if attrs and "=" in attrs or "hidden" in attrs:
        for key, value in _ATTR.findall(attrs):
            key, value = key.lower(), value.strip("\"'").lower()
            if key in ("hidden", "aria-hidden"):
                bits |= 4 if value != "false" else 0
            elif key == "style":
                bits |= 4 if "display:none" in value.replace(" ", "") else 0
            elif not CUES.isdisjoint(_WORDS.findall(value)):
                bits |= 4
            elif key == "role" and value == "main":
                bits |= 1
    return bits


def blocks(html: str) -> list[tuple[str, int, int, int]]:
    """(text, words, linked words, flags) of each non-empty block, in page order."""
    out: list[tuple[str, int, int, int]] = []
    stack: list[tuple[str, int]] = []
    places: dict[str, list[int]] = {}  # of the open elements of each name in the stack
    parts: list[str] = []
    linked = at = anchors = flags = 0

    def close():
        nonlocal linked
        if parts:
            words = unescape("".join(parts)).split()
            if words:
                out.append((" ".join(words), len(words), min(linked, len(words)), flags))
            parts.clear()
        linked = 0

    for m in _TAG.finditer(html):
        if m.start() > at:
            piece = html[at : m.start()]
            parts.append(piece)
            if anchors:
                linked += len(piece.split())
        at = m.end()
        name = m.group(3)
        if name is None:
            if m.group(1):
                parts.append(" ")
            continue
        name = name.lower()
        if name in INLINE:
            if name == "a":
                anchors = 0 if m.group(2) else 1
            continue
        close()
        if name in VOID:
            continue
        if m.group(2):
            if places.get(name):
                at_open = places[name][-1]
                flags = stack[at_open][1]
                while len(stack) > at_open:
                    places[stack.pop()[0]].pop()
        else:
            if stack and name == "p" == stack[-1][0]:
                flags = stack.pop()[1]
                places["p"].pop()
            places.setdefault(name, []).append(len(stack))
            stack.append((name, flags))
            own = _flag(name, m.group(4) or "")
            flags = (flags & ~8) | own if not own & 16 or flags & 1 else flags | own
            if own & 16 and flags & 1:
                flags &= ~16
    if at < len(html):
        parts.append(html[at:])
    close()
    return out


FEATURES = ("words", "density", "words before", "density before", "words after", "density after", "article", "aside", "cue", "heading", "page header", "page has article")


def features(found: list[tuple[str, int, int, int]]) -> list[tuple[float, ...]]:
    """Word counts and link densities of each block and its neighbours, then its place."""
    dens = [b[2] / b[1] for b in found]
    n = len(found)
    has = int(any(b[3] & 1 for b in found))
    rows = []
    for i, (_, words, _, flags) in enumerate(found):
        p, q = i - 1, i + 1 if i + 1 < n else -1
        rows.append(
            (
                words,
                dens[i],
                found[p][1] if i else 0,
                dens[p] if i else 0.0,
                found[q][1] if q > 0 else 0,
                dens[q] if q > 0 else 0.0,
                flags & 1,
                flags >> 1 & 1,
                flags >> 2 & 1,
                flags >> 3 & 1,
                flags >> 4 & 1,
                has,
            )
        )
    return rows


_LONG = "the council met on monday evening to discuss the new plan for the harbour and the roads that lead to it and after a long debate "
_MID = "residents said the plan was late but useful in the end "

#: The labelled table: small pages, and for each of their blocks in order 1 (main text) or 0.
LABELLED = [
    (f"<nav><ul><li><a href=x>Home</a></li><li><a href=y>News and weather</a></li></ul></nav><div class='ad'>Buy now and save big on shoes today.</div><article><h1>Harbour plan</h1><p>{_LONG}</p><p>{_MID}</p><p>Short end.</p></article><footer>&copy; site.example &middot; {_MID}</footer>", "0 0 0 1 1 1 1 0"),
    (f"<header><a href=/>Site name</a></header><nav><a href=a>One</a> <a href=b>Two</a></nav><main><h1>Title of it</h1><p>Yes.</p><p>{_MID}<a href=z>a link</a></p><ul><li>First point</li><li>Second point</li></ul></main><aside><h2>Read more</h2><p>{_LONG}</p></aside><footer>Imprint</footer>", "0 0 1 1 1 1 1 0 0 0"),
    (f"<div id=menu><a href=a>Home</a></div><div id=content><h1>Old style page</h1><p>{_LONG}</p><p>{_LONG}</p><p>{_MID}</p></div><div class=sidebar><h3>Archive</h3><a href=a>2019</a></div><div class=footer>All rights reserved</div>", "0 1 1 1 1 0 0 0"),
    (f"<p>{_LONG}</p><p>{_LONG}{_LONG}</p><p>{_MID}</p>", "1 1 1"),
    (f"<article><header><h1>Head line</h1><p>By a writer of the house</p></header><p>{_LONG}</p><div class=ad>{_MID}</div><p>{_MID}</p><form><p>Your mail address please</p></form><aside>{_LONG}</aside><p>Done.</p></article><section class=comments><h2>Comments</h2><p>{_LONG}</p><p>I agree.</p></section>", "1 1 1 0 1 0 0 1 0 0 0"),
    (f"<div class='cookie-notice'><p>{_LONG}</p></div><div class='notice'>{_MID}</div><article><p>{_MID}</p><blockquote>A quoted line.</blockquote><p><a href=q>Only a linked line here</a></p><div class='share'>Share this</div><footer>Filed under news</footer></article>", "0 0 1 1 1 0 0"),
    (f"<div><a href=a>Home</a></div><div><a href=a>About us</a></div><div><a href=a>Contact</a></div><h1>Plain</h1><p>{_LONG}</p><div>{_LONG}</div><p>{_MID}</p><div><a href=a>Next page</a></div><div><a href=a>Top</a></div>", "0 0 0 1 1 1 1 0 0"),
    ("<nav><a href=a>Home</a></nav><article><h1>A</h1></article><div class=advert>Text of an advert</div><footer>x</footer>", "0 1 0 0"),
    (f"<div role=navigation><p>Start here</p></div><div role=main><h2>Part one</h2><p>One word</p><p>{_LONG}</p><table><tr><td>Cell</td><td>Cell two</td></tr></table></div><div class=related><p>{_LONG}</p></div><div hidden><p>{_MID}</p></div>", "0 1 1 1 1 1 0 0"),
    (f"<div class=header><h1>Site</h1></div><div><h1>Story</h1><p>{_LONG}</p><p>{_MID}</p><p>{_LONG}</p></div><form><p>{_MID}</p></form><footer><p>{_LONG}</p></footer><div>Terms</div>", "0 1 1 1 1 0 0 0"),
    (f"<article><h1>No frame</h1><p>{_LONG}</p><p>The end.</p></article>", "1 1 1"),
    ("<article><p>Word.</p></article>", "1"),
    ("<main><h1>Short</h1><p>Two words.</p><p><a href=a>Linked line as the last</a></p></main>", "1 1 1"),
    (f"<header><h1>Site of the town</h1><p>{_MID}</p></header><article><p>{_LONG}</p><p>Fine.</p></article><p>Powered by us</p>", "0 0 1 1 0"),
    (f"<p>Log in</p><p><a href=a>Home</a></p><article><h1>Go</h1><p>{_MID}</p></article>", "0 0 1 1"),
]


def made_pages(seed: int = 1, pages: int = 240) -> list[tuple[str, str]]:
    """Labelled pages by rule: every second one has bare div and p only, some of these just the story, the others
    name their parts by elements or by classes. Labels follow from the part a block is written for."""
    rnd = random.Random(seed)
    out = []
    for i in range(pages):
        named = i % 4 // 2 if i % 2 else -1  # -1: bare, 0: elements, 1: classes
        labels: list[str] = []

        def say(least: int, most: int) -> str:
            return " ".join("".join(rnd.choice("aeiou") + rnd.choice("lmnrst") for _ in range(rnd.randint(1, 4))) for _ in range(rnd.randint(least, most)))

        def link(least: int, most: int) -> str:
            return f"<a href=/{rnd.randint(1, 99)}>{say(least, most)}</a>"

        def block(tag: str, inner: str, keep: int) -> str:
            labels.append(str(keep))
            return f"<{tag}>{inner}</{tag}>"

        def part(element: str, word: str, inner: str) -> str:
            return f"<{element}>{inner}</{element}>" if named == 0 else f"<div class={word}>{inner}</div>" if named == 1 else f"<div>{inner}</div>"

        def links(least: int, most: int) -> str:
            return "".join(block(rnd.choice(("li", "div", "p")), link(1, 9) + (f" {say(1, 1)}" if rnd.random() < 0.2 else ""), 0) for _ in range(rnd.randint(least, most)))

        def text() -> str:
            kind = rnd.random()
            if kind < 0.15:
                return say(1, 5)
            if kind < 0.4:
                return f"{say(8, 40)} {link(1, 4)} {say(4, 30)}"
            return say(6, 110)

        def notice() -> str:
            return f"<div class={rnd.choice(('ad', 'comments', 'notice'))}>{block('p', say(1, 60), 0)}</div>" if named >= 0 and rnd.random() < 0.5 else ""

        frame = rnd.random() < 0.7
        page = (part("nav", "menu", links(2, 7)) if frame and (named < 0 or rnd.random() < 0.6) else "") + notice()
        if named == 0 and rnd.random() < 0.3:
            page = block("p", say(1, 4), 0) + page
            labels.insert(0, labels.pop())
        story = block(rnd.choice(("h1", "p")), say(1, 12), 1)
        for k in range(rnd.randint(1 if named >= 0 else 3, 9)):
            story += block("p", say(15, 80) if named < 0 and not k else say(1, 3) if rnd.random() < 0.2 else text(), 1)
            if rnd.random() < 0.15:
                story += block("h2", say(1, 6), 1) + block("p", say(15, 80), 1)
            if named == 0 and rnd.random() < 0.2:
                story += block("p", link(2, 8), 1) + block("p", say(1, 9), 1)
            if rnd.random() < 0.1:
                story += notice()
        page += part("article", "content", story) + notice()
        if frame and (rnd.random() < 0.5 or named < 0):
            page += part("aside", "related", links(2, 6) + (block("p", say(3, 70), 0) if named >= 0 else ""))
        if frame:
            page += part("footer", "footer", links(1, 4) + block("p", say(2, 9), 0) if named < 0 else links(0, rnd.choice((0, 0, 4))) + block("p", say(1, 60), 0))
        out.append((page, " ".join(labels)))
    return out


def grow(x: np.ndarray, y: np.ndarray, depth: int = 10):
    """A binary tree by Gini impurity: a leaf is 0 or 1, else (feature, threshold, at most, above)."""
    share = y.mean() if len(y) else 0.0
    if depth == 0 or share in (0.0, 1.0):
        return int(share >= 0.5)
    best = None
    for j in range(x.shape[1]):
        values = np.unique(x[:, j])
        for t in (values[1:] + values[:-1]) / 2:
            left = x[:, j] <= t
            n, m = left.sum(), (~left).sum()
            p, q = y[left].mean(), y[~left].mean()
            score = n * p * (1 - p) + m * q * (1 - q)
            if best is None or score < best[0] - 1e-12:
                best = (score, j, float(t), left)
    if best is None:
        return int(share >= 0.5)
    _, j, t, left = best
    return j, t, grow(x[left], y[left], depth - 1), grow(x[~left], y[~left], depth - 1)


def trained():
    """The tree of the labelled table: the written pages and the made ones."""
    x, y = [], []
    for html, labels in LABELLED + made_pages():
        rows = features(blocks(html))
        want = [int(v) for v in labels.split()]
        if len(rows) != len(want):
            raise ValueError(f"{len(rows)} blocks, {len(want)} labels: {html[:80]}")
        x += rows
        y += want
    return grow(np.array(x, float), np.array(y, float))


def splits(tree) -> dict[str, int]:
    """How many nodes of the tree ask for each feature."""
    found: dict[str, int] = {}
    todo = [tree]
    while todo:
        node = todo.pop()
        if not isinstance(node, int):
            found[FEATURES[node[0]]] = found.get(FEATURES[node[0]], 0) + 1
            todo += node[2:]
    return found


def keep(tree, row: tuple[float, ...]) -> int:
    while not isinstance(tree, int):
        tree = tree[2] if row[tree[0]] <= tree[1] else tree[3]
    return tree


def main_text(html: str, tree) -> str:
    """The kept blocks of a page, one a line."""
    found = blocks(html)
    return "\n".join(b[0] for b, row in zip(found, features(found), strict=True) if keep(tree, row))


SCHEMA = "page_id long, url string, text string, n_chars long"


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars for each page."""
    tree = trained()

    def run(batches):
        for b in batches:
            texts = [main_text(h or "", tree) for h in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(texts, pa.string()), pa.array(list(map(len, texts)), pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return pages.select(F.col("page_id").cast("long"), F.col("url"), F.col("html")).mapInArrow(run, SCHEMA)


def op7_html_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))


QUERIES = {"op7_html_blocks": op7_html_blocks}
