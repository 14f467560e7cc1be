"""Main text of web pages: flat text blocks with the word count and link density of themselves and their neighbours, classified by a decision tree."""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .common import slices
from .html_labels import MARK, labelled_pages

#: HTML elements that start a new block; whose content is no text; without end tag; that a sibling of the same kind ends.
BLOCKS = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead title tr ul".split())
RAW = frozenset("script style noscript template textarea title iframe object svg math select button option canvas audio video noembed noframes".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
SIBLINGS = frozenset("li dt dd tr td th".split())
#: Elements, roles and words of class or id that speak of what surrounds an article, or of the article.
AROUND = frozenset("nav aside footer form menu dialog fieldset".split())
AROUND_ROLES = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog form menu menubar toolbar".split())
WITHIN = frozenset("article main".split())
AROUND_WORDS = frozenset(
    "ad ads advert adverts advertisement advertisements advertising adsense sponsor sponsored sponsors promo promos promotion promotions banner banners nav navbar navigation menu menus sidebar sidebars "
    "breadcrumb breadcrumbs footer foot header masthead cookie cookies consent gdpr notice notices alert alerts popup popups modal modals overlay newsletter subscribe subscription signup login share sharing "
    "social related recommended recommendations comment comments commentlist respond replies reply disqus search pagination pager copyright legal disclaimer toolbar widget widgets skip tags outbrain taboola".split()
)
WITHIN_WORDS = frozenset("content article post entry story main".split())
#: Words that say where, how or for whom, and so take nothing from the word beside them.
PLAIN_WORDS = frozenset("box bar list area block section wrapper container inner outer top bottom left right site page main post item items link links button buttons form global primary secondary related google".split())
_NAME = re.compile(r"[a-zA-Z][^\s/>]*")
_INSIDE_TAG = re.compile(r">|=[ \t\n\f\r]*+([\"'])")
_ATTRIBUTE = re.compile(r"([^\s=/\"'>]++)(?:[ \t\n\f\r]*+=[ \t\n\f\r]*+(\"[^\"]*\"?|'[^']*'?|[^\s\"'>]++))?")


@dataclass(slots=True)
class Block:
    """A run of text between the tags of block elements."""

    text: str
    words: int
    linked: int  # words inside links
    heading: int
    element: int  # the innermost open block element


@dataclass(slots=True)
class Element:
    """What an open element says of its content; -1 is the page itself."""

    parent: int
    within: int = 0  # in an article's element
    around: int = -1  # the outermost element that surrounds articles (navigation, footer, hidden ...), if any
    named: int = 0  # how strongly its own class or id speaks of surroundings: 2 wholly, 1 in part
    content: int = 0  # in an element whose class or id speaks of an article


def scan(page: str) -> Iterator[tuple[str, str, str]]:
    """The page's tokens in one pass: ("text", text, ""), ("start", name, attributes), ("end", name, ""). Comments, declarations and what is inside RAW elements are left out; a tag
    that the page does not finish is left out with all that follows, as is the content of a RAW element of which no end tag comes (but for those that may lack one)."""
    at, n, gone = 0, len(page), set()
    while at < n:
        start = page.find("<", at)
        if start < 0:
            yield "text", page[at:], ""
            return
        mark = page[start + 1 : start + 2]
        end_tag = mark == "/"
        name = _NAME.match(page, start + 1 + end_tag)
        if not name and mark not in ("!", "?", "/"):
            yield "text", page[at : start + 1], ""
            at = start + 1
            continue
        if start > at:
            yield "text", page[at:start], ""
        if not name:
            comment = page.startswith("<!--", start)
            stop = page.find("-->", start + 4) if comment else page.find(">", start)
            if stop < 0:
                return
            at = stop + (3 if comment else 1)
            continue
        # a quoted value may hold ">"; a quote that is never closed is none
        close, from_ = -1, name.end()
        while found := _INSIDE_TAG.search(page, from_):
            if found[1] is None:
                close = found.start()
                break
            after = page.find(found[1], found.end())
            from_ = found.end() if after < 0 else after + 1
        if close < 0:
            return
        tag, attributes, at = name[0].lower(), page[name.end() : close], close + 1
        if end_tag:
            yield "end", tag, ""
            continue
        yield "start", tag, attributes
        if tag in RAW and tag not in gone and not (attributes.endswith("/") and tag in ("svg", "math", "object", "iframe")):
            stop = re.compile(rf"</{re.escape(tag)}(?=[\s/>])[^>]*+>", re.I | re.A).search(page, at)
            if stop:
                at = stop.end()
            elif tag in ("script", "style"):
                return
            else:
                gone.add(tag)  # no end tag of this name follows: not looked for again


def name_strength(names: str) -> int:
    """2 if a class or id consists of words for surroundings, as "ad" and "cookie-notice" do, 1 if some word of it is one, as in "sidebar-right"; 0 if none is."""
    best = 0
    for token in names.split():
        words = [w for w in re.split(r"[^a-z]+", re.sub(r"([a-z])([A-Z])", r"\1-\2", token).lower()) if w]
        hits = sum(w in AROUND_WORDS for w in words)
        if hits and words[0] not in ("has", "with", "no"):
            best = max(best, 2 if hits == len(words) or all(w in AROUND_WORDS or w in PLAIN_WORDS for w in words) else 1)
    return best


def element_of(name: str, attributes: str, parent: int, up: Element, number: int) -> Element:
    out = Element(parent, up.within, up.around, 0, up.content)
    got: dict[str, str] = {}
    if not attributes or attributes.isspace():
        if name in AROUND or (name == "header" and not up.within):
            out.around = up.around if up.around >= 0 else number
        elif name in WITHIN:
            out.within = 1
        return out
    for k, v in _ATTRIBUTE.findall(attributes):
        got.setdefault(k.lower(), html.unescape(v.strip("\"'")))
    role = got.get("role", "").lower()
    hidden = "hidden" in got or got.get("aria-hidden", "").lower() == "true" or re.search(r"display\s*:\s*none", got.get("style", ""), re.I)
    if name in AROUND or role in AROUND_ROLES or hidden or (name == "header" and not up.within):
        out.around = up.around if up.around >= 0 else number
    elif name in WITHIN or role in ("main", "article"):
        out.within = 1
    if name not in ("html", "body"):
        names = f"{got.get('class', '')} {got.get('id', '')}"
        out.named = name_strength(names)
        if not out.named and WITHIN_WORDS & set(re.split(r"[^a-z]+", names.lower())):
            out.content = 1
    return out


def parse(page: str | None) -> tuple[list[Block], list[Element]]:
    """The page's flat text blocks in order, and its block elements; white space inside a block is one space. Copes with tags that are not closed or not open, in linear time."""
    blocks: list[Block] = []
    root = Element(-1)
    elements: list[Element] = []
    stack: list[tuple[str, int]] = []
    open_: Counter = Counter()
    parts: list[tuple[str, bool]] = []
    heading = link = 0

    def flush() -> None:
        nonlocal parts
        if parts:
            text = " ".join("".join(t for t, _ in parts).split())
            if text:
                linked = sum(len(t.split()) for t, inside in parts if inside)
                blocks.append(Block(text, text.count(" ") + 1, linked, heading, stack[-1][1] if stack else -1))
            parts = []

    def close() -> None:
        nonlocal heading
        name, _ = stack.pop()
        open_[name] -= 1
        heading -= name in HEADINGS

    for kind, name, attributes in scan(page or ""):
        if kind == "text":
            parts.append((html.unescape(name), link > 0))
        elif name == "a":
            link = int(kind == "start")
        elif name == "br":
            parts.append((" ", False))
        elif name in BLOCKS:
            flush()
            link = 0
            if kind == "end":
                if open_[name]:
                    while stack[-1][0] != name:
                        close()
                    close()
            elif name not in VOID and name not in RAW:
                if stack and (stack[-1][0] in ("p", *HEADINGS) or (name in SIBLINGS and stack[-1][0] == name)):
                    close()
                parent = stack[-1][1] if stack else -1
                elements.append(element_of(name, attributes, parent, elements[parent] if parent >= 0 else root, len(elements)))
                stack.append((name, len(elements) - 1))
                open_[name] += 1
                heading += name in HEADINGS
    flush()
    return blocks, elements


FEATURES = ("words", "link_density", "previous_words", "previous_density", "next_words", "next_density", "heading", "within", "page_within", "around", "around_share", "named", "named_share", "content")


def features(blocks: list[Block], elements: list[Element]) -> np.ndarray:
    """A row for each block: words and link density of itself and its neighbours; whether it is a heading; whether an article's element holds it, and what share of the page's words such elements
    hold; whether an element that surrounds articles holds it, and that element's share of words; how strongly the class or id of an element around it speaks of surroundings and the share of
    words in there (an element that itself holds an article's element or most words is a wrapper, which that share tells); whether a class or id speaks of an article."""
    if not blocks:
        return np.zeros((0, len(FEATURES)))
    total = sum(b.words for b in blocks)
    inside, holds = [0] * len(elements), [False] * len(elements)
    for b in blocks:
        if b.element >= 0:
            inside[b.element] += b.words
    for i in range(len(elements) - 1, -1, -1):  # children come after their parents
        e = elements[i]
        if e.parent >= 0:
            inside[e.parent] += inside[i]
            holds[e.parent] = holds[e.parent] or holds[i] or (e.within and not elements[e.parent].within and inside[i] * 2 >= total)
    # of the elements around each one: how strongly they are named, and the words in the innermost of the most strongly named
    named, share = [0] * len(elements), [0.0] * len(elements)
    for i, e in enumerate(elements):
        own = 0 if holds[i] else e.named
        up, up_share = (named[e.parent], share[e.parent]) if e.parent >= 0 else (0, 0.0)
        named[i], share[i] = (own, inside[i] / total) if own and own >= up else (up, up_share)
    within_all = sum(b.words for b in blocks if b.element >= 0 and elements[b.element].within) / total
    none = Element(-1)
    own = np.array([(b.words, min(1.0, b.linked / b.words)) for b in blocks], float)
    edge = np.zeros((1, 2))
    before, after = np.vstack([edge, own[:-1]]), np.vstack([own[1:], edge])
    rest = []
    for b in blocks:
        e = elements[b.element] if b.element >= 0 else none
        at = b.element
        around = 0.0 if e.around < 0 else inside[e.around] / total
        rest.append((min(b.heading, 1), e.within, within_all, e.around >= 0, around, named[at] if at >= 0 else 0, share[at] if at >= 0 else 0.0, e.content))
    return np.column_stack([own, before, after, np.array(rest, float)])


@dataclass
class Node:
    keep: float
    feature: int = -1
    threshold: float = 0.0
    low: Node | None = None
    high: Node | None = None


def grow(x: np.ndarray, y: np.ndarray, depth: int = 9, least: int = 3) -> Node:
    """A classification tree: each split lowers the Gini impurity most, at midpoints of neighbouring values, with `least` rows or more on either side."""
    node = Node(float(y.mean()))
    if depth == 0 or y.min() == y.max():
        return node
    best = 1e-9
    for f in range(x.shape[1]):
        values = np.unique(x[:, f])
        for t in (values[1:] + values[:-1]) / 2:
            left = x[:, f] <= t
            if least > left.sum() or least > (~left).sum():
                continue
            impurity = sum(m.sum() * p * (1 - p) for m in (left, ~left) for p in [y[m].mean()])
            gain = len(y) * node.keep * (1 - node.keep) - impurity
            if gain > best + 1e-12:
                best, node.feature, node.threshold = gain, f, float(t)
    if node.feature >= 0:
        left = x[:, node.feature] <= node.threshold
        node.low, node.high = grow(x[left], y[left], depth - 1, least), grow(x[~left], y[~left], depth - 1, least)
    return node


def classify(node: Node, x: np.ndarray) -> np.ndarray:
    if node.feature < 0:
        return np.full(len(x), node.keep >= 0.5)
    left, out = x[:, node.feature] <= node.threshold, np.zeros(len(x), bool)
    if left.any():
        out[left] = classify(node.low, x[left])
    if not left.all():
        out[~left] = classify(node.high, x[~left])
    return out


def label_rows(page: str) -> tuple[np.ndarray, np.ndarray]:
    """Features and labels of a labelled page: blocks of main text begin with MARK."""
    blocks, elements = parse(page)
    return features(blocks, elements), np.array([b.text.startswith(MARK) for b in blocks], float)


def fit(pages: list[str]) -> Node:
    """A tree of labelled pages."""
    rows = [label_rows(p) for p in pages]
    return grow(np.vstack([x for x, _ in rows]), np.concatenate([y for _, y in rows]))


@lru_cache(maxsize=1)
def default_tree() -> Node:
    return fit(labelled_pages())


def main_text(page: str | None, tree: Node | None = None) -> str:
    blocks, elements = parse(page)
    if not blocks:
        return ""
    keep = classify(tree or default_tree(), features(blocks, elements))
    return "\n".join(b.text for b, k in zip(blocks, keep, strict=True) if k)


def extract(pages: DataFrame, id_cols: tuple[str, ...] = ("page_id", "url"), html_col: str = "html", tree: Node | None = None) -> DataFrame:
    """One row per page: id columns, `text` (main text blocks joined by line feeds; empty if there are none) and `n_chars`, its code points.

    Null and empty pages have an empty text; repeated rows give repeated results; other columns are not looked at. A page is handled by itself, in Arrow batches, in time linear in its length."""
    tree = tree or default_tree()
    schema = T.StructType([*(pages.schema[c] for c in id_cols), T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (part for whole in batches for part in slices(whole, len(id_cols))):
            texts = [main_text(page, tree) for page in batch.column(len(id_cols)).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(id_cols)], pa.array(texts, pa.string()), pa.array(list(map(len, texts)), pa.int64())], [f.name for f in schema])

    return pages.select(*id_cols, html_col).mapInArrow(run, schema)
