"""HTML extraction (operator 7): flat text blocks and a decision tree.

A page is cut at block-level tags into flat blocks of text. A decision tree tells main text from the rest by each block's
word count and link density, those of its neighbours (the next block on either side, and the two on either side
together), what kind of element it is, if it consists of words of notices, and one hint from the
nearest region around it (+1 main, -1 side, 0 none). The tree is trained on the labelled blocks of
``labelled_pages`` (module htmltable). Scripts, styles, comments and the head never give blocks.

A region's hint comes from its tag and from words in its class, id and role. It holds for the blocks below it up to the
next region, so nothing outside an article reaches into it. Elements that wrap a page's main part (one with a main
element or a first-level heading in it, or most of the page's words) are no side regions, whatever their names say, and
neither are names that say what a page has (``with-sidebar``), the body, or a header inside an article.

Character references are decoded, white space inside a block becomes one space, blocks are joined in page order by a
line feed. A link counts for all blocks inside it, and ends at the latest with the element that it stands in. The head
ends at its end tag, or at the first text or element that can't stand in it. A skipped element without an end tag ends
with the element around it or, where that can be, at the next block. Null and empty pages give an empty text. Tags
that are cut off at the end of a page are dropped. Pages are scanned row by row in one narrow pass; the tree is a few
numbers. Repeated rows give equal texts; columns that clash with the added ones (text, n_chars) are replaced.
"""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from . import textscan

_NODE = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^>\"'])*)(>|\Z)|</?[a-zA-Z][^>]*(?:>|\Z)", re.S)
_ATTRIBUTE = re.compile(r"(class|id|role|aria-label|keep)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_TOKEN = re.compile(r"[A-Z]?[a-z]+|[A-Z]+")

#: Elements whose content is no text of the page.
_SKIPPED = frozenset("script style head title noscript template textarea select option button iframe object svg math canvas audio video datalist".split())
#: Elements whose content is raw text, up to their own end tag.
_RAW = frozenset(("script", "style", "textarea", "title", "iframe", "noscript", "template"))
#: Raw elements that are left only with the element around them, as blocks in them can be part of a string.
_STRINGS = frozenset(("script", "style", "textarea", "title"))
#: Elements that can stand in a head.
_IN_HEAD = frozenset("base basefont bgsound link meta title style script noscript template".split())
#: Elements that end a skipped element without an end tag.
_BLOCKS = frozenset("address article aside blockquote center dd details div dl dt fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr li main nav ol p pre section table td th tr ul".split())
#: Elements that do not end a block.
_INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr input".split())
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Elements and name parts of regions that are not main text.
_SIDE_TAGS = frozenset("nav footer aside form menu dialog fieldset".split())
_SIDE_WORDS = frozenset("ad ads advert adverts advertisement advertising banner sponsor sponsored promo promoted promotion sidebar side menu nav navbar navigation breadcrumb breadcrumbs footer foot cookie cookies consent gdpr notice notices alert popup modal overlay subscribe subscription newsletter signup login signin register related recommended recommendations trending share sharing social widget pager pagination toolbar search form copyright legal disclaimer skip hidden complementary contentinfo outbrain taboola".split())
_TALK_WORDS = frozenset("comment comments commentlist disqus reply replies respond discussion reactions".split())
_HEADER_WORDS = frozenset("header masthead topbar".split())
#: Words of names that describe the page around a region.
_ABOUT_WORDS = frozenset("with has no without layout page template theme enabled".split())
_MAIN_TAGS = frozenset(("article", "main"))
_MAIN_WORDS = frozenset("article content main post entry story body text".split())
_HEADINGS = frozenset(("h1", "h2", "h3", "h4", "h5", "h6"))
_PROSE_TAGS = frozenset(("p", "blockquote", "pre", "dd", "figcaption"))
_CELL_TAGS = frozenset(("li", "td", "th", "dt", "dd"))
#: Words that notices, forms and other boilerplate are made of.
_NOTICE_WORDS = frozenset("copyright rights reserved privacy policy terms cookies cookie accept subscribe newsletter sign login share tweet follow advertisement sponsored comments reply close menu skip".split())
FEATURES = ["words", "link_density", "words_before", "links_before", "words_after", "links_after", "words_near", "links_near", "hint", "prose", "heading", "cell", "notice"]
#: Which features belong together.
GROUPS = {"words": ["words", "words_before", "words_after", "words_near"], "links": ["link_density", "links_before", "links_after", "links_near"], "neighbours": ["words_before", "links_before", "words_after", "links_after", "words_near", "links_near"], "hint": ["hint"], "shape": ["prose", "heading", "cell", "notice"]}
#: A region with this share of a page's words is no side region.
MOST_WORDS = 0.6


@dataclass
class Element:
    """An open element: what its tag and names say, and what it turns out to hold."""

    tag: str
    above: Element | None
    names: frozenset[str] = frozenset()
    keep: bool = False
    heading: bool = False
    main: bool = False
    article: bool = False
    words: int = 0
    hint: int = 0

    def hold(self, what: str) -> None:
        at: Element | None = self
        while at is not None and not getattr(at, what):
            setattr(at, what, True)
            at = at.above

    def own(self, total: int) -> int:
        """+1 main, -1 side, 0 neither, by itself."""
        if self.tag in ("html", "body"):
            return 0
        about = bool(self.names & _ABOUT_WORDS)
        main = bool(self.names & _MAIN_WORDS) or self.tag in _MAIN_TAGS
        wraps = self.main or self.heading
        if self.names & _TALK_WORDS and not about and not wraps:
            return -1
        most = self.words >= MOST_WORDS * total
        if (self.tag in _SIDE_TAGS or self.names & _SIDE_WORDS and not about) and not (wraps or self.article or most and self.tag not in ("nav", "footer", "aside")):
            return -1
        if (self.tag == "header" or self.names & _HEADER_WORDS and not about) and not (self.main or self.article or main or self.above is not None and self.above.hint == 1):
            return -1
        return int(main)


@dataclass
class Block:
    tag: str
    inside: Element | None = None
    parts: list[str] = field(default_factory=list)
    linked: int = 0
    label: bool = False
    hint: int = 0
    text: str = ""
    words: int = 0

    def close(self) -> Block:
        joined = "".join(self.parts)
        words = (html.unescape(joined) if "&" in joined else joined).split()
        self.text, self.words = " ".join(words), len(words)
        return self


def _names(attributes: str) -> tuple[frozenset[str], bool]:
    """Lower-case words of class, id, role and label, and the training mark."""
    keep, names = False, set()
    if "=" in attributes:
        for m in _ATTRIBUTE.finditer(attributes):
            if m[1].lower() == "keep":
                keep = True
            else:
                names.update(x.lower() for x in _TOKEN.findall(m[2] or m[3] or m[4] or ""))
    return frozenset(names), keep


def _end_tag(page: str, at: int, tag: str, absent: set[str]) -> int:
    """Where the next end tag of ``tag`` stops, -1 without one; ``absent`` holds tags known to have none."""
    if tag in absent:
        return -1
    stop = re.compile(rf"</{tag}\b[^>]*(?:>|\Z)", re.I).search(page, at)
    if not stop:
        absent.add(tag)
    return stop.end() if stop else -1


def _unclosed(page: str, at: int, tag: str, around: str) -> int:
    """Where an element without an end tag stops: with the element around it, or at the next block if it can't be a string."""
    depth = 0
    for m in _NODE.finditer(page, at):
        if m[2] is None:
            continue
        name = m[2].lower()
        if not m[1] and name in _BLOCKS and tag not in _STRINGS:
            return m.start()
        if name == around:
            depth += -1 if m[1] else 1
            if depth < 0:
                return m.start()
    return len(page)


def _after_skipped(page: str, at: int, tag: str, around: str, absent: set[str]) -> int:
    """Where a skipped element stops that begins before ``at``; an end tag beyond the element around it isn't its own."""
    stop = _end_tag(page, at, tag, absent)
    if stop < 0:
        return _unclosed(page, at, tag, around)
    if tag in _RAW:
        return stop
    depth = 0
    for m in _NODE.finditer(page, at, stop):
        if m[2] is not None and m[2].lower() == around:
            depth += -1 if m[1] else 1
            if depth < 0:
                return _unclosed(page, at, tag, around)
    return stop


def _after_head(page: str, at: int, absent: set[str]) -> int:
    """Where the head that begins before ``at`` stops."""
    while m := _NODE.search(page, at):
        if page[at : m.start()].strip():
            return at
        if m[2] is not None:
            tag = m[2].lower()
            if m[1] and tag == "head":
                return m.end()
            if not m[1] and tag not in _IN_HEAD:
                return m.start()
            if not m[1] and tag in _RAW:
                stop = _end_tag(page, m.end(), tag, absent)
                leave = re.compile(r"</head\b|<body\b", re.I).search(page, m.end()) if stop < 0 else None
                at = stop if stop >= 0 else leave.start() if leave else _unclosed(page, m.end(), "iframe", "html")
                continue
        at = m.end()
    return at


def blocks_of(page: str) -> list[Block]:
    """The flat blocks of a page that have text."""
    out: list[Block] = []
    stack: list[Element] = []
    every: list[Element] = []  # those around come first
    opened: Counter[str] = Counter()
    links: list[int] = []  # open links, each with the number of elements around it
    at, size = 0, len(page)
    current: Block | None = None
    absent: set[str] = set()

    def close_block() -> None:
        nonlocal current
        if current is not None and current.close().words:
            out.append(current)
            if current.inside is not None:
                current.inside.words += current.words
        current = None

    def add(text: str) -> None:
        nonlocal current
        if not text:
            return
        if current is None:
            current = Block(stack[-1].tag if stack else "", stack[-1] if stack else None, label=bool(stack) and stack[-1].keep)
        current.parts.append(text)
        if links:
            current.linked += len(text.split())

    def leave(depth: int) -> None:
        opened.subtract(e.tag for e in stack[depth:])
        del stack[depth:]
        while links and links[-1] > depth:
            links.pop()

    while at < size:
        m = _NODE.search(page, at)
        if not m:
            add(page[at:])
            break
        add(page[at : m.start()])
        at = m.end()
        if m[2] is None:
            continue
        tag, end = m[2].lower(), bool(m[1])
        if tag in _RAW and not end:
            close_block()
            at = _after_skipped(page, at, tag, stack[-1].tag if stack else "", absent)
            continue
        if tag == "br":
            add(" ")
            continue
        if tag in _INLINE:
            if tag == "a":
                if links:  # a link ends where the next one begins
                    links.pop()
                if not end and "href" in m[3].lower():
                    links.append(len(stack))
            if current is not None and tag in ("img", "input"):
                current.parts.append(" ")
            continue
        close_block()
        if end:
            if opened[tag] > 0:
                leave(next(k for k in range(len(stack) - 1, -1, -1) if stack[k].tag == tag))
        elif tag not in _VOID and not m[3].rstrip().endswith("/"):
            if tag in ("p", "li", "dt", "dd", "tr", "td", "th", *_HEADINGS):  # these end one another
                while stack and (stack[-1].tag == "p" or stack[-1].tag in _HEADINGS or stack[-1].tag == tag and tag != "tr"):
                    leave(len(stack) - 1)
            elif stack and stack[-1].tag == "p":
                leave(len(stack) - 1)
            names, keep = _names(m[3])
            new = Element(tag, stack[-1] if stack else None, names, keep or bool(stack) and stack[-1].keep)
            if tag not in _SKIPPED:
                stack.append(new)
                opened[tag] += 1
                every.append(new)
                if tag == "h1":
                    new.hold("heading")
                elif tag == "main" or "main" in names and "role" in m[3].lower():
                    new.hold("main")
                elif tag == "article" and not names & (_TALK_WORDS | _SIDE_WORDS) and new.above is not None:
                    new.above.hold("article")
            else:
                at = _after_head(page, at, absent) if tag == "head" else _after_skipped(page, at, tag, stack[-1].tag if stack else "", absent)
    close_block()
    total = sum(b.words for b in out)
    for e in reversed(every):
        if e.above is not None:
            e.above.words += e.words
    for e in every:
        e.hint = e.own(total) or (e.above.hint if e.above is not None else 0)
    for b in out:
        b.hint = b.inside.hint if b.inside is not None else 0
    return out


def features(found: list[Block]) -> np.ndarray:
    """One row per block, one column for each of FEATURES."""
    n = len(found)
    words = np.array([b.words for b in found], float)
    linked = np.minimum(np.array([b.linked for b in found], float), words)
    links = linked / np.maximum(words, 1)
    before = lambda x: np.concatenate(([0.0], x[:-1]))
    after = lambda x: np.concatenate((x[1:], [0.0]))
    run = lambda x: np.convolve(x, [1, 1, 0, 1, 1])[2 : n + 2]  # noqa: E731  (two blocks on either side)
    near = run(words)
    flags = np.array([[b.hint, b.tag in _PROSE_TAGS, b.tag in _HEADINGS, b.tag in _CELL_TAGS, _notice(b.text)] for b in found], float).reshape(n, 5)
    return np.column_stack((words, links, before(words), before(links), after(words), after(links), near, run(linked) / np.maximum(near, 1), flags))


def _notice(text: str) -> float:
    """Share of the words that notices are made of; a copyright sign counts as all of them."""
    if "\u00a9" in text[:200]:
        return 1.0
    own = [w.strip(".,:;!?()").lower() for w in text.split()[:60]]
    return sum(w in _NOTICE_WORDS for w in own) / max(1, len(own))


@dataclass
class Tree:
    """A binary decision tree by Gini impurity, as flat arrays."""

    feature: list[int] = field(default_factory=list)
    cut: list[float] = field(default_factory=list)
    below: list[int] = field(default_factory=list)
    above: list[int] = field(default_factory=list)
    value: list[float] = field(default_factory=list)

    @classmethod
    def train(cls, x: np.ndarray, y: np.ndarray, depth: int = 8, least: int = 4) -> Tree:
        tree = cls()

        def grow(rows: np.ndarray, left: int) -> int:
            at = len(tree.feature)
            share = float(y[rows].mean())
            for column, v in ((tree.feature, -1), (tree.cut, 0.0), (tree.below, -1), (tree.above, -1), (tree.value, share)):
                column.append(v)
            if not left or share in (0.0, 1.0):
                return at
            best = (2 * share * (1 - share) * len(rows) - 1e-9, -1, 0.0)
            for f in range(x.shape[1]):
                order = rows[np.argsort(x[rows, f], kind="stable")]
                values, ones = x[order, f], np.cumsum(y[order])
                n = np.arange(1, len(order))
                low, high = ones[:-1] / n, (ones[-1] - ones[:-1]) / (len(order) - n)
                worth = 2 * low * (1 - low) * n + 2 * high * (1 - high) * (len(order) - n)
                worth[(values[1:] == values[:-1]) | (n < least) | (len(order) - n < least)] = np.inf
                if len(worth) and (k := int(np.argmin(worth))) >= 0 and worth[k] < best[0] - 1e-9:
                    best = (float(worth[k]), f, float(values[k] + values[k + 1]) / 2)
            if best[1] < 0:
                return at
            mask = x[rows, best[1]] <= best[2]
            tree.feature[at], tree.cut[at] = best[1], best[2]
            tree.below[at] = grow(rows[mask], left - 1)
            tree.above[at] = grow(rows[~mask], left - 1)
            return at

        grow(np.arange(len(y)), depth)
        return tree

    def predict(self, x: np.ndarray) -> np.ndarray:
        at = np.zeros(len(x), int)
        feature, cut = np.array(self.feature), np.array(self.cut)
        below, above = np.array(self.below), np.array(self.above)
        while True:
            inner = np.flatnonzero(feature[at] >= 0)
            if not len(inner):
                return np.array(self.value)[at]
            node = at[inner]
            low = x[inner, feature[node]] <= cut[node]
            at[inner] = np.where(low, below[node], above[node])


@lru_cache(maxsize=4)
def train_classifier(depth: int = 8, without: str | None = None) -> Tree:
    """The tree of the labelled table; ``without`` blanks one of GROUPS."""
    from .htmltable import labelled_pages

    x, y = labelled_blocks(labelled_pages(), without)
    return Tree.train(x, y, depth)


def labelled_blocks(pages: list[str], without: str | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Features and labels of all blocks of pages in which ``keep`` marks the elements of the main text."""
    found = [blocks_of(p) for p in pages]
    x = np.vstack([features(f) for f in found if f])
    if without:
        x[:, [FEATURES.index(f) for f in GROUPS[without]]] = 0
    return x, np.array([b.label for f in found for b in f], float)


def main_text(page: str | None, tree: Tree) -> str:
    found = blocks_of(page or "")
    if not found:
        return ""
    keep = tree.predict(features(found)) >= 0.5
    return "\n".join(b.text for b, k in zip(found, keep, strict=True) if k)


def extract_main_text(pages: DataFrame, *, html_col: str = "html", tree: Tree | None = None) -> DataFrame:
    """Adds text (empty if none) and n_chars (its code points)."""
    from pyspark.sql.pandas.types import to_arrow_schema

    keep = [c for c in pages.columns if c not in ("text", "n_chars")]
    schema = T.StructType([*pages.select(*keep).schema.fields, T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())])
    arrow = to_arrow_schema(schema)
    model = tree or train_classifier()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            whole = textscan.strings(batch, html_col)
            for lo in range(0, batch.num_rows, 256):
                part = batch.slice(lo, 256)
                texts = [main_text(x.as_py(), model) for x in whole.slice(lo, 256)]
                cols = [part.column(part.schema.get_field_index(n)) for n in keep] + [pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())]
                yield pa.RecordBatch.from_arrays([c.cast(f.type) for c, f in zip(cols, arrow, strict=True)], schema=arrow)

    return pages.mapInArrow(run, schema)


def op7_html_extraction(spark, sf_dir: str) -> DataFrame:
    """Main text of all pages."""
    return extract_main_text(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html")).select("page_id", "url", "text", "n_chars")
