"""Main text of raw HTML: flat text blocks, classified by a decision tree over word counts and link densities of a block and its neighbours.

A page is cut into flat blocks of text at block-level tags.  A block knows its words, the share of them inside links, the same of the block before and the block
after it, whether it is the only block of its element, and whether it is a heading.  No names of elements, classes or ids tell main text from the rest: tags
set borders only.  The tree is grown from BLOCKS, a small labelled table of such blocks, when the module's ``tree()`` is first asked for.
"""

from __future__ import annotations

import html
from collections import Counter
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .html_scan import Tag, closes_itself, tags

# Element names of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr td th".split())
SKIPPED = frozenset("noscript template select datalist label legend object svg math canvas audio video button".split())  # no running text of the page
OPTIONAL = frozenset("p li dd dt tr thead tbody tfoot colgroup caption option optgroup html head body".split())  # may be left open
# Elements that hold text without making a part of the page of their own.
TEXTUAL = frozenset("p h1 h2 h3 h4 h5 h6 hgroup ul ol dl li dt dd pre blockquote figure figcaption address center table caption thead tbody tfoot tr colgroup html head body".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())


class Block:
    __slots__ = ("text", "words", "linked", "heading", "part", "alone")

    def __init__(self, text: str, words: int, linked: int, heading: bool, part: int):
        self.text, self.words, self.linked, self.heading, self.part, self.alone = text, words, linked, heading, part, False


class _Page:
    """Blocks found so far, and the parts of the page (elements that are not merely textual): part 0 is the page."""

    def __init__(self):
        self.blocks: list[Block] = []
        self.run: list[str] = []
        self.links: list[str] = []
        self.heading = self.in_link = False
        self.held = [0]  # blocks of each part
        self.open: list[tuple[str, int]] = [("", 0)]
        self.count: Counter[str] = Counter()

    def text(self, piece: str) -> None:
        if piece:
            self.run.append(piece)
            if self.in_link:
                self.links.append(piece)

    def close_block(self) -> None:
        if self.run:
            text = " ".join(html.unescape("".join(self.run)).split())
            if text:
                words, part = text.count(" ") + 1, self.open[-1][1]
                linked = len(html.unescape(" ".join(self.links)).split()) if self.links else 0
                self.blocks.append(Block(text, words, min(linked, words), self.heading, part))
                self.held[part] += 1
            self.run, self.links = [], []

    def begin(self, name: str) -> None:
        self.open.append((name, len(self.held)))
        self.held.append(0)
        self.count[name] += 1

    def end(self, name: str) -> None:
        while self.count[name]:
            last, _ = self.open.pop()
            self.count[last] -= 1
            if last == name:
                break

    def finished(self) -> list[Block]:
        self.close_block()
        for b in self.blocks:
            b.alone = self.held[b.part] == 1
        return self.blocks


def _ends(found: list[Tag]) -> dict[int, int]:
    """For each start tag of a skipped element its end tag, both by number; one that is not closed, or only after a part around it is, has none."""
    out, opened, count = {}, [], Counter()
    for i, t in enumerate(found):
        if not t.name or t.content is not None or t.name in INLINE or t.name in VOID or t.name in OPTIONAL:
            continue
        if not t.closing:
            if not (t.name in ("svg", "math") and closes_itself(t.attributes)):
                opened.append((t.name, i))
                count[t.name] += 1
        elif count[t.name]:
            while True:
                last, at = opened.pop()
                count[last] -= 1
                if last == t.name:
                    break
            if t.name in SKIPPED:
                out[at] = i
    return out


def blocks(source: str | None, found: list[Tag] | None = None) -> list[Block]:
    """The flat text blocks of a page in page order; a null or empty page has none.  Unclosed and crossing tags are tolerated: a skipped element is left
    out up to its own end tag, and only its tag is where it has none.  Takes time linear in the page."""
    page, source, at = _Page(), source or "", 0
    found = list(tags(source)) if found is None else found
    ends, i, in_option = _ends(found), -1, False
    while (i := i + 1) < len(found):
        t = found[i]
        if not in_option:
            page.text(source[at : t.start])
        at, in_option, name = t.end, False, t.name
        if not name:
            continue
        if t.content is not None:
            page.close_block()
        elif name in SKIPPED:
            page.run.append(" ") if name in ("svg", "math", "button", "label") else page.close_block()
            if i in ends:
                i = ends[i]
                at = found[i].end
        elif name in INLINE:
            if name == "a":
                page.in_link = not t.closing
            elif name in ("br", "td", "th", "img"):
                page.run.append(" ")
        else:
            page.close_block()
            in_option = name == "option" and not t.closing
            if name in ("p", "div", "li", "article", "section"):
                page.in_link = False
            if name in HEADINGS:
                page.heading = not t.closing
            elif name == "p":
                page.heading = False
            if name not in VOID and name not in TEXTUAL:
                page.end(name) if t.closing else page.begin(name)
    if not in_option:
        page.text(source[at:])
    return page.finished()


FEATURES = ("words", "link_share", "words_before", "link_share_before", "words_after", "link_share_after", "alone", "heading")
#: Where the tree may cut: few places, so that a small table gives a tree that holds for other pages.
LIMITS = ((25.5, 40.5), (0.5,), (0.5, 25.5), (0.5,), (0.5, 25.5), (0.5,), (0.5,), (0.5,))

# Labelled table: words, linked words, those of the block before and of the block after, 1 for a block alone in its element, 1 for a heading, 1 for main text.
BLOCKS = (
    # running text in an article: paragraphs of any length, also with links
    (60, 0, 8, 0, 55, 2, 0, 0, 1), (55, 2, 60, 0, 70, 0, 0, 0, 1), (120, 3, 60, 0, 15, 10, 0, 0, 1), (35, 12, 50, 2, 45, 0, 0, 0, 1), (300, 9, 9, 0, 8, 0, 0, 0, 1), (20, 6, 45, 2, 60, 1, 0, 0, 1),
    (45, 0, 60, 2, 80, 3, 0, 0, 1), (80, 3, 45, 0, 10, 8, 0, 0, 1), (150, 10, 5, 5, 6, 6, 0, 0, 1), (22, 0, 40, 0, 60, 1, 0, 0, 1), (14, 2, 30, 1, 25, 1, 0, 0, 1), (9, 0, 70, 0, 6, 1, 0, 0, 1),
    (1, 0, 90, 0, 40, 0, 0, 0, 1), (2, 0, 5, 0, 3, 0, 0, 0, 1), (1, 0, 1, 0, 1, 0, 0, 0, 1), (5, 0, 200, 4, 8, 0, 0, 0, 1), (12, 0, 14, 0, 16, 0, 0, 0, 1), (7, 0, 12, 0, 30, 0, 0, 0, 1),
    (40, 0, 2, 2, 45, 0, 0, 0, 1), (65, 1, 1, 1, 80, 0, 0, 0, 1), (48, 0, 4, 3, 6, 0, 0, 0, 1), (38, 2, 1, 1, 33, 0, 0, 0, 1), (10, 0, 9, 0, 11, 0, 0, 0, 1), (3, 0, 12, 0, 15, 0, 0, 0, 1),
    (9, 0, 40, 0, 22, 0, 0, 0, 1), (16, 0, 20, 1, 75, 0, 0, 0, 1), (3, 0, 66, 0, 51, 0, 0, 0, 1), (24, 0, 18, 0, 9, 0, 0, 0, 1), (6, 0, 4, 0, 110, 0, 0, 0, 1), (19, 1, 85, 0, 32, 0, 0, 0, 1), (11, 0, 25, 0, 2, 0, 0, 0, 1), (13, 0, 55, 0, 14, 0, 0, 0, 1),
    (4, 0, 31, 0, 58, 0, 0, 0, 1), (21, 0, 3, 0, 17, 0, 0, 0, 1), (8, 0, 95, 1, 90, 0, 0, 0, 1), (2, 0, 72, 0, 30, 0, 0, 0, 1), (17, 0, 15, 0, 43, 0, 0, 0, 1), (10, 0, 130, 0, 64, 0, 0, 0, 1),
    # running text, each paragraph in an element of its own
    (60, 2, 12, 0, 55, 0, 1, 0, 1), (45, 0, 60, 2, 80, 3, 1, 0, 1), (30, 1, 35, 0, 50, 2, 1, 0, 1), (35, 0, 45, 0, 60, 0, 1, 0, 1), (41, 0, 2, 2, 41, 0, 1, 0, 1), (41, 0, 41, 0, 41, 0, 1, 0, 1), (41, 0, 41, 0, 3, 2, 1, 0, 1),
    (90, 4, 70, 0, 85, 2, 1, 0, 1), (28, 0, 60, 3, 52, 1, 1, 0, 1), (75, 0, 6, 0, 62, 0, 1, 0, 1), (52, 0, 48, 1, 39, 0, 1, 0, 1),
    # the last text of an article, and a page's only text
    (60, 0, 70, 0, 0, 0, 0, 0, 1), (35, 1, 90, 2, 0, 0, 0, 0, 1), (48, 0, 52, 0, 0, 0, 1, 0, 1), (7, 0, 0, 0, 0, 0, 1, 0, 1), (3, 0, 0, 0, 0, 0, 1, 0, 1), (60, 0, 0, 0, 0, 0, 1, 0, 1),
    (2, 0, 60, 0, 14, 0, 0, 0, 1), (6, 0, 45, 0, 12, 0, 0, 0, 1), (1, 0, 33, 0, 18, 0, 0, 0, 1), (1, 0, 8, 0, 16, 0, 0, 0, 1), (18, 0, 6, 0, 21, 0, 0, 0, 1), (55, 0, 50, 0, 11, 3, 0, 0, 1),
    (60, 0, 0, 0, 40, 0, 0, 0, 1), (18, 0, 0, 0, 52, 0, 0, 0, 1), (33, 1, 0, 0, 70, 2, 0, 0, 1), (5, 0, 0, 0, 21, 0, 0, 1, 1), (9, 0, 0, 0, 14, 0, 0, 0, 1),
    # linked text between running text
    (6, 6, 60, 0, 55, 0, 0, 0, 1), (12, 12, 45, 1, 70, 0, 0, 0, 1), (3, 3, 80, 0, 40, 2, 0, 0, 1), (18, 14, 70, 0, 60, 0, 0, 0, 1), (5, 4, 60, 0, 70, 0, 0, 0, 1), (9, 9, 35, 0, 120, 3, 0, 0, 1),
    # headings over text
    (8, 0, 1, 1, 60, 0, 0, 1, 1), (8, 0, 12, 0, 60, 0, 0, 1, 1), (6, 0, 120, 3, 9, 0, 0, 1, 1), (12, 0, 1, 1, 14, 0, 0, 1, 1), (3, 0, 19, 0, 12, 0, 1, 1, 1), (9, 0, 1, 1, 40, 1, 0, 1, 1), (5, 0, 60, 0, 75, 0, 0, 1, 1),
    (7, 0, 3, 3, 60, 2, 1, 1, 1), (10, 0, 8, 0, 1, 0, 0, 1, 1), (9, 0, 5, 0, 4, 0, 0, 1, 1), (11, 0, 16, 0, 7, 0, 0, 1, 1), (4, 0, 40, 0, 35, 0, 1, 1, 1), (1, 0, 30, 0, 22, 0, 0, 1, 1), (14, 0, 25, 0, 18, 0, 0, 1, 1), (8, 0, 0, 0, 30, 0, 0, 1, 1),
    # headings over lists of links, and of parts beside the text
    (3, 0, 5, 5, 6, 6, 0, 1, 0), (2, 0, 40, 0, 5, 5, 0, 1, 0), (4, 0, 1, 1, 3, 3, 0, 1, 0), (5, 0, 100, 0, 3, 3, 0, 1, 0), (2, 2, 9, 9, 8, 8, 0, 1, 0), (6, 6, 4, 4, 22, 0, 0, 1, 0), (8, 8, 2, 2, 18, 0, 0, 1, 0), (7, 7, 1, 1, 20, 0, 0, 1, 0),
    # menus and lists of links
    (1, 1, 0, 0, 1, 1, 0, 0, 0), (1, 1, 1, 1, 1, 1, 0, 0, 0), (2, 2, 1, 1, 1, 1, 0, 0, 0), (1, 1, 1, 1, 8, 0, 0, 0, 0), (1, 1, 1, 1, 60, 0, 0, 0, 0), (5, 5, 6, 6, 60, 0, 0, 0, 0), (6, 6, 5, 5, 4, 4, 0, 0, 0), (4, 4, 80, 0, 5, 5, 0, 0, 0),
    (5, 5, 4, 4, 6, 6, 0, 0, 0), (9, 9, 120, 2, 8, 8, 0, 0, 0), (3, 3, 60, 0, 2, 2, 0, 0, 0), (12, 12, 9, 9, 7, 7, 0, 0, 0), (10, 8, 80, 3, 9, 8, 0, 0, 0), (14, 11, 3, 3, 15, 12, 0, 0, 0), (25, 20, 60, 1, 30, 25, 0, 0, 0), (40, 30, 8, 8, 6, 6, 0, 0, 0),
    (7, 3, 8, 8, 9, 9, 0, 0, 0), (9, 9, 70, 0, 6, 6, 0, 0, 0), (2, 2, 0, 0, 30, 0, 0, 0, 0), (2, 2, 0, 0, 41, 0, 0, 0, 0), (3, 2, 41, 0, 0, 0, 0, 0, 0), (6, 6, 6, 6, 0, 0, 0, 0, 0), (2, 2, 30, 0, 0, 0, 0, 0, 0), (1, 1, 50, 0, 0, 0, 0, 0, 0),
    # short text behind menus and links: notices, adverts, taglines, prompts
    (8, 0, 1, 1, 9, 0, 1, 0, 0), (4, 0, 1, 1, 11, 0, 1, 0, 0), (9, 0, 1, 1, 7, 0, 1, 0, 0), (16, 0, 2, 2, 10, 0, 1, 0, 0), (22, 0, 1, 1, 8, 0, 1, 0, 0), (1, 0, 1, 1, 12, 0, 1, 0, 0), (2, 0, 1, 1, 4, 4, 0, 0, 0), (8, 0, 9, 9, 4, 4, 1, 0, 0),
    (19, 0, 1, 1, 3, 0, 1, 0, 0), (12, 0, 3, 3, 40, 0, 1, 0, 0), (6, 0, 2, 2, 3, 0, 0, 0, 0), (10, 0, 1, 1, 9, 0, 1, 0, 0), (14, 0, 1, 1, 13, 0, 1, 0, 0), (5, 0, 1, 1, 6, 0, 1, 0, 0), (25, 0, 1, 1, 9, 0, 1, 0, 0), (3, 0, 1, 1, 8, 0, 1, 0, 0), (7, 0, 2, 2, 50, 0, 0, 0, 0),
    (2, 0, 1, 1, 19, 0, 1, 0, 0), (4, 0, 3, 3, 2, 2, 1, 0, 0),
    # teasers and comments: text between links
    (20, 0, 6, 6, 2, 2, 0, 0, 0), (18, 0, 8, 8, 7, 7, 0, 0, 0), (24, 0, 2, 2, 1, 1, 0, 0, 0), (35, 0, 1, 1, 1, 1, 0, 0, 0), (15, 0, 2, 2, 2, 2, 0, 0, 0), (30, 1, 3, 3, 4, 4, 0, 0, 0),
    # short text in a small element between running text, or beside it: adverts, boxes, comments
    (12, 0, 2, 0, 15, 0, 1, 0, 0), (15, 0, 12, 0, 13, 0, 1, 0, 0), (13, 0, 15, 0, 2, 0, 1, 0, 0), (9, 0, 80, 0, 75, 0, 1, 0, 0), (20, 0, 90, 0, 60, 0, 1, 0, 0), (6, 0, 50, 0, 50, 0, 1, 0, 0), (3, 0, 60, 0, 70, 0, 1, 0, 0), (18, 0, 40, 0, 25, 0, 1, 0, 0), (14, 0, 100, 0, 16, 0, 1, 0, 0), (19, 0, 3, 0, 3, 0, 1, 0, 0),
    # the page's last text: imprints and copyright lines
    (2, 0, 13, 0, 0, 0, 1, 0, 0), (12, 0, 60, 0, 0, 0, 1, 0, 0), (18, 0, 35, 0, 0, 0, 1, 0, 0), (9, 1, 6, 6, 0, 0, 1, 0, 0), (12, 2, 4, 4, 0, 0, 0, 0, 0), (5, 0, 1, 0, 0, 0, 1, 0, 0), (14, 0, 1, 0, 0, 0, 1, 0, 0), (22, 0, 10, 0, 0, 0, 1, 0, 0), (16, 0, 80, 0, 0, 0, 0, 0, 0), (7, 0, 40, 0, 0, 0, 0, 0, 0), (24, 0, 55, 0, 0, 0, 1, 0, 0),
    (11, 0, 2, 0, 0, 0, 1, 0, 0), (4, 0, 25, 0, 0, 0, 1, 0, 0),
)


def table() -> tuple[np.ndarray, np.ndarray]:
    b = np.array(BLOCKS, float)
    share = lambda n, k: b[:, k] / np.maximum(b[:, n], 1)
    return np.stack([b[:, 0], share(0, 1), b[:, 2], share(2, 3), b[:, 4], share(4, 5), b[:, 6], b[:, 7]], axis=1), b[:, 8]


def grow(x: np.ndarray, y: np.ndarray, depth: int = 6, least: int = 2):
    """A binary tree by Gini impurity: (feature, limit, tree at or below, tree above), or the label of a leaf (ties: main text)."""
    ones = y.mean()
    if depth == 0 or ones in (0, 1) or len(y) < 2 * least:
        return int(ones >= 0.5)
    best = None
    for f in range(x.shape[1]):
        for limit in LIMITS[f]:
            low = x[:, f] <= limit
            n = low.sum()
            if min(n, len(y) - n) < least:
                continue
            p, q = y[low].mean(), y[~low].mean()
            cost = n * p * (1 - p) + (len(y) - n) * q * (1 - q)
            if best is None or cost < best[0] - 1e-12:
                best = cost, f, float(limit)
    if best is None or best[0] >= len(y) * ones * (1 - ones) - 1e-9:
        return int(ones >= 0.5)
    _, f, limit = best
    low = x[:, f] <= limit
    return f, limit, grow(x[low], y[low], depth - 1, least), grow(x[~low], y[~low], depth - 1, least)


@cache
def tree():
    return grow(*table())


def is_main(node, row: tuple[float, ...]) -> bool:
    while isinstance(node, tuple):
        node = node[2] if row[node[0]] <= node[1] else node[3]
    return bool(node)


def features(found: list[Block]) -> list[tuple[float, ...]]:
    """A row of FEATURES for each block; beyond the first and the last block there are blocks without words."""
    own = [(b.words, b.linked / b.words) for b in found]
    near = [(0, 0.0), *own, (0, 0.0)]
    return [(*near[i + 1], *near[i], *near[i + 2], float(b.alone), float(b.heading)) for i, b in enumerate(found)]


def main_blocks(source: str | None, node=None) -> list[Block]:
    node = tree() if node is None else node
    found = blocks(source)
    return [b for b, row in zip(found, features(found), strict=True) if is_main(node, row)]


def main_text(source: str | None, node=None) -> str:
    """The main text of a page: its blocks in page order, joined by an empty line; '' if there is none."""
    return "\n\n".join(b.text for b in main_blocks(source, node))


def plain_text(source: str | None, found: list[Tag] | None = None) -> str:
    """All visible text of a page, one block a line; found: its tags, where they are known."""
    return "\n".join(b.text for b in blocks(source, found))


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(page_id, url, text, n_chars) for every row; n_chars counts code points.

    A null or empty page, or one without main text, gives an empty text.  Null ids and urls, repeated rows and pages of any length pass through; extra
    columns are ignored; an empty table gives an empty result.
    """
    node = tree()

    def batches(it):
        for batch in it:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                texts = [main_text(x, node) for x in part.column(2).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], ["page_id", "url", "text", "n_chars"])

    kind = pages.schema[id_col].dataType.simpleString()
    return pages.select(F.col(id_col).alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html")).mapInArrow(batches, f"page_id {kind}, url string, text string, n_chars long")
