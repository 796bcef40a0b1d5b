"""Main text of web pages: flat text blocks classified by a decision tree.

A page becomes a flat list of blocks (text between block-level tags). Features of a block are its
words and link density, those of the blocks before and after it, and what its containers say
about themselves. A decision tree, grown from the small table in :mod:`html_labels`, tells the
article's blocks from menus, headers, footers, sidebars, notices, adverts, forms and comments.

Cases: null and empty pages, and pages cut off anywhere, give the text of the blocks they have
(possibly none: the empty string); pages of any length are read in one pass; null ids and
repeated rows keep one row each; other columns don't matter; an empty table gives no rows.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import slices, table
from .html_labels import LABELLED_PAGES

_TAG = re.compile(r"""<!--.*?(?:--!?>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']|"[^"]*"|'[^']*'|["'])*?)(?:>|\Z)|</[^a-zA-Z>][^>]*>|</>""", re.S)
_ATTR = re.compile(r"""\b(class|id|role)\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+)""", re.I)
_HIDDEN = re.compile(r"""(?:^|\s)hidden(?:\s|=|/|$)|aria-hidden\s*=\s*["']?true|display\s*:\s*none""", re.I)

# Elements by their role in a page. What is in raw ones is no markup, so without an end they reach to the end of the page.
_RAW = {"script", "style", "textarea", "iframe", "noembed", "noframes", "xmp", "title"}
_UNREAD = {"noscript", "template", "svg", "math", "object", "select", "option", "canvas", "audio", "video"}
_VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
_INLINE = {"a", "abbr", "acronym", "b", "bdi", "bdo", "big", "cite", "code", "data", "del", "dfn", "em", "font", "i", "img", "ins", "kbd", "label", "mark", "nobr", "output", "q", "rp", "rt", "ruby", "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt", "u", "var", "wbr"}
_LIGHT = {"p", "li", "dt", "dd", "tr", "thead", "tbody", "tfoot"}
_AWAY = {"nav", "footer", "aside", "form", "menu", "dialog", "button", "fieldset", "head"}
_HOME = {"article", "main"}
_AWAY_NAMES = re.compile(
    r"(?:^|[\s_-])(?:ad|ads|adv|advert|advertisement|advertising|adsense|banner|breadcrumb|breadcrumbs|caption-ad|comment|comments|commentlist|consent|contentinfo|complementary|cookie|cookies|disqus|footer|gdpr|header|login|masthead|menu|modal|nav|navbar|navigation|newsletter|notice|notices|notification|alert|overlay|pager|pagination|popup|promo|promotion|recommended|related|replies|reply|search|share|sharing|sidebar|sidenav|signup|social|sponsor|sponsored|subscribe|subscription|tags|toolbar|topbar|widget|widgets)(?:$|[\s_-])",
    re.I,
)
_HOME_NAMES = re.compile(r"(?:^|[\s_-])(?:article|body-text|content|entry|main|post|story|text)(?:$|[\s_-])", re.I)


class Block:
    __slots__ = ("text", "words", "linked", "away", "home", "heading")

    def __init__(self, text: str, words: int, linked: int, away: bool, home: bool, heading: bool):
        self.text, self.words, self.linked, self.away, self.home, self.heading = text, words, linked, away, home, heading


def blocks_of(page: str) -> list[Block]:
    """The text blocks of a page, in order; nothing of comments, scripts, styles or markup."""
    out: list[Block] = []
    parts: list[str] = []
    linked: list[str] = []
    stack: list[tuple[str, bool, bool]] = []
    away = home = in_link = heading = False
    open_: set[str] = set()
    at = 0

    def close() -> None:
        nonlocal heading
        if parts:
            words = "".join(parts).split()
            if words:
                out.append(Block(" ".join(words), len(words), len("".join(linked).split()), away, home, heading))
            parts.clear()
            linked.clear()

    def text(chunk: str) -> None:
        if chunk:
            chunk = html.unescape(chunk) if "&" in chunk else chunk
            parts.append(chunk)
            if in_link:
                linked.append(chunk + " ")

    while (m := _TAG.search(page, at)) is not None:
        text(page[at : m.start()])
        at = m.end()
        if m[2] is None:
            continue
        name, ends = m[2].lower(), m[1] == "/"
        if not m[0].endswith(">"):
            break  # the page ends inside a tag
        if name in _RAW or name in _UNREAD:
            if not ends and not (name in _UNREAD and m[3].endswith("/")) and name not in open_:
                until = re.compile(rf"</{name}\b[^>]*(?:>|\Z)", re.I).search(page, at)
                if until is not None:
                    at = until.end()
                elif name in _RAW:
                    at = len(page)
                    break
                else:
                    open_.add(name)  # without an end, what follows is read
            if name not in _INLINE and name not in {"svg", "math", "noscript"}:
                close()
            continue
        if name == "a":
            in_link = not ends
            continue
        if name in _INLINE:
            continue
        close()
        if name in _VOID:
            continue
        if name in _LIGHT:
            if not ends and m[3] and (named := _names(m[3])) and _AWAY_NAMES.search(named):
                stack.append((name, away, home))
                away, home = True, False
            elif ends and stack and stack[-1][0] == name:
                _, away, home = stack.pop()
            continue
        in_link = False
        if len(name) == 2 and name[0] == "h" and name[1] in "123456":
            heading = not ends
            continue
        if ends:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == name:
                    _, away, home = stack[k]
                    del stack[k:]
                    break
            continue
        stack.append((name, away, home))
        named = _names(m[3]) if m[3] else ""
        if name in _AWAY or (name == "header" and not home) or (named and _AWAY_NAMES.search(named) and name not in {"body", "html", "article", "main"}) or (m[3] and _HIDDEN.search(m[3])):
            away, home = True, False
        elif name in _HOME or (named and _HOME_NAMES.search(named)):
            home = not away
    text(page[at:])
    close()
    return out


def _names(attributes: str) -> str:
    return " ".join(m[2].strip("\"'") for m in _ATTR.finditer(attributes))


FEATURES = ("words", "link_density", "words_before", "link_density_before", "words_after", "link_density_after", "away", "home", "heading")


def features(blocks: list[Block]) -> np.ndarray:
    """A row per block; beside the ends of a page stand blocks without words."""
    own = np.array([(0, 0.0)] + [(b.words, b.linked / b.words) for b in blocks] + [(0, 0.0)], np.float64)
    flags = np.array([(b.away, b.home, b.heading) for b in blocks], np.float64).reshape(-1, 3)
    return np.hstack([own[1:-1], own[:-2], own[2:], flags])


# -- the tree -----------------------------------------------------------------------------------------


class DecisionTree:
    """Gini splits on single features; a leaf tells the share of label 1 among its training rows."""

    def __init__(self, depth: int = 8, least: int = 2):
        self.depth, self.least = depth, least
        self.root: tuple = (0.5,)

    def fit(self, x: np.ndarray, y: np.ndarray) -> DecisionTree:
        self.root = self._grow(x, y.astype(np.float64), self.depth)
        return self

    def _grow(self, x: np.ndarray, y: np.ndarray, depth: int) -> tuple:
        if depth == 0 or len(y) < 2 * self.least or y.min() == y.max():
            return (float(y.mean()),)
        best = (2 * len(y) * y.mean() * (1 - y.mean()) - 1e-9, None, None)
        for f in range(x.shape[1]):
            order = np.argsort(x[:, f], kind="stable")
            v, ones = x[order, f], np.cumsum(y[order])
            n = np.arange(1, len(y))
            left, right = ones[:-1], ones[-1] - ones[:-1]
            m = len(y) - n
            cost = 2 * left * (n - left) / n + 2 * right * (m - right) / m
            cost[(v[1:] == v[:-1]) | (n < self.least) | (m < self.least)] = np.inf
            k = int(np.argmin(cost))
            if cost[k] < best[0]:
                best = (cost[k], f, (v[k] + v[k + 1]) / 2)
        _, f, cut = best
        if f is None:
            return (float(y.mean()),)
        low = x[:, f] <= cut
        return (f, cut, self._grow(x[low], y[low], depth - 1), self._grow(x[~low], y[~low], depth - 1))

    def used(self) -> set[int]:
        """Features that some split asks for."""
        nodes, out = [self.root], set()
        while nodes:
            if len(node := nodes.pop()) == 4:
                out.add(node[0])
                nodes += node[2:]
        return out

    def share(self, row: np.ndarray) -> float:
        node = self.root
        while len(node) == 4:
            node = node[2] if row[node[0]] <= node[1] else node[3]
        return node[0]


def labelled_table() -> tuple[np.ndarray, np.ndarray]:
    """Features and labels of the blocks of the hand-labelled pages."""
    xs, ys = [], []
    for page in LABELLED_PAGES:
        blocks = blocks_of(page)
        xs.append(features(blocks))
        ys += [b.text.startswith("+") for b in blocks]
    return np.vstack(xs), np.array(ys, np.float64)


_tree: DecisionTree | None = None


def tree() -> DecisionTree:
    """The tree, grown once per worker; growing it is deterministic."""
    global _tree
    if _tree is None:
        _tree = DecisionTree().fit(*labelled_table())
    return _tree


def main_text(page: str | None) -> str:
    blocks = blocks_of(page) if page else []
    if not blocks:
        return ""
    judge = tree()
    return " ".join(b.text for b, row in zip(blocks, features(blocks), strict=True) if judge.share(row) >= 0.5)


def extract(pages: DataFrame, page_html: str = "html", keep: tuple[str, ...] = ("page_id", "url")) -> DataFrame:
    """``keep`` columns, ``text`` and ``n_chars`` (code points) of each page."""
    kinds = [f"`{c}` {pages.schema[c].dataType.simpleString()}" for c in keep]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            texts = [main_text(t) for t in batch.column(len(keep)).to_pylist()]
            columns = [batch.column(k) for k in range(len(keep))]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], names=[*keep, "text", "n_chars"])

    return pages.select(*keep, page_html).mapInArrow(run, ", ".join([*kinds, "text string", "n_chars long"]))


# -- registered query ---------------------------------------------------------------------------------


def op2_html_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The main text of every page."""
    return extract(table(spark, sf_dir, "pages"))


QUERIES = {"op2_html_extract": op2_html_extract}
