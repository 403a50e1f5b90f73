"""Main text of web pages: flat text blocks, classified by a small decision tree.

A page is cut at block-level tags into flat blocks.  Each block has its word count and
link density, those of the blocks before and after it, whether it is a heading, and its
role where its containers state one: page furniture or article.  A container that HTML or
its class words call furniture is none if it wraps the page: if it holds the main heading
or the first article, or nine tenths of the page's unlinked words.

The tree is grown on labelled blocks: those of LABELLED_PAGES, and of at most about
``train_pages`` pages of the table (chosen by hash, up to TRAIN_CHARS each) that mark their
article, whose blocks are labelled by that mark.  Every labelled block is learned from
without its role, so that text features decide where a page states no roles, and once
with either role.

Defined cases: null or empty html gives no block and empty text; tags left open end with
the page; a page without roles is judged on its text features alone; very long pages are
read in full; equal rows get equal results.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass
from html import unescape

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# fixed values: element names of HTML
RAW = {"script", "style", "title", "textarea", "noscript", "template", "iframe", "svg", "math", "object", "audio", "video", "canvas", "select", "button", "datalist"}
INLINE = {"a", "abbr", "acronym", "b", "bdi", "bdo", "big", "cite", "code", "data", "del", "dfn", "em", "font", "i", "ins", "kbd", "label", "mark", "meter", "q", "rp", "rt", "ruby", "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt", "u", "var", "wbr", "img", "input"}
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
FURNITURE = {"nav", "aside", "form", "footer", "header", "menu", "dialog", "head", "fieldset"}
CONTAINERS = FURNITURE | {"article", "main", "section", "div", "ul", "ol", "dl", "table", "figure", "body", "td", "details"}
# fixed values: words in class, id and role attributes that mark page furniture
MARKS = ("ad", "ads", "advert", "advertisement", "banner", "sponsor", "sponsored", "promo", "sidebar", "side", "nav", "navbar", "navigation", "menu", "breadcrumb", "breadcrumbs", "header", "masthead", "footer", "comment", "comments", "reply", "disqus", "cookie", "cookies", "consent", "notice", "popup", "modal", "overlay", "newsletter", "subscribe", "signup", "login", "share", "sharing", "social", "related", "recommended", "widget", "toolbar", "pagination", "pager", "legal", "copyright", "complementary", "contentinfo", "search", "alert", "dialog")
COMMENT_MARKS = ("comment", "comments", "reply", "replies", "disqus")
ARTICLE_MARKS = ("article", "post", "entry", "story", "main", "content", "body")

HEADINGS = {"h1", "h2", "h3", "h4", "h5", "h6"}
#: Training pages are at most this long; extraction has no such limit.
TRAIN_CHARS = 100_000

_TAG = re.compile(r"<!--(?:.*?-->|.*\Z)|<(/?)([A-Za-z][A-Za-z0-9:-]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*+)>|<(/?)([A-Za-z][A-Za-z0-9:-]*)([^>]*)(?:>|\Z)|<[!?][^>]*(?:>|\Z)", re.S)
_NAMED = re.compile(r"""(?:^|\s)(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
_HIDDEN = re.compile(r"""(?:^|\s)hidden(?:\s|=|$)|aria-hidden\s*=\s*["']?true|display\s*:\s*none""", re.I)
_SPACE = re.compile(r"\s+")
_PART = re.compile(r"[a-z]+")


@dataclass
class Container:
    """An open element that may tell the role of its blocks."""

    name: str
    marked: bool  # furniture by its class words
    own: bool  # furniture by its element
    article: bool
    comment: bool
    words: int = 0  # unlinked
    wraps: bool = False  # holds the main heading or the first article

    def furniture(self, page_words: int) -> bool:
        if self.comment:
            return True
        return (self.own or self.marked) and not self.wraps and self.words < 0.9 * page_words


@dataclass
class Block:
    text: str
    words: int
    link_words: int
    heading: bool
    inside: list[Container]
    furniture: bool = False
    article: bool = False
    label: int = 0  # of LABELLED_PAGES alone


def _marked(attributes: str) -> tuple[bool, bool, bool]:
    """Whether class, id or role name page furniture, an article, or reader comments."""
    furniture = article = comment = False
    for m in _NAMED.finditer(attributes):
        parts = set(_PART.findall((m[1] or m[2] or m[3] or "").lower()))
        furniture |= not parts.isdisjoint(MARKS)
        article |= not parts.isdisjoint(ARTICLE_MARKS)
        comment |= not parts.isdisjoint(COMMENT_MARKS)
    return furniture or bool(_HIDDEN.search(attributes)), article, comment


def blocks(html: str | None) -> list[Block]:
    """Flat text blocks in page order."""
    out: list[Block] = []
    stack: list[Container] = []
    pieces: list[str] = []
    linked, link, heading, label = 0, 0, False, 0
    headed = first_article = False

    def flush() -> None:
        nonlocal linked
        text = _SPACE.sub(" ", unescape("".join(pieces))).strip()
        pieces.clear()
        if text:
            words = text.count(" ") + 1
            out.append(Block(text, words, min(linked, words), heading, list(stack), label=label))
            for c in stack:
                c.words += words - min(linked, words)
        linked = 0

    def add(raw: str) -> None:
        nonlocal linked
        pieces.append(raw)
        if link:
            linked += len(raw.split())

    at, html = 0, html or ""
    low: str | None = None
    while True:
        m = _TAG.search(html, at)
        if m is None:
            add(html[at:])
            break
        add(html[at : m.start()])
        at = m.end()
        name = (m[2] or m[5] or "").lower()
        if not name:
            continue
        closing, attributes = bool(m[1] or m[4]), m[3] or m[6] or ""
        if name in RAW and not closing:
            if attributes.endswith("/") and name in ("svg", "math"):
                continue
            low = html.lower() if low is None else low
            end = low.find(f"</{name}", at)
            close = html.find(">", end) if end >= 0 else -1
            at = close + 1 if close >= 0 else len(html)
            if name not in INLINE and name != "svg":
                flush()
            continue
        if name == "a":
            link = 0 if closing else 1
        if name in INLINE or name in RAW:
            continue
        flush()
        link = 0
        heading, label = not closing and name in HEADINGS, 0
        if not closing:
            label = int("data-main" in attributes)
        if name in CONTAINERS:
            if closing:
                for i in range(len(stack) - 1, -1, -1):
                    if stack[i].name == name:
                        del stack[i:]
                        break
            else:
                furniture, article, comment = _marked(attributes)
                in_article = any(x.article for x in stack)
                if name == "body":
                    furniture = article = comment = False
                alone = name in ("article", "main")
                stack.append(Container(name, furniture and not alone, name in FURNITURE and not (name == "header" and in_article), alone or (article and not furniture), comment))
                if alone and not comment and not first_article:
                    first_article = True
                    for x in stack:
                        x.wraps = True
        elif name == "h1" and not closing and not headed:
            headed = True
            if not any(x.comment for x in stack):
                for x in stack:
                    x.wraps |= x.name not in ("header", "nav", "aside", "footer")
    flush()
    page_words = sum(b.words - b.link_words for b in out)
    for b in out:
        b.furniture = any(c.furniture(page_words) for c in b.inside)
        b.article = any(c.article for c in b.inside)
    return out


FEATURES = ("words", "link_density", "words_before", "link_density_before", "words_after", "link_density_after", "heading", "role")
TEXT_FEATURES = 7  # the last is the role: -1 furniture, 1 article, 0 not stated


def features(found: list[Block]) -> np.ndarray:
    """One row of FEATURES per block; furniture within an article is furniture."""
    n = np.array([b.words for b in found], float)
    d = np.array([b.link_words / b.words for b in found], float)
    shift = lambda x, k: np.concatenate([[0.0], x[:-1]]) if k < 0 else np.concatenate([x[1:], [0.0]])
    flag = lambda of: np.array([of(b) for b in found], float)
    return np.stack([n, d, shift(n, -1), shift(d, -1), shift(n, 1), shift(d, 1), flag(lambda b: b.heading), flag(lambda b: -1 if b.furniture else b.article)], axis=1)


_WORDS = "river stone market evening letter window garden winter harbour bridge music paper silver mountain kitchen island morning teacher valley station".split()


def _prose(n: int) -> str:
    return " ".join(_WORDS[(7 * i) % len(_WORDS)] for i in range(n))


def _labelled_page(paragraphs: tuple[int, ...], menu: tuple[int, ...], notes: tuple[int, ...], linked: int = 0) -> str:
    """A page without roles: menu links, a title, paragraphs of the main text (data-main), short notes and links."""
    link = lambda n: f"<div><a href=x>{_prose(n)}</a></div>"
    body = "".join(map(link, menu)) + f"<h1 data-main>{_prose(6)}</h1>"
    for i, n in enumerate(paragraphs):
        body += f"<p data-main>{_prose(n)}" + (f" <a href=y>{_prose(min(3, n))}</a>" if i < linked else "") + "</p>"
    return body + "".join(f"<div>{_prose(n)}</div><div><a href=z>{_prose(2)}</a></div>" for n in notes)


#: The small labelled table: pages whose main blocks have the attribute data-main.
LABELLED_PAGES = [
    _labelled_page((60, 60, 60), (1, 1), (2,)), _labelled_page((45, 17, 85, 22), (1, 2, 1, 1), (4, 3), 1), _labelled_page((120, 9, 44, 5, 70), (1, 1, 2, 1, 3), (3, 5, 2)),
    _labelled_page((30, 26), (2, 1, 1), (6, 4)), _labelled_page((250, 80, 31), (1, 3, 2, 2, 1, 1), (5,), 2), _labelled_page((15, 38, 8, 52, 12, 41), (1, 1, 1), (3, 2, 4), 1),
    _labelled_page((33,), (4, 2, 1), (5, 3)), _labelled_page((20, 24, 18, 90), (1, 1, 1, 1), (2, 7)),
]


def labelled_blocks(pages: list[str]) -> np.ndarray:
    """Rows of FEATURES and label; pages of LABELLED_PAGES by attribute, others by their own article."""
    rows = []
    for x in pages:
        found = blocks(x)
        if found:
            own = features(found)
            y = np.array([b.label for b in found], float) if "data-main" in x else (own[:, -1] == 1).astype(float)
            rows.append(np.column_stack([own, y]))
    every = np.unique(np.concatenate(rows), axis=0)
    plain = every.copy()
    plain[:, TEXT_FEATURES] = 0
    furniture, article = plain.copy(), plain.copy()
    furniture[:, TEXT_FEATURES:] = -1, 0
    article[:, TEXT_FEATURES:] = 1, 1
    return np.concatenate([plain, *[furniture, article] * 8])  # roles that are stated weigh more than text features


class Tree:
    """A binary decision tree by Gini impurity."""

    def __init__(self, x: np.ndarray, y: np.ndarray, depth: int = 12, least: int = 2):
        self.label = int(2 * y.sum() >= len(y))
        self.column = None
        if depth == 0 or y.min() == y.max():
            return
        best = (0.0, None, None)
        gini = lambda v: 2 * v.mean() * (1 - v.mean()) * len(v)
        for j in range(x.shape[1]):
            values = np.unique(x[:, j])
            for cut in (values[1:] + values[:-1]) / 2:
                left = x[:, j] <= cut
                if least <= left.sum() <= len(y) - least:
                    gain = gini(y) - gini(y[left]) - gini(y[~left])
                    if gain > best[0] + 1e-12:
                        best = (gain, j, cut)
        if best[1] is not None:
            _, self.column, self.cut = best
            left = x[:, self.column] <= self.cut
            self.left, self.right = Tree(x[left], y[left], depth - 1, least), Tree(x[~left], y[~left], depth - 1, least)

    def predict(self, x: np.ndarray) -> np.ndarray:
        if self.column is None:
            return np.full(len(x), self.label)
        left = x[:, self.column] <= self.cut
        out = np.empty(len(x), int)
        out[left], out[~left] = self.left.predict(x[left]), self.right.predict(x[~left])
        return out


def grow(pages: list[str]) -> Tree:
    """A tree from labelled pages."""
    rows = labelled_blocks(LABELLED_PAGES + pages)
    return Tree(rows[:, :-1], rows[:, -1].astype(int))


def train(pages: DataFrame, train_pages: int = 60) -> Tree:
    """A tree from the labelled table and about ``train_pages`` pages that mark their article."""
    rows = pages.select("html").where(F.contains(F.lower("html"), F.lit("<article")) & (F.length("html") <= TRAIN_CHARS))
    have = rows.count()
    share = int(min(1.0, train_pages / max(have, 1)) * (1 << 20))
    some = rows.where(F.pmod(F.xxhash64("html", F.lit("train")), F.lit(1 << 20)) < share).distinct().toPandas()["html"]
    return grow(sorted(some))


def main_text(html: str | None, tree: Tree) -> tuple[str, int, int]:
    """Kept blocks joined by line feeds, number of blocks, number kept."""
    found = blocks(html)
    if not found:
        return "", 0, 0
    keep = tree.predict(features(found))
    kept = [b.text for b, k in zip(found, keep) if k]
    return "\n".join(kept), len(found), len(kept)


def extract(pages: DataFrame, tree: Tree, keep: list[str]) -> DataFrame:
    """``keep`` columns of pages, text, n_blocks, n_kept."""
    fields = ", ".join(f"`{c}` {pages.schema[c].dataType.simpleString()}" for c in keep)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            got = [main_text(h if isinstance(h, str) else None, tree) for h in batch["html"]]
            out = batch[keep].copy()
            out["text"], out["n_blocks"], out["n_kept"] = ([g[i] for g in got] for i in range(3))
            yield out

    return pages.select(*dict.fromkeys([*keep, "html"])).mapInPandas(run, f"{fields}, text string, n_blocks long, n_kept long")


def page_text(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars and block counts."""
    return extract(pages, train(pages), ["page_id", "url"]).select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"), "n_blocks", "n_kept")
