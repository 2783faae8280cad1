"""Main text of web pages by a maximum-scoring subsequence.

A page is a sequence of words and tags. A word's score is a weight of the element kinds it lies in, a tag's a
(negative) weight of its own; words' weights are learned from labelled pages by logistic regression, tags' weights by a
structured perceptron on the region itself. One linear scan finds the contiguous region of the highest total score: that
is what drops short texts between many tags before and after the article, marked or not. Its words become blocks: white space
inside a block is one space, blocks are joined by one line feed. What lies inside the region and scores negative
by itself (scripts, menus, forms, asides, reader comments, notices, adverts) is cut out of it.

Tags are found in one pass, and no tag walks the open elements, so time grows in proportion to the page.

Defined cases: a null or empty page gives no text; markup that never closes is closed by the end of the page; a page without any
positive word gives no text; repeated pages give the same text each.
"""

from __future__ import annotations

import functools
import html as html_module
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import pieces

# Element kinds.
BLOCKS = frozenset("address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template textarea title iframe svg math select option button noframes object canvas audio video xmp".split())
CLOSES_P = BLOCKS - {"html", "body"}
MENUS = frozenset("nav header footer aside form menu dialog fieldset label".split())
# Parts of class, id and role names that mark what is not the article.
NOT_ARTICLE = "ad ads advert advertisement adverts advertorial banner sponsor sponsored promo promotion nav navbar navigation menu sidebar side aside widget footer foot header masthead breadcrumb breadcrumbs cookie cookies consent notice notices alert modal popup overlay newsletter subscribe subscription signup login comment comments disqus respond reply replies discussion related recommended recommendations share sharing social toolbar tools pagination pager search form skip hidden complementary contentinfo".split()
ARTICLE = "article content main post entry story body text".split()
NAME = re.compile(r"[a-z]+|[A-Z][a-z]*|[A-Z]+(?![a-z])")
MARK = re.compile(r"<!--|<!\[CDATA\[|<[!?]|<(/?)([a-zA-Z][^\s/>]{0,64})")
ATTRIBUTE = re.compile(r"""(class|id|role|hidden|style|itemprop|aria-hidden)\s*(?:=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""", re.I)
WHITE = re.compile(r"\s+")

LOWEST = -0.25  # score of a word or tag at least
# Features of a word: what it lies in. Features of a tag: what kind it is.
FEATURES = ["bias", "in_raw", "in_menu", "in_marked", "in_article", "in_paragraph", "in_heading", "in_list", "in_table", "in_link", "in_head", "tag", "tag_menu", "tag_marked", "tag_inline"]
INDEX = {f: i for i, f in enumerate(FEATURES)}


class Frame:
    """An open element and what its words inherit."""

    __slots__ = ("name", "flags")

    def __init__(self, name: str, flags: frozenset):
        self.name, self.flags = name, flags


@functools.lru_cache(maxsize=100_000)
def names_of(attributes: str) -> tuple[bool, bool]:
    """(a part of the class, id or role says it is not the article, ... that it is)."""
    parts, off = set(), False
    for m in ATTRIBUTE.finditer(attributes):
        key, value = m[1].lower(), m[2] or m[3] or m[4] or ""
        if key == "hidden" or (key == "aria-hidden" and value == "true") or (key == "style" and re.search(r"display\s*:\s*none", value)):
            off = True
        elif key != "style":
            parts.update(x.lower() for x in NAME.findall(value))
    return off or not parts.isdisjoint(NOT_ARTICLE), not parts.isdisjoint(ARTICLE)


@functools.lru_cache(maxsize=20_000)
def flags_of(above: frozenset, name: str, marked: bool, good: bool) -> frozenset:
    own = set(above)
    if name in RAW:
        own.add("in_raw")
    if name in MENUS and not (name == "header" and "in_article" in above):
        own.add("in_menu")
    if marked:
        own.add("in_marked")
    if name in ("article", "main") or (good and name in BLOCKS):
        own.add("in_article")
    if name in ("p", "blockquote", "pre"):
        own.add("in_paragraph")
    if name in ("h1", "h2", "h3", "h4", "h5", "h6"):
        own.add("in_heading")
    if name in ("ul", "ol", "dl"):
        own.add("in_list")
    if name == "table":
        own.add("in_table")
    if name == "a":
        own.add("in_link")
    if name == "head":
        own.add("in_head")
    return frozenset(own)


class Tags:
    """Tags of a page in one pass: a tag ends at the first > outside quotes. Once quotes of a tag run to the end of the
    page, quotes are ignored from there on; so no character is looked at more than a few times."""

    EDGE = re.compile("[>\"']")

    def __init__(self, page: str):
        self.page, self.quotes = page, True

    def end(self, at: int) -> int:
        """Place of the > that ends the tag whose inside starts at `at`, or -1."""
        if self.quotes:
            i = at
            while m := self.EDGE.search(self.page, i):
                if m[0] == ">":
                    return m.start()
                close = self.page.find(m[0], m.end())
                if close < 0:
                    break
                i = close + 1
            self.quotes = False
        return self.page.find(">", at)


class Open:
    """Open elements, with the places of each name, so that no tag has to walk them."""

    # Elements that an end tag of a list item or table part never reaches beyond.
    WALLS = {"li": ("ul", "ol", "menu"), "dt": ("dl",), "dd": ("dl",), "tr": ("table",), "td": ("tr", "table"), "th": ("tr", "table")}
    GROUPS = {"dt": ("dt", "dd"), "dd": ("dt", "dd"), "td": ("td", "th"), "th": ("td", "th")}

    def __init__(self):
        self.frames = [Frame("", frozenset())]
        self.places: dict[str, list[int]] = {}
        self.blocks: list[int] = []

    @property
    def flags(self) -> frozenset:
        return self.frames[-1].flags

    def push(self, name: str, flags: frozenset) -> None:
        self.places.setdefault(name, []).append(len(self.frames))
        if name in BLOCKS:
            self.blocks.append(len(self.frames))
        self.frames.append(Frame(name, flags))

    def last(self, *names: str) -> int:
        """Place of the innermost of the names, 0 if none is open."""
        return max((self.places[n][-1] for n in names if self.places.get(n)), default=0)

    def cut(self, at: int) -> None:
        while len(self.frames) > at:
            name = self.frames.pop().name
            self.places[name].pop()
            if name in BLOCKS:
                self.blocks.pop()

    def close(self, name: str) -> None:
        at = self.last(name)
        # an end tag of an inline element doesn't close blocks, one of a block closes what is open in it
        if at and (name in BLOCKS or not (self.blocks and self.blocks[-1] > at)):
            self.cut(at)

    def before(self, name: str) -> None:
        """Close what a start tag of this name closes."""
        if name in CLOSES_P:
            at = self.last("p")
            if at and self.last("table", "div", "section", "article") < at:
                self.cut(at)
        if name in self.WALLS:
            at = self.last(*self.GROUPS.get(name, (name,)))
            if at and self.last(*self.WALLS[name]) < at:
                self.cut(at)
        if name == "body":
            at = self.last("head")
            if at:
                self.cut(at)


def tokens(page: str) -> Iterator[tuple[str, str, frozenset]]:
    """("text", characters, flags of its place), ("block", "", flags) at block edges, ("tag", name, flags) at others."""
    open_, tags, raw_ends = Open(), Tags(page), {}
    at, n, start = 0, len(page), 0  # start: of the text that is not yet given out
    while at < n:
        here = page.find("<", at)
        if here < 0:
            break
        m = MARK.match(page, here)
        if m is None:
            at = here + 1
            continue
        if m[2] is None:
            shut, width = ("-->", 3) if m[0] == "<!--" else ("]]>", 3) if m[0] == "<![CDATA[" else (">", 1)
            end = page.find(shut, m.end())
            stop = end + width if end >= 0 else n
        else:
            end = tags.end(m.end())
            if end < 0:
                break  # no tag ends any more: the rest is text
            stop = end + 1
        if here > start:
            yield "text", page[start:here], open_.flags
        at = start = stop
        if m[2] is None:
            continue
        name = m[2].lower()
        kind = "block" if name in BLOCKS else "tag"
        if m[1]:
            open_.close(name)
            yield kind, name, open_.flags
            continue
        inside = page[m.end() : end]
        open_.before(name)
        marked, good = names_of(inside) if inside else (False, False)
        if name in ("html", "body"):
            marked = False
        flags = flags_of(open_.flags, name, marked, good)
        yield kind, name, flags
        if name in VOID or inside.endswith("/") and name not in BLOCKS and name not in RAW:
            continue
        if name in RAW:
            # an end tag that is missing once is missing for good
            found = re.compile(rf"</{re.escape(name)}\s*>", re.I).search(page, at) if raw_ends.get(name, True) else None
            raw_ends[name] = found is not None
            at = start = found.end() if found else n
            continue
        open_.push(name, flags)
    if start < n:
        yield "text", page[start:], open_.flags


def parts(page: str) -> tuple[list[str], np.ndarray, np.ndarray, list[int]]:
    """(texts, their words, features of each text or tag in page order, block number of each text and line break; -1 for other tags)."""
    texts, count, rows, block = [], [], [], []
    number = 0
    for kind, x, flags in tokens(page):
        if kind == "text":
            plain = html_module.unescape(x)
            words = len(plain.split())
            if not words and not plain:
                continue
            texts.append(plain)
            count.append(words)
            rows.append(("bias", flags))
            block.append(number)
        else:
            number += kind == "block"
            texts.append(" " if x == "br" else "")
            count.append(1)
            rows.append(("tag" if kind == "block" else "tag_inline", flags))
            block.append(number if x == "br" else -1)
    return texts, np.array(count, float), rows, block


def weight(row: tuple[str, frozenset], w: np.ndarray) -> float:
    """Score of one word of a text, or of one tag."""
    kind, flags = row
    if kind == "bias":
        return float(w[0] + sum(w[INDEX[f]] for f in flags))
    bad = "in_menu" in flags or "in_raw" in flags
    return float(w[INDEX[kind]] + (w[INDEX["tag_menu"]] if bad else 0) + (w[INDEX["tag_marked"]] if "in_marked" in flags else 0))


def best_region(scores: list[float]) -> tuple[int, int]:
    """Start and end (exclusive) of the contiguous stretch of the highest total, the first of equals; (0, 0) if none is positive."""
    best, region, total, start = 0.0, (0, 0), 0.0, 0
    for i, s in enumerate(scores):
        if total <= 0:
            total, start = 0.0, i
        total += s
        if total > best:
            best, region = total, (start, i + 1)
    return region


class Extractor:
    def __init__(self, weights: np.ndarray):
        self.w = weights
        self.cache: dict[tuple[str, frozenset], float] = {}

    def score(self, row: tuple[str, frozenset]) -> float:
        s = self.cache.get(row)
        if s is None:
            # a long advert inside an article must not outweigh the rest of it
            s = self.cache[row] = max(LOWEST, weight(row, self.w))
        return s

    def scores(self, count: np.ndarray, rows: list) -> list[float]:
        """Of each text, by its words, and of each tag."""
        return [self.score(r) * c for r, c in zip(rows, count.tolist(), strict=True)]

    def text(self, page: str | None, region: bool = True) -> str:
        """The main text; without `region`, all that scores positive anywhere on the page."""
        if not page:
            return ""
        texts, count, rows, block = parts(page)
        each = [self.score(r) for r in rows]
        start, end = best_region(self.scores(count, rows)) if region else (0, len(rows))
        blocks: dict[int, list[str]] = {}
        for i in range(start, end):
            if block[i] >= 0 and (each[i] > 0 or rows[i][0] != "bias"):
                blocks.setdefault(block[i], []).append(texts[i])
        out = [WHITE.sub(" ", "".join(x)).strip() for x in blocks.values()]
        return "\n".join(x for x in out if x)


def counted(texts: list[str], count: np.ndarray, rows: list, start: int, end: int) -> np.ndarray:
    """Sum of the features of a stretch, words counted by their number."""
    out = np.zeros(len(FEATURES))
    for i in range(start, end):
        kind, flags = rows[i]
        if kind == "bias":
            out[0] += count[i]
            for f in flags:
                out[INDEX[f]] += count[i]
        else:
            out[INDEX[kind]] += 1
            out[INDEX["tag_menu"]] += "in_menu" in flags or "in_raw" in flags
            out[INDEX["tag_marked"]] += "in_marked" in flags
    return out


TAGS = [INDEX[f] for f in ("tag", "tag_inline", "tag_menu", "tag_marked")]


def train(labelled: list[tuple[str, set[str]]], steps: int = 400, rate: float = 0.5, rounds: int = 30) -> Extractor:
    """Weights from pages with the set of their article words.

    Words: logistic regression on what they lie in. Tags: a structured perceptron on the region itself; where the best region
    of a page is not its article, tags of the region that should not be in it lose weight and those that
    should gain some, and the weights of all rounds are averaged. Tags stay negative.
    """
    x, y, n, pages = [], [], [], []
    for page, article in labelled:
        texts, count, rows, _ = parts(page)
        good = [bool(c) and sum(w in article for w in t.split()) / c > 0.5 if r[0] == "bias" else False for t, r, c in zip(texts, rows, count.tolist(), strict=True)]
        for i, (kind, flags) in enumerate(rows):
            if kind == "bias" and count[i]:
                v = np.zeros(len(FEATURES))
                v[0] = 1
                for f in flags:
                    v[INDEX[f]] = 1
                x.append(v)
                y.append(good[i])
                n.append(np.sqrt(count[i]))
        if any(good):
            at = np.flatnonzero(good)
            pages.append((texts, count, rows, int(at[0]), int(at[-1]) + 1))
    x, y, n = np.array(x), np.array(y, float), np.array(n)
    w = np.zeros(len(FEATURES))
    for _ in range(steps):
        p = 1 / (1 + np.exp(-x @ w))
        w += rate * (x.T @ (n * (y - p)) / n.sum() * 4 - 0.002 * w)
    w[TAGS] = -0.1
    total = np.zeros(len(TAGS))
    for step in range(rounds):
        for texts, count, rows, start, end in pages:
            own = Extractor(w)
            a, b = best_region(own.scores(count, rows))
            gap = counted(texts, count, rows, start, end) - counted(texts, count, rows, a, b)
            w[TAGS] = np.clip(w[TAGS] + 0.05 / (1 + step) * gap[TAGS] / max(1.0, np.abs(gap[TAGS]).max()), -3, -0.02)
        total += w[TAGS]
    w[TAGS] = total / rounds
    return Extractor(w)


@functools.lru_cache(maxsize=1)
def default_extractor() -> Extractor:
    from .html_labelled import PAGES

    return train([(page, set(article.split())) for page, article in PAGES])


def extract(pages: DataFrame, extractor: Extractor | None = None) -> DataFrame:
    """The op2 contract: page_id, url, text, n_chars."""
    shared = pages.sparkSession.sparkContext.broadcast(extractor or default_extractor())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches, "html"):
            texts = [shared.value.text(x) for x in part.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return pages.select("page_id", "url", "html").mapInArrow(run, "page_id long, url string, text string, n_chars long")
