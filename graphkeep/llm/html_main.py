"""Main text of web pages: the best-scoring contiguous run of words and tags.

Every word has the score of the block of text it stands in and every tag has a negative one, both
learned from labelled pages; one linear scan finds the contiguous run with the largest sum. Words
inside the run whose own score is negative (a notice or an advert between paragraphs) go. A
block's score is a sum over what surrounds it: the open elements and their names, the innermost
element, its length, its share of linked words, and the same of the blocks before and after it;
so text in elements that are named like nothing known is judged by its shape.

The sum over open elements is kept up to date as elements open and close, and open elements are
found by name, so the work grows with the page and not with its nesting.

Defined results: a null, empty or wordless page has an empty text; markup that never closes runs
to the page's end; each row is extracted alone, so null ids, repeated rows and ties pass through
(of equally good runs, the first); an empty table gives an empty result; other columns are
ignored by report() and kept by extract().
"""

from __future__ import annotations

import html as htmllib
import math
import re
from collections import defaultdict
from collections.abc import Iterable, Iterator
from functools import cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkeep.llm.html_labels import PAGES, layouts

#: Elements whose contents are never text, and comments, declarations and processing instructions.
UNSEEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<(script|style|noscript|template|textarea|select|button|svg|iframe|object)\b[^>]*>.*?(?:</\1\s*>|\Z)|<[!?][^>]*(?:>|\Z)",
    re.DOTALL | re.IGNORECASE,
)
TOKEN = re.compile(r"""<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?>(?:[^>"']|"[^"]*"|'[^']*')*)|[^>]*)>|([^<]+|<)""")
NAMES = re.compile(r"""\b(class|id|role)\s*=\s*("[^"]*"|'[^']*'|[^\s>]+)""", re.IGNORECASE)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset(
    "a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strike strong "
    "sub sup time tt u var wbr".split()
)
#: A start tag of these ends an open paragraph.
BLOCKS = frozenset(
    "address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr "
    "main menu nav ol p pre section table ul".split()
)
#: An element of the same kind that may stay open ends where the next one of the group starts.
SELF_CLOSING = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}


LISTS = ("ul", "ol", "dl", "table")
#: Upper ends of the classes of block lengths, in words.
LENGTHS = (2, 5, 10, 20, 40)
MARK = re.compile(r"(\[\[|\]\])")
#: Pages made by the rule that the weights are learned from, beside those written by hand.
MADE_PAGES = 400


class Block:
    """Texts between two tags that end a line, with what their score depends on."""

    __slots__ = ("parts", "words", "linked", "inner", "parent", "path", "path_score", "inside", "score")

    def __init__(self):
        self.parts: list[str] = []
        self.words = self.linked = self.parent = 0
        self.inner, self.path, self.path_score, self.inside, self.score = "", (), 0.0, False, 0.0

    def shape(self) -> tuple[str, str]:
        """Classes of length and of linked share."""
        n = next((str(x) for x in LENGTHS if self.words <= x), "more")
        share = self.linked / max(self.words, 1)
        return n, "none" if not share else "some" if share < 0.6 else "most"


class Weights:
    """Log-odds of features and of tags."""

    def __init__(self, feature: dict[str, float], bias: float, tag: dict[str, float]):
        self.feature, self.bias, self.tag = feature, bias, tag


class _Open:
    """The open elements: found by name, with the sum of their distinct features' weights."""

    def __init__(self, feature: dict[str, float]):
        self.feature = feature
        self.stack: list[tuple[str, tuple[str, ...]]] = []
        self.at: dict[str, list[int]] = defaultdict(list)
        self.active: dict[str, int] = {}
        self.score = 0.0
        self.blocks: list[tuple[str, int]] = [("", -1), ("body", 0)]  # with serial numbers
        self.opened = 0

    def last(self, *tags: str) -> int:
        """Place of the innermost open element of the tags; -1 if none is open."""
        return max((self.at[t][-1] for t in tags if self.at[t]), default=-1)

    def push(self, tag: str, own: tuple[str, ...]) -> None:
        self.at[tag].append(len(self.stack))
        self.stack.append((tag, own))
        if tag not in INLINE:
            self.opened += 1
            self.blocks.append((tag, self.opened))
        for f in own:
            self.active[f] = self.active.get(f, 0) + 1
            if self.active[f] == 1:
                self.score += self.feature.get(f, 0.0)

    def cut(self, place: int) -> None:
        """Closes the elements from a place on."""
        while len(self.stack) > place:
            tag, own = self.stack.pop()
            self.at[tag].pop()
            if tag not in INLINE:
                self.blocks.pop()
            for f in own:
                self.active[f] -= 1
                if not self.active[f]:
                    del self.active[f]
                    self.score -= self.feature.get(f, 0.0)


def _own(tag: str, attributes: str) -> tuple[str, ...]:
    if tag in INLINE:
        return ()
    names = [f".{x}" for _, value in NAMES.findall(attributes) for x in re.split(r"[^a-z]+", value.strip("\"'").lower()) if len(x) > 1]
    return (f"<{tag}", *names)


def parse(page: str, weights: Weights | None = None, marked: bool = False) -> list[str | Block]:
    """The page's tags and blocks in order. marked: [[ and ]] tell what is inside the main text."""
    opened = _Open(weights.feature if weights else {})
    items: list[str | Block] = []
    block, inside = Block(), False
    for m in TOKEN.finditer(UNSEEN.sub("", page)):
        if (text := m[4]) is not None:
            for part in MARK.split(text) if marked else (text,):
                if marked and part in ("[[", "]]"):
                    inside = part == "[["
                    continue
                block.parts.append(part)
                if n := len(part.split()):
                    if not block.words:
                        block.inner, block.path_score = opened.blocks[-1][0], opened.score
                        block.parent = opened.blocks[-2][1]
                        block.path = tuple(opened.active) if marked else ()
                    block.words += n
                    block.linked += n if opened.at["a"] else 0
                    block.inside = inside
            continue
        tag = m[2].lower()
        if tag not in INLINE:
            if block.words:
                items.append(block)
            block = Block()
        if m[1]:
            if (place := opened.last(tag)) >= 0:
                opened.cut(place)
        elif tag not in VOID:
            if tag in BLOCKS and (place := opened.last("p")) >= 0:
                opened.cut(place)
            elif (place := opened.last(*SELF_CLOSING.get(tag, ()))) > opened.last(*LISTS):
                opened.cut(place)
            opened.push(tag, _own(tag, m[3]))
        items.append(tag)
    if block.words:
        items.append(block)
    return items


def local_features(blocks: list[Block], i: int) -> tuple[str, ...]:
    """What a block's score depends on beside the open elements."""
    n, linked = blocks[i].shape()
    out = [f"in {blocks[i].inner}", f"words {n}", f"linked {linked}", f"words {n} linked {linked}"]
    for side, j in (("before", i - 1), ("after", i + 1)):
        if 0 <= j < len(blocks):
            n, linked = blocks[j].shape()
            kin = "sibling" if blocks[j].parent == blocks[i].parent else "other"
            out += [f"{side} {kin}", f"{side} {kin} words {n}", f"{side} {kin} linked {linked}", f"{side} {kin} in {blocks[j].inner}"]
        else:
            out.append(f"{side} nothing")
    return tuple(out)


def learn(pages: Iterable[str], steps: int = 12, penalty: float = 0.3) -> Weights:
    """Fits the weights by logistic regression (Newton steps with a ridge) of words on the features of their blocks.

    In a labelled page the main text stands between [[ and ]]. A tag's score is its log-odds of
    standing outside a main text, negated, and never above -0.05.
    """
    examples: list[tuple[tuple[str, ...], bool, int]] = []
    tags: dict[str, list[int]] = defaultdict(lambda: [1, 1])
    for page in pages:
        items = parse(page, marked=True)
        blocks = [x for x in items if isinstance(x, Block)]
        examples += [(b.path + local_features(blocks, i), b.inside, b.words) for i, b in enumerate(blocks)]
        inside = False
        for x in items:
            if isinstance(x, Block):
                inside = x.inside
            else:
                tags[x][inside] += 1
    index = {f: i for i, f in enumerate(sorted({f for e in examples for f in e[0]}))}
    x = np.ones((len(examples), len(index) + 1))
    x[:, :-1] = 0
    for row, (features, _, _) in enumerate(examples):
        x[row, [index[f] for f in features]] = 1
    y, n = np.array([e[1] for e in examples], float), np.sqrt([e[2] for e in examples])
    w, ridge = np.zeros(x.shape[1]), np.full(x.shape[1], penalty)
    ridge[-1] = 1e-6
    for _ in range(steps if examples else 0):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        curvature = (x * (n * np.maximum(p * (1 - p), 1e-4))[:, None]).T @ x + np.diag(ridge)
        w -= np.linalg.solve(curvature, x.T @ ((p - y) * n) + ridge * w)
    tag = {t: min(-0.05, 0.3 * math.log(i / o)) for t, (o, i) in tags.items()}
    return Weights({f: float(w[i]) for f, i in index.items()}, float(w[-1]), tag)


@cache
def standard_weights() -> Weights:
    """Learned from the labelled pages and those made by the rule."""
    return learn([*PAGES, *layouts(MADE_PAGES)])


def main_text(page: str | None, weights: Weights) -> str:
    """The blocks of the best run, white space within each made one blank, joined by one blank."""
    items = parse(page or "", weights)
    blocks = [x for x in items if isinstance(x, Block)]
    for i, block in enumerate(blocks):
        block.score = weights.bias + block.path_score + sum(weights.feature.get(f, 0.0) for f in local_features(blocks, i))
    best, best_from, best_to = 0.0, 0, -1
    run, start = 0.0, 0
    for i, x in enumerate(items):
        run += x.words * x.score if isinstance(x, Block) else weights.tag.get(x, -0.05)
        if run <= 0:
            run, start = 0.0, i + 1
        elif run > best:
            best, best_from, best_to = run, start, i
    kept = (x for x in items[best_from : best_to + 1] if isinstance(x, Block) and x.score > 0)
    return " ".join(x for b in kept if (x := " ".join(htmllib.unescape("".join(b.parts)).split())))


def extract(df: DataFrame, html: str = "html", output: str = "text", labelled: Iterable[str] | None = None) -> DataFrame:
    """df with the main text of its html column, never null; a column named as the output is replaced.

    labelled: pages to learn from instead of the package's own.
    """
    weights = standard_weights() if labelled is None else learn(labelled)

    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for batch in batches:
            yield pd.Series([main_text(p, weights) for p in batch], dtype=object)

    return df.withColumn(output, F.pandas_udf(run, "string")(html))


def report(pages: DataFrame) -> DataFrame:
    """One row for each page: page_id, url, its main text and the number of its code points."""
    found = extract(pages.select("page_id", "url", "html"))
    return found.select("page_id", "url", "text", F.length("text").cast("bigint").alias("n_chars"))
