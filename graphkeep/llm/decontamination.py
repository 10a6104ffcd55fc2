"""Benchmark decontamination by pigeonhole edit matching.

A test item of m normalized characters may occur in a document with up to k = 6 % of m edits.
It is cut into k + 1 pieces, one of which must then occur unchanged. One automaton finds all
pieces of all items in one pass over a whole text; around each hit the bit-parallel edit
distance of Myers gives the item's best occurrence, which counts if it has k edits at most.

Texts and items are normalized alike: lower case, letters and digits kept, every other run of
characters made one blank. Offsets returned count code points of the original text.

Items are scanned in blocks of a bounded number of characters, each block in one pass over all
documents, so a benchmark of any size needs bounded memory.

Defined results: null, empty and wordless texts have no hits, and such items never match; an item
too short for pieces of 8 characters gets a smaller k (0 at the least); items that repeat a text
all match; each document row is searched alone, so null ids and repeated rows pass through; of
equally good occurrences the first counts; an empty benchmark matches nothing.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import ahocorasick
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkeep.llm.common import table

ERROR_RATE = 0.06
LEAST_PIECE = 8
BLOCK_CHARS = 16_000_000
WORD = re.compile(r"[^\W_]+")


def normalized(text: str | None) -> str:
    return " ".join(WORD.findall((text or "").lower()))


def original_span(text: str, start: int, end: int) -> tuple[int, int]:
    """Where positions start to end (exclusive) of the normalized text lie in the text."""
    at, first, last = 0, None, 0
    lowered = text.lower()
    if len(lowered) != len(text):  # a few letters change their number of characters in lower case
        lowered = "".join(c if len(c.lower()) != 1 else c.lower() for c in text)
    for m in WORD.finditer(lowered):
        width = m.end() - m.start()
        if first is None and start < at + width + 1:
            first = m.start() + max(0, start - at)
        if at < end:
            last = m.start() + min(width, end - at)
        else:
            break
        at += width + 1
    return first or 0, last


def pieces(item: str, rate: float = ERROR_RATE) -> tuple[int, list[tuple[int, str]]]:
    """(k, pieces with their offsets): k + 1 nearly equal pieces that cover the item."""
    m = len(item)
    k = max(0, min(int(rate * m), m // LEAST_PIECE - 1))
    cuts = [m * i // (k + 1) for i in range(k + 2)]
    return k, [(a, item[a:b]) for a, b in zip(cuts, cuts[1:])]


def best_match(item: str, text: str, anchored: bool = False) -> tuple[int, int]:
    """(edits, end) of the substring of text closest to item: the end of the first best one.

    One column of the edit matrix is held as two bit vectors, of the steps up and of the steps
    down between neighbouring cells. A match may start anywhere, so the matrix has a top row of
    zeros; an anchored one starts where the text does, and the top row counts up.
    """
    m = len(item)
    where: dict[str, int] = {}
    for i, c in enumerate(item):
        where[c] = where.get(c, 0) | 1 << i
    full, top = (1 << m) - 1, 1 << (m - 1)
    up, down, edits = full, 0, m
    best, end = m, 0
    for j, c in enumerate(text):
        match = where.get(c, 0)
        carry = (((match & up) + up) ^ up) | match | down
        rise = down | ~(carry | up)
        fall = up & carry
        if rise & top:
            edits += 1
        elif fall & top:
            edits -= 1
            if edits < best:
                best, end = edits, j + 1
        rise = rise << 1 | anchored
        up = ((fall << 1) | ~((match | down) | rise)) & full
        down = rise & (match | down) & full
    return best, end


class ItemIndex:
    """An automaton of the pieces of a block of items."""

    def __init__(self, items: list[tuple[int, str]], rate: float = ERROR_RATE):
        self.items = [(i, t) for i, raw in items if (t := normalized(raw))]
        self.budget: list[int] = []
        found: dict[str, list[tuple[int, int]]] = {}
        for n, (_, t) in enumerate(self.items):
            k, cut = pieces(t, rate)
            self.budget.append(k)
            for offset, piece in cut:
                found.setdefault(piece, []).append((n, offset))
        self.automaton = ahocorasick.Automaton()
        for piece, places in found.items():
            self.automaton.add_word(piece, (len(piece), places))
        self.automaton.make_automaton()

    def search(self, text: str | None) -> list[tuple[int, int, int, int]]:
        """(item_id, edits, start, end) of the best occurrence of every item that occurs."""
        t = normalized(text)
        if not t or not self.items:
            return []
        starts: dict[int, list[int]] = {}
        for last, (length, places) in self.automaton.iter(t):
            for n, offset in places:
                starts.setdefault(n, []).append(last - length + 1 - offset)
        hits = []
        for n, diagonals in starts.items():
            item_id, item = self.items[n]
            k = self.budget[n]
            best: tuple[int, int, int] | None = None
            for lo, hi in _regions(sorted(set(diagonals)), len(item), k, len(t)):
                edits, end = best_match(item, t[lo:hi])
                if edits <= k and (best is None or edits < best[0]):
                    # The same distance backwards from the end gives the start.
                    _, length = best_match(item[::-1], t[lo : lo + end][::-1], anchored=True)
                    best = edits, lo + end - length, lo + end
            if best:
                hits.append((item_id, best[0], *original_span(text, best[1], best[2])))
        return sorted(hits)


def _regions(diagonals: list[int], m: int, k: int, size: int) -> Iterator[tuple[int, int]]:
    """Parts of a text around possible starts of an item, joined where they overlap by so much
    that one scan is cheaper than two."""
    lo = hi = None
    for d in diagonals:
        a, b = max(0, d - k), min(size, d + m + k)
        if hi is not None and a - lo <= m // 2:
            hi = b
        else:
            if hi is not None:
                yield lo, hi
            lo, hi = a, b
    if hi is not None:
        yield lo, hi


def blocks(items: DataFrame, block_chars: int = BLOCK_CHARS) -> Iterator[list[tuple[int, str]]]:
    """The items (item_id, text) in blocks of about block_chars characters, each collected alone."""
    usable = items.select("item_id", "text").where("text IS NOT NULL")
    chars = usable.agg(F.sum(F.length("text"))).first()[0] or 0
    count = max(1, -(-chars // block_chars))
    part = F.pmod(F.xxhash64("item_id", "text"), F.lit(count))
    for b in range(count):
        yield sorted(((r.item_id, r.text) for r in usable.where(part == b).collect()), key=str)


def find(docs: DataFrame, items: DataFrame, rate: float = ERROR_RATE, block_chars: int = BLOCK_CHARS) -> DataFrame:
    """(doc_id, item_id, edits, start, end), a row for each document and item that occurs in it."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    schema = f"doc_id {kind}, item_id {items.schema['item_id'].dataType.simpleString()}, edits int, start long, end long"
    found = None
    for block in blocks(items, block_chars):
        hits = docs.select("doc_id", "text").mapInPandas(_searcher(block, rate), schema)
        found = hits if found is None else found.unionByName(hits)
    return found


def _searcher(block: list[tuple[int, str]], rate: float):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        index = ItemIndex(block, rate)
        for batch in batches:
            rows = [(d, *h) for d, t in zip(batch["doc_id"], batch["text"]) for h in index.search(t)]
            yield pd.DataFrame(rows, columns=["doc_id", "item_id", "edits", "start", "end"])

    return run


def keep_clean(docs: DataFrame, items: DataFrame, rate: float = ERROR_RATE, block_chars: int = BLOCK_CHARS) -> DataFrame:
    """docs in which no item occurs, row by row; each block of items is one more filter over the rest."""
    kept = docs
    for block in blocks(items, block_chars):
        kept = kept.where(~_marker(block, rate)("text"))
    return kept


def _marker(block: list[tuple[int, str]], rate: float):
    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        index = ItemIndex(block, rate)
        for batch in batches:
            yield pd.Series([bool(index.search(t)) for t in batch], dtype=bool)

    return F.pandas_udf(run, "boolean")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
