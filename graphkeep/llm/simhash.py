"""SimHash near-duplicates by anchor-point covering.

A fingerprint has 64 bits, each the majority of that bit over the hashes of a text's word
shingles. To find all pairs within 4 differing bits, the 64 bits are cut into blocks, of which
one must differ in at most t = 4 // blocks bits. The anchors of a block are a covering code: the
codewords of a Hamming code on its low bits joined with any value of the rest, so each value has
a home anchor within radius 1. A fingerprint is sent to its home and to every anchor within
radius + t, as a visitor. If two values differ in t bits at most, each visits the other's home,
so comparing an anchor's residents with its residents and visitors finds every pair.

Only distinct fingerprints are compared. An anchor emits edges that connect what its comparisons
connect, not all pairs: in crowded anchors every fingerprint that is reached is set aside at
once, which makes a large group of near copies cheap. Components come from label propagation.

keep_first asks for more than near fingerprints: it also links texts whose sets of five-word
shingles have a Jaccard similarity of 0.8 or more. Candidates are texts that agree in a band of
MinHash values; only those that fingerprints haven't linked already are compared, exactly.

Defined results: a null text counts as empty; a text without words has fingerprint zero and is
linked like any other; of fewer words than a shingle the whole sequence is the shingle; rows
with a null doc_id take part, and a component of such rows alone has a null id; repeated rows
each appear; an empty table gives an empty result.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator
from functools import cache

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphkeep.llm.common import written
from graphkeep.llm.components import components

BITS = 64
SHINGLE_WORDS = 4
MAX_DIFFERENT = 4
#: Up to so many fingerprints the bits are cut into three blocks, beyond into two: then a fingerprint
#: visits more anchors, but there are 500 times as many, so that few share one.
THREE_BLOCKS = 1 << 24
#: Fingerprints that a task spreads over their anchors.
SPREAD_ROWS = 100_000
HASH_SEED = 42
#: Anchors with more rows than this are searched by setting reached fingerprints aside.
CROWDED = 256
#: Fingerprints that hold more than one part in so many of all rows are joined by broadcast.
HOT_PARTS = 1000
#: What keep_first links besides near fingerprints: sets of shingles of so many words, so similar.
COPY_WORDS = 5
COPY_JACCARD = 0.8
#: Bands and MinHash values in each: a pair at similarity 0.8 agrees in none with odds of 2 in a million.
BANDS, BAND_ROWS = 25, 4
#: Shingles that one side of a cell holds; candidates that have more are dealt to more cells.
CELL_SHINGLES = 1_000_000
#: A filter of listed rows: the bits of a block, bits that blocks have for each listed row, blocks at most (64 MB).
#: Beyond it rows share fewer bits, so more rows pass that aren't listed; the join that follows drops them.
FILTER_BITS, FILTER_SHARE, FILTER_BLOCKS = 8 * 4096, 12, 1 << 14
#: Bits that a row sets, each placed by 15 bits of a hash.
FILTER_PROBES = 4
_ODD, _ADD = np.random.default_rng(HASH_SEED).integers(0, 2**64, (2, BANDS * BAND_ROWS), np.uint64) | np.uint64(1)


def split_words(text: str | None) -> list[bytes]:
    """ASCII letters lower-cased, split at ASCII white space."""
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def shingle_hashes(w: list[bytes], words: int) -> np.ndarray:
    """A hash of each run of so many words; of fewer words, of all of them."""
    joined, digest = b" ".join(w), xxhash.xxh64_intdigest
    if len(w) <= words:
        return np.array([digest(joined, HASH_SEED)] if w else [], np.uint64)
    ends = list(itertools.accumulate([len(x) + 1 for x in w]))
    starts = [0, *ends]
    return np.fromiter(
        (digest(joined[a : b - 1], HASH_SEED) for a, b in zip(starts, ends[words - 1 :])), np.uint64, len(w) - words + 1
    )


def fingerprint(text: str | None, words: int = SHINGLE_WORDS) -> int:
    """The 64-bit SimHash of whole text: ASCII letters lower-cased, words split at ASCII white space."""
    w = split_words(text)
    if not w:
        return 0
    if len(w) <= words:
        return xxhash.xxh64_intdigest(b" ".join(w), HASH_SEED)
    hashes = shingle_hashes(w, words)
    total = np.zeros(BITS, np.int64)
    for at in range(0, len(hashes), 1 << 14):
        part = hashes[at : at + (1 << 14)]
        total += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int32)
    bits = np.packbits(2 * total > len(hashes), bitorder="little")
    return int(bits.view(np.uint64)[0])


def fingerprints(docs: DataFrame, words: int = SHINGLE_WORDS) -> DataFrame:
    """(doc_id, fp) with fp a signed 64-bit integer, for every row of docs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = np.array([fingerprint(t.as_py(), words) for t in batch.column(1)], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps)], names=["doc_id", "fp"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, fp long")


class AnchorCover:
    """Anchors of every block: homes and visits as masks that turn a value into an anchor."""

    def __init__(self, bits: int = BITS, differ: int = MAX_DIFFERENT, blocks: int = 3):
        """More blocks mean fewer visits of each fingerprint but more residents at each anchor."""
        if blocks < 2:
            raise ValueError("an anchor has to fit into a 64-bit key: two blocks at least")
        edges = [bits * i // blocks for i in range(blocks + 1)]
        self.blocks = []
        for lo, hi in itertools.pairwise(edges):
            width = hi - lo
            checks = (width + 1).bit_length() - 1  # a Hamming code of length 2 ** checks - 1 on the low bits
            code_bits = 2**checks - 1
            by_syndrome: dict[int, list[int]] = {s: [] for s in range(2**checks)}
            for weight in range(1 + differ // blocks + 1):
                for ones in itertools.combinations(range(width), weight):
                    s = 0
                    for i in ones:
                        s ^= i + 1 if i < code_bits else 0
                    home_first = weight + any(i >= code_bits for i in ones) * 0.5
                    by_syndrome[s].append((home_first, sum(1 << i for i in ones)))
            masks = {s: np.array([m for _, m in sorted(v)], np.int64) for s, v in by_syndrome.items()}
            self.blocks.append((lo, width, code_bits, masks))

    def _syndromes(self, low: np.ndarray, code_bits: int) -> np.ndarray:
        s = np.zeros(len(low), np.int64)
        for i in range(code_bits):
            s ^= np.where((low >> i) & 1, i + 1, 0)
        return s

    def rows(self, fps: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(key, fp) arrays; key is twice the anchor, plus 1 for a visitor, plus the block's number on top."""
        widest = max(width for _, width, _, _ in self.blocks)
        for number, (lo, width, code_bits, masks) in enumerate(self.blocks):
            values = ((fps.view(np.uint64) >> np.uint64(lo)) & np.uint64(2**width - 1)).view(np.int64)
            syndromes = self._syndromes(values, code_bits)
            for s, m in masks.items():
                at = np.flatnonzero(syndromes == s)
                anchors = values[at, None] ^ m[None, :]
                keys = (((number << widest) | anchors) << 1) | (np.arange(len(m)) > 0)[None, :]
                yield keys.ravel(), np.repeat(fps[at], len(m))


def _spread(batches: Iterator[pa.RecordBatch], cover: AnchorCover) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for keys, fps in cover.rows(batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64)):
            yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(fps)], names=["key", "fp"])


def _forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges that connect the same as the given ones, one less than each component's members."""
    up: dict[int, int] = {}
    kept = []
    for i, (x, y) in enumerate(zip(a.tolist(), b.tolist())):
        for v in (x, y):
            up.setdefault(v, v)
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        while up[y] != y:
            up[y] = up[up[y]]
            y = up[y]
        if x != y:
            up[max(x, y)] = min(x, y)
            kept.append(i)
    return a[kept], b[kept]


def _near_groups(key: np.ndarray, fp: np.ndarray, differ: int) -> tuple[np.ndarray, np.ndarray]:
    """Edges within each of many small anchors, sorted by key: all comparisons at once."""
    anchor = key >> 1
    first = np.flatnonzero(np.r_[True, anchor[1:] != anchor[:-1]])
    size = np.diff(np.r_[first, len(key)])
    home = (key & 1) == 0
    homes = np.flatnonzero(home)
    group = np.searchsorted(first, homes, side="right") - 1
    n = size[group]
    left = np.repeat(homes, n)
    right = np.repeat(first[group] - np.r_[0, np.cumsum(n)[:-1]], n) + np.arange(n.sum())
    near = (np.bitwise_count(fp[left] ^ fp[right]) <= differ) & (left != right)
    return fp[left[near]], fp[right[near]]


def _near_crowd(fp: np.ndarray, differ: int) -> tuple[np.ndarray, np.ndarray]:
    """Edges of one crowded anchor. Whatever a pivot reaches is set aside: it is compared later as
    a pivot, but only with what nobody has reached yet."""
    rest, out_a, out_b = np.unique(fp), [], []
    queue: list[int] = []
    while len(rest):
        if not queue:
            queue.append(int(rest[0]))
            rest = rest[1:]
        pivot = queue.pop()
        near = np.bitwise_count(rest ^ np.uint64(pivot)) <= differ
        if near.any():
            hit = rest[near]
            rest = rest[~near]
            out_a.append(np.full(len(hit), pivot, np.uint64))
            out_b.append(hit)
            queue += hit.tolist()
    if not out_a:
        return np.zeros(0, np.uint64), np.zeros(0, np.uint64)
    return np.concatenate(out_a), np.concatenate(out_b)


def _compare(batches: Iterator[pa.RecordBatch], differ: int) -> Iterator[pa.RecordBatch]:
    """Compares anchors in batches sorted by key; an anchor that a batch cuts is carried over."""

    def out(a: np.ndarray, b: np.ndarray) -> Iterator[pa.RecordBatch]:
        if len(a):
            a, b = _forest(a, b)
            yield pa.RecordBatch.from_arrays([pa.array(a.view(np.int64)), pa.array(b.view(np.int64))], names=["a", "b"])

    def whole(key: np.ndarray, fp: np.ndarray) -> Iterator[pa.RecordBatch]:
        anchor = key >> 1
        first = np.flatnonzero(np.r_[True, anchor[1:] != anchor[:-1]])
        size = np.diff(np.r_[first, len(key)])
        for f, n in zip(first[size > CROWDED].tolist(), size[size > CROWDED].tolist()):
            yield from out(*_near_crowd(fp[f : f + n], differ))
        small = np.repeat(size <= CROWDED, size)
        if small.any():
            yield from out(*_near_groups(key[small], fp[small], differ))

    held: list[tuple[np.ndarray, np.ndarray]] = []
    for batch in batches:
        key = batch.column(0).to_numpy(zero_copy_only=False)
        fp = batch.column(1).to_numpy(zero_copy_only=False).view(np.uint64)
        if not len(key):
            continue
        cut = int(np.searchsorted(key >> 1, key[-1] >> 1))
        if cut:
            parts = [*held, (key[:cut], fp[:cut])]
            yield from whole(np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts]))
            held = [(key[cut:], fp[cut:])]
        elif held and held[0][0][0] >> 1 != key[0] >> 1:
            yield from whole(np.concatenate([p[0] for p in held]), np.concatenate([p[1] for p in held]))
            held = [(key, fp)]
        else:
            held.append((key, fp))
    if held:
        yield from whole(np.concatenate([p[0] for p in held]), np.concatenate([p[1] for p in held]))


def links(distinct_fps: DataFrame, differ: int = MAX_DIFFERENT, blocks: int | None = None) -> DataFrame:
    """Edges (a, b) of distinct fingerprints (column fp) within the distance; they connect whatever all
    links connect. blocks only decides how the search is spread; by default their number does."""
    n = distinct_fps.count()
    cover = AnchorCover(BITS, differ, blocks or (3 if n <= THREE_BLOCKS else 2))
    tasks = max(distinct_fps.sparkSession.sparkContext.defaultParallelism, -(-n // SPREAD_ROWS))
    sent = distinct_fps.select("fp").repartition(tasks, "fp").mapInArrow(lambda it: _spread(it, cover), "key long, fp long")
    dealt = sent.repartition(F.shiftright("key", 1)).sortWithinPartitions("key")
    return dealt.mapInArrow(lambda it: _compare(it, differ), "a long, b long").distinct()


def near_duplicates(docs: DataFrame) -> DataFrame:
    """One row for each document: doc_id, fingerprint (16 hexadecimal digits), component_id."""
    fps = written(fingerprints(docs), "fingerprints")
    per = written(fps.groupBy("fp").agg(F.min("doc_id").alias("first_id"), F.count(F.lit(1)).alias("copies")), "fingerprint-copies")
    linked = components(links(per))
    member = linked.join(per, F.col("node") == F.col("fp"))
    # Written, so that a large component's members are spread when its one row is joined to them.
    least = written(member.groupBy("label").agg(F.min("first_id").alias("least_id")), "fingerprint-least")
    of_node = linked.join(least, "label").select(F.col("node").alias("fp"), "least_id")
    classes = per.join(of_node, "fp", "left").select("fp", "copies", F.coalesce("least_id", "first_id").alias("component_id"))
    classes = written(classes, "fingerprint-classes")
    # A fingerprint with over a thousandth of all rows is one of less than a thousand: those are
    # broadcast, so that the rows of a large group of copies stay where they are.
    total = classes.agg(F.sum("copies")).first()[0] or 0
    common = F.broadcast(classes.where(F.col("copies") * HOT_PARTS > total).drop("copies"))
    rare = classes.where(F.col("copies") * HOT_PARTS <= total).drop("copies")
    hot = fps.join(common, "fp")
    rest = fps.join(common.select("fp"), "fp", "left_anti").join(rare, "fp")
    return hot.unionByName(rest).select(
        "doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id"
    )


def band_keys(hashes: np.ndarray) -> np.ndarray:
    """A key for each band of a set's MinHash values, the band's number mixed in; none of an empty set."""
    if not len(hashes):
        return np.zeros(0, np.int64)
    least = np.full(BANDS * BAND_ROWS, 2**64 - 1, np.uint64)
    for at in range(0, len(hashes), 4096):
        least = np.minimum(least, (_ODD[:, None] * hashes[None, at : at + 4096] + _ADD[:, None]).min(axis=1))
    key = np.arange(1, BANDS + 1, dtype=np.uint64)
    for column in least.reshape(BANDS, BAND_ROWS).T:
        key = (key ^ (column >> np.uint64(29))) * np.uint64(0x9E3779B97F4A7C15) + column
    return key.view(np.int64)


def sketches(docs: DataFrame) -> DataFrame:
    """(doc_id, key, fp, whole, size, bands) of every row: hash of the text, fingerprint, hash of all words,
    five-word shingles, band keys."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps, wholes, sizes, bands = [], [], [], []
            for text in batch.column(2).to_pylist():
                w = split_words(text)
                h = np.unique(shingle_hashes(w, COPY_WORDS))
                fps.append(fingerprint(text))
                wholes.append(xxhash.xxh3_128_hexdigest(b" ".join(w)))
                sizes.append(len(h))
                bands.append(band_keys(h))
            columns = [batch.column(0), batch.column(1), pa.array(np.array(fps, np.uint64).view(np.int64)), pa.array(wholes, pa.string())]
            columns += [pa.array(sizes, pa.int64()), pa.array(bands, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "key", "fp", "whole", "size", "bands"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    named = docs.select("doc_id", _text_key().alias("key"), "text")
    return named.mapInArrow(run, f"doc_id {kind}, key string, fp long, whole string, size long, bands array<long>")


def _text_key() -> Column:
    return F.md5(F.coalesce(F.col("text"), F.lit("")))


def _shingle_sets(docs: DataFrame) -> DataFrame:
    """(whole, shingles) of every row: the sorted hashes of its five-word shingles."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            words = [split_words(t) for t in batch.column(0).to_pylist()]
            wholes = pa.array([xxhash.xxh3_128_hexdigest(b" ".join(w)) for w in words], pa.string())
            sets = [np.unique(shingle_hashes(w, COPY_WORDS)).view(np.int64) for w in words]
            yield pa.RecordBatch.from_arrays([wholes, pa.array(sets, pa.list_(pa.int64()))], names=["whole", "shingles"])

    return docs.select("text").mapInArrow(run, "whole string, shingles array<long>")


def similar_groups(labels: np.ndarray, sets: list[np.ndarray], least: float = COPY_JACCARD) -> list[tuple[int, int]]:
    """Edges between labels of which sets with that Jaccard similarity exist; what they connect is
    what all such pairs connect. Whatever shares a pivot's label by then isn't compared with it."""
    names, at = np.unique(labels, return_inverse=True)
    group, edges = np.arange(len(names)), []
    size = np.array([len(x) for x in sets])
    for i in range(len(sets) - 1):
        other = np.flatnonzero(group[at[i + 1 :]] != group[at[i]]) + i + 1
        fits = np.minimum(size[other], size[i]) >= least * np.maximum(size[other], size[i])
        for j in other[fits].tolist():
            if group[at[j]] == group[at[i]]:
                continue
            both = len(np.intersect1d(sets[i], sets[j], assume_unique=True))
            if both >= least * (size[i] + size[j] - both):
                edges.append((int(names[at[i]]), int(names[at[j]])))
                group[group == group[at[j]]] = group[at[i]]
    return edges


def _similar_in_cells(cells: pd.DataFrame) -> pd.DataFrame:
    out = []
    for _, cell in cells.groupby(["band", "i", "j"], sort=False):
        if cell["label"].iloc[0] != cell["label"].iloc[-1] or cell["label"].nunique() > 1:
            out += similar_groups(cell["label"].to_numpy(), cell["shingles"].tolist())
    return pd.DataFrame(out, columns=["a", "b"]).astype("int64")


def similar_labels(docs: DataFrame, members: DataFrame) -> DataFrame:
    """Edges (a, b) of labels that similar texts connect. members: (whole, rep, size, bands, label), a row for
    each text; rep is the id and the text's hash of one of its rows.

    Texts that are alike agree in many bands, so bands that hold the same texts, told by their number
    and two sums of hashes, are searched once.
    """
    dealt = members.select("whole", "size", "label", F.explode("bands").alias("band"))
    mixed = dealt.groupBy("band").agg(
        F.min("label").alias("lo"), F.max("label").alias("hi"), F.sum("size").alias("held"), F.count(F.lit(1)).alias("n"),
        F.bit_xor(F.xxhash64("whole")).alias("x"), F.bit_xor(F.xxhash64("whole", F.lit(1))).alias("y"),
    ).where("lo <> hi")
    mixed = mixed.groupBy("lo", "hi", "held", "n", "x", "y").agg(F.min("band").alias("band"))
    mixed = written(mixed.select("band", "held", F.ceil(F.col("held") / CELL_SHINGLES).alias("slices")), "bands")
    own = F.pmod(F.xxhash64("whole"), F.col("slices"))
    meets = F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("slices") - 1))
    cells = dealt.join(mixed.select("band", "slices"), "band").select("*", own.alias("own"), meets.alias("other"))
    cells = written(cells.select("whole", "label", "band", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j")), "cells")
    # Written, so that its size is known before texts are moved to meet it.
    reps = written(members.join(cells.select("whole").distinct(), "whole", "left_semi").select("rep.doc_id", "rep.key").distinct(), "reps")
    # By id and text, so that copies of a text are not dealt to one task.
    wanted = _rows_of(docs.select("doc_id", "text", _text_key().alias("key")), reps, "left_semi")
    sets = _shingle_sets(wanted).dropDuplicates(["whole"])
    # Small cells share a call of Python; a call holds a few times CELL_SHINGLES in all.
    total = mixed.agg(F.sum(F.col("held") * F.col("slices"))).first()[0] or 0
    calls = max(4 * docs.sparkSession.sparkContext.defaultParallelism, -(-int(total) // CELL_SHINGLES))
    call = F.pmod(F.xxhash64("band", "i", "j"), F.lit(calls).cast("bigint"))
    found = cells.join(sets, "whole").groupBy(call.alias("call")).applyInPandas(_similar_in_cells, "a long, b long")
    return written(found.distinct(), "similar")


def _filtered(rows: DataFrame, listed: DataFrame) -> tuple[DataFrame, Column]:
    """(rows with more columns, whether a row may be listed by doc_id and key). Every listed row may be, of
    the others about one in a hundred; rows stay where they are, as only the filter's blocks are broadcast."""
    blocks = min(max(1, -(-listed.count() * FILTER_SHARE // FILTER_BITS)), FILTER_BLOCKS)
    block = F.pmod(F.xxhash64("doc_id", "key"), F.lit(blocks).cast("bigint")).alias("_block")
    spread = F.xxhash64("doc_id", "key", F.lit(1))
    places = [F.shiftrightunsigned(spread, 15 * i).bitwiseAND(F.lit(FILTER_BITS - 1)) for i in range(FILTER_PROBES)]
    marks = listed.select(block, F.explode(F.array(*places)).alias("_place")).repartition("_block")
    held = written(marks.groupBy("_block").agg(F.bitmap_construct_agg("_place").alias("_bits")), "filter")
    met = rows.select("*", block).join(F.broadcast(held), "_block", "left")
    may = F.col("_bits").isNotNull()
    for place in places:
        byte = F.conv(F.hex(F.substring("_bits", F.shiftright(place, 3).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
        may = may & (F.getbit(byte, place.bitwiseAND(F.lit(7)).cast("int")) == 1)
    return met, may


def _rows_of(rows: DataFrame, listed: DataFrame, how: str) -> DataFrame:
    """The rows (with doc_id and key) that are listed by doc_id and key ("left_semi"), or the others
    ("left_anti"); listed names each once. Texts are not shuffled to meet the list, but for those that a
    filter lets pass: a semi or anti join would be moved before it by the optimizer, an outer one isn't."""
    met, may = _filtered(rows, listed)
    names = listed.select(F.col("doc_id").alias("_id"), F.col("key").alias("_key"))
    near = met.where(may).select(*rows.columns)
    exact = near.join(names, near["doc_id"].eqNullSafe(names["_id"]) & (near["key"] == names["_key"]), "left")
    if how == "left_semi":
        return exact.where("_key IS NOT NULL").select(*rows.columns)
    return exact.where("_key IS NULL").select(*rows.columns).unionByName(met.where(~may).select(*rows.columns))


def keep_first(docs: DataFrame) -> DataFrame:
    """docs with one row of each group that near fingerprints or similar shingle sets connect: that of
    the smallest doc_id, of several texts under that id the one whose hash is least, of rows that
    repeat id and text any one in a fixed order. A null doc_id comes after all others, so a group of
    rows without ids keeps one of them."""
    rows = written(sketches(docs), "sketches")
    per = written(rows.groupBy("fp").agg(F.count(F.lit(1)).alias("copies")), "fingerprints")
    linked = components(links(per)).select(F.col("node").alias("fp"), "label")
    per = written(per.join(linked, "fp", "left").select("fp", F.coalesce("label", "fp").alias("label")), "labelled")
    place = F.struct(F.col("doc_id").isNull().alias("late"), "doc_id", "key")
    texts = rows.groupBy("whole").agg(
        F.min(place).alias("rep"), F.first("fp").alias("fp"), F.first("size").alias("size"), F.first("bands").alias("bands")
    )
    members = written(texts.join(per, "fp").drop("fp"), "texts")
    merged = components(similar_labels(docs, members)).select(F.col("node").alias("label"), F.col("label").alias("root"))
    roots = per.join(merged, "label", "left").select("fp", F.coalesce("root", "label").alias("root"))
    # Rows by id and text, then the first of each group: minima, combined before they are shuffled.
    per_fp = rows.groupBy("fp").agg(F.min(place).alias("first"))
    firsts = written(per_fp.join(roots, "fp").groupBy("root").agg(F.min("first").alias("first")).select("first.doc_id", "first.key"), "firsts")
    copies = rows.groupBy("doc_id", "key").agg(F.count(F.lit(1)).alias("copies"))
    same = copies["doc_id"].eqNullSafe(firsts["doc_id"]) & (copies["key"] == firsts["key"])
    fates = copies.join(firsts.withColumn("stays", F.lit(True)), same, "left").select(copies["doc_id"], copies["key"], "copies", "stays")
    fates = written(fates.where("stays IS NULL OR copies > 1"), "fates")
    keyed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), "doc_id", _text_key().alias("key"))
    alone = _rows_of(keyed, fates, "left_anti").select("row.*")
    again = _rows_of(keyed, fates.where("stays"), "left_semi")
    once = again.groupBy("doc_id", "key").agg(F.min_by("row", F.to_json("row")).alias("row")).select("row.*")
    return alone.unionByName(once)
