"""Toxicity: votes of the nearest labelled examples by exact TF-IDF cosine.

Terms are the words of all examples, each with its weight: the logarithm of its count, times its
inverse document frequency, times its relevance, which is larger for words whose presence goes
with the label but above zero for every word. The examples' vectors lie in an inverted index cut
into blocks of BLOCK examples; every term keeps its largest weight in each block it occurs in. A
query bounds all blocks from these maxima, scores blocks from the highest bound down and stops
where no bound reaches the k-th best cosine, so the k nearest are exact. Neighbours vote with
weights that fall with distance; a monotone curve, fitted to the votes on the examples themselves
(each left out of its own vote), turns votes into probabilities. Evidence is the voters' ids.

Examples are a bounded sample: at most MAX_EXAMPLES documents of each label, in hash order, with
their whole texts; votes are weighted so that each label counts as often as among all labelled
rows. Executors count the examples' words, so texts don't travel to the driver.

Defined results: a null or empty text, or one that shares no word with any example, has no
neighbours and gets the calibrated score of such examples; without labelled rows every score is
0.5 without evidence; of equally near examples the smaller doc_id comes first; repeated rows score
alike; of an id that repeats among the labelled documents each row is an example, within the limit.
"""

from __future__ import annotations

import itertools
import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkeep.llm.common import table
from graphkeep.llm.quality import held_out, training_rows

MAX_EXAMPLES = 2000
NEIGHBOURS = 15
BLOCK = 128
#: Terms in at least one part in so many of the examples count as common.
COMMON = 16
#: Texts that are searched together.
GROUP = 64
#: A word whose presence tells nothing of the label keeps this share of the weight of one that settles it.
LEAST_RELEVANCE = 0.02
#: A word's correlation with the label counts from so many standard errors on.
STANDARD_ERRORS = 2.0
#: The correlation of a word in so few examples counts half.
RARE = 2.0
THRESHOLD = 0.3
WORD = re.compile(r"\w+")


def counts(text: str | None) -> Counter:
    """How often each word occurs in the whole text, lower-cased."""
    return Counter(WORD.findall((text or "").lower()))


def relevance(with_one: np.ndarray, with_zero: np.ndarray, ones: int, zeros: int) -> np.ndarray:
    """By word: LEAST_RELEVANCE plus what its correlation with the label exceeds chance by."""
    n, d = ones + zeros, with_one + with_zero
    spread = np.sqrt(np.maximum(d * (n - d) * float(ones) * zeros, 1.0))
    correlation = (with_one * zeros - with_zero * ones) / spread * d / (d + RARE)
    return LEAST_RELEVANCE + np.maximum(correlation - STANDARD_ERRORS / math.sqrt(max(n, 1)), 0.0)


def _ranges(start: np.ndarray, length: np.ndarray) -> np.ndarray:
    """All positions of the ranges, one after the other."""
    end = np.cumsum(length)
    return np.repeat(start - end + length, length) + np.arange(end[-1] if len(end) else 0)


class BlockMaxIndex:
    """Exact nearest neighbours by cosine among sparse unit vectors.

    A term's postings in one block are a segment. Terms in at least one part in COMMON of all
    vectors also stand in a matrix by block, so that a group of queries scores a block's common
    terms in one product; the other terms' postings are added one by one.
    """

    def __init__(self, vectors: list[tuple[np.ndarray, np.ndarray]], ids: list[int], terms: int, block: int = BLOCK):
        """vectors: (terms, weights) each, of length 1."""

        known = [t for t, _ in vectors if len(t)]
        df = np.bincount(np.concatenate(known), minlength=terms) if known else np.zeros(terms, np.int64)
        telling = (df * 32 >= len(vectors)) & (df * 4 <= len(vectors))

        def near(i: int) -> tuple:
            t, w = vectors[i]
            t, w = t[telling[t]], w[telling[t]]
            return (t[np.argsort(-w, kind="stable")[:3]].tolist(), ids[i])

        # Vectors that share their heaviest terms of middling frequency lie together: that tells
        # languages and subjects apart and keeps block maxima tight.
        order = sorted((i for i, (t, _) in enumerate(vectors) if len(t)), key=near)
        self.order = np.array(order, np.int64)
        self.ids = np.array([ids[i] for i in order], np.int64)
        self.block, self.terms = block, terms
        self.blocks = -(-len(order) // block)
        sizes = [len(vectors[i][0]) for i in order]
        term = np.concatenate([vectors[i][0] for i in order]) if order else np.zeros(0, np.int64)
        weight = np.concatenate([vectors[i][1] for i in order]) if order else np.zeros(0)
        at = np.repeat(np.arange(len(order)), sizes)
        by = np.lexsort((at, term))
        self.at, self.weight = at[by].astype(np.int32), weight[by]
        self.start = np.searchsorted(term[by], np.arange(terms + 1)).astype(np.int32)
        self.scored = 0
        self._derive()

    def __getstate__(self) -> dict:
        return {k: v for k, v in self.__dict__.items() if k not in ("segment", "segment_block", "segment_max", "first", "common", "rows", "maxima")}

    def __setstate__(self, state: dict) -> None:
        self.__dict__.update(state)
        self._derive()

    def _derive(self) -> None:
        """Segments with their maxima, and the common terms' matrices, from the postings."""
        n = len(self.ids)
        sizes = np.diff(self.start)
        term = np.repeat(np.arange(self.terms), sizes)
        cell = term * max(self.blocks, 1) + self.at // self.block
        first = np.flatnonzero(np.r_[True, cell[1:] != cell[:-1]]) if len(cell) else np.zeros(0, np.int64)
        self.segment = np.r_[first, len(cell)]
        self.segment_block = self.at[first] // self.block
        self.segment_max = np.maximum.reduceat(self.weight, first) if len(first) else np.zeros(0)
        self.first = np.searchsorted(term[first], np.arange(self.terms + 1))
        often = np.flatnonzero(sizes * COMMON >= max(n, 1))
        self.common = np.full(self.terms, -1)
        self.common[often] = np.arange(len(often))
        row = self.common[term]
        held = row >= 0
        self.rows = np.zeros((len(often), self.blocks * self.block))
        self.rows[row[held], self.at[held]] = self.weight[held]
        self.maxima = self.rows.reshape(len(often), self.blocks, self.block).max(axis=2)

    def nearest(
        self, queries: list[tuple[np.ndarray, np.ndarray]], k: int, skip: np.ndarray | None = None
    ) -> list[tuple[np.ndarray, np.ndarray]]:
        """For each query (terms, weights of length 1), (positions, cosines) of the k nearest with a
        cosine above 0, nearest first, smaller id first. skip: a position for each query that takes no part."""
        none = np.zeros(0, np.int64), np.zeros(0)
        if not self.blocks or not queries:
            return [none] * len(queries)
        size = [len(t) for t, _ in queries]
        owner = np.repeat(np.arange(len(queries)), size)
        term, weight = np.concatenate([t for t, _ in queries]), np.concatenate([w for _, w in queries])
        row = self.common[term]
        often = row >= 0
        dense = np.zeros((len(queries), len(self.rows)))
        dense[owner[often], row[often]] = weight[often]
        rare = ~often
        owner, term, weight = owner[rare], term[rare], weight[rare]
        many = self.first[term + 1] - self.first[term]
        segments = _ranges(self.first[term], many)
        owner, weight = np.repeat(owner, many), np.repeat(weight, many)
        cell = owner * self.blocks + self.segment_block[segments]
        bounds = np.bincount(cell, weight * self.segment_max[segments], minlength=len(queries) * self.blocks)
        bounds = bounds.reshape(len(queries), self.blocks) + dense @ self.maxima
        left = bounds > 0
        scores = np.zeros((len(queries), self.blocks * self.block))
        least = np.zeros(len(queries))
        rank = np.argsort(np.argsort(-bounds, axis=1, kind="stable"), axis=1)
        until = 1 + 2 * k // self.block
        while left.any():
            # The next blocks of each query by their bounds; later waves are larger.
            wave = left & (rank < until)
            until *= 8
            for b in np.flatnonzero(wave.any(axis=0)).tolist():
                who = np.flatnonzero(wave[:, b])
                span = slice(b * self.block, (b + 1) * self.block)
                scores[who, span] = dense[who] @ self.rows[:, span]
            mine = np.flatnonzero(wave.ravel()[cell])
            length = self.segment[segments[mine] + 1] - self.segment[segments[mine]]
            postings = _ranges(self.segment[segments[mine]], length)
            to = np.repeat(owner[mine] * scores.shape[1], length) + self.at[postings]
            part = np.bincount(to, np.repeat(weight[mine], length) * self.weight[postings], minlength=scores.size)
            scores += part.reshape(scores.shape)
            self.scored += int(wave.sum())
            if skip is not None:
                scores[np.arange(len(queries)), skip] = 0.0
            if k < scores.shape[1]:
                least = np.partition(scores, scores.shape[1] - k, axis=1)[:, -k]
            left &= ~wave & (bounds >= least[:, None] - 1e-12)
        out = []
        for s, low in zip(scores, least):
            hit = np.flatnonzero((s > 0) & (s >= low - 1e-12))
            cos = np.round(s[hit], 12)
            top = np.lexsort((self.ids[hit], -cos))[:k]
            out.append((hit[top], cos[top]))
        return out


def isotonic(x: np.ndarray, y: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Knots of the non-decreasing step curve that fits y best at x, by pooling adjacent violators."""
    order = np.argsort(x, kind="stable")
    pools: list[list[float]] = []  # left end, right end, weight, weighted sum
    for i in order:
        pools.append([x[i], x[i], w[i], w[i] * y[i]])
        while len(pools) > 1 and (
            pools[-2][3] * pools[-1][2] >= pools[-1][3] * pools[-2][2] or pools[-2][1] == pools[-1][0]
        ):
            last = pools.pop()
            pools[-1] = [pools[-1][0], last[1], pools[-1][2] + last[2], pools[-1][3] + last[3]]
    xs = [v for p in pools for v in (p[0], p[1])]
    ys = [v for p in pools for v in [p[3] / p[2]] * 2]
    return np.array(xs), np.array(ys)


class NearestVotes:
    """The fitted model: vocabulary, weights, index, calibration."""

    def __init__(self, examples: list[tuple[int, dict[str, int], int]], share: float | None = None):
        """examples: (doc_id, counts of words, label); share: label 1's share of all labelled rows."""
        self.k = NEIGHBOURS
        self.fitted = bool(examples)
        self.terms: dict[str, int] = {}
        if not examples:
            return
        label = np.array([y for _, _, y in examples])
        ones = int(label.sum())
        zeros = len(examples) - ones
        with_term: tuple[Counter, Counter] = (Counter(), Counter())
        for _, found, y in examples:
            with_term[y].update(found.keys())
        self.terms = {t: i for i, t in enumerate(sorted(with_term[0].keys() | with_term[1].keys()))}
        a = np.array([with_term[1][t] for t in self.terms], float)
        b = np.array([with_term[0][t] for t in self.terms], float)
        idf = np.log((1 + len(examples)) / (1 + a + b)) + 1
        self.worth = idf * relevance(a, b, ones, zeros)
        share = ones / len(examples) if share is None else share
        vote = np.where(label == 1, share / max(ones, 1), (1 - share) / max(zeros, 1))
        vote = vote / vote.mean()
        vectors = [self.vector(found) for _, found, _ in examples]
        self.index = BlockMaxIndex(vectors, [i for i, _, _ in examples], len(self.terms))
        own = self.index.order
        self.label, self.vote = label[own], vote[own]  # in the index's order
        near = [x for at in range(0, len(own), GROUP) for x in self._leave_one_out(vectors, np.arange(at, min(at + GROUP, len(own))))]
        raw = np.array([self._votes(*x) for x in near])
        self.knots = isotonic(raw, self.label.astype(float), self.vote) if len(own) else (np.zeros(1), np.zeros(1))
        none = [i for i, (t, _) in enumerate(vectors) if not len(t)]
        self.lonely = float(((vote[none] * label[none]).sum() + share) / (vote[none].sum() + 1))

    def _leave_one_out(self, vectors: list, at: np.ndarray) -> list[tuple[np.ndarray, np.ndarray]]:
        return self.index.nearest([vectors[i] for i in self.index.order[at]], self.k, at)

    def vector(self, found: dict[str, int]) -> tuple[np.ndarray, np.ndarray]:
        """(terms, weights of length 1) of the words that examples have."""
        ids = np.fromiter(map(self.terms.get, found, itertools.repeat(-1)), np.int64, len(found))
        known = ids >= 0
        ids = ids[known]
        weights = (1 + np.log(np.fromiter(found.values(), float, len(found))[known])) * self.worth[ids]
        by = np.argsort(ids)
        ids, weights = ids[by], weights[by]
        return ids, weights / (math.sqrt(weights @ weights) or 1.0)

    def _votes(self, at: np.ndarray, cos: np.ndarray) -> float:
        """The distance-weighted share of label 1 among neighbours; 0 without any."""
        w = self.vote[at] / (1.05 - np.minimum(cos, 1.0))
        return float((w * self.label[at]).sum() / w.sum()) if len(at) else 0.0

    def scores(self, texts: list[str | None]) -> list[tuple[float, list[int]]]:
        """(probability of label 1, ids of the voters, nearest first) of each text."""
        if not self.fitted:
            return [(0.5, [])] * len(texts)
        out = []
        for start in range(0, len(texts), GROUP):
            queries = [self.vector(counts(t)) for t in texts[start : start + GROUP]]
            for at, cos in self.index.nearest(queries, self.k):
                p = float(np.interp(self._votes(at, cos), *self.knots)) if len(at) else self.lonely
                out.append((p, self.index.ids[at].tolist()))
        return out


def fit(docs: DataFrame, labels: DataFrame, label: str, held: Column, limit: int = MAX_EXAMPLES) -> NearestVotes:
    """Learns from at most limit labelled documents of each class outside the held-out part."""

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            found = [counts(t) for t in batch["text"]]
            yield pd.DataFrame(
                {"doc_id": batch["doc_id"], "label": batch["label"], "words": [list(f) for f in found], "n": [list(f.values()) for f in found]}
            )

    usable = labels.where(F.col("doc_id").isNotNull() & F.col(label).isNotNull() & ~held)
    ones, total = usable.agg(F.sum(label), F.count(F.lit(1))).first()
    rows = []
    for y in (0, 1):
        sample = training_rows(docs, labels.where(F.col(label) == y), label, held, limit)
        got = sample.mapInPandas(count, "doc_id long, label int, words array<string>, n array<int>").collect()
        rows += sorted(((r.doc_id, dict(zip(r.words, r.n)), r.label) for r in got), key=lambda r: (r[0], sorted(r[1].items())))
    return NearestVotes(rows, (ones or 0) / total if total else None)


def scorer(model: NearestVotes):
    """A column function: text to struct(score, evidence)."""

    def score(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            yield pd.DataFrame(model.scores(list(batch)), columns=["score", "evidence"])

    return F.pandas_udf(score, "score double, evidence array<long>")


def report(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted and the ids of the nearest examples for every document."""
    held = held_out("doc_id", 4, 2)
    model = fit(docs, labels, "toxic", held)
    scored = docs.select("doc_id", held.alias("held_out"), scorer(model)("text").alias("s"))
    return scored.select(
        "doc_id", "held_out", "s.score", (F.col("s.score") >= THRESHOLD).cast("int").alias("predicted"), "s.evidence"
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
