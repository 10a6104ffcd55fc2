"""Secrets: fixed patterns, and character Markov models for random strings that no pattern names.

Two first-order character models, one of random strings and one of ordinary identifiers, are
trained from labelled samples; a long token whose log-likelihood ratio per character exceeds
the threshold is reported as kind "random". Segments between dots are tokens of their own, and of
a token that touches a pattern's span the pieces outside are scored.

Defined results: a null text counts as empty; an empty text has no spans and the hash of the
empty string; each row is scanned alone, so null ids, repeated rows and other columns pass through.
"""

from __future__ import annotations

import bisect
import hashlib
import random
import re
from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

ALPHABET = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_=-."
TOKEN_CHARS = "A-Za-z0-9+/_="
MIN_TOKEN = 20
KINDS = ("assign", "access", "hex")

ASSIGN = re.compile(
    r"""(?:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""",
    re.IGNORECASE | re.ASCII,
)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
#: A leftmost match of a run of at least 24 is a whole run, so short runs need no match.
HEX = re.compile(r"[0-9a-f]{24,}")
TOKEN = re.compile(rf"(?<![{TOKEN_CHARS}-])[{TOKEN_CHARS}-]{{{MIN_TOKEN},}}(?![{TOKEN_CHARS}-])")

#: Words of which sample identifiers are made.
WORDS = (
    "account action active address amount array assert async base batch block body buffer build button byte cache "
    "call cell change channel char check child class clean client clock close code column command config connect "
    "content context control convert copy count create current cursor data date debug decode default delete detail "
    "device dialog digest direct display document domain download driver edge edit element encode engine entry error "
    "event execute export factory field file filter find flag folder format frame function group handle hash header "
    "height history host image import index init input insert instance item iterator join keyboard label language "
    "layer layout length level library limit line link list load local lock logger login manager map match memory "
    "menu message method mode model module monitor mouse name network node number object offset option order output "
    "package page panel parent parse path pattern point policy pool position prefix print process profile property"
).split()


def sample_strings(n: int = 3000, seed: int = 7) -> list[tuple[str, bool]]:
    """Labelled samples (string, is it random), made by rules from WORDS and a fixed seed."""
    rnd = random.Random(seed)
    kinds = ("0123456789abcdef", ALPHABET[:62], ALPHABET[:64], "ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789")
    found = [("".join(rnd.choice(kinds[i % 4]) for _ in range(rnd.randint(20, 60))), True) for i in range(n)]
    for i in range(n):
        w = [rnd.choice(WORDS) for _ in range(rnd.randint(2, 7))]
        if i % 4 == 0:
            s = w[0] + "".join(x.title() for x in w[1:])
        else:
            s = ("", "_", "-", "/")[i % 4].join(x.upper() if i % 5 == 0 else x for x in w)
        found.append((s + (str(rnd.randint(1, 2030)) if i % 3 == 0 else ""), False))
    return found


class MarkovRatio:
    """Log-likelihood ratio of two first-order character models with add-one smoothing."""

    def __init__(self, samples: Iterable[tuple[str, bool]]):
        n = len(ALPHABET) + 1
        self.code = np.full(128, n - 1, np.int64)
        self.code[[ord(c) for c in ALPHABET]] = np.arange(n - 1)
        counts = np.ones((2, n, n))
        for s, is_random in samples:
            x = self._codes(s)
            np.add.at(counts[int(is_random)], (x[:-1], x[1:]), 1)
        logp = np.log(counts / counts.sum(axis=2, keepdims=True))
        self.ratio = logp[1] - logp[0]

    def _codes(self, s: str) -> np.ndarray:
        raw = np.frombuffer(s.encode("ascii", "replace"), np.uint8)
        return self.code[np.minimum(raw, 127)]

    def score(self, s: str) -> float:
        """Mean log-likelihood ratio per character pair; above 0: likelier random. 0 if too short."""
        x = self._codes(s)
        return float(self.ratio[x[:-1], x[1:]].mean()) if len(x) > 1 else 0.0


#: Between the two kinds of samples: on held-out ones the ratio of ordinary strings stays under -0.5.
THRESHOLD = 0.1


def spans(text: str, model: MarkovRatio, threshold: float = THRESHOLD) -> list[tuple[str, int, int]]:
    """All (kind, start, end) by start, then kind as listed, "random" last; end is exclusive."""
    found = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(1) - m.start(1) >= 6]
    found += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    found += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    taken: list[list[int]] = []  # disjoint and sorted
    for s, _, e in sorted(found):
        if taken and s <= taken[-1][1]:
            taken[-1][1] = max(taken[-1][1], e)
        else:
            taken.append([s, e])
    for m in TOKEN.finditer(text):
        # What patterns leave of a token is scored by pieces.
        at, i = m.start(), max(bisect.bisect_right(taken, [m.start()]) - 1, 0)
        while at < m.end():
            while i < len(taken) and taken[i][1] <= at:
                i += 1
            s, e = taken[i] if i < len(taken) else (m.end(), m.end())
            stop = min(max(s, at), m.end())
            if stop - at >= MIN_TOKEN and model.score(text[at:stop]) > threshold:
                found.append((at, 3, stop))
            at = max(e, stop)
    return [((*KINDS, "random")[k], s, e) for s, k, e in sorted(found)]


def _joined(found: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for k, s, e in found)


def masked(text: str, found: list[tuple[str, int, int]]) -> str:
    """The text with each span, or union of spans that overlap, replaced by [kind]."""
    out, at = [], 0
    for kind, s, e in found:
        if s >= at:
            out += [text[at:s], f"[{kind}]"]
        at = max(at, e)
    return "".join(out) + text[at:] if found else text


def _scanner(model: MarkovRatio, threshold: float):
    def scan(texts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for batch in texts:
            rows = []
            for t in batch:
                found = spans(t or "", model, threshold)
                base = [x for x in found if x[0] in KINDS]
                n = [sum(x[0] == k for x in base) for k in KINDS]
                rows.append((*n, hashlib.sha256(_joined(base).encode()).hexdigest(), _joined(found)))
            yield pd.DataFrame(rows, columns=["n_assign", "n_access", "n_hex", "base_sha256", "spans"])

    return F.pandas_udf(scan, "n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def report(docs: DataFrame, samples: Iterable[tuple[str, bool]] | None = None, threshold: float = THRESHOLD) -> DataFrame:
    """One row for each document: counts of the patterns' spans, their hash, and all spans."""
    scan = _scanner(MarkovRatio(samples or sample_strings()), threshold)
    return docs.select("doc_id", scan("text").alias("s")).select("doc_id", "s.*")


def redact(
    df: DataFrame, text: str = "text", samples: Iterable[tuple[str, bool]] | None = None, threshold: float = THRESHOLD
) -> DataFrame:
    """df with every secret in its text column replaced by its kind in brackets; nulls stay null."""
    model = MarkovRatio(samples or sample_strings())

    def mask(texts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for batch in texts:
            yield pd.Series([t if t is None else masked(t, spans(t, model, threshold)) for t in batch], dtype=object)

    return df.withColumn(text, F.pandas_udf(mask, "string")(text))
