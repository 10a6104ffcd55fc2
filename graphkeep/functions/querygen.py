"""Random queries whose labels come from a graph, reproducible from a seed."""

from __future__ import annotations

import random

from pyspark.sql import functions as F

from graphkeep.functions.pattern import Pattern
from graphkeep.functions.regex import Regex
from graphkeep.model import Graph
from graphkeep.operators.kws import KeywordQuery


def labels(graph: Graph, limit: int = 1000) -> list[str]:
    """The graph's most frequent labels, the most frequent first."""
    per = graph.vertices.groupBy("label").count().orderBy(F.desc("count"), "label").limit(limit)
    return [r.label for r in per.collect()]


def kws(graph: Graph, m: int, b: int, seed: int) -> KeywordQuery:
    known = labels(graph)
    return KeywordQuery(tuple(random.Random(seed).sample(known, min(m, len(known)))), b)


def rpq(graph: Graph, size: int, n_union: int, n_star: int, seed: int) -> Regex:
    """size label occurrences joined by n_union unions and otherwise concatenations, n_star parts starred."""
    rnd, known = random.Random(seed), labels(graph)
    if n_union >= size:
        raise ValueError("an expression has less unions than labels")
    parts = [Regex("label", rnd.choice(known)) for _ in range(size)]
    kinds = ["union"] * n_union + ["concat"] * (size - 1 - n_union)
    rnd.shuffle(kinds)
    stars = n_star
    for kind in kinds:
        i = rnd.randrange(len(parts) - 1)
        joined = Regex(kind, parts=(parts[i], parts[i + 1]))
        if stars and len(parts) > 2 and rnd.random() < 0.6:
            joined, stars = Regex("star", parts=(joined,)), stars - 1
        parts[i : i + 2] = [joined]
    return parts[0]


def text(r: Regex) -> str:
    """An expression as text that parse() reads back."""
    if r.kind == "label":
        return r.label
    if r.kind == "empty":
        return "ε"
    inner = [text(p) if p.kind in ("label", "empty") else f"({text(p)})" for p in r.parts]
    return f"{inner[0]}*" if r.kind == "star" else (".", "+")[r.kind == "union"].join(inner)


def iso(graph: Graph, n_nodes: int, n_edges: int, seed: int, tries: int = 50) -> Pattern:
    """A connected pattern cut out of the graph, so that it has a match: a random walk over edges
    looked up node by node, at most tries lookups of at most 100 edges each."""
    rnd = random.Random(seed)
    first = graph.edges.orderBy(F.xxhash64("src", "dst", F.lit(seed))).limit(1).collect()
    nodes, edges = [first[0].src, first[0].dst], {(first[0].src, first[0].dst)}
    for _ in range(tries):
        if len(nodes) >= n_nodes and len(edges) >= n_edges:
            break
        at = rnd.choice(nodes)
        near = graph.edges.where((F.col("src") == at) | (F.col("dst") == at)).orderBy("src", "dst").limit(100).collect()
        for e in rnd.sample(near, len(near)):
            new = [x for x in (e.src, e.dst) if x not in nodes]
            if (e.src, e.dst) not in edges and len(edges) < n_edges and len(nodes) + len(new) <= n_nodes and e.src != e.dst:
                edges.add((e.src, e.dst))
                nodes += new
                break
    name = {v: f"n{i}" for i, v in enumerate(nodes)}
    found = dict(graph.vertices.where(F.col("id").isin(nodes)).select("id", "label").collect())
    return Pattern(tuple((name[v], found[v]) for v in nodes), tuple(sorted((name[a], name[b]) for a, b in edges)))
