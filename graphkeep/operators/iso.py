"""Subgraph isomorphism: all subgraphs, not necessarily induced, that look like a small pattern.

State: maps, one row for each label-preserving injective map of the pattern's nodes, a BIGINT
column for each. An answer is a subgraph, the same for all maps that differ by an automorphism.
Insertions start a join pipeline at each pattern edge in turn with the inserted edges there, the
edges before it from the graph without the insertions and those after it from all, so no map is
found twice; deletions drop the maps that use them, found in one pass over the maps' edges.

With induced only subgraphs count between whose nodes the graph has no further edges. Their maps
are those of all subgraphs less the ones that an edge outside the pattern spoils, so the state
keeps all maps and a deletion may bring an answer back.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphkeep import delta as deltas
from graphkeep.functions.pattern import Pattern
from graphkeep.model import Delta, Graph, delta_of
from graphkeep.plans.iterate import cut, union_all


@dataclass(frozen=True)
class IsoState:
    graph: Graph
    pattern: Pattern
    maps: DataFrame
    ledges: DataFrame  # edges with both labels
    stats: dict = field(default_factory=dict)
    induced: bool = False

    def answers(self) -> DataFrame:
        """The pattern's nodes as columns and match_key: one map for each subgraph, the least."""
        maps = unspoilt(self.maps, self.pattern, self.ledges) if self.induced else self.maps
        return subgraphs(maps, self.pattern)

    def aux(self) -> dict[str, DataFrame]:
        return {"maps": self.maps}


def labelled(graph: Graph, edges: DataFrame | None = None) -> DataFrame:
    """(src, dst, slabel, dlabel)."""
    a = graph.vertices.select(F.col("id").alias("src"), F.col("label").alias("slabel"))
    b = graph.vertices.select(F.col("id").alias("dst"), F.col("label").alias("dlabel"))
    return (graph.edges if edges is None else edges).join(a, "src").join(b, "dst").select("src", "dst", "slabel", "dlabel")


def _edge(ledges: DataFrame, p: Pattern, i: int) -> DataFrame:
    """Edges that fit pattern edge i, with its nodes' names as columns."""
    a, b = p.edges[i]
    fit = ledges
    if p.labels[a] is not None:
        fit = fit.where(F.col("slabel") == p.labels[a])
    if p.labels[b] is not None:
        fit = fit.where(F.col("dlabel") == p.labels[b])
    if a == b:
        return fit.where("src = dst").select(F.col("src").alias(a))
    return fit.where("src <> dst").select(F.col("src").alias(a), F.col("dst").alias(b))


def _distinct_from(names: list[str], new: list[str], p: Pattern) -> Column:
    """New nodes differ from those that could be the same, by label."""
    ok = F.lit(True)
    for x in new:
        for y in names:
            if x != y and (p.labels[x] is None or p.labels[y] is None or p.labels[x] == p.labels[y]):
                ok = ok & (F.col(x) != F.col(y))
    return ok


def _pipeline(p: Pattern, order: list[int], edges_at: dict[int, DataFrame]) -> DataFrame:
    """Joins the edges in order; edges_at gives the labelled edges for each pattern edge."""
    maps = _edge(edges_at[order[0]], p, order[0])
    names = list(maps.columns)
    for i in order[1:]:
        step = _edge(edges_at[i], p, i)
        shared = [c for c in step.columns if c in names]
        new = [c for c in step.columns if c not in names]
        maps = maps.join(step, shared, "inner" if new else "left_semi")
        if new:
            names += new
            maps = maps.where(_distinct_from(names, new, p))
    return maps.select(*p.labels)


def selectivity(ledges: DataFrame, p: Pattern) -> list[int]:
    """Pattern edges by the number of edges that fit, fewest first: one pass, as many counts as edges."""
    fits = []
    for a, b in p.edges:
        ok = F.lit(True)
        ok = ok & (F.col("slabel") == p.labels[a]) if p.labels[a] is not None else ok
        ok = ok & (F.col("dlabel") == p.labels[b]) if p.labels[b] is not None else ok
        fits.append(F.count(F.when(ok, 1)))
    counts = ledges.agg(*[c.alias(f"c{i}") for i, c in enumerate(fits)]).first()
    return sorted(range(len(p.edges)), key=lambda i: (counts[i], i))


def _single(vertices: DataFrame, p: Pattern) -> DataFrame:
    (name, label), = p.nodes
    fit = vertices if label is None else vertices.where(F.col("label") == label)
    return fit.select(F.col("id").alias(name))


def batch(graph: Graph, p: Pattern, induced: bool = False) -> IsoState:
    """All maps by one left-deep join pipeline that starts at the rarest pattern edge."""
    ledges = cut(labelled(graph), "ledges")
    if p.edges:
        maps = _pipeline(p, p.order(selectivity(ledges, p)[0]), dict.fromkeys(range(len(p.edges)), ledges))
    else:
        maps = _single(graph.vertices, p)
    return IsoState(graph, p, cut(maps, "iso"), ledges, {}, induced)


def unspoilt(maps: DataFrame, p: Pattern, edges: DataFrame) -> DataFrame:
    """The maps between whose nodes there is no edge but the pattern's: all pairs of a map's nodes that
    the pattern doesn't join are looked up at once."""
    pairs = [(a, b) for a in p.labels for b in p.labels if (a, b) not in p.edges]
    if not pairs:
        return maps
    spare = F.array(*[F.struct(F.col(a).alias("src"), F.col(b).alias("dst")) for a, b in pairs])
    spoilt = maps.select(*p.labels, F.explode(spare).alias("e")).select(*p.labels, "e.*").join(edges.select("src", "dst"), ["src", "dst"], "left_semi")
    return maps.join(spoilt.select(*p.labels).distinct(), list(p.labels), "left_anti")


def subgraphs(maps: DataFrame, p: Pattern) -> DataFrame:
    """One row for each subgraph: the least of its maps, and its sorted edges (or node) as match_key."""
    if p.edges:
        parts = F.array_sort(F.array(*[F.struct(F.col(a).alias("s"), F.col(b).alias("t")) for a, b in p.edges]))
        key = F.array_join(F.transform(parts, lambda e: F.concat_ws(">", e["s"].cast("string"), e["t"].cast("string"))), " ")
    else:
        key = F.col(p.nodes[0][0]).cast("string")
    least = maps.withColumn("match_key", key).groupBy("match_key").agg(F.min(F.struct(*p.labels)).alias("m"))
    return least.select("m.*", "match_key")


def edge_index(state: IsoState) -> DataFrame:
    """(match_key, src, dst): which subgraphs use an edge."""
    pairs = F.array(*[F.struct(F.col(a).alias("src"), F.col(b).alias("dst")) for a, b in state.pattern.edges])
    return state.answers().select("match_key", F.explode(F.array_distinct(pairs)).alias("e")).select("match_key", "e.*")


def _using(maps: DataFrame, p: Pattern, deletes: DataFrame) -> DataFrame:
    """The maps that use a deleted edge: one pass over their edges."""
    own = F.array(*[F.struct(F.col(a).alias("src"), F.col(b).alias("dst")) for a, b in p.edges])
    index = maps.select(*p.labels, F.explode(own).alias("e")).select(*p.labels, "e.*")
    return index.join(deletes, ["src", "dst"], "left_semi").select(*p.labels).distinct()


def apply(state: IsoState, delta: Delta) -> tuple[IsoState, DataFrame]:
    """(new state, change of the subgraphs) after a batch."""
    p = state.pattern
    graph = deltas.apply_edges(state.graph, delta)
    inserts = delta.inserts.distinct().join(state.ledges.select("src", "dst"), ["src", "dst"], "left_anti")
    ins = cut(labelled(graph, inserts), "iso-inserts")
    kept = state.ledges.join(delta.deletes, ["src", "dst"], "left_anti").select(*ins.columns)
    every = kept.unionByName(ins)
    gone = cut(_using(state.maps, p, delta.deletes), "iso-gone") if p.edges else state.maps.limit(0)
    left = state.maps.join(gone, list(p.labels), "left_anti").select(*p.labels)
    found = []
    for i in range(len(p.edges)):
        at = {j: ins if j == i else kept if j < i else every for j in range(len(p.edges))}
        found.append(_pipeline(p, p.order(i), at))
    if not p.edges:
        fresh = delta.new_vertices.join(state.graph.vertices.select("id"), "id", "left_anti")
        found.append(_single(fresh, p))
    came = cut(union_all(found), "iso-came")
    after = IsoState(graph, p, left.unionByName(came), every, {"came": came, "gone": gone}, state.induced)
    if state.induced:
        return after, cut(deltas.diff(state.answers(), after.answers(), ["match_key"]), "iso-delta")
    return after, change(came, gone, p)


def change(came: DataFrame, gone: DataFrame, p: Pattern) -> DataFrame:
    """Change rows of the subgraphs. A subgraph's maps come and go together, so each side is deduped alone."""
    a = subgraphs(gone, p).withColumn("op", F.lit("-")).withColumn("kind", F.lit("remove"))
    b = subgraphs(came, p).withColumn("op", F.lit("+")).withColumn("kind", F.lit("add"))
    return cut(a.unionByName(b), "iso-delta")


def insert(state: IsoState, src: int, dst: int, labels: dict[int, str] | None = None) -> tuple[IsoState, DataFrame]:
    return apply(state, delta_of(state.graph.spark, inserts=[(src, dst)], new_vertices=list((labels or {}).items())))


def delete(state: IsoState, src: int, dst: int) -> tuple[IsoState, DataFrame]:
    return apply(state, delta_of(state.graph.spark, deletes=[(src, dst)]))


def apply_sequential(state: IsoState, updates: list[tuple[str, int, int]], labels: dict[int, str] | None = None) -> tuple[IsoState, DataFrame]:
    first, labels = state, labels or {}
    for op, src, dst in updates:
        if op == "+":
            state, _ = insert(state, src, dst, {v: labels[v] for v in (src, dst) if v in labels})
        else:
            state, _ = delete(state, src, dst)
        # The next update reads the maps several times.
        state = IsoState(state.graph, state.pattern, cut(state.maps, "iso"), cut(state.ledges, "ledges"), {}, state.induced)
    return state, deltas.diff(first.answers(), state.answers(), ["match_key"])


#: Edges around one seed that the backtracking kernel takes at most.
SEED_EDGES = 2_000_000


def backtrack(graph: Graph, p: Pattern) -> DataFrame:
    """The state-space baseline: for every node that fits the pattern's first one, a search of its
    neighbourhood that extends a partial map node by node and looks ahead at labels and degrees."""
    if not p.edges:
        return _single(graph.vertices, p)
    order = [p.nodes[0][0]]
    while len(order) < len(p.nodes):
        near = [n for n in p.labels if n not in order and any({n, o} == set(e) for o in order for e in p.edges)]
        order.append(near[0])
    out_need = {n: sum(a == n for a, _ in p.edges) for n in p.labels}
    in_need = {n: sum(b == n for _, b in p.edges) for n in p.labels}
    ledges = cut(labelled(graph), "ledges")
    label = p.labels[order[0]]
    seeds = graph.vertices if label is None else graph.vertices.where(F.col("label") == label)
    reach = [seeds.select(F.col("id").alias("seed"), "id")]
    both = ledges.select("src", "dst").union(ledges.select("dst", "src"))
    for _ in range(p.diameter()):
        wave = reach[-1].join(both, F.col("id") == F.col("src")).select("seed", F.col("dst").alias("id"))
        reach.append(cut(union_all([*reach, wave]).distinct(), "iso-reach"))
    ball = reach[-1]
    around = ledges.join(ball.withColumnRenamed("id", "src"), "src").join(ball.select(F.col("seed").alias("s2"), F.col("id").alias("dst")), "dst").where("seed = s2")
    around = around.select("seed", "src", "dst", "slabel", "dlabel")

    def run(keys: tuple, e: pd.DataFrame) -> pd.DataFrame:
        if len(e) > SEED_EDGES:
            raise ValueError(f"{len(e)} edges around one seed; use batch()")
        out: dict[int, set[int]] = {}
        into: dict[int, set[int]] = {}
        labels: dict[int, str] = {}
        for s, t, a, b in zip(e["src"].tolist(), e["dst"].tolist(), e["slabel"], e["dlabel"]):
            out.setdefault(s, set()).add(t)
            into.setdefault(t, set()).add(s)
            labels[s], labels[t] = a, b
        found: list[list[int]] = []

        def fits(name: str, v: int, m: dict[str, int]) -> bool:
            want = p.labels[name]
            if v in m.values() or want is not None and labels.get(v) != want:
                return False
            if len(out.get(v, ())) < out_need[name] or len(into.get(v, ())) < in_need[name]:
                return False
            return all(
                (m.get(b, v if b == name else None) in out.get(m.get(a, v if a == name else None), ()))
                for a, b in p.edges
                if name in (a, b) and all(x in m or x == name for x in (a, b))
            )

        def extend(m: dict[str, int]) -> None:
            if len(m) == len(order):
                found.append([m[n] for n in p.labels])
                return
            name = order[len(m)]
            choice: set[int] | None = None
            for a, b in p.edges:
                near = into.get(m[b], set()) if a == name and b in m else out.get(m[a], set()) if b == name and a in m else None
                if near is not None:
                    choice = set(near) if choice is None else choice & near
            for v in sorted(choice or ()):
                if fits(name, v, m):
                    extend(m | {name: v})

        if fits(order[0], keys[0], {}):
            extend({order[0]: keys[0]})
        return pd.DataFrame(found, columns=list(p.labels)).astype("int64")

    return around.groupBy("seed").applyInPandas(run, ", ".join(f"{n} long" for n in p.labels))


def check(state: IsoState) -> DataFrame:
    """Maps in which the state differs from a batch run."""
    want = batch(state.graph, state.pattern).maps
    return state.maps.exceptAll(want).withColumn("side", F.lit("extra")).unionByName(want.exceptAll(state.maps).withColumn("side", F.lit("missing")))
