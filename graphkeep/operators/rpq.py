"""Regular path queries: pairs of nodes joined by a path whose labels spell a word of a language.

State: pmark (u, v, s, dist, n_mpre), a row for each source u, node v and automaton state s that
a traversal of the product of graph and automaton reaches. dist counts the labels consumed, so a
source's own label takes the first step; n_mpre counts the predecessors one step nearer (and, at
dist 1, the start itself). The product is never built: a round joins the frontier with the edges
and the broadcast transitions. A deletion lowers counters in order of distance; entries left
without nearer predecessors get potential values from the others, and settle together with what
insertions reach, nearest first.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkeep import delta as deltas
from graphkeep.functions.regex import Nfa, Regex, build_nfa, parse
from graphkeep.model import Delta, Graph, delta_of
from graphkeep.plans.iterate import LOCAL_ROWS, cut, cut_counted, union_all

ENTRY = ["u", "v", "s"]


@dataclass(frozen=True)
class RpqState:
    graph: Graph
    regex: Regex
    nfa: Nfa
    pmark: DataFrame
    ledges: DataFrame  # edges with the label of their head
    sources: DataFrame | None = None
    stats: dict = field(default_factory=dict)

    def answers(self) -> DataFrame:
        """(u, v): pairs with an accepting state."""
        return _pairs(self.pmark, self.nfa)

    def distances(self) -> DataFrame:
        """(u, v, dist) with the fewest labels of a word that joins them."""
        return self.pmark.where(F.col("s").isin(*_finals(self.nfa))).groupBy("u", "v").agg(F.min("dist").alias("dist"))

    def aux(self) -> dict[str, DataFrame]:
        return {"pmark": self.pmark}


def _finals(nfa: Nfa) -> list[int]:
    return sorted(nfa.finals - {0}) or [-1]


def _pairs(pmark: DataFrame, nfa: Nfa) -> DataFrame:
    return pmark.where(F.col("s").isin(*_finals(nfa))).select("u", "v").distinct()


def transitions(graph: Graph, nfa: Nfa) -> DataFrame:
    """(s, label, t): as many rows as the automaton has, so it may be broadcast."""
    rows = [t for t in nfa.transitions] or [(-1, "", -1)]
    return F.broadcast(graph.spark.createDataFrame(rows, "s int, label string, t int"))


def labelled(graph: Graph, edges: DataFrame | None = None) -> DataFrame:
    """(src, dst, label of dst)."""
    heads = graph.vertices.select(F.col("id").alias("dst"), "label")
    return (graph.edges if edges is None else edges).join(heads, "dst").select("src", "dst", "label")


def product_edges(graph: Graph, nfa: Nfa, ledges: DataFrame | None = None) -> DataFrame:
    """(src, s, dst, t): the product's edges, as a plan."""
    return (labelled(graph) if ledges is None else ledges).join(transitions(graph, nfa), "label").select("src", "s", "dst", "t")


def _starts(vertices: DataFrame, graph: Graph, nfa: Nfa) -> DataFrame:
    first = transitions(graph, nfa).where("s = 0").select("label", F.col("t").alias("s"))
    return vertices.join(first, "label").select(F.col("id").alias("u"), F.col("id").alias("v"), "s", F.lit(1).alias("dist"))


def _step(frontier: DataFrame, product: DataFrame) -> DataFrame:
    """(u, v, s, dist, n): what the frontier reaches in one step, and from how many of its entries."""
    at = frontier.select("u", F.col("v").alias("src"), "s", "dist")
    moved = at.join(product, ["src", "s"]).select("u", F.col("dst").alias("v"), F.col("t").alias("s"), (F.col("dist") + 1).alias("dist"))
    return moved.groupBy("u", "v", "s").agg(F.min("dist").alias("dist"), F.count(F.lit(1)).alias("n"))


def batch(graph: Graph, regex: Regex | str, sources: DataFrame | None = None, method: str = "reduced") -> RpqState:
    """pmark from scratch; sources (column u) restricts where paths may start."""
    r = parse(regex) if isinstance(regex, str) else regex
    nfa = build_nfa(r, method)
    ledges = cut(labelled(graph), "ledges")
    product = product_edges(graph, nfa, ledges)
    vertices = graph.vertices if sources is None else graph.vertices.join(sources.select(F.col("u").alias("id")).distinct(), "id", "left_semi")
    first, n = cut_counted(_starts(vertices, graph, nfa).withColumn("n_mpre", F.lit(1).cast("bigint")), "pmark")
    levels = [first]
    while n:
        fresh = _step(levels[-1], product).join(union_all(levels).select(*ENTRY), ENTRY, "left_anti")
        level, n = cut_counted(fresh.select("u", "v", "s", "dist", F.col("n").alias("n_mpre")), "pmark", n <= LOCAL_ROWS)
        levels.append(level)
    pmark = cut(union_all(levels), "pmark")
    return RpqState(graph, r, nfa, pmark, ledges, sources, {"rounds": len(levels)})


def supports(state: RpqState) -> DataFrame:
    """(u, v, s, pv, ps, nearer): every product predecessor of an entry that its source reaches,
    and whether it is one step nearer."""
    product = product_edges(state.graph, state.nfa, state.ledges)
    of = state.pmark.select("u", F.col("v").alias("src"), "s", F.col("dist").alias("pd"))
    into = of.join(product, ["src", "s"]).select("u", F.col("dst").alias("v"), F.col("t").alias("s"), F.col("src").alias("pv"), F.col("s").alias("ps"), "pd")
    return into.join(state.pmark, ENTRY).select(*ENTRY, "pv", "ps", (F.col("pd") + 1 == F.col("dist")).alias("nearer"))


def identify_affected(state: RpqState, deletes: DataFrame) -> DataFrame:
    """(u, v, s, dist): entries that lose all nearer predecessors, found in order of distance."""
    pm, graph = state.pmark, state.graph
    gone = product_edges(graph, state.nfa, labelled(graph, deletes))
    kept = product_edges(graph, state.nfa, state.ledges.join(deletes, ["src", "dst"], "left_anti"))

    def lost_by(entries: DataFrame, product: DataFrame) -> DataFrame:
        return _step(entries, product).select(*ENTRY, "dist", F.col("n").alias("lost"))

    at = pm.select("u", F.col("v").alias("src"), "s", "dist").join(gone, ["src", "s"])
    direct = at.select("u", F.col("dst").alias("v"), F.col("t").alias("s"), (F.col("dist") + 1).alias("dist"))
    # Only a predecessor that was one step nearer counts.
    direct = direct.join(pm.select(*ENTRY, "dist"), [*ENTRY, "dist"]).groupBy(*ENTRY, "dist").agg(F.count(F.lit(1)).alias("lost"))
    direct = cut(direct, "rpq-lost")
    due = sorted(r.dist for r in direct.select("dist").distinct().collect())
    found, wave, n, d = [], None, 0, (due[0] if due else 0)
    while due and (n or any(x >= d for x in due)):
        if not n:
            d = min(x for x in due if x >= d)
        now = direct.where(F.col("dist") == d)
        if n:
            now = now.unionByName(lost_by(wave, kept))
        total = now.groupBy(*ENTRY, "dist").agg(F.sum("lost").alias("lost"))
        hit = total.join(pm.select(*ENTRY, "dist", "n_mpre"), [*ENTRY, "dist"]).where("lost >= n_mpre")
        wave, n = cut_counted(hit.select(*ENTRY, "dist"), "rpq-affected")
        found.append(wave)
        d += 1
    return union_all(found) if found else pm.select(*ENTRY, "dist").limit(0)


def potential(affected: DataFrame, firm: DataFrame, product: DataFrame) -> DataFrame:
    """(u, v, s, dist): the best that affected entries get from firm predecessors, however far those are."""
    into = affected.select("u", F.col("v").alias("dst"), F.col("s").alias("t")).join(product, ["dst", "t"])
    near = firm.select("u", F.col("v").alias("src"), "s", F.col("dist").alias("d"))
    return into.join(near, ["u", "src", "s"]).groupBy("u", F.col("dst").alias("v"), F.col("t").alias("s")).agg((F.min("d") + 1).alias("dist"))


def apply(state: RpqState, delta: Delta) -> tuple[RpqState, DataFrame]:
    """(new state, change of the pairs) after a batch."""
    old, nfa = state.pmark, state.nfa
    graph = deltas.apply_edges(state.graph, delta)
    heads = state.ledges.join(delta.deletes, ["src", "dst"], "left_anti")
    fresh = delta.inserts.distinct().join(heads.select("src", "dst"), ["src", "dst"], "left_anti")
    ledges = cut(heads.unionByName(labelled(graph, fresh)), "ledges")
    graph = Graph(graph.vertices, ledges.select("src", "dst"))
    product = product_edges(graph, nfa, ledges)
    added = product_edges(graph, nfa, labelled(graph, delta.inserts))
    removed = product_edges(graph, nfa, labelled(graph, delta.deletes))

    aff = cut(identify_affected(state, delta.deletes), "rpq-affected")
    firm = old.join(aff.select(*ENTRY), ENTRY, "left_anti").select(*ENTRY, "dist")
    brought = delta.new_vertices.join(state.graph.vertices.select("id"), "id", "left_anti")
    if state.sources is not None:
        brought = brought.join(state.sources.select(F.col("u").alias("id")), "id", "left_semi")
    starts = _starts(brought, graph, nfa)
    seeds = _step(firm, added).select(*ENTRY, "dist")
    pending = potential(aff, firm, product).unionByName(seeds).unionByName(starts)
    pending = cut(_improving(pending.groupBy(*ENTRY).agg(F.min("dist").alias("dist")), firm), "rpq-pending")
    due = sorted(r.dist for r in pending.select("dist").distinct().collect())
    settled, wave, n, d = [pending.limit(0)], None, 0, (due[0] if due else 0)
    while due and (n or any(x >= d for x in due)):
        if not n:
            d = min(x for x in due if x >= d)
        now = pending.where(F.col("dist") == d)
        if n:
            now = now.unionByName(_improving(_step(wave, product).select(*ENTRY, "dist"), firm))
        now = now.distinct().join(union_all(settled).select(*ENTRY), ENTRY, "left_anti")
        wave, n = cut_counted(now.select(*ENTRY, "dist"), "rpq-settled")
        settled.append(wave)
        d += 1
    fixed = union_all(settled)

    # Counters change for what moved, for what moved entries lead to, and at the heads of the batch.
    moved = cut(aff.select(*ENTRY).unionByName(fixed.select(*ENTRY)).distinct(), "rpq-moved")
    kept = firm.join(fixed.select(*ENTRY), ENTRY, "left_anti").unionByName(fixed)
    ahead = _reach(moved, product.unionByName(removed))
    ends = _reach(old.select(*ENTRY).unionByName(fixed.select(*ENTRY)), added.unionByName(removed))
    touched = cut(moved.unionByName(ahead).unionByName(ends).distinct(), "rpq-touched")
    left = kept.join(touched, ENTRY)
    count = _counts(left, kept, product)
    new = cut(old.join(touched, ENTRY, "left_anti").unionByName(count.select(*old.columns)), "pmark")
    after = RpqState(graph, state.regex, nfa, new, ledges, state.sources, {"affected": aff, "touched": touched, "settled": fixed})
    return after, diff(state, after, moved)


def _reach(entries: DataFrame, product: DataFrame) -> DataFrame:
    at = entries.select("u", F.col("v").alias("src"), "s")
    return at.join(product, ["src", "s"]).select("u", F.col("dst").alias("v"), F.col("t").alias("s"))


def _improving(entries: DataFrame, firm: DataFrame) -> DataFrame:
    known = firm.select(*ENTRY, F.col("dist").alias("fd"))
    return entries.join(known, ENTRY, "left").where("fd IS NULL OR dist < fd").select(*ENTRY, "dist")


def _counts(entries: DataFrame, every: DataFrame, product: DataFrame) -> DataFrame:
    """n_mpre of the entries: predecessors one step nearer, and the start at distance 1."""
    into = entries.select("u", F.col("v").alias("dst"), F.col("s").alias("t"), "dist").join(product, ["dst", "t"])
    near = every.select("u", F.col("v").alias("src"), "s", (F.col("dist") + 1).alias("dist"))
    n = into.join(near, ["u", "src", "s", "dist"]).groupBy("u", F.col("dst").alias("v"), F.col("t").alias("s")).agg(F.count(F.lit(1)).alias("n"))
    start = F.when(F.col("dist") == 1, 1).otherwise(0)
    return entries.join(n, ENTRY, "left").withColumn("n_mpre", (F.coalesce("n", F.lit(0)) + start).cast("bigint"))


def diff(before: RpqState, after: RpqState, changed: DataFrame) -> DataFrame:
    """Change of the pairs: only those of changed entries are looked at."""
    pairs = changed.select("u", "v").distinct()
    old = _pairs(before.pmark.join(pairs, ["u", "v"], "left_semi"), before.nfa)
    new = _pairs(after.pmark.join(pairs, ["u", "v"], "left_semi"), after.nfa)
    return cut(deltas.diff(old, new, ["u", "v"]), "rpq-delta")


def insert(state: RpqState, src: int, dst: int, labels: dict[int, str] | None = None) -> tuple[RpqState, DataFrame]:
    return apply(state, delta_of(state.graph.spark, inserts=[(src, dst)], new_vertices=list((labels or {}).items())))


def delete(state: RpqState, src: int, dst: int) -> tuple[RpqState, DataFrame]:
    return apply(state, delta_of(state.graph.spark, deletes=[(src, dst)]))


def apply_sequential(state: RpqState, updates: list[tuple[str, int, int]], labels: dict[int, str] | None = None) -> tuple[RpqState, DataFrame]:
    """The unit-at-a-time competitor; returns the change from start to end."""
    first, labels = state, labels or {}
    for op, src, dst in updates:
        if op == "+":
            state, _ = insert(state, src, dst, {v: labels[v] for v in (src, dst) if v in labels})
        else:
            state, _ = delete(state, src, dst)
    return state, deltas.diff(first.answers(), state.answers(), ["u", "v"])


def reachable_pairs(graph: Graph, regex: Regex | str, sources: DataFrame, targets: DataFrame) -> DataFrame:
    """(u, v) for the given sources (column u) and targets (column v) only."""
    return batch(graph, regex, sources).answers().join(targets.select("v").distinct(), "v", "left_semi").select("u", "v")


def check(state: RpqState) -> DataFrame:
    """Rows in which pmark differs from a batch run."""
    want = batch(state.graph, state.regex, state.sources).pmark
    return state.pmark.exceptAll(want).withColumn("side", F.lit("extra")).unionByName(want.exceptAll(state.pmark).withColumn("side", F.lit("missing")))
