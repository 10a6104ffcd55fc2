"""Keyword search with distinct roots: for each root the nearest node of every keyword within a bound.

State: kdist (node, kw, dist, next), one row per keyword that a node reaches within the bound;
next is the smallest successor on a shortest path, null where the node carries the keyword, so a
root determines one match. An update touches the rows around it: entries whose next chain used a
deleted edge get potential values from unaffected successors, insertions bring seeds, and both
settle together in order of distance, each entry once.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphkeep import delta as deltas
from graphkeep.model import Delta, Graph, delta_of
from graphkeep.plans.iterate import cut, cut_counted, union_all

KDIST = "node long, kw string, dist int, next long"


@dataclass(frozen=True)
class KeywordQuery:
    """Distinct keywords within bound hops. match: "label" (equal) or "token" (a word of the label)."""

    keywords: tuple[str, ...]
    bound: int
    match: str = "label"

    def __post_init__(self):
        object.__setattr__(self, "keywords", tuple(dict.fromkeys(self.keywords)))
        if self.bound < 0 or not self.keywords or self.match not in ("label", "token"):
            raise ValueError("a query has keywords, a bound of at least 0 and a known way to match")

    def size(self) -> dict[str, int]:
        return {"m": len(self.keywords), "b": self.bound}


@dataclass(frozen=True)
class KwsState:
    graph: Graph
    query: KeywordQuery
    kdist: DataFrame
    stats: dict = field(default_factory=dict)

    def answers(self) -> DataFrame:
        """(root, total) of nodes that reach every keyword within the bound."""
        return _totals(self.kdist, self.query)

    def paths(self) -> DataFrame:
        """(root, kw, dist, next): the rows of kdist that belong to roots."""
        roots = self.answers().select(F.col("root").alias("node"))
        return self.kdist.join(roots, "node", "left_semi").withColumnRenamed("node", "root")

    def aux(self) -> dict[str, DataFrame]:
        return {"kdist": self.kdist}


def _totals(kdist: DataFrame, q: KeywordQuery) -> DataFrame:
    per = kdist.groupBy(F.col("node").alias("root")).agg(F.count(F.lit(1)).alias("n"), F.sum("dist").cast("int").alias("total"))
    return per.where(F.col("n") == len(q.keywords)).select("root", "total")


def _carriers(vertices: DataFrame, q: KeywordQuery) -> DataFrame:
    """Entries of nodes that carry a keyword themselves."""
    if q.match == "label":
        hits = vertices.where(F.col("label").isin(*q.keywords)).select("id", F.col("label").alias("kw"))
    else:
        words = vertices.select("id", F.explode(F.array_distinct(F.split("label", r"\W+"))).alias("kw"))
        hits = words.where(F.col("kw").isin(*q.keywords))
    return hits.select(F.col("id").alias("node"), "kw", F.lit(0).alias("dist"), F.lit(None).cast("long").alias("next"))


def _relax(frontier: DataFrame, edges: DataFrame) -> DataFrame:
    """One hop against the edges: the best entry that each predecessor gets from the frontier."""
    step = frontier.select(F.col("node").alias("dst"), "kw", (F.col("dist") + 1).alias("dist"))
    moved = edges.join(step, "dst")
    best = moved.groupBy(F.col("src").alias("node"), "kw").agg(F.min(F.struct("dist", F.col("dst").alias("next"))).alias("b"))
    return best.select("node", "kw", "b.dist", "b.next")


def batch(graph: Graph, query: KeywordQuery) -> KwsState:
    """kdist from scratch: a backward search from all carriers, one round a hop."""
    return _extend(graph, query, cut(_carriers(graph.vertices, query), "kws"), 0)


def _extend(graph: Graph, query: KeywordQuery, known: DataFrame, reached: int) -> KwsState:
    levels, rounds = [known], 0
    for d in range(reached + 1, query.bound + 1):
        frontier = union_all(levels).where(F.col("dist") == d - 1) if d == reached + 1 else levels[-1]
        fresh = _relax(frontier, graph.edges).join(union_all(levels).select("node", "kw"), ["node", "kw"], "left_anti")
        levels.append(cut(fresh, "kws"))
        rounds += 1
        if levels[-1].isEmpty():
            break
    return KwsState(graph, query, union_all(levels), {"rounds": rounds})


def raise_bound(state: KwsState, bound: int) -> KwsState:
    """The state for a larger bound: the search goes on from the entries at the old one."""
    if bound < state.query.bound:
        raise ValueError("a smaller bound is a filter: at_bound()")
    return _extend(state.graph, replace(state.query, bound=bound), state.kdist, state.query.bound)


def at_bound(state: KwsState, bound: int) -> KwsState:
    """The state for a smaller bound; no search."""
    if bound > state.query.bound:
        raise ValueError("a larger bound needs raise_bound()")
    return KwsState(state.graph, replace(state.query, bound=bound), state.kdist.where(F.col("dist") <= bound))


def breakpoints(state: KwsState) -> DataFrame:
    """(node, kw, dist, b): where the search stopped at the bound."""
    b = state.query.bound
    return state.kdist.where(F.col("dist") == b).select("node", "kw", "dist", F.lit(b).alias("b"))


def affected(state: KwsState, deletes: DataFrame) -> DataFrame:
    """Entries (node, kw) whose next chain uses a deleted edge: at most one round a hop."""
    kd = state.kdist
    hit = deletes.select(F.col("src").alias("node"), F.col("dst").alias("next"))
    found = [cut(kd.join(hit, ["node", "next"]).select("node", "kw"), "kws-affected")]
    for _ in range(state.query.bound - 1):
        if found[-1].isEmpty():
            break
        on = found[-1].select(F.col("node").alias("next"), "kw")
        found.append(cut(kd.join(on, ["next", "kw"]).select("node", "kw"), "kws-affected"))
    return union_all(found).distinct()


def _better(a_dist: Column, a_next: Column, b_dist: Column, b_next: Column) -> Column:
    """Is entry a better than entry b, which may be absent?"""
    return b_dist.isNull() | (a_dist < b_dist) | ((a_dist == b_dist) & (a_next < b_next))


def apply(state: KwsState, delta: Delta) -> tuple[KwsState, DataFrame]:
    """(new state, change of the (root, total) answer) after a batch.

    The new state's tables are plans over the old ones and the written changes; compact() writes them.
    """
    q, old = state.query, state.kdist
    graph = deltas.apply_edges(state.graph, delta)
    edges = graph.edges
    shrinks = not delta.deletes.isEmpty()
    none = old.select("node", "kw").limit(0)
    aff = cut(affected(state, delta.deletes), "kws-affected") if shrinks else none
    carriers = _carriers(delta.new_vertices, q)
    brings = not delta.new_vertices.isEmpty()
    firm = old.join(aff, ["node", "kw"], "left_anti") if shrinks else old
    if brings:
        carriers = cut(carriers.join(old.select("node", "kw"), ["node", "kw"], "left_anti"), "kws-settled")
        firm = firm.unionByName(carriers)

    # Potential values of affected entries, and seeds from insertions; both read firm entries only.
    pending = _relax(firm, delta.inserts)
    if shrinks:
        into = aff.join(edges.withColumnRenamed("src", "node"), "node")
        supported = into.join(firm.select(F.col("node").alias("dst"), "kw", F.col("dist").alias("d")), ["dst", "kw"])
        best = supported.groupBy("node", "kw").agg(F.min(F.struct((F.col("d") + 1).alias("dist"), F.col("dst").alias("next"))).alias("b"))
        pending = pending.unionByName(best.select("node", "kw", "b.dist", "b.next"))
    pending, n_pending = cut_counted(_improving(pending.where(F.col("dist") <= q.bound), firm), "kws-pending")

    # Settle in order of distance: nothing can improve an entry once its level has come.
    settled, n_last = [carriers] if brings else [], 1 if brings else 0
    due = sorted(r.dist for r in pending.select("dist").distinct().collect()) if n_pending else []
    for d in range(1, q.bound + 1):
        waves = [pending.where(F.col("dist") == d)] if d in due else []
        waves += [_relax(settled[-1], edges)] if n_last else []
        n_last = 0
        if waves:
            best = union_all(waves).groupBy("node", "kw").agg(F.min("next").alias("next")).withColumn("dist", F.lit(d))
            if settled:
                best = best.join(union_all(settled).select("node", "kw"), ["node", "kw"], "left_anti")
            wave, n_last = cut_counted(_improving(best.select("node", "kw", "dist", "next"), firm), "kws-settled")
            settled.append(wave)
    fixed = union_all(settled) if settled else old.limit(0)
    if not settled and not shrinks:
        return KwsState(graph, q, old, {"touched": none, "affected": none}), _change(state, state, none)

    # An entry that only lost or gained an equally short way keeps its distance; its next is taken anew.
    kept = firm.join(fixed.select("node", "kw"), ["node", "kw"], "left_anti").unionByName(fixed)
    moved = aff.unionByName(fixed.select("node", "kw")).distinct()
    behind = moved.join(edges.withColumnRenamed("dst", "node"), "node").select(F.col("src").alias("node"), "kw")
    tails = delta.inserts.unionByName(delta.deletes).select(F.col("src").alias("node")).distinct()
    at_tails = kept.join(tails, "node", "left_semi").select("node", "kw")
    recheck = cut(behind.unionByName(at_tails).unionByName(moved).distinct(), "kws-touched")
    again = cut(kept.join(recheck, ["node", "kw"]).select("node", "kw", "dist", "next"), "kws-again")
    ahead = kept.select(F.col("node").alias("dst"), "kw", (F.col("dist") + 1).alias("dist"))
    nexts = (
        again.where("dist > 0").select("node", "kw", "dist")
        .join(edges.withColumnRenamed("src", "node"), "node")
        .join(ahead, ["dst", "kw", "dist"])
        .groupBy("node", "kw", "dist")
        .agg(F.min("dst").alias("next"))
    )
    nexts = cut(nexts.unionByName(again.where("dist = 0")), "kws-next")
    new = firm.join(recheck, ["node", "kw"], "left_anti").unionByName(nexts.select(*old.columns))
    after = KwsState(graph, q, new, {"touched": recheck, "affected": aff, "settled": fixed})
    return after, _change(state, after, recheck)


def compact(state: KwsState) -> KwsState:
    """The state with its tables written, so that plans don't grow from update to update."""
    graph = Graph(cut(state.graph.vertices, "vertices"), cut(state.graph.edges, "edges"))
    return KwsState(graph, state.query, cut(state.kdist, "kdist"), state.stats)


def _improving(entries: DataFrame, firm: DataFrame) -> DataFrame:
    """The entries that beat what firm holds under their key, if anything."""
    known = firm.select("node", "kw", F.col("dist").alias("fd"), F.col("next").alias("fn"))
    both = entries.join(known, ["node", "kw"], "left")
    return both.where(_better(F.col("dist"), F.col("next"), F.col("fd"), F.col("fn"))).select("node", "kw", "dist", "next")


def _change(before: KwsState, after: KwsState, touched: DataFrame) -> DataFrame:
    """Change of the answer; only nodes with touched entries can differ."""
    nodes = touched.select("node").distinct()
    old = _totals(before.kdist.join(nodes, "node", "left_semi"), before.query)
    new = _totals(after.kdist.join(nodes, "node", "left_semi"), after.query)
    return cut(deltas.diff(old, new, ["root"]), "kws-delta")


def insert(state: KwsState, src: int, dst: int, labels: dict[int, str] | None = None) -> tuple[KwsState, DataFrame]:
    """One insertion; labels names the ends that are new."""
    return apply(state, delta_of(state.graph.spark, inserts=[(src, dst)], new_vertices=list((labels or {}).items())))


def delete(state: KwsState, src: int, dst: int) -> tuple[KwsState, DataFrame]:
    return apply(state, delta_of(state.graph.spark, deletes=[(src, dst)]))


def apply_sequential(state: KwsState, updates: list[tuple[str, int, int]], labels: dict[int, str] | None = None) -> tuple[KwsState, DataFrame]:
    """The unit-at-a-time competitor: (op, src, dst) one after the other; returns the change from start to end."""
    first, labels = state, labels or {}
    for op, src, dst in updates:
        if op == "+":
            state, _ = insert(state, src, dst, {v: labels[v] for v in (src, dst) if v in labels})
        else:
            state, _ = delete(state, src, dst)
        state = compact(state)
    return state, deltas.diff(first.answers(), state.answers(), ["root"])


def matches(state: KwsState, roots: DataFrame | None = None) -> DataFrame:
    """(root, kw, dist, leaf, path): each root's way to each keyword, nodes in order, root first."""
    start = state.paths() if roots is None else state.paths().join(roots, "root", "left_semi")
    way = start.select("root", "kw", "dist", F.col("root").alias("at"), "next", F.array("root").alias("path"))
    chain = state.kdist.select(F.col("node").alias("n_node"), F.col("kw").alias("n_kw"), F.col("next").alias("n_next"))
    for _ in range(state.query.bound):
        # A chain that has ended (next is null) finds no partner and stays as it is.
        on = (F.col("next") == F.col("n_node")) & (F.col("kw") == F.col("n_kw"))
        way = way.join(chain, on, "left").select(
            "root", "kw", "dist",
            F.coalesce("next", "at").alias("at"),
            F.when(F.col("next").isNotNull(), F.col("n_next")).alias("next"),
            F.when(F.col("next").isNotNull(), F.concat("path", F.array("next"))).otherwise(F.col("path")).alias("path"),
        )
    return way.select("root", "kw", "dist", F.col("at").alias("leaf"), "path")


def trees(state: KwsState, roots: DataFrame | None = None) -> DataFrame:
    """(root, total, leaves, edges, is_tree): a match's leaf and distance by keyword, its edges, and
    whether no node has two parents in it; of the given roots (column root) only, if there are any."""
    ways = matches(state, roots)
    pairs = F.transform(
        F.sequence(F.lit(1), F.size("path") - 1),
        lambda i: F.struct(F.element_at("path", i).alias("src"), F.element_at("path", i + 1).alias("dst")),
    )
    none = F.array().cast("array<struct<src:bigint,dst:bigint>>")
    ways = ways.withColumn("e", F.when(F.size("path") > 1, pairs).otherwise(none))
    per = ways.groupBy("root").agg(
        F.sum("dist").cast("int").alias("total"),
        F.map_from_entries(F.array_sort(F.collect_list(F.struct("kw", F.struct(F.col("leaf").alias("node"), "dist"))))).alias("leaves"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_list("e")))).alias("edges"),
    )
    heads = F.transform("edges", lambda e: e["dst"])
    return per.withColumn("is_tree", F.size(F.array_distinct(heads)) == F.size(heads))


def trees_change(before: KwsState, after: KwsState) -> DataFrame:
    """Change rows of (root, total, edges, is_tree) after apply(): trees are derived anew only for roots
    that a chain of next leads from to a touched entry, at most bound hops back."""
    known = [cut(after.stats["touched"].select("node", "kw").distinct(), "kws-roots")]
    chains = before.kdist.select("node", "kw", "next").unionByName(after.kdist.select("node", "kw", "next")).where("next IS NOT NULL").distinct()
    for _ in range(after.query.bound):
        back = chains.join(known[-1].select(F.col("node").alias("next"), "kw"), ["next", "kw"]).select("node", "kw").distinct()
        known.append(cut(back.join(union_all(known), ["node", "kw"], "left_anti"), "kws-roots"))
    roots = union_all(known).select(F.col("node").alias("root")).distinct()

    def derived(state: KwsState) -> DataFrame:
        some = KwsState(state.graph, state.query, state.kdist)
        return trees(some, roots).select("root", "total", "edges", "is_tree")

    return cut(deltas.diff(derived(before), derived(after), ["root"]), "kws-trees")


def top_k(state: KwsState, k: int) -> DataFrame:
    """The k cheapest roots, ties to the smaller id."""
    return state.answers().orderBy("total", "root").limit(k)


def check(state: KwsState) -> DataFrame:
    """Entries that break an invariant: dist is 1 + the least among successors, next its smallest such one."""
    kd = state.kdist
    ahead = kd.select(F.col("node").alias("dst"), "kw", F.col("dist").alias("d"))
    best = (
        state.graph.edges.join(ahead, "dst").where(F.col("d") < state.query.bound)
        .groupBy(F.col("src").alias("node"), "kw").agg(F.min(F.struct((F.col("d") + 1).alias("dist"), F.col("dst").alias("next"))).alias("b"))
    )
    own = _carriers(state.graph.vertices, state.query)
    want = best.join(own.select("node", "kw"), ["node", "kw"], "left_anti").select("node", "kw", "b.dist", "b.next").unionByName(own)
    return kd.exceptAll(want).withColumn("side", F.lit("extra")).unionByName(want.exceptAll(kd).withColumn("side", F.lit("missing")))
