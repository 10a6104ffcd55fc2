"""The two-sided dynamic baseline for components.

Insertions search the contracted graph both ways without ranks; every deletion inside a component
searches forward and backward from the deleted edge's ends, and this work is done for every
update even if the answer doesn't change.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkeep import delta as deltas
from graphkeep.model import Delta, Graph, delta_of
from graphkeep.operators import scc
from graphkeep.plans.iterate import cut, cut_counted, union_all


def _reach(edges: DataFrame, starts: DataFrame, a: str, b: str) -> DataFrame:
    known = [cut(starts.select("s", F.col("s").alias("id")).distinct(), "dyn")]
    n = 1
    while n:
        step = edges.join(known[-1], F.col(a) == F.col("id")).select("s", F.col(b).alias("id")).distinct()
        wave, n = cut_counted(step.join(union_all(known), ["s", "id"], "left_anti"), "dyn")
        known.append(wave)
    return union_all(known)


def apply(state: scc.SccState, delta: Delta) -> tuple[scc.SccState, DataFrame]:
    """(new state, change). Deletions first, then insertions."""
    graph = deltas.apply_edges(state.graph, delta)
    edges = cut(graph.edges, "edges")
    fresh = graph.vertices.select("id").distinct().join(state.comp.select("id"), "id", "left_anti")
    comp = state.comp.unionByName(fresh.select("id", F.col("id").alias("comp")))
    lost = scc.classify(comp, delta.deletes).where("csrc = cdst")
    hit, n = cut_counted(lost.select(F.col("csrc").alias("comp")).distinct(), "dyn-hit")
    if n:
        # Both searches from the ends of each lost edge, whether or not they turn out to be needed.
        kept = deltas.apply_edges(state.graph, Delta(delta.inserts.limit(0), delta.deletes, delta.new_vertices.limit(0))).edges
        inside = cut(scc.classify(comp, kept).where("csrc = cdst").join(hit.withColumnRenamed("comp", "csrc"), "csrc", "left_semi").select("src", "dst"), "dyn-inside")
        ahead = _reach(inside, lost.select(F.col("src").alias("s")), "src", "dst")
        broken = lost.join(ahead.select(F.col("s").alias("src"), F.col("id").alias("dst")), ["src", "dst"], "left_anti")
        fell, m = cut_counted(broken.select(F.col("csrc").alias("comp")).distinct(), "dyn-fell")
        if m:
            found = cut(scc.split_components(scc.SccState(graph, comp, state.q_edge, state.q_rank), fell, kept).select("id", "comp"), "dyn-split")
            comp = comp.join(found.select("id"), "id", "left_anti").unionByName(found)
    comp = cut(comp, "dyn-comp")
    q = cut(scc.quotient(edges, comp), "dyn-q")
    new = scc.classify(comp, delta.inserts).where("csrc <> cdst")
    heads = new.select(F.col("cdst").alias("s")).distinct()
    tails = new.select(F.col("csrc").alias("s")).distinct()
    if not new.isEmpty():
        ahead = _reach(q, heads, "csrc", "cdst").select(F.col("s").alias("head"), "id")
        back = _reach(q, tails, "cdst", "csrc").select(F.col("s").alias("tail"), "id")
        pairs = new.select(F.col("csrc").alias("tail"), F.col("cdst").alias("head")).distinct()
        on = pairs.join(ahead, "head").join(back, ["tail", "id"]).select("tail", "head", "id")
        links = cut(on.select(F.col("tail").alias("src"), F.col("id").alias("dst")).union(on.select("head", "id")).where("src <> dst").distinct(), "dyn-links")
        nodes = links.select(F.col("src").alias("id")).union(links.select("dst")).distinct()
        names = scc.weak_components(nodes, links)
        renamed = comp.join(names.select(F.col("id").alias("comp"), "wcc"), "comp", "left")
        comp = cut(renamed.select("id", F.coalesce("wcc", "comp").alias("comp")), "dyn-comp")
        q = cut(scc.quotient(edges, comp), "dyn-q")
    after = scc.SccState(Graph(graph.vertices, edges), comp, q, state.q_rank.limit(0))
    return after, scc._moves(state.comp, comp)


def insert(state: scc.SccState, src: int, dst: int) -> tuple[scc.SccState, DataFrame]:
    return apply(state, delta_of(state.graph.spark, inserts=[(src, dst)]))


def delete(state: scc.SccState, src: int, dst: int) -> tuple[scc.SccState, DataFrame]:
    return apply(state, delta_of(state.graph.spark, deletes=[(src, dst)]))
