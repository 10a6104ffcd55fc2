"""Reductions between incremental problems, and a harness that runs both sides.

A reduction maps instances, updates and output changes, so that the change for the first problem
can be read off the change for the second. Single-source reachability reduces to path queries
(label the source apart and ask for a*-shaped words from it) and to components (lead every node
back to the source: the source's component is what it reaches).
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkeep.model import Delta, Graph
from graphkeep.operators import rpq, scc, ssrp
from graphkeep.plans.iterate import cut


@dataclass(frozen=True)
class DeltaReduction:
    """f maps an instance, f_in a batch, f_out a change (with columns id, op) back."""

    name: str
    f: Callable[[Graph, int], object]
    f_in: Callable[[Delta, int], Delta]
    f_out: Callable[[object, object, DataFrame, int], DataFrame]
    apply: Callable[[object, Delta], tuple[object, DataFrame]]


def _to_rpq(graph: Graph, source: int) -> rpq.RpqState:
    label = F.when(F.col("id") == source, "alpha").otherwise("beta")
    start = graph.spark.createDataFrame([(source,)], "u long")
    return rpq.batch(Graph(graph.vertices.withColumn("label", label), graph.edges), "alpha.(alpha+beta)*", start)


def _from_rpq(before, after, change: DataFrame, source: int) -> DataFrame:
    return change.where(F.col("u") == source).select(F.col("v").alias("id"), "op")


def _rpq_in(delta: Delta, source: int) -> Delta:
    return Delta(delta.inserts, delta.deletes, delta.new_vertices.withColumn("label", F.lit("beta")))


def _to_scc(graph: Graph, source: int) -> scc.SccState:
    back = graph.vertices.where(F.col("id") != source).select(F.col("id").alias("src"), F.lit(source).cast("long").alias("dst"))
    return scc.batch(Graph(graph.vertices, graph.edges.unionByName(back).distinct()))


def _scc_in(delta: Delta, source: int) -> Delta:
    """Edges into the source are there anyway, so updates of such edges go; new nodes get theirs."""
    back = delta.new_vertices.where(F.col("id") != source).select(F.col("id").alias("src"), F.lit(source).cast("long").alias("dst"))
    inserts = delta.inserts.where(F.col("dst") != source).unionByName(back)
    return Delta(inserts.distinct(), delta.deletes.where(F.col("dst") != source), delta.new_vertices)


def _from_scc(before: scc.SccState, after: scc.SccState, change: DataFrame, source: int) -> DataFrame:
    def members(state: scc.SccState) -> DataFrame:
        own = state.comp.where(F.col("id") == source).select("comp")
        return state.comp.join(own, "comp", "left_semi").select("id")

    old, new = members(before), members(after)
    gone = old.join(new, "id", "left_anti").withColumn("op", F.lit("-"))
    return gone.unionByName(new.join(old, "id", "left_anti").withColumn("op", F.lit("+")))


TO_RPQ = DeltaReduction("ssrp to rpq", _to_rpq, _rpq_in, _from_rpq, rpq.apply)
TO_SCC = DeltaReduction("ssrp to scc", _to_scc, _scc_in, _from_scc, scc.apply)


def reduced_change(red: DeltaReduction, graph: Graph, source: int, delta: Delta) -> DataFrame:
    """(id, op): the change of what the source reaches, by way of the other problem."""
    before = red.f(graph, source)
    after, change = red.apply(before, red.f_in(delta, source))
    return cut(red.f_out(before, after, change, source).distinct(), "reduced")


def verify(red: DeltaReduction, graph: Graph, source: int, delta: Delta) -> DataFrame:
    """Rows in which the direct and the reduced change differ; empty if the reduction holds."""
    _, direct = ssrp.apply(ssrp.batch(graph, source), delta)
    direct = direct.select(F.col("v").alias("id"), "op")
    other = reduced_change(red, graph, source, delta)
    return direct.exceptAll(other).withColumn("side", F.lit("direct")).unionByName(other.exceptAll(direct).withColumn("side", F.lit("reduced")))
