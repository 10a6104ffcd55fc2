"""Neighbourhoods of nodes and of batches, directions ignored."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkeep.model import Delta, Graph
from graphkeep.plans.iterate import cut, cut_counted, union_all


def within(graph: Graph, seeds: DataFrame, d: int) -> DataFrame:
    """(id, hops) of the nodes within d hops of the seeds (column id)."""
    both = graph.edges.select("src", "dst").union(graph.edges.select("dst", "src"))
    known = [cut(graph.vertices.join(seeds.select("id").distinct(), "id", "left_semi").select("id", F.lit(0).alias("hops")), "ball")]
    for hop in range(1, d + 1):
        step = both.join(known[-1].select(F.col("id").alias("src")), "src").select(F.col("dst").alias("id")).distinct()
        wave, n = cut_counted(step.join(union_all(known).select("id"), "id", "left_anti").withColumn("hops", F.lit(hop)), "ball")
        known.append(wave)
        if not n:
            break
    return union_all(known)


def d_neighbor(graph: Graph, seeds: DataFrame, d: int) -> Graph:
    """The subgraph induced by the nodes within d hops of the seeds."""
    return graph.induced(within(graph, seeds, d).select("id"))


def endpoints(delta: Delta) -> DataFrame:
    edges = delta.inserts.union(delta.deletes)
    return edges.select(F.col("src").alias("id")).union(edges.select("dst")).distinct()


def ball(graph: Graph, delta: Delta, d: int) -> Graph:
    """The neighbourhood of a batch's endpoints."""
    return d_neighbor(graph, endpoints(delta), d)


def bfs_levels(graph: Graph, source: int) -> DataFrame:
    """(id, hops) along the edges from one node."""
    known = [cut(graph.spark.createDataFrame([(source, 0)], "id long, hops int"), "bfs")]
    n, hop = 1, 0
    while n:
        hop += 1
        step = graph.edges.join(known[-1].select(F.col("id").alias("src")), "src").select(F.col("dst").alias("id")).distinct()
        wave, n = cut_counted(step.join(union_all(known).select("id"), "id", "left_anti").withColumn("hops", F.lit(hop)), "bfs")
        known.append(wave)
    return union_all(known)
