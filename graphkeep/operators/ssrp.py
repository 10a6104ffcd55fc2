"""Single-source reachability to all vertices, as a path query of one source and one state."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkeep.model import Delta, Graph
from graphkeep.operators import rpq

ANY = "any"


def _unlabelled(graph: Graph) -> Graph:
    return Graph(graph.vertices.withColumn("label", F.lit(ANY)), graph.edges)


def batch(graph: Graph, source: int) -> rpq.RpqState:
    """State whose answers() are (source, v) for every v that it reaches, itself included."""
    start = graph.spark.createDataFrame([(source,)], "u long")
    return rpq.batch(_unlabelled(graph), f"{ANY}.{ANY}*", start)


def apply(state: rpq.RpqState, delta: Delta) -> tuple[rpq.RpqState, DataFrame]:
    return rpq.apply(state, Delta(delta.inserts, delta.deletes, delta.new_vertices.withColumn("label", F.lit(ANY))))


def insert(state: rpq.RpqState, src: int, dst: int, new: tuple[int, ...] = ()) -> tuple[rpq.RpqState, DataFrame]:
    return rpq.insert(state, src, dst, {v: ANY for v in new})


def delete(state: rpq.RpqState, src: int, dst: int) -> tuple[rpq.RpqState, DataFrame]:
    return rpq.delete(state, src, dst)


def reached(state: rpq.RpqState) -> DataFrame:
    return state.answers().select(F.col("v").alias("id"))
