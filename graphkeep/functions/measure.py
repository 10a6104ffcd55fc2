"""Cost measures: changed input and output, affected area, neighbourhoods, query size."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkeep.model import Delta, Graph
from graphkeep.plans.iterate import union_all
from graphkeep.plans.locality import ball


def size(graph: Graph) -> int:
    """|G|: vertices and edges."""
    return graph.vertices.count() + graph.edges.count()


def changed(delta: Delta, change: DataFrame) -> dict[str, int]:
    """|dG|, |dO| and their sum."""
    d_g, d_o = delta.inserts.count() + delta.deletes.count(), change.count()
    return {"delta_g": d_g, "delta_o": d_o, "changed": d_g + d_o}


def aff(before: dict[str, DataFrame], after: dict[str, DataFrame]) -> DataFrame:
    """(kind, n): auxiliary rows that differ between two states, by table."""
    rows = []
    for kind, old in before.items():
        new = after[kind].select(*old.columns)
        both = old.exceptAll(new).unionByName(new.exceptAll(old))
        rows.append(both.agg(F.count(F.lit(1)).alias("n")).select(F.lit(kind).alias("kind"), "n"))
    return union_all(rows)


def ball_size(graph: Graph, delta: Delta, d: int) -> DataFrame:
    """(nodes, edges) of the d-neighbourhood of a batch."""
    b = ball(graph, delta, d)
    return b.vertices.agg(F.count(F.lit(1)).alias("nodes")).crossJoin(b.edges.agg(F.count(F.lit(1)).alias("edges")))


def locality_report(graph: Graph, delta: Delta, touched: DataFrame, node: str, radii: list[int]) -> DataFrame:
    """(d, nodes, touched_inside, touched): how many touched nodes lie within d hops of the batch.

    A localizable algorithm touches none outside the radius that its query sets.
    """
    nodes = touched.select(F.col(node).alias("id")).distinct()
    rows = []
    for d in radii:
        near = ball(graph, delta, d).vertices.select("id")
        inside = nodes.join(near, "id", "left_semi")
        rows.append(
            near.agg(F.count(F.lit(1)).alias("nodes"))
            .crossJoin(inside.agg(F.count(F.lit(1)).alias("touched_inside")))
            .crossJoin(nodes.agg(F.count(F.lit(1)).alias("touched")))
            .select(F.lit(d).alias("d"), "nodes", "touched_inside", "touched")
        )
    return union_all(rows)


def query_size(query) -> dict[str, int]:
    """The size of a keyword query, regular expression or pattern."""
    found = query.size()
    if isinstance(found, int):
        return {"size": found, "concat": query.count("concat"), "union": query.count("union"), "star": query.count("star")}
    return found


def settled_twice(settled: DataFrame, keys: list[str]) -> DataFrame:
    """(n): entries that an update settled more than once; each is decided when its distance comes, so none."""
    return settled.groupBy(*keys).agg(F.count(F.lit(1)).alias("n")).where("n > 1").agg(F.count(F.lit(1)).alias("n"))


def rank_changes(before: DataFrame, after: DataFrame) -> DataFrame:
    """(n): components of both states whose rank differs."""
    both = before.select("comp", F.col("rank").alias("old")).join(after.select("comp", F.col("rank").alias("new")), "comp")
    return both.where("old <> new").agg(F.count(F.lit(1)).alias("n"))


def spark_cost(spark: SparkSession, action: Callable[[], object]) -> tuple[object, dict[str, int]]:
    """The action's result, and what it cost: jobs, stages, tasks, rows read, bytes read, shuffled and spilled."""
    context = spark.sparkContext
    group = f"cost-{id(action)}"
    context.setJobGroup(group, "measured")
    try:
        out = action()
    finally:
        context.setLocalProperty("spark.jobGroup.id", None)
    tracker = context.statusTracker()
    jobs = tracker.getJobIdsForGroup(group)
    stages = {s for j in jobs if (info := tracker.getJobInfo(j)) for s in info.stageIds}
    store = context._jsc.sc().statusStore()
    cost = dict.fromkeys(("tasks", "rows_read", "bytes_read", "shuffle_read", "shuffle_written", "spilled"), 0)
    for s in stages:
        try:
            data = store.lastStageAttempt(s)
        except Exception:  # a stage that was skipped, or whose data are no longer kept
            continue
        cost["tasks"] += data.numCompleteTasks()
        cost["rows_read"] += data.inputRecords()
        cost["bytes_read"] += data.inputBytes()
        cost["shuffle_read"] += data.shuffleReadBytes()
        cost["shuffle_written"] += data.shuffleWriteBytes()
        cost["spilled"] += data.diskBytesSpilled()
    return out, {"jobs": len(jobs), "stages": len(stages), **cost}
