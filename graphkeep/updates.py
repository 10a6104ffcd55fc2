"""Batches of updates: random splits, normalized logs, and support counts of rows behind edges."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphkeep.model import Delta, Graph

BUCKETS = 1000


def bucket(src: Column | str = "src", dst: Column | str = "dst", seed: int = 7) -> Column:
    """A bucket from 0 to 999 of an edge, the same in every engine."""
    return (F.col(src) * 31 + F.col(dst) * 17 + seed) % BUCKETS if isinstance(src, str) else (src * 31 + dst * 17 + seed) % BUCKETS


def bounds(share: float, rho: float) -> tuple[int, int]:
    """(inserts lie below, deletes from) for a batch of a share of the edges with rho insertions per deletion."""
    part = round(BUCKETS * share)
    held = part if rho == float("inf") else round(part * rho / (1 + rho))
    return held, BUCKETS - (part - held)


def split(graph: Graph, share: float, rho: float = 1.0, seed: int = 7) -> tuple[Graph, Delta]:
    """A graph without the held-out edges, and the batch that inserts those and deletes others.

    All vertices stay in the graph, so the batch brings none.
    """
    below, start = bounds(share, rho)
    b = bucket(seed=seed)
    base = graph.edges.where(b >= below)
    delta = Delta(graph.edges.where(b < below), graph.edges.where((b >= below) & (b >= start)), graph.vertices.limit(0))
    return Graph(graph.vertices, base), delta


def normalize(graph: Graph, log: DataFrame) -> Delta:
    """The batch that a log of (seq, op, src, dst, src_label, dst_label) amounts to.

    The last change of an edge counts; insertions of present edges and deletions of absent ones
    go, and so do edges both inserted and deleted. New vertices get the label first given.
    """
    last = Window.partitionBy("src", "dst").orderBy(F.desc("seq"), "op")
    final = log.withColumn("r", F.row_number().over(last)).where("r = 1").select("op", "src", "dst")
    inserts = final.where("op = '+'").select("src", "dst").join(graph.edges, ["src", "dst"], "left_anti")
    deletes = final.where("op = '-'").select("src", "dst").join(graph.edges, ["src", "dst"], "left_semi")
    ends = log.where("op = '+'").select("seq", F.col("src").alias("id"), F.col("src_label").alias("label")).union(
        log.where("op = '+'").select("seq", "dst", "dst_label")
    )
    fresh = ends.join(graph.vertices.select("id"), "id", "left_anti")
    kept = inserts.select(F.col("src").alias("id")).union(inserts.select("dst"))
    first = F.min_by("label", F.when(F.col("label").isNotNull(), F.col("seq")))
    new_vertices = fresh.join(kept, "id", "left_semi").groupBy("id").agg(F.coalesce(first, F.lit("")).alias("label"))
    return Delta(inserts, deletes, new_vertices.select("id", "label"))


def support(rows: DataFrame, src: str = "src", dst: str = "dst") -> DataFrame:
    """(src, dst, cnt): how many rows stand behind each edge."""
    return rows.groupBy(F.col(src).alias("src"), F.col(dst).alias("dst")).agg(F.count(F.lit(1)).alias("cnt"))


def support_delta(counts: DataFrame, added: DataFrame, removed: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(new counts, inserts, deletes) after rows come and go: edges change only where a count leaves or reaches 0."""
    change = support(added).union(support(removed).select("src", "dst", -F.col("cnt"))).groupBy("src", "dst").agg(F.sum("cnt").alias("d"))
    both = counts.join(change, ["src", "dst"], "full_outer").select(
        "src", "dst", F.coalesce("cnt", F.lit(0)).alias("was"), (F.coalesce("cnt", F.lit(0)) + F.coalesce("d", F.lit(0))).alias("cnt")
    )
    inserts = both.where("was <= 0 AND cnt > 0").select("src", "dst")
    deletes = both.where("was > 0 AND cnt <= 0").select("src", "dst")
    return both.where("cnt > 0").select("src", "dst", "cnt"), inserts, deletes
