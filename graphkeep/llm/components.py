"""Connected components of an edge table, without collecting any of it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkeep.llm.common import written


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, label) for every node of an edge, label being the smallest node of its component.

    Every round takes the smallest label among neighbours, then the label of that label, so the
    number of rounds grows with the logarithm of a component's width. Minima are combined before
    each shuffle, and every round is written, so no lineage grows.
    """
    both = edges.select(F.col(a).alias("s"), F.col(b).alias("t"))
    both = written(both.union(both.select("t", "s")).where("s <> t").distinct(), "edges")
    labels = written(both.groupBy(F.col("s").alias("node")).agg(F.least("node", F.min("t")).alias("label")), "labels")
    while True:
        near = both.join(labels, F.col("s") == F.col("node")).groupBy("t").agg(F.min("label").alias("near"))
        lower = labels.join(near, F.col("node") == F.col("t")).select(
            "node", "label", F.least("label", "near").alias("lower")
        )
        of = lower.select(F.col("node").alias("n2"), F.col("lower").alias("jump"))
        after = lower.join(of, F.col("lower") == F.col("n2")).select(
            "node", F.col("label").alias("was"), F.least("lower", "jump").alias("label")
        )
        labels = written(after, "labels")
        if labels.where("was <> label").isEmpty():
            return labels.select("node", "label")
        labels = labels.select("node", "label")
