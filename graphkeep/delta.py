"""Applying and comparing changes of graphs and answers."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkeep.model import Delta, Graph


def apply_edges(graph: Graph, delta: Delta) -> Graph:
    """The graph after the batch. Inserting a present edge or deleting an absent one changes nothing."""
    kept = graph.edges.join(delta.deletes, ["src", "dst"], "left_anti")
    fresh = delta.inserts.distinct().join(kept, ["src", "dst"], "left_anti")
    vertices = graph.vertices.unionByName(delta.new_vertices.join(graph.vertices.select("id"), "id", "left_anti"))
    return Graph(vertices, kept.unionByName(fresh))


def diff(old: DataFrame, new: DataFrame, keys: list[str]) -> DataFrame:
    """Change rows: the columns of the answers, op ("-" or "+") and kind ("add", "remove", "replace").

    keys identify a row of an answer, so one full outer join finds all; a row whose key is in both
    answers with other values counts as replaced, with both its rows.
    """
    columns = old.columns
    a = old.select(*keys, F.struct(*columns).alias("_old"))
    b = new.select(*keys, F.struct(*columns).alias("_new"))
    both = a.join(b, keys, "full_outer").where(~F.col("_old").eqNullSafe(F.col("_new")))
    kind = F.when(F.col("_old").isNull(), "add").when(F.col("_new").isNull(), "remove").otherwise("replace")
    sides = F.filter(
        F.array(F.struct(F.lit("-").alias("op"), F.col("_old").alias("row")), F.struct(F.lit("+").alias("op"), F.col("_new").alias("row"))),
        lambda x: x["row"].isNotNull(),
    )
    rows = both.select(kind.alias("kind"), F.explode(sides).alias("side"))
    return rows.select(*[F.col(f"side.row.{c}").alias(c) for c in columns], "side.op", "kind")


def apply(old: DataFrame, change: DataFrame, keys: list[str]) -> DataFrame:
    """The answer after a change: rows with op "-" go, rows with op "+" come."""
    columns = old.columns
    gone = change.where("op = '-'").select(*columns)
    came = change.where("op = '+'").select(*columns)
    return old.exceptAll(gone).unionByName(came)
