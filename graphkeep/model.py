"""The data model: directed node-labelled graphs and their updates."""

from __future__ import annotations

from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

VERTEX = T.StructType([T.StructField("id", T.LongType()), T.StructField("label", T.StringType())])
EDGE = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType())])


def _conform(df: DataFrame, schema: T.StructType, what: str) -> DataFrame:
    missing = [f.name for f in schema if f.name not in df.columns]
    if missing:
        raise ValueError(f"{what} lacks {', '.join(missing)}")
    wrong = [f.name for f in schema if df.schema[f.name].dataType != f.dataType]
    if wrong:
        raise TypeError(f"{what} has other types than declared in {', '.join(wrong)}")
    return df.select(*[f.name for f in schema])


@dataclass(frozen=True)
class Graph:
    """vertices (id, label) and distinct edges (src, dst)."""

    vertices: DataFrame
    edges: DataFrame

    def __post_init__(self):
        object.__setattr__(self, "vertices", _conform(self.vertices, VERTEX, "vertices"))
        object.__setattr__(self, "edges", _conform(self.edges, EDGE, "edges"))

    @property
    def spark(self) -> SparkSession:
        return self.edges.sparkSession

    def reverse(self) -> "Graph":
        return Graph(self.vertices, self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))

    def induced(self, nodes: DataFrame) -> "Graph":
        """The subgraph on the nodes (column id): two semi-joins of the edges."""
        ids = nodes.select("id").distinct()
        inside = self.edges.join(ids.withColumnRenamed("id", "src"), "src", "left_semi")
        inside = inside.join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")
        return Graph(self.vertices.join(ids, "id", "left_semi"), inside)

    def degrees(self) -> DataFrame:
        """(id, n_out, n_in) of every vertex."""
        ends = self.edges.select(F.col("src").alias("id"), F.lit(1).alias("o"), F.lit(0).alias("i")).union(
            self.edges.select(F.col("dst").alias("id"), F.lit(0), F.lit(1))
        )
        per = ends.groupBy("id").agg(F.sum("o").alias("n_out"), F.sum("i").alias("n_in"))
        return self.vertices.select("id").join(per, "id", "left").na.fill(0, ["n_out", "n_in"])


@dataclass(frozen=True)
class Delta:
    """Edges to insert and delete, disjoint, and the vertices that the insertions bring."""

    inserts: DataFrame
    deletes: DataFrame
    new_vertices: DataFrame

    def __post_init__(self):
        object.__setattr__(self, "inserts", _conform(self.inserts, EDGE, "inserts"))
        object.__setattr__(self, "deletes", _conform(self.deletes, EDGE, "deletes"))
        object.__setattr__(self, "new_vertices", _conform(self.new_vertices, VERTEX, "new_vertices"))

    def inverse(self) -> "Delta":
        """Undoes the edge changes; vertices are never removed."""
        return Delta(self.deletes, self.inserts, self.new_vertices.limit(0))


def edges_of(spark: SparkSession, pairs: list[tuple[int, int]]) -> DataFrame:
    """A local relation: it needs no job, and its exact size lets Spark broadcast it."""
    src, dst = [p[0] for p in pairs], [p[1] for p in pairs]
    return spark.createDataFrame(pa.table({"src": pa.array(src, pa.int64()), "dst": pa.array(dst, pa.int64())}))


def vertices_of(spark: SparkSession, rows: list[tuple[int, str]]) -> DataFrame:
    ids, labels = [r[0] for r in rows], [r[1] for r in rows]
    return spark.createDataFrame(pa.table({"id": pa.array(ids, pa.int64()), "label": pa.array(labels, pa.string())}))


def delta_of(
    spark: SparkSession,
    inserts: list[tuple[int, int]] = (),
    deletes: list[tuple[int, int]] = (),
    new_vertices: list[tuple[int, str]] = (),
) -> Delta:
    return Delta(edges_of(spark, list(inserts)), edges_of(spark, list(deletes)), vertices_of(spark, list(new_vertices)))
