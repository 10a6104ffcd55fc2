"""Graphs and update logs in files, with declared schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from graphkeep.model import EDGE, VERTEX, Graph

UPDATE = T.StructType(
    [
        T.StructField("seq", T.LongType()),
        T.StructField("op", T.StringType()),
        T.StructField("src", T.LongType()),
        T.StructField("dst", T.LongType()),
        T.StructField("src_label", T.StringType()),
        T.StructField("dst_label", T.StringType()),
        T.StructField("ts", T.TimestampNTZType()),
    ]
)
FORMATS = ("parquet", "csv", "json")


def read(spark: SparkSession, path: str, fmt: str, schema: T.StructType, mode: str = "FAILFAST", **options: str) -> DataFrame:
    """A table of a declared schema. mode "PERMISSIVE" keeps malformed rows apart in _corrupt_record
    (csv and json), "DROPMALFORMED" leaves them out, "FAILFAST" fails."""
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt}; known are {', '.join(FORMATS)}")
    if fmt != "parquet" and mode == "PERMISSIVE":
        schema = T.StructType([*schema, T.StructField("_corrupt_record", T.StringType())])
    reader = spark.read.schema(schema)
    if fmt != "parquet":
        reader = reader.option("mode", mode)
    return reader.options(**options).format(fmt).load(path)


def read_graph(spark: SparkSession, vertices: str, edges: str, fmt: str = "parquet", mode: str = "FAILFAST", **options: str) -> Graph:
    """A graph from two paths; repeated edges are merged."""
    v = read(spark, vertices, fmt, VERTEX, mode, **options)
    e = read(spark, edges, fmt, EDGE, mode, **options)
    return Graph(v, e.select("src", "dst").where("src IS NOT NULL AND dst IS NOT NULL").distinct())


def read_updates(spark: SparkSession, path: str, fmt: str = "json", mode: str = "FAILFAST", **options: str) -> DataFrame:
    return read(spark, path, fmt, UPDATE, mode, **options)


def write_graph(graph: Graph, vertices: str, edges: str, fmt: str = "parquet") -> None:
    graph.vertices.write.format(fmt).mode("overwrite").save(vertices)
    graph.edges.write.format(fmt).mode("overwrite").save(edges)
