"""Graph and state stores: buckets by node, versions by bucket.

A graph is stored twice, by the bucket of an edge's tail and of its head, so that a frontier reads
only the buckets of its own nodes. State tables are versioned bucket by bucket: a commit writes
the touched buckets under a new version and a manifest that names each bucket's version; a reader
takes the newest manifest, so a commit is seen whole or not at all and repeating it is harmless.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from graphkeep.model import EDGE, VERTEX, Graph


def bucket_of(column: str, n: int) -> Column:
    return F.pmod(F.xxhash64(column), F.lit(n).cast("bigint")).cast("int")


@dataclass(frozen=True)
class GraphStore:
    spark: SparkSession
    path: str
    buckets: int = 64

    def write(self, graph: Graph) -> None:
        """vertices, fwd (by src) and rev (by dst), sorted within buckets for row-group skipping."""
        for name, df, key in (("vertices", graph.vertices, "id"), ("fwd", graph.edges, "src"), ("rev", graph.edges, "dst")):
            placed = df.withColumn("bucket", bucket_of(key, self.buckets))
            placed.repartition("bucket").sortWithinPartitions("bucket", key).write.partitionBy("bucket").mode("overwrite").parquet(f"{self.path}/{name}")

    def _read(self, name: str, schema: T.StructType) -> DataFrame:
        return self.spark.read.schema(T.StructType([*schema, T.StructField("bucket", T.IntegerType())])).parquet(f"{self.path}/{name}")

    def graph(self) -> Graph:
        return Graph(self._read("vertices", VERTEX), self._read("fwd", EDGE))

    def _touched(self, nodes: DataFrame) -> list[int]:
        """The nodes' buckets: no more than there are."""
        return [r.b for r in nodes.select(bucket_of("id", self.buckets).alias("b")).distinct().collect()]

    def out_edges(self, nodes: DataFrame) -> DataFrame:
        """Edges from the nodes (column id); other buckets aren't read."""
        found = self._read("fwd", EDGE).where(F.col("bucket").isin(self._touched(nodes)))
        return found.join(nodes.select(F.col("id").alias("src")), "src", "left_semi").select("src", "dst")

    def in_edges(self, nodes: DataFrame) -> DataFrame:
        found = self._read("rev", EDGE).where(F.col("bucket").isin(self._touched(nodes)))
        return found.join(nodes.select(F.col("id").alias("dst")), "dst", "left_semi").select("src", "dst")


MANIFEST = "version long, tab string, bucket int, at long"


@dataclass(frozen=True)
class StateStore:
    """Versioned state tables. keys names the column by which each table is bucketed."""

    spark: SparkSession
    path: str
    keys: dict[str, str]
    buckets: int = 16

    def versions(self) -> list[int]:
        """Committed versions, oldest first."""
        try:
            return sorted(r.version for r in self._manifests().select("version").distinct().collect())
        except Exception as e:
            if "PATH_NOT_FOUND" in str(e):
                return []
            raise

    def _manifests(self) -> DataFrame:
        return self.spark.read.schema(MANIFEST).parquet(f"{self.path}/manifest/*")

    def _at(self, version: int) -> dict[tuple[str, int], int]:
        rows = self._manifests().where(F.col("version") == version).distinct().collect()
        return {(r.tab, r.bucket): r.at for r in rows}

    def commit(self, tables: dict[str, DataFrame], touched: dict[str, DataFrame] | None = None, version: int | None = None) -> int:
        """Writes tables as a new version. Of a table in touched (rows whose keys changed) only their buckets
        are rewritten and the others keep their place. Committing a version that exists changes nothing."""
        known = self.versions()
        version = (known[-1] + 1 if known else 0) if version is None else version
        if version in known:
            return version
        places = dict(self._at(known[-1])) if known else {}
        for name, df in tables.items():
            b = bucket_of(self.keys[name], self.buckets)
            chosen = list(range(self.buckets))
            if touched is not None and name in touched and known:
                chosen = [r.b for r in touched[name].select(b.alias("b")).distinct().collect()]
            if not chosen:
                continue
            part = df.withColumn("bucket", b).where(F.col("bucket").isin(chosen)).repartition("bucket")
            part.write.partitionBy("bucket").mode("overwrite").parquet(f"{self.path}/{name}/v={version}")
            places |= {(name, c): version for c in chosen}
        rows = [(version, t, c, at) for (t, c), at in sorted(places.items())]
        self.spark.createDataFrame(rows, MANIFEST).coalesce(1).write.mode("overwrite").parquet(f"{self.path}/manifest/m{version}")
        return version

    def load(self, name: str, schema: T.StructType, version: int | None = None) -> DataFrame:
        """A table as of a version, the newest by default: each bucket from where its manifest says."""
        version = self.versions()[-1] if version is None else version
        places = {c: at for (t, c), at in self._at(version).items() if t == name}
        full = T.StructType([*schema, T.StructField("v", T.LongType()), T.StructField("bucket", T.IntegerType())])
        df = self.spark.read.schema(full).option("basePath", f"{self.path}/{name}").parquet(*[f"{self.path}/{name}/v={at}" for at in sorted(set(places.values()))])
        keep = F.lit(False)
        for at in sorted(set(places.values())):
            keep = keep | ((F.col("v") == at) & F.col("bucket").isin([c for c, x in places.items() if x == at]))
        return df.where(keep).select(*[f.name for f in schema])

    def append_delta(self, change: DataFrame, version: int) -> None:
        """The log of answer changes, one folder a version; repeating a version replaces it."""
        change.write.mode("overwrite").parquet(f"{self.path}/delta/version={version}")
