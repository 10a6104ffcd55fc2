"""Synthetic graphs from integer arithmetic, reproducible in any SQL engine."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkeep.model import Graph, edges_of, vertices_of
from graphkeep.plans.order import numbered

#: Fixed values of the quadratic mixer: a prime, a multiplier and two offsets that keep it inside BIGINT.
PRIME, MULTIPLIER, SEED_STEP, OFFSET = 2147483647, 48271, 7919, 12345


def mixed(x: Column, seed: int) -> Column:
    y = ((x % PRIME) * MULTIPLIER + (seed * SEED_STEP + OFFSET)) % PRIME
    return (y * y + y) % PRIME


def generate(
    spark: SparkSession, n: int, m: int, n_labels: int = 100, seed: int = 1, self_loops: bool = False, partitions: int | None = None
) -> Graph:
    """n vertices with labels L00 up and m edges drawn at random, repeats merged."""
    ids = spark.range(n, numPartitions=partitions)
    label = F.concat(F.lit("L"), F.lpad((mixed(F.col("id") * 3 + 2, seed) % n_labels).cast("string"), 2, "0"))
    draws = spark.range(m, numPartitions=partitions)
    edges = draws.select(
        (mixed(F.col("id") * 3, seed) % n).alias("src"), (mixed(F.col("id") * 3 + 1, seed) % n).alias("dst")
    ).distinct()
    return Graph(ids.select("id", label.alias("label")), edges if self_loops else edges.where("src <> dst"))


def from_keys(keys: DataFrame, key: str, per_key: int = 2, n_labels: int = 100, seed: int = 1) -> Graph:
    """A vertex for each key of a table, numbered from 0 in their order, with a label drawn by the key,
    and per_key edges drawn at random by each key; self-loops go, repeats are merged."""
    found = keys.select(F.col(key).cast("bigint").alias("k")).where("k IS NOT NULL").distinct()
    ids = numbered(found, ["k"], "n", "synth-keys")
    label = F.concat(F.lit("L"), F.lpad((mixed(F.col("k") * 3 + 2, seed) % n_labels).cast("string"), 2, "0"))
    draw = F.explode(F.sequence(F.lit(0), F.lit(per_key - 1)))
    n = ids.agg(F.count(F.lit(1)).alias("n"))  # one row
    draws = ids.select((F.col("k") * per_key).alias("k"), draw.alias("i")).select((F.col("k") + F.col("i")).alias("x")).crossJoin(F.broadcast(n))
    ends = draws.select((mixed(F.col("x") * 3, seed) % F.col("n")).alias("src"), (mixed(F.col("x") * 3 + 1, seed) % F.col("n")).alias("dst"))
    return Graph(ids.select((F.col("n") - 1).alias("id"), label.alias("label")), ends.where("src <> dst").distinct())


def adversarial(spark: SparkSession, kind: str, n: int) -> Graph:
    """Growing instances on which one edge changes much: a chain 0..n-1, a cycle of n, a star into 0 and out of 0,
    or two chains of n joined by one edge."""
    if kind == "chain":
        pairs = [(i, i + 1) for i in range(n - 1)]
    elif kind == "cycle":
        pairs = [(i, (i + 1) % n) for i in range(n)]
    elif kind == "star":
        pairs = [p for i in range(1, n) for p in ((0, i), (i, 0))]
    elif kind == "two_chains":
        pairs = [(i, i + 1) for i in range(n - 1)] + [(n + i, n + i + 1) for i in range(n - 1)] + [(n - 1, n)]
    else:
        raise ValueError(f"unknown kind {kind}")
    top = max((max(p) for p in pairs), default=n - 1) + 1
    return Graph(vertices_of(spark, [(i, "L00") for i in range(top)]), edges_of(spark, pairs))
