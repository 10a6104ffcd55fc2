"""Joins and reductions that Spark has no single operator for."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: A side of at most this many rows may be broadcast by the operators here.
BROADCAST_ROWS = 100_000


def range_join(left: DataFrame, right: DataFrame, value: str, lo: str, hi: str, buckets: int = 64) -> DataFrame:
    """Pairs with lo <= value <= hi. Values are cut into equal buckets between the smallest lo and the
    largest hi; an interval is repeated for the buckets it overlaps, so the join is on equal buckets."""
    ends = right.agg(F.min(lo), F.max(hi)).first()
    if ends[0] is None:
        return left.join(right, F.lit(False))
    width = max(1, (ends[1] - ends[0]) // buckets + 1)

    def at(column: str) -> Column:
        return F.floor((F.col(column) - ends[0]) / width).cast("bigint")

    spread = right.withColumn("_bucket", F.explode(F.sequence(at(lo), at(hi))))
    placed = left.where(F.col(value).between(ends[0], ends[1])).withColumn("_bucket", at(value))
    return placed.join(spread, "_bucket").where(F.col(value).between(F.col(lo), F.col(hi))).drop("_bucket")


def asof_join(left: DataFrame, right: DataFrame, by: list[str], ts: str, tolerance: str | None = None) -> DataFrame:
    """left with the columns of the latest right row of the same key at or before ts, null if there is
    none or it is older than the tolerance (an interval such as "7 days"). One sort a key, no pairs."""
    values = [c for c in right.columns if c not in (*by, ts)]
    a = left.select(F.struct(*left.columns).alias("_row"), *by, ts, F.lit(1).alias("_side"), F.lit(None).alias("_at"), F.lit(None).alias("_v"))
    b = right.select(F.lit(None).alias("_row"), *by, ts, F.lit(0).alias("_side"), F.col(ts).alias("_at"), F.struct(*values).alias("_v"))
    order = Window.partitionBy(*by).orderBy(ts, "_side").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b)
    out = both.withColumn("_seen", F.last(F.when(F.col("_side") == 0, F.struct("_at", "_v")), ignorenulls=True).over(order))
    out = out.where("_side = 1")
    found = F.col("_seen")
    if tolerance:
        fits = F.col("_seen._at") + F.expr(f"INTERVAL {tolerance}") >= F.col(ts)
        found = F.when(fits, F.col("_seen"))
    out = out.withColumn("_found", found)
    return out.select("_row.*", *[F.col(f"_found._v.{v}").alias(v) for v in values])


def interval_join(left: DataFrame, right: DataFrame, by: list[str], ts: str, valid_from: str, valid_to: str) -> DataFrame:
    """Rows of equal keys with valid_from <= ts < valid_to; a null valid_to is open."""
    inside = (F.col(ts) >= F.col(valid_from)) & (F.col(valid_to).isNull() | (F.col(ts) < F.col(valid_to)))
    return left.join(right, by).where(inside)


def hot_keys(df: DataFrame, key: str, share: float = 0.01) -> list:
    """Keys that hold more than a share of all rows: 1 / share of them at most."""
    total = df.count()
    heavy = df.groupBy(key).count().where(F.col("count") > share * total).select(key)
    return [r[0] for r in heavy.collect()]


def salted_join(left: DataFrame, right: DataFrame, key: str, hot: list, n: int = 16) -> DataFrame:
    """Inner join in which left's rows of hot keys are dealt to n salts and right's are repeated for each."""
    if not hot:
        return left.join(right, key)
    is_hot = F.col(key).isin(*hot)
    salt = F.when(is_hot, F.pmod(F.xxhash64(*left.columns), F.lit(n)).cast("int")).otherwise(0)
    every = F.when(is_hot, F.sequence(F.lit(0), F.lit(n - 1))).otherwise(F.array(F.lit(0)))
    a = left.withColumn("_salt", salt)
    b = right.withColumn("_salt", F.explode(every))
    return a.join(b, [key, "_salt"]).drop("_salt")


def top_k(df: DataFrame, order: list[Column], k: int, by: list[str] | None = None) -> DataFrame:
    """The first k rows in order, of each group if by is given."""
    if not by:
        return df.orderBy(*order).limit(k)
    return df.withColumn("_r", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("_r") <= k).drop("_r")


def full_diff(old: DataFrame, new: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, kind, before, after) by one full outer join: kind is add, remove or replace."""
    values = [c for c in old.columns if c not in keys]
    a = old.select(*keys, F.struct(F.lit(1).alias("_1"), *values).alias("before"))
    b = new.select(*keys, F.struct(F.lit(1).alias("_1"), *values).alias("after"))
    both = a.join(b, keys, "full_outer").where(~F.col("before").eqNullSafe(F.col("after")))
    kind = F.when(F.col("before").isNull(), "add").when(F.col("after").isNull(), "remove").otherwise("replace")
    sides = [(F.col(c).dropFields("_1") if values else F.lit(None)).alias(c) for c in ("before", "after")]
    return both.withColumn("kind", kind).select(*keys, "kind", *sides)


def grouped_kernel(df: DataFrame, key: str, fn: Callable[[pd.DataFrame], pd.DataFrame], schema: str, max_rows: int) -> DataFrame:
    """fn on each group, refused if a group has more than max_rows rows."""
    largest = df.groupBy(key).count().agg(F.max("count")).first()[0] or 0
    if largest > max_rows:
        raise ValueError(f"a group has {largest} rows; at most {max_rows} fit the kernel")
    return df.groupBy(key).applyInPandas(fn, schema)


def relax(frontier: DataFrame, adjacency: DataFrame, at: str, to: str, key: list[str], cost: str = "dist") -> DataFrame:
    """One round of a search: the least cost + 1 with which the frontier reaches each (to, key)."""
    moved = frontier.join(adjacency, at)
    return moved.groupBy(F.col(to).alias(at), *key).agg((F.min(cost) + 1).alias(cost))
