"""Numbers, running values and unions of intervals in a global order, without one task for all rows.

Rows are dealt to ranges of the order, written, and numbered within each range; what the earlier
ranges hold is one row a range. Results of up to LOCAL_ROWS rows are ordered by a plain window.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, WindowSpec
from pyspark.sql import functions as F

from graphkeep.plans.iterate import LOCAL_ROWS, cut, cut_counted


def _ranged(df: DataFrame, order: list[str], name: str) -> DataFrame:
    """df with _part, the number of the range its row lies in; written, since ranges are sampled."""
    return cut(df.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()), name, small=False)


def numbered(df: DataFrame, order: list[str], column: str, name: str = "numbered") -> DataFrame:
    """df with its rows numbered from 1 in the order, which has to be a total one."""
    rows, n = cut_counted(df, name)
    if n <= LOCAL_ROWS:
        return rows.withColumn(column, F.row_number().over(Window.orderBy(*order)).cast("bigint"))
    placed = _ranged(rows, order, name)
    sizes = placed.groupBy("_part").agg(F.count(F.lit(1)).alias("_n"))
    before = F.coalesce(F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = F.broadcast(sizes.select("_part", before.alias("_before")))  # a row for each range
    place = F.row_number().over(Window.partitionBy("_part").orderBy(*order))
    return placed.withColumn("_place", place).join(offsets, "_part").withColumn(column, (F.col("_before") + F.col("_place")).cast("bigint")).drop("_part", "_place", "_before")


def previous(df: DataFrame, value: str, column: str, name: str = "previous") -> DataFrame:
    """df, whose values are distinct, with the next smaller value, null for the least."""
    place = numbered(df, [value], "_at", name)
    before = place.select((F.col("_at") + 1).alias("_at"), F.col(value).alias(column))
    return place.join(before, "_at", "left").drop("_at")


def merge_intervals(spans: DataFrame) -> DataFrame:
    """(lo, hi) of the unions of overlapping intervals, by a running maximum in order of lo."""
    rows, n = cut_counted(spans.select("lo", "hi"), "spans")
    if n <= LOCAL_ROWS:
        return _merged(rows, Window.orderBy("lo", "hi"), F.lit(None).cast("bigint"), F.lit(0))
    placed = _ranged(rows, ["lo"], "spans")
    within = Window.partitionBy("_part").orderBy("lo", "hi")
    earlier = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    tops = placed.groupBy("_part").agg(F.max("hi").alias("_top"))
    tops = F.broadcast(tops.select("_part", F.max("_top").over(earlier).alias("_above")))  # a row for each range
    starts = cut(_started(placed.join(tops, "_part"), within, F.col("_above")), "spans", small=False)
    begun = starts.groupBy("_part").agg(F.sum("_s").alias("_n"))
    begun = F.broadcast(begun.select("_part", F.coalesce(F.sum("_n").over(earlier), F.lit(0)).alias("_base")))
    return _grouped(starts.join(begun, "_part"), within, F.col("_base"))


def _started(spans: DataFrame, order: WindowSpec, above: Column) -> DataFrame:
    """spans with _s, 1 where none before reaches as far; above is the highest end of earlier ranges."""
    reach = F.greatest(F.max("hi").over(order.rowsBetween(Window.unboundedPreceding, -1)), above)
    return spans.withColumn("_reach", reach).withColumn("_s", F.when(F.col("_reach").isNull() | (F.col("lo") > F.col("_reach")), 1).otherwise(0))


def _grouped(started: DataFrame, order: WindowSpec, base: Column) -> DataFrame:
    numbered = started.withColumn("_g", base + F.sum("_s").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    return numbered.groupBy("_g").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).select("lo", "hi")


def _merged(spans: DataFrame, order: WindowSpec, above: Column, base: Column) -> DataFrame:
    return _grouped(_started(spans, order, above), order, base)
