"""Joins that Spark has no operator for: ranges against sorted bounds, as-of, intervals, ordered set operations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def join(a: DataFrame, b: DataFrame, on, how: str = "inner", strategy: str | None = None, most: int = 64 << 20) -> DataFrame:
    """A join with a stated strategy: broadcast (only if the planner's size of b is at most ``most`` bytes), merge or hash."""
    if strategy == "broadcast":
        size = int(str(b._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
        return a.join(F.broadcast(b) if size <= most else b, on, how)
    hint = {None: None, "merge": "merge", "hash": "shuffle_hash"}[strategy]
    return a.join(b.hint(hint) if hint else b, on, how)


def range_assign(df: DataFrame, value: str, bounds: DataFrame, bound: str, parts: int = 8, name: str = "interval") -> DataFrame:
    """How many bounds lie below the value (nulls: none), without a nested loop.

    Rows and bounds are dealt by ranges of the value, counted in each range, and the ranges before are added.
    """
    both = df.withColumn("_v", F.col(value)).withColumn("_f", F.lit(0)).unionByName(bounds.select(F.col(bound).alias("_v")).withColumn("_f", F.lit(1)), allowMissingColumns=True)
    dealt = both.repartitionByRange(parts, F.col("_v").asc_nulls_first()).withColumn("_part", F.spark_partition_id()).checkpoint()
    per = dealt.groupBy("_part").agg(F.sum("_f").alias("_n"))
    before = F.coalesce(F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    per = per.select(F.col("_part").alias("_p"), before.alias("_before"))
    w = Window.partitionBy("_part").orderBy(F.col("_v").asc_nulls_first(), "_f").rowsBetween(Window.unboundedPreceding, -1)
    out = dealt.withColumn("_in", F.coalesce(F.sum("_f").over(w), F.lit(0))).where("_f = 0").join(F.broadcast(per), F.col("_part") == F.col("_p"))
    return out.withColumn(name, (F.col("_in") + F.col("_before")).cast("long")).drop("_v", "_f", "_part", "_p", "_in", "_before")


def asof(left: DataFrame, right: DataFrame, left_on: str, right_on: str, by: tuple[str, str], value: str, name: str) -> DataFrame:
    """For each left row the value of the last right row of the same ``by`` with right_on <= left_on, or null."""
    a = left.withColumn("_b", F.col(by[0])).withColumn("_t", F.col(left_on)).withColumn("_f", F.lit(1))
    b = right.select(F.col(by[1]).alias("_b"), F.col(right_on).alias("_t"), F.col(value).alias("_value")).withColumn("_f", F.lit(0))
    w = Window.partitionBy("_b").orderBy("_t", "_f").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b, allowMissingColumns=True).withColumn(name, F.last("_value", True).over(w))
    return both.where("_f = 1").drop("_b", "_t", "_f", "_value")


def interval_join(points: DataFrame, spans: DataFrame, at: str, start: str, end: str, width: float) -> DataFrame:
    """Points with start <= at < end: spans are cut into bins of a width, points meet them by bin."""
    bin_ = lambda c: F.floor(F.col(c) / width)
    cut = spans.withColumn("_bin", F.explode(F.sequence(bin_(start), bin_(end))))
    return points.withColumn("_bin", bin_(at)).join(cut, "_bin").where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop("_bin")
