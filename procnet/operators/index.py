"""The sentinel directory kept as a sparse index, and duplicate elimination by sorting."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.keys import Ids, Keys, OrderKey, check, listed, order_by
from .four_stage import group_intervals, stages


class SentinelIndex:
    """A file kept in groups of neighbours: ``rows`` (with group and ordinal base) and ``groups`` (group, lo, hi, base, n).

    A lookup reads the directory, then only the groups it names: those whose key range may hold the value.
    """

    def __init__(self, rows: DataFrame, groups: DataFrame, key: str, id: Ids) -> None:  # noqa: A002
        self.rows, self.groups, self.key, self.id = rows, groups, key, id

    @classmethod
    def build(cls, df: DataFrame, key: str, id: Ids, target: int | None = None) -> SentinelIndex:  # noqa: A002
        st = stages(df, key, id)
        plan = group_intervals(st.sizes(), target or st.shape.line, st.shape.stride).select(F.col("interval").alias("_i"), "group")
        rows = st.members.join(plan, F.col("interval") == F.col("_i")).select(*df.columns, "group").checkpoint()
        g = rows.groupBy("group").agg(F.min(key).alias("lo"), F.max(key).alias("hi"), F.count("*").alias("n"))
        before = F.sum("n").over(Window.orderBy("group").rowsBetween(Window.unboundedPreceding, -1))
        return cls(rows, g.withColumn("base", F.coalesce(before, F.lit(0)).cast("long")).checkpoint(), key, id)

    def write(self, path: str) -> None:
        """Rows in one folder for each group, sorted, and the directory beside them."""
        self.rows.repartition("group").sortWithinPartitions(*order_by(self.key, self.id)).write.mode("overwrite").partitionBy("group").parquet(f"{path}/rows")
        self.groups.write.mode("overwrite").parquet(f"{path}/groups")

    @classmethod
    def open(cls, spark: SparkSession, path: str, key: str, id: Ids) -> SentinelIndex:  # noqa: A002
        return cls(spark.read.parquet(f"{path}/rows"), spark.read.parquet(f"{path}/groups"), key, id)

    def pruned(self, groups: DataFrame, most: int = 1000) -> DataFrame:
        """Rows of the named groups; up to ``most`` names become literals, so that Parquet folders are skipped, more are joined."""
        named = [r[0] for r in groups.select("group").limit(most + 1).collect()]
        if len(named) > most:
            return self.rows.join(groups.select("group"), "group", "left_semi")
        return self.rows.where(F.col("group").isin(named)) if named else self.rows.limit(0)

    def rank_of(self, value) -> int:
        """How many rows have a key below the value."""
        v = F.lit(value)
        whole = self.groups.where(F.col("hi") < v).agg(F.sum("n")).first()[0] or 0
        touched = self.groups.where((F.col("lo") < v) & (F.col("hi") >= v))
        return whole + self.pruned(touched).where(F.col(self.key) < v).count()

    def range(self, lo, hi) -> DataFrame:
        """Rows with lo <= key < hi, from the groups that meet the range."""
        touched = self.groups.where((F.col("hi") >= F.lit(lo)) & (F.col("lo") < F.lit(hi)))
        return self.pruned(touched).where((F.col(self.key) >= F.lit(lo)) & (F.col(self.key) < F.lit(hi))).drop("group")

    def select_rank(self, k: int) -> DataFrame:
        """The row with ordinal k: one group is sorted."""
        g = self.groups.where((F.col("base") <= k) & (F.col("base") + F.col("n") > k))
        base = (g.first() or {"base": 0})["base"]
        at = F.row_number().over(Window.partitionBy("group").orderBy(*order_by(self.key, self.id))) - 1 + base
        return self.pruned(g).withColumn("ordinal", at.cast("long")).where(F.col("ordinal") == k).drop("group")

    def percentile(self, q: float, how: str = "disc"):
        """disc: the row at ceil(q * n) - 1; cont: between the two rows around q * (n - 1)."""
        n = self.groups.agg(F.sum("n")).first()[0] or 0
        if not n:
            return None
        value = lambda k: self.select_rank(k).first()[self.key]
        if how == "disc":
            return value(max(0, math.ceil(q * n) - 1))
        at = q * (n - 1)
        low = math.floor(at)
        a = value(low)
        return a if at == low else a + (value(low + 1) - a) * (at - low)


def dedup_sorted(df: DataFrame, keys: Keys, id: Ids) -> DataFrame:  # noqa: A002
    """The first row (by id) of each run of equal keys, found in the sorted groups; equal keys never leave their run.

    Equal keys may lie in neighbouring groups, so each group's first row is held against the last of the group before.
    """
    check(df, keys, id)
    st = stages(df, keys, id)
    plan = group_intervals(st.sizes(), st.shape.line, st.shape.stride).select(F.col("interval").alias("_i"), "group")
    key = F.struct(*[F.col(OrderKey.parse(k).column) for k in listed(keys)])
    rows = st.members.join(plan, F.col("interval") == F.col("_i")).withColumn("_k", key)
    w = Window.partitionBy("group").orderBy(*order_by(keys, id))
    rows = rows.withColumn("_prev", F.lag("_k").over(w)).withColumn("_has", F.row_number().over(w) > 1).checkpoint()
    edge = rows.groupBy("group").agg(F.max_by("_k", F.struct("_has", "_k")).alias("_any"), F.max("_k").alias("_last"))
    edge = edge.select(F.lead("group").over(Window.orderBy("group")).alias("_g"), F.col("_last")).where("_g is not null")
    out = rows.join(edge, F.col("group") == F.col("_g"), "left")
    before = F.when(F.col("_has"), F.col("_prev")).otherwise(F.col("_last"))
    new = F.when(F.col("_has") | F.col("_g").isNotNull(), ~before.eqNullSafe(F.col("_k"))).otherwise(True)
    return out.where(new).select(df.columns)
