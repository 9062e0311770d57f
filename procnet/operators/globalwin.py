"""Window functions over a whole file without one task: ranks, neighbours and running sums from the four-stage sort.

Each takes the frame of ``groups`` and adds what other groups contribute from one small row per group.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.keys import Ids, Keys, OrderKey, listed
from .four_stage import group_intervals, sort_four_stage, stages


def ordinals(df: DataFrame, keys: Keys, id: Ids, **sort) -> DataFrame:  # noqa: A002
    return sort_four_stage(df, keys, id, rule="leaders", **sort)


def blocks(df: DataFrame, keys: Keys, id: Ids, rows: int = 4096, **sort) -> DataFrame:  # noqa: A002
    """The rows with ordinal and block = ordinal div rows: blocks are the tasks of all that follows."""
    return ordinals(df, keys, id, **sort).withColumn("block", F.expr(f"ordinal div {rows}"))


def key_columns(keys: Keys) -> list[Column]:
    return [F.col(OrderKey.parse(k).column) for k in listed(keys)]


def ties(df: DataFrame, keys: Keys, id: Ids, **sort) -> tuple[DataFrame, DataFrame]:  # noqa: A002
    """The numbered rows, and for each distinct key the ordinal of its first row and its rows."""
    b = blocks(df, keys, id, **sort).withColumn("key_", F.struct(*key_columns(keys))).checkpoint()
    return b, b.groupBy("key_").agg(F.min("ordinal").alias("first_"), F.count("*").alias("many_"))


def rank(df: DataFrame, keys: Keys, id: Ids, name: str = "rank", **sort) -> DataFrame:  # noqa: A002
    """Rows before the first row of the same key, plus one."""
    b, t = ties(df, keys, id, **sort)
    return b.join(t, b["key_"].eqNullSafe(t["key_"])).select(*df.columns, (F.col("first_") + 1).alias(name))


def percent_rank(df: DataFrame, keys: Keys, id: Ids, **sort) -> DataFrame:  # noqa: A002
    n = df.count()
    return rank(df, keys, id, "rank_", **sort).withColumn("percent_rank", (F.col("rank_") - 1) / F.lit(float(max(1, n - 1)))).drop("rank_")


def cume_dist(df: DataFrame, keys: Keys, id: Ids, **sort) -> DataFrame:  # noqa: A002
    n = df.count()
    b, t = ties(df, keys, id, **sort)
    return b.join(t, b["key_"].eqNullSafe(t["key_"])).select(*df.columns, ((F.col("first_") + F.col("many_")) / F.lit(float(max(1, n)))).alias("cume_dist"))


def dense_rank(df: DataFrame, keys: Keys, id: Ids, rows: int = 4096, **sort) -> DataFrame:  # noqa: A002
    """Distinct keys before, counted by block of their first row: a running count in each block plus the blocks before."""
    b, t = ties(df, keys, id, **sort)
    t = t.withColumn("at_", F.expr(f"first_ div {rows}")).withColumn("in_", F.row_number().over(Window.partitionBy("at_").orderBy("first_")))
    per = t.groupBy("at_").agg(F.count("*").alias("n_"))
    per = per.select(F.col("at_").alias("b_"), (F.sum("n_").over(Window.orderBy("at_")) - F.col("n_")).alias("before_"))
    t = t.join(per, F.col("at_") == F.col("b_"))
    return b.join(t, b["key_"].eqNullSafe(t["key_"])).select(*df.columns, (F.col("in_") + F.col("before_")).alias("dense_rank"))


def ntile(df: DataFrame, keys: Keys, id: Ids, k: int, **sort) -> DataFrame:  # noqa: A002
    """k parts of equal size; the first n mod k have one more."""
    n = df.count()
    size, more = divmod(n, k)
    o = F.col("ordinal")
    tile = F.when(o < more * (size + 1), F.floor(o / (size + 1))).otherwise(more + F.floor((o - more * (size + 1)) / max(1, size))) + 1
    return ordinals(df, keys, id, **sort).withColumn("ntile", tile.cast("int")).drop("ordinal")


def neighbour(df: DataFrame, keys: Keys, id: Ids, value: str, name: str, offset: int = 1, **sort) -> DataFrame:  # noqa: A002
    """The value ``offset`` rows before (or, if negative, behind) in the whole order: an equi-join on ordinals."""
    o = ordinals(df, keys, id, **sort).checkpoint()
    other = o.select((F.col("ordinal") + offset).alias("o_"), F.col(value).alias(name))
    return o.join(other, o["ordinal"] == other["o_"], "left").select(*df.columns, "ordinal", name)


def prefix_sum(df: DataFrame, keys: Keys, id: Ids, value: str, name: str = "running", rows: int = 4096, **sort) -> DataFrame:  # noqa: A002
    """Running sum over the whole order: in blocks, plus the sums of the blocks before."""
    b = blocks(df, keys, id, rows, **sort).checkpoint()
    per = b.groupBy("block").agg(F.sum(value).alias("t_"))
    before = F.sum("t_").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1))
    per = per.select(F.col("block").alias("b_"), F.coalesce(before, F.lit(0)).alias("before_"))
    inside = F.sum(value).over(Window.partitionBy("block").orderBy("ordinal").rowsBetween(Window.unboundedPreceding, 0))
    out = b.withColumn(name, inside).join(per, F.col("block") == F.col("b_"))
    return out.withColumn(name, F.col(name) + F.col("before_")).drop("b_", "before_", "block")


def top(df: DataFrame, keys: Keys, id: Ids, k: int, **sort) -> DataFrame:  # noqa: A002
    """The k least rows with ordinals: only intervals that begin below k are sorted."""
    return page(df, keys, id, 0, k, **sort)


def page(df: DataFrame, keys: Keys, id: Ids, start: int, end: int, **sort) -> DataFrame:  # noqa: A002
    """Rows start..end-1 of the whole order: intervals outside are dropped before the last stage."""
    st = stages(df, keys, id, **sort)
    plan = group_intervals(st.sizes(), st.shape.line, st.shape.stride)
    plan = plan.withColumn("first_", F.min("base").over(Window.partitionBy("group"))).withColumn("last_", F.max(F.col("base") + F.col("n")).over(Window.partitionBy("group")))
    plan = plan.where((F.col("first_") < end) & (F.col("last_") > start)).select(F.col("interval").alias("i_"), F.col("group").alias("g_"), "first_")
    m = st.members.join(plan, F.col("interval") == F.col("i_"))
    from ..functions.keys import order_by

    at = F.row_number().over(Window.partitionBy("g_").orderBy(*order_by(keys, id))) - 1 + F.col("first_")
    return m.withColumn("ordinal", at.cast("long")).where((F.col("ordinal") >= start) & (F.col("ordinal") < end)).select(*df.columns, "ordinal")
