"""Ordinals, lines, ranks in lines, sentinels and prefix sums: the parts that all sorts and merges share."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.keys import Ids, Keys, order_by


def attach_ordinals(df: DataFrame, name: str = "ordinal", mode: str = "dense") -> DataFrame:
    """A unique whole number for each row in any order: 0..n-1 (dense) or with gaps (sparse).

    Dense numbers come from the number of rows in each partition before; the rows are checkpointed first, so that a
    recomputed partition can't be numbered differently.
    """
    if mode == "sparse":
        return df.withColumn(name, F.monotonically_increasing_id())
    if mode != "dense":
        raise ValueError("mode is dense or sparse")
    fixed = df.withColumn("_m", F.monotonically_increasing_id()).checkpoint()
    part, place = F.shiftright("_m", 33), F.col("_m").bitwiseAND((1 << 33) - 1)
    sizes = fixed.groupBy(part.alias("_part")).agg(F.count("*").alias("_n"))
    before = sizes.select("_part", (F.sum("_n").over(Window.orderBy("_part")) - F.col("_n")).alias("_before"))
    return fixed.withColumn("_part", part).join(F.broadcast(before), "_part").withColumn(name, F.col("_before") + place).drop("_m", "_part", "_before")


def line_of(id: str, length: int, by: str = "ordinal", lines: int = 1) -> Column:  # noqa: A002
    """The line of a row: by its dense id, by its scan partition, or by a hash of the id."""
    if by == "ordinal":
        return F.expr(f"cast(`{id}` div {length} as bigint)")
    if by == "partition":
        return F.spark_partition_id().cast("long")
    if by == "hash":
        return F.pmod(F.xxhash64(F.col(id)), F.lit(max(1, lines))).cast("long")
    raise ValueError("lines are cut by ordinal, partition or hash")


def rank_within(df: DataFrame, by: list[str], keys: Keys, id: Ids, name: str = "r", size: str | None = "q") -> DataFrame:  # noqa: A002
    """In-group ordinal (and group size): one exchange on ``by``, one sort."""
    w = Window.partitionBy(*by)
    out = df.withColumn(name, (F.row_number().over(w.orderBy(*order_by(keys, id))) - 1).cast("long"))
    return out.withColumn(size, F.count("*").over(w)) if size else out


def arriving_sorted(df: DataFrame, by: list[str], order: list[Column]) -> DataFrame:
    """Each process' input in the order it wants: the exchange deals by ``by`` and sorts, a window over the same finds it so."""
    return df.repartition(*by).sortWithinPartitions(*by, *order)


def is_sentinel(stride: int, r: str = "r", q: str = "q") -> Column:
    """Every stride-th of a line and its last, so that no interval is unbounded above."""
    return ((F.col(r) + 1) % stride == 0) | (F.col(r) == F.col(q) - 1)


def prefix_base(counts: DataFrame, at: str, n: str = "n", by: tuple[str, ...] = (), block: int = 4096) -> DataFrame:
    """``base``: the sum of n over smaller ``at`` (within ``by``), in two steps, so that no task sees more than a block."""
    cut = F.expr(f"`{at}` div {block}")
    inner = Window.partitionBy(*by, "_block").orderBy(at).rowsBetween(Window.unboundedPreceding, -1)
    c = counts.withColumn("_block", cut).withColumn("_in", F.coalesce(F.sum(n).over(inner), F.lit(0)))
    totals = c.groupBy(*by, "_block").agg(F.sum(n).alias("_t"))
    outer = Window.partitionBy(*by).orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.withColumn("_before", F.coalesce(F.sum("_t").over(outer), F.lit(0))).drop("_t")
    for b in (*by, "_block"):
        totals = totals.withColumnRenamed(b, f"_of_{b}")
    on = F.lit(True)
    for b in (*by, "_block"):
        on = on & F.col(b).eqNullSafe(F.col(f"_of_{b}"))
    joined = c.join(totals, on).select(*counts.columns, (F.col("_in") + F.col("_before")).cast("long").alias("base"))
    return joined
