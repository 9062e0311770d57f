"""Other ways to attach ordinals, for comparison: one reducer, sampled ranges, literal pivots, oversampling, Spark's own."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.keys import Ids, Keys, listed, order_by, packed
from .lines import prefix_base


def sort_single_reducer(df: DataFrame, keys: Keys, id: Ids) -> DataFrame:  # noqa: A002
    """One process sorts the whole file (Spark plans an exchange to a single partition)."""
    return df.withColumn("ordinal", (F.row_number().over(Window.orderBy(*order_by(keys, id))) - 1).cast("long"))


def by_partition(sorted_: DataFrame) -> DataFrame:
    """Ordinals of a frame whose partitions are sorted and in order: place in the partition plus the rows before it."""
    fixed = sorted_.withColumn("_m", F.monotonically_increasing_id()).checkpoint()
    part = F.shiftright("_m", 33)
    before = prefix_base(fixed.groupBy(part.alias("_g")).agg(F.count("*").alias("n")), "_g").select(F.col("_g").alias("_h"), "base")
    out = fixed.join(F.broadcast(before), part == F.col("_h"))
    return out.withColumn("ordinal", (F.col("base") + F.col("_m").bitwiseAND((1 << 33) - 1)).cast("long")).drop("_m", "_h", "base")


def sort_sampled_ranges(df: DataFrame, keys: Keys, id: Ids, parts: int = 8) -> DataFrame:  # noqa: A002
    """Ranges from Spark's random sample, then local sorts."""
    order = order_by(keys, id)
    return by_partition(df.repartitionByRange(parts, *order).sortWithinPartitions(*order))


def sort_builtin(df: DataFrame, keys: Keys, id: Ids) -> DataFrame:  # noqa: A002
    """Spark's global sort, numbered."""
    return by_partition(df.orderBy(*order_by(keys, id)))


def sample_hash(df: DataFrame, id: Ids, fraction: float, seed: int = 0) -> DataFrame:  # noqa: A002
    """A Bernoulli sample that depends on the rows' ids alone, so reruns agree."""
    at = F.pmod(F.xxhash64(F.lit(seed), *[F.col(c) for c in listed(id)]), F.lit(1 << 30))
    return df.where(at < int(fraction * (1 << 30)))


def sample_strata(df: DataFrame, id: Ids, by: str, fractions: dict, default: float = 0.0, seed: int = 0) -> DataFrame:  # noqa: A002
    """``sample_hash`` with a fraction of its own for each value of ``by`` (``default`` for values not named, null included)."""
    share = F.lit(float(default))
    for value, fraction in fractions.items():
        share = F.when(F.col(by).eqNullSafe(F.lit(value)), F.lit(float(fraction))).otherwise(share)
    at = F.pmod(F.xxhash64(F.lit(seed), *[F.col(c) for c in listed(id)]), F.lit(1 << 30))
    return df.where(at < (share * (1 << 30)).cast("long"))


def sort_oversampled(df: DataFrame, keys: Keys, id: Ids, parts: int = 8, oversample: int = 32, n: int | None = None, seed: int = 0) -> DataFrame:  # noqa: A002
    """Splitters are every ``oversample``-th of a random sample of parts * oversample elements; then one bucket a process.

    The splitters are ``parts - 1`` rows, whatever the data, so they are broadcast.
    """
    n = df.count() if n is None else n
    x = df.withColumn("_x", packed(df, keys, id))
    sample = sample_hash(x, id, min(1.0, parts * oversample / max(1, n)), seed).select("_x")
    place = F.row_number().over(Window.orderBy("_x"))
    cuts = sample.withColumn("_p", place).where(F.col("_p") % oversample == 0).agg(F.array_sort(F.collect_list("_x")).alias("_cuts"))
    b = x.crossJoin(F.broadcast(cuts)).withColumn("_b", F.aggregate(F.col("_cuts"), F.lit(0).cast("long"), lambda a, c: a + (c < F.col("_x")).cast("long")))
    return ranked_buckets(b.drop("_cuts"), "_b", "_x")


def ranked_buckets(df: DataFrame, bucket: str, x: str) -> DataFrame:
    base = prefix_base(df.groupBy(bucket).agg(F.count("*").alias("n")), bucket).select(F.col(bucket).alias("_i"), "base")
    out = df.join(F.broadcast(base), F.col(bucket) == F.col("_i"))
    place = F.row_number().over(Window.partitionBy(bucket).orderBy(x)) - 1
    return out.withColumn("ordinal", (F.col("base") + place).cast("long")).drop(bucket, x, "_i", "base")


def pivot_of(rule: str, turn: int) -> Column:
    """The pivot of each box as an aggregate."""
    if rule == "first":
        return F.min_by("_x", "_id")
    if rule == "random":
        return F.min_by("_x", F.xxhash64("_id", F.lit(turn)))
    if rule == "median3":
        three = F.array_sort(F.array(F.min_by("_x", F.xxhash64("_id", F.lit(turn))), F.min_by("_x", F.xxhash64("_id", F.lit(turn + 1000))), F.min_by("_x", F.xxhash64("_id", F.lit(turn + 2000)))))
        return F.element_at(three, 2)
    raise ValueError("pivot is first, random or median3")


def sort_pivot_rounds(df: DataFrame, keys: Keys, id: str, s: int, pivot: str = "random", cap: int = 40) -> tuple[DataFrame, int, bool]:  # noqa: A002
    """Boxes split by one pivot each until none has more than s elements: (rows with ordinal, rounds, whether the cap ended it).

    A box is named by the ordinal of its first element, so the last round needs no prefix sum. If the cap is reached the
    boxes left are sorted as they are: the result is right, but the bound on a task's input is lost.
    """
    cur = df.withColumn("_x", packed(df, keys, id)).withColumn("_id", F.col(id)).withColumn("_box", F.lit(0).cast("long")).checkpoint()
    rounds = 0
    while rounds < cap:
        big = cur.groupBy("_box").agg(F.count("*").alias("_n"), pivot_of(pivot, rounds).alias("_pivot")).where(F.col("_n") > s)
        if big.isEmpty():
            return finished(cur), rounds, False
        rounds += 1
        j = cur.join(big, "_box", "left")
        side = F.when(F.col("_x") < F.col("_pivot"), 0).when(F.col("_x") == F.col("_pivot"), 1).otherwise(2)
        j = j.withColumn("_side", F.when(F.col("_pivot").isNotNull(), side)).checkpoint()
        sizes = j.where("_side is not null").groupBy("_box").agg(F.sum((F.col("_side") == 0).cast("long")).alias("_lt"), F.sum((F.col("_side") == 1).cast("long")).alias("_eq"))
        j = j.join(sizes, "_box", "left")
        shift = F.when(F.col("_side") == 1, F.col("_lt")).when(F.col("_side") == 2, F.col("_lt") + F.col("_eq")).otherwise(0)
        cur = j.withColumn("_box", F.col("_box") + shift).drop("_n", "_pivot", "_side", "_lt", "_eq").checkpoint()
    return finished(cur), rounds, True


def finished(cur: DataFrame) -> DataFrame:
    place = F.row_number().over(Window.partitionBy("_box").orderBy("_x")) - 1
    return cur.withColumn("ordinal", (F.col("_box") + place).cast("long")).drop("_x", "_id", "_box")


def merge_sequential(lists: DataFrame) -> DataFrame:
    """One process merges all lists (frames from ``as_list``)."""
    return lists.withColumn("ordinal", (F.row_number().over(Window.orderBy("x")) - 1).cast("long")).drop("x", "pos")
