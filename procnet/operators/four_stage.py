"""The four-stage sentinel sort and what it leaves behind: sentinels, intervals, counts and groups.

Stage 1 ranks each line; stage 2 orders every stride-th element of all lines (the sentinels); stage 3 finds each
element's interval, the number of sentinels below it; stage 4 ranks each interval, or each group of intervals, and adds
what lies below. A line gives at most ``stride`` elements to an interval, whatever the order of the data, so that every
task's input is bounded beforehand. Two exchanges carry the rows when bounds are searched, three when lines and
sentinels are merged in a window.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.keys import Ids, Keys, OrderKey, check, listed, order_by, packed
from ..plans.limits import Limits, Shape
from .lines import arriving_sorted, attach_ordinals, is_sentinel, line_of, prefix_base, rank_within


@dataclass
class Stages:
    """Frames of each stage. rows: input, line, r, q; sentinels: keys, id, line, r, sentinel; members: rows with interval."""

    shape: Shape
    keys: Keys
    id: Ids
    rows: DataFrame
    sentinels: DataFrame
    members: DataFrame

    def sizes(self) -> DataFrame:
        """interval, n, base: how many elements an interval holds and how many lie below it."""
        return prefix_base(self.members.groupBy("interval").agg(F.count("*").alias("n")), "interval")

    def cells(self) -> DataFrame:
        """line, interval, n for the pairs that are not empty."""
        return self.members.groupBy("line", "interval").agg(F.count("*").alias("n"))

    def counts_below(self) -> DataFrame:
        """sentinel, below: elements of all lines strictly below each sentinel, as running sums of each line's counts."""
        lines = self.rows.select("line").distinct()
        grid = lines.crossJoin(self.sentinels.select(F.col("sentinel").alias("interval"))).join(self.cells(), ["line", "interval"], "left")
        run = F.sum(F.coalesce("n", F.lit(0))).over(Window.partitionBy("line").orderBy("interval"))
        per_line = grid.select("line", "interval", run.alias("upto"))
        total = per_line.groupBy("interval").agg(F.sum("upto").alias("upto"))
        return total.select(F.col("interval").alias("sentinel"), (F.col("upto") - 1).alias("below"))  # the sentinel itself is not below


def ranked_lines(df: DataFrame, keys: Keys, id: Ids, shape: Shape, line_by: str, sorted_input: bool = False) -> DataFrame:  # noqa: A002
    if "line" in df.columns or "r" in df.columns or "q" in df.columns or "interval" in df.columns:
        raise ValueError("columns line, r, q and interval are taken by the sort")
    at = line_of(listed(id)[0], shape.line, line_by, max(1, shape.lines))
    cut = df.withColumn("line", at)
    if line_by == "partition":
        cut = cut.checkpoint()  # a recomputed scan may cut other lines
    if sorted_input:
        cut = arriving_sorted(cut, ["line"], order_by(keys, id))
    return rank_within(cut, ["line"], keys, id)


def pick_sentinels(ranked: DataFrame, keys: Keys, id: Ids, stride: int) -> DataFrame:  # noqa: A002
    """Sentinels of all lines in order; one process ranks them by design, its size is bounded by the shape."""
    names = list(dict.fromkeys([OrderKey.parse(k).column for k in listed(keys)] + listed(id)))
    s = ranked.where(is_sentinel(stride)).select(*names, "line", "r")
    return s.withColumn("sentinel", (F.row_number().over(Window.orderBy(*order_by(keys, id))) - 1).cast("long"))


def by_window(ranked: DataFrame, sentinels: DataFrame, keys: Keys, id: Ids) -> DataFrame:  # noqa: A002
    """Each line with a copy of all sentinels: the interval is the number of copies that come before the element."""
    names = list(dict.fromkeys([OrderKey.parse(k).column for k in listed(keys)] + listed(id)))
    lines = ranked.select("line").distinct()
    copies = sentinels.select(*names).crossJoin(lines).withColumn("_flag", F.lit(1))
    both = ranked.withColumn("_flag", F.lit(0)).unionByName(copies, allowMissingColumns=True)
    before = Window.partitionBy("line").orderBy(*order_by(keys, id), F.col("_flag")).rowsBetween(Window.unboundedPreceding, -1)
    return both.withColumn("interval", F.coalesce(F.sum("_flag").over(before), F.lit(0)).cast("long")).where("_flag = 0").drop("_flag")


def by_rank_difference(ranked: DataFrame, sentinels: DataFrame, keys: Keys, id: Ids) -> DataFrame:  # noqa: A002
    """The same from two positions: that in the line with sentinels, less that in the line alone."""
    names = list(dict.fromkeys([OrderKey.parse(k).column for k in listed(keys)] + listed(id)))
    copies = sentinels.select(*names).crossJoin(ranked.select("line").distinct()).withColumn("_flag", F.lit(1))
    both = ranked.withColumn("_flag", F.lit(0)).unionByName(copies, allowMissingColumns=True)
    merged = F.row_number().over(Window.partitionBy("line").orderBy(*order_by(keys, id), F.col("_flag"))) - 1
    return both.withColumn("_m", merged).where("_flag = 0").withColumn("interval", (F.col("_m") - F.col("r")).cast("long")).drop("_flag", "_m")


def by_theta(ranked: DataFrame, sentinels: DataFrame, keys: Keys, id: Ids) -> DataFrame:  # noqa: A002
    """A theta join on (lower, upper]; a reference for tests, quadratic in nature."""
    bounds = sentinels.select("sentinel", packed(sentinels, keys, id).alias("hi"))
    bounds = bounds.withColumn("lo", F.lag("hi").over(Window.orderBy("sentinel")))
    x = ranked.withColumn("_x", packed(ranked, keys, id))
    on = (F.col("_x") <= F.col("hi")) & (F.col("lo").isNull() | (F.col("_x") > F.col("lo")))
    return x.join(F.broadcast(bounds), on).drop("_x", "lo", "hi").withColumnRenamed("sentinel", "interval")


def by_search(ranked: DataFrame, sentinels: DataFrame, keys: Keys, id: Ids, most: int = 1 << 20) -> DataFrame:  # noqa: A002
    """Binary search of broadcast bounds, for one numeric or timestamp key without nulls and a whole-number id.

    No exchange: the bounds travel instead, and their number is checked against ``most`` first.
    """
    key = OrderKey.parse(listed(keys)[0])
    kind = dict(ranked.dtypes)[key.column]
    if len(listed(keys)) > 1 or key.desc or len(listed(id)) > 1 or kind == "string":
        raise TypeError("binary search takes one ascending number or timestamp and one id")
    as_number = (F.unix_micros(key.column) if kind == "timestamp" else F.col(key.column)).cast("long" if kind in ("timestamp", "bigint", "int") else "double")
    n = sentinels.count()
    if n > most:
        raise ValueError(f"{n} bounds are too many to broadcast; use the window form")
    got = sentinels.select(as_number.alias("k"), F.col(listed(id)[0]).cast("long").alias("i"), "sentinel").toPandas().sort_values("sentinel")
    sent = ranked.sparkSession.sparkContext.broadcast((got["k"].to_numpy(), got["i"].to_numpy()))

    @F.pandas_udf("long")
    def below(k: pd.Series, i: pd.Series) -> pd.Series:
        bk, bi = sent.value
        values = k.to_numpy()
        lo, hi = np.searchsorted(bk, values, "left"), np.searchsorted(bk, values, "right")
        for j in np.flatnonzero(lo < hi):  # equal keys: the id decides
            lo[j] += np.searchsorted(bi[lo[j] : hi[j]], i.iloc[j], "left")
        return pd.Series(lo)

    return ranked.withColumn("interval", below(as_number, F.col(listed(id)[0]).cast("long")))


SPLITS = {"window": by_window, "search": by_search, "rank_diff": by_rank_difference, "theta": by_theta}


def stages(df: DataFrame, keys: Keys, id: Ids, p: int | None = None, stride: int | None = None, line: int | None = None, split: str = "window", line_by: str = "ordinal", n: int | None = None, keep: bool = True, sorted_input: bool = False) -> Stages:  # noqa: A002
    """Stages 1 to 3. keep: checkpoint the ranked lines and the sentinels, so that stage 3 and later reads share them.
    sorted_input: lines reach their process in order."""
    check(df, keys, id)
    shape = Shape.of(df.count() if n is None else n, p, stride, line)
    ranked = ranked_lines(df, keys, id, shape, line_by, sorted_input)
    if keep:
        ranked = ranked.checkpoint()
    sentinels = pick_sentinels(ranked, keys, id, shape.stride)
    sentinels = sentinels.checkpoint() if keep else sentinels
    return Stages(shape, keys, id, ranked, sentinels, SPLITS[split](ranked, sentinels, keys, id))


def group_intervals(sizes: DataFrame, target: int, block: int, method: str = "blocked") -> DataFrame:
    """interval, n, base, group: neighbours packed until a group would pass the target.

    blocked: each block of ``block`` intervals is packed by itself from its running sum, a group stays below target plus
    its largest interval. greedy: the whole list in one process, as few groups as can be without splitting an interval.
    """
    if method == "blocked":
        cut = F.expr(f"interval div {block}")
        before = F.coalesce(F.sum("n").over(Window.partitionBy("_b").orderBy("interval").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        s = sizes.withColumn("_b", cut).withColumn("_g", F.floor(before / target))
        return s.withColumn("group", F.min("interval").over(Window.partitionBy("_b", "_g"))).drop("_b", "_g")
    if method != "greedy":
        raise ValueError("method is blocked or greedy")

    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("interval")
        out, first, total = [], None, 0
        for i, n in zip(pdf["interval"], pdf["n"], strict=True):
            if first is None or total + n > target:
                first, total = i, 0
            total += n
            out.append(first)
        return pdf.assign(group=out)

    return sizes.groupBy(F.lit(0).alias("_one")).applyInPandas(lambda pdf: pack(pdf[["interval", "n", "base"]]), "interval long, n long, base long, group long")


def sort_four_stage(df: DataFrame, keys: Keys, id: Ids | None, limits: Limits | None = None, p: int | None = None, split: str = "window", rule: str = "followers", line_by: str = "ordinal", grouping: str | None = None, group_size: int | None = None, carry: str = "inline", **more) -> DataFrame:  # noqa: A002
    """The input rows with ``ordinal``, their place in the order of keys and id.

    rule: ``followers`` subtracts the members behind an element from the count below its interval's sentinel;
    ``leaders`` adds those before it to the interval's base. grouping: ``blocked`` or ``greedy`` packs intervals into
    tasks of about ``group_size`` (default: a line). id None: dense ordinals are attached first. carry: ``inline`` moves
    all columns, ``late`` sorts key and id and joins the rest, ``none`` returns key, id and ordinal. With
    ``limits.sorted_input`` the exchanges deliver rows in order, so that a process only numbers what it reads.
    """
    if id is None:
        return sort_four_stage(attach_ordinals(df, "_id"), keys, "_id", limits, p, split, rule, line_by, grouping, group_size, carry, **more).drop("_id")
    narrow = df
    if carry != "inline":
        narrow = df.select(*dict.fromkeys([OrderKey.parse(k).column for k in listed(keys)] + listed(id)))
    delivered = bool(limits and limits.sorted_input)
    st = stages(narrow, keys, id, p, split=split, line_by=line_by, sorted_input=delivered, **more)
    if limits and st.shape.line > limits.slack * limits.s:
        raise ValueError(f"lines of {st.shape.line} pass the limit of {limits.s}; use the recursive sort")
    sizes = st.sizes()
    if grouping:
        plan = group_intervals(sizes, group_size or st.shape.line, st.shape.stride, grouping)
        plan = plan.withColumn("base", F.min("base").over(Window.partitionBy("group"))).withColumn("n", F.sum("n").over(Window.partitionBy("group")))
    else:
        plan = sizes.withColumn("group", F.col("interval"))
    # one row per interval: broadcast only when the planner sees that it is small
    m = st.members.join(plan.select(F.col("interval").alias("_i"), "group", "base", F.col("n").alias("_n")), F.col("interval") == F.col("_i"))
    if delivered:
        m = arriving_sorted(m, ["group"], order_by(keys, id, flip=rule == "followers"))
    if rule == "followers":
        behind = F.row_number().over(Window.partitionBy("group").orderBy(*order_by(keys, id, flip=True))) - 1
        ordinal = F.col("base") + F.col("_n") - 1 - behind
    elif rule == "leaders":
        ordinal = F.col("base") + F.row_number().over(Window.partitionBy("group").orderBy(*order_by(keys, id))) - 1
    else:
        raise ValueError("rule is followers or leaders")
    out = m.withColumn("ordinal", ordinal.cast("long")).drop("line", "r", "q", "interval", "_i", "group", "base", "_n")
    if carry == "late":
        right = out.select(*[F.col(c).alias(f"_j{i}") for i, c in enumerate(listed(id))], "ordinal")
        on = None
        for i, c in enumerate(listed(id)):
            one = df[c].eqNullSafe(right[f"_j{i}"])
            on = one if on is None else on & one
        out = df.join(right, on).select(*df.columns, "ordinal")
    return out
