"""Sentinel merges of sorted lists, all pairs of a round as rows of one frame.

A frame of lists has: pair (which merge it belongs to), side (0 or 1), x (a struct that orders all elements, equal
elements of two sides included) and pos (0-based ordinal in its list); other columns travel along.

Every ``t``-th element of a list is a merge sentinel. In the order of both lists' sentinels, the stretch from one to the
next is a cell. With merged rank r and own rank k of the sentinel that opens it, a cell can only draw on segment k of
its own list and segment r - k - 1 of the other, whatever the data: at most 2t elements.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.keys import Ids, Keys, listed, packed
from ..plans.limits import Limits
from ..ship import stored
from .four_stage import sort_four_stage

PAIR = ["pair", "side", "x", "pos"]
#: The process that ranks a pair's sentinels reads x and k alone, so many times narrower than the rows that s counts.
SENTINELS = 64


def merge_sentinels(lists: DataFrame, t: Column | int) -> DataFrame:
    """pair, side, x, k (own rank) of the elements at 0, t, 2t.. of each list."""
    t = F.lit(t) if isinstance(t, int) else t
    return lists.where(F.col("pos") % t == 0).select("pair", "side", "x", F.floor(F.col("pos") / t).cast("long").alias("k"))


def build_cells(ranked: DataFrame) -> DataFrame:
    """pair, cell, lo, hi (null: unbounded), own side, seg_0 and seg_1 (null: none); ranked: pair, side, x, k, r."""
    w = Window.partitionBy("pair").orderBy("r")
    other = F.when(F.col("r") - F.col("k") - 1 >= 0, F.col("r") - F.col("k") - 1)
    return ranked.select(
        "pair", F.col("r").alias("cell"), F.col("x").alias("lo"), F.lead("x").over(w).alias("hi"), F.col("side").alias("own"),
        F.when(F.col("side") == 0, F.col("k")).otherwise(other).cast("long").alias("seg_0"), F.when(F.col("side") == 1, F.col("k")).otherwise(other).cast("long").alias("seg_1"),
    )


def rank_sentinels(s: DataFrame) -> DataFrame:
    """Merged rank of all sentinels of a pair: one process for each pair, by design."""
    return s.withColumn("r", (F.row_number().over(Window.partitionBy("pair").orderBy("x")) - 1).cast("long"))


def routes(cells: DataFrame) -> DataFrame:
    """Each cell once for every segment it reads."""
    sides = F.array(F.struct(F.lit(0).alias("side"), F.col("seg_0").alias("seg")), F.struct(F.lit(1).alias("side"), F.col("seg_1").alias("seg")))
    return cells.withColumn("_s", F.explode(sides)).where("_s.seg is not null").select("pair", "cell", "lo", "hi", "own", F.col("_s.side").alias("side"), F.col("_s.seg").alias("seg"))


def feed_segments(lists: DataFrame, cells: DataFrame, t: Column | int) -> DataFrame:
    """Whole segments to each cell, outsiders included (``member`` tells): an equi-join on the segment's number."""
    t = F.lit(t) if isinstance(t, int) else t
    e = lists.withColumn("seg", F.floor(F.col("pos") / t).cast("long"))
    fed = e.join(routes(cells), ["pair", "side", "seg"])
    return fed.withColumn("member", (F.col("x") >= F.col("lo")) & (F.col("hi").isNull() | (F.col("x") < F.col("hi"))))


def feed_members(lists: DataFrame, cells: DataFrame, t: Column | int) -> DataFrame:
    """Each element to its own cell alone: in the order of a segment and its cells' first elements, the last cell before it."""
    t = F.lit(t) if isinstance(t, int) else t
    e = lists.withColumn("seg", F.floor(F.col("pos") / t).cast("long")).withColumn("_flag", F.lit(1))
    c = routes(cells).select("pair", "side", "seg", F.col("lo").alias("x"), "cell", "own").withColumn("_flag", F.lit(0))
    both = e.unionByName(c, allowMissingColumns=True)
    upto = Window.partitionBy("pair", "side", "seg").orderBy("x", "_flag").rowsBetween(Window.unboundedPreceding, 0)
    found = both.withColumn("cell", F.last("cell", True).over(upto)).withColumn("own", F.last("own", True).over(upto))
    return found.where("_flag = 1").drop("_flag").withColumn("member", F.lit(True))


def cell_base(members: DataFrame) -> DataFrame:
    """pair, cell, base: running sums of the cells' sizes."""
    n = members.groupBy("pair", "cell").agg(F.count("*").alias("n"))
    before = F.sum("n").over(Window.partitionBy("pair").orderBy("cell").rowsBetween(Window.unboundedPreceding, -1))
    return n.select("pair", "cell", F.coalesce(before, F.lit(0)).alias("base"))


def merge_round(lists: DataFrame, t: int, base: str = "ordinal", feed: str = "segment", keep: bool = True) -> DataFrame:
    """One constant-depth merge of every pair: the lists with ``pos`` counted in the merged list.

    base: ``ordinal`` counts what the other segment has below the cell; ``shortcut`` reads the same off the place among
    all that was fed; ``prefix`` adds up the sizes of the cells before. The first two need ``feed="segment"``.
    """
    cells = build_cells(rank_sentinels(merge_sentinels(lists, t)))
    cells = stored(cells) if keep else cells
    w = Window.partitionBy("pair", "cell")
    if feed == "pruned" or base == "prefix":
        fed = (feed_members if feed == "pruned" else feed_segments)(lists, cells, t).where("member")
        fed = fed.select(*lists.columns, "cell")
        if keep:  # the cells' sizes are read off the stored places, not from a second feed
            at = stored(fed.withColumn("_p", F.row_number().over(w.orderBy("x")) - 1).withColumn("_full", F.count("*").over(w)))
            before = F.sum("_full").over(Window.partitionBy("pair").orderBy("cell").rowsBetween(Window.unboundedPreceding, -1))
            first = at.where("_p = 0").select("pair", "cell", F.coalesce(before, F.lit(0)).alias("base"))
            return at.drop("_full").join(first, ["pair", "cell"]).withColumn("pos", (F.col("base") + F.col("_p")).cast("long")).select(lists.columns)
        at = fed.withColumn("_p", F.row_number().over(w.orderBy("x")) - 1).join(cell_base(fed), ["pair", "cell"])
        return at.withColumn("pos", (F.col("base") + F.col("_p")).cast("long")).select(lists.columns)
    info = cells.select("pair", "cell", F.when(F.col("own") == 0, F.col("seg_0")).otherwise(F.col("seg_1")).alias("k"), F.when(F.col("own") == 0, F.col("seg_1")).otherwise(F.col("seg_0")).alias("o"))
    fed = feed_segments(lists, cells, t).join(info, ["pair", "cell"])
    before = F.col("k") * t + F.coalesce(F.col("o") * t, F.lit(0))
    if base == "shortcut":
        q = F.row_number().over(w.orderBy("x")) - 1
        return fed.withColumn("_q", before + q).where("member").withColumn("pos", F.col("_q").cast("long")).select(lists.columns)
    if base != "ordinal":
        raise ValueError("base is ordinal, shortcut or prefix")
    below = F.sum(((F.col("side") != F.col("own")) & (F.col("x") < F.col("lo"))).cast("long")).over(w)
    fed = fed.withColumn("_below", below).where("member")
    place = F.row_number().over(w.orderBy("x")) - 1
    return fed.withColumn("pos", (before + F.col("_below") + place).cast("long")).select(lists.columns)


def merge_base(lists: DataFrame) -> DataFrame:
    """Two short lists in one process: rank their union."""
    return lists.withColumn("pos", (F.row_number().over(Window.partitionBy("pair").orderBy("x")) - 1).cast("long"))


def merge_recursive(lists: DataFrame, s: int, feed: str = "pruned", depth: int = 12) -> DataFrame:
    """Sentinels every sqrt(n): their merge and the cells' merges are smaller merges, all pairs of a level in one frame.

    A pair whose longer list has at most s elements is ranked at once; ``t`` is each pair's own.
    """
    others = [c for c in lists.columns if c not in PAIR]  # what travels along, as one struct: levels use the same names
    load = F.struct(*others) if others else F.struct(F.lit(0).alias("none"))
    out = merge_level(lists.select(*PAIR, load.alias("load")), s, feed, depth)
    return out.select(*[F.col(c) if c in PAIR else F.col(f"load.{c}").alias(c) for c in lists.columns])


def merge_level(lists: DataFrame, s: int, feed: str, depth: int) -> DataFrame:
    long_ = lists.groupBy("pair").agg(F.max("pos").alias("_most"))
    if depth == 0 or (long_.agg(F.max("_most")).first()[0] or 0) < s:
        return merge_base(lists)
    long_ = long_.withColumn("_t", F.greatest(F.lit(2), F.ceil(F.sqrt(F.col("_most") + 1.0))).cast("long"))
    sized = stored(lists.join(long_, "pair"))
    small, large = sized.where(F.col("_most") < s).select(lists.columns), sized.where(F.col("_most") >= s)
    tops = merge_sentinels(large, F.col("_t"))
    inner = merge_recursive(tops.select("pair", "side", "x", F.col("k").alias("pos"), F.col("k").alias("_k")), s, feed, depth - 1)
    cells = stored(build_cells(inner.select("pair", "side", "x", F.col("_k").alias("k"), F.col("pos").alias("r"))))
    fed = (feed_members if feed == "pruned" else feed_segments)(large, cells, F.col("_t")).where("member")
    fed = stored(fed.select(*lists.columns, "cell").withColumn("_first", F.min("pos").over(Window.partitionBy("pair", "cell", "side"))))
    child = fed.withColumn("_up", F.col("pair")).withColumn("pair", F.struct("pair", "cell")).withColumn("pos", F.col("pos") - F.col("_first"))
    done = merge_recursive(child, s, feed, depth - 1)
    back = done.drop("pair").withColumnRenamed("_up", "pair")
    base = cell_base(fed)
    out = back.join(base, ["pair", "cell"]).withColumn("pos", (F.col("base") + F.col("pos")).cast("long")).select(lists.columns)
    return out.unionByName(merge_base(small))


def as_list(df: DataFrame, keys: Keys, id: Ids, number: Column | int, ordinal: str | None = None, most: int = 1 << 20) -> DataFrame:  # noqa: A002
    """A sorted list as a frame: list_no, x (ends with the list's number, so that equal elements keep apart), pos.

    pos is the column ``ordinal`` where the input comes sorted. Otherwise lists of up to ``most`` rows are ranked by one
    process each, and if any list is longer, one four-stage sort numbers all lists at once.
    """
    no = F.lit(number) if isinstance(number, int) else number
    out = df.withColumn("list_no", no.cast("long"))
    key = packed(df, keys, [])
    x = F.struct(key.alias("k"), F.col("list_no").alias("l"), F.struct(*[F.col(c) for c in ([id] if isinstance(id, str) else id)]).alias("i"))
    out = out.withColumn("x", x)
    if ordinal:
        return out.withColumn("pos", F.col(ordinal).cast("long"))
    longest = out.groupBy("list_no").agg(F.count("*").alias("n"))
    if (longest.agg(F.max("n")).first()[0] or 0) > most:
        sorted_ = sort_four_stage(out, ["list_no", *listed(keys)], id, line_by="hash", grouping="blocked")
        first = longest.select(F.col("list_no").alias("_l"), (F.sum("n").over(Window.orderBy("list_no")) - F.col("n")).alias("_before"))  # one row per list
        placed = sorted_.join(first, F.col("list_no").eqNullSafe(F.col("_l")))
        return placed.withColumn("pos", (F.col("ordinal") - F.col("_before")).cast("long")).drop("_l", "_before", "ordinal")
    return out.withColumn("pos", (F.row_number().over(Window.partitionBy("list_no").orderBy("x")) - 1).cast("long"))


def merge_two(left: DataFrame, right: DataFrame, limits: Limits, base: str = "ordinal", feed: str = "segment", recursive: bool = False, t: int | None = None) -> DataFrame:
    """Two lists (from ``as_list``, numbers 0 and 1) merged: their rows with ``ordinal``. Lists may be empty or unequal."""
    both = left.unionByName(right, allowMissingColumns=True).withColumn("pair", F.lit(0).cast("long")).withColumn("side", F.col("list_no").cast("int"))
    both = stored(both)
    t = t or limits.s
    if not recursive and -(-both.count() // t) + 2 > SENTINELS * limits.slack * limits.s:
        recursive = True  # the process that ranks all sentinels would read more than it may
    out = merge_recursive(both, limits.s, "segment" if feed == "segment" else "pruned") if recursive else merge_round(both, t, base, feed)
    return out.withColumnRenamed("pos", "ordinal").drop("pair", "side", "x")


def merge_many(lists: DataFrame, limits: Limits, count: int | None = None, recursive: bool = False) -> DataFrame:
    """A tree of two-list merges over ``list_no`` 0..m-1; a list without partner passes. All pairs of a round are one job."""
    m = (lists.agg(F.max("list_no")).first()[0] or 0) + 1 if count is None else count
    cur = lists.withColumn("_no", F.col("list_no"))
    while m > 1:
        pairs = cur.withColumn("pair", F.expr("_no div 2")).withColumn("side", (F.col("_no") % 2).cast("int"))
        alone = pairs.where(F.col("pair") == m // 2) if m % 2 else None
        both = pairs.where(F.col("pair") != m // 2) if m % 2 else pairs
        out = merge_recursive(both, limits.s) if recursive else merge_round(both, limits.s, "prefix", "pruned", keep=False)
        out = out.unionByName(alone) if alone is not None else out
        m = (m + 1) // 2
        cur = stored(out.withColumn("_no", F.col("pair")).drop("pair", "side"))
    return cur.withColumnRenamed("pos", "ordinal").drop("x", "_no")


def sort_merge_runs(df: DataFrame, keys: Keys, id: str, limits: Limits, recursive: bool = False) -> DataFrame:  # noqa: A002
    """Runs of s elements by dense id, each sorted by one process, then the merge tree."""
    x = packed(df, keys, id)
    runs = df.select(F.expr(f"`{id}` div {limits.s}").cast("long").alias("list_no"), x.alias("x"), F.struct(*df.columns).alias("row"))
    runs = runs.withColumn("pos", (F.row_number().over(Window.partitionBy("list_no").orderBy("x")) - 1).cast("long"))
    return merge_many(runs, limits, recursive=recursive).select("row.*", "ordinal")


def set_operation(left: DataFrame, right: DataFrame, limits: Limits, kind: str) -> DataFrame:
    """union, intersect or except of the key values of two sorted lists, from one merge: equal keys are neighbours.

    A tie run may cross cells; it is judged by its key, which one exchange brings together.
    """
    merged = merge_two(left, right, limits)
    sides = merged.withColumn("k", F.col("key")).groupBy("k").agg(F.min("list_no").alias("a"), F.max("list_no").alias("b"), F.min("ordinal").alias("ordinal"))
    rule = {"union": "true", "intersect": "a < b", "except": "b = 0"}[kind]
    return sides.where(rule).select("k", "ordinal")
