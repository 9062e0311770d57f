"""The recursive sentinel sort: every box of the four-stage sort is a smaller sort, column 3 sorts or merges.

All boxes of a column are rows of one frame (key ``box``, a number), so a column is one job, not one for each process.
Lines are cut by a hash of the element, so that no box needs dense numbers. Each column ends in a stored table, whose size
the planner knows at every level. The boxes of a column are counted: those that one process may read are ranked at once,
only larger ones recurse, so that the depth follows from what the boxes hold and not from the most they could hold.
In the all-sort variant boxes of at most ``TASK`` rows are dealt to a task as a whole, which runs their columns on arrays.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, replace
from functools import partial

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.keys import Ids, Keys, check, packed
from ..plans.limits import Limits
from ..ship import stored
from .boxes import on_arrays, sorter
from .lines import attach_ordinals, prefix_base
from .merge import SENTINELS, merge_recursive, merge_round
from .tree import tree_reduce


def levels(n: int, s: int) -> int:
    """The least l with s ** (1.5 ** l) >= n."""
    return 0 if n <= s else math.ceil(math.log(math.log(n) / math.log(s)) / math.log(1.5) - 1e-12)


#: Numbers of boxes stay below this; above it they are numbered anew.
MOST = 1 << 62
#: Boxes of at most so many rows may stay in one task; its processes read as few of them as any other.
TASK = 1 << 17


@dataclass(frozen=True)
class How:
    """s and what a process may read in practice, the methods of columns 3 and 4 and of the counts, and the depth so far."""

    s: int
    cap: int
    col3: str
    col4: str
    counts: str
    depth: int = 0


def ranked(frame: DataFrame) -> DataFrame:
    """One process for each box."""
    w = Window.partitionBy("box")
    return frame.withColumn("pos", (F.row_number().over(w.orderBy("x")) - 1).cast("long")).withColumn("size", F.count("*").over(w))


def in_tasks(frame: DataFrame, how: How) -> DataFrame:
    """Each box in one task, which sets up all columns of its sort."""
    kinds = ", ".join(f"`{c}` {frame.schema[c].dataType.simpleString()}" for c in ("box", "x", "load"))
    dealt = frame.select("box", "x", "load").repartition("box").sortWithinPartitions("box")
    return dealt.mapInArrow(sorter(how.s, how.cap), f"{kinds}, pos long, size long")


def sort_boxes(frame: DataFrame, top: int, how: How) -> DataFrame:
    """frame: box (below ``top``), x and others; returns it with ``pos``, the place of x in its box, and ``size``, its box's
    number of rows. The others travel as one struct."""
    others = [c for c in frame.columns if c not in ("box", "x")]
    load = F.struct(*others) if others else F.struct(F.lit(0).alias("none"))
    flat = frame.select("box", "x", load.alias("load"))
    p = F.greatest(F.lit(2), F.ceil(F.cbrt(F.col("size").cast("double")) - 1e-9)).cast("long")
    sizes = flat.groupBy("box").agg(F.count("*").alias("size")).withColumn("p", p).withColumn("lines", F.ceil(F.col("size") / (F.col("p") * F.col("p"))).cast("long"))
    sizes = stored(sizes)
    whole = how.col3 == how.col4 == "sort" and TASK > how.cap and on_arrays(flat.schema["x"].dataType)
    reach, settled = (TASK, partial(in_tasks, how=how)) if whole else (how.cap, ranked)
    large = F.col("size") > reach
    most, least, lines, sentinels = sizes.agg(F.max("size"), F.min("size"), F.max(F.when(large, F.col("lines"))), F.max(F.when(large, F.expr("size div p") + F.col("lines")))).first()
    if (most or 0) <= how.cap:
        out = ranked(flat)
    elif most <= reach:
        out = settled(flat)
    else:
        wide = sizes.where(large)
        if top * (sentinels + 1) >= MOST:
            wide = stored(attach_ordinals(wide, "new"))
            top = wide.count()
            old = wide.select("box", "new")
            out = sort_level(flat.join(wide, "box").withColumn("box", F.col("new")).drop("new"), lines, sentinels + 1, top, how)
            out = out.withColumnRenamed("box", "new").join(old, "new").drop("new").select("box", "x", "load", "pos", "size")
        else:
            out = sort_level(flat.join(wide, "box"), lines, sentinels + 1, top, how)
        if least <= reach:
            out = out.unionByName(settled(flat.join(sizes.where(~large).select("box"), "box")))
    return out.select("box", "x", *[F.col(f"load.{c}").alias(c) for c in others], "pos", "size")


def sort_level(f: DataFrame, many: int, stops: int, top: int, how: How) -> DataFrame:
    """f: box, x, load and the box's size, p and lines; at most ``many`` lines and ``stops`` intervals to a box."""
    deeper = replace(how, depth=how.depth + 1)
    up, line = F.expr(f"box div {many}"), F.col("box") % many
    # column 1: sort the lines
    cut = F.pmod(F.xxhash64("x", F.lit(how.depth)), F.col("lines"))
    lines = f.select((F.col("box") * many + cut).alias("box"), "x", "load", F.col("p").alias("_p"), F.col("size").alias("_n"))
    c1 = stored(sort_boxes(lines, top * many, deeper).withColumnRenamed("pos", "_r").withColumnRenamed("size", "_len"))
    # column 2: sort the sentinels of each box
    sent = c1.where(((F.col("_r") + 1) % F.col("_p") == 0) | (F.col("_r") == F.col("_len") - 1)).select(up.alias("box"), "x")
    c2 = stored(sort_boxes(sent, top, deeper).select(F.col("box").alias("_up"), "x", F.col("pos").alias("_a"), F.col("size").alias("_many")))
    # column 3: each line with all sentinels of its box; an element's interval is its gain in place
    kinds = c1.where("_r = 0").select("box", up.alias("_up"))
    copies = kinds.join(c2, "_up").select("box", F.struct(F.col("x").alias("e"), F.lit(1).alias("f")).alias("x"), "_a")
    elems = c1.select("box", F.struct(F.col("x").alias("e"), F.lit(0).alias("f")).alias("x"), "load", "_r", "_n")
    if how.col3 == "merge":
        both = elems.withColumn("side", F.lit(0)).withColumn("pos", F.col("_r")).unionByName(copies.withColumn("side", F.lit(1)).withColumnRenamed("_a", "pos"), allowMissingColumns=True)
        both = stored(both.withColumnRenamed("box", "pair"))
        longest = max(c1.agg(F.max("_len")).first()[0], c2.agg(F.max("_many")).first()[0])
        short = 2 * -(-longest // how.s) <= SENTINELS * how.cap  # what the process reads that ranks a pair's sentinels
        merged = merge_round(both, how.s, "prefix", "pruned") if short else merge_recursive(both, how.s)
        c3 = merged.where("side = 0").drop("side").withColumnRenamed("pair", "box")
    elif how.col3 == "sort":
        both = elems.unionByName(copies.drop("_a"), allowMissingColumns=True)
        c3 = sort_boxes(both, top * many, deeper).where("x.f = 0").drop("size")
    else:
        raise ValueError("col3 is merge or sort")
    gain = F.col("pos") - F.col("_r")
    c3 = stored(c3.select((up * stops + gain).cast("long").alias("box"), F.col("x.e").alias("x"), "load", "_r", line.alias("_line"), "_n"))
    # counts: how many elements lie below each interval of a box
    if how.counts == "tree":
        per_line = c3.groupBy("box", "_line").agg(F.count("*").alias("n"))
        total = tree_reduce(per_line.withColumn("_row", F.row_number().over(Window.partitionBy("box").orderBy("_line")) - 1), "n", Limits(how.s), "sum", by=["box"], pos="_row").withColumnRenamed("value", "n")
    else:
        total = c3.groupBy("box").agg(F.count("*").alias("n"))
    total = total.select(F.expr(f"box div {stops}").alias("_u"), (F.col("box") % stops).alias("_i"), "n")
    base = prefix_base(total, "_i", "n", ("_u",)).select((F.col("_u") * stops + F.col("_i")).alias("box"), "base")
    # column 4: sort each interval, or merge the runs that the lines give it
    if how.col4 == "merge_tree":
        c4 = merge_runs(c3, how)
    elif how.col4 == "sort":
        c4 = sort_boxes(c3.drop("_r", "_line"), top * stops, deeper)
    else:
        raise ValueError("col4 is sort or merge_tree")
    return c4.join(base, "box").select(F.expr(f"box div {stops}").alias("box"), "x", "load", (F.col("base") + F.col("pos")).cast("long").alias("pos"), F.col("_n").alias("size"))


def merge_runs(c3: DataFrame, how: How) -> DataFrame:
    """Each interval's runs, one of each line, merged: as many neighbours at once as one process may read, then by twos."""
    box = Window.partitionBy("box")
    runs = c3.withColumn("_at", F.row_number().over(box.orderBy("_line", "_r")) - 1)
    run = Window.partitionBy("box", "_line")
    runs = runs.withColumn("_from", F.min("_at").over(run)).withColumn("_long", F.count("*").over(run) > how.s)
    together = F.when(F.count("*").over(box) <= how.cap, F.struct(F.lit(0).cast("long").alias("a"), F.lit(0).cast("long").alias("b")))
    together = together.otherwise(F.struct(F.floor(F.col("_from") / how.s).alias("a"), F.when(F.col("_long"), F.col("_from") + 1).otherwise(0).cast("long").alias("b")))
    runs = runs.withColumn("_g", together).drop("_at", "_from", "_long")
    runs = runs.withColumn("_run", F.dense_rank().over(box.orderBy("_g")) - 1)
    runs = runs.withColumn("pos", F.row_number().over(Window.partitionBy("box", "_run").orderBy("x")).cast("long") - 1)
    return tree_of_runs(stored(runs.drop("_r", "_line", "_g")), how.s)


def tree_of_runs(runs: DataFrame, s: int) -> DataFrame:
    """Runs 0, 1, 2.. of each box merged in rounds; a run without partner meets an empty one, and a box of one run is done."""
    several = runs.groupBy("box").agg((F.max("_run") + 1).alias("_most"))
    cur = stored(runs.join(several, "box"))
    most, done = cur.agg(F.max("_most")).first()[0] or 0, []
    while most > 1:
        done.append(cur.where("_most = 1"))
        left = cur.where("_most > 1").withColumn("pair", F.struct("box", F.expr("_run div 2").alias("q"))).withColumn("side", (F.col("_run") % 2).cast("int"))
        cur = merge_round(stored(left), max(2, s), "prefix", "pruned").withColumn("_run", F.col("pair.q")).drop("pair", "side").withColumn("_most", F.expr("(_most + 1) div 2"))
        most = (most + 1) // 2
        cur = stored(cur) if most > 1 else cur
    for part in done:
        cur = cur.unionByName(part)
    return cur.drop("_run", "_most")


def sort_recursive(df: DataFrame, keys: Keys, id: Ids, limits: Limits, col3: str = "merge", col4: str = "sort", counts: str = "tree") -> DataFrame:  # noqa: A002
    """The rows with ``ordinal``, for any n; the number of levels follows from the boxes' sizes, s and slack."""
    check(df, keys, id)
    frame = df.select(F.lit(0).cast("long").alias("box"), packed(df, keys, id).alias("x"), F.struct(*df.columns).alias("row"))
    return sort_boxes(frame, 1, How(limits.s, limits.slack * limits.s, col3, col4, counts)).select("row.*", F.col("pos").alias("ordinal"))
