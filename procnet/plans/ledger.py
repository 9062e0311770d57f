"""Costs of sorts and merges as tables: one row per process (network, col, process, elems_in), made from the stages' counts.

The model counts elements that a process reads; ``charged`` raises each to the block size, ``work`` is linear or
x log2 x. Elapsed cost is the costliest path: exactly (``elapsed_four_stage``) or as the sum of the columns' largest.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.theory import sort_lower_bound
from ..operators.four_stage import Stages
from ..operators.merge import build_cells, merge_sentinels, rank_sentinels, routes


def rows(df: DataFrame, network: str, col: int, process, elems, sorts: bool) -> DataFrame:
    n = elems.cast("long")
    work = n * F.log2(F.greatest(n, F.lit(2)).cast("double")) if sorts else n.cast("double")
    return df.select(F.lit(network).alias("network"), F.lit(col).alias("col"), process.cast("string").alias("process"), n.alias("elems_in"), work.alias("work"))


def of_four_stage(st: Stages, suppress_empty: bool = True, name: str = "four_stage", sorted_input: bool = False) -> DataFrame:
    """Lines; the sentinel process; lines with all sentinels; intervals with their members and the counts they get.
    sorted_input: no process sorts what it reads, so that its work is linear."""
    lines = st.rows.groupBy("line").agg(F.count("*").alias("n"))
    sent = st.sentinels.agg(F.count("*").alias("m"))
    one = rows(lines, name, 1, F.concat(F.lit("line "), F.col("line")), F.col("n"), not sorted_input)
    two = rows(sent, name, 2, F.lit("sentinels"), F.col("m"), not sorted_input)
    three = rows(lines.crossJoin(sent), name, 3, F.concat(F.lit("split "), F.col("line")), F.col("n") + F.col("m"), False)
    cells = st.cells()
    four = cells.groupBy("interval").agg(F.sum("n").alias("n"), F.count("*").alias("counts"))
    counts = F.col("counts") if suppress_empty else F.lit(st.shape.lines)
    return one.union(two).union(three).union(rows(four, name, 4, F.concat(F.lit("interval "), F.col("interval")), F.col("n") + counts, not sorted_input))


def of_merge(lists: DataFrame, t: int, name: str = "merge", feed: str = "segment") -> DataFrame:
    """Segments; the sentinel process; cells with what they are fed; the members that leave with ordinals."""
    seg = lists.withColumn("seg", F.expr(f"pos div {t}")).groupBy("pair", "side", "seg").agg(F.count("*").alias("n"))
    s = merge_sentinels(lists, t)
    cells = build_cells(rank_sentinels(s))
    fed = routes(cells).join(seg, ["pair", "side", "seg"]).groupBy("pair", "cell").agg(F.sum("n").alias("n"))
    one = rows(seg, name, 1, F.concat_ws(" ", F.lit("segment"), "side", "seg"), F.col("n"), False)
    two = rows(s.agg(F.count("*").alias("n")), name, 2, F.lit("sentinels"), F.col("n"), True)
    if feed == "segment":
        three = rows(fed, name, 3, F.concat_ws(" ", F.lit("cell"), "cell"), F.col("n"), False)
    else:
        three = rows(lists.agg(F.count("*").alias("n")), name, 3, F.lit("cells"), F.col("n"), False)
    return one.union(two).union(three)


def total(ledger: DataFrame, b: int = 1) -> DataFrame:
    return ledger.agg(F.sum("elems_in").alias("communication"), F.sum(F.greatest("elems_in", F.lit(b))).alias("charged"), F.sum("work").alias("work"))


def by_column(ledger: DataFrame) -> DataFrame:
    return ledger.groupBy("col").agg(F.count("*").alias("processes"), F.sum("elems_in").cast("long").alias("elems_in"), F.max("elems_in").cast("long").alias("largest"))


def elapsed_bound(ledger: DataFrame) -> DataFrame:
    """The sum of the columns' largest processes: no path costs more."""
    return by_column(ledger).agg(F.sum("largest").cast("long").alias("elapsed"))


def elapsed_four_stage(st: Stages) -> DataFrame:
    """The costliest path: a line into the sentinel process and any line after it, then an interval that this line feeds."""
    led = of_four_stage(st)
    top = by_column(led).where("col <= 2").agg(F.sum("largest").alias("start"))
    lines = st.rows.groupBy("line").agg(F.count("*").alias("n")).crossJoin(st.sentinels.agg(F.count("*").alias("m"))).select("line", (F.col("n") + F.col("m")).alias("split"))
    cells = st.cells()
    four = cells.groupBy("interval").agg((F.sum("n") + F.count("*")).alias("last"))
    path = cells.join(lines, "line").join(four, "interval").agg(F.max(F.col("split") + F.col("last")).alias("rest"))
    return path.crossJoin(top).select((F.col("rest") + F.col("start")).cast("long").alias("elapsed"))


def violations(ledger: DataFrame, s: int, c: int = 2) -> DataFrame:
    return ledger.where(F.col("elems_in") > c * s)


def skew(st: Stages) -> DataFrame:
    sizes = st.cells().groupBy("interval").agg(F.sum("n").alias("n"), F.max("n").alias("line_share"))
    return sizes.agg(F.count("*").alias("intervals"), F.max("n").cast("long").alias("largest"), F.min("n").cast("long").alias("smallest"), F.max("line_share").cast("long").alias("most_of_a_line"))


def gap(ledger: DataFrame, n: int, s: int) -> DataFrame:
    """Measured total over n and over the lower bound."""
    low = sort_lower_bound(n, s)
    return total(ledger).select((F.col("communication") / n).alias("per_element"), (F.col("communication") / low).alias("over_lower_bound"))
