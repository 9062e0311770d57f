"""Trees of processes that add, count or compare at most s inputs each."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.limits import Limits
from .lines import attach_ordinals

AGGREGATES = {"sum": F.sum, "min": F.min, "max": F.max}


def tree_reduce(df: DataFrame, value: str, limits: Limits, agg: str = "sum", by: list[str] | None = None, pos: str | None = None) -> DataFrame:
    """``value`` aggregated (per ``by``) level by level; each process has at most s inputs. pos: a dense number per group.

    Levels: ceil(log_s n). ``count`` adds ones. Without ``by`` an empty input gives no row.
    """
    by = by or []
    if pos is None:
        df, pos = attach_ordinals(df, "_pos"), "_pos"
    cur = df.select(*by, F.col(pos).cast("long").alias("_p"), (F.col(value).isNotNull().cast("long") if agg == "count" else F.col(value)).alias("value"))
    f = AGGREGATES["sum" if agg == "count" else agg]
    most = cur.agg(F.max("_p")).first()[0]
    while most is not None and most > 0:
        cur = cur.groupBy(*by, F.expr(f"_p div {limits.s}").alias("_p")).agg(f("value").alias("value"))
        most //= limits.s
    return cur.select(*by, "value")


def tree_levels(n: int, s: int) -> int:
    out = 0
    while n > 1:
        n, out = -(-n // s), out + 1
    return out


def sum_single_scan(df: DataFrame, value: str) -> DataFrame:
    """The baseline: one process reads the whole file."""
    return df.select(value).coalesce(1).agg(F.sum(value).alias("value"))
