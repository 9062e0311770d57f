"""Grouped aggregates that summarise a line by its sentinels: how many elements it has, every stride-th and the last.

Both read one group in one task; groups are lines, whose size is bounded beforehand.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F


def sentinel_summary(x: Column, stride: int) -> Column:
    """struct(n, sentinels) of a group, nulls left out, from built-in functions only; an empty group has no sentinels."""
    all_ = F.array_sort(F.collect_list(x))
    return F.struct(F.count(x).alias("n"), F.filter(all_, lambda v, i: ((i + 1) % stride == 0) | (i + 1 == F.size(all_))).alias("sentinels"))


def sentinel_udaf(stride: int):
    """The sentinels of a group of numbers as a grouped-aggregate function, for use where one is asked for."""

    @F.pandas_udf("array<double>")
    def sentinels(x: pd.Series) -> list:
        values = x.dropna().sort_values().tolist()
        return [v for i, v in enumerate(values, 1) if i % stride == 0 or i == len(values)]

    return sentinels
