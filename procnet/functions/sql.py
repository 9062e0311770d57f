"""The engine from SQL: scalar functions for wires and limits, and table functions for networks and ordinals."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Row, SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="col int, stage int, bit int, low long, high long")
class NetworkColumns:
    """All comparators of a bitonic network over n wires."""

    def eval(self, n: int) -> Iterator[tuple]:
        k = max(0, (n - 1).bit_length())
        col = 0
        for stage in range(1, k + 1):
            for bit in range(stage - 1, -1, -1):
                for low in range(1 << k):
                    if not low >> bit & 1:
                        up = (low >> stage) % 2 == 0
                        a, b = (low, low | 1 << bit) if up else (low | 1 << bit, low)
                        yield col, stage, bit, a, b
                col += 1


@udtf(returnType="wire long, home long")
class Shuffle:
    """Where each of n wires goes when its bits rotate right by k places."""

    def eval(self, n: int, k: int) -> Iterator[tuple]:
        w = max(1, (n - 1).bit_length())
        for i in range(n):
            r = k % w
            yield i, (i >> r | i << (w - r)) & ((1 << w) - 1)


@udtf(returnType="box string, key double, id long, ordinal long")
class SortOrdinals:
    """``sort_ordinals(TABLE(t) PARTITION BY box ORDER BY (key, id))``: numbers the rows of each box as they come."""

    def __init__(self) -> None:
        self.next = 0

    def eval(self, row: Row) -> Iterator[tuple]:
        yield str(row["box"]), float(row["key"]), int(row["id"]), self.next
        self.next += 1


def register(spark: SparkSession) -> None:
    spark.udtf.register("network_columns", NetworkColumns)
    spark.udtf.register("k_shuffle", Shuffle)
    spark.udtf.register("sort_ordinals", SortOrdinals)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION wire_rotate(w BIGINT, k INT, width INT) RETURNS BIGINT RETURN (shiftrightunsigned(w, k) | shiftleft(w, width - k)) & (shiftleft(1L, width) - 1)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION line_of(id BIGINT, p INT) RETURNS BIGINT RETURN id div (p * p)")
