"""Reading and writing files of rows: several formats, sorted sinks with a directory, bucketed tables, permutations."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..functions.keys import Ids, Keys, order_by


def read_table(spark: SparkSession, folder: str, name: str, columns: list[str] | None = None, where=None) -> DataFrame:
    """A Parquet table; columns and simple conditions reach the scan."""
    df = spark.read.parquet(f"{folder}/{name}.parquet")
    df = df.where(where) if where is not None else df
    return df.select(*columns) if columns else df


def write(df: DataFrame, fmt: str, path: str, **options: str) -> None:
    df.write.mode("overwrite").options(**options).format(fmt).save(path)


def read(spark: SparkSession, fmt: str, path: str, schema: T.StructType, **options: str) -> DataFrame:
    """csv, json, orc, parquet or text, with a stated schema and no inference."""
    return spark.read.schema(schema).options(**options).format(fmt).load(path)


def scratch(spark: SparkSession, what: str) -> str:
    """A new folder under the shared checkpoint folder."""
    return f"{spark.sparkContext.getCheckpointDir()}/{what}-{uuid.uuid4().hex}"


def write_sorted(df: DataFrame, path: str, keys: Keys, id: Ids, rows: int) -> None:  # noqa: A002
    """A numbered frame (``ordinal``) in folders of ``rows`` rows each, sorted, beside a directory (group, base, n)."""
    g = df.withColumn("group", F.expr(f"ordinal div {rows}"))
    g.repartition("group").sortWithinPartitions("group", *order_by(keys, id)).write.mode("overwrite").partitionBy("group").parquet(f"{path}/rows")
    g.groupBy("group").agg(F.min("ordinal").alias("base"), F.count("*").alias("n")).write.mode("overwrite").parquet(f"{path}/groups")


def read_sorted(spark: SparkSession, path: str, start: int, end: int, rows: int) -> DataFrame:
    """Ordinals start..end-1: only folders that hold some of them are read."""
    df = spark.read.parquet(f"{path}/rows")
    return df.where(F.col("group").between(start // rows, max(start, end - 1) // rows) & (F.col("ordinal") >= start) & (F.col("ordinal") < end)).drop("group")


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> None:
    """A table whose rows lie in buckets of a key, sorted, so that joins on it need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


class Range(InputPartition):
    def __init__(self, start: int, end: int) -> None:
        self.start, self.end = start, end


class PermutationReader(DataSourceReader):
    def __init__(self, options: dict[str, str]) -> None:
        self.n, self.parts, self.seed = int(options.get("n", 1000)), int(options.get("partitions", 4)), int(options.get("seed", 0))
        self.kind = options.get("kind", "random")
        if self.kind not in ("random", "sorted", "reversed", "organ-pipe", "few-values"):
            raise ValueError(self.kind)

    def partitions(self) -> list[Range]:
        step = max(1, -(-self.n // self.parts))
        return [Range(a, min(self.n, a + step)) for a in range(0, self.n, step)]

    def value(self, i: int) -> int:
        """x of id i; random is an affine bijection followed by an xor that stays in range by walking the cycle."""
        n = self.n
        if self.kind == "sorted":
            return i
        if self.kind == "reversed":
            return n - 1 - i
        if self.kind == "organ-pipe":
            return 2 * i if 2 * i < n else 2 * (n - 1 - i) + 1
        if self.kind == "few-values":
            return (i * 2654435761 + self.seed) % 7
        bits = max(1, (n - 1).bit_length())
        mask, x = (1 << bits) - 1, i
        while True:
            x = (x * 0x5851F42D4C957F2D + 2 * self.seed + 1) & mask
            x ^= x >> max(1, bits // 2)
            x = (x * 0x14057B7EF767814F + 1) & mask
            if x < n:
                return x

    def read(self, partition: Range) -> Iterator[tuple[int, int]]:
        for i in range(partition.start, partition.end):
            yield self.value(i), i


class PermutationSource(DataSource):
    """``spark.read.format("permutation").option("n", ..).option("kind", ..)``: x in an adversarial order, id 0..n-1."""

    @classmethod
    def name(cls) -> str:
        return "permutation"

    def schema(self) -> str:
        return "x long, id long"

    def reader(self, schema: T.StructType) -> PermutationReader:
        return PermutationReader(self.options)


def permutation(spark: SparkSession, n: int, kind: str = "random", seed: int = 0, partitions: int = 4) -> DataFrame:
    spark.dataSource.register(PermutationSource)
    return spark.read.format("permutation").option("n", n).option("kind", kind).option("seed", seed).option("partitions", partitions).load()
