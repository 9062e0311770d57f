"""Map-reduce as a network of two columns, and the joins that it expresses."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def map_reduce(df: DataFrame, map_fn: Callable[[DataFrame], DataFrame], key: list[str], reduce_fn: dict[str, Column] | Callable, schema: str | None = None) -> DataFrame:
    """map_fn makes key-value rows; reduce_fn is named aggregates (combined on the map side) or a function of whole groups."""
    pairs = map_fn(df)
    if isinstance(reduce_fn, dict):
        return pairs.groupBy(*key).agg(*[c.alias(name) for name, c in reduce_fn.items()])
    return pairs.groupBy(*key).applyInPandas(reduce_fn, schema)


def word_count(df: DataFrame, text: str) -> DataFrame:
    words = lambda d: d.select(F.explode(F.split(text, " ")).alias("word")).where("word <> ''")
    return map_reduce(df, words, ["word"], {"n": F.count("*")})


def matrix_vector(entries: DataFrame, vector: DataFrame, row: str, col: str, value: str, index: str, weight: str) -> DataFrame:
    """One step of a sparse matrix times a vector: entries meet the vector by column, products add up by row."""
    met = entries.join(vector, entries[col] == vector[index])
    return map_reduce(met, lambda d: d.select(F.col(row), (F.col(value) * F.col(weight)).alias("product")), [row], {"y": F.sum("product")})


def tagged_join(left: DataFrame, right: DataFrame, left_key: str, right_key: str, left_value: str, right_value: str) -> DataFrame:
    """A join from tagged rows: both sides' rows of a key meet in one process, which pairs them.

    A reducer of this kind holds a key's rows, so it suits keys of bounded frequency; Spark's joins have no such limit.
    """
    a = left.select(F.col(left_key).cast("long").alias("key"), F.lit(0).alias("tag"), F.col(left_value).cast("string").alias("value"))
    b = right.select(F.col(right_key).cast("long").alias("key"), F.lit(1).alias("tag"), F.col(right_value).cast("string").alias("value"))
    lists = {"ls": F.collect_list(F.when(F.col("tag") == 0, F.col("value"))), "rs": F.collect_list(F.when(F.col("tag") == 1, F.col("value")))}
    met = map_reduce(a.union(b), lambda d: d, ["key"], lists)
    return met.select("key", F.explode("ls").alias("left_value"), "rs").select("key", "left_value", F.explode("rs").alias("right_value"))
