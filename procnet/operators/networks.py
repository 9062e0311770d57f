"""Sorting by comparators: bitonic and odd-even merge networks, fused columns, and the gap sequence 2^a 3^b.

A column compares wires that differ in one bit, so its processes are the groups of wires without that bit. Rows beyond n
that pad to a power of two sort last. These are baselines: a column is an exchange; lineage ends every few columns, in a
table, because the planner's estimate of a checkpoint shrinks with every column.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.keys import Ids, Keys, packed
from ..functions.wires import without_bit
from ..ship import stored

EVERY = 8


def width_of(n: int) -> int:
    """The number of bits of the padded wire numbers."""
    return max(0, (n - 1).bit_length())


def columns_of(n: int, kind: str = "bitonic") -> list[tuple[int, int]]:
    """The columns in order, as (stage, bit) for bitonic and (block, distance) for odd_even."""
    k = width_of(n)
    if kind == "bitonic":
        return [(m, t) for m in range(1, k + 1) for t in range(m - 1, -1, -1)]
    if kind == "odd_even":
        return [(a, b) for a in range(k) for b in range(a, -1, -1)]
    raise ValueError("kind is bitonic or odd_even")


def padded(df: DataFrame, keys: Keys, id: Ids, wire: str) -> tuple[DataFrame, int]:  # noqa: A002
    """wire and v = (is padding, element), padded to a power of two."""
    n = df.count()
    rows = df.select(F.col(wire).cast("long").alias("wire"), F.struct(F.lit(False).alias("pad"), packed(df, keys, id).alias("x")).alias("v"))
    kind = rows.schema["v"].dataType.fields[1].dataType
    extra = df.sparkSession.range(n, 1 << width_of(n)).select(F.col("id").alias("wire"), F.struct(F.lit(True).alias("pad"), F.lit(None).cast(kind).alias("x")).alias("v"))
    return rows.union(extra), n


def compare(frame: DataFrame, lower: Column, up: Column, low_wire: Column, high_wire: Column) -> DataFrame:
    """Rows that share ``lower`` meet; the least goes to the low wire where ``up`` holds. A row alone stays."""
    met = frame.withColumn("_g", lower).withColumn("_u", up).withColumn("_a", low_wire).withColumn("_b", high_wire)
    g = met.groupBy("_g").agg(F.min("v").alias("lo"), F.max("v").alias("hi"), F.count("*").alias("c"), F.first("_u").alias("u"), F.first("_a").alias("a"), F.first("_b").alias("b"), F.first("wire").alias("w"))
    first, second = F.when(F.col("u"), F.col("lo")).otherwise(F.col("hi")), F.when(F.col("u"), F.col("hi")).otherwise(F.col("lo"))
    pair = F.when(F.col("c") == 2, F.array(F.struct(F.col("a").alias("wire"), first.alias("v")), F.struct(F.col("b").alias("wire"), second.alias("v")))).otherwise(F.array(F.struct(F.col("w").alias("wire"), F.col("lo").alias("v"))))
    return g.select(F.explode(pair).alias("p")).select("p.wire", "p.v")


def bitonic_column(frame: DataFrame, stage: int, bit: int) -> DataFrame:
    low = F.col("wire").bitwiseAND(~(1 << bit))
    return compare(frame, without_bit(F.col("wire"), bit), F.shiftright("wire", stage) % 2 == 0, low, low + (1 << bit))


def odd_even_column(frame: DataFrame, block: int, distance: int) -> DataFrame:
    """Blocks of 2^block are merged; this column compares wires 2^distance apart inside a block of twice the size."""
    p, d = 1 << block, 1 << distance
    w = F.col("wire")
    start = (w - d % p) if distance < block else w
    lower = (F.shiftright(start, distance) % 2 == 0) & (start >= 0)
    lower_at = F.when(lower, w).otherwise(w - d)
    same = F.shiftright(lower_at, block + 1) == F.shiftright(lower_at + d, block + 1)
    takes_part = (lower_at >= (d % p if distance < block else 0)) & same
    # a wire that no comparator touches is a group of its own
    group = F.when(takes_part, lower_at * 2).otherwise(w * 2 + 1)
    return compare(frame, group, F.lit(True), lower_at, lower_at + d)


def unpacked(frame: DataFrame, df: DataFrame, id: str) -> DataFrame:  # noqa: A002
    done = frame.where(~F.col("v.pad")).select(F.col("v.x.id0").alias("_id"), F.col("wire").alias("ordinal"))
    done = done.hint("merge")  # both sides hold all n rows, so neither may be broadcast
    return df.join(done, F.col(id) == F.col("_id")).drop("_id")


def sort_network(df: DataFrame, keys: Keys, id: str, kind: str = "bitonic", fuse: int | None = None) -> DataFrame:  # noqa: A002
    """The rows with ``ordinal``; id is dense and serves as the first wire. fuse: bits that one process handles at once."""
    frame, n = padded(df, keys, id, id)
    if fuse and kind != "bitonic":
        raise ValueError("only bitonic columns are fused")
    if fuse:
        for i, (bits, steps) in enumerate(fused_rounds(n, fuse)):
            frame = fused_round(frame, bits, steps, df)
            frame = stored(frame) if i % 2 else frame
        return unpacked(frame, df, id)
    step = bitonic_column if kind == "bitonic" else odd_even_column
    for i, (a, b) in enumerate(columns_of(n, kind)):
        frame = step(frame, a, b)
        if i % EVERY == EVERY - 1:
            frame = stored(frame)
    return unpacked(frame, df, id)


def fused_rounds(n: int, j: int) -> list[tuple[tuple[int, int], list[tuple[int, int]]]]:
    """Runs of columns that touch only the bits of one window [low, low + j), with the columns of each."""
    out: list[tuple[tuple[int, int], list[tuple[int, int]]]] = []
    for stage, bit in columns_of(n):
        if out:
            bits = [b for _, b in out[-1][1]] + [bit]
            if max(bits) - min(bits) < j:
                out[-1] = ((min(bits), max(bits)), [*out[-1][1], (stage, bit)])
                continue
        out.append(((bit, bit), [(stage, bit)]))
    return out


def fused_round(frame: DataFrame, bits: tuple[int, int], steps: list[tuple[int, int]], df: DataFrame) -> DataFrame:
    """One process for all wires that agree outside the window: its columns run on the sorted positions in an array.

    Comparing and exchanging inside a process needs only the order of its elements: the box is gathered in that order, the
    columns move the elements' ranks over the wires, for all boxes of a batch at once, and each rank gets its new wire.
    """
    low, high = bits
    mask = ((1 << (high - low + 1)) - 1) << low

    @F.pandas_udf("array<long>")
    def moved(boxes: pd.Series) -> pd.Series:
        wires = np.stack(boxes.to_numpy())  # a box holds every wire of its window, so all are of one size
        rank = np.argsort(wires, axis=1)
        wires = np.take_along_axis(wires, rank, 1)
        for stage, bit in steps:
            pairs = rank.reshape(len(rank), -1, 2, 1 << (bit - low))
            up = (wires.reshape(pairs.shape)[:, :, 0] >> stage) % 2 == 0
            least, most = pairs.min(2), pairs.max(2)
            pairs[:, :, 0], pairs[:, :, 1] = np.where(up, least, most), np.where(up, most, least)
        out = np.empty_like(wires)
        np.put_along_axis(out, rank, wires, 1)
        return pd.Series(list(out))

    box = frame.groupBy(F.col("wire").bitwiseAND(~mask).alias("box")).agg(F.array_sort(F.collect_list(F.struct("v", "wire"))).alias("all"))
    new = box.withColumn("new", moved(F.col("all.wire")))
    return new.select(F.explode(F.arrays_zip(F.col("all.v").alias("v"), F.col("new").alias("wire"))).alias("p")).select("p.wire", "p.v")


def gaps(n: int) -> list[int]:
    """All 2^a 3^b below n, largest first."""
    out, a = [], 1
    while a < n:
        b = a
        while b < n:
            out.append(b)
            b *= 3
        a *= 2
    return sorted(out, reverse=True)


def sort_gaps(df: DataFrame, keys: Keys, id: str) -> DataFrame:  # noqa: A002
    """The rows with ``ordinal``: compare-exchange at each gap, first the pairs whose block of the gap is even, then odd."""
    frame = df.select(F.col(id).cast("long").alias("wire"), F.struct(F.lit(False).alias("pad"), packed(df, keys, id).alias("x")).alias("v"))
    done = 0
    for g in gaps(df.count()):
        for odd in (0, 1):
            w = F.col("wire")
            lower = F.expr(f"wire div {g}") % 2 == odd
            at = F.when(lower, w).otherwise(w - g)
            frame = compare(frame, F.when(at < 0, -1 - w).otherwise(at), F.lit(True), at, at + g)
            done += 1
            if done % EVERY == 0:
                frame = stored(frame)
    return unpacked(frame, df, id)
