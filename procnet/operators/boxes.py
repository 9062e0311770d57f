"""Boxes of the recursive sort that one task holds as a whole: the same four columns and recursion, on arrays.

A task takes a bunch of boxes and sets up the processes of each column for all of them at once, so that what goes from one
column to the next stays in its memory. Every process still reads at most ``cap`` elements, and larger boxes recurse.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import types as T

#: A task takes boxes until it holds so many rows.
BUNCH = 1 << 16
NUMBERS = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.FloatType, T.DoubleType, T.BooleanType, T.DateType, T.TimestampType, T.TimestampNTZType)


def on_arrays(kind: T.DataType) -> bool:
    """Whether x is made of numbers, dates and timestamps alone, in structs of any depth."""
    return all(on_arrays(f.dataType) for f in kind.fields) if isinstance(kind, T.StructType) else isinstance(kind, NUMBERS)


def leaves(x: pa.Array) -> list[np.ndarray]:
    """Arrays that compare, the first one first, as the elements do: nulls before all values, NaN after them."""
    out = []
    if x.null_count:
        out.append(x.is_valid().to_numpy(zero_copy_only=False).astype(np.int8))
    if isinstance(x, pa.StructArray):
        return out + [leaf for part in x.flatten() for leaf in leaves(part)]
    kind = pa.int8() if pa.types.is_boolean(x.type) else pa.int32() if pa.types.is_date32(x.type) else pa.int64() if pa.types.is_timestamp(x.type) else x.type
    x = x.cast(kind)
    return [*out, (x.fill_null(pa.scalar(0, kind)) if x.null_count else x).to_numpy(zero_copy_only=False)]


def sums_before(n: np.ndarray) -> np.ndarray:
    return np.cumsum(n) - n


def counted(n: np.ndarray) -> np.ndarray:
    """0..n[0]-1, 0..n[1]-1 and so on."""
    return np.arange(n.sum()) - np.repeat(sums_before(n), n)


def rank(box: np.ndarray, keys: list[np.ndarray]) -> np.ndarray:
    """One process for each box."""
    n = np.bincount(box)
    order = np.lexsort([*keys[::-1], box.astype(np.uint16) if len(n) <= 1 << 16 else box])
    at = np.empty(len(box), np.int64)
    at[order] = counted(n)
    return at


def places(box: np.ndarray, keys: list[np.ndarray], s: int, cap: int) -> np.ndarray:
    """The place of each element in its box (numbered from 0). The last key is a whole number that tells equal elements apart."""
    n = np.bincount(box)
    large = n > cap
    if not large.any():
        return rank(box, keys)
    new, out = np.cumsum(large) - 1, np.empty(len(box), np.int64)
    these = large[box]
    out[these] = columns(new[box[these]], [k[these] for k in keys], n[large], s, cap)
    if not large.all():
        out[~these] = rank((np.cumsum(~large) - 1)[box[~these]], [k[~these] for k in keys])
    return out


def columns(box: np.ndarray, keys: list[np.ndarray], n: np.ndarray, s: int, cap: int) -> np.ndarray:
    """The four columns of boxes of n elements each."""
    p = np.maximum(2, np.ceil(np.cbrt(n) - 1e-9)).astype(np.int64)
    many = -(-n // (p * p))
    # shorter lines with fewer sentinels, where each line with all sentinels is then read by one process
    short = max(1, 4 * cap // 9)
    each = (cap - short) // -(-n // short)
    fits = each >= 2
    many = np.where(fits, -(-n // short), many)
    p = np.where(fits, np.maximum(p, -(-short // np.maximum(each, 1))), p)
    # column 1: sort the lines, cut in the order of arrival
    at = np.empty(len(box), np.int64)
    at[np.argsort(box, kind="stable")] = counted(n)
    own = at // (-(-n // many))[box]
    line = sums_before(many)[box] + own
    r = places(line, keys, s, cap)
    # column 2: sort the sentinels of each box
    length = np.bincount(line, minlength=many.sum())
    sent = np.flatnonzero(((r + 1) % p[box] == 0) | (r == length[line] - 1))
    a = places(box[sent], [k[sent] for k in keys], s, cap)
    stops = np.bincount(box[sent])
    first = sums_before(stops)
    in_order = np.empty(len(sent), np.int64)
    in_order[first[box[sent]] + a] = sent
    # column 3: each line with all sentinels of its box; an element's interval is its gain in place
    up = np.repeat(np.arange(len(n)), many)
    copies = in_order[np.repeat(first[up], stops[up]) + counted(stops[up])]
    fed = np.concatenate([line, np.repeat(np.arange(len(up)), stops[up])])
    both = [np.concatenate([k, k[copies]]) for k in keys[:-1]] + [np.concatenate([2 * keys[-1], 2 * keys[-1][copies] + 1])]
    gain = places(fed, both, s, cap)[: len(box)] - r
    interval = first[box] + gain
    # counts: how many elements each line has in an interval, added up by a tree
    most = int(many.max())
    cells, c = np.unique(interval * most + own, return_counts=True)
    of, by = cells // most, cells % most
    while most > 1:
        most, by = -(-most // s), by // s
        starts = np.flatnonzero(np.r_[True, (np.diff(of) != 0) | (np.diff(by) != 0)])
        of, by, c = of[starts], by[starts], np.add.reduceat(c, starts)
    total = np.zeros(stops.sum(), np.int64)
    total[of] = c
    base = sums_before(total) - np.repeat(sums_before(n), stops)
    # column 4: sort each interval
    return base[interval] + places(interval, keys, s, cap)


def placed(t: pa.Table, s: int, cap: int) -> Iterator[pa.RecordBatch]:
    """Rows of whole boxes, box by box, with ``pos`` and ``size``."""
    box = t["box"].to_numpy()
    new = np.cumsum(np.r_[False, box[1:] != box[:-1]])
    pos = places(new, [*leaves(t["x"].combine_chunks()), np.arange(len(new))], s, cap)
    yield from t.append_column("pos", pa.array(pos)).append_column("size", pa.array(np.bincount(new)[new])).to_batches()


def sorter(s: int, cap: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """For ``mapInArrow`` over rows (box, x, load) that arrive box by box."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0
        for batch in batches:
            if not batch.num_rows:
                continue
            held.append(batch)
            rows += batch.num_rows
            last = batch.column(0)[-1].as_py()
            if rows >= BUNCH and held[0].column(0)[0].as_py() != last:
                t = pa.Table.from_batches(held)
                cut = int(np.searchsorted(t["box"].to_numpy(), last))
                yield from placed(t.slice(0, cut), s, cap)
                held = t.slice(cut).to_batches()
                rows -= cut
        if held:
            yield from placed(pa.Table.from_batches(held), s, cap)

    return run
