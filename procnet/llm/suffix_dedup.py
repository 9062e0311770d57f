"""Suffix-array dedup over bytes: longest-previous-factor arrays of the suspicious parts of the corpus.

A position is judged in exactly one place: the bucket of the minimiser of its first ``notice`` bytes, the smallest hash
among their ``gram``-byte substrings. Positions in a row that share a minimiser form a stretch, shipped once with the
``length`` bytes from its last position on. So all earlier matches of at least ``notice`` bytes are met: those of
``length`` bytes are removed, the shorter ones counted.

1. Texts travel compressed, dealt by (doc_id, hash of the text).
2. Stretches are counted by (minimiser, 64-bit hash of the stretch's bytes), combined before the shuffle: a hot passage
   leaves each task once. A stretch that occurs twice has a factor of full length at every position.
3. Distinct stretches that share a minimiser are compared by suffix arrays, trimmed first to the positions whose bytes
   hash like others: suffixes of many buckets are ordered at once
   by prefix doubling (or tripling); previous and next smaller positions in that order give each suffix's longest previous factor
   and where it begins. A factor of ``length`` (or ``notice``) bytes marks the later position, and its source.
4. Buckets with more than ``hot`` distinct stretches are not brought to one task: their strings are matched by 128-bit
   hashes instead, dealt over all tasks.

``keep="none"`` removes every copy, ``keep="first"`` all but the first by (doc_id, position). Null text is empty; a null
doc_id sorts first and is a row like any other; repeated rows are copies of each other; rows shorter than ``length``
are kept whole; very long texts are cut into slabs that overlap; ties (a string in several places) are all copies; an
empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import substring_dedup as S
from . import text as T

SLAB = 1 << 21  # positions of one text that are handled at a time
PLACE = T.U((1 << 24) - 1)
#: Strings of hot buckets that a task gathers before it sends them on.
BATCH = 200_000


def rolling(x: np.ndarray, n: int, which: int) -> np.ndarray:
    """A hash of every n bytes in a row."""
    up, down = T.powers(which, len(x) + 1)
    total = np.zeros(len(x) + 1, T.U)
    np.cumsum((x.astype(T.U) + T.U(1)) * up[: len(x)], out=total[1:])
    return T.mix((total[n:] - total[:-n]) * down[: len(x) - n + 1])


def spans_hash(x: np.ndarray, a: np.ndarray, b: np.ndarray, which: int) -> np.ndarray:
    up, down = T.powers(which, len(x) + 1)
    total = np.zeros(len(x) + 1, T.U)
    np.cumsum((x.astype(T.U) + T.U(1)) * up[: len(x)], out=total[1:])
    return T.mix((total[b] - total[a]) * down[a] + (b - a).astype(T.U) * T.U(0x632BE59BD9B4E019))


def sliding_min(v: np.ndarray, w: int) -> np.ndarray:
    """The minimum of every w values in a row: running minima from both ends of blocks of w."""
    m = len(v) - w + 1
    pad = -len(v) % w
    full = np.concatenate([v, np.full(pad, ~T.U(0))]).reshape(-1, w)
    ahead = np.minimum.accumulate(full, axis=1).ravel()
    behind = np.minimum.accumulate(full[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[:m], ahead[w - 1 : w - 1 + m])


def stretches(x: np.ndarray, length: int, notice: int, gram: int) -> tuple[np.ndarray, ...]:
    """start, number of positions, how many of them have ``length`` bytes, minimiser and content hash of each stretch of a text (or slab)."""
    g = rolling(x, gram, 0)
    low = sliding_min((g & ~PLACE) | np.arange(len(g), dtype=T.U), notice - gram + 1)[:SLAB] & PLACE
    start = np.flatnonzero(np.concatenate(([True], low[1:] != low[:-1])))
    n = np.diff(np.append(start, len(low)))
    end = np.minimum(start + n - 1 + length, len(x))
    return start, n, np.clip(len(x) - length + 1 - start, 0, n), g[low[start].astype(np.int64)], spans_hash(x, start, end, 1)


def slabs(size: int, length: int, notice: int):
    """(first, end) of the bytes that hold SLAB start positions each."""
    for a in range(0, max(0, size - notice + 1), SLAB):
        yield a, min(size, a + SLAB + length - 1)


# Suffix order and longest previous factors.


def ranks(x: np.ndarray, most: int) -> list[tuple[int, np.ndarray]]:
    """Prefix doubling: for 1, 2, 4.. bytes up to ``most``, the rank of what begins at each position (shorter ends are smaller)."""
    out = [(1, x.astype(np.int64) + 1)]
    h = 1
    while h < most:
        r = out[-1][1]
        ahead = np.zeros(len(r), np.int64)
        ahead[:-h] = r[h:] if h < len(r) else 0
        _, inverse = np.unique(r * (int(r.max(initial=0)) + 1) + ahead, return_inverse=True)
        h *= 2
        out.append((h, inverse.astype(np.int64) + 1))
    return out


def nearest_smaller(p: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each entry the index of the nearest smaller entry before and behind it; -1 where none is."""
    out = []
    for q in (p, p[::-1]):
        n = len(q)
        near = np.arange(-1, n - 1)
        todo = np.arange(1, n)
        todo = todo[q[near[todo]] > q[todo]]
        while len(todo):
            near[todo] = near[near[todo]]
            todo = todo[near[todo] >= 0]
            todo = todo[q[near[todo]] > q[todo]]
        out.append(near)
    back = out[1][::-1]
    return out[0], np.where(back < 0, -1, len(p) - 1 - back)


def common(levels: list[tuple[int, np.ndarray]], i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Length of the common prefix of the suffixes at i and j, from the ranks of all doubled lengths."""
    n = len(levels[0][1])
    out = np.zeros(len(i), np.int64)
    for h, r in reversed(levels):
        a, b = i + out, j + out
        fit = (a + h <= n) & (b + h <= n)
        same = np.zeros(len(i), bool)
        same[fit] = r[a[fit]] == r[b[fit]]
        out[same] += h
    return out


def previous_factors(x: np.ndarray, starts: np.ndarray | None = None, most: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """For each start: the longest factor that also begins at an earlier start, and that start (-1 if the length is 0).

    Lengths are exact up to ``most`` (all of x by default), beyond which they only say "at least".
    """
    starts = np.arange(len(x)) if starts is None else starts
    most = len(x) if most is None else most
    if not len(starts):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    levels = ranks(x, most)
    order = starts[np.argsort(levels[-1][1][starts], kind="stable")]  # ties keep their positions' order
    before, behind = nearest_smaller(order)
    best, source = np.zeros(len(order), np.int64), np.full(len(order), -1)
    for near in (before, behind):
        has = np.flatnonzero(near >= 0)
        size = common(levels, order[has], order[near[has]])
        better = size > best[has]
        best[has[better]], source[has[better]] = size[better], order[near[has[better]]]
    back = np.argsort(order, kind="stable")
    return best[back], source[back]


def compare(parts: list[bytes], counts: np.ndarray, whole: np.ndarray, length: int, notice: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """For ``length`` and for ``notice`` bytes: which start positions of the parts, laid end to end, have an equal string
    earlier, and which have one later. counts: positions of each part; whole: those of them that have ``length`` bytes.

    Ranks are taken of 8-byte words first, then of two or three times as many bytes; two overlapping pieces make a string of any length.
    """
    sizes = counts + length - 1
    base = np.concatenate(([0], np.cumsum(sizes)))
    x = np.zeros(base[-1] + 8, np.uint8)
    for at, raw in zip(base[:-1].tolist(), parts, strict=True):
        x[at : at + len(raw)] = np.frombuffer(raw, np.uint8)
    place = np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)
    begin = np.repeat(base[:-1], counts) + place
    valid = place < np.repeat(whole, counts)
    n = int(base[-1])
    key = np.zeros(n, T.U)
    for k in range(8):
        key |= x[k : k + n].astype(T.U) << T.U(56 - 8 * k)
    r = np.unique(key, return_inverse=True)[1].astype(np.int64)
    h, short = 8, None
    string = lambda size: r[begin] << 32 | r[begin + size - h]
    width = 21 if n < 1 << 21 else 32  # bits of a rank: three of the short ones make a key
    while h * 2 <= length:
        if h <= notice <= 2 * h:
            short = string(notice)
        times = 3 if width == 21 and 3 * h <= length and not 2 * h <= notice < 3 * h else 2
        key_ = r.copy()
        for k in range(1, times):
            key_ <<= width
            key_[: -k * h] |= r[k * h :]
        r = np.unique(key_, return_inverse=True)[1].astype(np.int64)
        h *= times
    full = string(length)
    short = string(notice) if short is None else short
    order = np.argsort(full, kind="stable")  # suffix order by the first ``length`` bytes; equal ones by position
    padded = not valid.all() and any(0 in raw for raw in parts)  # a text's own zeros may look like what fills a short end
    out = []
    for value, who in ((full, order[valid[order]] if padded else order), (short, order)):
        earlier, later = np.zeros(len(full), bool), np.zeros(len(full), bool)
        for near in nearest_smaller(who):  # the longest previous factor begins at one of the two
            has = np.flatnonzero(near >= 0)
            mine, theirs = who[has], who[near[has]]
            equal = value[mine] == value[theirs]
            if value is full:
                equal &= valid[mine] & valid[theirs]
            earlier[mine[equal]] = True
            later[theirs[equal]] = True
        out.append((earlier, later))
    return out


def trimmed(parts: list[bytes], counts: np.ndarray, whole: np.ndarray, length: int, notice: int) -> tuple[np.ndarray, ...]:
    """(part, first position, positions, whole ones) of the parts that can match at all: from the first to the last position
    whose ``notice`` bytes hash like those of another one."""
    raw = np.frombuffer(b"".join(parts), np.uint8)
    base = np.cumsum([0] + [len(p) for p in parts])[:-1]
    lead = np.cumsum(counts) - counts
    place = np.arange(counts.sum()) - np.repeat(lead, counts)
    key = rolling(raw, notice, 0)[np.repeat(base, counts) + place]
    ordered = np.sort(key)
    twice = np.unique(ordered[1:][ordered[1:] == ordered[:-1]])
    at = np.searchsorted(twice, key)
    live = np.flatnonzero(twice[np.minimum(at, len(twice) - 1)] == key) if len(twice) else np.zeros(0, np.int64)
    part = np.repeat(np.arange(len(parts)), counts)[live]
    begin = np.flatnonzero(np.concatenate(([True], part[1:] != part[:-1]))) if len(part) else np.zeros(0, np.int64)
    end = np.append(begin[1:], len(part)) - 1 if len(part) else begin
    which, first, last = part[begin], place[live[begin]], place[live[end]]
    return which, first, last - first + 1, np.clip(whole[which] - first, 0, last - first + 1)


def covered(a: np.ndarray, b: np.ndarray, size: int) -> np.ndarray:
    """Which of ``size`` bytes lie in a range [a, b)."""
    step = np.zeros(size + 1, np.int32)
    np.add.at(step, a, 1)
    np.add.at(step, b, -1)
    return np.cumsum(step[:-1]) > 0


def dedup(docs: DataFrame, length: int = 400, notice: int = 256, gram: int = 48, keep: str = "none", hot: int = 2000, text: str = "text", key: str = "doc_id", with_text: bool = False) -> DataFrame:
    """Bytes of each text, what is left after removing repeated strings of ``length`` bytes, and the bytes that strings of
    ``notice`` bytes cover which occur elsewhere, too (n_repeated; these are not removed)."""
    notice = min(notice, length)
    if keep not in ("none", "first") or notice < 16 or not 8 <= gram <= notice:
        raise ValueError("keep is none or first; length and notice at least 16; gram from 8 to notice")
    first_stays = keep == "first"
    d = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    d = d.select(F.coalesce("doc_id", F.lit(S.NULL)).alias("k"), F.xxhash64("text").alias("h"), "text")
    n = T.partitions(d)
    bits = max(0, min(24, (4 * n - 1).bit_length()))

    # 1. texts, compressed, dealt by row
    texts = d.mapInArrow(T.tidy(T.squeeze), "k long, h long, z binary").repartition(n, "k", "h")

    # 2. stretches
    def cut(batches):
        kinds = [("k", pa.int64()), ("h", pa.int64()), ("start", pa.int64()), ("n", pa.int32()), ("whole", pa.int32()), ("m", pa.int64()), ("c", pa.int64())]
        for batch in batches:
            buf, off = T.column(batch, "text")
            k, h = T.longs(batch, "k"), T.longs(batch, "h")
            have, size = [], 0
            for r in range(len(off) - 1):
                part = buf[off[r] : off[r + 1]]
                for a, b in slabs(len(part), length, notice):
                    start, count, whole, m, c = stretches(part[a:b], length, notice, gram)
                    have.append((np.full(len(start), k[r]), np.full(len(start), h[r]), start + a, count.astype(np.int32), whole.astype(np.int32), m.view(np.int64), c.view(np.int64)))
                    size += len(start)
                if have and (size > 200_000 or r == len(off) - 2):
                    cols = [np.concatenate(c) for c in zip(*have, strict=True)]
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, (_, t) in zip(cols, kinds, strict=True)], [x for x, _ in kinds])
                    have, size = [], 0

    found = T.stored(d.where(F.octet_length("text") >= notice).mapInArrow(T.tidy(cut), "k long, h long, start long, n int, whole int, m long, c long"))
    distinct = found.groupBy("m", "c").agg(F.count("*").alias("times"), F.min(F.struct("k", "start", "h", "n", "whole")).alias("rep"))
    buckets = distinct.groupBy("m").agg(F.count("*").alias("kinds"), F.sum("times").alias("all")).where("all > 1").select("m", "kinds")
    known = T.stored(distinct.join(buckets, "m"))

    # a stretch that occurs twice: all its positions, in all its places; [a, b) is repeated, [a, f) over the full length
    twice = known.where("times > 1").select("m", "c", F.col("rep.k").alias("rk"), F.col("rep.start").alias("rs"), F.col("rep.h").alias("rh"))
    copies = found.join(twice, ["m", "c"])
    if first_stays:
        copies = copies.where(~((F.col("k") == F.col("rk")) & (F.col("start") == F.col("rs")) & (F.col("h") == F.col("rh"))))
    copies = copies.select("k", "h", F.col("start").alias("a"), (F.col("start") + F.col("n")).alias("b"), (F.col("start") + F.col("whole")).alias("f"))

    # 3. and 4. distinct stretches under one minimiser: fetch their bytes once
    wanted = known.where("kinds > 1").select("m", "kinds", "rep.*").groupBy("k", "h").agg(F.collect_list(F.struct("m", "start", "n", "whole", (F.col("kinds") > hot).alias("hot"))).alias("at"))

    def fetch(batches):
        schema = pa.schema([("k", pa.int64()), ("h", pa.int64()), ("m", pa.int64()), ("start", pa.int64()), ("n", pa.int32()), ("whole", pa.int32()), ("hot", pa.bool_()), ("raw", pa.binary())])
        for batch in batches:
            ks, hs, lists = T.longs(batch, "k"), T.longs(batch, "h"), batch.column(batch.schema.get_field_index("at"))
            cols: list[list] = [[] for _ in schema]
            size = 0
            for r, buf in enumerate(T.opened(batch)):
                for s in lists[r].as_py():
                    a = s["start"]
                    row = (ks[r], hs[r], s["m"], s["start"], s["n"], s["whole"], s["hot"], buf[a : a + s["n"] + length - 1].tobytes())
                    size += len(row[-1])
                    for c, v in zip(cols, row, strict=True):
                        c.append(v)
                if cols[0] and (size > 8 << 20 or r == len(lists) - 1):
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, schema, strict=True)], schema=schema)
                    cols, size = [[] for _ in schema], 0

    pieces = texts.join(wanted, ["k", "h"]).select("k", "h", "z", "at").mapInArrow(T.tidy(fetch), "k long, h long, m long, start long, n int, whole int, hot boolean, raw binary")
    pieces = pieces.repartition(n, F.when(F.col("hot"), F.xxhash64("k", "start")).otherwise(F.col("m"))).sortWithinPartitions("hot", "m", "k", "start", "h")

    def judge(batches):
        """Ranges from suffix arrays of whole buckets; hot buckets' strings are sent on as keys."""
        schema = pa.schema([(x, pa.int64()) for x in "khabf"] + [("keys", pa.binary())])

        def settle(group):
            which, skip, counts, whole = trimmed([g[7] for g in group], np.array([g[4] for g in group]), np.array([g[5] for g in group]), length, notice)
            if not len(which):
                return pa.RecordBatch.from_pylist([], schema=schema)
            group = [(*group[i][:3], group[i][3] + a, None, None, None, group[i][7][a : a + c + length - 1]) for i, a, c in zip(which.tolist(), skip.tolist(), counts.tolist(), strict=True)]
            (early, late), (early_, late_) = compare([g[7] for g in group], counts, whole, length, notice)
            full, short = (early, early_) if first_stays else (early | late, early_ | late_)
            at = np.cumsum(counts) - counts
            cols: list[list] = [[] for _ in range(6)]
            for g, i, c in zip(group, at.tolist(), counts.tolist(), strict=True):
                for mark, all_ in ((full, True), (short, False)):
                    for a, b in T.runs(mark[i : i + c]).tolist():
                        for col, v in zip(cols, (g[0], g[1], g[3] + a, g[3] + b, g[3] + (b if all_ else a), None), strict=True):
                            col.append(v)
            return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, schema, strict=True)], schema=schema)

        group, bucket, size = [], None, 0
        for batch in batches:
            for g in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if g[6]:  # b is null; f says for which of the two lengths the keys are
                    raw = np.frombuffer(g[7], np.uint8)
                    for level, (size_, n_) in enumerate(((notice, g[4]), (length, g[5]))):
                        keys = np.empty(n_, S.KEY)
                        if n_:
                            keys["a"], keys["b"] = rolling(raw, size_, 0)[:n_], rolling(raw, size_, 1)[:n_]
                        yield pa.RecordBatch.from_arrays([pa.array([v], f.type) for v, f in zip((g[0], g[1], g[3], None, level, keys.tobytes()), schema, strict=True)], schema=schema)
                    continue
                if g[2] != bucket and size > 1 << 20:
                    yield settle(group)
                    group, size = [], 0
                bucket = g[2]
                group.append(g)
                size += g[4] + length
        if group:
            yield settle(group)

    judged = T.stored(pieces.mapInArrow(T.tidy(judge), "k long, h long, a long, b long, f long, keys binary"))
    ranges = judged.where("keys is null").drop("keys")

    def hot_keys(batches):
        for batch in batches:
            for k, h, a, level, keys in zip(*(batch.column(i).to_pylist() for i in (0, 1, 2, 4, 5)), strict=True):
                x = np.frombuffer(keys, S.KEY)
                yield x["a"], x["b"] ^ T.U(level), (np.arange(len(x)) + a) * 2 + level, k, h

    strings = judged.where("keys is not null")
    hot_ranges = match_hot(strings, hot_keys, bits, n, first_stays)

    marks = copies.unionByName(ranges).unionByName(hot_ranges).groupBy("k", "h").agg(F.collect_list(F.struct("a", "b", "f")).alias("at"))

    def finish(batches):
        names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "n_repeated", *["kept"] * with_text]
        for batch in batches:
            at = batch.column(2)
            cols: list[list] = [[] for _ in range(6)]
            for r, part in enumerate(T.opened(batch)):
                gone = seen = np.zeros(len(part), bool)
                if at[r].is_valid:
                    a, b, f = (np.asarray(at[r].values.field(i)) for i in range(3))
                    gone = covered(a[f > a], f[f > a] + length - 1, len(part))
                    seen = covered(a, b + notice - 1, len(part))
                left = part[~gone].tobytes()
                for col, v in zip(cols, (len(part), len(part) - len(left), len(T.runs(gone)), hashlib.sha256(left).hexdigest(), int(seen.sum()), left), strict=True):
                    col.append(v)
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.binary()][: 5 + with_text]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, t) for c, t in zip(cols, kinds))], names)  # noqa: B905

    last = texts.join(marks, ["k", "h"], "left").select(F.when(F.col("k") != S.NULL, F.col("k")).alias("doc_id"), "z", "at")
    return last.mapInArrow(T.tidy(finish), "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, n_repeated long" + ", kept binary" * with_text)


def match_hot(strings: DataFrame, keys, bits: int, n: int, first_stays: bool) -> DataFrame:
    """Ranges (k, h, a, b, f) of the strings of hot buckets that occur elsewhere; entries of a task are packed by bucket of hash.

    What is found at single positions returns packed by bucket of document, where positions in a row become one range.
    """
    entry = np.dtype([("a", "<u8"), ("b", "<u8"), ("k", "<i8"), ("h", "<i8"), ("p", "<i8")])
    found = np.dtype([("k", "<i8"), ("h", "<i8"), ("p", "<i8")])

    def packed(x: np.ndarray, bucket: np.ndarray) -> pa.RecordBatch:
        order = np.argsort(bucket, kind="stable")
        x, bucket = x[order], bucket[order]
        cut = [0, *(np.flatnonzero(np.diff(bucket)) + 1).tolist(), len(x)]
        return pa.RecordBatch.from_arrays([pa.array(bucket[cut[:-1]], pa.int32()), pa.array([x[i:j].tobytes() for i, j in zip(cut[:-1], cut[1:], strict=True)], pa.binary())], ["bucket", "x"])

    def gathered(batches, kind: np.dtype):
        """The entries of one bucket after the other."""
        parts, bucket = [], None
        for batch in batches:
            for b, x in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if b != bucket and parts:
                    yield np.frombuffer(b"".join(parts), kind)
                    parts = []
                bucket = b
                parts.append(x)
        if parts:
            yield np.frombuffer(b"".join(parts), kind)

    def send(batches):
        have, size = [], 0

        def flush():
            x = np.concatenate(have)
            bucket = (x["a"] >> T.U(64 - bits)).astype(np.int64) if bits else np.zeros(len(x), np.int64)
            return packed(x, bucket)

        for a, b, p, k, h in keys(batches):
            x = np.empty(len(a), entry)
            x["a"], x["b"], x["k"], x["h"], x["p"] = a, b, k, h, p
            have.append(x)
            size += len(x)
            if size > BATCH:
                yield flush()
                have, size = [], 0
        if have:
            yield flush()

    def settle(batches):
        have, size = [], 0

        def flush():
            x = np.concatenate(have)
            which = T.mix(x["k"].view(T.U) ^ T.mix(x["h"].view(T.U)))
            return packed(x, (which % T.U(n)).astype(np.int64))

        for x in gathered(batches, entry):
            x = x[np.lexsort((x["p"], x["h"], x["k"], x["b"], x["a"]))]
            same = (x["a"][1:] == x["a"][:-1]) & (x["b"][1:] == x["b"][:-1])
            mark = np.zeros(len(x), bool)
            mark[1:] |= same
            if not first_stays:
                mark[:-1] |= same
            out = np.empty(int(mark.sum()), found)
            for f in found.names:
                out[f] = x[f][mark]
            if len(out):
                have.append(out)
                size += len(out)
            if size > BATCH:
                yield flush()
                have, size = [], 0
        if have:
            yield flush()

    def ranges(batches):
        for x in gathered(batches, found):
            level, p = x["p"] & 1, x["p"] >> 1
            order = np.lexsort((p, level, x["h"], x["k"]))
            k, h, level, p = x["k"][order], x["h"][order], level[order], p[order]
            new = np.ones(len(p), bool)
            new[1:] = (k[1:] != k[:-1]) | (h[1:] != h[:-1]) | (level[1:] != level[:-1]) | (p[1:] > p[:-1] + 1)
            at = np.flatnonzero(new)
            a, b = p[at], p[np.append(at[1:], len(p)) - 1] + 1
            yield pa.RecordBatch.from_arrays([pa.array(v) for v in (k[at], h[at], a, b, np.where(level[at] == 1, b, a))], list("khabf"))

    sent = strings.mapInArrow(T.tidy(send), "bucket int, x binary").repartition(n, "bucket").sortWithinPartitions("bucket")
    back = sent.mapInArrow(T.tidy(settle), "bucket int, x binary").repartition(n, "bucket").sortWithinPartitions("bucket")
    return back.mapInArrow(T.tidy(ranges), "k long, h long, a long, b long, f long")
