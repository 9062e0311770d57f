"""Substring dedup over words by fixed-block anchors.

The reference blocks are the non-overlapping runs of ``block`` words of every document; a window of ``window`` words
always contains a whole one. Documents are dealt over parts; a part sends every distinct hash once, in sorted, packed
arrays, however often it occurs there, so that a hot passage never gathers in a task.

1. Documents whose whole text is that of a document with a smaller id are set aside: all their windows are repeats, and
   the smaller document stands for them.
2. Index and probe: a part sends the hash of each rolling window of ``block`` words, with a mark on those that begin a
   reference block. A hash that has the mark somewhere and stands in two documents is a hit; parts get back a bitmap.
3. Extend: every window of ``window`` words that holds a hit is a candidate. Its 96-bit hash meets its equals, which
   gives the smallest document that has it; consecutive repeated windows are the maximal exact repeats.

A hash of 48 bits in step 2 can only add candidates. The size of a part grows with the square root of the input, so that
a message (what a part sends to a bucket of hashes) stays long. Memory is in proportion to a part, or to the longest
text. Texts are exchanged once.

Null text has no words; a null doc_id is compared with none, so its row is kept whole; rows with equal doc_id are not
"smaller", so repeated rows keep what they share with each other alone; a tie (the same window in several documents)
goes to the smallest doc_id; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import text as T

NULL = -(1 << 63)
#: A key of 128 bits, for operators that send exact strings.
KEY = np.dtype([("a", "<u8"), ("b", "<u8")])
#: Bits that are kept of each hash, and hashes that a bucket should hold.
KEPT, ROOM = 48, 1_000_000
MESSAGES = pa.schema([("bucket", pa.int32()), ("part", pa.int32()), ("pack", pa.binary())])
NOTES = pa.schema([("part", pa.int32()), ("bucket", pa.int32()), ("pack", pa.binary())])
COUNTS = [("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_removed", pa.int64()), ("kept_sha256", pa.string()), ("kept_text", pa.string())]


def planes(x: np.ndarray) -> bytes:
    """An array's bytes, all first ones, then all second ones and so on: differences of sorted numbers compress well so."""
    return x.view(np.uint8).reshape(len(x), x.itemsize).T.tobytes()


def packed(increasing: np.ndarray, *others: np.ndarray) -> bytes:
    """Arrays of one length, the first sorted (as differences); 64-bit numbers, or booleans as bits."""
    parts = [planes(np.diff(increasing, prepend=increasing.dtype.type(0)))]
    parts += [np.packbits(x).tobytes() if x.dtype == bool else planes(x) for x in others]
    return zstandard.compress(len(increasing).to_bytes(8, "little") + b"".join(parts), 1)


def unpacked(pack: bytes, *kinds: str) -> list[np.ndarray]:
    raw = np.frombuffer(zstandard.decompress(pack), np.uint8)
    n, at, out = int.from_bytes(raw[:8].tobytes(), "little"), 8, []
    for i, kind in enumerate(("<u8", *kinds)):
        if kind == "bool":
            size = -(-n // 8)
            out.append(np.unpackbits(raw[at : at + size], count=n).astype(bool))
        else:
            size = 8 * n
            x = np.ascontiguousarray(raw[at : at + size].reshape(8, n).T).view(kind).ravel()
            out.append(np.cumsum(x, dtype=kind) if not i else x)
        at += size
    return out


def bits(mask: np.ndarray) -> bytes:
    return zstandard.compress(len(mask).to_bytes(8, "little") + np.packbits(mask).tobytes(), 1)


def mask_of(pack: bytes) -> np.ndarray:
    raw = zstandard.decompress(pack)
    return np.unpackbits(np.frombuffer(raw, np.uint8, offset=8), count=int.from_bytes(raw[:8], "little")).astype(bool)


class Part:
    """The documents of a part, ordered by doc_id and text hash, so that every pass counts their words alike."""

    def __init__(self, table: pa.Table) -> None:
        ids, h = np.asarray(table["doc_id"], np.int64), np.asarray(table["h"], np.int64)
        order = np.lexsort((h, ids))
        self.ids, self.h = ids[order], h[order]
        unzip = zstandard.ZstdDecompressor()
        self.texts = [np.frombuffer(unzip.decompress(z.as_py()), np.uint8) for z in table["z"].take(pa.array(order))]

    def hashes(self, skip: np.ndarray, double: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """One or two hashes of all words, and where each document's words begin; those to skip have none."""
        one, two, counts, at = [], [], [], 0
        while at < len(self.texts):
            end, size = at, 0
            while end < len(self.texts) and (end == at or size + len(self.texts[end]) <= T.CHUNK):
                size += 0 if skip[end] else len(self.texts[end])
                end += 1
            have = [x[:0] if s else x for x, s in zip(self.texts[at:end], skip[at:end], strict=True)]
            buf, off = np.concatenate(have), np.concatenate(([0], np.cumsum([len(x) for x in have])))
            starts, ends, first = T.words(buf, off)
            one.append(T.hashes(buf, starts, ends))
            if double:
                two.append(T.hashes(buf, starts, ends, 1))
            counts.append(np.diff(first))
            at = end
        first = np.concatenate(([0], np.cumsum(np.concatenate(counts)))) if counts else np.zeros(1, np.int64)
        join = lambda xs: np.concatenate(xs) if xs else np.zeros(0, T.U)
        return join(one), join(two), first


def probes(h: np.ndarray, first: np.ndarray, block: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Distinct hashes of the rolling windows; for each, whether it begins a reference block and stands in two documents;
    the windows' first words and the places of their hashes."""
    at = np.flatnonzero(T.within(first, block, len(h)))
    key = T.grams(h, block)[at] >> T.U(64 - KEPT)
    distinct, lead, which = np.unique(key, return_index=True, return_inverse=True)
    row = np.repeat(np.arange(len(first) - 1), np.diff(first))[at]
    reference, several = np.zeros(len(distinct), bool), np.zeros(len(distinct), bool)
    reference[which[(at - first[row]) % block == 0]] = True
    several[which[row != row[lead][which]]] = True
    return distinct, reference, several, at, which


def candidates(h1: np.ndarray, h2: np.ndarray, ids: np.ndarray, first: np.ndarray, starts: np.ndarray, window: int):
    """Distinct 96-bit hashes (two columns) of the windows at ``starts`` in order, the least doc_id of each, and each window's place and doc_id."""
    a, b = T.grams(h1, window)[starts] >> T.U(64 - KEPT), T.grams(h2, window, 1)[starts] >> T.U(64 - KEPT)
    doc = np.repeat(ids, np.diff(first))[starts]
    order = np.lexsort((doc, b, a))
    x, y = a[order], b[order]
    new = np.ones(len(x), bool)
    new[1:] = (x[1:] != x[:-1]) | (y[1:] != y[:-1])
    place = np.empty(len(x), np.int64)
    place[order] = np.cumsum(new) - 1
    return x[new], y[new], doc[order][new], place, doc


def slices(sorted_keys: np.ndarray, shift: int) -> list[tuple[int, int, int]]:
    """(bucket, from, to) of the runs of keys with the same leading bits."""
    bucket = (sorted_keys >> T.U(shift)).astype(np.int64)
    cut = [0, *(np.flatnonzero(np.diff(bucket)) + 1).tolist(), len(bucket)] if len(bucket) else [0]
    return [(int(bucket[i]), i, j) for i, j in zip(cut[:-1], cut[1:], strict=True)]


def table_of(rows: list[tuple], schema: pa.Schema) -> pa.Table:
    return pa.Table.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(schema)], schema=schema)


def by_bucket(settle):
    """A function of batches of messages, sorted by bucket: settles one bucket after the other; negative ones pass through."""

    def run(batches):
        have, now = [], None
        for batch in batches:
            for bucket, part, pack in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if bucket != now and have:
                    yield from table_of(settle(now, have), NOTES).to_batches()
                    have = []
                now = bucket
                if bucket < 0:
                    yield from table_of([(part, -1, pack)], NOTES).to_batches()
                else:
                    have.append((part, pack))
        if have:
            yield from table_of(settle(now, have), NOTES).to_batches()

    return run


def settle_probes(bucket: int, messages: list[tuple[int, bytes]]) -> list[tuple[int, int, bytes]]:
    """For each part that has hits, the bitmap of its hashes of this bucket."""
    parts = [unpacked(p, "bool", "bool") for _, p in messages]
    key, reference, several = (np.concatenate(x) for x in zip(*parts, strict=True))
    order = np.argsort(key, kind="stable")
    new = np.ones(len(key), bool)
    new[1:] = key[order[1:]] != key[order[:-1]]
    begin = np.flatnonzero(new)
    size = np.diff(np.append(begin, len(key)))
    hit = np.logical_or.reduceat(reference[order], begin) & ((size > 1) | several[order[begin]])
    back = np.empty(len(key), bool)
    back[order] = np.repeat(hit, size)
    cut = np.cumsum([0] + [len(p[0]) for p in parts])
    return [(part, bucket, bits(back[i:j])) for (part, _), i, j in zip(messages, cut[:-1], cut[1:], strict=True) if back[i:j].any()]


def settle_windows(bucket: int, messages: list[tuple[int, bytes]]) -> list[tuple[int, int, bytes]]:
    """For each part, the bitmap of its windows that a document smaller than all of its own has."""
    parts = [unpacked(p, "<u8", "<i8") for _, p in messages]
    a, b, doc = (np.concatenate(x) for x in zip(*parts, strict=True))
    order = np.lexsort((doc, b, a))
    x, y = a[order], b[order]
    new = np.ones(len(x), bool)
    new[1:] = (x[1:] != x[:-1]) | (y[1:] != y[:-1])
    begin = np.flatnonzero(new)
    least = np.repeat(doc[order][begin], np.diff(np.append(begin, len(x))))
    back = np.empty(len(x), bool)
    back[order] = least < doc[order]
    cut = np.cumsum([0] + [len(p[0]) for p in parts])
    return [(part, bucket, bits(back[i:j])) for (part, _), i, j in zip(messages, cut[:-1], cut[1:], strict=True) if back[i:j].any()]


def marked(keys: np.ndarray, shift: int, notes: dict[int, bytes]) -> np.ndarray:
    """Bitmaps of buckets, laid over the sorted keys."""
    out = np.zeros(len(keys), bool)
    for bucket, i, j in slices(keys, shift):
        if bucket in notes:
            out[i:j] = mask_of(notes[bucket])
    return out


def copies_in(part: Part, notes: pa.Table) -> np.ndarray:
    """Which documents of a part are whole copies, as notes (doc_id, h) say."""
    out = np.zeros(len(part.ids), bool)
    named = set(zip(notes["doc_id"].to_pylist(), notes["h"].to_pylist(), strict=True))
    if named:
        out[[i for i, x in enumerate(zip(part.ids.tolist(), part.h.tolist(), strict=True)) if x in named]] = True
    return out


def dedup(docs: DataFrame, window: int = 13, block: int = 7, text: str = "text", key: str = "doc_id", with_text: bool = False) -> DataFrame:
    """Words of each document, and how many of them lie in a window that a document with a smaller id has, too."""
    if block < 2 or 2 * block - 1 > window:
        raise ValueError("a window must hold a whole block wherever the grid lies")
    d = docs.selectExpr(f"cast(`{key}` as long) as doc_id", f"cast(`{text}` as string) as text")
    size, n = T.bytes_of(d), T.partitions(d)
    part_bytes = min(64 << 20, max(1 << 20, int(100 * math.sqrt(size))))  # as stored; texts are about half as much again
    parts = max(n, -(-size // part_bytes))
    few = max(4, -(-size // (16 << 20)))  # tasks of the buckets
    shift = KEPT - max(1, min(24, math.ceil(math.log2(max(2, size / 4 / ROOM, few)))))

    named = d.where("doc_id is not null").withColumn("h", F.xxhash64("text")).withColumn("part", F.pmod(F.xxhash64("doc_id", "h"), F.lit(parts)).cast("int"))
    zipped = named.select("part", "doc_id", "h", "text").mapInArrow(T.tidy(T.squeeze), "part int, doc_id long, h long, z binary")
    texts = zipped.where("part is not null").repartition(n, "part")

    # 1. whole texts that a smaller id has
    ids = named.where("text is not null").select("part", "doc_id", "h", F.md5(F.col("text").cast("binary")).alias("m"))
    firsts = ids.groupBy("m").agg(F.min("doc_id").alias("lead"), F.count("*").alias("c")).where("c > 1").select("m", "lead")
    copies = ids.join(firsts, "m").where("doc_id > lead").select("part", "doc_id", "h", F.lit(-1).alias("bucket"), F.lit(None).cast("binary").alias("pack"))

    # 2. reference blocks and rolling windows
    def probe(mine: pa.Table, notes: pa.Table) -> pa.Table:
        if not len(mine):
            return MESSAGES.empty_table()
        part, number = Part(mine), mine["part"][0].as_py()
        h, _, first = part.hashes(copies_in(part, notes), False)
        distinct, reference, several, _, _ = probes(h, first, block)
        return table_of([(b, number, packed(distinct[i:j], reference[i:j], several[i:j])) for b, i, j in slices(distinct, shift)], MESSAGES)

    asked = texts.groupBy("part").cogroup(copies.groupBy("part")).applyInArrow(probe, "bucket int, part int, pack binary")
    dealt = lambda messages: messages.repartition(few, "bucket").sortWithinPartitions("bucket")
    hits = dealt(asked).mapInArrow(T.tidy(by_bucket(settle_probes)), "part int, bucket int, pack binary")
    hits = hits.select("part", F.lit(None).cast("long").alias("doc_id"), F.lit(None).cast("long").alias("h"), "bucket", "pack")

    # 3. windows that hold a hit
    def extend(mine: pa.Table, notes: pa.Table) -> pa.Table:
        if not len(mine):
            return MESSAGES.empty_table()
        part, number = Part(mine), mine["part"][0].as_py()
        own = np.asarray(notes["bucket"]) < 0
        copy = copies_in(part, notes.filter(pa.array(own)))
        told = notes.filter(pa.array(~own))
        starts = np.zeros(0, np.int64)
        rows = []
        if len(told):
            h, h2, first = part.hashes(copy, True)
            distinct, _, _, at, which = probes(h, first, block)
            hit = marked(distinct, shift, dict(zip(told["bucket"].to_pylist(), told["pack"].to_pylist(), strict=True)))[which]
            total = np.zeros(len(h) + 1, np.int64)
            total[at[hit] + 1] = 1
            total = np.cumsum(total)
            starts = np.flatnonzero(T.within(first, window, len(h)))
            starts = starts[total[starts + window - block + 1] > total[starts]]
            a, b, doc, _, _ = candidates(h, h2, part.ids, first, starts, window)
            rows = [(k, number, packed(a[i:j], b[i:j], doc[i:j])) for k, i, j in slices(a, shift)]
        # what this pass knows goes on to the last one
        copied = bits(copy)
        rows.append((-1 - number % (1 << 20), number, len(copied).to_bytes(8, "little") + copied + packed(starts.astype(T.U))))
        return table_of(rows, MESSAGES)

    near = texts.groupBy("part").cogroup(copies.unionByName(hits).groupBy("part")).applyInArrow(extend, "bucket int, part int, pack binary")
    found = dealt(near).mapInArrow(T.tidy(by_bucket(settle_windows)), "part int, bucket int, pack binary")

    out = pa.schema(COUNTS[: 4 + with_text])

    def finish(mine: pa.Table, notes: pa.Table) -> pa.Table:
        if not len(mine):
            return out.empty_table()
        part, told = Part(mine), dict(zip(notes["bucket"].to_pylist(), notes["pack"].to_pylist(), strict=True))
        starts, copy = np.zeros(0, np.int64), np.zeros(len(part.ids), bool)
        if -1 in told:
            own = told.pop(-1)
            cut = 8 + int.from_bytes(own[:8], "little")
            copy, starts = mask_of(own[8:cut]), unpacked(own[cut:])[0].astype(np.int64)
        away = first = None
        if len(starts):
            h, h2, first = part.hashes(copy, True)
            a, _, least, place, doc = candidates(h, h2, part.ids, first, starts, window)
            smaller = marked(a, shift, told)
            away = T.cover(starts[smaller[place] | (least[place] < doc)], window, len(h))
        cols: list[list] = [[] for _ in out]
        for r, x in enumerate(part.texts):
            words = x.tobytes().split()
            if copy[r]:
                kept = words if len(words) < window else []
            elif away is not None and (gone := away[first[r] : first[r + 1]]).any():
                kept = [w for w, g in zip(words, gone.tolist(), strict=True) if not g]
            else:
                kept = words
            joined = b" ".join(kept)
            for col, v in zip(cols, (int(part.ids[r]), len(words), len(words) - len(kept), hashlib.sha256(joined).hexdigest(), joined.decode() if with_text else ""), strict=False):
                col.append(v)
        return pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(cols, out, strict=True)], schema=out)

    schema = "doc_id long, n_words long, n_removed long, kept_sha256 string" + ", kept_text string" * with_text
    done = texts.groupBy("part").cogroup(found.groupBy("part")).applyInArrow(finish, schema)

    def nameless(batches):
        for batch in batches:
            words = [(t or "").encode().split() for t in batch.column(0).to_pylist()]
            left = [b" ".join(w) for w in words]
            cols = [[None] * len(words), list(map(len, words)), [0] * len(words), [hashlib.sha256(x).hexdigest() for x in left], [x.decode() for x in left]]
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, out)], schema=out)  # noqa: B905

    return done.unionByName(d.where("doc_id is null").select("text").mapInArrow(T.tidy(nameless), schema))
