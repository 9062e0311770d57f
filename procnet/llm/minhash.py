"""Near-duplicate documents: improved consistent weighted sampling over TF-IDF and over plain shingles, banded, verified, linked.

A shingle is ``words`` words in a row (a shorter text is one shingle); its weight in a document is its count times its
inverse document frequency, taken over all documents from a sketch of 2**DF_BITS counters and bounded: 1 for what less
than a twentieth of the documents have, falling with the logarithm to FLOOR for what all have. Every shingle belongs to
one of BINS bins; within its bin the consistent sample is the shingle with the least variate, together with its level,
so one evaluation per shingle fills the whole signature, and an empty bin takes the sample of another, each on a way of
its own, so that neighbours stay independent. A second signature gives every distinct shingle the weight 1; where a band of
it equals the weighted one, as it does for a text of rare shingles, the band is kept once.

Documents with an equal band are candidates. A bucket's members are compared with one leader, whichever the size of the
bucket; members that stay apart meet other leaders. Then every member outside its bucket's largest class is compared with
the whole bucket, so that no candidate link between two classes is left out: such members are gathered in blocks, against
which the bucket passes in chunks, and intersections come from an index of the block's shingles; no pairs are formed. A
pair is a link when its weighted or its plain Jaccard similarity is at least ``similarity``. Classes are the connected
components of the links.

Equal texts are one node: they share a class without being compared. Null counts as empty; all empty texts are one class;
a text's node is its 64-bit hash. A very long text is parsed whole; ties between leaders or names go to the smaller hash or
doc_id. A class is named by its smallest doc_id (null if it has none); repeated doc_id are rows
like any other; an empty table gives an empty result; other columns are ignored by ``classes`` and kept by ``keep_one``.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import text as T
from .components import components

BINS, ROWS = 192, 6
DF_BITS = 18
COMMON, FLOOR = 1 / 20, 0.1
#: Each bin's way through all bins: a start and a step that shares no divisor with their number.
_WAY = T.mix(np.arange(1, BINS + 1, dtype=T.U) * T.U(0xA24BAED4963EE407))
FIRST = (_WAY % T.U(BINS)).astype(np.int64)
STEP = np.array([k for k in range(1, BINS) if np.gcd(k, BINS) == 1])[(_WAY >> T.U(32)).astype(np.int64) % sum(np.gcd(k, BINS) == 1 for k in range(1, BINS))]
SALTS = tuple(T.U(x) for x in (0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3, 0x589965CC75374CC3, 0x1D8E4E27C47D124F))


def shingles(buf: np.ndarray, off: np.ndarray, words: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, hash, count) of the distinct shingles of each row."""
    starts, ends, first = T.words(buf, off)
    h = T.hashes(buf, starts, ends)
    g, ok = T.grams(h, words), T.within(first, words, len(h))
    row, g = T.owner(first)[: len(g)][ok], g[ok]
    for r in np.flatnonzero((np.diff(first) > 0) & (np.diff(first) < words)):  # a short text is one shingle
        m = int(first[r + 1] - first[r])
        row, g = np.append(row, r), np.append(g, T.grams(h[first[r] : first[r + 1]], m))
    order = np.argsort(g)  # then by row, keeping that order
    narrow = row[order].astype(np.uint16) if len(off) <= 1 << 16 else row[order]
    order = order[np.argsort(narrow, kind="stable")]
    row, g = row[order], g[order]
    new = np.ones(len(g), bool)
    new[1:] = (g[1:] != g[:-1]) | (row[1:] != row[:-1])
    at = np.flatnonzero(new)
    return row[at], g[at], np.diff(np.append(at, len(g)))


def frequencies(docs: DataFrame, words: int) -> tuple[np.ndarray, int]:
    """Documents per counter, over all rows, and the number of rows. A task sends one table of fixed size, in slices."""
    slices = 64

    def count(batches):
        total, rows = np.zeros(1 << DF_BITS, np.int64), 0
        for batch in batches:
            buf, off = T.column(batch, "text")
            rows += len(off) - 1
            for i, j in T.blocks(off):
                _, g, _ = shingles(buf[off[i] : off[j]], off[i : j + 1] - off[i], words)
                total += np.bincount((g >> T.U(64 - DF_BITS)).astype(np.int64), minlength=1 << DF_BITS)
        parts = total.astype("<i4" if rows < 1 << 31 else "<i8").astype("<i8").reshape(slices, -1)
        yield pa.RecordBatch.from_arrays([pa.array(range(slices), pa.int32()), pa.array([p.tobytes() for p in parts], pa.binary()), pa.array([rows] + [0] * (slices - 1), pa.int64())], ["slice", "counts", "rows"])

    def add(_, batches):
        total, rows, at = np.zeros((1 << DF_BITS) // slices, np.int64), 0, 0
        for batch in batches:
            for a, c, r in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                total, rows, at = total + np.frombuffer(c, "<i8"), rows + r, a
        yield pa.RecordBatch.from_arrays([pa.array([at], pa.int32()), pa.array([total.tobytes()], pa.binary()), pa.array([rows], pa.int64())], ["slice", "counts", "rows"])

    schema = "slice int, counts binary, rows long"

    def together(key, table):
        return pa.Table.from_batches(list(add(key, table.to_batches())))

    got = docs.mapInArrow(T.tidy(count), schema).groupBy("slice").applyInArrow(together, schema).toPandas().sort_values("slice")
    out = np.zeros(1 << DF_BITS, np.int64)
    for s, c in zip(got["slice"], got["counts"], strict=True):
        out.reshape(slices, -1)[s] = np.frombuffer(c, "<i8")
    return out, int(got["rows"].sum())


def weights_table(counts: np.ndarray, rows: int) -> np.ndarray:
    share = np.clip(counts / max(1, rows), 1e-12, 1.0)
    return np.clip(np.log(1 / share) / np.log(1 / COMMON), FLOOR, 1.0).astype(np.float32)


def signatures(row: np.ndarray, g: np.ndarray, weight: np.ndarray, rows: int) -> np.ndarray:
    """rows x BINS samples; a row without shingles has none (all zero)."""
    u = [((T.mix(g ^ s) >> T.U(11)).astype(np.float64) + 0.5) / float(1 << 53) for s in SALTS]
    r, log_c, beta = -np.log(u[0] * u[1]), np.log(-np.log(u[2] * u[3])), u[4]
    level = np.floor(np.log(weight) / r + beta)
    variate = log_c - r * (level - beta) - r
    cell = row * BINS + (T.mix(g * T.U(0x9E3779B97F4A7C15)) % T.U(BINS)).astype(np.int64)
    least = np.full(rows * BINS, np.inf)
    np.minimum.at(least, cell, variate)
    first = np.flatnonzero(variate == least[cell])
    out = np.zeros(rows * BINS, T.U)
    out[cell[first]] = T.mix(g[first] + level[first].astype(np.int64).view(T.U) * T.U(0xD6E8FEB86659FD93)) | T.U(1)
    out = out.reshape(rows, BINS)
    # an empty bin takes the sample of the first filled one on its own way through all bins, marked by its own number
    row_, bin_ = np.nonzero((out == 0) & (out != 0).any(1)[:, None])
    filled, todo = out != 0, np.arange(len(row_))
    for turn in range(1, BINS + 1):
        if not len(todo):
            break
        at = (FIRST[bin_[todo]] + turn * STEP[bin_[todo]]) % BINS
        hit = filled[row_[todo], at]
        i = todo[hit]
        out[row_[i], bin_[i]] = T.mix(out[row_[i], at[hit]] ^ (bin_[i].astype(T.U) * T.U(0x9FB21C651E98DF25)))
        todo = todo[~hit]
    return out


def banded(samples: np.ndarray) -> np.ndarray:
    """A hash of each band of a signature; 0 in rows without samples. Equal bands of both kinds of signature hash alike."""
    s = samples.reshape(len(samples), BINS // ROWS, ROWS)
    out = np.arange(BINS // ROWS, dtype=T.U) * T.U(0xC2B2AE3D27D4EB4F) + T.U(1)
    for k in range(ROWS):
        out = T.mix(out ^ s[:, :, k])
    return np.where(s.any((1, 2))[:, None], out, T.U(0))


def similar(a: tuple, b: tuple, table: np.ndarray) -> float:
    """The larger of weighted and plain Jaccard similarity of two (hashes, counts)."""
    (g, m), (h, n) = a, b
    if not len(g) or not len(h):
        return float(len(g) == len(h))
    common, i, j = np.intersect1d(g, h, assume_unique=True, return_indices=True)
    wa, wb = table[(g >> T.U(64 - DF_BITS)).astype(np.int64)], table[(h >> T.U(64 - DF_BITS)).astype(np.int64)]
    low = float((wa[i] * np.minimum(m[i], n[j])).sum())
    return max(low / (float((wa * m).sum()) + float((wb * n).sum()) - low), len(common) / (len(g) + len(h) - len(common)))


def verify(pairs: DataFrame, store: DataFrame, table, words: int, similarity: float) -> DataFrame:
    """The pairs (a, b) that are links. Texts travel compressed; a's come sorted, so a leader is parsed once."""
    left, right = store.select(F.col("node").alias("a"), F.col("z").alias("za")), store.select(F.col("node").alias("b"), F.col("z").alias("zb"))

    def run(batches):
        unzip, last, mine = zstandard.ZstdDecompressor(), None, None

        def parse(z):
            x = np.frombuffer(unzip.decompress(z), np.uint8)
            _, g, n = shingles(x, np.array([0, len(x)]), words)
            return g, n

        for batch in batches:
            keep = []
            for a, za, zb in zip(batch.column(0).to_pylist(), batch.column(2), batch.column(3), strict=True):
                if a != last:
                    last, mine = a, parse(za.as_py())
                keep.append(similar(mine, parse(zb.as_py()), table.value) >= similarity)
            yield batch.select([0, 1]).filter(pa.array(keep, pa.bool_()))

    full = pairs.join(right, "b").join(left, "a").sortWithinPartitions("a").select("a", "b", "za", "zb")
    return full.mapInArrow(T.tidy(run), "a long, b long")


def node_of(text: str = "text") -> F.Column:
    return F.xxhash64(F.coalesce(F.col(text).cast("string"), F.lit("")))


def links(docs: DataFrame, words: int = 5, similarity: float = 0.8, leaders: int = 2) -> DataFrame:
    """node and root of every node that has a link with a different text."""
    d = docs.select(F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    table = docs.sparkSession.sparkContext.broadcast(weights_table(*frequencies(d, words)))

    def sign(batches):
        for batch in batches:
            buf, off = T.column(batch, "text")
            bands, many, heavy = np.zeros((len(off) - 1, 2 * (BINS // ROWS)), T.U), np.zeros(len(off) - 1), np.zeros(len(off) - 1)
            for i, j in T.blocks(off):
                row, g, n = shingles(buf[off[i] : off[j]], off[i : j + 1] - off[i], words)
                w = table.value[(g >> T.U(64 - DF_BITS)).astype(np.int64)] * n
                many[i:j], heavy[i:j] = np.bincount(row, minlength=j - i), np.bincount(row, w, j - i)
                weighted, plain = banded(signatures(row, g, w, j - i)), banded(signatures(row, g, np.ones(len(g)), j - i))
                bands[i:j] = np.concatenate([weighted, np.where(plain == weighted, T.U(0), plain)], 1)
            flat = pa.array(bands.ravel().view(np.int64))
            yield pa.RecordBatch.from_arrays([batch.column(1), pa.ListArray.from_arrays(pa.array(np.arange(0, bands.size + 1, bands.shape[1]), pa.int32()), flat), pa.array(many.astype(np.float32)), pa.array(heavy.astype(np.float32))], ["node", "bands", "many", "heavy"])

    single = d.withColumn("node", node_of())
    signed = single.mapInArrow(T.tidy(sign), "node long, bands array<long>, many float, heavy float").checkpoint()
    band = signed.select("node", "many", "heavy", F.explode("bands").alias("band")).where("band <> 0")
    # equal texts give equal rows, which the map side already merges
    seen = band.groupBy("band").agg(F.min("node").alias("low"), F.max("node").alias("high")).where("low < high").select("band")
    member = band.join(seen, "band").distinct().checkpoint()

    def squeeze(batches):
        zip_ = zstandard.ZstdCompressor(level=3)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(1), pa.array([zip_.compress((t.as_py() or "").encode()) for t in batch.column(0)], pa.binary())], ["node", "z"])

    wanted = member.select("node").distinct()
    store = single.mapInArrow(T.tidy(squeeze), "node long, z binary").join(wanted, "node", "left_semi").dropDuplicates(["node"]).checkpoint()

    tried, label = None, None
    for turn in range(leaders + 1):
        m = member.withColumn("root", F.col("node"))
        if label is not None:  # only buckets that still hold several classes
            m = member.join(label, "node", "left").select("band", "node", "many", "heavy", F.coalesce("root", "node").alias("root"))
            apart = m.groupBy("band").agg(F.min("root").alias("x"), F.max("root").alias("y")).where("x < y").select("band")
            m = m.join(apart, "band").checkpoint()
            if m.isEmpty():
                break
        if turn == leaders:
            label = joined(label, outsiders(m, store, table, words, similarity))
            break
        head = m.groupBy("band").agg(F.min_by(F.struct("node", "root", "many", "heavy"), F.xxhash64("node", F.lit(turn))).alias("h"))
        pairs = m.join(head, "band").where("root <> h.root").select(F.col("h.node").alias("a"), F.col("node").alias("b"), "many", "heavy", F.col("h.many").alias("many2"), F.col("h.heavy").alias("heavy2"))
        # neither similarity can reach the limit if both the numbers of shingles and the weights differ by more than it allows
        near = lambda x, y: F.least(x, y) >= F.greatest(x, y) * (similarity - 1e-4)
        pairs = pairs.where(near("many", "many2") | near("heavy", "heavy2")).select("a", "b").distinct()
        if tried is not None:
            pairs = pairs.join(tried.union(tried.select("b", "a")), ["a", "b"], "left_anti")
        pairs = pairs.checkpoint()
        found = verify(pairs, store, table, words, similarity)
        tried = pairs if tried is None else tried.union(pairs)
        label = joined(label, found)
    return label


class Block:
    """Some texts' shingles, indexed: which of them have a hash, and how often."""

    def __init__(self, row: np.ndarray, g: np.ndarray, n: np.ndarray, table: np.ndarray, size: int) -> None:
        order = np.argsort(g, kind="stable")
        self.row, self.n, self.size, self.table = row[order], n[order], size, table
        self.hashes, self.first = np.unique(g[order], return_index=True)
        self.first = np.append(self.first, len(g))
        self.many, self.heavy = np.bincount(row, minlength=size), np.bincount(row, self.weight(g) * n, size)

    def weight(self, g: np.ndarray) -> np.ndarray:
        return self.table[(g >> T.U(64 - DF_BITS)).astype(np.int64)]

    def similarity(self, row: np.ndarray, g: np.ndarray, n: np.ndarray, rows: int) -> np.ndarray:
        """rows x size: the larger of weighted and plain Jaccard similarity of each text with each of the block."""
        many, heavy = np.bincount(row, minlength=rows), np.bincount(row, self.weight(g) * n, rows)
        at = np.minimum(np.searchsorted(self.hashes, g), max(0, len(self.hashes) - 1))
        hit = np.flatnonzero(self.hashes[at] == g) if len(self.hashes) else np.zeros(0, np.int64)
        at, row, g, n = at[hit], row[hit], g[hit], n[hit]
        times = self.first[at + 1] - self.first[at]
        place = np.repeat(self.first[at], times) + np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)
        cell = np.repeat(row, times) * self.size + self.row[place]
        common = np.bincount(cell, minlength=rows * self.size).reshape(rows, self.size)
        low = np.bincount(cell, np.repeat(self.weight(g), times) * np.minimum(np.repeat(n, times), self.n[place]), rows * self.size).reshape(rows, self.size)
        with np.errstate(invalid="ignore", divide="ignore"):
            plain = common / (many[:, None] + self.many[None, :] - common)
            weighted = low / (heavy[:, None] + self.heavy[None, :] - low)
        return np.nan_to_num(np.maximum(plain, weighted))


def outsiders(m: DataFrame, store: DataFrame, table, words: int, similarity: float, block: int = 200, chunk: int = 1000) -> DataFrame:
    """Links (a, b) of all members outside their bucket's largest class with all members of other classes; m: band, node, root.

    A task holds one block of outsiders and one chunk of the bucket; of the links between two classes it returns one.
    """
    per = m.groupBy("band", "root").agg(F.count("*").alias("n"))
    per = per.groupBy("band").agg(F.max_by("root", F.struct("n", "root")).alias("main"), F.sum("n").alias("all"), F.max("n").alias("most"))
    per = per.select("band", "main", F.ceil((F.col("all") - F.col("most")) / block).alias("blocks"), F.ceil(F.col("all") / chunk).alias("chunks"))
    sized = m.select("band", "node", "root").join(per, "band")
    spread = lambda to, salt: F.pmod(F.xxhash64("node", F.lit(salt)), F.col(to))
    each = lambda to: F.explode(F.sequence(F.lit(0).cast("long"), F.col(to) - 1))
    cast_in = sized.where("root <> main").select("node", "root", "band", spread("blocks", 1).alias("block"), each("chunks").alias("chunk"))
    passing = sized.select("node", "root", "band", each("blocks").alias("block"), spread("chunks", 2).alias("chunk"))
    out = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def parsed(side: pa.Table):
        unzip, at = zstandard.ZstdDecompressor(), 0
        while at < len(side):
            have, size = [], 0
            while at + len(have) < len(side) and size < T.CHUNK:
                have.append(unzip.decompress(side["z"][at + len(have)].as_py()))
                size += len(have[-1])
            off = np.concatenate(([0], np.cumsum([len(x) for x in have])))
            yield at, len(have), shingles(np.frombuffer(b"".join(have), np.uint8), off, words)
            at += len(have)

    def compare(mine: pa.Table, others: pa.Table) -> pa.Table:
        if not len(mine) or not len(others):
            return out.empty_table()
        parts = [(row + at, g, n) for at, _, (row, g, n) in parsed(mine)]
        index = Block(*(np.concatenate(x) for x in zip(*parts, strict=True)), table.value, len(mine))
        na, ra, nb, rb = (np.asarray(x) for x in (mine["node"], mine["root"], others["node"], others["root"]))
        found = []
        for at, rows, (row, g, n) in parsed(others):
            j, i = np.nonzero((index.similarity(row, g, n, rows) >= similarity) & (rb[at : at + rows, None] != ra[None, :]))
            found.append(np.stack([ra[i], rb[at + j], na[i], nb[at + j]]))
        links_ = np.concatenate(found, 1)
        _, one = np.unique(links_[:2], axis=1, return_index=True)
        return pa.table([pa.array(links_[2, one]), pa.array(links_[3, one])], schema=out)

    keys = ["band", "block", "chunk"]
    dealt = [side.join(store, "node").select(*[F.col(c).alias(c) for c in (*keys, "node", "root", "z")]).groupBy(*keys) for side in (cast_in, passing)]
    return dealt[0].cogroup(dealt[1]).applyInArrow(compare, "a long, b long")


def joined(label: DataFrame | None, found: DataFrame) -> DataFrame:
    """Labels after new links: only the classes that the links connect are labelled anew."""
    if label is None:
        return components(found)
    a, b = label.select(F.col("node").alias("a"), F.col("root").alias("ra")), label.select(F.col("node").alias("b"), F.col("root").alias("rb"))
    ends = found.join(a, "a", "left").join(b, "b", "left").select(F.coalesce("ra", "a").alias("a"), F.coalesce("rb", "b").alias("b"))
    new = components(ends).select(F.col("node").alias("n"), F.col("root").alias("new"))
    both = label.join(new, label["root"] == new["n"], "full")
    known = both.where("node is not null").select("node", F.coalesce("new", "root").alias("root"))
    return known.union(new.join(label, new["n"] == label["node"], "left_anti")).checkpoint()


def classes(docs: DataFrame, words: int = 5, similarity: float = 0.8) -> DataFrame:
    """doc_id, class_id (the smallest doc_id of its class) and the number of documents in the class, for every row."""
    label = links(docs, words, similarity)
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), node_of().alias("node"))
    per = d.groupBy("node").agg(F.min("doc_id").alias("least"), F.count("*").alias("n")).join(label, "node", "left").select("node", F.coalesce("root", "node").alias("root"), "least", "n")
    named = per.groupBy("root").agg(F.min("least").alias("class_id"), F.sum("n").alias("class_size"))
    return d.join(per.select("node", "root").join(named, "root"), "node").select("doc_id", "class_id", "class_size")


def keep_one(docs: DataFrame, words: int = 5, similarity: float = 0.8) -> DataFrame:
    """The rows of ``docs`` with the smallest doc_id of each class, once; columns as they were."""
    label = links(docs, words, similarity)
    d = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), "doc_id", node_of().alias("node"))  # packed, so that no name can clash
    per = d.groupBy("node").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id")).alias("least")).join(label, "node", "left")
    per = per.select("node", F.coalesce("root", "node").alias("root"), "least")
    best = per.groupBy("root").agg(F.min(F.struct("least", "node")).alias("best")).select("best.node", F.col("best.least.doc_id").alias("first"))
    kept = d.join(best, (d["node"] == best["node"]) & d["doc_id"].eqNullSafe(best["first"]), "left_semi")
    # the same text under the same doc_id, more than once: one of the rows
    twice = d.groupBy("node", "doc_id").agg(F.count("*").alias("c")).where("c > 1")
    again = kept.join(twice.select(F.col("node").alias("tn"), F.col("doc_id").alias("td")), (F.col("node") == F.col("tn")) & F.col("doc_id").eqNullSafe(F.col("td")), "left")
    once = again.where("tn is not null").dropDuplicates(["node", "doc_id"])
    return again.where("tn is null").unionByName(once).select("row.*")
