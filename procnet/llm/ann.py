"""Approximate nearest neighbours by balanced posting lists (largest inner product).

A bounded sample (``sample`` rows with the smallest hashes of vec_id) is split in halves of equal size until at most
``lists`` leaves are left; their means are the centroids. Vectors enter the list of their nearest centroid and, near a
boundary, up to ``copies`` lists: those within ``closure`` times the least distance that no chosen centroid shadows.
Centroids are searched through an in-memory neighbour graph, best first. A query probes the lists whose distance is at
most ``ratio`` times its least one; by default that ratio is fitted, as the least one that finds ``recall`` of the true
neighbours of up to FITTED sample vectors within the sample. Lists are dealt over shards of bounded size, long ones
to several; in a shard all queries of a list are scored by matrix products, and each query's best are scored again in
double precision, term by term, so that equal vectors tie exactly.

Inner products become distances by scaling with the largest norm and one more coordinate that completes the norm.
Vectors that are null, empty, zero, of another dimension than most, or hold null or non-finite numbers take no part;
rows with a null vec_id take no part; repeated vec_id count as one candidate with its best score, and a query is asked
once. Ties go to the smaller vec_id. Tables without vectors give an empty result; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import text as T

SCHEMA = "query_id long, vec_id long, score double"
#: Vectors of the sample that serve as queries when the ratio is fitted.
FITTED = 512


def usable(table: DataFrame, key: str, vector: str) -> DataFrame:
    v = table.select(F.col(key).cast("long").alias("vec_id"), F.col(vector).cast("array<double>").alias("v"))
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0)
    return v.where(F.col("vec_id").isNotNull() & F.col("v").isNotNull()).where(fine)


def matrix(column: pa.ChunkedArray | pa.Array, width: int) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.list_(pa.float64()))
    return np.asarray(column.flatten(), np.float64).reshape(-1, width)


def raised(x: np.ndarray, top: float) -> np.ndarray:
    """Vectors of the table on the unit sphere of one more dimension."""
    x = x / top
    return np.hstack([x, np.sqrt(np.maximum(0.0, 1 - (x * x).sum(1)))[:, None]])


def asked(q: np.ndarray) -> np.ndarray:
    """Queries on the same sphere: only their direction matters to the order of the results."""
    return np.hstack([q / np.linalg.norm(q, axis=1, keepdims=True), np.zeros((len(q), 1))])


def halves(x: np.ndarray, leaves: int, seed: int = 3) -> np.ndarray:
    """Means of ``leaves`` groups of equal size, in an order in which neighbours lie near each other."""
    r, groups = np.random.default_rng(seed), [np.arange(len(x))]
    while len(groups) < leaves:
        nxt = []
        for g in groups:
            if len(g) < 2:
                nxt.append(g)
                continue
            a, b = x[g[r.integers(len(g))]], x[g[r.integers(len(g))]]
            for _ in range(6):  # two means, with the border where both sides are equal
                side = np.argsort(x[g] @ (b - a), kind="stable")
                a, b = x[g[side[: len(g) // 2]]].mean(0), x[g[side[len(g) // 2 :]]].mean(0)
            nxt += [g[side[: len(g) // 2]], g[side[len(g) // 2 :]]]
        if len(nxt) == len(groups):
            break
        groups = nxt
    return np.stack([x[g].mean(0) for g in groups])


class Graph:
    """Centroids with links to their nearest and to a few random others."""

    def __init__(self, centroids: np.ndarray, links: int = 16) -> None:
        self.c = centroids
        k = len(centroids)
        self.far = ((centroids[:, None, :] - centroids[None, :, :]) ** 2).sum(2) if k <= 512 else np.maximum(0, (centroids**2).sum(1)[:, None] + (centroids**2).sum(1)[None] - 2 * centroids @ centroids.T)
        near = np.argsort(self.far, axis=1, kind="stable")[:, 1 : links + 1]
        away = np.random.default_rng(5).integers(0, k, (k, 4))
        ring = ((np.arange(k) + 1) % k)[:, None]  # so that every centroid can be reached
        self.links = np.hstack([near, away, ring])
        self.entry = np.unique(np.linspace(0, k - 1, min(k, 16)).astype(int))

    def nearest(self, q: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
        """For each row the (up to) ``most`` nearest centroids that a best-first search finds, with squared distances."""
        k, n = len(self.c), len(q)
        most = min(most, k)
        dist = np.full((n, k), np.inf)
        open_ = np.full((n, k), np.inf)  # distances of those not yet expanded
        base = (q * q).sum(1)
        size = (self.c * self.c).sum(1)
        dist[:, self.entry] = base[:, None] + size[self.entry] - 2 * q @ self.c[self.entry].T
        open_[:, self.entry] = dist[:, self.entry]
        live = np.arange(n)
        for _ in range(k):
            best = open_[live].argmin(1)
            worth = open_[live, best]
            bound = np.partition(dist[live], most - 1, axis=1)[:, most - 1]
            go = worth <= bound
            go &= np.isfinite(worth)
            live, best = live[go], best[go]
            if not len(live):
                break
            open_[live, best] = np.inf
            next_ = self.links[best]
            row = np.repeat(live, next_.shape[1])
            at = next_.ravel()
            fresh = np.isinf(dist[row, at])
            row, at = row[fresh], at[fresh]
            d = base[row] + size[at] - 2 * np.einsum("ij,ij->i", q[row], self.c[at])
            dist[row, at] = d
            open_[row, at] = d
        order = np.argsort(dist, axis=1, kind="stable")[:, :most]
        return order, np.take_along_axis(dist, order, 1)


def postings(g: Graph, x: np.ndarray, copies: int, closure: float) -> tuple[np.ndarray, np.ndarray]:
    """(row, list): the nearest list of each vector and, near a boundary, others that no chosen one shadows."""
    rows, lists = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for a in range(0, len(x), 4096):
        at, d = g.nearest(x[a : a + 4096], 4 * copies)
        chosen = np.zeros(at.shape, bool)
        chosen[:, 0] = True
        for j in range(1, at.shape[1]):
            shadow = (g.far[at[:, :j], at[:, j : j + 1]] < d[:, j : j + 1]) & chosen[:, :j]
            chosen[:, j] = (d[:, j] <= closure**2 * d[:, 0]) & ~shadow.any(1) & (chosen.sum(1) < copies)
        r, c = np.nonzero(chosen)
        rows.append(r + a)
        lists.append(at[r, c])
    return np.concatenate(rows), np.concatenate(lists)


def fitted_ratio(g: Graph, seed: np.ndarray, top: float, k: int, copies: int, closure: float, recall: float) -> tuple[float, float]:
    """The least ratio that finds the wanted share of the k nearest, and the share of the lists that it probes."""
    if len(g.c) < 2 or len(seed) < 2:
        return 1.0, 1.0
    row, at = postings(g, raised(seed, top), copies, closure)
    mine = np.random.default_rng(9).choice(len(seed), min(FITTED, len(seed)), replace=False)
    q = asked(seed[mine])
    far = np.sqrt(np.maximum(0.0, (q * q).sum(1)[:, None] + (g.c * g.c).sum(1)[None] - 2 * q @ g.c.T))
    far /= far.min(1, keepdims=True)
    near = seed[mine] @ seed.T
    near[np.arange(len(mine)), mine] = -np.inf
    best = np.argpartition(-near, min(k, len(seed) - 1) - 1, axis=1)[:, : min(k, len(seed) - 1)]
    lists = np.full((len(seed), copies), -1)
    first = np.searchsorted(row, np.arange(len(seed)))
    lists[row, np.arange(len(row)) - first[row]] = at
    need = np.where(lists[best] >= 0, far[np.arange(len(mine))[:, None, None], lists[best]], np.inf).min(2)
    ratio = float(np.quantile(need, recall, method="higher")) * (1 + 1e-9)
    return ratio, float((far <= ratio).mean())


def scores(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Inner products of rows, summed in the order of the coordinates."""
    out = np.zeros(len(q))
    for j in range(q.shape[1]):
        out += q[:, j] * x[:, j]
    return out


def best_of(query: np.ndarray, ids: np.ndarray, score: np.ndarray, k: int) -> np.ndarray:
    """Indices of the k best of each query, best first, each id once."""
    order = np.lexsort((ids, -score, query))
    q, i = query[order], ids[order]
    seen = np.lexsort((np.arange(len(q)), i, q))
    again = np.zeros(len(q), bool)
    again[seen[1:]] = (q[seen[1:]] == q[seen[:-1]]) & (i[seen[1:]] == i[seen[:-1]])
    order = order[~again]
    q = query[order]
    new = np.flatnonzero(np.concatenate(([True], q[1:] != q[:-1]))) if len(q) else np.zeros(0, int)
    place = np.arange(len(q)) - np.repeat(new, np.diff(np.append(new, len(q))))
    return order[place < k]


def search(table: DataFrame, is_query, k: int = 20, key: str = "vec_id", vector: str = "embedding", lists: int = 1024, per_list: int = 256, sample: int = 20_000, copies: int = 2, closure: float = 1.1, ratio: float | None = None, recall: float = 0.95, shard_rows: int = 50_000) -> DataFrame:
    """query_id, rank, vec_id and score of the k nearest found for each row where ``is_query(vec_id)`` holds."""
    sc = table.sparkSession.sparkContext
    v = usable(table, key, vector)
    widths = v.groupBy(F.size("v").alias("w")).agg(F.count("*").alias("n"), F.max(F.sqrt(F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x))).alias("top")).orderBy(F.desc("n"), "w").limit(1).collect()
    if not widths:
        return table.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    width, n, top = widths[0]
    v = v.where(F.size("v") == width)
    drawn = v.orderBy(F.xxhash64("vec_id"), "vec_id").limit(sample).select("v").toPandas()["v"]
    seed = np.unique(np.stack([np.asarray(x, np.float64) for x in drawn]), axis=0)
    leaves = max(1, min(lists, n // per_list, len(seed)))
    built = Graph(halves(raised(seed, top), 1 << (leaves.bit_length() - 1)))
    graph = sc.broadcast(built)
    ratio = fitted_ratio(built, seed, top, k, copies, closure, recall)[0] if ratio is None else ratio

    def enter(batches):
        g = graph.value
        for batch in batches:
            x = raised(matrix(batch.column(1), width), top)
            row, where = postings(g, x, copies, closure)
            r = pa.array(row)
            yield pa.RecordBatch.from_arrays([pa.array(where.astype(np.int32)), batch.column(0).take(r), batch.column(1).take(r)], ["list", "vec_id", "v"])

    posted = v.mapInArrow(T.tidy(enter), "list int, vec_id long, v array<double>")
    count = {r["list"]: r["n"] for r in posted.groupBy("list").agg(F.count("*").alias("n")).collect()}  # at most ``lists`` rows
    # shards: lists in order, a new one when full; a long list has shards of its own
    room = min(shard_rows, max(1, -(-sum(count.values()) // int(table.sparkSession.conf.get("spark.sql.shuffle.partitions")))))
    first, parts, shard, used = {}, {}, 0, 0
    for c in sorted(count):
        m = -(-count[c] // shard_rows)
        if used and (m > 1 or used + count[c] > 1.5 * room):
            shard, used = shard + 1, 0
        first[c], parts[c] = shard, m
        used += count[c]
        if m > 1 or used >= room:
            shard, used = shard + m, 0
    spread = sc.broadcast((np.array([first.get(c, 0) for c in range(lists)]), np.array([parts.get(c, 0) for c in range(lists)])))
    shards = max(1, shard + 1)

    def probe(batches):
        g, (start, m) = graph.value, spread.value
        for batch in batches:
            q = asked(matrix(batch.column(1), width))
            out: list[tuple[int, int, list[int]]] = []
            for a in range(0, len(q), 1024):
                at, d = g.nearest(q[a : a + 1024], len(g.c))
                keep = np.isfinite(d) & (d <= ratio**2 * d[:, :1])
                for i in range(len(at)):
                    mine: dict[int, list[int]] = {}
                    for c in at[i][keep[i]].tolist():
                        for s in range(start[c], start[c] + m[c]):
                            mine.setdefault(s, []).append(c)
                    out += [(a + i, s, ls) for s, ls in mine.items()]
            r = pa.array([x[0] for x in out], pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array([x[1] for x in out], pa.int32()), batch.column(0).take(r), batch.column(1).take(r), pa.array([x[2] for x in out], pa.list_(pa.int32()))], ["shard", "query_id", "q", "lists"])

    queries = v.where(is_query(F.col("vec_id"))).dropDuplicates(["vec_id"]).mapInArrow(T.tidy(probe), "shard int, query_id long, q array<double>, lists array<int>")
    table_of = F.array(*[F.struct(F.lit(first.get(c, 0)).alias("s"), F.lit(parts.get(c, 1)).alias("m")) for c in range(max(count) + 1)])
    dealt = posted.withColumn("to", F.element_at(table_of, F.col("list") + 1)).select((F.col("to.s") + F.pmod(F.xxhash64("vec_id"), F.col("to.m"))).cast("int").alias("shard"), "list", "vec_id", "v")

    def meet(mine: pa.Table, asking: pa.Table) -> pa.Table:
        empty = pa.table({"query_id": pa.array([], pa.int64()), "vec_id": pa.array([], pa.int64()), "score": pa.array([], pa.float64())})
        if not len(mine) or not len(asking):
            return empty
        x, ids, where = matrix(mine["v"], width), np.asarray(mine["vec_id"]), np.asarray(mine["list"])
        order = np.lexsort((ids, where))
        x, ids, where = x[order], ids[order], where[order]
        cut = np.concatenate(([0], np.flatnonzero(np.diff(where)) + 1, [len(where)]))
        rows = {int(where[a]): (a, b) for a, b in zip(cut[:-1], cut[1:], strict=True)}
        q, name = matrix(asking["q"], width), np.asarray(asking["query_id"])
        got = []
        for a in range(0, len(q), 512):
            by: dict[int, list[int]] = {}
            for i, ls in enumerate(asking["lists"].slice(a, 512).to_pylist()):
                for c in ls:
                    by.setdefault(c, []).append(a + i)
            found_q, found_x = [], []
            for c, who in by.items():
                if c not in rows:
                    continue
                lo, hi = rows[c]
                _, lead, twin = np.unique(x[lo:hi], axis=0, return_index=True, return_inverse=True) if hi - lo > 4 * k else (None, np.arange(hi - lo), np.arange(hi - lo))
                near = q[who] @ x[lo + lead].T
                if near.shape[1] > k + 1:  # one more than asked for, as the query itself may be among them
                    edge = -np.partition(-near, k, axis=1)[:, k : k + 1]
                    i, j = np.nonzero(near >= edge - 1e-9 * top * np.linalg.norm(q[who], axis=1)[:, None])
                else:
                    i, j = (z.ravel() for z in np.indices(near.shape))
                if len(lead) == hi - lo:
                    found_q.append(np.asarray(who)[i])
                    found_x.append(lo + lead[j])
                else:  # equal vectors: their k + 1 smallest ids
                    twin = np.asarray(twin).ravel()
                    sets = np.argsort(twin, kind="stable")
                    begin = np.searchsorted(twin[sets], np.arange(len(lead) + 1))
                    m = np.minimum(np.diff(begin), k + 1)[j]
                    found_q.append(np.repeat(np.asarray(who)[i], m))
                    found_x.append(lo + sets[np.repeat(begin[j], m) + (np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m))])
            if not found_q:
                continue
            i, j = np.concatenate(found_q), np.concatenate(found_x)
            other = name[i] != ids[j]
            i, j = i[other], j[other]
            s = np.concatenate([scores(q[i[b : b + 65536]], x[j[b : b + 65536]]) for b in range(0, len(i), 65536)]) if len(i) else np.zeros(0)
            top_ = best_of(i, ids[j], s, k)
            got.append((name[i[top_]], ids[j[top_]], s[top_]))
        if not got:
            return empty
        return pa.table(dict(zip(("query_id", "vec_id", "score"), map(pa.array, (np.concatenate(c) for c in zip(*got, strict=True))), strict=True)))

    dealt, queries = dealt.repartition(shards, "shard"), queries.repartition(shards, "shard")
    found = dealt.groupBy("shard").cogroup(queries.groupBy("shard")).applyInArrow(meet, SCHEMA)
    once = found.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return once.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
