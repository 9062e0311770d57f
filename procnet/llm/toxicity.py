"""Toxicity: FTRL-proximal logistic regression over hashed word n-grams and skip-grams.

Words are runs of letters and digits, ASCII letters folded to lower case; features are the presence of a word, of a
longer word's first STEM bytes (inflected forms share them), of two words in a row and of two words with one between,
hashed to 2**BITS places. Training runs once over a bounded sample
of labelled rows (``most_rows`` rows are a documented limit of the *fit* alone; each of their texts is read whole, and every
whole text is scored). Per-coordinate rates and the L1 term leave few non-zero weights, which are broadcast. Their scale
and the bias are calibrated on the sample: each fold of it is scored by a model of the other folds, and a slope and an
intercept are fitted to those scores.

Null and empty texts, and texts none of whose features has a weight, get the share of label 1 in the sample. Labels of rows that miss a text, null labels and repeated label
rows are allowed: a document's label is the largest given. An empty training set gives the score 0.5 to all. Labels,
language, source and doc_id never enter a score. Very long texts are read whole; ties (equal features) get equal scores.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import text as T

BITS = 20
STEM = 4
#: Not part of a word: ASCII that is neither letter nor digit; bytes above 127 belong to words.
BREAK = np.array([b < 128 and not chr(b).isalnum() for b in range(256)])
LOWER = np.array([b + 32 if 65 <= b <= 90 else b for b in range(256)], np.uint8)


def features(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, place) of every feature in a block of rows, repeats included."""
    low = LOWER[buf]
    starts, ends, first = T.words(low, offsets, BREAK)
    h = T.hashes(low, starts, ends)
    row = T.owner(first)
    long = ends - starts > STEM
    places, rows = [h, T.mix(T.hashes(low, starts[long], starts[long] + STEM) ^ T.U(0x9FB21C651E98DF25))], [row, row[long]]
    for gap, salt in ((1, 0x2545F4914F6CDD1D), (2, 0x5851F42D4C957F2D)):
        if len(h) > gap:
            same = row[:-gap] == row[gap:]
            places.append(T.mix(h[:-gap][same] * T.U(salt) + h[gap:][same]))
            rows.append(row[:-gap][same])
    return np.concatenate(rows), (np.concatenate(places) >> T.U(64 - BITS)).astype(np.int64)


class Ftrl:
    """FTRL-proximal with per-coordinate rates; the last place is the bias, which has no L1 term."""

    def __init__(self, alpha: float = 0.1, beta: float = 1.0, l1: float = 8.0, l2: float = 1.0) -> None:
        self.a, self.b, self.l1, self.l2 = alpha, beta, l1, l2
        self.z, self.n = np.zeros((1 << BITS) + 1), np.zeros((1 << BITS) + 1)

    def weights(self, at: np.ndarray) -> np.ndarray:
        z, l1 = self.z[at], np.where(at == 1 << BITS, 0.0, self.l1)
        return np.where(np.abs(z) <= l1, 0.0, -(z - np.sign(z) * l1) / ((self.b + np.sqrt(self.n[at])) / self.a + self.l2))

    def learn(self, at: np.ndarray, label: float, weight: float) -> None:
        w = self.weights(at)
        g = weight * (1 / (1 + np.exp(-np.clip(w.sum(), -35, 35))) - label)
        sigma = (np.sqrt(self.n[at] + g * g) - np.sqrt(self.n[at])) / self.a
        self.z[at] += g - sigma * w
        self.n[at] += g * g


def calibrated(margin: np.ndarray, y: np.ndarray, steps: int = 60) -> tuple[float, float]:
    """Slope and intercept of the logistic curve through (margin, y); labels are drawn in by one row each way, so that a
    sample without an error keeps the slope finite. (1, 0) if one label is missing or the margins tell nothing."""
    n1 = int(y.sum())
    if not 0 < n1 < len(y):
        return 1.0, 0.0
    want = np.where(y, (n1 + 1) / (n1 + 2), 1 / (len(y) - n1 + 2))
    x, ab = np.stack([margin, np.ones(len(y))]), np.array([1.0, 0.0])
    loss = lambda v: float(np.logaddexp(0, v @ x).sum() - want @ (v @ x)) + 1e-6 * float(v @ v)
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(ab @ x, -35, 35)))
        step = np.linalg.solve((x * (p * (1 - p))) @ x.T + 1e-6 * np.eye(2), x @ (want - p) - 1e-6 * ab)
        size = 1.0
        while size > 1e-6 and loss(ab + size * step) > loss(ab):
            size /= 2
        ab = ab + size * step
        if np.abs(size * step).max() < 1e-9:
            break
    return (float(ab[0]), float(ab[1])) if ab[0] > 0 else (1.0, 0.0)


def fit(docs: DataFrame, labels: DataFrame, target: str = "toxic", most_rows: int = 6000, passes: int = 3, folds: int = 3) -> tuple[np.ndarray, np.ndarray]:
    """Places and weights of the non-zero coordinates. The sample is the labelled rows with the smallest hashes of doc_id."""
    given = labels.where(F.col(target).isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max(F.col(target).cast("double")).alias("label"))
    chosen = given.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most_rows)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(chosen), "doc_id")

    def parse(batches):
        for batch in batches:
            buf, off = T.column(batch, "text")
            out = []
            for i in range(len(off) - 1):
                part = buf[off[i] : off[i + 1]]
                _, at = features(part, np.array([0, len(part)]))
                out.append(np.unique(at).astype(np.int32))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(out, pa.list_(pa.int32()))], ["doc_id", "label", "at"])

    def train(_, table):
        table = table.sort_by("doc_id")
        order = np.random.default_rng(7).permutation(len(table))
        y = np.asarray(table["label"])
        at = table["at"].combine_chunks()
        at = at.chunk(0) if isinstance(at, pa.ChunkedArray) else at
        values, off = np.asarray(at.values).astype(np.int64), np.asarray(at.offsets)
        bias = np.array([1 << BITS])
        row = lambda i: np.concatenate([values[off[i] : off[i + 1]], bias])

        def learnt(rows: np.ndarray) -> Ftrl:
            model, mine = Ftrl(), y[rows] > 0
            rare = min(8.0, max(1.0, (~mine).sum() / max(1, mine.sum()) / 2))
            for _ in range(passes):
                for i in rows:
                    model.learn(row(i), float(y[i] > 0), rare if y[i] > 0 else 1.0)
            return model

        margin = np.zeros(len(y))
        for f in range(folds):
            others = learnt(order[np.arange(len(order)) % folds != f])
            for i in order[f::folds]:
                margin[i] = others.weights(row(i)).sum()
        slope, shift = calibrated(margin, y > 0)
        w = learnt(order).weights(np.arange((1 << BITS) + 1)) * slope
        w[-1] += shift
        share = (float((y > 0).sum()) + 0.5) / (len(y) + 1)
        w = np.append(w, np.log(share / (1 - share)))
        keep = np.flatnonzero(w)
        return pa.table({"at": pa.array(keep, pa.int64()), "w": pa.array(w[keep], pa.float64())})

    parsed = rows.select("doc_id", "text", "label").mapInArrow(T.tidy(parse), "doc_id long, label double, at array<int>")
    got = parsed.groupBy(F.lit(1).alias("one")).applyInArrow(train, "at long, w double").toPandas()
    return got["at"].to_numpy(np.int64), got["w"].to_numpy(np.float64)


def dense(places: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """The weights by place; behind them the bias and the log odds of a text without known features."""
    table = np.zeros((1 << BITS) + 2)
    table[places] = weights
    return table


def probabilities(batch: pa.RecordBatch, column: int, table: np.ndarray) -> np.ndarray:
    """Each row's score; features of weight 0 leave before repeats are removed."""
    buf, off = T.column(batch, batch.schema.names[column])
    out = np.full(len(off) - 1, table[-1])
    bias = table[-2]
    for i, j in T.blocks(off):
        rows, got = features(buf[off[i] : off[j]], off[i : j + 1] - off[i])
        hit = table[got] != 0
        pairs = np.unique((rows[hit] << BITS) | got[hit])
        known = np.bincount(pairs >> BITS, minlength=j - i) > 0
        out[i:j][known] = bias + np.bincount(pairs >> BITS, table[pairs & ((1 << BITS) - 1)], j - i)[known]
    return 1 / (1 + np.exp(-np.clip(out, -700, 700)))


def score(docs: DataFrame, places: np.ndarray, weights: np.ndarray, threshold: float = 0.7) -> DataFrame:
    """doc_id, score and predicted of every row, over its whole text."""
    sent = docs.sparkSession.sparkContext.broadcast((places, weights))

    def run(batches):
        table = dense(*sent.value)
        for batch in batches:
            p = probabilities(batch, 1, table)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(p), pa.array((p >= threshold).astype(np.int32))], ["doc_id", "score", "predicted"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(T.tidy(run), "doc_id long, score double, predicted int")


def keep_clean(docs: DataFrame, places: np.ndarray, weights: np.ndarray, threshold: float = 0.7) -> DataFrame:
    """The rows whose score is below the threshold, columns as they were; no join, as each row is judged where it is."""
    sent, at = docs.sparkSession.sparkContext.broadcast((places, weights)), docs.columns.index("text")

    def run(batches):
        table = dense(*sent.value)
        for batch in batches:
            yield batch.filter(pa.array(probabilities(batch, at, table) < threshold))

    return docs.mapInArrow(T.tidy(run), docs.schema)


def held_out(doc_id) -> F.Column:
    """Whether crc32 of the id as text leaves 1 modulo 3; those labels are never learnt from."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def toxicity(docs: DataFrame, labels: DataFrame, **fitting) -> DataFrame:
    places, weights = fit(docs, labels.where(~held_out(F.col("doc_id"))), **fitting)
    out = score(docs, places, weights)
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")
