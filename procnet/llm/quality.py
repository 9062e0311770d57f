"""Quality by importance resampling: documents are drawn in proportion to target / raw likelihood of hashed n-grams.

Tokens are runs of letters and digits, and runs of other printing characters; features are tokens and pairs of tokens
in a row, hashed to 2**BITS places. The raw model counts every document; the target model counts a sample of at most
``most_rows`` documents labelled good (those with the smallest hashes of doc_id). A document's log weight is the mean
log ratio of its features times ``scale``, so that the length of a text does not decide (a sum would grow with it); adding
Gumbel noise, made from doc_id and the seed, and taking the ``k`` largest draws without replacement. ``k`` is ``share`` of all documents, by default the share of good labels.

Null and empty texts have no features and the log weight 0; rows with a null doc_id each have their own
noise (another one in another run), repeated doc_id share theirs; very long texts are read whole; ties in the key go to the smaller doc_id; an empty table gives an empty result; without labels the target is
the raw model. Other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import text as T

BITS = 14
LETTER = np.array([b >= 128 or chr(b).isalnum() for b in range(256)])
NOT_LETTER, NOT_SIGN = ~LETTER, LETTER | T.SPACE


def features(buf: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, place) of each token and of each two tokens in a row."""
    a, b = T.words(buf, off, NOT_LETTER), T.words(buf, off, NOT_SIGN)
    starts, ends = np.concatenate([a[0], b[0]]), np.concatenate([a[1], b[1]])
    order = np.argsort(starts, kind="stable")
    starts, ends = starts[order], ends[order]
    h = T.hashes(buf, starts, ends)
    row = np.searchsorted(off, starts, "right") - 1
    same = row[:-1] == row[1:]
    two = T.mix(h[:-1] * T.U(0x2545F4914F6CDD1D) + h[1:])[same]
    return np.concatenate([row, row[:-1][same]]), (np.concatenate([h, two]) >> T.U(64 - BITS)).astype(np.int64)


def log_ratio(docs: DataFrame, labels: DataFrame, most_rows: int) -> np.ndarray:
    """log target - log raw of every place; what tasks send is at most 2**BITS rows each."""
    good = labels.where("quality = 1 and doc_id is not null").select("doc_id").distinct()
    good = good.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most_rows).withColumn("good", F.lit(True))
    told = docs.join(F.broadcast(good), "doc_id", "left").select("text", F.coalesce("good", F.lit(False)).alias("good"))

    def count(batches):
        total = np.zeros((2, 1 << BITS), np.int64)
        for batch in batches:
            buf, off = T.column(batch, "text")
            target = np.asarray(batch.column(1).to_numpy(zero_copy_only=False), bool)
            for i, j in T.blocks(off):
                rows, at = features(buf[off[i] : off[j]], off[i : j + 1] - off[i])
                total[0] += np.bincount(at, minlength=1 << BITS)
                total[1] += np.bincount(at[target[i + rows]], minlength=1 << BITS)
        at = np.flatnonzero(total[0])
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[0][at]), pa.array(total[1][at])], ["at", "raw", "target"])

    got = told.mapInArrow(T.tidy(count), "at long, raw long, target long").groupBy("at").agg(F.sum("raw").alias("raw"), F.sum("target").alias("target")).toPandas()
    raw, target = np.ones(1 << BITS), np.ones(1 << BITS)
    raw[got["at"]] += got["raw"]
    target[got["at"]] += got["target"] if got["target"].sum() else got["raw"]
    return np.log(target / target.sum()) - np.log(raw / raw.sum())


def cut_off(keys: DataFrame, k: int, bins: int = 4096) -> tuple[float, float]:
    """(low, high): rows with keys above high are fewer than k, those from low on at least k; a few histograms find them."""
    low, high = keys.agg(F.min("key"), F.max("key")).first()
    if low is None:
        return 0.0, 0.0
    above = 0
    for _ in range(4):
        width = (high - low) / bins
        if not width > 0 or low + width == low:
            break
        slot = F.least(F.floor((F.col("key") - low) / width), F.lit(bins - 1)).alias("slot")
        inside = keys.where((F.col("key") >= low) & (F.col("key") <= high))
        seen = above
        for slot_, n, least, most in inside.groupBy(slot).agg(F.count("*"), F.min("key"), F.max("key")).orderBy(F.desc("slot")).collect():
            if seen + n >= k:
                low, high = least, most
                break
            seen += n
        above = seen
        if n <= 1000:
            break
    return low, high


def resample(docs: DataFrame, labels: DataFrame, share: float | None = None, scale: float = 50.0, seed: int = 42, most_rows: int = 50_000) -> DataFrame:
    """doc_id, log_weight and key of the documents drawn."""
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    sent = docs.sparkSession.sparkContext.broadcast(log_ratio(d, labels, most_rows))

    def weigh(batches):
        table = sent.value
        for batch in batches:
            buf, off = T.column(batch, "text")
            out = np.zeros(len(off) - 1)
            for i, j in T.blocks(off):
                rows, at = features(buf[off[i] : off[j]], off[i : j + 1] - off[i])
                n = np.bincount(rows, minlength=j - i)
                out[i:j] = np.bincount(rows, table[at], j - i) / np.maximum(n, 1)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out * scale)], ["doc_id", "log_weight"])

    alone = F.when(F.col("doc_id").isNull(), F.monotonically_increasing_id())  # kept by the checkpoint below
    u = (F.shiftrightunsigned(F.xxhash64(F.lit(seed), "doc_id", alone), 11) + 0.5) / float(1 << 53)
    keys = d.mapInArrow(T.tidy(weigh), "doc_id long, log_weight double").withColumn("key", F.col("log_weight") - F.log(-F.log(u))).checkpoint()
    n = keys.count()
    if share is None:
        good, all_ = labels.where("quality is not null").agg(F.sum((F.col("quality") == 1).cast("double")), F.count("*")).first()
        share = good / all_ if all_ else 1.0
    k = round(share * n)
    low, high = cut_off(keys, k)
    sure = keys.where(F.col("key") > high)
    rank = F.row_number().over(Window.orderBy(F.desc("key"), F.col("doc_id").asc_nulls_last()))
    border = keys.where((F.col("key") >= low) & (F.col("key") <= high)).withColumn("rank", rank).where(F.col("rank") <= k - sure.count()).drop("rank")
    return sure.unionByName(border)
