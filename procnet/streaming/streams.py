"""Streams: sorted runs merged as they arrive, ranks in windows, late rows, copies, order repair and joins.

Everything runs as ``availableNow`` over files, so that a replay ends and its result can be held against a batch query.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.keys import Ids, Keys
from ..operators.merge import as_list, merge_many
from ..plans.limits import Limits
from ..sources.tables import scratch


def arriving(spark: SparkSession, df: DataFrame, files: int, order: str = "event_id", copies: bool = False) -> tuple[DataFrame, str]:
    """The table's rows written as ``files`` files that arrive one by one (twice each with copies), and their folder."""
    path = scratch(spark, "arriving")
    n = df.count()
    part = F.least(F.floor(F.col(order) * files / max(1, n)), F.lit(files - 1)).cast("int")
    for i in range(files):
        for c in range(2 if copies else 1):
            df.where(part == i).coalesce(1).write.parquet(f"{path}/{i:04d}-{c}")
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(path), path


def drained(stream: DataFrame, spark: SparkSession, mode: str = "append") -> DataFrame:
    """Runs a stream to its end into Parquet (append) or keeps its last table (update, complete), and reads that."""
    out, state = scratch(spark, "stream-out"), scratch(spark, "stream-state")
    if mode == "append":
        stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out)


def each_batch(stream: DataFrame, spark: SparkSession, do: Callable[[DataFrame, int], None], state: str | None = None) -> str:
    state = state or scratch(spark, "stream-state")
    stream.writeStream.foreachBatch(do).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return state


def run_starts(upto: int) -> list[int]:
    """The first batches of the runs that hold batches 0..upto: one run for each bit of their number, the longest first."""
    out, at = [], 0
    for bit in range((upto + 1).bit_length() - 1, -1, -1):
        if (upto + 1) >> bit & 1:
            out.append(at)
            at += 1 << bit
    return out


def maintain_sorted(stream: DataFrame, spark: SparkSession, keys: Keys, id: Ids, path: str, limits: Limits, state: str | None = None) -> str:  # noqa: A002
    """Each batch is sorted into a run (x, pos and the rows' columns); a batch whose number ends in k one bits is merged
    with the k runs before it, so that the runs that count are as few as the bits of their number.

    A run is a folder named by its first and its last batch. It is overwritten when its batch is delivered again, and the
    runs that went into it stay, so that a repeated batch finds them; ``merged_runs`` reads those that count.
    """

    def do(batch: DataFrame, number: int) -> None:
        own = as_list(batch, keys, id, 0)
        starts = run_starts(number - 1) if number else []
        joined = []
        size = 1
        while joined_with(number, size):
            joined.append((starts.pop(), number - size))
            size *= 2
        if joined:
            lists = own.select(F.struct(*batch.columns).alias("row"), "x", "pos", F.lit(len(joined)).cast("long").alias("list_no"))
            for i, (first, last) in enumerate(reversed(joined)):
                lists = lists.unionByName(spark.read.parquet(f"{path}/first={first}-last={last}").withColumn("list_no", F.lit(i).cast("long")))
            merged = merge_many(lists.withColumn("y", F.struct("x", "list_no")).withColumn("k", F.col("x")).drop("x").withColumnRenamed("y", "x"), limits, count=len(joined) + 1)
            run = merged.select("row", F.col("k").alias("x"), F.col("ordinal").alias("pos"))
        else:
            run = own.select(F.struct(*batch.columns).alias("row"), "x", "pos")
        run.write.mode("overwrite").parquet(f"{path}/first={number - size + 1}-last={number}")
        spark.createDataFrame([(number,)], "last long").write.mode("overwrite").parquet(f"{path}/upto/last={number}")

    return each_batch(stream, spark, do, state)


def joined_with(number: int, size: int) -> bool:
    """Whether the run of ``size`` batches that ends at ``number`` meets the one of that size before it."""
    return (number + 1) % (2 * size) == 0


def merged_runs(spark: SparkSession, path: str, limits: Limits) -> DataFrame:
    """The runs that count, merged by the tree: the rows with ``ordinal``."""
    upto = spark.read.parquet(f"{path}/upto").agg(F.max("last")).first()[0]
    starts = run_starts(upto)
    lists = None
    for i, (a, b) in enumerate(zip(starts, [*starts[1:], upto + 1], strict=True)):
        run = spark.read.parquet(f"{path}/first={a}-last={b - 1}").withColumn("list_no", F.lit(i).cast("long"))
        lists = run if lists is None else lists.unionByName(run)
    lists = lists.withColumn("x", F.struct("x", "list_no"))
    return merge_many(lists, limits, count=len(starts)).select("row.*", "ordinal")


def window_counts(stream: DataFrame, length: str, slide: str | None = None, late: str = "1 hour", by: str = "event_type") -> DataFrame:
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return stream.withWatermark("ts", late).groupBy(w.alias("w"), by).agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), by, "n", "total")


def session_counts(stream: DataFrame, gap: str, late: str = "1 hour", by: str = "user_id") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), by).agg(F.count("*").alias("n")).select(by, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def window_rank(stream: DataFrame, spark: SparkSession, length: str, k: int) -> DataFrame:
    """The k largest values of each window with their ranks. The state of a window is its k best rows, kept per batch and
    handed out when the watermark passes its end."""

    def step(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        best = [tuple(r) for r in state.get[0]] if state.exists else []
        for p in parts:
            best = sorted([*best, *((float(v), int(i)) for v, i in zip(p["value"], p["event_id"], strict=True))], reverse=True)[:k]
        if state.hasTimedOut:
            state.remove()
            yield pd.DataFrame({"start": [key[0]] * len(best), "rank": range(1, len(best) + 1), "value": [v for v, _ in best], "event_id": [i for _, i in best]})
            return
        state.update((best,))
        state.setTimeoutTimestamp(max(int(key[1]) // 1000, state.getCurrentWatermarkMs() + 1))

    w = F.window("ts", length)
    rows = stream.withWatermark("ts", "1 hour").select(F.unix_micros(w["start"]).alias("start"), F.unix_micros(w["end"]).alias("end"), "ts", "value", "event_id")
    best = rows.groupBy("start", "end").applyInPandasWithState(step, "start long, rank int, value double, event_id long", "best array<struct<value:double,event_id:long>>", "append", "EventTimeTimeout")
    return drained(best, spark).select(F.timestamp_micros("start").alias("start"), "rank", "value", "event_id")


def dedup(stream: DataFrame, key: list[str], late: str = "10 days") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(key)


def reorder(stream: DataFrame, late: str, by: str = "user_id") -> DataFrame:
    """Buffers each key's rows until the watermark passes them, then emits them in time order, numbered per key.

    A key waits for the watermark to pass its earliest row, and a row leaves when its millisecond lies before the
    watermark, so that what has left by the end depends on the rows alone, not on how they arrived.
    """

    def step(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        rows, seen = (list(state.get[0]), state.get[1]) if state.exists else ([], 0)
        for p in parts:
            rows += [(int(t.value // 1000), int(i)) for t, i in zip(p["ts"], p["event_id"], strict=True)]
        mark = state.getCurrentWatermarkMs()
        ready = sorted(r for r in rows if r[0] // 1000 < mark)
        rest = [r for r in rows if r[0] // 1000 >= mark]
        if rest:
            state.update((rest, seen + len(ready)))
            state.setTimeoutTimestamp(max(min(r[0] for r in rest) // 1000, mark))
        elif state.exists or ready:
            state.update(([], seen + len(ready)))
        yield pd.DataFrame({by: [key[0]] * len(ready), "event_id": [r[1] for r in ready], "place": list(range(seen, seen + len(ready)))})

    return stream.withWatermark("ts", late).groupBy(by).applyInPandasWithState(step, f"{by} long, event_id long, place long", "rows array<struct<t:long,i:long>>, seen long", "append", "EventTimeTimeout")


def enriched(stream: DataFrame, static: DataFrame, on) -> DataFrame:
    return stream.join(static, on)


def followed_by(first: DataFrame, second: DataFrame, within: str) -> DataFrame:
    """Pairs of a user's events, the second at most ``within`` behind the first: a join of two streams, both bounded in state."""
    a = first.select(F.col("user_id").alias("u1"), F.col("ts").alias("t1"), F.col("event_id").alias("first_id")).withWatermark("t1", "1 hour")
    b = second.select(F.col("user_id").alias("u2"), F.col("ts").alias("t2"), F.col("event_id").alias("second_id")).withWatermark("t2", "1 hour")
    return a.join(b, F.expr(f"u1 = u2 AND t2 >= t1 AND t2 <= t1 + INTERVAL {within}")).select("first_id", "second_id")
