"""Mixing sources to target weights by entropy balancing.

Among all rates w(d) in [0, most] the ones that are closest in relative entropy to "every document once", and whose
words add up to each source's target, are w(d) = min(most, exp(lambda(source) * size(d) / mean)). The dual in lambda is
convex; distributed Newton steps, kept inside a bracket, solve it over the counts of (source, size). Rates become
copies by carrying each source's rounding error from its longest to its shortest documents.

Defined cases: null text has size 0; a document of size 0 has the rate 1 when its source is wanted at all and its copies
count nothing; a null source is a source, last in order; null or repeated doc_id rows are rows like any other (equal rows
may get different copies); ties in the order of a cell's documents go to the smaller doc_id; a very long text is counted
whole; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

WORD = r"[^\x20\x09-\x0D]+"
SALTS = 256


def sizes(docs: DataFrame, *more: F.Column, text: str = "text", source: str = "source", key: str = "doc_id") -> DataFrame:
    """doc_id, source, size, the salt that spreads equal (source, size) over tasks, and more columns."""
    words = F.coalesce(F.regexp_count(F.col(text).cast("string"), F.lit(WORD)), F.lit(0)).cast("long")
    salt = F.pmod(F.xxhash64(F.col(key).cast("long")), F.lit(SALTS)).cast("int")
    return docs.select(F.col(key).cast("long").alias("doc_id"), F.col(source).cast("string").alias("source"), words.alias("size"), salt.alias("salt"), *more)


def small(df: DataFrame, most: int = 100_000) -> DataFrame:
    """A frame of one row per source: broadcast if it was counted to have at most ``most`` rows, else joined as Spark plans it."""
    return F.broadcast(df) if df.count() <= most else df


def shares(by_source: DataFrame, weights: tuple[float, ...], most: float) -> DataFrame:
    """source, source_size, target: weights repeat over the sources in order; what exceeds most * size is shared anew by weight.

    One row per source goes through these windows, not one per document. Sharing anew until nothing exceeds fills all
    sources to one level t = target / weight, except those that stop at their limit: sort by limit / weight, and take
    the first source whose level, with all before it at their limits, is below its own.
    """
    order = Window.orderBy(F.col("source").asc_nulls_last())
    w = F.element_at(F.array(*map(F.lit, map(float, weights))), ((F.row_number().over(order) - 1) % len(weights) + 1).cast("int"))
    s = by_source.withColumn("weight", w).withColumn("limit", F.col("source_size") * most)
    by_level = Window.orderBy(F.col("limit") / F.col("weight"), F.col("source").asc_nulls_last())
    every = Window.partitionBy()
    left = F.sum("source_size").over(every) - F.coalesce(F.sum("limit").over(by_level.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    s = s.withColumn("level", left / F.sum("weight").over(by_level.rowsBetween(0, Window.unboundedFollowing)))
    s = s.withColumn("place", F.row_number().over(by_level))
    level = F.min(F.when(F.col("level") <= F.col("limit") / F.col("weight"), F.struct("place", "level"))).over(every)["level"]
    return s.withColumn("level", level).select("source", "source_size", F.least("limit", F.coalesce(F.col("level") * F.col("weight"), F.col("limit"))).alias("target"))


def balance(cells: DataFrame, targets: DataFrame, most: float, steps: int = 40, tolerance: float = 1e-7) -> DataFrame:
    """source, target, mean, lam, done: Newton steps on the dual of every source at once.

    cells: source, size, n. Each step is one aggregation of the cells and a checkpoint of one row per source; a step that
    leaves the bracket, or finds no curvature because all rates are at their limit, becomes a bisection.
    """
    known = cells.groupBy("source").agg((F.sum(F.col("size") * F.col("n")) / F.sum("n")).alias("mean"))
    state = targets.join(known, targets["source"].eqNullSafe(known["source"])).select(targets["*"], "mean")
    full = F.col("target") >= F.col("source_size") * most * (1 - 1e-12)
    lam = F.when(F.col("target") <= 0, F.lit(-math.inf)).when(full, F.lit(math.inf)).otherwise(F.lit(0.0))
    wide = F.lit(1e9)  # sizes are whole numbers, so beyond this every rate is 0 or at its limit
    state = state.withColumns({"lam": lam, "low": -wide, "high": wide, "done": (F.col("target") <= 0) | full}).checkpoint()
    hint = F.broadcast if state.count() <= 100_000 else lambda x: x  # one row per source
    for _ in range(steps):
        open_ = state.where(~F.col("done")).select(F.col("source").alias("s"), "lam", "mean")
        x = F.col("size") / F.col("mean")
        raw = F.exp(F.least(F.col("lam") * x, F.lit(80.0)))
        rate = F.least(raw, F.lit(float(most)))
        inner = F.when(raw < most, raw * x * F.col("size") * F.col("n")).otherwise(0.0)
        now = cells.join(hint(open_), F.col("source").eqNullSafe(F.col("s"))).groupBy("s").agg(F.sum(rate * F.col("size") * F.col("n")).alias("got"), F.sum(inner).alias("slope"))
        j = state.join(hint(now), state["source"].eqNullSafe(now["s"]), "left")
        over = F.col("got") > F.col("target")
        low, high = F.when(over, F.col("low")).otherwise(F.col("lam")), F.when(over, F.col("lam")).otherwise(F.col("high"))
        step = F.col("lam") + (F.col("target") - F.col("got")) / F.col("slope")
        inside = (F.col("slope") > 0) & (step > low) & (step < high)
        done = F.col("done") | (F.abs(F.col("got") - F.col("target")) <= tolerance * F.col("target"))
        state = j.select(
            "source", "source_size", "target", "mean",
            F.when(done, F.col("lam")).when(inside, step).otherwise((low + high) / 2).alias("lam"),
            low.alias("low"),
            high.alias("high"),
            done.alias("done"),
        ).checkpoint()
        if state.where(~F.col("done")).isEmpty():
            break
    return state.select("source", "source_size", "target", "mean", "lam")


def carry(most: int):
    """Copies of all documents of one (source, size), longest first; the words missed so far are made up by the next."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("size", ascending=False)
        x, lam = pdf["size"].to_numpy(np.float64), float(pdf["lam"].iloc[0])
        mean = float(pdf["mean"].iloc[0])
        if math.isinf(lam):
            rate = np.full(len(x), most if lam > 0 else 0.0)
        else:
            rate = np.minimum(most, np.exp(np.minimum(lam * x / (mean or 1.0), 80.0)))
        owed, out = 0.0, []
        for size, n, r in zip(x.tolist(), pdf["n"].tolist(), rate.tolist(), strict=True):
            if size == 0:
                out.append(n if r > 0 else 0)
                continue
            owed += n * r * size
            m = min(max(round(owed / size), 0), n * most)
            owed -= m * size
            out.append(m)
        return pdf.assign(rate=rate, copies=np.array(out, np.int64))[["source", "size", "rate", "copies"]]

    return run


def cell_plan(d: DataFrame, weights: tuple[float, ...], most: int) -> tuple[DataFrame, DataFrame]:
    """What each (source, size, salt) takes, and each source's target; d: source, size, salt of every document."""
    salted = d.groupBy("source", "size", "salt").agg(F.count("*").alias("k")).checkpoint()
    cells = salted.groupBy("source", "size").agg(F.sum("k").alias("n")).checkpoint()
    by_source = cells.groupBy("source").agg(F.sum(F.col("size") * F.col("n")).alias("source_size"))
    state = balance(cells, shares(by_source, weights, float(most)).checkpoint(), float(most)).withColumnRenamed("source", "s")
    rated = cells.join(small(state), F.col("source").eqNullSafe(F.col("s"))).drop("s")
    rounded = rated.groupBy("source").applyInPandas(carry(most), "source string, size long, rate double, copies long")
    # copies of a cell: all its documents get copies // n, and those with the first salts one more
    c = rounded.select(F.col("source").alias("s"), F.col("size").alias("z"), "rate", "copies")
    seq = Window.partitionBy("source", "size").orderBy("salt")
    k = salted.withColumn("before", F.sum("k").over(seq) - F.col("k")).withColumn("n", F.sum("k").over(Window.partitionBy("source", "size")))
    plan = k.join(c, F.col("source").eqNullSafe(F.col("s")) & (F.col("size") == F.col("z")))
    extra = F.greatest(F.lit(0), F.least(F.col("k"), F.col("copies") % F.col("n") - F.col("before")))
    return plan.select(F.col("source").alias("ps"), F.col("z").alias("pz"), F.col("salt").alias("pt"), F.expr("copies div n").alias("base"), extra.alias("extra"), "k", "rate"), state


def dealt(rows: DataFrame, plan: DataFrame, key: F.Column) -> DataFrame:
    """The rows (of ``sizes``) with their rate and copies; both branches read the same columns, so that one exchange serves them."""
    j = rows.join(plan, F.col("source").eqNullSafe(F.col("ps")) & (F.col("size") == F.col("pz")) & (F.col("salt") == F.col("pt")))
    some = (F.col("extra") > 0) & (F.col("extra") < F.col("k"))  # the one salt of a cell where a rank is needed
    rank = F.row_number().over(Window.partitionBy("ps", "pz", "pt").orderBy(F.xxhash64(key), key))
    ranked = j.where(some).withColumn("copies", F.col("base") + F.when(rank <= F.col("extra"), 1).otherwise(0))
    plain = j.where(~some).withColumn("copies", F.col("base") + F.when(F.col("extra") > 0, 1).otherwise(0))
    return ranked.unionByName(plain).drop("ps", "pz", "pt", "base", "extra", "k")


def mix(docs: DataFrame, weights: tuple[float, ...] = (5.0, 2.0, 1.0), most: int = 3, **columns: str) -> DataFrame:
    """Every document with its source's size and target, its rate, copies and the words taken."""
    d = sizes(docs, **columns).checkpoint()
    plan, state = cell_plan(d, weights, most)
    both = dealt(d, plan, F.col("doc_id")).join(small(state), F.col("source").eqNullSafe(F.col("s")))
    return both.select("doc_id", "size", "source_size", F.col("target").cast("double").alias("target"), (F.col("copies") * F.col("size")).alias("taken"), "source", "rate", F.col("copies").cast("long").alias("copies"))


def take(docs: DataFrame, weights: tuple[float, ...] = (5.0, 2.0, 1.0), most: int = 3, **columns: str) -> DataFrame:
    """The mix itself: each row of ``docs`` as often as it is taken, columns as they were."""
    plan, _ = cell_plan(sizes(docs, **columns).checkpoint(), weights, most)
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")  # packed, so that no name can clash
    key = F.col("row").getField(columns.get("key", "doc_id")).cast("long")
    taken = dealt(sizes(docs, whole, **columns).drop("doc_id"), plan, key).where("copies > 0")
    return taken.select("row", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int")))).select("row.*")
