"""Checks that ordinals are right, and what Spark itself did: its plan, and the bytes, records and spill of a run."""

from __future__ import annotations

import re

from collections.abc import Iterator

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..functions.keys import Ids, Keys
from ..operators.baselines import sort_builtin


def check_ordinals(df: DataFrame, name: str = "ordinal") -> DataFrame:
    """One row: rows, distinct ordinals, least and largest; a permutation of 0..n-1 has n, n, 0 and n-1."""
    return df.agg(F.count("*").alias("rows"), F.countDistinct(name).alias("distinct_ordinals"), F.min(name).alias("least"), F.max(name).alias("largest"))


def wrong_ordinals(df: DataFrame, keys: Keys, id: Ids, name: str = "ordinal") -> DataFrame:  # noqa: A002
    """Rows whose ordinal is not that of Spark's own sort."""
    exact = sort_builtin(df.withColumnRenamed(name, "given_"), keys, id)
    return exact.where(F.col("given_") != F.col("ordinal"))


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def plan_facts(df: DataFrame) -> dict[str, int]:
    """Exchanges, single-partition exchanges, nested loops, sorts, windows and Python nodes of the physical plan."""
    text = plan_text(df)
    count = lambda p: len(re.findall(p, text))
    return {"exchanges": count(r"Exchange (?!SinglePartition)\w"), "single": count("Exchange SinglePartition"), "nested_loops": count("NestedLoop|Cartesian"), "sorts": count(r"[-+ ]Sort \["), "windows": count(r"\bWindow \["), "python": count("Python|Arrow|Pandas"), "broadcasts": count("BroadcastExchange")}


def observe(df: DataFrame, name: str = "observed") -> tuple[DataFrame, Observation]:
    """The frame with a row count that Spark reports when an action has run."""
    seen = Observation(name)
    return df.observe(seen, F.count(F.lit(1)).alias("rows")), seen


def nodes(plan) -> Iterator:
    """The nodes of a physical plan, through adaptive stages and reused exchanges."""
    yield plan
    name = plan.getClass().getSimpleName()
    inner = plan.executedPlan() if name == "AdaptiveSparkPlanExec" else plan.plan() if name.endswith("QueryStageExec") else plan.child() if name == "ReusedExchangeExec" else None
    if inner is not None:
        yield from nodes(inner)
    else:
        children = plan.children()
        for i in range(children.size()):
            yield from nodes(children.apply(i))


def measured(df: DataFrame) -> dict[str, int]:
    """Runs the frame once and adds up what its plan's nodes counted: rows returned, exchanges, shuffled records and bytes,
    spilled bytes, broadcast bytes, and the rows that an even exchange would give its fullest task."""
    run = df._jdf.queryExecution()
    found = {"rows": int(run.toRdd().count()), "exchanges": 0, "shuffle_records": 0, "shuffle_bytes": 0, "spill_bytes": 0, "broadcast_bytes": 0, "records_a_task": 0}
    for node in nodes(run.executedPlan()):
        name, m = node.getClass().getSimpleName(), node.metrics()
        value = lambda key, m=m: max(0, int(m.get(key).get().value())) if m.contains(key) else 0
        found["spill_bytes"] += value("spillSize")
        if name == "ShuffleExchangeExec":
            records = value("shuffleRecordsWritten")
            found["exchanges"] += 1
            found["shuffle_records"] += records
            found["shuffle_bytes"] += value("shuffleBytesWritten")
            found["records_a_task"] = max(found["records_a_task"], -(-records // max(1, node.outputPartitioning().numPartitions())))
        elif name == "BroadcastExchangeExec":
            found["broadcast_bytes"] += value("dataSize")
    return found


def beside_model(df: DataFrame, model: int) -> DataFrame:
    """One row: what a run of the frame shuffled beside the elements that the model charges for it."""
    got = measured(df)
    kinds = ", ".join(f"{k} long" for k in got)
    return df.sparkSession.createDataFrame([(*got.values(), model)], f"{kinds}, model_elements long")
