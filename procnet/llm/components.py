"""Connected components of an undirected graph, with links and labels kept in tables."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def components(links: DataFrame, rounds: int = 60) -> DataFrame:
    """node and root (the smallest node of its component) of every node that has a link; links: a, b.

    Each round takes the smallest label among the neighbours and then the label's own label, so that long chains halve;
    lineage ends in a checkpoint each round. Repeated links, links to itself and an empty table are allowed.
    """
    both = links.where("a <> b").select(F.explode(F.array(F.struct("a", "b"), F.struct(F.col("b").alias("a"), F.col("a").alias("b")))).alias("l")).select("l.*").distinct().checkpoint()
    label = both.groupBy(F.col("a").alias("node")).agg(F.least(F.first("a"), F.min("b")).alias("root"))
    for _ in range(rounds):
        up = label.select(F.col("node").alias("r"), F.col("root").alias("top"))
        jumped = label.join(up, label["root"] == up["r"], "left").select("node", F.least("root", F.coalesce("top", "root")).alias("root"))
        near = both.join(jumped, both["b"] == jumped["node"]).groupBy("a").agg(F.min("root").alias("near"))
        after = jumped.join(near, jumped["node"] == near["a"]).select("node", F.col("root").alias("old"), F.least("root", "near").alias("root")).checkpoint()
        label = after.select("node", "root")
        if after.where("root <> old").isEmpty():
            return label
    raise RuntimeError("components did not settle")
