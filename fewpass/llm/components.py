"""Connected components of a link table, without collecting any of it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fewpass.llm.common import stage


def components(links: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, label): the smallest node that each linked node reaches. `links` has a and b, in one direction each.

    Every round takes the least label among neighbours and then the label's own label, so a path of n nodes takes
    about log n rounds; the only thing the driver reads is whether a label has changed.
    """
    links = links.where("a <> b")
    both = stage(links.select("a", "b").union(links.select("b", "a")).distinct().toDF("a", "b"), "links")
    labels = stage(both.groupBy("a").agg(F.min("b").alias("low")).select(F.col("a").alias("node"), F.least("a", "low").alias("label")), "labels")
    for _ in range(rounds):
        near = both.join(labels.toDF("b", "label"), "b").groupBy("a").agg(F.min("label").alias("low")).withColumnRenamed("a", "node")
        nearer = labels.join(near, "node").select("node", F.least("label", "low").alias("new"), F.col("label").alias("old"))
        jump = nearer.alias("x").join(labels.toDF("root", "up").alias("y"), F.col("x.new") == F.col("y.root"), "left")
        moved = stage(jump.select("node", F.least("new", F.coalesce("up", "new")).alias("label"), "old"), "labels")
        labels = moved.select("node", "label")
        if moved.where("label <> old").isEmpty():
            return labels
    raise RuntimeError(f"components have not settled after {rounds} rounds")
