"""Range-sampling and merging baselines: what Spark does by itself, and a multiway merge."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from fewpass.plans.model import MemoryModel, multiway_passes
from fewpass.plans.run import Key, as_keys, materialize, order_of, rank_in


def native_sort(df: DataFrame, keys, tie: list[str]) -> DataFrame:
    """Spark's own total order."""
    return df.orderBy(*order_of(keys, tie, False))


def global_rank(df: DataFrame, keys, tie: list[str], parts: int | None = None, keep: str = "persist", out: str = "pos") -> DataFrame:
    """Dense places by a range partitioning: sample, one exchange, sort inside, and offsets from the partitions' counts.

    The ranged rows are kept between counting and numbering, since sampling again could draw other borders.
    """
    order = order_of(keys, tie, False)
    n = parts or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = df.repartitionByRange(n, *order).sortWithinPartitions(*order).withColumn("__id", F.monotonically_increasing_id())
    ranged = materialize(ranged, keep)
    part, at = F.shiftright("__id", 33), F.col("__id").bitwiseAND(F.lit((1 << 33) - 1))
    counts = ranged.groupBy(part.alias("__part")).agg(F.count(F.lit(1)).alias("__n"))
    offsets = counts.select("__part", F.coalesce(F.sum("__n").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__off"))
    placed = ranged.withColumn("__part", part).join(F.broadcast(offsets), "__part")  # one row a partition
    return placed.withColumn(out, (F.col("__off") + at).cast("long")).drop("__part", "__off", "__id")


def multiway_merge_sort(df: DataFrame, keys, tie: list[str], mem: MemoryModel, n: int) -> tuple[DataFrame, int]:
    """Sorted runs of M (run, run_rank), then one merge of all runs split by key ranges, so no merge outgrows a task.

    Returns the placed rows and the passes that merging M/B runs at a time takes in the model. df has a dense `pos`.
    """
    runs = rank_in(df.withColumn("run", F.expr(f"cast(pos div {mem.M}L as int)")), "run", -(-n // mem.M), order_of(keys, tie, False), "run_rank")
    return global_rank(runs.drop("pos"), keys, tie), multiway_passes(n, mem)


__all__ = ["Key", "as_keys", "global_rank", "multiway_merge_sort", "native_sort"]
