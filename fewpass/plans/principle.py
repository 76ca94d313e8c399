"""Zero-one principles: exhaustive tests of comparator circuits, and the threshold view of real keys."""

from __future__ import annotations

from itertools import permutations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F



def circuit(name: str, n: int, drop: int = 0, layers: int | None = None) -> list[tuple[int, int]]:
    """Comparators (lo, hi) in order: 'transposition' (odd-even rounds) or 'merge' (odd-even merge sort, n a power of two). drop leaves out the last ones."""
    out: list[tuple[int, int]] = []
    if name == "transposition":
        for r in range(n if layers is None else layers):
            out += [(i, i + 1) for i in range(r % 2, n - 1, 2)]
    elif name == "merge":
        p = 1
        while p < n:
            k = p
            while k >= 1:
                for j in range(k % p, n - k, 2 * k):
                    out += [(i + j, i + j + k) for i in range(min(k, n - j - k)) if (i + j) // (2 * p) == (i + j + k) // (2 * p)]
                k //= 2
            p *= 2
    else:
        raise ValueError(name)
    return out[: len(out) - drop] if drop else out


def run_circuit(df: DataFrame, comparators: list[tuple[int, int]], column: str = "x") -> DataFrame:
    """Send an array column through the comparators."""
    for lo, hi in comparators:
        a, b = f"{column}[{lo}]", f"{column}[{hi}]"
        df = df.withColumn(column, F.expr(f"transform({column}, (v, i) -> case i when {lo} then least({a}, {b}) when {hi} then greatest({a}, {b}) else v end)"))
    return df


def binary_inputs(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(1 << n).select(F.expr(f"transform(sequence(0, {n - 1}), i -> cast(getbit(id, i) as int))").alias("x"), (n - F.bit_count("id")).alias("zeros"))


def sorted_share(spark: SparkSession, comparators: list[tuple[int, int]], n: int) -> DataFrame:
    """(zeros, inputs, sorted): for each number of zeros, how many binary inputs come out sorted."""
    out = run_circuit(binary_inputs(spark, n), comparators)
    return out.groupBy("zeros").agg(F.count(F.lit(1)).alias("inputs"), F.count_if(F.col("x") == F.array_sort("x")).alias("sorted"))


def zero_one_holds(spark: SparkSession, comparators: list[tuple[int, int]], n: int) -> bool:
    """Whether the circuit sorts all binary inputs, and with them everything."""
    return sorted_share(spark, comparators, n).where("sorted < inputs").isEmpty()


def zero_one_fraction(spark: SparkSession, comparators: list[tuple[int, int]], n: int) -> DataFrame:
    """One row: least share over the classes of zeros, the bound on the share of permutations it gives, and the true share."""
    least = sorted_share(spark, comparators, n).agg(F.min(F.col("sorted") / F.col("inputs")).alias("alpha"))
    every = spark.createDataFrame([(list(p),) for p in permutations(range(n))], "x array<int>")
    true = run_circuit(every, comparators).agg(F.avg(F.when(F.col("x") == F.array_sort("x"), 1.0).otherwise(0.0)).alias("true_share"))
    return least.crossJoin(true).select("alpha", F.greatest(F.lit(0.0), 1 - (1 - F.col("alpha")) * (n + 1)).alias("bound"), "true_share")


def dirty_profile(df: DataFrame, by: str, ranks: DataFrame, thresholds: list[int]) -> DataFrame:
    """(threshold, dirty): groups of `by` that hold both zeros and ones when rows of rank >= threshold are ones.

    `df` has the group expression's columns and `id`; `ranks` has id and rank (the final place).
    """
    levels = df.sparkSession.createDataFrame([(t,) for t in thresholds], "threshold long")
    span = df.withColumn("__by", F.expr(by)).join(ranks, "id").groupBy("__by").agg(F.min("rank").alias("low"), F.max("rank").alias("high"))
    hit = span.join(F.broadcast(levels), (F.col("low") < F.col("threshold")) & (F.col("high") >= F.col("threshold"))).groupBy("threshold").agg(F.count(F.lit(1)).alias("dirty"))
    return levels.join(hit, "threshold", "left").fillna(0, ["dirty"])


def displacement(df: DataFrame, ranks: DataFrame) -> DataFrame:
    """One row: largest, mean and 99th percentile distance between place and final place."""
    away = df.select("id", "pos").join(ranks, "id").select(F.abs(F.col("pos") - F.col("rank")).alias("d"))
    return away.agg(F.max("d").alias("largest"), F.avg("d").alias("mean"), F.percentile("d", F.lit(0.99)).alias("p99"))


def final_ranks(df: DataFrame, keys, tie: list[str]) -> DataFrame:
    """(id, rank): final places by the range baseline, independent of the plans under study."""
    from fewpass.plans.baselines import global_rank

    return global_rank(df, keys, tie, out="rank").select("id", "rank")



