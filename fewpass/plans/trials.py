"""Measurements over many random inputs, all seeds in one job."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def seeded_places(df: DataFrame, unique: str, seeds: list[int]) -> DataFrame:
    """One copy of the rows for each seed, with `pos` the place in the order of md5(seed|unique). Windows are by seed and hash bucket."""
    each = df.withColumn("seed", F.explode(F.array(*[F.lit(s) for s in seeds])))
    each = each.withColumn("__h", F.md5(F.concat_ws("|", F.col("seed").cast("string"), F.col(unique).cast("string")).cast("binary")))
    each = each.withColumn("__b", F.substring("__h", 1, 1))
    counts = each.groupBy("seed", "__b").agg(F.count(F.lit(1)).alias("__n"))
    offsets = counts.select("seed", "__b", F.coalesce(F.sum("__n").over(Window.partitionBy("seed").orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__off"))
    ranked = each.withColumn("__k", F.row_number().over(Window.partitionBy("seed", "__b").orderBy("__h")) - 1)
    return ranked.join(F.broadcast(offsets), ["seed", "__b"]).withColumn("pos", (F.col("__k") + F.col("__off")).cast("long")).drop("__h", "__b", "__k", "__off")


def shuffle_trial(placed: DataFrame, q: int, n: int) -> DataFrame:
    """(seed, largest): distance from home after parts of q places are sorted by `rank` (the final place) and riffled."""
    runs = n // q
    part = placed.withColumn("run", F.expr(f"cast(pos div {q}L as int)"))
    k = F.row_number().over(Window.partitionBy("seed", "run").orderBy("rank")) - 1
    return part.withColumn("z", k * runs + F.col("run")).groupBy("seed").agg(F.max(F.abs(F.col("z") - F.col("rank"))).alias("largest"))


def rank_spread(placed: DataFrame, q: int, n: int, alpha: float) -> DataFrame:
    """(seed, outside, widest): keys whose rank in their part leaves the interval rq/n +- half, and the widest miss of the centre."""
    half = f"sqrt(({alpha} + 2) * {q} * ln({n}) + 1)"
    part = placed.withColumn("run", F.expr(f"cast(pos div {q}L as int)"))
    ranked = part.withColumn("k", F.row_number().over(Window.partitionBy("seed", "run").orderBy("rank"))).withColumn("off", F.expr(f"abs(k - (rank + 1) * {q}D / {n}D)"))
    return ranked.groupBy("seed").agg(F.count_if(F.expr(f"off > {half}")).alias("outside"), F.max("off").alias("widest"))


def lean_trial(placed: DataFrame, m: int, n: int) -> DataFrame:
    """(seed, broken): rows that a two-pass plan leaves out of place, by seed: even runs, riffle, two settles."""
    runs = -(-n // m)
    q, r = n // runs, n % runs
    run = f"cast(case when pos < {r} * {q + 1} then pos div {q + 1} else {r} + (pos - {r * (q + 1)}) div {q} end as int)"
    out = placed.withColumn("run", F.expr(run))
    out = out.withColumn("pos", (F.row_number().over(Window.partitionBy("seed", "run").orderBy("rank")) - 1) * runs + F.col("run"))
    for off in (0, m):
        w = F.expr(f"(pos + {off}) div {2 * m}")
        out = out.withColumn("w", w)
        out = out.withColumn("pos", F.row_number().over(Window.partitionBy("seed", "w").orderBy("rank")) - 1 + F.greatest(F.lit(0), F.col("w") * 2 * m - off))
    return out.groupBy("seed").agg(F.count_if(F.col("pos") != F.col("rank")).alias("broken"))


def half_column_trial(placed: DataFrame, r: int, n: int) -> DataFrame:
    """(seed, broken): the same for the columnsort without its first two steps, whose clean-up bears half a column."""
    s = n // r
    out = placed.withColumn("c", F.expr(f"pos div {r}"))
    out = out.withColumn("pos", (F.row_number().over(Window.partitionBy("seed", "c").orderBy("rank")) - 1) * s + F.col("c"))
    for off in (0, r // 2):
        out = out.withColumn("w", F.expr(f"(pos + {off}) div {r}"))
        out = out.withColumn("pos", F.row_number().over(Window.partitionBy("seed", "w").orderBy("rank")) - 1 + F.greatest(F.lit(0), F.col("w") * r - off))
    return out.groupBy("seed").agg(F.count_if(F.col("pos") != F.col("rank")).alias("broken"))


def bin_spread(df: DataFrame, bin_col: str, bins: int) -> DataFrame:
    """One row: rows, bins with rows, least and largest load, and their difference."""
    loads = df.groupBy(bin_col).agg(F.count(F.lit(1)).alias("n"))
    out = loads.agg(F.sum("n").alias("balls"), F.count(F.lit(1)).alias("used"), F.min("n").alias("low"), F.max("n").alias("high"))
    return out.select("balls", "used", F.when(F.col("used") < bins, 0).otherwise(F.col("low")).alias("low"), "high").withColumn("spread", F.col("high") - F.col("low"))


def bucket_spread(df: DataFrame, load: str, bucket: str, mean: float, eps: float) -> DataFrame:
    """One row: buckets of loads, those outside (1 +- eps) of the mean, and the largest over the mean."""
    counts = df.groupBy(load, bucket).agg(F.count(F.lit(1)).alias("n"))
    return counts.agg(F.count(F.lit(1)).alias("buckets"), F.count_if((F.col("n") > (1 + eps) * mean) | (F.col("n") < (1 - eps) * mean)).alias("outside"), F.max("n").alias("largest"))
