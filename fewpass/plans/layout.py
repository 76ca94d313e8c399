"""Places: dense positions without a single-partition window, padding, and even runs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Rows that one window task of a placing may get.
WINDOW_ROWS = 250_000


def split_hot(df: DataFrame, bucket: str, spread: Column, same: str | None, most: int) -> DataFrame:
    """Attach `__piece`: buckets of more than `most` rows and, if `same` is given, of one value of it, are cut by the range of `spread`.

    `spread` is a whole number that orders the bucket's rows as they will be ranked, so pieces follow each other.
    """
    keyed = df.withColumn("__s", spread)
    agg = [F.count(F.lit(1)).alias("__n"), F.min("__s").alias("__low"), F.max("__s").alias("__high")]
    alike = [F.min(same).eqNullSafe(F.max(same)).alias("__alike")] if same else [F.lit(True).alias("__alike")]
    hot = keyed.groupBy(bucket).agg(*agg, *alike).where((F.col("__n") > most) & F.col("__alike") & F.col("__low").isNotNull())
    hot = hot.select(bucket, "__low", F.ceil(F.col("__n") / (most / 2)).alias("__cuts"), (F.col("__high") - F.col("__low") + 1.0).alias("__width"))
    piece = F.floor((F.col("__s") - F.col("__low")) * F.col("__cuts") / F.col("__width"))
    return keyed.join(hot, bucket, "left").withColumn("__piece", F.coalesce(piece, F.lit(0)).cast("long")).drop("__s", "__low", "__cuts", "__width")


def places_by_bucket(df: DataFrame, bucket: str, order: list[Column], out: str = "pos", spread: Column | None = None, same: str | None = None, most: int = WINDOW_ROWS) -> DataFrame:
    """Dense places in order of (bucket, order): rank inside a bucket plus the rows of all buckets before.

    The prefix sum over buckets has two levels, so neither it nor any window takes more than a bucket or the sums.
    `bucket` is a non-null whole-number column. With `spread`, hot buckets are ranked in pieces (see split_hot).
    """
    if spread is not None:
        return _places_by_piece(split_hot(df, bucket, spread, same, most), bucket, order, out)
    offsets = places_of_counts(df.groupBy(bucket).agg(F.count(F.lit(1)).alias("__n")), bucket)
    ranked = df.withColumn("__k", F.row_number().over(Window.partitionBy(bucket).orderBy(*order)) - 1)
    return ranked.join(offsets, bucket).withColumn(out, (F.col("__k") + F.col("__offset")).cast("long")).drop("__k", "__offset")


def places_of_counts(counts: DataFrame, bucket: str) -> DataFrame:
    """(bucket, __offset): rows of all buckets before, from (bucket, __n), in two levels."""
    near = Window.partitionBy("__far").orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)
    split = counts.withColumn("__far", F.shiftright(F.col(bucket).cast("long"), 10))
    sums = split.groupBy("__far").agg(F.sum("__n").alias("__m"))
    sums = sums.select("__far", F.coalesce(F.sum("__m").over(Window.orderBy("__far").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__base"))
    return split.join(sums, "__far").select(bucket, (F.coalesce(F.sum("__n").over(near), F.lit(0)) + F.col("__base")).alias("__offset"))


def _places_by_piece(df: DataFrame, bucket: str, order: list[Column], out: str) -> DataFrame:
    counts = df.groupBy(bucket, "__piece").agg(F.count(F.lit(1)).alias("__n"))
    inside = Window.partitionBy(bucket).orderBy("__piece").rowsBetween(Window.unboundedPreceding, -1)
    starts = places_of_counts(counts.groupBy(bucket).agg(F.sum("__n").alias("__n")), bucket).withColumnRenamed("__offset", "__start")
    offsets = counts.withColumn("__in", F.coalesce(F.sum("__n").over(inside), F.lit(0))).join(starts, bucket).select(bucket, "__piece", (F.col("__in") + F.col("__start")).alias("__offset"))
    ranked = df.withColumn("__k", F.row_number().over(Window.partitionBy(bucket, "__piece").orderBy(*order)) - 1)
    return ranked.join(offsets, [bucket, "__piece"]).withColumn(out, (F.col("__k") + F.col("__offset")).cast("long")).drop("__k", "__offset", "__piece")


def hash_bucket(digest: Column, buckets: int) -> Column:
    """The bucket of a hexadecimal digest; its first seven digits, so that buckets follow the digest's order."""
    return (F.conv(F.substring(digest, 1, 7), 16, 10).cast("long") * buckets / F.lit(1 << 28)).cast("int")


def with_place(df: DataFrame, how: str = "id", order: str | Column | None = None, seed: str = "", buckets: int | None = None, out: str = "pos", n: int | None = None) -> DataFrame:
    """Attach a dense 0-based place. 'id': a dense id column. 'random': order of the md5 of seed and a unique column. 'order': any unique ordering digest column as given.

    Rows are ranked in hash buckets of WINDOW_ROWS or so: `buckets`, or as many as n rows (counted if not given) need.
    """
    col = F.col(order) if isinstance(order, str) else order
    if how == "id":
        return df.withColumn(out, col.cast("long"))
    digest = F.md5(F.concat(F.lit(seed), col.cast("string")).cast("binary")) if how == "random" else col
    if buckets is None:
        buckets = max(16, -(-(df.count() if n is None else n) // WINDOW_ROWS))
    keyed = df.withColumn("__h", digest).withColumn("__b", hash_bucket(F.col("__h"), buckets))
    return places_by_bucket(keyed, "__b", [F.col("__h")], out).drop("__h", "__b")


def padded_size(n: int, unit: int) -> int:
    return max(unit, -(-n // unit) * unit)


def pad_to(df: DataFrame, n: int, size: int) -> DataFrame:
    """Grow dense places 0..n-1 to 0..size-1 with sentinel rows (is_pad = 1, all else null), spread evenly among the rows."""
    pads = size - n
    if pads <= 0:
        return df.withColumn("is_pad", F.lit(0))
    if pads > n:
        empty = df.sparkSession.range(n, size).select(F.col("id").alias("pos"), F.lit(1).alias("is_pad"))
        return df.withColumn("is_pad", F.lit(0)).unionByName(empty, allowMissingColumns=True)
    moved = df.withColumn("pos", F.expr(f"pos + (pos * {pads}L) div {n}L")).withColumn("is_pad", F.lit(0))
    empty = df.sparkSession.range(1, pads + 1).select(F.expr(f"(id * {n}L + {pads - 1}L) div {pads}L + id - 1").alias("pos"), F.lit(1).alias("is_pad"))
    return moved.unionByName(empty, allowMissingColumns=True)


def even_run(pos: str, n: str | int, runs: int) -> str:
    """SQL for the number of the run a place belongs to: sizes differ by one at most and longer runs come first."""
    q, r = f"(({n}) div {runs})", f"(({n}) % {runs})"
    return f"case when {pos} < {r} * ({q} + 1) then {pos} div ({q} + 1) else {r} + ({pos} - {r} * ({q} + 1)) div greatest({q}, 1) end"


def unshuffle(rank: str, m: int) -> tuple[str, str]:
    """SQL for (part, slot) of a rank dealt over m parts."""
    return f"{rank} % {m}", f"{rank} div {m}"


def shuffle_place(rank: str, run: str, runs: int) -> str:
    """SQL for the riffled place: first all firsts, then all seconds."""
    return f"{rank} * {runs}L + {run}"
