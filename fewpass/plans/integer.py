"""Integer sorts: distribution passes over digits, and the radix sort made of them.

On Spark the rounds of a radix sort need no data movement: counting prefixes takes the place of moving rows, buckets
that are still too large are split further, and rows cross the network once at the end. The moving form is kept to
measure what the model charges.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from fewpass.functions.keys import ordered_bits
from fewpass.plans.layout import places_by_bucket
from fewpass.plans.model import MemoryModel
from fewpass.sources.sinks import staged


def digit(col: Column, index: int, width: int, bits: int) -> Column:
    """The index-th digit from the top of an unsigned number below 2^bits."""
    shift = max(0, bits - width * (index + 1))
    own = width if bits - width * index >= width else bits - width * index
    return F.shiftright(col, shift).bitwiseAND(F.lit((1 << own) - 1))


@dataclass
class RadixReport:
    rounds: int
    largest: list[int]
    buckets: int
    skipped_equal: int


def _width(mem: MemoryModel) -> int:
    return max(1, int(math.log2(mem.M / mem.B)))


def split_buckets(df: DataFrame, key: str, mem: MemoryModel, bits: int, stop: str = "measured", delta: float = 0.0) -> tuple[DataFrame, RadixReport]:
    """Attach `bucket`, the least key of the range a row falls in, such that no bucket that can be split holds over M rows.

    Rows are counted once, by the digits that the likely number of rounds reads; all rounds before are sums over these
    cells. Only rows of cells that are still too large and hold more than one key are counted by a further digit.
    stop='measured' splits only buckets that are too large and hold more than one key; 'bound' splits all for the fixed
    number of rounds. The driver sees one row a round; the cells stay a table, which rows are joined with once.
    """
    seen = df.agg(F.count(F.lit(1)).alias("n"), F.max(key).alias("top")).first()
    width, n = _width(mem), seen["n"]
    bits = max(1, min(bits, int(seen["top"] or 0).bit_length()))  # digits above the largest key would split nothing
    rounds = max(1, math.ceil((1 + delta) * math.log(max(n / mem.M, 1.0001)) / math.log(mem.M / mem.B) - 1e-9))
    most = -(-bits // width)
    cut = lambda name, depth: F.expr(f"({name} >> {max(0, bits - width * depth)}) << {max(0, bits - width * depth)}")
    count = lambda rows, depth: rows.groupBy(cut(key, depth).alias("cell")).agg(F.count(F.lit(1)).alias("n"), F.min(key).alias("low"), F.max(key).alias("high"))
    first = depth = min(most, rounds)
    large = (F.col("n") > mem.M) & (F.col("low") < F.col("high"))
    cells = staged(count(df, depth).withColumn("depth", F.lit(depth)), "cells")
    while stop == "measured" and depth < most and not cells.where(large & (F.col("depth") == depth)).isEmpty():
        over = cells.where(large & (F.col("depth") == depth)).select("cell")
        deeper = count(df.withColumn("cell", cut(key, depth)).join(over, "cell", "left_semi"), depth + 1).withColumn("depth", F.lit(depth + 1))
        cells = staged(cells.where(~(large & (F.col("depth") == depth))).unionByName(deeper), "cells")
        depth += 1

    # the bucket of a cell: its shortest prefix that is small enough or holds one key
    size, bucket, sizes = None, None, []
    for d in range(1, depth + 1):
        own = Window.partitionBy(cut("cell", d))
        cells = cells.withColumn(f"n{d}", F.sum("n").over(own)).withColumn(f"open{d}", F.min("low").over(own) < F.max("high").over(own))
        done = (F.col(f"n{d}") <= mem.M) | ~F.col(f"open{d}")
        if stop == "bound":
            size, bucket = F.col(f"n{d}"), cut("cell", d)
            sizes.append((size, F.lit(d < depth), F.col(f"open{d}")))
            continue
        take = done if size is None else F.col("found").isNull() & done
        cells = cells.withColumn("found", F.when(take, d) if size is None else F.when(take, d).otherwise(F.col("found")))
        size = F.when(F.col("found") == 1, F.col("n1"))
        for e in range(2, d + 1):
            size = size.when(F.col("found") == e, F.col(f"n{e}"))
        size = size.otherwise(F.col(f"n{d}"))
        sizes.append((size, F.col("found").isNull(), F.col(f"open{d}")))
    if stop == "measured":
        bucket = cut("cell", depth)
        for d in range(depth, 0, -1):
            bucket = F.when(F.col("found") == d, cut("cell", d)).otherwise(bucket)
    steps = [x for d, (own, left, _) in enumerate(sizes, 1) for x in (F.max(own).alias(f"most{d}"), F.count_if(left).alias(f"left{d}"))]
    seen = cells.agg(*steps).first()
    taken = next((d for d in range(1, depth + 1) if not seen[f"left{d}"]), depth)
    named = staged(cells.select("cell", "depth", bucket.alias("bucket"), "n", "low", "high"), "buckets")
    whole = named.groupBy("bucket").agg(F.sum("n").alias("n"), F.min("low").alias("low"), F.max("high").alias("high"))
    last = whole.agg(F.count(F.lit(1)).alias("buckets"), F.count_if((F.col("n") > mem.M) & (F.col("low") == F.col("high"))).alias("equal")).first()
    out = df.withColumn("bucket", F.lit(None).cast("long"))
    for d in range(first, depth + 1):
        own = named.where(F.col("depth") == d).select(F.col("cell").alias("__cell"), F.col("bucket").alias("__bucket"))
        out = out.join(own, cut(key, d) == F.col("__cell"), "left").withColumn("bucket", F.coalesce("bucket", "__bucket")).drop("__cell", "__bucket")
    return out, RadixReport(taken, [int(seen[f"most{d}"] or 0) for d in range(1, taken + 1)], last["buckets"], last["equal"])


def msd_radix_sort(df: DataFrame, key: str, tie: list[str], mem: MemoryModel, bits: int, stop: str = "measured", delta: float = 0.0) -> tuple[DataFrame, RadixReport]:
    """Places in order of (key, tie) for keys in [0, 2^bits): count prefixes, then sort each bucket where it lands."""
    columns = [c for c in df.columns if c != "pos"]
    split, report = split_buckets(df.select(*columns), key, mem, bits, stop, delta)
    order = [F.col(key), *(F.col(t).asc_nulls_first() for t in tie)]
    return places_by_bucket(split, "bucket", order, spread=tie_spread(df, tie), same=key).select(*columns, "pos"), report


def tie_spread(df: DataFrame, tie: list[str]) -> Column | None:
    """A whole number that orders rows as their first tie column does, for types that have one; nulls come first."""
    kind = df.schema[tie[0]].dataType.typeName() if tie else ""
    if kind in ("long", "integer", "short", "byte"):
        return F.coalesce(F.col(tie[0]).cast("long"), F.lit(-(1 << 62)))
    return ordered_bits(F.col(tie[0]), "string") if kind == "string" else None


def bucket_pass(df: DataFrame, bucket: str, mem: MemoryModel, compact: bool = True) -> DataFrame:
    """One distribution pass over rows with a dense `pos`: adds load, slot (rank among its load's equal keys), block and disk.

    Meant for keys of M/B values, so that a load fills blocks of B; any number of buckets is taken.

    compact adds `pos_out`, the dense place in order of (bucket, load, slot): step A of the pass.
    """
    m, b = mem.M, mem.B
    loaded = df.withColumn("load", F.expr(f"cast(pos div {m}L as int)"))
    slot = F.row_number().over(Window.partitionBy("load", bucket).orderBy("pos")) - 1
    out = loaded.withColumn("slot", slot.cast("long")).withColumn("block", F.expr(f"slot div {b}L"))
    out = out.withColumn("disk", F.pmod(F.col("block") + F.col(bucket) + F.col("load"), F.lit(mem.D)).cast("int"))
    if not compact:
        return out
    counts = out.groupBy(bucket, "load").agg(F.count(F.lit(1)).alias("__n"))
    inside = counts.withColumn("__in", F.coalesce(F.sum("__n").over(Window.partitionBy(bucket).orderBy("load").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    totals = counts.groupBy(bucket).agg(F.sum("__n").alias("__t"))
    base = totals.select(bucket, F.coalesce(F.sum("__t").over(Window.orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__base"))
    offsets = inside.join(base, bucket).select(bucket, "load", (F.col("__in") + F.col("__base")).alias("__off"))
    return out.join(offsets, [bucket, "load"]).withColumn("pos_out", (F.col("__off") + F.col("slot")).cast("long")).drop("__off")


def write_steps(df: DataFrame, bucket: str, mem: MemoryModel) -> DataFrame:
    """(load, rows, max_bucket_blocks, total_blocks): block writes of every load; df has pos and the bucket column."""
    counts = df.groupBy(F.expr(f"cast(pos div {mem.M}L as int)").alias("load"), bucket).agg(F.count(F.lit(1)).alias("n"))
    blocks = F.expr(f"(n + {mem.B - 1}) div {mem.B}")
    return counts.groupBy("load").agg(F.sum("n").alias("rows"), F.max(blocks).alias("max_bucket_blocks"), F.sum(blocks).alias("total_blocks"))


def radix_ledger(df: DataFrame, key: str, mem: MemoryModel, bits: int, rounds: int) -> DataFrame:
    """(round, read_passes, write_passes, passes): what moving the rows would cost in blocks, round by round, and the last pass.

    In round i every bucket of the rounds before is read load by load and written in blocks of B by the next digit.
    """
    width, n = _width(mem), df.count()
    ideal = -(-n // mem.B)
    out, prefix, before = None, F.lit(0).cast("long"), ideal
    for i in range(rounds):
        placed = df.withColumn("__p", prefix)
        placed = placed.withColumn("__r", F.row_number().over(Window.partitionBy("__p").orderBy("pos")) - 1).withColumn("__load", F.expr(f"cast(__r div {mem.M} as int)"))
        counts = placed.groupBy("__p", "__load", digit(F.col(key), i, width, bits).alias("__d")).agg(F.count(F.lit(1)).alias("n"))
        row = counts.agg(F.sum(F.expr(f"(n + {mem.B - 1}) div {mem.B}")).alias("blocks")).select(F.lit(i + 1).alias("round"), (F.lit(float(before)) / ideal).alias("read_passes"), (F.col("blocks") / ideal).alias("write_passes"))
        before = int(row.first()["write_passes"] * ideal + 0.5)
        out = row if out is None else out.unionByName(row)
        prefix = F.shiftright(F.col(key), bits - width * (i + 1))
    last = df.sparkSession.range(1).select(F.lit(rounds + 1).alias("round"), F.lit(before / ideal).alias("read_passes"), F.lit(1.0).alias("write_passes"))
    out = out.unionByName(last)
    return out.withColumn("passes", (F.col("read_passes") + F.col("write_passes")) / 2)


def lsd_radix_sort(df: DataFrame, key: str, mem: MemoryModel, bits: int) -> DataFrame:
    """Stable distribution passes from the lowest digit up; rows have a dense `pos`, which also breaks ties."""
    width = _width(mem)
    out = df
    for i in reversed(range(-(-bits // width))):
        step = bucket_pass(out.withColumn("__d", digit(F.col(key), i, width, bits)), "__d", mem)
        out = step.withColumn("pos", F.col("pos_out")).select(*df.columns)
    return out


def distinct_key_sort(df: DataFrame, key: str, tie: list[str]) -> DataFrame:
    """Few distinct keys: count each, prefix sums give the ranges, rows are ranked inside their own key's range, in pieces where it is long."""
    return places_by_bucket(df, key, [F.col(t).asc_nulls_first() for t in tie], spread=tie_spread(df, tie))
