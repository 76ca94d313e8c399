"""Clean-ups of a sequence whose rows stand at most d places from home: pairs, halo, and rolling."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from fewpass.plans.run import apply_step, order_of, partitions
from fewpass.plans.steps import settle_steps


def settle_pairs(df: DataFrame, keys, tie: list[str], d: int, n: int) -> DataFrame:
    """Two exchanges: windows of 2d places, then the same shifted by d."""
    columns, order = df.columns, order_of(keys, tie, False)
    for step in settle_steps(d, n):
        df = apply_step(df, step, order)
    return df.select(*columns)


def settle_halo(df: DataFrame, keys, tie: list[str], d: int, n: int) -> DataFrame:
    """One exchange of three times the rows: a block of d places is sorted with both neighbours and keeps its own d ranks.

    Exactly d rows of the triple come before the block, so its rows are the middle ranks.
    """
    columns, order = df.columns, order_of(keys, tie, False)
    blocks = -(-n // d)
    spread = df.withColumn("__b", F.expr(f"cast(pos div {d}L as int)"))
    spread = spread.withColumn("__t", F.explode(F.array(F.col("__b") - 1, F.col("__b"), F.col("__b") + 1))).where(f"__t >= 0 and __t < {blocks}")
    spread = spread.repartitionById(partitions(df, blocks), F.col("__t"))
    ranked = spread.withColumn("__k", F.row_number().over(Window.partitionBy("__t").orderBy(*order)).cast("long") - 1)
    own = ranked.withColumn("__k", F.col("__k") - F.when(F.col("__t") > 0, d).otherwise(0)).where(f"__k >= 0 and __k < {d}")
    return own.withColumn("pos", F.expr(f"__t * {d}L + __k")).select(*columns)


def settle_rolling(df: DataFrame, keys: list[str], tie: list[str], h: int, group: str | None = None) -> DataFrame:
    """Hold h rows, bring the next h, ship the lowest h: the sequential form, one pass with 2h rows in memory.

    It is the meaning that the other two are tested against, and the streaming form; every group is one sequence in
    one task, so use it where groups are bounded. Ascending keys only.
    """
    names = [*([keys] if isinstance(keys, str) else keys), *tie]
    columns = df.columns
    by = group or "__one"
    keyed = df if group else df.withColumn("__one", F.lit(0))
    schema = keyed.schema

    def run(key, frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held, at, waiting = None, 0, []

        def blocks() -> Iterator[pd.DataFrame]:
            rest = None
            for f in frames:
                rest = f if rest is None else pd.concat([rest, f])
                while len(rest) >= h:
                    yield rest.iloc[:h]
                    rest = rest.iloc[h:]
            if rest is not None and len(rest):
                yield rest

        for block in blocks():
            held = block if held is None else pd.concat([held, block])
            held = held.sort_values(names, kind="stable", na_position="first")
            if len(held) > h:
                out = held.iloc[: len(held) - h].copy() if len(block) < h else held.iloc[:h].copy()
                held = held.iloc[len(out) :]
                out["pos"] = range(at, at + len(out))
                at += len(out)
                waiting.append(out)
                yield out
        if held is not None and len(held):
            held = held.copy()
            held["pos"] = range(at, at + len(held))
            yield held

    ordered = keyed.repartition(by).sortWithinPartitions(by, "pos")

    def whole(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        """Groups arrive one after the other in each partition."""

        def split() -> Iterator[tuple[object, pd.DataFrame]]:
            for f in frames:
                for k, g in f.groupby(by, sort=False, dropna=False):
                    yield k, g

        from itertools import groupby

        for k, parts in groupby(split(), key=lambda x: x[0]):
            yield from run(k, (g for _, g in parts))

    return ordered.mapInPandas(whole, schema).select(*columns)
