"""Arrow UDFs, for what built-in functions cannot say."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType


@F.pandas_udf(LongType())
def ordered_double(x: pd.Series) -> pd.Series:
    """The bits of a double as a bigint that orders as the double does: -0.0 as 0.0, NaN last, and no sign bit lost."""
    v = x.to_numpy(np.float64, na_value=np.nan) + 0.0
    bits = v.view(np.int64).copy()
    flipped = np.where(bits < 0, ~bits, bits ^ np.int64(-(1 << 63))).view(np.uint64)
    flipped[np.isnan(v)] = np.uint64((1 << 64) - 1)
    return pd.Series((flipped >> np.uint64(1)).astype(np.int64))


@F.pandas_udf(LongType())
def inversions(x: pd.Series) -> int:
    """Pairs out of order in a block, equal keys apart; values come in place order."""

    def count(a: np.ndarray) -> tuple[int, np.ndarray]:
        if len(a) < 2:
            return 0, a
        m = len(a) // 2
        i, left = count(a[:m])
        j, right = count(a[m:])
        return i + j + int((len(left) - np.searchsorted(left, right, "right")).sum()), np.sort(np.concatenate((left, right)), kind="stable")

    return count(x.to_numpy())[0]


def inversion_blocks(df: DataFrame, key: str, block: int) -> DataFrame:
    """(block, inversions) of blocks of places."""
    return (
        df.select(F.expr(f"pos div {block}L").alias("block"), "pos", key)
        .repartition("block").sortWithinPartitions("block", "pos").groupBy("block").applyInPandas(_block_inversions(key), "block long, inversions long")
    )


def _block_inversions(key: str):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        v = pdf.sort_values("pos")[key].to_numpy()
        total = 0
        seen = np.zeros(0, v.dtype)
        step = 256
        for at in range(0, len(v), step):
            part = v[at : at + step]
            total += int((len(seen) - np.searchsorted(seen, part, "right")).sum())
            total += int(np.triu(part[:, None] > part[None, :], 1).sum())
            seen = np.sort(np.concatenate((seen, part)), kind="stable")
        return pd.DataFrame({"block": [pdf.block.iloc[0]], "inversions": [total]})

    return run


def settle_block_arrow(df: DataFrame, key: str, tie: str, d: int) -> DataFrame:
    """The pairwise clean-up with Arrow tables: one load in a worker at a time, for keys that only Python can compare."""
    schema = df.schema

    def sorter(off: int):
        def run(table: pa.Table) -> pa.Table:
            table = table.sort_by([(key, "ascending"), (tie, "ascending")])
            w = (table.column("pos").to_numpy().min() + off) // (2 * d)
            start = max(0, w * 2 * d - off)
            at = table.schema.get_field_index("pos")
            return table.set_column(at, table.schema.field(at), pa.array(np.arange(start, start + table.num_rows), pa.int64()))

        return run

    for off in (0, d):
        df = df.groupBy(F.expr(f"(pos + {off}L) div {2 * d}L")).applyInArrow(sorter(off), schema)
    return df
