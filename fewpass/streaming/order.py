"""Order in streams: bounded reordering, runs from micro-batches, and an alarm."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from fewpass.plans.baselines import global_rank


def reorder_stream(df: DataFrame, by: str, ts: str, unique: str, d: int, late: str = "1 hour") -> DataFrame:
    """Rows at most d places late leave in order of (ts, unique), numbered by `place` within `by`.

    State holds at most d rows of each group, in two arrays; what is left goes when the watermark has passed the
    group's newest row. `df` needs by, ts (timestamp) and unique (long).
    """
    schema = df.schema

    def run(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        times, ids, at = state.get if state.exists else ([], [], 0)
        held = list(zip(times, ids, strict=True))
        if state.hasTimedOut:
            ready, held = sorted(held), []
        else:
            for f in frames:
                held += list(zip(f[ts].astype("datetime64[us]").astype("int64").tolist(), f[unique].tolist(), strict=True))
            held.sort()
            ready, held = held[: max(0, len(held) - d)], held[max(0, len(held) - d) :]
        if held:
            state.update(([int(t) for t, _ in held], [int(i) for _, i in held], at + len(ready)))
            newest = max(t for t, _ in held) // 1000
            state.setTimeoutTimestamp(max(newest + 1, state.getCurrentWatermarkMs() + 1))
        elif state.exists:
            state.remove()
        if ready:
            yield pd.DataFrame({by: [key[0]] * len(ready), ts: pd.to_datetime([t for t, _ in ready], unit="us"), unique: [i for _, i in ready], "place": range(at, at + len(ready))})

    out = f"{by} {schema[by].dataType.simpleString()}, {ts} timestamp, {unique} long, place long"
    marked = df.select(by, ts, unique).withWatermark(ts, late)
    return marked.groupBy(by).applyInPandasWithState(run, out, "times array<long>, ids array<long>, at long", "append", GroupStateTimeout.EventTimeTimeout)


def stream_runs(df: DataFrame, keys: list[str], path: str, checkpoint: str):
    """Each micro-batch becomes one sorted run on disk; `merge_stream_runs` weaves them later."""

    def write(batch: DataFrame, number: int) -> None:
        batch.withColumn("run", F.lit(number)).repartitionByRange(*keys).sortWithinPartitions(*keys).write.mode("overwrite").parquet(f"{path}/run={number}")

    return df.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def merge_stream_runs(spark: SparkSession, path: str, keys, tie: list[str]) -> DataFrame:
    """All runs as one total order."""
    return global_rank(spark.read.parquet(path), keys, tie)


def watch_order(df: DataFrame, by: str, ts: str, unique: str) -> DataFrame:
    """(by, rows, violations): rows behind the largest time shipped before them, in running totals.

    `unique` (long) numbers the rows as they were shipped. An exchange brings the rows of several tasks in any order, so
    those of a group and micro-batch are put back into it; the group's two columns are held for that.
    """

    def run(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        top, rows, bad = state.get if state.exists else (-(1 << 62), 0, 0)
        found = [(f[unique].to_numpy(), f[ts].astype("datetime64[us]").astype("int64").to_numpy()) for f in frames]
        shipped, t = (np.concatenate(c) for c in zip(*found, strict=True))
        t = t[np.argsort(shipped, kind="stable")]
        before = np.maximum.accumulate(np.concatenate(([top], t)))
        bad += int((t < before[:-1]).sum())
        rows += len(t)
        top = int(before[-1])
        state.update((top, rows, bad))
        yield pd.DataFrame({by: [key[0]], "rows": [rows], "violations": [bad]})

    out = f"{by} {df.schema[by].dataType.simpleString()}, rows long, violations long"
    return df.select(by, ts, unique).groupBy(by).applyInPandasWithState(run, out, "top long, rows long, bad long", "update", GroupStateTimeout.NoTimeout)
