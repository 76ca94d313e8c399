"""What the training-data operators share: staging, table reading and byte views of Arrow text."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows that a worker turns into Python objects at once.
SLICE_ROWS = 1024
#: Bytes of text that a worker turns into wide arrays at once.
CHUNK_BYTES = 1 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir where the cluster names one.

    Only where it is unset, as in tests on one machine, a temporary folder is made and kept for the session.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    kept = getattr(shared_folder, "own", None)
    if kept is None:
        kept = shared_folder.own = "file://" + tempfile.mkdtemp(prefix="fewpass-")
    return kept


_staged: list[list[str]] = []


def stage(df: DataFrame, name: str) -> DataFrame:
    """Write df to the shared folder and read it back: lineage ends there and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    for own in _staged[-1:]:
        own.append(path)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


@contextlib.contextmanager
def swept(spark: SparkSession) -> Iterator[None]:
    """Delete on leaving what stage() has written inside; no DataFrame made inside may be read after that."""
    _staged.append([])
    try:
        yield
    finally:
        remove(spark, _staged.pop())


def remove(spark: SparkSession, paths: list[str]) -> None:
    for x in paths:
        path = spark._jvm.org.apache.hadoop.fs.Path(x)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


class Filter:
    """Which numbers a column may hold: a filter of a fixed number of bits, cut in segments that are made apart.

    It never leaves out a number of the column. The more numbers there are for its bits, the more others it lets pass.
    """

    def __init__(self, column: DataFrame, bits: int = 1 << 27, segments: int = 16, hashes: int = 3):
        self.segments, self.hashes, room = segments, hashes, bits // segments // 8 * 8
        name = column.columns[0]

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            flags: dict[int, np.ndarray] = {}
            for b in batches:
                own = b.column(0).drop_null().to_numpy()
                for k in np.unique(own % segments).tolist():
                    flags.setdefault(k, np.zeros(room, bool))
                    for place in self._places(own[own % segments == k], room):
                        flags[k][place] = True
            for k, x in flags.items():
                yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([np.packbits(x, bitorder="little").tobytes()], pa.binary())], names=["k", "bits"])

        dealt = column.repartition(segments, F.pmod(F.col(name), F.lit(segments)))
        found = dealt.mapInArrow(run, "k int, bits binary").toArrow()  # `bits` bits at most
        self.bits = [np.zeros(1, np.uint8)] * segments
        for k, x in zip(found["k"].to_pylist(), found["bits"].to_pylist(), strict=True):
            self.bits[k] = np.frombuffer(x, np.uint8)

    def _places(self, x: np.ndarray, room: int) -> list[np.ndarray]:
        out = []
        for k in range(self.hashes):
            h = (x.view(np.uint64) + np.uint64(k + 1)) * np.uint64(0x9E3779B97F4A7C15)
            h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
            out.append(((h ^ (h >> np.uint64(32))) % np.uint64(room)).astype(np.int64))
        return out

    def __call__(self, x: np.ndarray) -> np.ndarray:
        """Whether each number may be in the column."""
        out = np.ones(len(x), bool)
        own = x % self.segments
        for k in np.unique(own).tolist():
            part = np.flatnonzero(own == k)
            for place in self._places(x[part], 8 * len(self.bits[k])):
                out[part] &= (self.bits[k][place >> 3] >> (place & 7).astype(np.uint8)) & 1 > 0
        return out


def small_side(df: DataFrame, rows: int, bound: int = 100_000) -> DataFrame:
    """Mark df for broadcast when its counted rows stay under the bound; else leave the join to a shuffle."""
    return F.broadcast(df) if rows <= bound else df


def text_bytes(column: pa.ChunkedArray | pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a text column, without copies where Arrow allows; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string()) if not pa.types.is_large_string(column.type) else column
    if column.null_count:
        column = column.fill_null("")
    n = len(column)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, np.int64)[column.offset : column.offset + n + 1]
    whole = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return whole[offsets[0] : offsets[-1]], offsets - offsets[0]


def chunks(offsets: np.ndarray, most: int = CHUNK_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges [a, b) of about `most` bytes each; a longer row makes a range of its own."""
    a, n = 0, len(offsets) - 1
    while a < n:
        b = int(np.searchsorted(offsets, offsets[a] + most, "right")) - 1
        b = min(n, max(b, a + 1))
        yield a, b
        a = b


def strings(column) -> list[str]:
    """Python strings of a text column; null counts as empty."""
    return [x or "" for x in column.to_pylist()]


def light(run: Callable) -> Callable:
    """Wrap a mapInArrow function: it gets short batches, and what it has freed goes back to the system when it ends.

    Workers are reused, so what one keeps would lie beside every later stage's memory.
    """

    def wrapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(b.slice(at, SLICE_ROWS) for b in batches for at in range(0, max(1, b.num_rows), SLICE_ROWS))
        rest()

    return wrapped


def rest() -> None:
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library has nothing to trim
        pass
