"""Approximate nearest neighbours by a hash-prefix forest, for the largest inner product.

A vector's hash in a tree is a long string of sign bits of random projections. A tree is the array of all vectors
sorted by these strings, so vectors that share a prefix stand together. There is one forest for the whole table: its
index is written once, and every tree is cut along its trie into cells, the longest prefixes that hold at most `cell`
vectors. Counts of short prefixes, a table of fixed size, tell every query what each prefix holds.

A query descends in each tree to the longest prefix with which all trees together give it `first` candidates and meets
the cells of these prefixes. Its k-th best score tells how likely one bit agrees with a vector as near, p; it then
ascends in all trees in step to the prefix length x at which such a vector has been met with the wanted probability,
(1 - p^x)^trees <= miss, and meets the cells that the shorter prefixes add. Near data stop after the descent; data
without structure have to go almost to the root. Cells and the queries that meet in one task are bounded by count.

Vectors of unequal lengths are put on one sphere for hashing by an added component (the largest length decides), which
keeps the order of inner products; scores are inner products of the vectors as given. Equal vectors are one entry with
its smallest ids, and a query vector is searched once for all its ids.

Defined results: vectors null, empty, zero, of another length than most, or with null or non-finite parts take no
part; ids null take no part; ties go to smaller ids; a repeated (id, vector) row counts once; fewer candidates than
k give them all.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from fewpass.llm.common import light, small_side, stage

#: Trees, bits of a hash, chance of missing the last of the k nearest that the ascent accepts, and the seed.
TREES, BITS, MISS, SEED = 8, 48, 0.1, 7
#: Vectors in a cell, candidates of the descent, queries that meet a cell in one task, and bits of the counted prefixes.
CELL, FIRST, ASKS, DEPTH = 4096, 512, 4096, 16
#: Query vectors scored at once inside a task.
ROWS = 512


@dataclass
class Sphere:
    """How vectors are hashed: their width and type, the largest length, and the projections that the seed gives."""

    width: int
    kind: str
    largest: float
    trees: int
    bits: int
    seed: int

    def array(self, column) -> np.ndarray:
        return np.frombuffer(b"".join(column.to_pylist()), self.kind).reshape(-1, self.width).astype(float)

    def codes(self, x: np.ndarray, query: bool = False) -> np.ndarray:
        """One hash for each tree; queries get no added component."""
        lift = np.zeros(len(x)) if query else np.sqrt(np.maximum(0, self.largest**2 - (x**2).sum(axis=1)))
        planes = np.random.default_rng(self.seed).standard_normal((self.width + 1, self.trees * self.bits))
        signs = ((x @ planes[:-1] + lift[:, None] * planes[-1]) > 0).reshape(len(x), self.trees, self.bits)
        packed = np.packbits(signs, axis=2)
        whole = np.zeros((len(x), self.trees, 8), np.uint8)
        whole[:, :, 8 - packed.shape[2] :] = packed
        return whole.view(">i8")[:, :, 0].astype(np.int64) >> (-self.bits % 8)


class Cells:
    """Where the trees are cut: cells of all trees, and the counts of prefixes of `depth` bits that the ascent reads."""

    def __init__(self, counts: np.ndarray, bits: int, cell: int):
        trees, self.bits = len(counts), bits
        self.depth = counts.shape[1].bit_length() - 1
        self.before = np.concatenate((np.zeros((trees, 1), np.int64), np.cumsum(counts, axis=1)), axis=1)
        self.starts, self.first, self.parts = [], [], []
        rooms = 0
        for own in counts:
            starts, live = [], np.zeros(1, np.int64)
            for length in range(self.depth + 1):
                size = own.reshape(1 << length, -1).sum(axis=1)[live]
                done = (size <= cell) | (length == self.depth)
                starts += (live[done] << (self.depth - length)).tolist()
                live = np.sort(np.concatenate((live[~done] * 2, live[~done] * 2 + 1)))
            starts = np.sort(np.array(starts, np.int64))
            size = np.diff(np.append(np.concatenate(([0], np.cumsum(own)))[starts], own.sum()))
            parts = np.maximum(1, -(-size // cell))  # a cell that the counted prefixes cannot cut further
            self.starts.append(starts)
            self.parts.append(parts)
            self.first.append(rooms + np.cumsum(parts) - parts)
            rooms += int(parts.sum())

    def heads(self, codes: np.ndarray) -> np.ndarray:
        return codes >> (self.bits - self.depth)

    def room(self, codes: np.ndarray, tree: int, lead: np.ndarray) -> np.ndarray:
        """The room, a cell or a part of one, in which an entry stands in a tree."""
        at = np.searchsorted(self.starts[tree], self.heads(codes)[:, tree], "right") - 1
        return self.first[tree][at] + lead % self.parts[tree][at]

    def descend(self, codes: np.ndarray, first: int) -> np.ndarray:
        """For each query the longest prefix with `first` candidates in all trees together."""
        heads, length = self.heads(codes), np.zeros(len(codes), np.int64)
        for x in range(1, self.depth + 1):
            low = heads >> (self.depth - x) << (self.depth - x)
            held = sum(self.before[t][low[:, t] + (1 << (self.depth - x))] - self.before[t][low[:, t]] for t in range(heads.shape[1]))
            length[held >= first] = x
        return length

    def ascend(self, cosine: np.ndarray, miss: float, trees: int) -> np.ndarray:
        """The prefix length at which a vector with this cosine is missed by all trees with probability `miss`."""
        agree = np.clip(1 - np.arccos(np.clip(cosine, -1, 1)) / np.pi, 1e-9, 1 - 1e-12)
        return np.clip(np.floor(np.log(1 - miss ** (1 / trees)) / np.log(agree)), 0, self.depth).astype(np.int64)

    def rooms(self, codes: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(query number, room) of all rooms under the queries' prefixes of these lengths."""
        heads, owners, rooms = self.heads(codes), [], []
        shift = self.depth - length
        for t in range(heads.shape[1]):
            low = heads[:, t] >> shift << shift
            a = np.searchsorted(self.starts[t], low, "right") - 1
            b = np.searchsorted(self.starts[t], low + (np.int64(1) << shift) - 1, "right") - 1
            lo, n = self.first[t][a], self.first[t][b] + self.parts[t][b] - self.first[t][a]
            owners.append(np.repeat(np.arange(len(codes)), n))
            rooms.append(np.repeat(lo - np.cumsum(n) + n, n) + np.arange(n.sum()))
        return np.concatenate(owners), np.concatenate(rooms)


def _read(vectors: DataFrame, id_col: str, vector_col: str) -> tuple[DataFrame, str]:
    """(id, vec, width, square) of the vectors that take part, as bytes of their own type, and that type."""
    own = vectors.schema[vector_col].dataType.elementType
    kind = "float32" if isinstance(own, T.FloatType) else "float64"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            column = b.column(1)
            at = column.offsets.to_numpy()
            x = column.values.to_numpy(zero_copy_only=False).astype(kind, copy=False)
            count = lambda flags: np.diff(np.concatenate(([0], np.cumsum(flags)))[at])  # noqa: B023, E731
            good = column.is_valid().to_numpy(zero_copy_only=False) & b.column(0).is_valid().to_numpy(zero_copy_only=False)
            good &= (np.diff(at) > 0) & (count(~np.isfinite(x)) == 0) & (count(x != 0) > 0)
            rows = [x[at[i] : at[i + 1]] for i in np.flatnonzero(good)]
            columns = [b.column(0).filter(pa.array(good)), pa.array([r.tobytes() for r in rows], pa.binary()), pa.array([len(r) for r in rows], pa.int32()), pa.array([float((r.astype(float) ** 2).sum()) for r in rows], pa.float64())]
            yield pa.RecordBatch.from_arrays(columns, names=["id", "vec", "width", "square"])

    return vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).alias("vector")).mapInArrow(light(run), "id long, vec binary, width int, square double"), kind


def _hashed(entries: DataFrame, sphere: Sphere) -> DataFrame:
    """entries with their codes, one for each tree."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            codes = sphere.codes(sphere.array(b.column(0)))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(codes.tolist(), pa.list_(pa.int64()))], names=["vec", "ids", "lead", "codes"])

    return entries.select("vec", "ids", "lead").mapInArrow(light(run), "vec binary, ids array<long>, lead long, codes array<long>")


def _codes(column, trees: int) -> np.ndarray:
    return column.flatten().to_numpy().reshape(-1, trees)


def _cells(entries: DataFrame, n: int, sphere: Sphere, cell: int, most: int) -> Cells:
    """The cells, from counts of prefixes whose number is bounded by trees * 2^most."""
    depth = min(most, sphere.bits, max(0, (n // cell).bit_length() + 2))
    heads = entries.select(F.posexplode("codes").alias("tree", "code")).groupBy("tree", F.shiftright("code", sphere.bits - depth).alias("head")).agg(F.count(F.lit(1)).alias("n")).toArrow()
    counts = np.zeros((sphere.trees, 1 << depth), np.int64)
    counts[heads["tree"].to_numpy(), heads["head"].to_numpy()] = heads["n"].to_numpy()
    return Cells(counts, sphere.bits, cell)


def _index(entries: DataFrame, cells, trees: int) -> DataFrame:
    """(room, lead, vec): every vector once in each tree, in the room where its hash stands."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            codes, lead = _codes(b.column(2), trees), b.column(1).to_numpy()
            for t in range(trees):
                yield pa.RecordBatch.from_arrays([pa.array(cells.value.room(codes, t, lead)), b.column(1), b.column(0)], names=["room", "lead", "vec"])

    return entries.select("vec", "lead", "codes").mapInArrow(light(run), "room long, lead long, vec binary")


def _asked(queries: DataFrame, cells, sphere: Sphere, first: int, miss: float, again: bool) -> DataFrame:
    """(room, lead, vec, floor): the rooms that each query meets: those of its descent, or those that its ascent adds."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = cells.value
        for b in batches:
            x, floor = sphere.array(b.column(0)), b.column(2).to_numpy(zero_copy_only=False).astype(float)
            codes = sphere.codes(x, query=True)
            deep = own.descend(codes, first)
            who, rooms = own.rooms(codes, deep)
            if again:
                cosine = floor / (np.sqrt((x**2).sum(axis=1)) * sphere.largest)
                wanted = np.where(np.isnan(floor), 0, own.ascend(np.nan_to_num(cosine), miss, sphere.trees))
                more, others = own.rooms(codes, np.minimum(deep, wanted))
                base = np.int64(max(rooms.max(initial=0), others.max(initial=0)) + 1)
                new = ~np.isin(more * base + others, who * base + rooms)
                who, rooms = more[new], others[new]
            take = pa.array(who)
            yield pa.RecordBatch.from_arrays([pa.array(rooms), b.column(1).take(take), b.column(0).take(take), pa.array(floor[who], pa.float64(), from_pandas=True)], names=["room", "lead", "vec", "floor"])

    return queries.select("vec", "lead", "floor").mapInArrow(light(run), "room long, lead long, vec binary, floor double")


def _meet(index: DataFrame, asks: DataFrame, sphere: Sphere, k: int, most: int) -> DataFrame:
    """(query, lead, score): the best k entries that each query has met in a room, if they reach its floor."""
    asks = stage(asks, "asks")
    wanted = stage(asks.groupBy("room").agg(F.ceil(F.count(F.lit(1)) / most).cast("int").alias("blocks")), "rooms")
    wanted = small_side(wanted, wanted.count())
    left = index.join(wanted, "room").select("room", F.explode(F.expr("sequence(0, blocks - 1)")).alias("block"), "lead", "vec")
    right = asks.join(wanted, "room").select("room", F.pmod(F.xxhash64("lead"), F.col("blocks").cast("long")).cast("int").alias("block"), "lead", "vec", "floor")

    def run(entries: pa.Table, asked: pa.Table) -> pa.Table:
        found = []
        if entries.num_rows and asked.num_rows:
            x, q = sphere.array(entries["vec"]), sphere.array(asked["vec"])
            lead, floor = entries["lead"].to_numpy(), np.nan_to_num(asked["floor"].to_numpy().astype(float), nan=-np.inf)
            slack = 1e-9 * sphere.largest * np.sqrt((q**2).sum(axis=1))
            for a in range(0, len(q), ROWS):
                near = q[a : a + ROWS] @ x.T
                edge = floor[a : a + ROWS]
                if len(x) > k and np.isneginf(edge).any():
                    edge = np.maximum(edge, np.partition(near, len(x) - k, axis=1)[:, len(x) - k])
                who, hit = np.nonzero(near >= (edge - slack[a : a + ROWS])[:, None])
                exact = (x[hit] * q[a + who]).sum(axis=1)
                order = np.lexsort((lead[hit], -exact, who))
                who, hit, exact = who[order], hit[order], exact[order]
                keep = np.arange(len(who)) - np.searchsorted(who, who) < k
                found.append((a + who[keep], lead[hit[keep]], exact[keep]))
        who, lead, score = (np.concatenate(c) for c in zip(*found, strict=True)) if found else (np.zeros(0, int), np.zeros(0, int), np.zeros(0))
        return pa.table({"query": asked["lead"].take(pa.array(who)), "lead": pa.array(lead, pa.int64()), "score": pa.array(score, pa.float64())})

    return left.groupBy("room", "block").cogroup(right.groupBy("room", "block")).applyInArrow(run, "query long, lead long, score double")


def _best(found: DataFrame, k: int) -> DataFrame:
    """(query, best): the k nearest entries, ties to the smaller lead."""
    one = F.struct((-F.col("score")).alias("far"), "lead")
    return found.groupBy("query").agg(F.slice(F.array_sort(F.collect_set(one)), 1, k).alias("best"))


def nearest(vectors: DataFrame, k: int = 20, every: int = 20, id_col: str = "vec_id", vector_col: str = "embedding", trees: int = TREES, bits: int = BITS, miss: float = MISS, seed: int = SEED, cell: int = CELL, first: int = FIRST, asks: int = ASKS, depth: int = DEPTH) -> DataFrame:
    """query_id, rank, vec_id, score: for each row whose id is divisible by `every`, its k nearest other rows."""
    spark = vectors.sparkSession
    clean, kind = _read(vectors, id_col, vector_col)
    widths = clean.groupBy("width").agg(F.count(F.lit(1)).alias("n"), F.max("square").alias("square")).orderBy(F.desc("n"), "width").first()
    if widths is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    sphere = Sphere(widths["width"], kind, float(np.sqrt(widths["square"])), trees, bits, seed)
    clean = clean.where(F.col("width") == sphere.width).select("vec", "id")
    # equal vectors are one entry; no result needs more of its ids than the k + 1 smallest, which each task cuts before the shuffle
    place = F.row_number().over(Window.partitionBy("vec").orderBy("id"))
    few = clean.distinct().withColumn("place", place).where(F.col("place") <= k + 1)
    entries = few.groupBy("vec").agg(F.array_sort(F.collect_list("id")).alias("ids")).withColumn("lead", F.element_at("ids", 1))
    entries = stage(_hashed(entries, sphere), "entries")
    cells = spark.sparkContext.broadcast(_cells(entries, entries.count(), sphere, cell, depth))
    index = stage(_index(entries, cells, trees), "index")

    names = clean.where(F.pmod("id", F.lit(every)) == 0).distinct().join(entries.select("vec", "lead"), "vec").select(F.col("id").alias("query_id"), "lead")
    names = stage(names, "names")
    queries = entries.select("vec", "lead").join(names.select("lead").distinct(), "lead", "left_semi")
    descent = _meet(index, _asked(queries.withColumn("floor", F.lit(None).cast("double")), cells, sphere, first, miss, again=False), sphere, k + 1, asks)
    descent = stage(_best(descent, k + 1), "descent")
    floors = descent.select(F.col("query").alias("lead"), F.when(F.size("best") > k, -F.element_at("best", -1)["far"]).alias("floor"))
    ascent = _meet(index, _asked(queries.join(floors, "lead", "left"), cells, sphere, first, miss, again=True), sphere, k + 1, asks)
    before = descent.select("query", F.explode("best").alias("one")).select("query", "one.lead", (-F.col("one.far")).alias("score"))
    best = stage(_best(before.unionByName(ascent), k + 1), "best")

    # entries back to ids: k + 1 pairs are enough, since a query leaves out its own id alone
    shared = stage(entries.where(F.size("ids") > 1).select("lead", "ids"), "shared")
    each = best.select("query", F.explode("best").alias("one")).select("query", "one.far", "one.lead").join(small_side(shared, shared.count()), "lead", "left")
    each = each.select("query", "far", F.explode(F.coalesce("ids", F.array("lead"))).alias("vec_id"))
    pairs = each.groupBy("query").agg(F.slice(F.array_sort(F.collect_list(F.struct("far", "vec_id"))), 1, k + 1).alias("pairs"))
    out = names.join(pairs, names["lead"] == pairs["query"]).select("query_id", F.expr(f"slice(filter(pairs, x -> x.vec_id <> query_id), 1, {k})").alias("pairs"))
    out = out.select("query_id", F.posexplode("pairs").alias("at", "one"))
    return out.select("query_id", (F.col("at") + 1).cast("int").alias("rank"), F.col("one.vec_id").alias("vec_id"), (-F.col("one.far")).alias("score"))
