"""Quality classifier: an interpolated modified Kneser-Ney model of word pairs, trained on trusted text.

Words are runs of letters and digits, lower-cased in ASCII, single marks, and single Han, kana and Hangul characters.
Every word that occurs twice at least in the training text has a number of its own, however many there are; a word
that occurs once or never is one of CLASSES classes by its length, and one word of its class is as likely as another.
What belongs to one word, its hash, its share as a continuation and its backoff weight, is shipped to every task: some
32 bytes a word, which grow with the vocabulary as the pairs do with the corpus.

Counting is sharded: tasks add up the pairs that they read, and all pairs of one first word meet in one shard, where
their counts become one row. The log probability of a text is a sum over its words in which a pair that the model
holds adds log p(w|v) to, and takes log(backoff(v) * p(w)) from, what the two words alone give. So a text's pairs can
be looked up apart: counts of FREQUENT pairs are shipped to every task, a filter of BLOOM bits tells most pairs that
the model lacks, and all others are sent to the shard of their first word, joined with its counts there, and come
back as one sum for each text. Texts themselves are never shuffled.

A document is rejected if its bits per word leave the range between two quantiles of its language: the upper one is
taken over trusted documents outside the training folds, the lower one over all of them, since the model knows those
that it learned from too well. Short texts get a margin that shrinks with the square root of their length, and
quantiles of few documents are widened by the share of their range that falls with the square root of the documents'
number. All trusted documents count, without a sample.

Defined results: null, empty and wordless texts have no perplexity and are rejected; the null language is a language
of its own; languages with fewer than LEAST documents to set quantiles use those of all languages; rows that repeat an
id each have a result; without any trusted documents all texts are kept; trusted ids that are null count for nothing.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fewpass.llm.common import chunks, light, small_side, stage, text_bytes
from fewpass.llm.suffixes import Rolling, _mix

#: Numbers of words: 0 stands before the text, 1 to CLASSES are rare words by length, the others are words. A pair is
#: one number of twice BITS.
CLASSES, BITS = 32, 32
#: Words of training text to a shard, pairs shipped to every task, and bits of the filter of all other pairs.
SHARD, FREQUENT, BLOOM, HASHES = 4_000_000, 1 << 20, 1 << 27, 3
#: Distinct pairs that a task holds before it sends them on, and bytes of one long text taken at once.
HELD, PIECE = 4_000_000, 1 << 20
#: Quantiles of a language between which a document is kept, and the margin in bits for a text of one word.
LOW, HIGH, MARGIN = 0.001, 0.995, 4.0
#: Cells for each bit when quantiles are taken.
CELLS = 1024
#: Documents that a language's quantiles need, and how far its range widens: by WIDEN / sqrt(documents) of itself.
LEAST, WIDEN = 20, 2.0
#: One in FOLDS trusted documents sets the quantiles and does not train.
FOLDS = 5
#: Trusted ids that are broadcast; more are joined by a shuffle.
TRUSTED = 1_000_000

_SPACE, _WORD, _MARK = 0, 1, 2
_KIND = np.full(256, _SPACE, np.uint8)
_KIND[33:127] = _MARK
for _a, _b in ((48, 58), (65, 91), (97, 123), (128, 256)):
    _KIND[_a:_b] = _WORD
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
#: First bytes of kana, Han and Hangul characters in UTF-8.
_ALONE = range(0xE3, 0xEE)


def words(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash of every word of the texts joined in raw, its bytes, the texts' offsets in words)."""
    if len(offsets) == 2 and len(raw) > 2 * PIECE:  # one long text, cut at white space
        parts, at = [], 0
        while at < len(raw):
            stop = min(len(raw), at + PIECE)
            while stop < len(raw) and not (gap := _KIND[raw[stop : stop + PIECE]] == _SPACE).any():
                stop = min(len(raw), stop + PIECE)
            stop = stop + int(gap.argmax()) if stop < len(raw) else stop
            parts.append(words(raw[at:stop], np.array([0, stop - at, stop - at]))[:2])
            at = stop
        whole = [np.concatenate(c) for c in zip(*parts, strict=True)]
        return *whole, np.array([0, len(whole[0])])
    raw = _LOWER[raw]
    kind = _KIND[raw]
    edge = np.zeros(len(raw) + 1, bool)
    edge[offsets] = True
    alone = np.append((raw >= _ALONE[0]) & (raw <= _ALONE[-1]), False)
    before, after = np.concatenate(([0], kind[:-1])), np.concatenate((kind[1:], [0]))
    # a character that stands alone also ends before a letter of another script that follows it
    tail = np.zeros(len(raw) + 1, bool)
    tail[np.minimum(np.flatnonzero(alone) + 3, len(raw))] = True
    begin = np.flatnonzero((kind == _MARK) | ((kind == _WORD) & ((before != _WORD) | edge[:-1] | alone[:-1] | tail[:-1])))
    end = np.flatnonzero((kind == _MARK) | ((kind == _WORD) & ((after != _WORD) | edge[1:] | alone[1:] | tail[1:]))) + 1
    return Rolling(raw)(begin, end), end - begin, np.searchsorted(begin, offsets)


def _read(column, most: int = PIECE) -> Iterator[tuple[int, int, np.ndarray, np.ndarray, np.ndarray]]:
    """(first row, past the last row, *words) of the texts of a column, about `most` bytes at once."""
    raw, offsets = text_bytes(column)
    for a, b in chunks(offsets, most):
        yield a, b, *words(raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])


@dataclass
class Vocabulary:
    """Hashes of the words with numbers of their own, sorted, and how many different rare words each class has."""

    known: np.ndarray
    types: np.ndarray

    def numbers(self, hashes: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        rare = np.clip(sizes, 1, CLASSES)
        if not len(self.known):
            return rare.astype(np.uint32)
        at = np.minimum(np.searchsorted(self.known, hashes), len(self.known) - 1)
        return np.where(self.known[at] == hashes, at + CLASSES + 1, rare).astype(np.uint32)

    def pairs(self, hashes: np.ndarray, sizes: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """(v, w) of every word and the one before it, in one number."""
        own = self.numbers(hashes, sizes)
        first = np.concatenate((np.zeros(1, np.uint32), own[:-1])) if len(own) else own
        starts = offsets[:-1][np.diff(offsets) > 0]
        first[starts] = 0
        return first.astype(np.uint64) << np.uint64(BITS) | own


def _halves(pairs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(v, w) of pairs."""
    return (pairs >> np.uint64(BITS)).astype(np.int64), (pairs & np.uint64((1 << BITS) - 1)).astype(np.int64)


def _packed(pairs: np.ndarray) -> bytes:
    """Pairs byte by byte, low bytes first: the high bytes are mostly zeros and press to nothing."""
    return pairs.astype("<u8").view(np.uint8).reshape(-1, 8).T.tobytes()


def _unpacked(x: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(x, np.uint8).reshape(8, -1).T).view("<u8").ravel()


def _vocabulary(texts: DataFrame) -> tuple[Vocabulary, int]:
    """The vocabulary of some texts and the number of their words. Words are counted in shards; those that occur twice reach the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [(h, n) for _, _, h, n, _ in _read(b.column(0))]
            if found:
                hashes, sizes = (np.concatenate(c) for c in zip(*found, strict=True))
                own, first, count = np.unique(hashes, return_index=True, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(own.view(np.int64)), pa.array(np.minimum(sizes[first], CLASSES).astype(np.int8)), pa.array(count.astype(np.int64))], names=["word", "size", "c"])

    counted = stage(texts.mapInArrow(light(run), "word long, size byte, c long").groupBy("word").agg(F.max("size").alias("size"), F.sum("c").alias("c")), "words")
    top = counted.where("c > 1").select("word", "size").toArrow()
    sizes = {r["size"]: r["types"] for r in counted.groupBy("size").agg(F.count(F.lit(1)).alias("types")).collect()}
    types = np.ones(CLASSES + 1)
    known, count = np.unique(top["size"].to_numpy(), return_counts=True)
    for size, n in sizes.items():
        types[size] = max(1, n - dict(zip(known.tolist(), count.tolist(), strict=True)).get(size, 0))
    total = counted.agg(F.sum("c")).first()[0] or 0
    return Vocabulary(np.sort(top["word"].to_numpy().view(np.uint64)), types), total


def _pair_counts(texts: DataFrame, vocabulary, shards: int) -> DataFrame:
    """(shard, grams, counts): the sorted pairs of each shard and their counts, one row a shard."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray]] = []

        def merged() -> tuple[np.ndarray, np.ndarray]:
            return _added([g for g, _ in held], [c for _, c in held])

        def sent(grams: np.ndarray, counts: np.ndarray) -> Iterator[pa.RecordBatch]:
            own = _shard(grams, shards)
            order = np.argsort(own, kind="stable")
            ends = np.concatenate(([0], np.cumsum(np.bincount(own, minlength=shards))))
            parts = [(k, order[ends[k] : ends[k + 1]]) for k in range(shards) if ends[k + 1] > ends[k]]
            yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in parts], pa.int32()), pa.array([_packed(grams[p]) for _, p in parts], pa.binary()), pa.array([counts[p].tobytes() for _, p in parts], pa.binary())], names=["shard", "grams", "counts"])

        for b in batches:
            for _, _, h, n, offsets in _read(b.column(0)):
                grams, counts = np.unique(vocabulary.value.pairs(h, n, offsets), return_counts=True)
                held.append((grams, counts.astype(np.uint32)))
                if len(held) >= 64:
                    held = [merged()]
                    if len(held[0][0]) > HELD:
                        yield from sent(*held[0])
                        held = []
        if held:
            yield from sent(*merged())

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, rows = None, []

        def done() -> pa.RecordBatch:
            grams, counts = _added([_unpacked(g) for g, _ in rows], [np.frombuffer(c, np.uint32) for _, c in rows])
            return pa.RecordBatch.from_arrays([pa.array([shard], pa.int32()), pa.array([_packed(grams)], pa.binary()), pa.array([counts.tobytes()], pa.binary())], names=["shard", "grams", "counts"])

        for b in batches:
            for k, g, c in zip(*(x.to_pylist() for x in b.columns), strict=True):
                if k != shard:
                    if rows:
                        yield done()
                    shard, rows = k, []
                rows.append((g, c))
        if rows:
            yield done()

    kind = "shard int, grams binary, counts binary"
    return texts.mapInArrow(light(count), kind).repartition(shards, "shard").sortWithinPartitions("shard").mapInArrow(light(merge), kind)


def _added(grams: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    own, where = np.unique(np.concatenate(grams), return_inverse=True)
    return own, np.bincount(where, weights=np.concatenate(counts), minlength=len(own)).astype(np.uint32)


def _shard(grams: np.ndarray, shards: int) -> np.ndarray:
    """All pairs of one first word are in one shard."""
    return (_mix((grams >> np.uint64(BITS)) + np.uint64(1)) % np.uint64(shards)).astype(np.int64)


def _filter_places(grams: np.ndarray, bits: int) -> list[np.ndarray]:
    """Places in a shard's filter of so many bits."""
    return [(_mix(grams * np.uint64(2 * k + 1) + np.uint64(k + 1)) % np.uint64(bits)).astype(np.int64) for k in range(HASHES)]


def discounts(n: list[int]) -> tuple[float, float, float]:
    """The three discounts from the numbers of grams seen once, twice, three and four times; halves where counts give none."""
    if min(n[:3]) <= 0:
        return 0.5, 0.75, 0.75
    y = n[0] / (n[0] + 2 * n[1])
    raw = (1 - 2 * y * n[1] / n[0], 2 - 3 * y * n[2] / n[1], 3 - 4 * y * n[3] / n[2])
    return tuple(min(max(d, 0.05), k - 0.05) for d, k in zip(raw, (1, 2, 3), strict=True))


def _cut(counts: np.ndarray, cuts: tuple[float, float, float]) -> np.ndarray:
    return np.array((0.0, *cuts))[np.minimum(counts, 3).astype(np.int64)]


@dataclass
class Model:
    """What belongs to single words and to the most frequent pairs; `counts` (shard, grams, counts) has all pairs."""

    vocabulary: Vocabulary
    shards: int
    cuts: tuple[float, float, float]
    total: np.ndarray
    backoff: np.ndarray
    share: np.ndarray
    grams: np.ndarray
    gram_counts: np.ndarray
    filters: list[np.ndarray]

    def alone(self, pairs: np.ndarray) -> np.ndarray:
        """log2 of each word's probability if the model lacks the pair."""
        v, w = _halves(pairs)
        rare = np.where(w <= CLASSES, np.log2(self.vocabulary.types[np.minimum(w, CLASSES)]), 0.0)
        return np.log2(self.backoff[v]) + np.log2(self.share[w]) - rare

    def gain(self, pairs: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """What a pair that the model holds so many times adds to that."""
        v, w = _halves(pairs)
        low = self.backoff[v] * self.share[w]
        return np.log2(((counts - _cut(counts, self.cuts)) / self.total[v] + low) / low)

    def asked(self, pairs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(gain of frequent pairs, whether a shard has to be asked): no pair is both."""
        at = np.minimum(np.searchsorted(self.grams, pairs), max(0, len(self.grams) - 1))
        hit = self.grams[at] == pairs if len(self.grams) else np.zeros(len(pairs), bool)
        gains = np.zeros(len(pairs))
        gains[hit] = self.gain(pairs[hit], self.gram_counts[at[hit]])
        maybe, own = ~hit, _shard(pairs, self.shards)
        order = np.argsort(own, kind="stable")
        ends = np.concatenate(([0], np.cumsum(np.bincount(own, minlength=self.shards))))
        for k in range(self.shards):
            part = order[ends[k] : ends[k + 1]]
            if len(part):
                bits = self.filters[k]
                for place in _filter_places(pairs[part], 8 * len(bits)):
                    maybe[part] &= (bits[place >> 3] >> (place & 7).astype(np.uint8)) & 1 > 0
        return gains, maybe


def train(texts: DataFrame, shard: int = SHARD, frequent: int = FREQUENT, bloom: int = BLOOM) -> tuple[Model, DataFrame] | None:
    """The model of some texts and its sharded counts; None without any word. `texts` has the text alone."""
    spark = texts.sparkSession
    vocabulary, total = _vocabulary(texts)
    if not total:
        return None
    shards = -(-total // shard)
    counts = stage(_pair_counts(texts, spark.sparkContext.broadcast(vocabulary), shards), "pairs")

    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for grams, c in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                (v, w), c = _halves(_unpacked(grams)), np.frombuffer(c, np.uint32).astype(np.int64)
                heads = np.concatenate(([0], np.flatnonzero(np.diff(v)) + 1))
                rows = [np.zeros(len(heads), np.int64), v[heads], np.add.reduceat(c, heads), *(np.add.reduceat((c == k).astype(np.int64), heads) for k in (1, 2)), np.add.reduceat((c > 2).astype(np.int64), heads)]
                yield _rows(*rows)
                tails, n = np.unique(w, return_counts=True)
                yield _rows(np.ones(len(tails)), tails, n, *[np.zeros(len(tails))] * 3)
                small = np.bincount(np.minimum(c, 5), minlength=5)[1:5]
                yield _rows(np.full(4, 2), np.arange(1, 5), small, *[np.zeros(4)] * 3)
                size = np.bincount(np.frexp(c.astype(float))[1], minlength=40)
                yield _rows(np.full(len(size), 3), np.arange(len(size)), size, *[np.zeros(len(size))] * 3)

    # two rows a word and 44 others at most
    found = counts.mapInArrow(light(sums), "kind int, k long, a long, b long, c long, d long").groupBy("kind", "k").agg(*(F.sum(x).alias(x) for x in "abcd")).toArrow()
    kind, k, a, b, c, d = (found[x].to_numpy() for x in ("kind", "k", "a", "b", "c", "d"))
    pick = lambda n: (kind == n, k[kind == n])
    once = np.zeros(5, np.int64)
    rows, at = pick(2)
    once[at] = a[rows]
    cuts = discounts(once[1:].tolist())
    numbers = CLASSES + len(vocabulary.known)  # all but the start
    totals, backoff = np.ones(numbers + 1), np.ones(numbers + 1)
    rows, at = pick(0)
    totals[at], backoff[at] = a[rows], (cuts[0] * b[rows] + cuts[1] * c[rows] + cuts[2] * d[rows]) / a[rows]
    rows, at = pick(1)
    tails = np.zeros(numbers + 1, np.int64)
    tails[at] = a[rows]
    own = discounts([int((tails == n).sum()) for n in (1, 2, 3, 4)])
    left = _cut(tails, own)
    share = (tails - left) / tails.sum() + left.sum() / tails.sum() / numbers
    rows, at = pick(3)
    sizes = np.zeros(64, np.int64)
    sizes[at] = a[rows]
    above = np.cumsum(sizes[::-1])[::-1]  # pairs of 2^(k-1) occurrences or more
    least = 1 << (int(np.argmax(above <= frequent)) - 1) if above[0] > frequent else 1
    room = bloom // shards

    def tiers(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k, grams, c in zip(*(x.to_pylist() for x in b.columns), strict=True):
                grams, c = _unpacked(grams), np.frombuffer(c, np.uint32)
                often = c >= least
                flags = np.zeros(max(8, min(room, 16 * int((~often).sum())) // 8 * 8), bool)
                for place in _filter_places(grams[~often], len(flags)):
                    flags[place] = True
                yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), *(pa.array([x], pa.binary()) for x in (_packed(grams[often]), c[often].tobytes(), np.packbits(flags, bitorder="little").tobytes()))], names=["shard", "grams", "counts", "bits"])

    # `frequent` pairs and `bloom` bits at most
    tier = counts.mapInArrow(light(tiers), "shard int, grams binary, counts binary, bits binary").toArrow()
    grams, often = (np.concatenate([load(x) for x in tier[c].to_pylist()]) for c, load in (("grams", _unpacked), ("counts", lambda x: np.frombuffer(x, np.uint32))))
    order = np.argsort(grams)
    filters = [np.zeros(1, np.uint8)] * shards
    for n, x in zip(tier["shard"].to_pylist(), tier["bits"].to_pylist(), strict=True):
        filters[n] = np.frombuffer(x, np.uint8)
    return Model(vocabulary, shards, cuts, totals, backoff, share, grams[order], often[order].astype(np.int64), filters), counts


def _rows(*columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.asarray(columns[0]).astype(np.int32)), *(pa.array(np.asarray(x).astype(np.int64)) for x in columns[1:])], names=["kind", "k", "a", "b", "c", "d"])


def _planes(x: np.ndarray) -> bytes:
    """Numbers of two bytes, low bytes first: sorted ones press well so."""
    return x.astype("<u2").view(np.uint8).reshape(-1, 2).T.tobytes()


def _unplaned(x: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(x, np.uint8).reshape(2, -1).T).view("<u2").ravel().astype(np.int64)


def score(docs: DataFrame, model: Model, counts: DataFrame, id_col: str, text_col: str, lang_col: str) -> DataFrame:
    """(id, lang, th, n, bits): words and bits per word of every row, th a hash of its text; bits is null for wordless texts."""
    shipped = docs.sparkSession.sparkContext.broadcast(model)
    text = F.col(text_col)
    keyed = docs.select(F.col(id_col).alias("id"), F.col(lang_col).cast("string").alias("lang"), F.xxhash64(text).alias("th"), text.alias("text"))
    kind = keyed.schema["id"].dataType.simpleString()
    names = ["batch", "slot", "part", "rows", "grams", "counts", "ids", "langs", "ths", "ns"]
    flow = f"batch long, slot int, part int, rows binary, grams binary, counts binary, ids array<{kind}>, langs array<string>, ths array<long>, ns array<long>"

    def row(types, batch, slot, part, rows=None, grams=None, counts=None, own=(None,) * 4) -> pa.RecordBatch:
        lists = [pa.array([x], pa.list_(t)) for x, t in zip(own, (types, pa.string(), pa.int64(), pa.int64()), strict=True)]
        return pa.RecordBatch.from_arrays([pa.array([batch], pa.int64()), pa.array([slot], pa.int32()), pa.array([part], pa.int32()), *(pa.array([x], pa.binary()) for x in (rows, grams, counts)), *lists], names=names)

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Part 1: a batch of documents with the sums of what is known here; part 2: pairs that a shard has to be asked for."""
        own = shipped.value
        task = TaskContext.get().partitionId() << 32
        for at, b in enumerate(batches):
            n, total, asked = np.zeros(b.num_rows, np.int64), np.zeros(b.num_rows), []
            for lo, hi, h, size, offsets in _read(b.column(3)):
                pairs = own.vocabulary.pairs(h, size, offsets)
                each = np.diff(offsets)
                doc = np.repeat(np.arange(lo, hi), each)
                gains, open_ones = own.asked(pairs)
                n[lo:hi] = each
                total += np.bincount(doc, weights=own.alone(pairs) + gains, minlength=b.num_rows)
                asked.append((doc[open_ones], pairs[open_ones]))
            yield row(b.schema.field(0).type, task + at, at % own.shards, 1, counts=total.tobytes(), own=(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), n.tolist()))
            doc, pairs = (np.concatenate(c) for c in zip(*asked, strict=True)) if asked else (n[:0], np.zeros(0, np.uint64))
            where = _shard(pairs, own.shards)
            order = np.argsort(where, kind="stable")
            ends = np.concatenate(([0], np.cumsum(np.bincount(where, minlength=own.shards))))
            for k in np.flatnonzero(np.diff(ends)).tolist():
                part = order[ends[k] : ends[k + 1]]
                yield row(b.schema.field(0).type, task + at, k, 2, _planes(doc[part]), _packed(pairs[part]))

    def answer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Part 0 is a shard's counts, which stand before all that asks for them."""
        own, slot, grams, held = shipped.value, None, None, None
        for b in batches:
            for i in range(b.num_rows):
                part = b.column(2)[i].as_py()
                if part == 0:
                    slot = b.column(1)[i].as_py()
                    grams, held = _unpacked(b.column(4)[i].as_py()), np.frombuffer(b.column(5)[i].as_py(), np.uint32)
                elif part == 1:
                    yield b.slice(i, 1)
                elif slot == b.column(1)[i].as_py() and len(grams):
                    rows, pairs = _unplaned(b.column(3)[i].as_py()), _unpacked(b.column(4)[i].as_py())
                    at = np.minimum(np.searchsorted(grams, pairs), len(grams) - 1)
                    hit = grams[at] == pairs
                    if hit.any():
                        docs_hit, where = np.unique(rows[hit], return_inverse=True)
                        gains = np.bincount(where, weights=own.gain(pairs[hit], held[at[hit]].astype(np.int64)))
                        yield row(b.schema.field(6).type.value_type, b.column(0)[i].as_py(), slot, 2, _planes(docs_hit), counts=gains.tobytes())

    def add(own: pa.Table) -> pa.Table:
        head = own["part"].to_pylist().index(1)
        total = np.frombuffer(own["counts"][head].as_py(), float).copy()
        for i, part in enumerate(own["part"].to_pylist()):
            if part == 2:
                np.add.at(total, _unplaned(own["rows"][i].as_py()), np.frombuffer(own["counts"][i].as_py(), float))
        n = np.array(own["ns"][head].as_py(), np.int64)
        lists = {c: pa.array(own[x][head].as_py(), own[x].type.value_type) for c, x in (("id", "ids"), ("lang", "langs"), ("th", "ths"))}
        return pa.table(lists | {"n": pa.array(n), "bits": pa.array(np.where(n > 0, -total / np.maximum(n, 1), np.nan), from_pandas=True)})

    table = counts.select(F.lit(-1).cast("long").alias("batch"), F.col("shard").alias("slot"), F.lit(0).alias("part"), F.lit(None).cast("binary").alias("rows"), "grams", "counts", *(F.lit(None).cast(t).alias(c) for c, t in (("ids", f"array<{kind}>"), ("langs", "array<string>"), ("ths", "array<long>"), ("ns", "array<long>"))))
    sent = table.unionByName(keyed.mapInArrow(light(ask), flow))
    answered = sent.repartition(model.shards, "slot").sortWithinPartitions("slot", "part").mapInArrow(light(answer), flow)
    return answered.groupBy("batch").applyInArrow(add, f"id {kind}, lang string, th long, n long, bits double")


def judge(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", low: float = LOW, high: float = HIGH, margin: float = MARGIN, **options) -> DataFrame:
    """One row per document: id, lang, n_words, perplexity, low_bits, high_bits, keep, text_hash. `labels`: id and quality (1: trusted); options go to train."""
    trusted = labels.where("quality = 1").select(F.col(id_col).alias("id")).where("id is not null").distinct()
    fold = F.pmod(F.crc32(F.col("id").cast("string").cast("binary")), F.lit(FOLDS)) == 0
    count = trusted.count()
    texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    made = train(texts.join(small_side(trusted.where(~fold), count, TRUSTED), "id").select("text"), **options)
    if made is None:
        nothing = {"n_words": "long", "perplexity": "double", "low_bits": "double", "high_bits": "double"}
        return docs.select(F.col(id_col), F.col(lang_col).alias("lang"), *(F.lit(None).cast(t).alias(c) for c, t in nothing.items()), F.lit(True).alias("keep"), F.xxhash64(text_col).alias("text_hash"))
    scores = stage(score(docs, *made, id_col, text_col, lang_col), "scores")
    cell = (F.round(F.col("bits") * CELLS) / CELLS).alias("cell")  # a bounded number of values, so exact quantiles stay small
    clean = scores.where("bits is not null").join(small_side(trusted.select("id", fold.alias("apart")), count, TRUSTED), "id").select("lang", "apart", cell)
    apart = "filter (where apart)"
    wide = F.expr(f"(percentile(cell, {high}) {apart} - percentile(cell, {low}) {apart}) * {WIDEN} / sqrt(greatest(count_if(apart), 1))")
    both = [(F.percentile("cell", F.lit(low)) - wide).alias("low_bits"), (F.expr(f"percentile(cell, {high}) {apart}") + wide).alias("high_bits")]
    every = clean.agg(*both).first()
    ranges = stage(clean.groupBy("lang").agg(*both, F.count_if("apart").alias("n")).where(F.col("n") >= LEAST).drop("n"), "ranges")
    joined = scores.alias("s").join(small_side(ranges, ranges.count()).alias("r"), F.col("s.lang").eqNullSafe(F.col("r.lang")), "left")
    edge = [F.coalesce(F.col(f"r.{name}"), F.lit(every[name]), F.lit(other)).alias(name) for name, other in (("low_bits", 0.0), ("high_bits", math.inf))]
    out = joined.select("s.id", "s.lang", "th", "n", "bits", *edge)
    slack = F.lit(margin) / F.sqrt(F.greatest("n", F.lit(1)))
    keep = F.coalesce(F.col("bits").between(F.col("low_bits") - slack, F.col("high_bits") + slack), F.lit(False))
    return out.select(F.col("id").alias(id_col), "lang", F.col("n").alias("n_words"), F.pow(F.lit(2.0), "bits").alias("perplexity"), "low_bits", "high_bits", keep.alias("keep"), F.col("th").alias("text_hash"))


def keep_good(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", **options) -> DataFrame:
    """The documents that the classifier keeps, with all their columns. Rows are judged by id, language and text, nulls included."""
    judged = judge(docs, labels, id_col, text_col, lang_col, **options)
    gone = stage(judged.where("not keep").select(F.col(id_col).alias("__gone"), F.col("lang").alias("__lang"), F.col("text_hash").alias("__hash")).distinct(), "rejected")
    match = docs[id_col].eqNullSafe(gone["__gone"]) & docs[lang_col].cast("string").eqNullSafe(gone["__lang"]) & (F.xxhash64(docs[text_col]) == gone["__hash"])
    return docs.join(small_side(gone, gone.count()), match, "left_anti")
