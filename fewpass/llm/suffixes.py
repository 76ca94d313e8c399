"""Suffix-array dedup: remove every byte covered by a long string that also starts elsewhere.

A window is a string of `match` bytes. Each window chooses its anchor: the place of the leftmost smallest hash among
the `gram`-byte strings inside it. Equal windows choose alike, so only windows around anchors with equal grams can
be equal, and one sampled suffix for every anchor stands for all windows that chose it (its context).

1. Map: anchors with the hash of their gram and of their whole context. Grams seen once have no repeats.
2. Contexts seen twice or more are repeats in full; this settles the inside of all copies by counting alone.
3. The rest, contexts that share a gram with a different context (the rims of copies and passages), are dealt by
   gram. In each shard they enter a logarithmic index family: every batch gets suffix arrays (to the right of the
   anchor, and reversed to the left), equal-sized levels are merge-scanned and merged, and at the end the remaining
   levels are closed into one. A window reaching d bytes to the left repeats iff two entries agree on d bytes in the
   left array and on match - d bytes in the right one, which the arrays' common prefixes tell for all entries at once.
4. Grams with more than `hot` different contexts would overfill a shard; their windows are counted by hash instead,
   with partial sums before the shuffle. Nothing is dropped.

Passages are found beside the bytes to remove: a window is then `passage` words, its gram PASSAGE_GRAM words and its
letters are the words' hashes, and all steps are the same. They tell of passages too short for a window of bytes, and
nothing is removed for them.

Defined results: null counts as empty; texts shorter than a window keep all bytes; matches never cross texts; two
rows with equal id and text are two occurrences; bytes are those of the UTF-8 form; words are what stands between
ASCII white space, as they are written.
"""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fewpass.llm.common import chunks, light, remove, stage, text_bytes

MATCH, GRAM, HOT, BATCH = 400, 64, 16_384, 2048
#: Words of a passage, of which over 50 count, and of its gram.
PASSAGE, PASSAGE_GRAM = 51, 8
#: Entries of a shard of the index family, about a kilobyte each.
SHARD = 50_000
#: Kinds of windows, and the bytes of one letter.
BYTES, WORDS, UNIT = 0, 1, (1, 8)
#: Window starts that are hashed at once; longer texts are taken in pieces.
PIECE, PLACE_BITS = 1 << 20, 24

_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_INVERSE = np.uint64(pow(int(_BASE), -1, 1 << 64))
_LETTERS = np.random.default_rng(20240229).integers(1, 1 << 63, 256, dtype=np.uint64)
_POWERS: dict[str, np.ndarray] = {}
_SPACE = np.zeros(256, bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS.get("up", ())) < n:
        for name, base in (("up", _BASE), ("down", _INVERSE)):
            _POWERS[name] = np.concatenate((np.ones(1, np.uint64), np.multiply.accumulate(np.full(n, base, np.uint64))))
    return _POWERS["up"][:n], _POWERS["down"][:n]


def _mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(31))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(29)
    h *= np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(32))


class Rolling:
    """Hashes of any substring of some bytes, or of some 64-bit letters, equal for equal substrings."""

    def __init__(self, raw: np.ndarray):
        up, self.down = _powers(len(raw) + 1)
        letters = _LETTERS[raw] if raw.dtype == np.uint8 else raw
        self.sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum(letters * up[: len(raw)], dtype=np.uint64)))

    def __call__(self, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        return _mix((self.sums[stop] - self.sums[start]) * self.down[start] + (stop - start).astype(np.uint64))


def _window_least(x: np.ndarray, w: int) -> np.ndarray:
    """Least value of every run of w values."""
    n = len(x) - w + 1
    padded = np.concatenate((x, np.full(-len(x) % w, np.iinfo(np.uint64).max, np.uint64))).reshape(-1, w)
    ahead = np.minimum.accumulate(padded, axis=1).ravel()
    behind = np.minimum.accumulate(padded[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[:n], ahead[w - 1 : w - 1 + n])


def other(raw: np.ndarray) -> np.ndarray:
    """The same string in other letters, for a second hash of its own."""
    return 255 - raw if raw.dtype == np.uint8 else _mix(raw + np.uint64(1))


def anchors(raw: np.ndarray, offsets: np.ndarray, match: int, gram: int) -> tuple[np.ndarray, ...]:
    """For texts joined in raw, bytes or words: (text number, anchor, first window, last window, gram hash, two context hashes); places count from the text's start.

    The texts of one call take up PIECE letters or so; a single longer one is cut by window starts.
    """
    if len(raw) < match:
        return (np.zeros(0, np.int64),) * 4 + (np.zeros(0, np.uint64),) * 3
    roll = Rolling(raw)
    places = np.arange(len(raw) - gram + 1)
    grams = roll(places, places + gram)
    bits = np.uint64(PLACE_BITS)  # the same for all calls: which of two grams is smaller must not depend on the call
    keyed = (grams >> bits << bits) | places.astype(np.uint64)
    least = _window_least(keyed, match - gram + 1) & np.uint64((1 << PLACE_BITS) - 1)
    text = np.searchsorted(offsets, np.arange(len(least)), "right") - 1
    good = np.arange(len(least)) + match <= offsets[text + 1]
    starts = np.flatnonzero(good)
    if not len(starts):
        return (np.zeros(0, np.int64),) * 4 + (np.zeros(0, np.uint64),) * 3
    own, chosen = text[starts], least[starts].astype(np.int64)
    new = np.flatnonzero(np.concatenate(([True], (chosen[1:] != chosen[:-1]) | (own[1:] != own[:-1]))))
    last = np.concatenate((new[1:], [len(starts)])) - 1
    lo, hi, a, t = starts[new], starts[last], chosen[new], own[new]
    context = _mix(roll(lo, hi + match) ^ _mix((a - lo).astype(np.uint64)))
    base = offsets[t]
    return t, a - base, lo - base, hi - base, grams[a], context, Rolling(other(raw))(lo, hi + match)


def _pieces(offsets: np.ndarray, match: int) -> Iterator[tuple[int, int, int, int]]:
    """(first text, past the last text, first letter, past the last letter): many texts, or a piece of one long text."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = int(np.searchsorted(offsets, offsets[i] + PIECE, "right")) - 1
        if j > i:
            yield i, min(j, n), int(offsets[i]), int(offsets[min(j, n)])
            i = min(j, n)
        else:
            for at in range(int(offsets[i]), max(int(offsets[i + 1]) - match + 1, int(offsets[i]) + 1), PIECE):
                yield i, i + 1, at, min(int(offsets[i + 1]), at + PIECE + match - 1)
            i += 1


def words(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hashes of the words of all texts joined in raw, their offsets); a single long text is taken in pieces."""
    if len(offsets) == 2 and len(raw) > 2 * PIECE:
        parts, at = [], 0
        while at < len(raw):
            stop = min(len(raw), at + PIECE)
            while stop < len(raw) and not (gap := _SPACE[raw[stop : stop + PIECE]]).any():
                stop = min(len(raw), stop + PIECE)
            stop = stop + int(gap.argmax()) if stop < len(raw) else stop
            parts.append(words(raw[at:stop], np.array([0, stop - at, stop - at]))[0])
            at = stop
        whole = np.concatenate(parts)
        return whole, np.array([0, len(whole)])
    space = _SPACE[raw]
    edge = np.zeros(len(raw) + 1, bool)
    edge[offsets] = True
    begin = np.flatnonzero(~space & (np.concatenate(([True], space[:-1])) | edge[:-1]))
    end = np.flatnonzero(~space & (np.concatenate((space[1:], [True])) | edge[1:])) + 1
    return Rolling(raw)(begin, end), np.searchsorted(begin, offsets)


def _keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.col(id_col).alias("id"), F.xxhash64(text).alias("th"), text.alias("text"))


#: What anchors are made into: their grams alone, rows that are joined and counted, or entries with the window's own letters.
_FORMS = {
    "grams": "gram long",
    "rows": "id {kind}, th long, unit byte, a int, lo int, hi int, gram long, context long, check long",
    "entries": "id {kind}, th long, unit byte, gram long, lo int, hi int, a int, raw binary",
}


def _anchor_rows(keyed: DataFrame, match: int, gram: int, passage: int, form: str) -> DataFrame:
    """The anchors of windows of bytes and of words, in one of the forms."""
    kind = keyed.schema["id"].dataType.simpleString()
    long = lambda x: pa.array(x.view(np.int64))

    def each(raw: np.ndarray, offsets: np.ndarray) -> Iterator[tuple]:
        for unit, letters, ends, length, part in ((BYTES, raw, offsets, match, gram), (WORDS, *words(raw, offsets), passage, min(PASSAGE_GRAM, passage))):
            for i, j, lo, hi in _pieces(ends, length):
                one = j - i == 1
                t, a, first, last, g, c, check = anchors(letters[lo:hi], np.array([0, hi - lo]) if one else ends[i : j + 1] - ends[i], length, part)
                if len(t):
                    shift = lo - int(ends[i]) if one else 0
                    strings = [letters[x:y].tobytes() for x, y in zip((ends[t + i] + first + shift).tolist(), (ends[t + i] + last + shift + length).tolist(), strict=True)] if form == "entries" else None
                    yield unit, t + i, a + shift, first + shift, last + shift, g ^ np.uint64(unit), c, check, strings

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            raw, offsets = text_bytes(b.column(2))
            for first, last in chunks(offsets, PIECE):
                for unit, t, a, lo, hi, g, c, check, strings in each(raw[offsets[first] : offsets[last]], offsets[first : last + 1] - offsets[first]):
                    if form == "grams":
                        yield pa.RecordBatch.from_arrays([long(g)], names=["gram"])
                        continue
                    rows = pa.array(t + first, pa.int64())
                    own = {"id": b.column(0).take(rows), "th": b.column(1).take(rows), "unit": pa.array(np.full(len(t), unit, np.int8)), "gram": long(g)}
                    own |= {k: pa.array(x.astype(np.int32)) for k, x in (("a", a), ("lo", lo), ("hi", hi))}
                    own |= {"raw": pa.array(strings, pa.binary())} if form == "entries" else {"context": long(c), "check": long(check)}
                    names = [x.split()[0] for x in _FORMS[form].split(", ")]
                    yield pa.RecordBatch.from_arrays([own[k] for k in names], names=names)

    return keyed.mapInArrow(light(run), _FORMS[form].format(kind=kind))


class Level:
    """A sorted batch of anchors: order and common prefixes to the right and, reversed, to the left.

    An entry is (gram, string to the right, string to the left reversed, nearest and farthest window start, its number,
    window length, bytes of a letter); the last three are not part of the order.
    """

    def __init__(self, entries: list[tuple], flags: np.ndarray, right: list[tuple] | None = None, left: list[tuple] | None = None):
        self.entries, self.flags = entries, flags
        self.right = right if right is not None else sorted((e[0], e[1], i) for i, e in enumerate(entries))
        self.left = left if left is not None else sorted((e[0], e[2], i) for i, e in enumerate(entries))

    def merged(self, other: Level) -> Level:
        """Both levels as one; sorting two sorted runs only merges them."""
        n = len(self.entries)
        moved = lambda xs: [(g, s, i + n) for g, s, i in xs]
        return Level(self.entries + other.entries, np.concatenate((self.flags, other.flags)), sorted(self.right + moved(other.right)), sorted(self.left + moved(other.left)))

    @staticmethod
    def _common(order: list[tuple]) -> np.ndarray:
        """Bytes of the common prefix with the entry before; -1 where the gram differs."""
        out = np.full(len(order), -1, np.int64)
        for at in range(1, len(order), 4096):
            part = order[at - 1 : at + 4096]
            width = max(len(s) for _, s, _ in part)
            sizes = np.array([len(s) for _, s, _ in part])
            grid = np.frombuffer(b"".join(s.ljust(width, b"\0") for _, s, _ in part), np.uint8).reshape(len(part), width) if width else np.zeros((len(part), 0), np.uint8)
            differ = np.concatenate((grid[1:] != grid[:-1], np.ones((len(part) - 1, 1), bool)), axis=1)
            length = np.minimum(differ.argmax(axis=1), np.minimum(sizes[1:], sizes[:-1]))
            same = np.array([x[0] == y[0] for x, y in zip(part[1:], part[:-1], strict=True)])
            out[at : at + len(part) - 1] = np.where(same, length, -1)
        return out

    def scan(self) -> None:
        """Flag every window that two entries share."""
        m = len(self.entries)
        if m < 2:
            return
        nearest, farthest, match, unit = (np.array([e[i] for e in self.entries]) for i in (3, 4, 6, 7))
        ranks = []
        for order in (self.right, self.left):
            place = np.array([i for _, _, i in order])
            common = self._common(order)
            ranks.append((place, np.where(common < 0, -1, common // unit[place])))
        (right, right_common), (left, left_common) = ranks
        length = match[right]
        r, l = np.empty(m, np.int64), np.empty(m, np.int64)  # noqa: E741
        for d in range(int(nearest.min()), int(farthest.max()) + 1):
            live = np.flatnonzero((nearest <= d) & (d <= farthest))
            if len(live) < 2:
                continue
            r[right] = np.cumsum((right_common < length - d) | (right_common < 0))
            l[left] = np.cumsum((left_common < d) | (left_common < 0))
            key = r[live] * (m + 1) + l[live]
            order = np.argsort(key, kind="stable")
            equal = key[order][1:] == key[order][:-1]
            self.flags[live[order[1:][equal]], d] = True
            self.flags[live[order[:-1][equal]], d] = True


class IndexFamily:
    """Levels of geometrically growing size; a new batch is merge-scanned into each equal-sized level it meets."""

    def __init__(self, span: int):
        self.span, self.levels = span, []

    def add(self, entries: list[tuple]) -> None:
        level, rank = Level(entries, np.zeros((len(entries), self.span), bool)), 0
        while rank < len(self.levels) and self.levels[rank] is not None:
            level, self.levels[rank] = self.levels[rank].merged(level), None
            level.scan()
            rank += 1
        self.levels += [None] * (rank + 1 - len(self.levels))
        self.levels[rank] = level

    def close(self) -> Level | None:
        """Merge-scan what levels remain, from small to large, so that every two entries have met."""
        whole = None
        for level in filter(None, self.levels):
            whole = level if whole is None else level.merged(whole)
        if whole is not None:
            whole.scan()
        return whole


def _runs(flags: np.ndarray) -> list[tuple[int, int]]:
    edges = np.flatnonzero(np.diff(np.concatenate(([0], flags.view(np.int8), [0]))))
    return list(zip(edges[::2].tolist(), (edges[1::2] - 1).tolist(), strict=True))


_SNIPPET = "unit byte, gram long, many boolean, done boolean, lo int, hi int, a int, raw binary"
_SNIPPET_TYPES = (pa.int8(), pa.int64(), pa.bool_(), pa.bool_(), pa.int32(), pa.int32(), pa.int32(), pa.binary())


def repeated_windows(keyed: DataFrame, match: int = MATCH, gram: int = GRAM, hot: int = HOT, batch: int = BATCH, passage: int = PASSAGE) -> DataFrame:
    """(id, th, unit, s, e): runs of window starts that occur elsewhere too, by bytes and by words. `keyed` has id, th and text."""
    kind = keyed.schema["id"].dataType.simpleString()
    # written first, so that a join with a hot gram can be split
    bare = _anchor_rows(keyed, match, gram, passage, "grams")
    shared = stage(bare.groupBy("gram").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("gram"), "grams")
    rows = stage(_anchor_rows(keyed, match, gram, passage, "rows").join(shared, "gram"), "anchors")
    first = F.min(F.struct("id", "th", "unit", "lo", "hi", "a"))
    key = ["gram", "context", "check"]
    classes = stage(rows.groupBy(*key).agg(F.count(F.lit(1)).alias("n"), first.alias("one")), "contexts")
    settled = rows.join(classes.where("n > 1").select(*key), key).select("id", "th", "unit", F.col("lo").alias("s"), F.col("hi").alias("e"))

    mixed = classes.groupBy("gram").agg(F.count(F.lit(1)).alias("kinds"), F.min("n").alias("least")).where("kinds > 1 and least = 1")
    rims = classes.join(mixed.select("gram", (F.col("kinds") > hot).alias("many")), "gram").select("gram", "many", (F.col("n") > 1).alias("done"), "one.*")
    wanted = rims.groupBy("id", "th").agg(F.collect_list(F.struct("unit", "gram", "many", "done", "lo", "hi", "a")).alias("rims"))
    # repeated rows hold the same text, so one of them is enough
    both = F.col("k.id").eqNullSafe(F.col("w.id")) & (F.col("k.th") == F.col("w.th"))
    texts = keyed.alias("k").join(wanted.hint("shuffle_hash").alias("w"), both).select("k.id", "k.th", "text", "rims")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = set()
        for b in batches:
            for i, (doc, th, own) in enumerate(zip(*(b.column(k).to_pylist() for k in (0, 1, 3)), strict=True)):
                if (doc, th) in seen:
                    continue
                seen.add((doc, th))
                raw = b.column(2)[i].as_py().encode()
                letters = [raw, b""]
                if any(r["unit"] == WORDS for r in own):
                    letters[WORDS] = words(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]))[0].tobytes()
                out = [(r["unit"], r["gram"], r["many"], r["done"], r["lo"], r["hi"], r["a"], letters[r["unit"]][r["lo"] * UNIT[r["unit"]] : (r["hi"] + (match, passage)[r["unit"]]) * UNIT[r["unit"]]]) for r in own]
                take = pa.array([i] * len(out), pa.int64())
                yield pa.RecordBatch.from_arrays([b.column(0).take(take), b.column(1).take(take), *(pa.array(c, t) for c, t in zip(zip(*out, strict=True), _SNIPPET_TYPES, strict=True))], names=["id", "th", "unit", "gram", "many", "done", "lo", "hi", "a", "raw"])

    snippets = stage(texts.mapInArrow(light(cut), f"id {kind}, th long, {_SNIPPET}"), "rims")
    lengths = (match, passage)
    return settled.unionByName(_by_arrays(snippets.where("not many"), lengths, batch, kind)).unionByName(_by_counts(snippets.where("many"), lengths, kind))


def _by_arrays(snippets: DataFrame, lengths: tuple[int, int], batch: int, kind: str) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        family, ids, pending, types = IndexFamily(max(lengths)), [], [], None
        for b in batches:
            types = b.schema
            for doc, th, unit, g, done, lo, hi, a, raw in zip(*(b.column(i).to_pylist() for i in range(9)), strict=True):
                ids.append((doc, th, unit, done, a))
                middle = (a - lo) * UNIT[unit]
                pending.append((g, raw[middle:], raw[:middle][::-1], a - hi, a - lo, len(ids) - 1, lengths[unit], UNIT[unit]))
                if len(pending) == batch:
                    family.add(pending)
                    pending = []
        if pending:
            family.add(pending)
        whole = family.close()
        if whole is None:
            return
        out = []
        for entry, flags in zip(whole.entries, whole.flags, strict=True):
            doc, th, unit, done, a = ids[entry[5]]
            if not done:
                out += [(doc, th, unit, a - far, a - near) for near, far in _runs(flags)]
        if out:
            kinds = (types.field(0).type, pa.int64(), pa.int8(), pa.int32(), pa.int32())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names=["id", "th", "unit", "s", "e"])

    shards = max(int(snippets.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-snippets.count() // SHARD))
    return snippets.select("id", "th", "unit", "gram", "done", "lo", "hi", "a", "raw").repartition(shards, "gram").mapInArrow(light(run), f"id {kind}, th long, unit byte, s int, e int")


def _by_counts(snippets: DataFrame, lengths: tuple[int, int], kind: str) -> DataFrame:
    """Every window of a hot gram's contexts by two hashes of its own."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k, (unit, done, lo, hi, raw) in enumerate(zip(*(b.column(i).to_pylist() for i in (2, 3, 4, 5, 6)), strict=True)):
                view = np.frombuffer(raw, (np.uint8, np.uint64)[unit])
                starts = np.arange(hi - lo + 1)
                one, two = (Rolling(x)(starts, starts + lengths[unit]) for x in (view, other(view)))
                rows = pa.array(np.full(len(starts), k))
                columns = [b.column(i).take(rows) for i in (0, 1, 2)]
                yield pa.RecordBatch.from_arrays([*columns, pa.array(np.full(len(starts), done)), pa.array((starts + lo).astype(np.int32)), pa.array(one.view(np.int64)), pa.array(two.view(np.int64))], names=["id", "th", "unit", "done", "s", "h1", "h2"])

    windows = snippets.select("id", "th", "unit", "done", "lo", "hi", "raw").mapInArrow(light(run), f"id {kind}, th long, unit byte, done boolean, s int, h1 long, h2 long")
    key = ["unit", "h1", "h2"]
    twice = windows.groupBy(*key).agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(*key)
    return windows.where("not done").join(twice, key).select("id", "th", "unit", "s", F.col("s").alias("e"))


class StoredIndex:
    """The logarithmic family on storage: batches of documents are scanned against the levels of the batches before.

    A level is a folder of entries sorted by gram and string, as its arrays are. Adding a batch deals it, with all stored
    entries that share a gram with it, over shards, where suffix arrays tell its repeated windows, whole contexts
    included; then it is merged with equal-sized levels, so that n batches leave some log n folders and every entry is
    rewritten log n times. An entry holds its context, some three times the text in all, so this form is for batches
    that come one after the other; remove_repeats() takes a whole table at less room.

    Defined results are those of remove_repeats(); rows that come again in a later batch are repeats.
    """

    def __init__(self, spark: SparkSession, folder: str, match: int = MATCH, gram: int | None = None, hot: int = HOT, batch: int = BATCH, passage: int = PASSAGE):
        self.spark, self.folder, self.match, self.gram = spark, folder.rstrip("/"), match, gram or min(GRAM, max(1, match // 4))
        self.hot, self.batch, self.passage = hot, batch, passage
        path = spark._jvm.org.apache.hadoop.fs.Path(self.folder)
        files = path.getFileSystem(spark._jsc.hadoopConfiguration())
        found = [x.getPath().getName() for x in files.listStatus(path)] if files.exists(path) else []
        self.levels = {int(x.split("-")[1]): f"{self.folder}/{x}" for x in found if x.startswith("level-")}

    def add(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
        """(id, th, unit, s, e): windows of these documents that occur elsewhere in them or in batches before; th is a hash of the text."""
        kind = docs.schema[id_col].dataType.simpleString()
        fresh = stage(_anchor_rows(_keyed(docs, id_col, text_col), self.match, self.gram, self.passage, "entries"), "entries")
        grams = fresh.groupBy("gram").agg(F.count(F.lit(1)).alias("own"))
        old = [self.spark.read.schema(fresh.schema).parquet(x) for x in self.levels.values()]
        known = reduce(DataFrame.unionByName, old, fresh.limit(0)).join(grams.select("gram"), "gram", "left_semi")
        both = stage(fresh.withColumn("done", F.lit(False)).unionByName(known.withColumn("done", F.lit(True))), "met")
        counts = both.groupBy("gram").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("gram", (F.col("n") > self.hot).alias("many"))
        met = stage(both.join(counts, "gram"), "shared")
        lengths = (self.match, self.passage)
        out = _by_arrays(met.where("not many"), lengths, self.batch, kind).unionByName(_by_counts(met.where("many"), lengths, kind))
        self._merge(fresh)
        return stage(out, "repeats")

    def _merge(self, level: DataFrame) -> None:
        rank, gone = 0, []
        while rank in self.levels:
            gone.append(self.levels.pop(rank))
            level = level.unionByName(self.spark.read.schema(level.schema).parquet(gone[-1]))
            rank += 1
        path = f"{self.folder}/level-{rank}-{uuid.uuid4().hex}"
        level.repartitionByRange("gram", "raw").sortWithinPartitions("gram", "raw").write.parquet(path)
        self.levels[rank] = path
        remove(self.spark, gone)  # after the merged level is whole


def covered(ranges: list[tuple[int, int]], match: int) -> list[tuple[int, int]]:
    """Maximal byte runs [start, stop) under windows that start in the given runs."""
    out: list[list[int]] = []
    for s, e in sorted(ranges):
        if out and s <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e + match)
        else:
            out.append([s, e + match])
    return [tuple(x) for x in out]


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", match: int = MATCH, gram: int | None = None, hot: int = HOT, batch: int = BATCH, with_kept: bool = False, passage: int = PASSAGE) -> DataFrame:
    """One row per document: id, n_bytes, n_removed, n_spans, kept_sha256, n_passage_words, spans; with_kept adds the bytes kept.

    n_passage_words: words inside any run of `passage` words that occurs elsewhere too.
    """
    gram = gram or min(GRAM, max(1, match // 4))
    keyed = _keyed(docs, id_col, text_col)
    marks = repeated_windows(keyed, match, gram, hot, batch, passage).groupBy("id", "th").agg(F.collect_list(F.struct("unit", "s", "e")).alias("marks"))
    joined = keyed.alias("k").join(marks.hint("shuffle_hash").alias("m"), F.col("k.id").eqNullSafe(F.col("m.id")) & (F.col("k.th") == F.col("m.th")), "left").select("k.id", "text", "marks")
    kind = keyed.schema["id"].dataType.simpleString()
    span = pa.struct([("start", pa.int32()), ("stop", pa.int32())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for text, own in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                raw = text.encode()
                spans = covered([(x["s"], x["e"]) for x in own or () if x["unit"] == BYTES], match)
                inside = sum(e - s for s, e in covered([(x["s"], x["e"]) for x in own or () if x["unit"] == WORDS], passage))
                kept, at = [], 0
                for s, e in spans:
                    kept.append(raw[at:s])
                    at = e
                left = b"".join((*kept, raw[at:]))
                out.append((len(raw), len(raw) - len(left), len(spans), hashlib.sha256(left).hexdigest(), inside, [{"start": s, "stop": e} for s, e in spans], left if with_kept else None))
            columns = list(zip(*out, strict=True)) if out else [()] * 7
            types = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.list_(span), pa.binary())
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, t) for c, t in zip(columns, types, strict=True))], names=["id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "n_passage_words", "spans", "kept"])

    out = joined.mapInArrow(light(run), f"id {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string, n_passage_words long, spans array<struct<start:int,stop:int>>, kept binary")
    return (out if with_kept else out.drop("kept")).withColumnRenamed("id", id_col)
