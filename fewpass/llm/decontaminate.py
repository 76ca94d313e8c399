"""Benchmark decontamination: one Aho-Corasick automaton over the windows of all test items.

Words are runs of ASCII letters, digits and non-ASCII characters, with A-Z lower-cased. Every word of the
benchmark gets one character of an alphabet made for it, all other words share the character 0, so a document
becomes a short string that the automaton reads once; a hit's word numbers lead back to places in the original.

Defined results: null and wordless texts have no words and no hits; an item without words has no window and is
never hit; an item of fewer words than the window is one window; repeated rows and repeated items count as they
stand (each row has its own result, equal item ids count once, and items without an id count as one more); an empty benchmark leaves all documents clean.
"""

from __future__ import annotations

import hashlib
import re
from collections import defaultdict
from collections.abc import Iterator
from itertools import repeat

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fewpass.llm.common import light

WINDOW = 13
#: Nodes of one automaton, about 45 bytes each: a window adds one for each of its words at most. A benchmark of more is dealt over several scans.
AUTOMATON_NODES = 4_000_000
#: Words the alphabet has room for, with the surrogates left out.
_SURROGATES, _LETTERS = (0xD800, 0xE000), 0x10FFFF - 0x800

_WORD = re.compile(rb"[0-9a-z\x80-\xff]+")
RESULT = "n_words long, n_hit long, items array<string>, spans array<struct<w0:int,w1:int,start:int,end:int>>"


_SPAN = pa.struct([(x, pa.int32()) for x in ("w0", "w1", "start", "end")])


def words_of(text: str | None) -> list[bytes]:
    """bytes.lower() touches A-Z alone, and every byte of a non-ASCII character belongs to a word."""
    return _WORD.findall((text or "").encode("utf-8", "surrogatepass").lower())


def _letter(i: int) -> str:
    return chr(i if i < _SURROGATES[0] else i + 0x800)


class Matcher:
    """The automaton of some items: (item id, text) pairs."""

    def __init__(self, items: list[tuple[str | None, str | None]], window: int = WINDOW):
        self.alphabet: dict[bytes, str] = {}
        self.automaton = ahocorasick.Automaton()
        owners: dict[str, set[str | None]] = defaultdict(set)
        for name, text in items:
            words = words_of(text)
            for w in words:
                if w not in self.alphabet:
                    if len(self.alphabet) >= _LETTERS - 1:
                        raise ValueError("too many distinct words for one automaton; lower AUTOMATON_NODES")
                    self.alphabet[w] = _letter(len(self.alphabet) + 1)
            coded = "".join(map(self.alphabet.__getitem__, words))
            for i in range(max(1, len(coded) - window + 1) if coded else 0):
                owners[coded[i : i + window]].add(name)
        for pattern, names in owners.items():
            self.automaton.add_word(pattern, (len(pattern), tuple(names)))
        self.live = bool(owners)
        if self.live:
            self.automaton.make_automaton()

    def scan(self, text: str | None) -> tuple[int, int, list[str], list[tuple[int, int, int, int]]]:
        """(words, words hit, items, hit runs as word ranges and as code point ranges of the original)."""
        words = words_of(text)
        if not words or not self.live:
            return len(words), 0, [], []
        coded = "".join(map(self.alphabet.get, words, repeat("\0")))
        marks, names = None, set()
        for end, (length, owners) in self.automaton.iter(coded):
            if marks is None:
                marks = np.zeros(len(words) + 1, np.int32)
            marks[end + 1 - length] += 1
            marks[end + 1] -= 1
            names.update(owners)
        if marks is None:
            return len(words), 0, [], []
        hit = np.cumsum(marks[:-1]) > 0
        return len(words), int(hit.sum()), sorted(names, key=lambda x: (x is None, x or "")), _places(text, hit)


def _places(text: str, hit: np.ndarray) -> list[tuple[int, int, int, int]]:
    raw = text.encode("utf-8", "surrogatepass").lower()
    at = [m.span() for m in _WORD.finditer(raw)]
    edges = np.flatnonzero(np.diff(np.concatenate(([0], hit.view(np.int8), [0]))))
    points = np.concatenate(([0], np.cumsum((np.frombuffer(raw, np.uint8) & 0xC0) != 0x80)))
    return [(int(a), int(b), int(points[at[a][0]]), int(points[at[b - 1][1]])) for a, b in zip(edges[::2], edges[1::2], strict=True)]


def _scan(docs: DataFrame, items: list, id_col: str, text_col: str, window: int) -> DataFrame:
    shipped = docs.sparkSession.sparkContext.broadcast(items)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = Matcher(shipped.value, window)
        for b in batches:
            found = [matcher.scan(x) for x in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [
                    b.column(0),
                    b.column(2),
                    pa.array([x[0] for x in found], pa.int64()),
                    pa.array([x[1] for x in found], pa.int64()),
                    pa.array([x[2] for x in found], pa.list_(pa.string())),
                    pa.array([[dict(zip(_SPAN.names, run, strict=True)) for run in x[3]] for x in found], pa.list_(_SPAN)),
                ],
                names=["id", "th", "n_words", "n_hit", "items", "spans"],
            )

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.xxhash64(text_col).alias("th")).mapInArrow(light(run), f"id {kind}, th long, {RESULT}")


def contamination(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", window: int = WINDOW, most_nodes: int = AUTOMATON_NODES) -> DataFrame:
    """One row per document: its id, n_words, n_hit, items, spans, contaminated.

    The benchmark's words are counted first. Up to `most_nodes` it is one automaton on every executor; beyond that
    the items are dealt by hash to as many scans as needed, and the spans of a document's scans are merged.
    """
    found = _judged(docs, benchmark, id_col, text_col, item_col, item_text, window, most_nodes)
    return found.drop("th").withColumnRenamed("id", id_col)


def _tests(benchmark: DataFrame, item_col: str, item_text: str, window: int) -> tuple[DataFrame, int]:
    """(item, text) and the most nodes that their windows can make."""
    tests = benchmark.select(F.col(item_col).cast("string").alias("item"), F.col(item_text).alias("text"))
    words = F.regexp_count("text", F.lit(r"[0-9A-Za-z\x{80}-\x{10FFFF}]+"))
    return tests, (tests.agg(F.sum(words)).first()[0] or 0) * window


def _judged(docs: DataFrame, benchmark: DataFrame, id_col: str, text_col: str, item_col: str, item_text: str, window: int, most_nodes: int) -> DataFrame:
    """One row per document: id, th (a hash of the text), the result and contaminated."""
    tests, total = _tests(benchmark, item_col, item_text, window)
    parts = max(1, -(-total // most_nodes))
    found = None
    for k in range(parts):
        own = [(r["item"], r["text"]) for r in tests.where(F.pmod(F.xxhash64("item", "text"), F.lit(parts)) == k).collect()]
        one = _scan(docs, own, id_col, text_col, window)
        found = one if found is None else found.unionByName(one)
    if parts > 1:
        found = _merged(found, parts)
    return found.withColumn("contaminated", (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words")))


def _merged(found: DataFrame, parts: int) -> DataFrame:
    """Scans of several automata: overlapping hit runs are united by word number, and their words counted anew.

    Rows of equal id and text have equal scans, which are taken once; each row gets its result back.
    """
    united = lambda c: F.array_sort(F.array_distinct(F.flatten(F.collect_set(c)))).alias(c)
    rows = F.sequence(F.lit(1), (F.count(F.lit(1)) / parts).cast("int")).alias("rows")
    grouped = found.groupBy("id", "th").agg(F.max("n_words").alias("n_words"), united("spans"), united("items"), rows)
    kind = "struct<w0:int,w1:int,start:int,end:int>"
    last = "try_element_at(acc, -1)"
    wider = f"named_struct('w0', {last}.w0, 'w1', greatest({last}.w1, x.w1), 'start', {last}.start, 'end', greatest({last}.end, x.end))"
    step = f"case when size(acc) > 0 and x.w0 <= try_element_at(acc, -1).w1 then concat(slice(acc, 1, size(acc) - 1), array({wider})) else concat(acc, array(x)) end"
    whole = grouped.withColumn("spans", F.expr(f"aggregate(spans, cast(array() as array<{kind}>), (acc, x) -> {step})"))
    whole = whole.select("id", "th", "n_words", F.expr("aggregate(spans, 0L, (acc, x) -> acc + x.w1 - x.w0)").alias("n_hit"), "items", "spans", F.explode("rows").alias("row"))
    return whole.drop("row")


def digest_columns(found: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """The result as a query shows it: item ids as one digest."""
    return found.select(id_col, "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), "contaminated")


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, most_nodes: int = AUTOMATON_NODES) -> DataFrame:
    """The documents that the rule leaves, with all their columns. Map-only with one automaton; with several, verdicts meet rows by id and text."""
    tests, total = _tests(benchmark, "item_id", "text", window)
    if total > most_nodes:
        found = _judged(docs, benchmark, id_col, text_col, "item_id", "text", window, most_nodes)
        bad = found.where("contaminated").select(F.col("id").alias("__id"), F.col("th").alias("__th")).distinct()
        return docs.join(bad, docs[id_col].eqNullSafe(bad["__id"]) & (F.xxhash64(docs[text_col]) == bad["__th"]), "left_anti")
    shipped = docs.sparkSession.sparkContext.broadcast([(r["item"], r["text"]) for r in tests.collect()])
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = Matcher(shipped.value, window)
        for b in batches:
            keep = [not (h > 0 and 20 * h >= n) for n, h, _, _ in map(matcher.scan, b.column(at).to_pylist())]
            yield b.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(light(run), docs.schema)


def digest(names: list[str]) -> str:
    """The digest of item ids in Python, for tests."""
    return hashlib.sha256(",".join(sorted(names)).encode()).hexdigest()
