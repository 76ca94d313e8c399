"""Toxicity: a weighted lexicon matched by Aho-Corasick on folded text, with exception phrases.

Folding lower-cases, maps homoglyphs to Latin letters and digits used as letters to those letters, and turns all
else into single spaces. Lexicon entries are beginnings of words or whole words; their weights are smoothed log
odds learned from labelled rows. A phrase of two words around an entry that clean rows use is an exception: the
entry does not count inside it. The score is a logistic function of the summed weight and of the weight per word.

Defined results: null and empty texts get the score of a text without matches; rows that repeat each have a result;
without labels of both kinds the lexicon is empty and all scores are equal.
"""

from __future__ import annotations

import math
import re
import unicodedata
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fewpass.llm.common import light

# Characters that look like Latin letters, and digits and signs used in their place.
HOMOGLYPHS = dict(zip("авекмнорстухѕіјԁɡһьαβεικνορτυχΙΚΝΟΡΤΥΧıаеорсух", "abekmhopctyxsijdghbabeiknoptuxiknoptyxiaeopcyx", strict=True))
DIGITS = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s"}
_FOLD = str.maketrans(HOMOGLYPHS | DIGITS)
_GAP = re.compile(r"[\W_]+")

#: Rows of labels that are learned from, at most: the documented bound of the training sample, taken in hash order.
LABELLED = 200_000
#: An entry stands in at least this share of the toxic rows (and in MIN_ROWS of them), so there are at most (mean distinct words) / MIN_SHARE entries.
MIN_SHARE, MIN_ROWS = 0.002, 3
#: Least log odds of an entry, and lengths of word beginnings that may be entries.
MIN_ODDS, BEGINNINGS = 2.0, range(4, 9)
#: A phrase is an exception if this many clean rows use it and its toxic rate stays under half the mean rate.
CLEAN_USES = 3
#: Cells for each unit of a feature when rows are counted for the fit.
GRID = 20


def fold(text: str | None) -> str:
    """Folded words, each with a space in front, and a space at the end."""
    low = (text or "").lower()
    if not low.isascii():
        low = unicodedata.normalize("NFKC", low).lower()
    return " " + _GAP.sub(" ", low.translate(_FOLD)).strip() + " "


def held_out(doc_id) -> bool:
    return zlib.crc32(str(doc_id).encode()) % 5 == 0


def entries(folded: str) -> set[str]:
    """What a text offers as lexicon entries: beginnings of its words, and its whole words."""
    out = set()
    for w in set(folded.split()):
        out.add(f" {w} ")
        out.update(f" {w[:n]}" for n in BEGINNINGS if n <= len(w))
    return out


@dataclass
class Lexicon:
    weights: dict[str, float] = field(default_factory=dict)
    exceptions: frozenset[str] = frozenset()
    fit: tuple[float, float, float] = (-2.0, 0.0, 0.0)

    def compiled(self) -> Lexicon:
        self.automaton = ahocorasick.Automaton()
        for k, v in self.weights.items():
            self.automaton.add_word(k, (len(k), v))
        if self.weights:
            self.automaton.make_automaton()
        return self

    def matches(self, folded: str) -> list[tuple[int, float, str, str]]:
        """(word's start, weight, phrase with the word before, phrase with the word after), one for each matched word: its heaviest entry."""
        best: dict[int, float] = {}
        if self.weights:
            for end, (length, weight) in self.automaton.iter(folded):
                start = end - length + 2
                if weight > best.get(start, 0.0):
                    best[start] = weight
        out = []
        for start, weight in best.items():
            stop = folded.find(" ", start)
            left = folded.rfind(" ", 0, max(0, start - 1)) + 1 if start > 1 else start
            right = folded.find(" ", stop + 1)
            out.append((start, weight, folded[left:stop], folded[start : right if right > 0 else stop]))
        return out

    def features(self, text: str | None) -> tuple[float, float]:
        folded = fold(text)
        total = sum(w for _, w, a, b in self.matches(folded) if a not in self.exceptions and b not in self.exceptions)
        if not total:
            return 0.0, 0.0
        return math.log1p(total), math.log1p(1000 * total / (folded.count(" ") + 9))

    def score(self, text: str | None) -> float:
        x, y = self.features(text)
        z = self.fit[0] + self.fit[1] * x + self.fit[2] * y
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, z))))


def _counted(docs: DataFrame, each, column: str) -> DataFrame:
    """Sum of (toxic rows, clean rows) by key. each(text, toxic) gives keys; tasks add up first what they have."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        emit = each()
        totals = Counter(), Counter()
        for b in batches:
            for text, toxic in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                totals[0 if toxic else 1].update(emit(text))
        keys = list(totals[0].keys() | totals[1].keys())
        yield pa.RecordBatch.from_arrays([pa.array(keys, pa.string()), pa.array([totals[0][k] for k in keys], pa.int64()), pa.array([totals[1][k] for k in keys], pa.int64())], names=[column, "toxic", "clean"])

    return docs.select("text", "toxic").mapInArrow(light(run), f"{column} string, toxic long, clean long").groupBy(column).agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean"))


def _logistic(cells: list[tuple[float, float, int, int]]) -> tuple[float, float, float]:
    """Newton steps for a two-feature logistic fit with a little ridge, on counted cells."""
    data = np.array(cells, float)
    x = np.column_stack([np.ones(len(data)), data[:, 0], data[:, 1]])
    pos, n = data[:, 2], data[:, 2] + data[:, 3]
    ridge = np.diag([1e-6, 1e-2, 1e-2]) * max(1.0, n.sum() / 1000)
    beta = np.zeros(3)
    for _ in range(40):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        step = np.linalg.solve(x.T @ (x * (n * p * (1 - p) + 1e-12)[:, None]) + ridge, x.T @ (pos - n * p) - ridge @ beta)
        beta += np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-8:
            break
    return tuple(float(b) for b in beta)


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", most: int = LABELLED) -> Lexicon:
    """Learn from labelled rows outside the held-out fold. Only label counts, candidate entries and fit cells reach the driver."""
    own = labels.select(F.col(id_col).alias("id"), F.col(label_col).alias("toxic")).where(F.col("id").isNotNull() & F.col("toxic").isNotNull())
    own = own.where(F.pmod(F.crc32(F.col("id").cast("string").cast("binary")), F.lit(5)) != 0).groupBy("id").agg(F.max("toxic").alias("toxic"))
    totals = {r["toxic"] > 0: r["n"] for r in own.groupBy((F.col("toxic") > 0).cast("int").alias("toxic")).agg(F.count(F.lit(1)).alias("n")).collect()}
    if sum(totals.values()) > most:
        own = own.orderBy(F.md5(F.col("id").cast("string").cast("binary"))).limit(most)
        totals = {r["toxic"] > 0: r["n"] for r in own.groupBy((F.col("toxic") > 0).cast("int").alias("toxic")).agg(F.count(F.lit(1)).alias("n")).collect()}
    n_toxic, n_clean = totals.get(True, 0), totals.get(False, 0)
    if not n_toxic or not n_clean:
        return Lexicon()
    texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    joined = texts.join(F.broadcast(own), "id").select("text", (F.col("toxic") > 0).alias("toxic"))  # at most `most` rows of two numbers
    spark = docs.sparkSession

    offered = _counted(joined.where("toxic"), lambda: lambda text: entries(fold(text)), "entry")
    offered = offered.where(F.col("toxic") >= max(MIN_ROWS, math.ceil(MIN_SHARE * n_toxic)))
    seen = {r["entry"]: r["toxic"] for r in offered.select("entry", "toxic").collect()}
    shipped = spark.sparkContext.broadcast(frozenset(seen))
    cleaned = _counted(joined.where("not toxic"), lambda: lambda text: entries(fold(text)) & shipped.value, "entry")
    clean = {r["entry"]: r["clean"] for r in cleaned.collect()}
    odds = {e: math.log((t + 0.5) / (n_toxic + 1)) - math.log((clean.get(e, 0) + 0.5) / (n_clean + 1)) for e, t in seen.items()}
    # an entry gives way to its own beginning if that is as telling
    weights = {e: w for e, w in odds.items() if w >= MIN_ODDS and not any(odds.get(e[: n + 1], -9) >= w - 0.5 for n in BEGINNINGS if n + 1 < len(e))}
    rate = n_toxic / (n_toxic + n_clean)
    bare = spark.sparkContext.broadcast(Lexicon(weights))

    def phrases():
        lexicon = bare.value.compiled()
        return lambda text: {p for _, _, a, b in lexicon.matches(fold(text)) for p in (a, b) if " " in p}

    found = _counted(joined, phrases, "phrase").where((F.col("clean") >= CLEAN_USES) & (F.col("toxic") < rate / 2 * (F.col("toxic") + F.col("clean"))))
    full = Lexicon(weights, frozenset(r["phrase"] for r in found.select("phrase").collect()))
    ready = spark.sparkContext.broadcast(full)

    def cell():
        lexicon = ready.value.compiled()
        return lambda text: [",".join(str(round(v * GRID)) for v in lexicon.features(text))]

    cells = _counted(joined, cell, "cell").collect()
    full.fit = _logistic([(*(int(v) / GRID for v in r["cell"].split(",")), r["toxic"], r["clean"]) for r in cells])
    return full


def score(docs: DataFrame, lexicon: Lexicon, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: id, held_out, score, predicted. Map-only."""
    shipped = docs.sparkSession.sparkContext.broadcast(Lexicon(lexicon.weights, lexicon.exceptions, lexicon.fit))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shipped.value.compiled()
        for b in batches:
            scores = [own.score(x) for x in b.column(1).to_pylist()]
            out = [held_out(x) for x in b.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.bool_()), pa.array(scores, pa.float64()), pa.array([int(s >= 0.5) for s in scores], pa.int32())], names=["id", "held_out", "score", "predicted"])

    kind = docs.schema[id_col].dataType.simpleString()
    out = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(light(run), f"id {kind}, held_out boolean, score double, predicted int")
    return out.withColumnRenamed("id", id_col)
