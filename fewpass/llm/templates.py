"""Line dedup by a log-template tree.

The tree has a fixed depth: a line goes down by its number of tokens and then by its leading tokens, with tokens
that hold digits or an at sign read as a field. In a leaf, a place of the line is a field if its token makes up too
small a share of the leaf's lines there; what stays constant is the template. A line most of whose places would be
fields keeps its own tokens, so unlike lines that only begin alike are not taken for one template.

A template that stands in `min_docs` documents, two by default and whatever its length, is boilerplate: its first
occurrence (smallest id, then line) stays and all others are dropped. Only leaves with that many documents can hold
one, so lines of other leaves are counted once and never moved. Shares are sums over keys, added up before every shuffle; no leaf is collected.

Defined results: null and empty texts have one empty line; blank lines are never dropped; rows with equal id and
text are one document; line breaks are single \\n; a document may end up empty, but stays.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from fewpass.llm.common import Filter, light, stage

MIN_DOCS, DEPTH = 2, 3
#: A token is constant at its place if it makes up this share of its leaf; a template has at least this share of constants.
SHARE, CONSTANT = 0.1, 0.6
FIELD = "<*>"


def is_field(token: str) -> bool:
    return "@" in token or any("0" <= c <= "9" for c in token)


def leaf_of(tokens: list[str], depth: int) -> int:
    head = "\x1f".join(FIELD if is_field(t) else t for t in tokens[:depth])
    return xxhash.xxh64_intdigest(f"{len(tokens)}\x1f{head}".encode("utf-8", "surrogatepass")) - (1 << 63)


def _lines(keyed: DataFrame, depth: int, busy=None) -> DataFrame:
    """Every line that is not blank: its leaf alone, once a text; or, of leaves that the filter `busy` lets pass, id, th, line, leaf and the tokens joined by spaces."""
    kind = keyed.schema["id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, at, leaves, joined = [], [], [], []
            for i, text in enumerate(b.column(2).to_pylist()):
                own = [(k, t) for k, t in enumerate(x.split() for x in text.split("\n")) if t]
                if busy is not None:
                    ids += [i] * len(own)
                    at += [k for k, _ in own]
                    leaves += [leaf_of(t, depth) for _, t in own]
                    joined += [" ".join(t) for _, t in own]
                else:
                    leaves += {leaf_of(t, depth) for _, t in own}
            if busy is not None:
                keep = np.flatnonzero(busy.value(np.array(leaves, np.int64)))
                rows = pa.array(np.array(ids, np.int64)[keep])
                joined = [joined[k] for k in keep.tolist()]
                yield pa.RecordBatch.from_arrays([b.column(0).take(rows), b.column(1).take(rows), *(pa.array(np.array(x, t)[keep]) for x, t in ((at, np.int32), (leaves, np.int64))), pa.array(joined, pa.string())], names=["id", "th", "line", "leaf", "tokens"])
            else:
                yield pa.RecordBatch.from_arrays([pa.array(leaves, pa.int64())], names=["leaf"])

    return keyed.mapInArrow(light(run), f"id {kind}, th long, line int, leaf long, tokens string" if busy is not None else "leaf long")


def _same(a: str, b: str) -> Column:
    return F.col(f"{a}.id").eqNullSafe(F.col(f"{b}.id")) & (F.col(f"{a}.th") == F.col(f"{b}.th"))


def dropped_lines(keyed: DataFrame, min_docs: int = MIN_DOCS, depth: int = DEPTH, share: float = SHARE, constant: float = CONSTANT) -> DataFrame:
    """(id, th, lines): numbers of the lines to drop. `keyed` has id, th (a hash of the text) and text."""
    busy = _lines(keyed, depth).groupBy("leaf").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_docs).select("leaf")
    held = _lines(keyed, depth, keyed.sparkSession.sparkContext.broadcast(Filter(busy)))  # lines of other leaves that pass cost room alone
    masked = F.transform(F.split("tokens", " "), lambda t: F.when(t.rlike("[0-9@]"), F.lit(FIELD)).otherwise(t))
    held = held.withColumn("tokens", F.array_join(masked, " "))
    held = stage(held.select("id", "th", "line", "leaf", F.xxhash64("tokens").alias("kind"), "tokens"), "lines")

    # from here on a line is its 64-bit kind inside its leaf, so no list of tokens is ever multiplied or shuffled
    kinds = stage(held.groupBy("leaf", "kind").agg(F.count(F.lit(1)).alias("n"), F.any_value("tokens").alias("tokens")), "kinds")
    mixed = kinds.groupBy("leaf").agg(F.sum("n").alias("total"), F.count(F.lit(1)).alias("kinds")).where("kinds > 1").select("leaf", "total")
    places = kinds.join(mixed, "leaf").select("leaf", "kind", "n", "total", F.posexplode(F.split("tokens", " ")).alias("place", "token"))
    places = places.select("leaf", "kind", "n", "total", "place", F.xxhash64("place", "token").alias("here"))
    weight = places.groupBy("leaf", "here").agg(F.sum("n").alias("w"))
    firm = places.join(weight, ["leaf", "here"]).withColumn("firm", F.col("w") >= share * F.col("total"))
    held_place = F.when(F.col("firm"), F.col("here")).otherwise(F.xxhash64("place", F.lit(FIELD)))
    made = firm.groupBy("leaf", "kind").agg(F.count_if("firm").alias("firm"), F.count(F.lit(1)).alias("size"), F.bit_xor(held_place).alias("loose"), F.bit_xor("here").alias("exact"))
    made = made.select("leaf", "kind", F.when(F.col("firm") >= constant * F.col("size"), F.col("loose")).otherwise(F.col("exact")).alias("template"))

    named = held.select("id", "th", "line", "leaf", "kind").join(made, ["leaf", "kind"], "left").select("id", "th", "line", "leaf", F.coalesce("template", "kind").alias("template"))
    named = stage(named, "named")
    each = named.groupBy("leaf", "template", "id", "th").agg(F.min("line").alias("line"))
    common = each.groupBy("leaf", "template").agg(F.count(F.lit(1)).alias("docs"), F.min(F.struct("id", "th", "line")).alias("first")).where(F.col("docs") >= min_docs)
    gone = named.alias("a").join(common, ["leaf", "template"]).where(~(F.col("a.id").eqNullSafe(F.col("first.id")) & (F.col("a.th") == F.col("first.th")) & (F.col("a.line") == F.col("first.line"))))
    return gone.groupBy("a.id", "a.th").agg(F.collect_set("a.line").alias("lines"))


def _joined(docs: DataFrame, id_col: str, text_col: str, options: dict) -> DataFrame:
    """docs with the key of each row and the lines to drop, under one name each."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), F.col(id_col).alias("id"), F.xxhash64(text).alias("th"))
    gone = dropped_lines(docs.select(F.col(id_col).alias("id"), F.xxhash64(text).alias("th"), text.alias("text")), **options)
    return rows.alias("a").join(gone.hint("shuffle_hash").alias("b"), _same("a", "b"), "left").select("row", "lines")


def _kept(text: Column, lines: Column) -> Column:
    return F.when(lines.isNull(), text).otherwise(F.array_join(F.filter(F.split(text, "\n", -1), lambda _, i: ~F.array_contains(lines, i)), "\n"))


def drop_templates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", chars_col: str | None = "n_chars", **options) -> DataFrame:
    """The documents with boilerplate lines taken out of their texts; all rows and columns stay, a count of characters follows the text."""
    joined = _joined(docs, id_col, text_col, options)
    text = _kept(F.col(f"row.{text_col}"), F.col("lines"))
    cell = lambda c: text.alias(c) if c == text_col else F.when(F.col("lines").isNull(), F.col(f"row.{c}")).otherwise(F.char_length(text)).cast(docs.schema[c].dataType).alias(c) if c == chars_col else F.col(f"row.{c}").alias(c)
    return joined.select(*[cell(c) for c in docs.columns])


def report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """One row per document: id, n_lines, n_dropped, kept_sha256."""
    joined = _joined(docs, id_col, text_col, options)
    text = F.coalesce(F.col(f"row.{text_col}"), F.lit(""))
    return joined.select(
        F.col(f"row.{id_col}").alias(id_col), F.size(F.split(text, "\n", -1)).cast("long").alias("n_lines"),
        F.when(F.col("lines").isNull(), 0).otherwise(F.size("lines")).cast("long").alias("n_dropped"),
        F.sha2(_kept(text, F.col("lines")).cast("binary"), 256).alias("kept_sha256"),
    )
