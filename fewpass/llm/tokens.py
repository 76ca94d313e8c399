"""Token counts by a two-tier lookup on the map side.

A text is cut into units across which no merge of the tokenizer can reach, so its count is the sum of its units'
counts. Tier one is a compact table of frequent units, made from the vocabulary's own whole words and shipped to
every executor; its size is bounded by the vocabulary. Tier two is a bounded cache in each worker, filled by
encoding the units that tier one lacks. No unit is ever shuffled.

Defined results: null counts as empty; the empty text has 0 bytes and 0 tokens; repeated rows each have their own
result; special strings inside a text are ordinary text unless the library's default says otherwise.
"""

from __future__ import annotations

import base64
import re
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fewpass.llm.common import light

#: Units of the worker cache (about 100 bytes each), and the longest unit it keeps.
CACHE_UNITS, CACHE_LENGTH = 400_000, 64
#: Texts whose units are looked up together.
TEXTS_AT_ONCE = 64


class PieceUnits:
    """A sentencepiece BPE model whose pieces hold a space only in front: a unit is a run of spaces with the word after it."""

    def __init__(self, path: str):
        import sentencepiece
        from sentencepiece import sentencepiece_model_pb2

        with open(path, "rb") as f:
            raw = f.read()
        spec = sentencepiece_model_pb2.ModelProto()
        spec.ParseFromString(raw)
        self.model = sentencepiece.SentencePieceProcessor(model_proto=raw)
        own = [p.piece for p in spec.pieces if p.type in (1, 4, 5)]
        n = spec.normalizer_spec
        self.splits = spec.trainer_spec.model_type == 2 and n.add_dummy_prefix and not n.remove_extra_whitespaces and n.escape_whitespaces and not n.precompiled_charsmap and not any(p.type == 4 for p in spec.pieces) and not any(re.search("[^▁]▁", x) for x in own)
        # a line break that no piece holds starts a unit of its own
        self.breaks = not any("\n" in x for x in own)
        stop = "\n" if self.breaks else ""
        self.find = re.compile(f"[ ▁]+[^ ▁{stop}]*" + ("|\n[^ ▁\n]*" if self.breaks else "")).findall
        self.words = [" " + x[1:] for x in own if re.fullmatch("▁[^▁]+", x)]

    def units(self, text: str) -> list[str]:
        return self.find(" " + text) if self.splits and text else [text] if text else []

    def lengths(self, units: list[str]) -> list[int]:
        """A unit that starts with a space gets it back from the model's dummy prefix; before a line break the prefix stands alone."""
        if not self.splits:
            return [len(x) for x in self.model.encode(units, num_threads=1)]
        bare = [x if x[0] == "\n" else x[1:] for x in units]
        got = self.model.encode(bare, num_threads=1)
        return [len(g) - 1 if u[0] == "\n" else len(g) if b else 1 for u, b, g in zip(units, bare, got, strict=True)]


class RankUnits:
    """A tiktoken rank file: its split pattern makes the units."""

    def __init__(self, path: str, pattern: str | None = None):
        import regex
        import tiktoken

        if pattern is None:
            from fewpass import _tokenizer_assets

            pattern = _tokenizer_assets.PATTERN
        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in (x.split() for x in f)}
        self.model = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        self.units = regex.compile(pattern).findall
        self.words = [x for x in (k.decode("utf-8", "replace") for k in ranks) if re.fullmatch(r" [^\W\d_]+", x)]

    def lengths(self, units: list[str]) -> list[int]:
        return [len(x) for x in self.model.encode_ordinary_batch(units, num_threads=1)]


class JsonUnits:
    """A tokenizers file: its normaliser and splitter are its own affair, so a text is one unit."""

    words: list[str] = []

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(path)
        self.model.no_truncation()
        self.model.no_padding()

    def units(self, text: str) -> list[str]:
        return [text] if text else []

    def lengths(self, units: list[str]) -> list[int]:
        return [len(x.ids) for x in self.model.encode_batch(units, add_special_tokens=False)]


def load(path: str):
    return PieceUnits(path) if path.endswith(".model") else JsonUnits(path) if path.endswith(".json") else RankUnits(path)


def frequent(path: str) -> tuple[bytes, bytes]:
    """The shipped table: units joined by a zero byte, and one byte of length for each. A vocabulary's whole words, bare and before a comma or a stop."""
    coder = load(path)
    units = [w + end for w in coder.words if "\0" not in w for end in ("", ",", ".")]
    if units:
        split = [u for u in units if coder.units(u.removeprefix(" ") if isinstance(coder, PieceUnits) else u) == [u]]
        units = [(u, n) for u, n in zip(split, coder.lengths(split), strict=True) if 0 < n < 256]
    return "\0".join(u for u, _ in units).encode(), bytes(n for _, n in units)


class Counter:
    """Looks units up in the table, then in the cache, and encodes the rest together."""

    def __init__(self, coder, shipped: tuple[bytes, bytes]):
        self.coder = coder
        self.known = dict(zip(shipped[0].decode().split("\0"), shipped[1], strict=True)) if shipped[1] else {}
        self.fixed, self.base = len(self.known), shipped

    def counts(self, texts: list[str]) -> list[int]:
        cut = [self.coder.units(x) for x in texts]
        known = self.known
        new = list({u for units in cut for u in units}.difference(known))
        long: dict[str, int] = {}
        if new:
            for u, n in zip(new, self.coder.lengths(new), strict=True):
                if len(u) <= CACHE_LENGTH:
                    known[u] = n
                else:
                    long[u] = n
        if long:
            out = [sum(long[u] if len(u) > CACHE_LENGTH else known[u] for u in units) for units in cut]
        else:
            out = [sum(map(known.__getitem__, units)) for units in cut]
        if len(known) > self.fixed + CACHE_UNITS:
            self.known = dict(zip(self.base[0].decode().split("\0"), self.base[1], strict=True)) if self.fixed else {}
        return out


def token_counts(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", limit: int = 4096, loader: Callable = load) -> DataFrame:
    """One row per document: id, n_bytes, n_tokens, over_limit. Map-only; `path` is the vocabulary file on every node."""
    shipped = docs.sparkSession.sparkContext.broadcast(frequent(path))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = Counter(loader(path), shipped.value)
        for b in batches:
            n_bytes, n_tokens = [], []
            for at in range(0, b.num_rows, TEXTS_AT_ONCE):
                texts = [x or "" for x in b.column(1).slice(at, TEXTS_AT_ONCE).to_pylist()]
                n_bytes += [len(x) if x.isascii() else len(x.encode()) for x in texts]
                n_tokens += counter.counts(texts)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n_bytes, pa.int64()), pa.array(n_tokens, pa.int64()), pa.array([n > limit for n in n_tokens], pa.bool_())], names=["id", "n_bytes", "n_tokens", "over_limit"])

    kind = docs.schema[id_col].dataType.simpleString()
    out = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(light(run), f"id {kind}, n_bytes long, n_tokens long, over_limit boolean")
    return out.withColumnRenamed("id", id_col)
