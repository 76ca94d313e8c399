"""Secret scans: base patterns, and a token-efficiency test for random strings.

A random string compresses badly under a text vocabulary, so it has few characters to a token. Candidates are long
runs of key characters; known digests (hex of a digest's length), UUIDs and identifiers (parts of letters alone or
digits alone) are left out before the test. A table lookup over the raw bytes finds texts with a long run or a
keyword; only these reach the patterns.

Defined results: null counts as empty and has no spans; repeated rows each have their own result; spans are code
point ranges, end exclusive, in order of start and then of kind.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fewpass.llm.common import chunks, light, text_bytes
from fewpass.llm.tokens import RankUnits

# The base patterns, their least lengths and their order.
KINDS = ("assign", "access", "hex", "dense")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII | re.IGNORECASE)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"(?<![0-9a-f])[0-9a-f]{24,}")
LEAST = {"assign": 6, "access": 20}
KEYWORDS = (b"password", b"passwd", b"secret", b"token", b"apikey", b"api_key")

#: Characters to a token below which a string counts as random, and the shortest candidate.
RATIO, CANDIDATE = 2.2, 20
_RUN = re.compile(r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{20,}")
_KEY_BYTES = np.zeros(256, bool)
_KEY_BYTES[list(b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-")] = True
_DIGEST = re.compile(r"(?:[0-9a-f]{32}|[0-9a-f]{40}|[0-9a-f]{56}|[0-9a-f]{64}|[0-9a-f]{96}|[0-9a-f]{128})", re.IGNORECASE)
_UUID = re.compile(r"[0-9a-f]{8}(?:-[0-9a-f]{4}){3}-[0-9a-f]{12}", re.IGNORECASE)
_IDENTIFIER = re.compile(r"(?:[A-Za-z]+|[0-9]+|[+/_=-]+)(?:[+/_=-]+(?:[A-Za-z]+|[0-9]+))*[+/_=-]*")


def base_spans(text: str) -> list[tuple[int, str, int]]:
    """(start, kind, end) of the base patterns, per kind leftmost and not overlapping, in order."""
    found = [(m.start(), "assign", m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= LEAST["assign"]]
    found += [(m.start(), "access", m.end()) for m in ACCESS.finditer(text) if len(m[0]) >= LEAST["access"]]
    found += [(m.start(), "hex", m.end()) for m in HEX.finditer(text)]
    return sorted(found, key=lambda x: (x[0], KINDS.index(x[1])))


def dense_spans(text: str, coder, taken: list[tuple[int, str, int]], ratio: float = RATIO) -> list[tuple[int, str, int]]:
    """Runs that the vocabulary encodes badly, apart from what the base patterns hold already."""
    runs = [m for m in _RUN.finditer(text) if not (_DIGEST.fullmatch(m[0]) or _UUID.fullmatch(m[0]) or _IDENTIFIER.fullmatch(m[0])) and not any(s < m.end() and m.start() < e for s, _, e in taken)]
    if not runs:
        return []
    return [(m.start(), "dense", m.end()) for m, ids in zip(runs, coder.model.encode_ordinary_batch([m[0] for m in runs], num_threads=1), strict=True) if len(m[0]) < ratio * len(ids)]


def suspects(raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """For each text, whether it has a keyword or a run of 20 key characters; no other text can have a span."""
    out = np.zeros(len(offsets) - 1, bool)
    key = _KEY_BYTES[raw]
    edges = np.flatnonzero(key[1:] != key[:-1]) + 1
    edges = np.concatenate(([0], edges, [len(raw)]))
    long = np.flatnonzero(key[edges[:-1]] & (np.diff(edges) >= CANDIDATE)) if len(raw) else np.zeros(0, int)
    for a, b in zip(edges[long], edges[long + 1], strict=True):  # a run may reach over the border of two texts
        first, last = np.searchsorted(offsets, (a, b - 1), "right") - 1
        out[first : last + 1] = True
    low = raw.tobytes().lower()
    for word in KEYWORDS:
        at = low.find(word)
        while at >= 0:
            i = int(np.searchsorted(offsets, at, "right")) - 1
            out[i] = True
            at = low.find(word, max(at + 1, int(offsets[i + 1])))
    return out


def joined(spans: list[tuple[int, str, int]]) -> str:
    return ",".join(f"{kind}:{start}:{end}" for start, kind, end in spans)


def scan(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text", ratio: float = RATIO) -> DataFrame:
    """One row per document: id, n_assign, n_access, n_hex, base_sha256, spans. Map-only."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = RankUnits(vocabulary)
        nothing = (0, 0, 0, hashlib.sha256(b"").hexdigest(), "")
        for b in batches:
            column, out = b.column(1), []
            raw, offsets = text_bytes(column)
            for lo, hi in chunks(offsets, 8 << 20):
                own = offsets[lo : hi + 1]
                flags = suspects(raw[own[0] : own[-1]], own - own[0])
                for i in range(lo, hi):
                    if not flags[i - lo]:
                        out.append(nothing)
                        continue
                    text = column[i].as_py() or ""
                    base = base_spans(text)
                    both = sorted(base + dense_spans(text, coder, base, ratio), key=lambda x: (x[0], KINDS.index(x[1])))
                    kinds = [k for _, k, _ in base]
                    out.append((*(kinds.count(k) for k in KINDS[:3]), hashlib.sha256(joined(base).encode()).hexdigest(), joined(both)))
            columns = list(zip(*out, strict=True)) if out else [()] * 5
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, pa.int64()) for c in columns[:3]), *(pa.array(c, pa.string()) for c in columns[3:])], names=["id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"])

    kind = docs.schema[id_col].dataType.simpleString()
    out = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(light(run), f"id {kind}, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")
    return out.withColumnRenamed("id", id_col)
