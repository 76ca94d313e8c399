"""Word shingles as 64-bit hashes, for many texts at once."""

from __future__ import annotations

import numpy as np

from fewpass.llm.suffixes import _SPACE, Rolling, _mix

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_STEP = np.uint64(0xD6E8FEB86659FD93)
#: Bytes hashed at once inside one long text.
PIECE = 1 << 20


def _words(raw: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash, place) of every word; a word ends at white space or where another text starts."""
    inside = ~_SPACE[raw]
    edge = np.zeros(len(raw) + 1, bool)
    edge[starts[starts < len(raw)]] = True
    before = np.concatenate(([False], inside[:-1]))
    begin = np.flatnonzero(inside & (~before | edge[:-1]))
    after = np.concatenate((inside[1:], [False]))
    end = np.flatnonzero(inside & (~after | edge[1:])) + 1
    return Rolling(raw)(begin, end), begin


def word_hashes(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash, text number) of every word of the texts joined in raw."""
    raw = _LOWER[raw]
    if len(raw) <= 2 * PIECE or len(offsets) > 2:
        hashes, places = _words(raw, offsets)
        return hashes, np.searchsorted(offsets, places, "right") - 1
    parts, at = [], 0
    while at < len(raw):  # one long text, cut at white space
        stop = min(len(raw), at + PIECE)
        while stop < len(raw) and not (gap := _SPACE[raw[stop : stop + PIECE]]).any():
            stop = min(len(raw), stop + PIECE)
        stop = stop + int(gap.argmax()) if stop < len(raw) else stop
        parts.append(_words(raw[at:stop], np.zeros(1, np.int64))[0])
        at = stop
    hashes = np.concatenate(parts)
    return hashes, np.zeros(len(hashes), np.int64)


def shingle_sets(raw: np.ndarray, offsets: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """(sorted distinct shingle hashes of all texts one after the other, their offsets).

    A text of fewer words than `size`, but not none, has its whole sequence as its one shingle.
    """
    words, text = word_hashes(raw, offsets)
    n = len(offsets) - 1
    count = np.bincount(text, minlength=n)
    first = np.concatenate(([0], np.cumsum(count)))
    if len(words) >= size:
        m = len(words) - size + 1
        acc = np.zeros(m, np.uint64)
        for k in range(size):
            acc = acc * _STEP + words[k : k + m]
        whole = text[:m] == text[size - 1 :]
        hashes, owner = _mix(acc[whole] + np.uint64(size)), text[:m][whole]
    else:
        hashes, owner = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    short = np.flatnonzero((count > 0) & (count < size))
    if len(short):
        acc = np.zeros(len(short), np.uint64)
        for k in range(size - 1):
            has = count[short] > k
            acc[has] = acc[has] * _STEP + words[first[short[has]] + k]
        hashes = np.concatenate((hashes, _mix(acc + count[short].astype(np.uint64))))
        owner = np.concatenate((owner, short))
    order = np.lexsort((hashes, owner))
    hashes, owner = hashes[order], owner[order]
    new = np.ones(len(hashes), bool)
    new[1:] = (hashes[1:] != hashes[:-1]) | (owner[1:] != owner[:-1])
    hashes, owner = hashes[new], owner[new]
    return hashes, np.concatenate(([0], np.cumsum(np.bincount(owner, minlength=n))))


def set_keys(hashes: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two independent 64-bit hashes of every set."""
    n = len(offsets) - 1
    one, two = np.zeros(n, np.uint64), np.zeros(n, np.uint64)
    if len(hashes):
        full = np.flatnonzero(np.diff(offsets) > 0)
        one[full] = np.add.reduceat(_mix(hashes * np.uint64(3) + np.uint64(1)), offsets[full])
        two[full] = np.add.reduceat(_mix(hashes ^ np.uint64(0xA5A5A5A55A5A5A5A)), offsets[full])
    return _mix(one + np.diff(offsets).astype(np.uint64)).view(np.int64), two.view(np.int64)
