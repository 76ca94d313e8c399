import hashlib
import random
import re
from collections import Counter

import numpy as np
import pytest

from fewpass.llm import suffixes


def brute(texts, match):
    raws = [(t or "").encode() for t in texts]
    seen = Counter(r[i : i + match] for r in raws for i in range(len(r) - match + 1))
    out = []
    for r in raws:
        cover = np.zeros(len(r) + 1, int)
        for i in range(len(r) - match + 1):
            if seen[r[i : i + match]] > 1:
                cover[i] += 1
                cover[i + match if i + match <= len(r) else len(r)] -= 1
        gone = np.cumsum(cover[:-1]) > 0
        kept = bytes(np.frombuffer(r, np.uint8)[~gone]) if len(r) else b""
        runs = int((np.diff(np.concatenate(([0], gone.astype(int)))) == 1).sum())
        out.append((len(r), int(gone.sum()), runs, hashlib.sha256(kept).hexdigest()))
    return out


def corpus(seed, n=60):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdeé") for _ in range(rng.randint(1, 6)))
    prose = lambda k: " ".join(word() for _ in range(k))
    passage, short, base = prose(30), prose(8), prose(80)
    texts = [None, "", "a", "x" * 300, "ab" * 200, prose(100) + passage]
    for _ in range(n):
        kind = rng.randint(0, 6)
        if kind == 0:
            texts.append(base)
        elif kind == 1:
            words = base.split()
            words[rng.randrange(len(words))] = word()
            texts.append(" ".join(words))
        elif kind == 2:
            texts.append(prose(rng.randint(0, 40)) + passage + prose(rng.randint(0, 40)))
        elif kind == 3:
            cut = rng.randint(5, 25)
            texts.append(prose(10) + passage[cut * 2 :] + prose(5) + passage[: cut * 3])
        elif kind == 4:
            texts.append(prose(5) + short + prose(5) + short)
        else:
            texts.append(prose(rng.randint(1, 60)))
    return texts


def brute_passages(texts, n):
    """Words of each text inside a run of n words that stands elsewhere too."""
    rows = [re.findall("[^\x20\x09-\x0D]+", t or "") for t in texts]
    seen = Counter(tuple(w[i : i + n]) for w in rows for i in range(len(w) - n + 1))
    return [len({j for i in range(len(w) - n + 1) if seen[tuple(w[i : i + n])] > 1 for j in range(i, i + n)}) for w in rows]


@pytest.mark.parametrize("cut", [40, 1 << 20])
def test_words_in_pieces(monkeypatch, cut):
    monkeypatch.setattr(suffixes, "PIECE", cut)
    texts = ["", "one", " two  three\n", "four" * 40 + " five", "\tsix seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen x" * 4]
    raws = [t.encode() for t in texts]
    hashes, offsets = suffixes.words(np.frombuffer(b"".join(raws), np.uint8), np.concatenate(([0], np.cumsum([len(r) for r in raws]))))
    assert np.diff(offsets).tolist() == [len(t.split()) for t in texts]
    alone = [suffixes.words(np.frombuffer(r, np.uint8), np.array([0, len(r)]))[0] for r in raws]
    assert (np.concatenate(alone) == hashes).all() and len({*hashes.tolist()}) == len({w for t in texts for w in t.split()})


@pytest.mark.parametrize(("seed", "match", "gram", "hot", "batch", "piece"), [(1, 40, 8, 10_000, 16, 1 << 20), (2, 40, 8, 3, 7, 500), (3, 24, 20, 10_000, 1000, 200), (4, 60, 1, 5, 5, 300)])
def test_against_brute_force(spark, monkeypatch, seed, match, gram, hot, batch, piece):
    monkeypatch.setattr(suffixes, "PIECE", piece)
    texts = corpus(seed)
    df = spark.createDataFrame([(i, t, 7) for i, t in enumerate(texts)], "doc_id long, text string, n_bytes int")
    found = suffixes.remove_repeats(df, match=match, gram=gram, hot=hot, batch=batch, passage=9 + seed).collect()
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in found}
    assert [got[i] for i in range(len(texts))] == brute(texts, match)
    assert [n for _, n in sorted((r.doc_id, r.n_passage_words) for r in found)] == brute_passages(texts, 9 + seed)
    assert sum(x[1] for x in got.values()) > 0


def test_repeated_rows_null_ids_and_kept(spark):
    text = "the quick brown fox " * 3 + "jumps"
    df = spark.createDataFrame([(1, text), (1, text), (None, text + "!"), (2, "short")], "doc_id long, text string")
    got = suffixes.remove_repeats(df, match=30, with_kept=True).collect()
    want = dict(zip(["a", "b", "c", "d"], brute([text, text, text + "!", "short"], 30), strict=True))
    assert sorted((r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in got) == sorted(want.values())
    assert all(hashlib.sha256(bytes(r.kept)).hexdigest() == r.kept_sha256 for r in got)
    assert suffixes.remove_repeats(df.limit(0), match=30).count() == 0


def test_levels_grow_geometrically():
    family = suffixes.IndexFamily(33)
    for i in range(13):
        family.add([(5, bytes([65 + i]) * 20, b"q" * 20, 0, 20, i, 40, 1)])
    assert [None if x is None else len(x.entries) for x in family.levels] == [1, None, 4, 8]


def test_batches_meet_a_stored_index(spark, tmp_path):
    texts = corpus(6, 40)
    match, passage = 30, 10
    folder = f"file://{tmp_path}/index"
    for k in range(3):
        index = suffixes.StoredIndex(spark, folder, match=match, passage=passage, batch=9)
        own = list(enumerate(texts))[k * 16 : (k + 1) * 16]
        found = index.add(spark.createDataFrame(own, "doc_id long, text string")).collect()
        met = [(t or "").encode() for t in texts[: (k + 1) * 16]]
        seen = Counter(r[i : i + match] for r in met for i in range(len(r) - match + 1))
        want = {(d, i) for d, t in own for r in [(t or "").encode()] for i in range(len(r) - match + 1) if seen[r[i : i + match]] > 1}
        assert {(r.id, i) for r in found if r.unit == suffixes.BYTES for i in range(r.s, r.e + 1)} == want and want
        rows = [re.findall("[^\x20\x09-\x0D]+", t or "") for t in texts[: (k + 1) * 16]]
        runs = Counter(tuple(w[i : i + passage]) for w in rows for i in range(len(w) - passage + 1))
        assert {(r.id, i) for r in found if r.unit == suffixes.WORDS for i in range(r.s, r.e + 1)} == {(d, i) for d, _ in own for w in [rows[d]] for i in range(len(w) - passage + 1) if runs[tuple(w[i : i + passage])] > 1}
        assert sorted(index.levels) == [[0], [1], [0, 1]][k]
