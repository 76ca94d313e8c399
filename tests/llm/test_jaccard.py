import random
import re

import numpy as np
import pytest

from fewpass.llm import jaccard
from fewpass.llm.components import components

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def shingles(text, k):
    words = WORD.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    return {tuple(words[i : i + k]) for i in range(max(1, len(words) - k + 1))} if words else set()


def brute(docs, k, percent):
    sets = [shingles(t, k) for _, t in docs]
    root = list(range(len(docs)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(docs)):
        for b in range(a):
            both = len(sets[a] & sets[b])
            if sets[a] and sets[b] and 100 * both >= percent * len(sets[a] | sets[b]):
                p, q = find(a), find(b)
                root[max(p, q)] = min(p, q)
    low = {}
    for i, (d, _) in enumerate(docs):
        low[find(i)] = min(low.get(find(i), d), d)
    return sorted((d, len(s), low[find(i)]) for i, ((d, _), s) in enumerate(zip(docs, sets, strict=True)))


def corpus(seed, families=6, copies=14, loose=40):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefg") for _ in range(rng.randint(2, 7)))
    prose = lambda n: [word() for _ in range(n)]
    passage = prose(14)
    docs = [None, "", "   \n", "One", "one", "one two", "Two words", "a b c d", "a b c d a b c d a b c d"]
    for f in range(families):
        base = prose(rng.choice([7, 12, 40, 90, 160]))
        for _ in range(copies):
            w = list(base)
            for _ in range(rng.randint(0, max(1, len(w) // 40))):
                at = rng.randrange(len(w))
                w[at : at + rng.randint(0, 2)] = prose(rng.randint(0, 2))
            docs.append(" ".join(w).upper() if rng.random() < 0.2 else "\n".join(w))
    for _ in range(loose):
        docs.append(" ".join(prose(rng.randint(2, 20)) + passage + prose(rng.randint(0, 9))))
    ids = list(range(len(docs)))
    rng.shuffle(ids)
    return list(zip(ids, docs, strict=True))


@pytest.mark.parametrize(("seed", "k", "percent", "heavy", "block"), [(1, 4, 85, 64, 2048), (2, 4, 85, 2, 5), (3, 5, 80, 3, 2048), (4, 2, 60, 1, 4)])
def test_against_brute_force(spark, seed, k, percent, heavy, block):
    docs = corpus(seed)
    df = spark.createDataFrame([(i, t, "x") for i, t in docs], "doc_id long, text string, node string")
    got = jaccard.similar(df, words=k, percent=percent, heavy=heavy, block=block, pivots=2).collect()
    assert sorted((r.doc_id, r.n_shingles, r.component_id) for r in got) == brute(docs, k, percent)
    assert len({r.component_id for r in got}) < len(got) - 20


def test_odd_tables(spark):
    text = "a b c d e f g h"
    df = spark.createDataFrame([(None, text), (3, text), (3, text), (9, None)], "doc_id long, text string")
    assert sorted((str(r.doc_id), r.component_id) for r in jaccard.similar(df).collect()) == [("3", 3), ("3", 3), ("9", 9), ("None", 3)]
    assert jaccard.similar(df.limit(0)).count() == 0
    assert sorted(str(r.doc_id) for r in jaccard.keep_one(df).collect()) == ["3", "3", "9"]  # the row without an id is a copy of document 3


def test_sets_that_share_a_node(spark, monkeypatch):
    nodes = spark.createDataFrame([(1, 7, 70), (1, 7, 70), (1, 7, 71), (1, 8, 80), (0, 9, 90), (0, 9, 91)], "n long, node long, check long")
    found = jaccard._renamed(nodes)
    assert set(found) == {(7, 70), (7, 71)} and len({*found.values(), 7, 8}) == 4
    # every set gets another node, and the result is the same
    docs = corpus(5, families=3, copies=6, loose=10)
    raw = [(t or "").encode() for _, t in docs]
    offsets = np.concatenate(([0], np.cumsum([len(x) for x in raw])))
    keys = jaccard.set_keys(*jaccard.shingle_sets(np.frombuffer(b"".join(raw), np.uint8), offsets, 4))
    other = {(a, b): i for i, (a, b) in enumerate(zip(*(k.tolist() for k in keys), strict=True))}
    monkeypatch.setattr(jaccard, "_renamed", lambda nodes: other)
    got = jaccard.similar(spark.createDataFrame(docs, "doc_id long, text string")).collect()
    assert sorted((r.doc_id, r.n_shingles, r.component_id) for r in got) == brute(docs, 4, 85)
    assert {r.node for r in got if r.n_shingles} <= set(other.values())


def test_keep_one_by_id_and_text(spark):
    a, b, c = "a b c d e f g h", "p q r s t u v w", "one two three four five six seven"
    rows = [(None, a), (None, a), (None, a.upper()), (1, b), (1, c), (0, c), (None, b), (None, ""), (None, None)]
    got = jaccard.keep_one(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    kept = [(str(r.doc_id), r.text and r.text.lower()) for r in got]
    assert ("1", b) in kept and ("0", c) in kept and ("1", c) not in kept and ("None", b) not in kept  # the row of id 1 that stands alone stays
    assert len({r.text for r in got if r.text and r.text.lower() == a}) == 1 and ("None", "") in kept and ("None", None) in kept


def test_long_text_in_pieces(monkeypatch):
    import numpy as np

    from fewpass.llm import shingles as s

    raw = np.frombuffer(("word " * 3 + "x" * 90 + " tail ends here now ").encode() * 20, np.uint8)
    whole = s.shingle_sets(raw, np.array([0, len(raw)]), 4)[0]
    monkeypatch.setattr(s, "PIECE", 37)
    assert (s.shingle_sets(raw, np.array([0, len(raw)]), 4)[0] == whole).all()


def test_components_of_a_path(spark):
    rng = random.Random(1)
    name = list(range(200))
    rng.shuffle(name)
    links = spark.createDataFrame([(name[i], name[i + 1]) for i in range(149)] + [(1000, 1001), (5, 5)], "a long, b long")
    got = {r.node: r.label for r in components(links).collect()}
    assert {got[name[i]] for i in range(150)} == {min(name[:150])} and got[1001] == 1000
