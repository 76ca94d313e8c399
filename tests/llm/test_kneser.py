import random
import re
from collections import Counter, defaultdict

import numpy as np
import pytest

from fewpass.llm import kneser as k

MID = "/root/testdata/sf0.01"
TEXTS = ["the cat sat on the mat.", "The dog sat, on a log!", "été là-bas 42\nthe end", "THE | X | y", "", "aaaa aaaa", "the cat and the dog and the mat " * 3, "漢字漢 x 漢字y", "  \t\n"]
_WORD = re.compile("[\u3000-\uDFFF]|[0-9a-z\x80-\u2FFF\uE000-\U0010FFFF]+|[!-~]")


def tokens(text):
    return _WORD.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))


def brute(texts):
    """bits per word of a text, by a model counted with dictionaries."""
    rows = [tokens(x) for x in texts]
    own = Counter(w for r in rows for w in r)
    known = {w for w, c in own.items() if c > 1}
    size = lambda w: min(len(w.encode()), k.CLASSES)
    name = lambda w: w if w in known else size(w)
    types = Counter(size(w) for w in own if w not in known)
    pairs = Counter(p for r in rows for p in zip([0, *map(name, r)], map(name, r)))
    tails = Counter(w for _, w in pairs)
    times = lambda c: [sum(n == i for n in c.values()) for i in (1, 2, 3, 4)]
    cut = lambda c, d: d[min(c, 3) - 1] if c else 0
    d2, d1 = k.discounts(times(pairs)), k.discounts(times(tails))
    after = defaultdict(list)
    for (v, _), c in pairs.items():
        after[v].append(c)

    def p(v, w):
        mass = sum(tails.values())
        low = (tails[w] - cut(tails[w], d1)) / mass + sum(cut(c, d1) for c in tails.values()) / mass / (k.CLASSES + len(known))
        if v not in after:
            return low
        return (pairs[v, w] - cut(pairs[v, w], d2)) / sum(after[v]) + sum(cut(c, d2) for c in after[v]) / sum(after[v]) * low

    def bits(text):
        r = tokens(text)
        logs = [np.log2(p(v, name(w)) / (1 if w in known else max(1, types[size(w)]))) for v, w in zip([0, *map(name, r)], r)]
        return len(r), -sum(logs) / len(r) if r else None

    return bits


def test_words():
    raws = [x.encode() for x in TEXTS]
    hashes, sizes, offsets = k.words(np.frombuffer(b"".join(raws), np.uint8), np.concatenate(([0], np.cumsum([len(r) for r in raws]))))
    want = [w for x in TEXTS for w in tokens(x)]
    assert np.diff(offsets).tolist() == [len(tokens(x)) for x in TEXTS] and sizes.tolist() == [len(w.encode()) for w in want]
    assert len(dict(zip(hashes.tolist(), want, strict=True))) == len(set(want))


def test_long_texts_in_pieces(monkeypatch):
    raw = np.frombuffer((" ".join(TEXTS) * 3 + "x" * 80).encode(), np.uint8)
    whole = k.words(raw, np.array([0, len(raw)]))
    monkeypatch.setattr(k, "PIECE", 11)
    cut = k.words(raw, np.array([0, len(raw)]))
    assert all((a == b).all() for a, b in zip(whole, cut, strict=True))


@pytest.mark.parametrize("options", [{}, {"shard": 3, "frequent": 4, "bloom": 400}, {"shard": 9, "frequent": 0, "bloom": 8}])
def test_bits_are_those_of_the_model(spark, options):
    rng = random.Random(2)
    train = TEXTS + [" ".join(rng.choice(["red", "green", "blue", "dark", "light", "sea", "sky"]) for _ in range(rng.randint(1, 30))) for _ in range(30)] + [None]
    docs = [*train, "unseen words here, the sea", "the the the the", "zzzz " * 9, "red green blue " * 50]
    df = spark.createDataFrame([(i if i % 7 else None, x, "en" if i % 2 else None) for i, x in enumerate(docs)] + [(1, docs[1], "en")], "id long, text string, lang string")
    model, counts = k.train(spark.createDataFrame([(x,) for x in train], "text string"), **options)
    bits = brute(train)
    got = k.score(df, model, counts, "id", "text", "lang").collect()
    want = [(i if i % 7 else None, "en" if i % 2 else None, *bits(x)) for i, x in enumerate(docs)] + [(1, "en", *bits(docs[1]))]
    key = lambda r: (str(r[0]), str(r[1]), r[2], -1 if r[3] is None else round(r[3], 6))
    assert sorted(key((r.id, r.lang, r.n, r.bits)) for r in got) == sorted(map(key, want))
    assert len(model.grams) <= options.get("frequent", k.FREQUENT) and (not options or model.shards > 5)


def test_shares_add_up(spark):
    model, _ = k.train(spark.createDataFrame([(x,) for x in TEXTS], "text string"))
    assert abs(model.share[1 : 1 + k.CLASSES + len(model.vocabulary.known)].sum() - 1) < 1e-9


def test_every_word_that_occurs_twice_has_its_own_number(spark):
    """More words than fit 16 bits, each twice; a pair of the rarest of them counts as any other pair."""
    rows = [" ".join(f"w{i}" for i in range(at, at + 700)) for at in range(0, 70_000, 700)]
    rare = "w69998 w69999"
    train = [*rows, *rows[::-1], rare]
    model, counts = k.train(spark.createDataFrame([(x,) for x in train], "text string").repartition(4))
    assert len(model.vocabulary.known) == 70_000
    docs = spark.createDataFrame([(0, rare, "en"), (1, "w5 w69999 unseen", "en")], "id long, text string, lang string")
    got = {r.id: r.bits for r in k.score(docs, model, counts, "id", "text", "lang").collect()}
    bits = brute(train)
    assert got == {i: pytest.approx(bits(x)[1], abs=1e-6) for i, x in ((0, rare), (1, "w5 w69999 unseen"))}


def test_clean_stays_and_junk_goes(spark):
    docs, labels = spark.read.parquet(f"{MID}/documents.parquet"), spark.read.parquet(f"{MID}/labels.parquet")
    out = k.judge(docs.withColumnRenamed("n_chars", "keep"), labels).toPandas().merge(labels.toPandas(), on="doc_id")
    assert len(out) == labels.count()
    assert out[out.quality == 1].keep.mean() > 0.97 and out[out.quality == 0].keep.mean() < 0.25
    left = k.keep_good(docs, labels)
    assert left.columns == docs.columns and 0.75 * docs.count() < left.count() < docs.count()


def test_odd_tables(spark):
    docs = spark.createDataFrame([(1, None, None), (1, "x", "en"), (None, "y", "en")], "doc_id long, text string, lang string")
    none = spark.createDataFrame([], "doc_id long, quality int")
    assert [r.keep for r in k.judge(docs, none).collect()] == [True] * 3
    one = spark.createDataFrame([(1, 1), (1, 1), (None, 1)], "doc_id long, quality int")
    got = k.judge(docs, one).collect()
    assert len(got) == 3 and [r.keep for r in got if r.n_words == 0] == [False]
    assert k.keep_good(docs.limit(0), none).count() == 0


def test_rows_are_judged_by_id_and_text(spark):
    good = [" ".join(random.Random(i).choice(["red", "green", "blue", "sea", "sky"]) for _ in range(40)) for i in range(60)]
    junk = " ".join(f"x{i}q{i * 7}" for i in range(60))
    docs = [(i, t, "en") for i, t in enumerate(good)] + [(3, junk, "en"), (None, junk, "en"), (None, good[1], "en"), (None, junk, None), (5, None, "en")]
    left = k.keep_good(spark.createDataFrame(docs, "doc_id long, text string, lang string"), spark.createDataFrame([(i, 1) for i in range(60)], "doc_id long, quality int")).collect()
    assert junk not in {r.text for r in left} and None not in {r.text for r in left}
    assert {r.doc_id for r in left} == {*range(60), None}


def test_junk_in_other_scripts_goes(spark):
    for first, size in ((0x430, 32), (0x3B1, 25), (0x4E00, 3000)):  # Cyrillic, Greek, Han
        rng = random.Random(first)
        made = lambda: "".join(chr(first + rng.randrange(size)) for _ in range(rng.randint(3, 8)))
        vocabulary = [made() for _ in range(40)]
        docs = [(i, " ".join(rng.choice(vocabulary) if i < 300 else made() for _ in range(60)), "x") for i in range(330)]
        df = spark.createDataFrame(docs, "doc_id long, text string, lang string")
        trusted = spark.createDataFrame([(i, 1) for i in range(250)], "doc_id long, quality int")
        kept = {r.doc_id for r in k.keep_good(df, trusted).collect()}
        assert len([i for i in kept if i < 300]) >= 290 and not [i for i in kept if i >= 300]
