import hashlib
import random
import re

from fewpass.llm import decontaminate as d

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def brute(text, items, window):
    low = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    words = WORD.findall(low)
    hit, names = set(), set()
    for name, body in items:
        own = WORD.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in body or ""))
        size = min(window, len(own))
        for i in range(len(own) - size + 1 if own else 0):
            for j in range(len(words) - size + 1):
                if words[j : j + size] == own[i : i + size]:
                    hit.update(range(j, j + size))
                    names.add(str(name))
    return len(words), len(hit), len(names), hashlib.sha256(",".join(sorted(names)).encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(words)


def fixture():
    rng = random.Random(3)
    vocabulary = ["alpha", "Béta", "gamma", "d4", "été", "Ω", "run"]
    items = [(i, " ".join(rng.choice(vocabulary) for _ in range(rng.choice([0, 1, 2, 5, 9, 14])))) for i in range(12)] + [(12, None), (13, "...")]
    docs = [(i, ", ".join(rng.choice(vocabulary + ["x", "y", "z"] * 3) for _ in range(rng.choice([0, 3, 40, 200]))), "EXTRA") for i in range(60)]
    docs += [(100, None, "q"), (101, "", "q"), (102, items[5][1].upper(), "q"), (102, items[5][1], "q"), (103, "İ K ſ " + (items[6][1] or ""), "q")]
    return docs, items


def check(spark, window, most):
    docs, items = fixture()
    df = spark.createDataFrame(docs, "doc_id long, text string, n_words string")
    tests = spark.createDataFrame(items, "item_id long, text string")
    got = d.digest_columns(d.contamination(df, tests, window=window, most_nodes=most)).collect()
    want = sorted((i, *brute(t, items, window)) for i, t, _ in docs)
    assert sorted(map(tuple, got)) == want
    assert any(w[2] for w in want)


def test_against_brute_force(spark):
    check(spark, 5, 1 << 20)


def test_several_automata_give_the_same(spark):
    check(spark, 5, 150)


def test_spans_point_into_the_original(spark):
    items = [(1, "red fox jumps")]
    text = "Ω… (Red  FOX, jumps) over"
    n, h, names, spans = d.Matcher([("1", items[0][1])], 3).scan(text)
    assert (n, h, names) == (5, 3, ["1"]) and text[spans[0][2] : spans[0][3]] == "Red  FOX, jumps"


def test_empty_tables_and_stage(spark):
    none = spark.createDataFrame([], "item_id long, text string")
    df = spark.createDataFrame([(1, "a b"), (2, None)], "doc_id long, text string")
    assert d.contamination(df, none).where("contaminated").count() == 0
    assert d.contamination(df.limit(0), none).count() == 0
    left = d.drop_contaminated(df, spark.createDataFrame([(1, "A b")], "item_id long, text string"))
    assert [r.doc_id for r in left.collect()] == [2] and left.columns == df.columns


def test_results_do_not_depend_on_the_number_of_automata(spark):
    docs, items = fixture()
    hit = items[5][1]
    docs += [(None, hit, "q"), (None, hit, "q"), (None, "x y", "q"), (7, "x y z", "q"), (7, hit, "q"), (None, "no idea", "q")]
    items += [(None, "no idea"), (None, "alpha no")]
    df = spark.createDataFrame(docs, "doc_id long, text string, n_words string")
    tests = spark.createDataFrame(items, "item_id long, text string")
    key = lambda r: (str(r[0]), *r[1:])
    want = sorted(((i, *brute(t, [x for x in items if x[0] is not None], 5)) for i, t, _ in docs if t != "no idea"), key=key)
    for most in (1 << 20, 150):
        got = d.digest_columns(d.contamination(df, tests, window=5, most_nodes=most)).collect()
        lone = [tuple(r)[1:] for r in got if r.doc_id is None and r.n_words == 2 and r.n_hit == 2]
        assert lone == [(2, 2, 1, d.digest([]), True)]
        assert sorted((tuple(r) for r in got if tuple(r)[1:] != lone[0]), key=key) == want
        left = d.drop_contaminated(df, tests, window=5, most_nodes=most)
        assert sorted((str(r.doc_id) for r in left.collect())) == sorted(str(w[0]) for w in want if not w[5])
