import math
from collections import Counter

import numpy as np

from fewpass.llm import toxicity as t

MID = "/root/testdata/sf0.01"


def test_folding():
    assert t.fold("Ｉ Ｄ 1d10т, STUPІD!!") == " i d idiot stupid "
    assert t.fold(None) == t.fold("…") == "  "


def test_exceptions_and_overlaps():
    lexicon = t.Lexicon({" bad": 2.0, " bad apple ": 1.0, " rot ": 3.0}, frozenset({"not bad"}), (-2.0, 1.0, 1.0)).compiled()
    total = lambda s: lexicon.features(s)[0]
    assert total("not bad") == 0 and abs(total("so badly") - math.log1p(2)) < 1e-12
    assert abs(total("bad rot") - math.log1p(5)) < 1e-12 and total("rotten") == 0
    assert lexicon.score("bad") > lexicon.score("bad" + " word" * 300) > lexicon.score("") == lexicon.score(None)
    brute = sum(3.0 for w in t.fold("a rot r0t rot").split() if w == "rot")
    assert abs(total("a rot r0t rot") - math.log1p(brute)) < 1e-12


def test_held_out_accuracy(spark):
    docs, labels = spark.read.parquet(f"{MID}/documents.parquet"), spark.read.parquet(f"{MID}/labels.parquet")
    lexicon = t.train(docs, labels)
    out = t.score(docs.withColumnRenamed("n_chars", "score"), lexicon).toPandas().merge(labels.toPandas(), on="doc_id")
    test = out[out.held_out]
    assert ((test.predicted == test.toxic).mean()) > 0.93 and out.score.between(0, 1).all()
    assert out[out.toxic == 1].score.median() > 0.9 and out[out.toxic == 0].score.median() < 0.1


def test_odd_tables(spark):
    docs = spark.createDataFrame([(1, None), (1, "x"), (None, "idiot")], "doc_id long, text string")
    labels = spark.createDataFrame([], "doc_id long, toxic int")
    lexicon = t.train(docs, labels)
    assert {r.predicted for r in t.score(docs, lexicon).collect()} == {0} and t.score(docs.limit(0), lexicon).count() == 0


def brute_matches(weights, folded):
    """(word, weight, phrases) of every matched word, by looking each word up."""
    words = folded.split()
    out = []
    for i, w in enumerate(words):
        own = [weights[e] for e in [f" {w} ", *(f" {w[:n]}" for n in t.BEGINNINGS if n <= len(w))] if e in weights]
        if own:
            out.append((max(own), {" ".join(words[max(0, i - 1) : i + 1]), " ".join(words[i : i + 2])}))
    return out


def brute_lexicon(rows):
    """(weights, exceptions, cells) from (folded text, toxic) rows, by counting over them one after the other."""
    n = {k: sum(y == k for _, y in rows) for k in (True, False)}
    seen = {k: Counter(e for x, y in rows if y == k for e in t.entries(x)) for k in (True, False)}
    least = max(t.MIN_ROWS, math.ceil(t.MIN_SHARE * n[True]))
    odds = {e: math.log((c + 0.5) / (n[True] + 1)) - math.log((seen[False][e] + 0.5) / (n[False] + 1)) for e, c in seen[True].items() if c >= least}
    weights = {e: w for e, w in odds.items() if w >= t.MIN_ODDS and not any(odds.get(e[: k + 1], -9) >= w - 0.5 for k in t.BEGINNINGS if k + 1 < len(e))}
    uses = {k: Counter(p for x, y in rows if y == k for p in {p for _, own in brute_matches(weights, x) for p in own if " " in p}) for k in (True, False)}
    rate = n[True] / len(rows)
    exceptions = {p for p, c in uses[False].items() if c >= t.CLEAN_USES and uses[True][p] < rate / 2 * (uses[True][p] + c)}
    return weights, exceptions


def brute_features(weights, exceptions, text):
    folded = t.fold(text)
    total = sum(w for w, own in brute_matches(weights, folded) if not own & exceptions)
    return (math.log1p(total), math.log1p(1000 * total / (len(folded.split()) + 10))) if total else (0.0, 0.0)


def test_against_brute_force(spark):
    """The same lexicon, exceptions and scores without automaton, Spark or partial sums; the fit is where its gradient vanishes."""
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{MID}/documents.parquet").collect()}
    marks = {r.doc_id: r.toxic for r in spark.read.parquet(f"{MID}/labels.parquet").collect()}
    rows = [(t.fold(docs[i]), y > 0) for i, y in marks.items() if not t.held_out(i) and i in docs]
    weights, exceptions = brute_lexicon(rows)
    frame = spark.createDataFrame([*docs.items(), (None, "x"), (10**9, None), (10**9 + 1, "kill " * 60_000)], "doc_id long, text string")
    lexicon = t.train(frame, spark.createDataFrame([*marks.items()], "doc_id long, toxic int"))
    assert lexicon.weights.keys() == weights.keys() and all(abs(lexicon.weights[e] - w) < 1e-9 for e, w in weights.items())
    assert lexicon.exceptions == exceptions and weights
    x = np.array([[1, *(round(v * t.GRID) / t.GRID for v in brute_features(weights, exceptions, docs[i]))] for i, y in marks.items() if not t.held_out(i) and i in docs])
    y = np.array([v for _, v in rows], float)
    beta = np.array(lexicon.fit)
    slope = x.T @ (y - 1 / (1 + np.exp(-x @ beta))) - np.array([1e-6, 1e-2, 1e-2]) * max(1.0, len(y) / 1000) * beta
    assert np.abs(slope).max() < 1e-3
    got = {r.doc_id: r for r in t.score(frame, lexicon).collect()}
    for i, text in [*docs.items(), (10**9, None), (10**9 + 1, "kill " * 60_000)]:
        z = beta @ [1, *brute_features(weights, exceptions, text)]
        assert abs(got[i].score - 1 / (1 + math.exp(-max(-30, min(30, z))))) < 1e-9 and got[i].predicted == int(got[i].score >= 0.5)
