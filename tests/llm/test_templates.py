import hashlib
import os
import random
from collections import Counter, defaultdict

import numpy as np
import pytest

from fewpass.llm import common
from fewpass.llm import templates as t


def brute(docs, min_docs, depth, share, constant):
    """docs: distinct (id, text)."""
    lines = {}
    for d, text in docs:
        for k, x in enumerate((text or "").split("\n")):
            if tokens := x.split():
                lines[d, k] = tuple(t.FIELD if t.is_field(w) else w for w in tokens)
    leaf = lambda s: (len(s), s[:depth])
    size, at = Counter(), Counter()
    for s in lines.values():
        size[leaf(s)] += 1
        at.update((leaf(s), i, w) for i, w in enumerate(s))
    where = defaultdict(set)
    for key, s in lines.items():
        firm = [at[leaf(s), i, w] >= share * size[leaf(s)] for i, w in enumerate(s)]
        made = tuple(w if f else t.FIELD for w, f in zip(s, firm, strict=True)) if sum(firm) >= constant * len(s) else s
        where[leaf(s), made].add(key)
    gone = defaultdict(set)
    for keys in where.values():
        if len({d for d, _ in keys}) >= min_docs:
            for d, k in keys - {min(keys)}:
                gone[d].add(k)
    out = []
    for d, text in docs:
        own = (text or "").split("\n")
        left = "\n".join(x for k, x in enumerate(own) if k not in gone[d])
        out.append((d, len(own), len(gone[d]), hashlib.sha256(left.encode()).hexdigest()))
    return sorted(out)


def corpus(seed):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 8)))
    prose = lambda n: " ".join(word() for _ in range(n))
    docs = []
    for i in range(60):
        own = [prose(rng.randint(1, 12)) for _ in range(rng.randint(0, 4))]
        if rng.random() < 0.6:
            own.append(f"Posted by {word()} on {rng.randint(1, 31)} May under the free  licence")
        if rng.random() < 0.4:
            own.append("All rights reserved")
        if rng.random() < 0.3:
            own.append(f"All rights {word()}")
        if rng.random() < 0.3:
            own.append(f"the one and {prose(6)}")
        own += [""] * rng.randint(0, 2) + (["All rights reserved"] if rng.random() < 0.1 else [])
        rng.shuffle(own)
        docs.append((i, "\n".join(own)))
    return docs + [(100, None), (101, ""), (102, "\r\n  \n x"), (103, "All\trights reserved\n" + "w " * 5000)]


@pytest.mark.parametrize(("seed", "min_docs", "share"), [(1, 10, 0.1), (2, 3, 0.3), (3, 2, 0.05)])
def test_against_brute_force(spark, seed, min_docs, share):
    docs = corpus(seed)
    df = spark.createDataFrame([(i, x, 5) for i, x in docs], "doc_id long, text string, lines int")
    got = sorted(map(tuple, t.report(df, min_docs=min_docs, share=share).collect()))
    assert got == brute(docs, min_docs, t.DEPTH, share, t.CONSTANT)
    assert sum(r[2] for r in got) > 20


def test_stage_keeps_rows_and_columns(spark):
    rows = [(i, f"Call 555-{i} now for help\nbody {chr(97 + i)}", "s", 40) for i in range(12)] + [(None, "Call 9 now for help", "s", 19), (3, "Call 555-3 now for help\nbody d", "s", 40)]
    df = spark.createDataFrame(rows, "doc_id long, text string, row string, n_chars long")
    out = t.drop_templates(df).collect()
    assert len(out) == len(rows) and out[0].asDict().keys() == {"doc_id", "text", "row", "n_chars"}
    kept = [r for r in out if "help" in r.text]
    assert {r.doc_id for r in kept} == {None} and all(r.n_chars == len(r.text) for r in out if r.doc_id is not None)
    assert t.drop_templates(df.limit(0)).count() == 0


def test_plain_variable_in_fourth_place(spark):
    rows = [(i, f"Report filed by {chr(97 + i)}nn for the office") for i in range(20)]
    got = {r.doc_id: r.n_dropped for r in t.report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {i: int(i > 0) for i in range(20)}


def test_templates_of_few_documents(spark):
    passage = " ".join(chr(97 + i % 26) * (1 + i // 26) for i in range(60))
    rows = [(1, f"{passage}\nown one"), (2, f"own two\n{passage}"), (3, "All rights reserved.\nYes."), (4, "All rights reserved.\nYes."), (5, "All rights reserved.")]
    got = {r.doc_id: r.n_dropped for r in t.report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: 0, 2: 1, 3: 0, 4: 2, 5: 1}


def test_filter_leaves_nothing_out(spark):
    own = [random.Random(5).getrandbits(63) - (1 << 62) for _ in range(3000)]
    made = common.Filter(spark.createDataFrame([(x,) for x in own] + [(None,)], "leaf long"), bits=1 << 17)
    assert made(np.array(own)).all() and made(np.array(own) + 1).mean() < 0.05
    assert not common.Filter(spark.createDataFrame([], "leaf long"), bits=1 << 10)(np.arange(9)).any()


def test_staged_folders_go(spark):
    with common.swept(spark):
        path = common.stage(spark.range(5), "gone").inputFiles()[0].rpartition("/")[0]
        assert spark.read.parquet(path).count() == 5
    kept = common.stage(spark.range(3), "kept")
    assert not os.path.exists(path.removeprefix("file://")) and kept.count() == 3
