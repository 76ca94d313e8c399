import numpy as np
import pytest

from fewpass.llm import forest

MID = "/root/testdata/sf0.01"


def brute(ids, x, k, every):
    out = {}
    for i, v in zip(ids, x, strict=True):
        if i % every == 0:
            s = (x * v).sum(axis=1)
            out[i] = sorted((-a, j) for a, j in zip(s.tolist(), ids, strict=True) if j != i)[:k]
    return out


def recall(got, want, k):
    hit = [len({r.vec_id for r in got if r.query_id == q} & {j for _, j in w}) / len(w) for q, w in want.items() if w]
    return float(np.mean(hit))


def test_recall_and_scores_on_the_table(spark):
    df = spark.read.parquet(f"{MID}/embeddings.parquet")
    got = forest.nearest(df, cell=40, first=60, asks=5).collect()
    pdf = df.toPandas()
    x = np.stack(pdf.embedding.to_numpy()).astype(float)
    want = brute(pdf.vec_id.tolist(), x, 20, 20)
    assert recall(got, want, 20) >= 0.9 and len(got) == 20 * len(want)
    at = {i: v for i, v in zip(pdf.vec_id, x, strict=True)}
    for r in got:
        assert abs(r.score - float((at[r.query_id] * at[r.vec_id]).sum())) < 1e-12
    for q in want:
        own = sorted(((r.rank, -r.score, r.vec_id) for r in got if r.query_id == q))
        assert [o[1:] for o in own] == sorted(o[1:] for o in own) and [o[0] for o in own] == list(range(1, 21))


def grown(x, cell, depth=8):
    """(sphere, codes, cells) of vectors in memory."""
    sphere = forest.Sphere(x.shape[1], "float64", float(np.sqrt((x**2).sum(axis=1).max())), forest.TREES, forest.BITS, forest.SEED)
    codes = sphere.codes(x)
    counts = np.array([np.bincount(codes[:, t] >> (forest.BITS - depth), minlength=1 << depth) for t in range(forest.TREES)])
    return sphere, codes, forest.Cells(counts, forest.BITS, cell)


def test_cells_hold_every_entry_once():
    x = np.random.default_rng(3).standard_normal((3000, 6))
    x[:900] = x[0]  # one hot vector, which no prefix cuts
    _, codes, cells = grown(x, 100, depth=5)
    rooms = np.concatenate([cells.room(codes, t, np.arange(len(x))) for t in range(forest.TREES)])
    size = np.bincount(rooms)
    assert size.sum() == forest.TREES * len(x) and size.max() <= 200
    some = np.arange(0, 3000, 37)
    for length in (0, 2, 5):
        who, found = cells.rooms(codes[some], np.full(len(some), length))
        for i, q in enumerate(some):
            own = set(found[who == i].tolist())
            same = [(codes[:, t] >> (forest.BITS - length)) == (codes[q, t] >> (forest.BITS - length)) for t in range(forest.TREES)]
            want = {int(r) for t in range(forest.TREES) for r in rooms[t * len(x) : (t + 1) * len(x)][same[t]]}
            assert want <= own
    deep = cells.descend(codes[some], 50)
    assert all(sum((codes[:, t] >> (forest.BITS - d) == codes[q, t] >> (forest.BITS - d)).sum() for t in range(forest.TREES)) >= 50 for q, d in zip(some, deep.tolist(), strict=True))


def test_clustered_data_stop_early(spark):
    rng = np.random.default_rng(1)
    centres = rng.standard_normal((200, 32))
    x = centres[rng.integers(0, 200, 6000)] + 0.05 * rng.standard_normal((6000, 32))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    sphere, codes, cells = grown(x, 100)
    x32 = x.astype(np.float32)
    df = spark.createDataFrame([(i, v) for i, v in enumerate(x32.tolist())], "vec_id long, embedding array<float>")
    got = forest.nearest(df, k=10, every=60, cell=100, first=64).collect()
    want = brute(list(range(6000)), x32.astype(float), 10, 60)
    assert recall(got, want, 10) > 0.95
    kth = np.array([-w[-1][0] for w in want.values()])
    queries = sphere.codes(x[::60], query=True)
    length = np.minimum(cells.descend(queries, 64), cells.ascend(kth, forest.MISS, forest.TREES))
    size = np.bincount(np.concatenate([cells.room(codes, t, np.arange(6000)) for t in range(forest.TREES)]))
    assert size[cells.rooms(queries, length)[1]].sum() < 0.15 * 6000 * len(queries)


def test_lengths_duplicates_and_bad_vectors(spark):
    rng = np.random.default_rng(2)
    rows = [(i, (rng.standard_normal(8) * rng.uniform(0.1, 5)).tolist(), "l") for i in range(400)]
    rows += [(1000 + i, [1.0] * 8, "l") for i in range(50)] + [(1000, [1.0] * 8, "l")]
    rows += [(2000, None, "l"), (2020, [0.0] * 8, "l"), (2040, [float("nan")] * 8, "l"), (2060, [None] + [1.0] * 7, "l"), (2080, [1.0], "l"), (2100, [float("inf")] * 8, "l"), (None, [1.0] * 8, "l"), (2120, [], "l")]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, score string")
    got = forest.nearest(df, cell=30, first=60, asks=7).collect()
    good = {i: v for i, v, _ in rows if i is not None and (i < 400 or 1000 <= i < 1050)}
    want = brute(list(good), np.array(list(good.values())), 20, 20)
    assert {r.query_id for r in got} == set(want) and recall(got, want, 20) >= 0.9
    same = sorted((r.rank, r.vec_id) for r in got if r.query_id == 1000 and r.score == 8.0)
    assert [v for _, v in same] == sorted(v for _, v in same) and 1000 not in [v for _, v in same]


@pytest.mark.parametrize("n", [0, 1, 3])
def test_few_rows(spark, n):
    df = spark.createDataFrame([(20 * i, [float(i + 1), 1.0]) for i in range(n)], "vec_id long, embedding array<double>")
    assert forest.nearest(df).count() == n * (n - 1)
