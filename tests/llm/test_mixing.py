import duckdb

from fewpass.llm import mixing

MID = "/root/testdata/sf0.01"


def rows(spark, data):
    return spark.createDataFrame(data, "doc_id long, text string, source string, size string, start int")


def test_odd_rows(spark):
    data = [(1, "a b c", "x", "s", 1), (1, "a b c", "x", "s", 1), (2, None, None, "s", 1), (3, " \t ", "y", "s", 1), (4, "w " * 50, "é", "s", 1), (5, "one", None, "s", 1), (None, "n n", "x", "s", 1)]
    out = mixing.per_document(mixing.plan(rows(spark, data))).collect()
    assert len(out) == len(data) and all(r.taken <= 3 * r["size"] for r in out)
    assert {r["size"] for r in out if r.doc_id == 4} == {50} and {r["size"] for r in out if r.doc_id == 2} == {0}
    assert abs(sum({r.source_size: r.target for r in out if r.target}.values())) > 0
    assert mixing.per_document(mixing.plan(rows(spark, []))).count() == 0


def test_targets_fill_up_to_the_stops(spark):
    sized = spark.createDataFrame([("a", 10), ("b", 500), ("c", 20), ("d", 70), (None, 400)], "source string, size long")
    got = {r.source: (r.source_size, r.target) for r in mixing.budgets(sized).collect()}
    weights = {"a": 1, "b": 2, "c": 3, "d": 1, None: 2}
    left, live, target = 1000.0, set(got), {}
    while True:
        level = left / sum(weights[s] for s in live)
        over = {s for s in live if weights[s] * level > 3 * got[s][0]}
        if not over:
            break
        for s in over:
            target[s] = 3.0 * got[s][0]
        live, left = live - over, left - sum(target[s] for s in over)
    target |= {s: weights[s] * level for s in live}
    assert all(abs(got[s][1] - target[s]) < 1e-9 for s in got) and abs(sum(target.values()) - 1000) < 1e-9


def test_against_duckdb_and_near_targets(spark):
    df = spark.read.parquet(f"{MID}/documents.parquet")
    got = sorted(map(tuple, mixing.per_document(mixing.plan(df)).collect()))
    want = sorted(duckdb.sql(mixing.ORACLE.format(docs=f"read_parquet('{MID}/documents.parquet')") + mixing.ORACLE_PER_DOCUMENT).fetchall())
    assert got == want
    by = {}
    for _, size, source_size, target, taken, _ in got:
        by.setdefault((source_size, target), []).append((taken, size))
    assert all(abs(sum(t for t, _ in v) - k[1]) <= max(s for _, s in v) for k, v in by.items())


def test_curriculum_follows_the_schedule(spark):
    df = spark.read.parquet(f"{MID}/documents.parquet")
    out = mixing.curriculum(df).toPandas()
    assert list(out.columns[:-2]) == df.columns and out.mix_due.is_monotonic_increasing and out.mix_due.between(0, 1).all()
    planned = mixing.plan(df).toPandas()
    assert len(out) == (planned.copies * planned["rows"]).sum()
    early = out[out.mix_due < 0.5].groupby("source").size() / out.groupby("source").size()
    order = sorted(early.index, key=lambda s: s.encode())
    assert early[order[0]] > 0.55 > early[order[1]] > 0.42 > early[order[2]]


def test_curriculum_with_clashing_columns(spark):
    df = spark.createDataFrame([(i, "w " * (i + 1), "s", 9, 9, 9, 9, 9) for i in range(4)], "doc_id long, text string, source string, size int, start int, copies int, mix_due int, target int")
    out = mixing.curriculum(df)
    assert out.columns == ["doc_id", "text", "source", "size", "start", "copies", "target", "mix_copy", "mix_due"]
    assert {r.doc_id for r in out.collect()} == {0, 1, 2, 3} and {r.size for r in out.collect()} == {9}
