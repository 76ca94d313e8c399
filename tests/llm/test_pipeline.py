"""The pipeline, each stage against a brute-force version of itself on the stage's own input."""

import hashlib

import duckdb
import pytest

import corpus_pipeline
from fewpass.llm import decontaminate, mixing, templates
from fewpass.llm.queries import ORACLES, QUERIES
from tests.llm.test_decontaminate import brute as brute_contamination
from tests.llm.test_jaccard import brute as brute_components
from tests.llm.test_templates import brute as brute_lines

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    """Paths of the input and of every stage's output."""
    folder = tmp_path_factory.mktemp("pipeline")
    paths = [f"{SF}/documents.parquet"]
    for name, step in corpus_pipeline.STAGES:
        step(spark, spark.read.parquet(paths[-1]), SF).write.parquet(path := f"{folder}/{name}")
        paths.append(path)
    return paths


def rows(spark, path):
    return {r.doc_id: r for r in spark.read.parquet(path).collect()}


def test_columns_and_order_of_stages(spark, stages):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_classifier", "line_dedup", "jaccard_join", "benchmark_decontamination", "mixing"]
    columns = spark.read.parquet(stages[0]).columns
    assert all(spark.read.parquet(p).columns == columns for p in stages[1:5])


def test_quality_keeps_clean_rows_whole(spark, stages):
    before, after = rows(spark, stages[0]), rows(spark, stages[1])
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    good = [d for d, q in labels.items() if q == 1 and d in before]
    bad = [d for d, q in labels.items() if q == 0 and d in before]
    assert all(before[d] == r for d, r in after.items())
    # sixty documents teach a model of words little: it finds some of the junk here, four fifths on larger tables (test_kneser)
    assert sum(d in after for d in good) >= 0.95 * len(good) and sum(d in after for d in bad) / len(bad) < 0.8


def test_lines(spark, stages):
    before, after = rows(spark, stages[1]), rows(spark, stages[2])
    want = brute_lines([(d, r.text) for d, r in before.items()], templates.MIN_DOCS, templates.DEPTH, templates.SHARE, templates.CONSTANT)
    assert {d: hashlib.sha256(r.text.encode()).hexdigest() for d, r in after.items()} == {d: digest for d, _, _, digest in want}
    assert all(r.n_chars == len(r.text) for d, r in after.items() if r.text != before[d].text)


def test_one_of_each_group(spark, stages):
    before, after = rows(spark, stages[2]), rows(spark, stages[3])
    want = {d for d, _, c in brute_components([(d, r.text) for d, r in before.items()], 5, 80) if d == c}
    assert set(after) == want and all(before[d] == r for d, r in after.items())


def test_contaminated_documents_go(spark, stages):
    before, after = rows(spark, stages[3]), rows(spark, stages[4])
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    matcher = decontaminate.Matcher([(str(i), t) for i, t in items])
    want = set()
    for d, r in before.items():
        n, h, _, _ = matcher.scan(r.text)
        if h:
            assert (n, h) == brute_contamination(r.text, items, decontaminate.WINDOW)[:2]
        if not (h and 20 * h >= n):
            want.add(d)
    assert set(after) == want


def test_mix(spark, stages):
    want = dict(duckdb.sql(mixing.ORACLE.format(docs=f"read_parquet('{stages[4]}/*.parquet')") + "select doc_id, copies from counted where copies > 0").fetchall())
    out = spark.read.parquet(stages[5])
    assert {r.doc_id: r["count"] for r in out.groupBy("doc_id").count().collect()} == want
    due = [r.mix_due for r in out.select("mix_due").collect()]
    assert all(0 <= t <= 1 for t in due)


def test_run_gives_the_last_stage(spark, stages):
    got = corpus_pipeline.run(spark, SF)
    key = lambda df: sorted((r.doc_id, r.mix_copy, round(r.mix_due, 9), r.text) for r in df.collect())
    assert key(got) == key(spark.read.parquet(stages[5]))


def test_registered_names():
    assert sorted(int(q[2:].split("_")[0]) for q in QUERIES) == list(range(1, 11)) and set(ORACLES) <= set(QUERIES)
