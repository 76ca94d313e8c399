"""The interval join: pairs by brute force, and the room that they take."""

import itertools
import random

import duckdb

from fewpass import catalog
from fewpass.operators import relational as rel

SF = "/root/testdata/sf0.001"


def test_pairs_of_repeated_times_are_whole_and_written_in_little_room(spark, tmp_path):
    c = duckdb.connect()
    c.execute(f"copy (select event_id + k * 1000 as event_id, ts, user_id, event_type, value, props from read_parquet('{SF}/events.parquet'), range(60) r(k)) to '{tmp_path}/events.parquet' (format parquet)")
    c.execute(f"create view events as select * from read_parquet('{tmp_path}/events.parquet')")
    digest = "select count(*), sum(event_id), sum(span), sum((event_id * 31 + span * 17) % 1000003) from ({})"
    want = c.execute(digest.format(catalog.ORACLES["interval_join"])).fetchone()
    catalog.QUERIES["interval_join"](spark, str(tmp_path)).write.parquet(f"{tmp_path}/out")
    assert c.execute(digest.format(f"select * from read_parquet('{tmp_path}/out/*.parquet')")).fetchone() == want
    assert sum(p.stat().st_size for p in (tmp_path / "out").glob("*.parquet")) < 0.3 * want[0]


def test_spans_of_any_length_before_and_after_zero(spark):
    r = random.Random(3)
    points = [(i, r.choice([None, *range(-50, 50)]), f"p{i}") for i in range(400)]
    starts = [r.randrange(-60, 50) for _ in range(700)]
    spans = [(j, low, low + r.choice([-3, 0, 1, 7, 40]), {"of": j}) for j, low in enumerate(starts)] + [(700, None, 3, None), (701, 3, None, None)]
    got = rel.interval_join(spark.createDataFrame(points, "i long, at long, name string"), spark.createDataFrame(spans, "j long, low long, high long, more map<string,long>"), "at", "low", "high", 10)
    assert got.columns == ["i", "at", "name", "j", "low", "high", "more"]
    want = [(*p, *s) for p in points for s in spans if None not in (p[1], s[1], s[2]) and s[1] <= p[1] <= s[2]]
    assert sorted(map(repr, map(tuple, got.collect()))) == sorted(map(repr, want)) and len(want) > 10_000


def test_a_cell_of_many_blocks_and_no_spans_at_all(spark):
    points = spark.range(50).selectExpr("id as i", "id as at")
    spans = spark.range(1000).selectExpr("id as j", "id % 40 as low", "id % 40 + 5 as high")
    assert rel.interval_join(points, spans, "at", "low", "high", 1000).count() == sum(j % 40 <= i <= j % 40 + 5 for i in range(50) for j in range(1000))
    assert rel.interval_join(points, spans.where("j < 0"), "at", "low", "high", 1000).count() == 0


def test_pairs_of_a_point_and_a_block_are_few_at_once(spark):
    points = spark.range(50).selectExpr("id as i", "id as at")
    spans = spark.range(1000).selectExpr("id as j", "id % 40 - 40 as low", "id % 40 + 60 as high")
    got = [(r.i, r.j) for r in rel.interval_join(points, spans, "at", "low", "high", 1000).collect()]
    assert sorted(got) == [(i, j) for i in range(50) for j in range(1000)]
    assert max(len([*run]) for _, run in itertools.groupby(got, lambda pair: pair[0])) <= 64
