"""Streams: results of any size, and rows that tasks bring in any order."""

import datetime

from fewpass.streaming import order, sources, windows

SF = "/root/testdata/sf0.001"


def test_complete_results_are_read_from_files_and_not_from_the_driver(spark):
    out = sources.run_to_end(windows.session_counts(sources.stream_table(spark, SF, "events"), "2 hours", "user_id", "30 days"), "complete")
    assert out.inputFiles() and out.groupBy().sum("n").first()[0] == spark.read.parquet(f"{SF}/events.parquet").count()


def test_complete_results_are_those_of_the_last_batch(spark, tmp_path):
    events = spark.read.parquet(f"{SF}/events.parquet")
    for i in range(3):
        events.where(f"event_id % 3 = {i}").coalesce(1).write.mode("append").parquet(str(tmp_path / "events"))
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "events"))
    out = sources.run_to_end(windows.bucket_counts_stream(stream, "event_type"), "complete")
    assert sorted(map(tuple, out.collect())) == sorted(map(tuple, events.groupBy("event_type").count().collect()))
    empty = spark.readStream.schema(events.schema).parquet(str(tmp_path / "events")).where("false")
    assert sources.run_to_end(windows.bucket_counts_stream(empty, "event_type"), "complete").count() == 0


def watched(spark, path, rows):
    start = datetime.datetime(2024, 1, 1)
    df = spark.createDataFrame([(n, u, start + datetime.timedelta(seconds=s)) for n, u, s in rows], "event_id long, user_id long, ts timestamp")
    df.repartition(7).write.parquet(str(path))
    stream = spark.readStream.schema(df.schema).parquet(str(path))
    return {r.user_id: (r.rows, r.violations) for r in sources.run_to_end(order.watch_order(stream, "user_id", "ts", "event_id"), "update").collect()}


def test_alarm_judges_rows_in_the_order_in_which_they_were_shipped(spark, tmp_path):
    rows = [(i, i % 3, i) for i in range(3000)]
    assert watched(spark, tmp_path / "a", rows) == {u: (1000, 0) for u in range(3)}
    late = [(i, 0, i - 50 if i % 100 == 99 else i) for i in range(1000)]
    assert watched(spark, tmp_path / "b", late) == {0: (1000, 10)}
