from datetime import datetime, timedelta

from pyspark.sql import functions as F

from offerloom.streaming import feeds


def files(spark, path, schema, *parts):
    for rows in parts:
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)


def test_output_modes(spark, tmp_path):
    s = files(spark, str(tmp_path / "feed"), "k string, v long", [("a", 1), ("b", 1)], [("a", 5)], [("c", 2), ("a", 1)])
    counted = s.groupBy("k").agg(F.sum("v").alias("n"))
    want = [("a", 7), ("b", 1), ("c", 2)]
    assert sorted(map(tuple, feeds.drained(counted, "complete").collect())) == want
    assert sorted(map(tuple, feeds.drained(counted, "update", ["k"]).collect())) == want
    assert sorted(map(tuple, feeds.drained(s).collect())) == [("a", 1), ("a", 1), ("a", 5), ("b", 1), ("c", 2)]


def test_late_rows_count_nowhere(spark, tmp_path):
    begin = datetime(2024, 1, 1)
    spark.createDataFrame([(i, begin + timedelta(hours=i)) for i in range(24 * 6)], "event_id long, ts timestamp").write.parquet(str(tmp_path / "events.parquet"))
    got = {r.start: r.n for r in feeds.op_stream_late(spark, str(tmp_path)).collect()}
    first = 1704067200
    assert got == {first + d * feeds.DAY: 24 for d in range(5)}  # the sixth day is still open


def test_late_of_empty_table(spark, tmp_path):
    spark.createDataFrame([], "event_id long, ts timestamp").write.parquet(str(tmp_path / "events.parquet"))
    assert feeds.op_stream_late(spark, str(tmp_path)).count() == 0


def test_restart_goes_on_where_it_stopped(spark, tmp_path):
    feed, out = str(tmp_path / "feed"), str(tmp_path / "out")
    s = files(spark, feed, "k long", [(1,), (2,)])
    feeds.by_batch(s, out, lambda b: b.withColumn("twice", F.col("k") * 2))
    files(spark, feed, "k long", [(3,)])
    again = spark.readStream.schema("k long").parquet(feed)
    feeds.by_batch(again, out, lambda b: b.withColumn("twice", F.col("k") * 2))
    feeds.by_batch(again, out)  # nothing new
    assert sorted((r.batch, r.k, r.twice) for r in spark.read.parquet(f"{out}/rows").collect()) == [(0, 1, 2), (0, 2, 4), (1, 3, 6)]


def test_matched_feed_equals_batch(spark, tmp_path):
    schema = "offer_id long, manufacturer string, category string"
    rows = [(i, "AB"[i % 2] if i % 7 else None, "c") for i in range(30)]
    s = files(spark, str(tmp_path / "feed"), schema, rows[::3], rows[1::3], rows[2::3])
    got = sorted(map(tuple, feeds.matched_feed(s, s.schema).collect()))
    want = sorted((a[0], b[0]) for a in rows for b in rows if a[0] < b[0] and a[1] and a[1] == b[1])
    assert got == want
