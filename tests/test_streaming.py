from datetime import datetime, timedelta

import pytest
from pyspark.sql import functions as F

from neardup.streaming.crawl import CRAWL, answered, crawl_stream, known_pages, update_rate, without_redelivery

DAY = datetime(2024, 1, 1)


def crawled(page, version=0, hours=0, op="new"):
    return (page, version, "en", "text", None, op, DAY + timedelta(hours=hours))


def write(spark, path, rows, schema=CRAWL):
    spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(str(path))


def drain(stream, name, tmp_path, mode="append"):
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    query.awaitTermination(120)
    return stream.sparkSession.table(name)


def test_redelivered_versions_pass_once(spark, tmp_path):
    src = tmp_path / "crawl"
    write(spark, src, [crawled(1), crawled(1), crawled(2)])
    write(spark, src, [crawled(1, 0, 1), crawled(1, 1, 2)])
    got = drain(without_redelivery(crawl_stream(spark, str(src), files_per_trigger=1)), "redelivered", tmp_path)
    assert sorted((r.page_id, r.version) for r in got.collect()) == [(1, 0), (1, 1), (2, 0)]


def test_stream_static_join_marks_known_pages(spark, tmp_path):
    src = tmp_path / "crawl"
    write(spark, src, [crawled(1), crawled(2), crawled(3)])
    members = spark.createDataFrame([(1, 1), (2, 1)], "page_id long, group_id long")
    got = drain(known_pages(crawl_stream(spark, str(src)), members), "known", tmp_path)
    assert sorted((r.page_id, r.group_id, r.is_known) for r in got.collect()) == [(1, 1, True), (2, 1, True), (3, None, False)]


def test_answers_join_requests_in_time(spark, tmp_path):
    write(spark, tmp_path / "asked", [(1, DAY), (2, DAY), (3, DAY)], "page_id long, asked_ts timestamp")
    late, early = DAY + timedelta(hours=2), DAY - timedelta(minutes=1)
    write(spark, tmp_path / "answers", [(1, DAY + timedelta(seconds=90)), (2, late), (3, early)], "page_id long, answered_ts timestamp")
    asked = crawl_stream(spark, str(tmp_path / "asked"), "page_id long, asked_ts timestamp")
    answers = crawl_stream(spark, str(tmp_path / "answers"), "page_id long, answered_ts timestamp")
    got = drain(answered(asked, answers), "answered", tmp_path)
    assert [(r.page_id, r.lag_s) for r in got.collect()] == [(1, 90.0)]


@pytest.mark.parametrize("kind", ["tumbling", "sliding", "session"])
def test_stream_and_batch_count_the_same_updates(spark, tmp_path, kind):
    src = tmp_path / "crawl"
    # The last row only moves the watermark past the windows before it.
    write(spark, src, [crawled(1), crawled(2, hours=1), crawled(1, 1, 30, "recrawl"), crawled(3, hours=50)])
    write(spark, src, [crawled(9, hours=400)])
    got = drain(update_rate(crawl_stream(spark, str(src), files_per_trigger=1), kind), f"rate_{kind}", tmp_path)
    want = update_rate(spark.read.schema(CRAWL).parquet(str(src)), kind).where(F.col("start") < F.lit(DAY + timedelta(hours=300)))
    key = lambda df: sorted(map(tuple, df.select("start", "end", "op", "updates").collect()))
    assert key(got) == key(want)


def test_unknown_window(spark):
    with pytest.raises(ValueError, match="unknown window"):
        update_rate(spark.createDataFrame([crawled(1)], CRAWL), "hopping")


@pytest.mark.parametrize("mode", ["update", "complete"])
def test_output_modes_give_the_batch_counts(spark, tmp_path, mode):
    src = tmp_path / "crawl"
    write(spark, src, [crawled(1), crawled(2, hours=1), crawled(1, 1, 30, "recrawl")])
    write(spark, src, [crawled(3, hours=2)])
    got = drain(update_rate(crawl_stream(spark, str(src), files_per_trigger=1)), f"mode_{mode}", tmp_path, mode)
    last = got.groupBy("start", "end", "op").agg(F.max("updates").alias("updates"))
    key = lambda df: sorted(map(tuple, df.select("start", "end", "op", "updates").collect()))
    assert key(last) == key(update_rate(spark.read.schema(CRAWL).parquet(str(src))))
