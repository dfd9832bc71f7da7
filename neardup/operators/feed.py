"""Stored duplicate status: what the pipeline uses without waiting for an answer.

Answers are appended as they come; the latest answer of a page is a view on them. A request
is served from the answers there are at its time, and its own answer comes later.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

FEED = "page_id long, asked_ts timestamp, answered_ts timestamp, status string, winner_id long, batch long"


def append_answers(spark: SparkSession, path: str, answers: DataFrame, batch: int) -> None:
    """Adds a batch's answers (page_id, asked_ts, answered_ts, status, winner_id); a batch that comes again replaces itself."""
    answers.select("page_id", "asked_ts", "answered_ts", "status", "winner_id").write.mode("overwrite").parquet(f"{path}/batch={batch}")


def stored_answers(spark: SparkSession, path: str) -> DataFrame:
    """All answers in the feed's folder."""
    return spark.read.schema(FEED).parquet(path)


def latest_status(feed: DataFrame) -> DataFrame:
    """The latest answer of each page; of several at one time the one of the later batch. Combined before it moves."""
    rest = [c for c in feed.columns if c != "page_id"]
    return feed.groupBy("page_id").agg(F.max_by(F.struct(*rest), F.struct("answered_ts", *(["batch"] if "batch" in rest else []))).alias("r")).select("page_id", "r.*")


def served(requests: DataFrame, answers: DataFrame) -> DataFrame:
    """requests (seq, page_id, asked_ts) with the answer each is served from: the page's latest by then, or none.

    answers: page_id, answered_ts, answer (any column). An as-of join per page in one pass.
    """
    kind = F.struct("answered_ts", "answer")
    events = answers.select("page_id", F.col("answered_ts").alias("at"), F.lit(0).alias("turn"), kind.alias("a"), F.lit(None).cast("long").alias("seq"))
    asked = requests.select("page_id", F.col("asked_ts").alias("at"), F.lit(1).alias("turn"), F.lit(None).alias("a"), F.col("seq").cast("long").alias("seq"))
    order = Window.partitionBy("page_id").orderBy("at", "turn", F.coalesce(F.col("a.answer").cast("long"), F.lit(0)), "seq").rowsBetween(Window.unboundedPreceding, 0)
    known = events.unionByName(asked).withColumn("used", F.last("a", ignorenulls=True).over(order)).where("turn = 1")
    return known.select("seq", "page_id", F.col("at").alias("asked_ts"), F.col("used.answer").alias("used"), F.col("used.answered_ts").alias("used_ts"))
