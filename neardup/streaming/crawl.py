"""Structured Streaming over a crawl: update rates, redelivery, lookups, and the two-tier loop."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, functions as F
from pyspark.sql.streaming.query import StreamingQuery

from neardup.operators.incremental import Config, apply_updates
from neardup.operators.scratch import Scratch
from neardup.operators.state import StateStore
from neardup.sources.tables import crawl_files

#: Pages as the crawler delivers them.
CRAWL = "page_id long, version int, lang string, text string, redirect_to long, op string, crawl_ts timestamp"
TRACE = "seq long, page_id long, crawl_ts timestamp, op string"


def crawl_stream(spark, path: str, schema: str = CRAWL, files_per_trigger: int = 8) -> DataFrame:
    return crawl_files(spark, path, schema, files_per_trigger=files_per_trigger)


def update_rate(pages: DataFrame, kind: str = "tumbling", late: str = "1 day") -> DataFrame:
    """Updates per window; batch frames get the same counts."""
    marked = pages.withWatermark("crawl_ts", late) if pages.isStreaming else pages
    if kind == "tumbling":
        w = F.window("crawl_ts", "1 day")
    elif kind == "sliding":
        w = F.window("crawl_ts", "2 days", "1 day")
    elif kind == "session":
        w = F.session_window("crawl_ts", "6 hours")
    else:
        raise ValueError(f"unknown window {kind}")
    return marked.groupBy(w.alias("w"), "op").agg(F.count("*").alias("updates")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "op", "updates")


def without_redelivery(pages: DataFrame, late: str = "1 day") -> DataFrame:
    """Each (page, version) once within the watermark."""
    if pages.isStreaming:
        return pages.withWatermark("crawl_ts", late).dropDuplicatesWithinWatermark(["page_id", "version"])
    return pages.dropDuplicates(["page_id", "version"])


def known_pages(pages: DataFrame, membership: DataFrame) -> DataFrame:
    """Stream-static join: the stored group of each arriving page, if any."""
    return pages.join(membership, "page_id", "left").withColumn("is_known", F.col("group_id").isNotNull())


def answered(requests: DataFrame, answers: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream join: status requests (page_id, asked_ts) with answers (page_id, answered_ts) in time."""
    r = requests.withWatermark("asked_ts", within).alias("r")
    a = answers.withWatermark("answered_ts", within).alias("a")
    on = F.expr(f"r.page_id = a.page_id AND a.answered_ts >= r.asked_ts AND a.answered_ts <= r.asked_ts + INTERVAL {within}")
    lag = F.unix_micros("a.answered_ts") - F.unix_micros("r.asked_ts")
    return r.join(a, on).select(F.col("r.page_id").alias("page_id"), "asked_ts", "answered_ts", (lag / 1e6).alias("lag_s"))


class Accumulator:
    """Tier 2 accumulation: pages wait in a table until enough have come or one has waited long.

    The table, not the stream's state, holds texts; ``ready`` says when to run.
    """

    def __init__(self, spark, path: str, min_batch: int = 1, max_wait_batches: int = 10):
        self.spark, self.path, self.min_batch, self.max_wait = spark, path, min_batch, max_wait_batches

    def add(self, batch: DataFrame, batch_id: int) -> None:
        # A folder per batch id: a replayed batch overwrites its own folder.
        batch.write.mode("overwrite").parquet(f"{self.path}/batch={batch_id}")

    def pending(self, after: int) -> DataFrame:
        return self.spark.read.option("basePath", self.path).parquet(self.path).where(F.col("batch") > after)

    def ready(self, after: int, batch_id: int) -> bool:
        n = self.pending(after).count()
        return n >= self.min_batch or (n > 0 and batch_id - after >= self.max_wait)


def run_two_tier(stream: DataFrame, store: StateStore, cfg: Config, checkpoint: str, pending_path: str, min_batch: int = 1, max_wait_batches: int = 10, on_commit: Callable[[dict], None] | None = None) -> StreamingQuery:
    """Micro-batches of pages into versioned state; each commit carries the last batch it holds."""
    spark = stream.sparkSession
    waiting = Accumulator(spark, pending_path, min_batch, max_wait_batches)

    def step(batch: DataFrame, batch_id: int) -> None:
        done = store.pointer()["batch"]
        if batch_id <= done:
            return
        waiting.add(batch, batch_id)
        if not waiting.ready(done, batch_id):
            return
        scratch = Scratch(spark, "stream")
        state, counts = apply_updates(store.load(), waiting.pending(done).drop("batch", "crawl_ts"), cfg, scratch=scratch)
        if store.commit(state, batch_id) and on_commit:
            on_commit(counts | {"batch": batch_id})
        scratch.close()

    return stream.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
