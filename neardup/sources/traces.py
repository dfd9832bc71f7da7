"""Deterministic crawl traces, page mutations and redirects, derived from the tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from neardup.functions.text import tokens

from .tables import load


def mutated_text(text: Column, other: Column, doc_id: Column) -> Column:
    """A recrawled page's text by class doc_id mod 10.

    0-2 unchanged; 3-5 one marker word more; 6-7 without its first quarter of words;
    8 another document's text; 9 the words in reverse order.
    """
    t = tokens(text)
    cls = F.pmod(doc_id, F.lit(10))
    return (
        F.when(cls <= 2, text)
        .when(cls <= 5, F.concat(text, F.lit(" recrawlmark")))
        .when(cls <= 7, F.array_join(F.slice(t, F.floor(F.size(t) / 4).cast("int") + 1, F.greatest(F.size(t), F.lit(1))), " "))
        .when(cls == 8, other)
        .otherwise(F.array_join(F.reverse(t), " "))
    )


def recrawl(docs: DataFrame, version: int = 1) -> DataFrame:
    """docs (page_id, lang, text, ...) with mutated texts; class 8 takes the text of page (id + 7) mod n."""
    n = docs.agg(F.max("page_id")).first()[0]
    size = (n if n is not None else 0) + 1
    other = docs.select(F.col("page_id").alias("o_id"), F.col("text").alias("o_text"))
    joined = docs.withColumn("o_key", F.when(F.col("page_id") % 10 == 8, (F.col("page_id") + 7) % size)).join(other, F.col("o_key") == F.col("o_id"), "left")
    return joined.select("page_id", "lang", mutated_text(F.col("text"), F.coalesce("o_text", "text"), F.col("page_id")).alias("text"), F.lit(version).alias("version"))


def redirects(ids: DataFrame, id_col: str = "page_id") -> DataFrame:
    """(src_id, dst_id): ids of class 5 mod 23 point to the next id, of class 6 to the one after that."""
    i = F.col(id_col)
    return ids.where((i % 23).isin(5, 6)).select(i.alias("src_id"), F.when(i % 23 == 5, i + 1).otherwise(i + 2).alias("dst_id"))


def crawl_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """seq, page_id, version, crawl_ts, op from ``events``: views, clicks and purchases recrawl, signups discover, errors kill."""
    n = load(spark, sf_dir, "documents").count()
    e = load(spark, sf_dir, "events")
    page = F.pmod(F.col("user_id") * 31 + F.col("event_id"), F.lit(max(n, 1)))
    op = F.when(F.col("event_type") == "error", "dead").when(F.col("event_type") == "signup", "new").otherwise("recrawl")
    from pyspark.sql import Window

    per_page = Window.partitionBy("page_id").orderBy("crawl_ts", "seq")
    return e.select(F.col("event_id").alias("seq"), page.alias("page_id"), F.col("ts").cast("timestamp").alias("crawl_ts"), op.alias("op")).withColumn(
        "version", F.row_number().over(per_page)
    )


def click_popularity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(page_id, clicks) from click events."""
    n = load(spark, sf_dir, "documents").count()
    e = load(spark, sf_dir, "events").where("event_type = 'click'")
    return e.groupBy(F.pmod(F.col("user_id") * 31 + F.col("event_id"), F.lit(max(n, 1))).alias("page_id")).agg(F.count("*").alias("clicks"))
