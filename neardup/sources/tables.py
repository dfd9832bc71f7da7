"""Readers of the page corpora, with declared schemas, and the page model's columns."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.types import StructType

from neardup.functions.text import html_text, url_features

SCHEMAS = {
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "pages": "page_id long, url string, html string",
    "labels": "doc_id long, quality int, toxic int",
    "benchmark": "item_id long, text string",
    "conversations": "conv_id long, turn long, role string, text string",
    "events": "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string",
    "embeddings": "vec_id long, embedding array<float>, label int",
}


#: Spark's default bytes of a scan split.
SPLIT_BYTES = 128 << 20


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table as it is stored; declared columns must be there with their types."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if name in SCHEMAS:
        have = {f.name: f.dataType.simpleString() for f in df.schema}
        for field in StructType.fromDDL(SCHEMAS[name]):
            if have.get(field.name) != field.dataType.simpleString():
                raise ValueError(f"{name}.{field.name}: expected {field.dataType.simpleString()}, found {have.get(field.name)}")
    return df


def spread(df: DataFrame) -> DataFrame:
    """Deals a table of less than one split a core over all cores; larger ones stay as scanned.

    A small file is often one row group, which one task reads while all others wait.
    The planner's size decides, so large inputs get no shuffle from this; nor do tables of
    a file a core or more, which all cores read without their texts being dealt.
    """
    cores = df.sparkSession.sparkContext.defaultParallelism
    if len(df.inputFiles()) >= cores:
        return df
    size = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    return df.repartition(cores) if size < cores * SPLIT_BYTES else df


def document_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """documents as pages: page_id, lang, text, source, version 0."""
    pages = load(spark, sf_dir, "documents").select(F.col("doc_id").alias("page_id"), "lang", "text", "source", F.lit(0).alias("version"))
    return spread(pages)


def web_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """pages as pages: visible text, URL features and the document id in the path."""
    p = load(spark, sf_dir, "pages")
    f = url_features("url")
    return p.select(
        "page_id", "url", html_text("html").alias("text"), f["url_len"].alias("url_len"), f["host"].alias("host"), f["tld"].alias("tld"), f["is_dynamic"].alias("is_dynamic"),
        F.regexp_extract("url", r"/([a-z]{2})/(\d+)", 1).alias("lang"), F.regexp_extract("url", r"/([a-z]{2})/(\d+)", 2).cast("long").alias("doc_id"),
    )


def conversation_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations as pages: the turns of one, in order, joined by newlines."""
    turns = load(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "text"))).alias("t"))
    return turns.select(F.col("conv_id").alias("page_id"), F.array_join(F.transform("t", lambda x: F.coalesce(x["text"], F.lit(""))), "\n").alias("text"))


def read_any(spark: SparkSession, path: str, fmt: str, schema: str | None = None, **options: str) -> DataFrame:
    """Parquet, ORC, JSON, CSV or text files."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def crawl_files(spark: SparkSession, path: str, schema: str, fmt: str = "parquet", files_per_trigger: int = 8) -> DataFrame:
    """A streaming scan of page files as they arrive."""
    return spark.readStream.format(fmt).schema(schema).option("maxFilesPerTrigger", files_per_trigger).load(path)


def write_state(df: DataFrame, path: str, partition_by: list[str] | None = None, mode: str = "overwrite") -> None:
    """Parquet sink; ``partition_by`` gives directory partitions that later scans can prune."""
    w = df.write.mode(mode)
    (w.partitionBy(*partition_by) if partition_by else w).parquet(path)


def write_bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """Bucketed and sorted table, so that joins on the key need no shuffle of this side."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).format("parquet").saveAsTable(table)
