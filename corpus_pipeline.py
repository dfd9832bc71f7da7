"""Training-corpus pipeline over ``documents``: each stage's output is written and read as the next one's input.

toxicity -> near duplicates -> personal data -> source mix -> packing. All stages but the
last return the columns of ``documents``, whatever further columns the table has and whatever
their names: rows travel as one struct beside the columns that a stage works with. Rows are
followed by document id where ids are unique and present, else by a hash of id and text,
under which equal rows are one row with a multiplicity.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from neardup.llm import mixing, packing, pii, simhash, toxicity
from neardup.llm.queries import pii_key
from neardup.llm.suffix import with_row_key
from neardup.operators.scratch import Scratch


def _packed(docs: DataFrame) -> DataFrame:
    """(doc, doc_id, text, source): whole rows, and what stages look at."""
    row = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("doc")
    return docs.select(row, "doc_id", "text", "source")


def _keyed(docs: DataFrame) -> tuple[DataFrame, bool]:
    """Packed rows with row key ``rk``; whether keys may repeat."""
    out = with_row_key(_packed(docs))
    return out, out.select("rk").groupBy("rk").count().where("count > 1").limit(1).count() > 0


def _unpacked(rows: DataFrame, docs: DataFrame, doc: Column | str = "doc") -> DataFrame:
    return rows.select(F.col(doc).alias("doc") if isinstance(doc, str) else doc.alias("doc")).select("doc.*")


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity model rejects (score 0.5 or more) go.

    Null and empty texts have the score of a text without any feature and stay; repeated
    rows stay or go together; null ids are scored like others; an empty table stays empty.
    """
    return toxicity.drop_toxic(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of every group of linked fingerprints the document with the least key stays.

    Null, empty and blank texts have the fingerprint zero and are one group; of rows that
    repeat (id, text) one stays; rows without an id are told apart by their texts.
    """
    rows, repeat = _keyed(docs)
    keep = simhash.near_duplicates(rows, id_col="rk").where("doc_id = component_id").select(F.col("doc_id").alias("rk")).distinct()
    kept = rows.join(keep, "rk", "left_semi")
    return _unpacked(kept.dropDuplicates(["rk"]) if repeat else kept, docs)


def replace_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Entities become surrogates; n_chars, where the table has it, follows a text that changed.

    Null and empty texts stay as they are; repeated rows change alike; no row is dropped.
    """
    rows = _packed(docs).select("doc", "text")
    out = pii.replace_entities(rows, pii_key(spark))
    doc = F.col("doc").withField("text", F.col("text"))
    if "n_chars" in docs.columns:
        size = F.when(F.col("n_entities") > 0, F.length("text").cast(dict(docs.dtypes)["n_chars"])).otherwise(F.col("doc.n_chars"))
        doc = doc.withField("n_chars", size)
    return _unpacked(out, docs, doc)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document as often as the mix takes it, 0 to 3 times.

    A document without words stays once; null sources are one source; rows that repeat
    (id, text) come as often as all of them together.
    """
    rows, repeat = _keyed(docs)
    sized = rows.select("rk", "text", "source")
    copies = mixing.balance(sized, id_col="rk").groupBy(F.col("doc_id").alias("rk")).agg(F.sum("copies").cast("int").alias("copies")).where("copies > 0")
    once = rows.dropDuplicates(["rk"]) if repeat else rows
    return _unpacked(once.join(copies, "rk").withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies")))), docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, piece, start, size, bin, position, capacity): where each piece of each document goes.

    Texts without words have size 0 and no bin; repeated rows are items of their own.
    """
    return packing.pack(docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_duplicates),
    ("personal_data", replace_personal_data),
    ("source_mix", mix_sources),
    ("packing", pack_sequences),
]

#: The stages include trained scores, components and packing, which SQL can't express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``."""
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = scratch.cut(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
