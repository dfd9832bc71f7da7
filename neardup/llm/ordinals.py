"""Names for rows that don't have one: each row's place among its equals."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from neardup.operators.scratch import Scratch

#: Equal rows that are numbered by one task.
RUN = 4_096


def counted(rows: DataFrame, scratch: Scratch, name: str = "counted") -> DataFrame:
    """Distinct rows with their number ``n_equal``, written once; equal rows are combined before they move."""
    return scratch.cut(rows.groupBy(*rows.columns).agg(F.count("*").alias("n_equal")), name)


def numbered(distinct: DataFrame) -> DataFrame:
    """One row for each of ``n_equal``, with ``ordinal`` from 0.

    The result doesn't depend on how rows were dealt. Where many rows are equal their
    numbers are made by several tasks.
    """
    few = distinct.where(F.col("n_equal") <= RUN).withColumn("ordinal", F.explode(F.expr("sequence(0L, n_equal - 1)")))
    runs = distinct.where(F.col("n_equal") > RUN).withColumn("run", F.explode(F.expr(f"sequence(0L, (n_equal - 1) div {RUN})")))
    dealt = runs.repartition(*distinct.columns, "run")
    many = dealt.withColumn("ordinal", F.explode(F.expr(f"sequence(run * {RUN}L, least(n_equal, (run + 1) * {RUN}L) - 1)"))).drop("run")
    return few.unionByName(many).drop("n_equal")
