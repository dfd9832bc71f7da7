"""Running totals over a total order, without a task that sees all rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from .scratch import Scratch


def running_before(rows: DataFrame, order: list[Column], value: str, scratch: Scratch, name: str = "before") -> DataFrame:
    """Adds the sum of ``value`` over all rows that come before a row in ``order``, which must be total.

    Rows are dealt by range and written; each range sums its own rows, and starts from the sum
    of the ranges before it (a row a range).
    """
    dealt = scratch.cut(rows.repartitionByRange(*order).withColumn("__range", F.spark_partition_id()), "ranges")
    sums = scratch.cut(dealt.groupBy("__range").agg(F.sum(value).alias("__sum")), "sums")
    earlier = sums.select(F.col("__range").alias("__before"), F.col("__sum").alias("__ahead"))
    starts = sums.join(F.broadcast(earlier), F.col("__before") < F.col("__range"), "left").groupBy("__range").agg(F.coalesce(F.sum("__ahead"), F.lit(0)).alias("__start"))
    own = F.sum(value).over(Window.partitionBy("__range").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1))
    return dealt.join(F.broadcast(starts), "__range").withColumn(name, F.coalesce(own, F.lit(0)) + F.col("__start")).drop("__range", "__start")
