"""Serving side: online duplicate removal, offline removal schemes, a two-tier online index."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from .compare import verify


def dedup_results(results: DataFrame, groups: DataFrame, k: int = 10) -> DataFrame:
    """Per query keep the best-ranked page of each duplicate group, and fill up to k.

    results: query_id, rank, page_id; groups: page_id, group_id of verified losers and
    their winners. A window per query and group, so a query's list is all that meets.
    """
    named = results.join(groups.select("page_id", "group_id"), "page_id", "left").withColumn("g", F.coalesce("group_id", F.col("page_id")))
    first = named.withColumn("turn", F.row_number().over(Window.partitionBy("query_id", "g").orderBy("rank", "page_id"))).where("turn = 1")
    place = F.row_number().over(Window.partitionBy("query_id").orderBy("rank", "page_id"))
    return first.withColumn("place", place).where(F.col("place") <= k).select("query_id", "place", "page_id", "rank")


def dedup_results_exact(results: DataFrame, sig: DataFrame, tau: float = 0.8, k: int = 10) -> DataFrame:
    """Online removal without groups: greedy in rank order by similarity to kept results.

    The lists are short; similar pairs come from one verified self-join, and the greedy
    fold runs over each query's list alone.
    """
    a, b = results.alias("a"), results.alias("b")
    cand = a.join(b, F.col("a.query_id") == F.col("b.query_id")).where("a.page_id < b.page_id").select(F.col("a.page_id").alias("lo_id"), F.col("b.page_id").alias("hi_id")).distinct()
    near = verify(cand, sig, tau).select("lo_id", "hi_id")
    both = near.unionByName(near.select(F.col("hi_id").alias("lo_id"), F.col("lo_id").alias("hi_id"))).groupBy(F.col("lo_id").alias("page_id")).agg(F.collect_set("hi_id").alias("near"))
    lists = results.join(both, "page_id", "left").groupBy("query_id").agg(F.array_sort(F.collect_list(F.struct("rank", "page_id", F.coalesce("near", F.array().cast("array<bigint>")).alias("near")))).alias("r"))
    kept = F.aggregate("r", F.array().cast("array<bigint>"), lambda acc, x: F.when(F.arrays_overlap(acc, x["near"]), acc).otherwise(F.concat(acc, F.array(x["page_id"]))))
    return lists.select("query_id", F.posexplode(F.slice(kept, 1, k)).alias("at", "page_id")).select("query_id", (F.col("at") + 1).alias("place"), "page_id")


def removed_losers(status: DataFrame) -> DataFrame:
    """Verified losers of a duplicate_status result."""
    return status.where("status = 'loser' AND verified").select("page_id", "winner_id")


def assign_serving_tier(pages: DataFrame, capacity: int) -> DataFrame:
    """tier 1 for about the ``capacity`` best pages by quality, 2 for the rest.

    The cut is a quantile of (quality, hash), so no global sort is needed.
    """
    n = pages.count()
    scored = pages.withColumn("score", F.col("quality").cast("double") + F.pmod(F.xxhash64("page_id"), F.lit(1 << 20)) / float(1 << 21))
    if n <= capacity:
        return scored.withColumn("tier", F.lit(1)).drop("score")
    cut = scored.agg(F.percentile_approx("score", 1 - capacity / n, 100_000)).first()[0]
    return scored.withColumn("tier", F.when(F.col("score") > cut, 1).otherwise(2)).drop("score")


def tiered_search(results: DataFrame, tiers: DataFrame, k: int = 10, enough: int = 10) -> DataFrame:
    """Top k per query: tier 1, and tier 2 only for queries with fewer than ``enough`` results there."""
    rows = results.join(tiers.select("page_id", "tier"), "page_id")
    n1 = F.sum((F.col("tier") == 1).cast("int")).over(Window.partitionBy("query_id"))
    seen = rows.withColumn("first_tier", n1).withColumn("fallback", F.col("first_tier") < enough).where("tier = 1 OR fallback")
    place = F.row_number().over(Window.partitionBy("query_id").orderBy("rank", "page_id"))
    return seen.withColumn("place", place).where(F.col("place") <= k).select("query_id", "place", "page_id", "tier", "fallback")


def top_results(queries: DataFrame, pages: DataFrame, k: int = 10) -> DataFrame:
    """(query_id, rank, page_id, score): pages by how much of the query's shingle set they hold.

    queries: query_id, shingles; pages: page_id, shingles. Scores come from shared-shingle
    counts with map-side combines; ranks from a window over each query's hits.
    """
    q = queries.select("query_id", F.size("shingles").alias("nq"), F.explode("shingles").alias("s"))
    p = pages.select("page_id", F.explode("shingles").alias("s"))
    hits = p.join(F.broadcast(q) if queries.limit(10_001).count() <= 10_000 else q, "s").groupBy("query_id", "page_id", "nq").agg(F.count("*").alias("shared"))
    place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.col("shared").desc(), "page_id"))
    return hits.withColumn("rank", place).where(F.col("rank") <= k).select("query_id", "rank", "page_id", F.round(F.col("shared") / F.col("nq"), 6).alias("score"))
