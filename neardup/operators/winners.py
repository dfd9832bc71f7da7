"""Winners of duplicate groups: ordered rules, market policies, and pair-wise selection."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, functions as F

from neardup.functions.aggregates import group_representative

FEATURES = "page_id long, popularity double, clicks long, url_len int, is_dynamic boolean, tld string"


@dataclass(frozen=True)
class Policy:
    """Rules in order: popularity class, clicks, shorter URL, static before dynamic, least id.

    ``market`` is a top-level domain whose pages go first when their popularity is at
    least ``floor``.
    """

    market: str | None = None
    floor: float = 0.0

    def key(self) -> Column:
        """Sort key, the winner's being least; missing features go last within their rule."""
        pop = F.coalesce("popularity", F.lit(0.0))
        parts = []
        if self.market is not None:
            parts.append((F.when((F.col("tld") == self.market) & (pop >= self.floor), 0).otherwise(1)).alias("k_market"))
        parts += [
            # Popularities within a factor of two count as about the same.
            (-F.floor(F.log2(pop + 1))).alias("k_pop"),
            (-F.coalesce("clicks", F.lit(0))).alias("k_clicks"),
            F.coalesce("url_len", F.lit(1 << 30)).alias("k_url"),
            F.coalesce("is_dynamic", F.lit(True)).alias("k_dynamic"),
            F.col("page_id").alias("k_id"),
        ]
        return F.struct(*parts)


def with_features(members: DataFrame, features: DataFrame) -> DataFrame:
    return members.join(features, "page_id", "left")


def select_winners(members: DataFrame, features: DataFrame, policy: Policy | None = None) -> DataFrame:
    """(group_id, winner_id, size): one map-side combined minimum per group."""
    keyed = with_features(members, features).withColumn("k", (policy or Policy()).key())
    return keyed.groupBy("group_id").agg(group_representative("page_id", "k").alias("winner_id"), F.count("*").alias("size"))


def select_market_winners(members: DataFrame, features: DataFrame, markets: list[str], floor: float = 0.0) -> DataFrame:
    """(group_id, market, winner_id) of the same groups under each market's policy."""
    rows = with_features(members, features)
    picks = [F.min_by("page_id", Policy(m, floor).key()).alias(f"w{i}") for i, m in enumerate(markets)]
    wide = rows.groupBy("group_id").agg(*picks)
    pairs = F.array(*(F.struct(F.lit(m).alias("market"), F.col(f"w{i}").alias("winner_id")) for i, m in enumerate(markets)))
    return wide.select("group_id", F.explode(pairs).alias("p")).select("group_id", "p.market", "p.winner_id")


def pairwise_winners(pairs: DataFrame, features: DataFrame, policy: Policy | None = None) -> DataFrame:
    """Baseline: winner and loser of every similar pair on its own."""
    key = (policy or Policy()).key()
    ids = pairs.select(F.explode(F.array("lo_id", "hi_id")).alias("page_id")).distinct()
    ranked = with_features(ids, features).select("page_id", key.alias("k"))
    a = ranked.select(F.col("page_id").alias("lo_id"), F.col("k").alias("ka"))
    b = ranked.select(F.col("page_id").alias("hi_id"), F.col("k").alias("kb"))
    lo_wins = F.col("ka") < F.col("kb")
    return pairs.join(a, "lo_id").join(b, "hi_id").select(
        F.when(lo_wins, F.col("lo_id")).otherwise(F.col("hi_id")).alias("winner_id"), F.when(lo_wins, F.col("hi_id")).otherwise(F.col("lo_id")).alias("loser_id")
    )


def survivors_by_pairs(pages: DataFrame, judged: DataFrame, mode: str = "lost_none", id_col: str = "page_id") -> DataFrame:
    """Pages kept by pair-wise judgement: that lost no pair, or that won some pair or had none."""
    lost = judged.select(F.col("loser_id").alias(id_col)).distinct()
    if mode == "lost_none":
        return pages.select(id_col).join(lost, id_col, "left_anti")
    if mode != "won_any":
        raise ValueError(f"unknown mode {mode}")
    never_won = lost.join(judged.select(F.col("winner_id").alias(id_col)), id_col, "left_anti")
    return pages.select(id_col).join(never_won, id_col, "left_anti")


def storage_cost(members: DataFrame, pairs: DataFrame) -> DataFrame:
    """Rows stored by groups (one a page) and by pairs."""
    g = members.agg(F.count("*").alias("membership_rows"), F.countDistinct("group_id").alias("n_groups"))
    p = pairs.agg(F.count("*").alias("pair_rows"))
    closure = members.groupBy("group_id").agg(F.count("*").alias("g")).agg(F.sum(F.expr("g * (g - 1) div 2")).alias("closure_pairs"))
    return g.crossJoin(p).crossJoin(closure)  # one row each
