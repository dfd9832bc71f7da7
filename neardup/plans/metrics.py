"""Cost and accuracy measures. Ratios with an empty denominator are null."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, functions as F

from neardup.operators.compare import few
from neardup.operators.routing import box_ranges, home_cell, route, with_machine
from neardup.operators.scratch import Scratch
from neardup.operators.slicing import Grid


def ratio(a, b):
    """Column a / b, null when b is 0."""
    return F.when(b != 0, a / b)


def machine_loads(vectors: DataFrame, grid: Grid) -> DataFrame:
    """(machine, pages) of all machines, empty ones included."""
    loads = with_machine(home_cell(vectors, grid), grid).groupBy("machine").agg(F.count("*").alias("pages"))
    every = vectors.sparkSession.range(grid.machines).select(F.col("id").cast("int").alias("machine"))
    return every.join(loads, "machine", "left").select("machine", F.coalesce("pages", F.lit(0)).alias("pages"))


def load_imbalance(vectors: DataFrame, grid: Grid) -> DataFrame:
    """Largest machine's pages over the mean of all machines."""
    return machine_loads(vectors, grid).agg(ratio(F.max("pages"), F.avg("pages")).alias("imbalance"))


def imbalance_of(loads: list[int]) -> float | None:
    total = sum(loads)
    return max(loads) * len(loads) / total if total else None


def imbalance_cv(vectors: DataFrame, grid: Grid, slice_col: str) -> DataFrame:
    """Coefficient of variation (population) of the imbalance over slices, grid fixed."""
    loads = with_machine(home_cell(vectors, grid), grid).groupBy(slice_col, "machine").agg(F.count("*").alias("pages"))
    factors = loads.groupBy(slice_col).agg((F.max("pages") * grid.machines / F.sum("pages")).alias("f"))
    return factors.agg(ratio(F.stddev_pop("f"), F.avg("f")).alias("cv"), F.avg("f").alias("mean_imbalance"))


def machines_contacted(vectors: DataFrame, grid: Grid, tau: float, rho: float, occupied: list[int] | None = None) -> DataFrame:
    """(page_id, machines, remote): distinct machines a page is sent to, and those besides its own."""
    routes = with_machine(route(vectors.select("page_id", "len_vec"), grid, tau, rho, occupied), grid)
    own = F.max(F.when(F.col("is_home"), F.col("machine")))
    per = routes.groupBy("page_id").agg(F.collect_set("machine").alias("m"), own.alias("own"))
    return per.select("page_id", F.size("m").alias("machines"), (F.size("m") - F.array_contains("m", F.col("own")).cast("int")).alias("remote"))


def fanout(contacted: DataFrame) -> DataFrame:
    return contacted.agg(F.avg("machines").alias("mean_machines"), F.percentile_approx("machines", 0.95).alias("p95_machines"))


def comm_reduction(contacted: DataFrame, machines: int) -> DataFrame:
    """1 - remote messages / messages of sending every page to all other machines."""
    all_messages = F.count("*") * (machines - 1)
    return contacted.agg((1 - ratio(F.sum("remote"), all_messages)).alias("reduction"))


def cell_work(vectors: DataFrame, grid: Grid, tau: float, rho: float) -> DataFrame:
    """(cell_id, probes, residents, work): comparisons a cell stands for."""
    homes = home_cell(vectors, grid).groupBy("cell_id").agg(F.count("*").alias("residents"))
    probes = route(vectors.select("page_id", "len_vec"), grid, tau, rho).groupBy("cell_id").agg(F.count("*").alias("probes"))
    return homes.join(probes, "cell_id").withColumn("work", F.col("probes") * F.col("residents"))


def modelled_speedup(work: DataFrame, grid: Grid) -> DataFrame:
    """Work of one machine over the largest machine's, same cells. A model, not a clock."""
    per = with_machine(work, grid).groupBy("machine").agg(F.sum("work").alias("w"))
    return per.agg(ratio(F.sum("w").cast("double"), F.max("w")).alias("speedup"))


def timed(run: Callable[[], DataFrame]) -> float:
    """Seconds of running a plan to the end, into a sink that keeps nothing."""
    start = time.perf_counter()
    run().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start


def throughput(run: Callable[[], DataFrame], pages: int) -> dict[str, float]:
    s = timed(run)
    return {"seconds": s, "pages_per_second": pages / s}


def relative_errors(ours: DataFrame, base: DataFrame) -> DataFrame:
    """REP and RER between two pair sets (lo_id, hi_id)."""
    both = ours.select("lo_id", "hi_id", F.lit(1).alias("o")).join(base.select("lo_id", "hi_id", F.lit(1).alias("b")), ["lo_id", "hi_id"], "full")
    n = both.agg(F.count("o").alias("n_ours"), F.count("b").alias("n_base"), F.sum(F.when(F.col("o").isNotNull() & F.col("b").isNotNull(), 1).otherwise(0)).alias("n_both"))
    return n.select("n_ours", "n_base", "n_both", ratio(F.col("n_ours") - F.col("n_both"), F.col("n_ours")).alias("rep"), ratio(F.col("n_base") - F.col("n_both"), F.col("n_base")).alias("rer"))


def closure_errors(ours: DataFrame, base: DataFrame) -> DataFrame:
    """REP and RER between the pair closures of two groupings (page_id, group_id), by counts alone."""
    joint = ours.select("page_id", F.col("group_id").alias("g1")).join(base.select("page_id", F.col("group_id").alias("g2")), "page_id", "full")
    c2 = "CAST(c AS BIGINT) * (c - 1) div 2"

    def pairs(*keys: str, name: str) -> DataFrame:
        kept = joint.where(" AND ".join(f"{k} IS NOT NULL" for k in keys))
        return kept.groupBy(*keys).agg(F.count("*").alias("c")).agg(F.coalesce(F.sum(F.expr(c2)), F.lit(0)).alias(name))

    n = pairs("g1", name="n_ours").crossJoin(pairs("g2", name="n_base")).crossJoin(pairs("g1", "g2", name="n_both"))  # one row each
    return n.select("n_ours", "n_base", "n_both", ratio(F.col("n_ours") - F.col("n_both"), F.col("n_ours")).alias("rep"), ratio(F.col("n_base") - F.col("n_both"), F.col("n_base")).alias("rer"))


def pair_quality(pairs: DataFrame, truth: DataFrame) -> DataFrame:
    """Precision and recall of a pair set against true pairs."""
    e = relative_errors(pairs, truth)
    return e.select(F.col("n_ours").alias("n_pairs"), F.col("n_base").alias("n_true"), F.col("n_both").alias("n_correct"), (1 - F.col("rep")).alias("precision"), (1 - F.col("rer")).alias("recall"))


def rejection_rate(status: DataFrame) -> DataFrame:
    """Failed loser-winner checks over clustered losers."""
    losers = status.where("sim IS NOT NULL")
    return losers.agg(F.count("*").alias("losers"), F.sum((~F.col("verified")).cast("long")).alias("rejected"), F.avg((~F.col("verified")).cast("double")).alias("rate"))


def removal_share(status: DataFrame) -> DataFrame:
    gone = (F.col("status") == "loser") & F.col("verified")
    return status.agg(F.count("*").alias("pages"), F.sum(gone.cast("long")).alias("removed"), F.avg(gone.cast("double")).alias("share"))


def word_similarity(pairs: DataFrame, pages: DataFrame, a: str, b: str) -> DataFrame:
    """(a, b, word_sim): shared word occurrences over all word occurrences of two pages; no shingle takes part.

    pages: page_id, tokens. Only words of the pairs' pages are counted.
    """
    ids = few(pairs.select(F.explode(F.array(a, b)).alias("page_id")))
    words = pages.join(ids, "page_id", "left_semi").select("page_id", F.explode("tokens").alias("word")).groupBy("page_id", "word").agg(F.count("*").alias("n"))
    size = words.groupBy("page_id").agg(F.sum("n").alias("size"))
    x, y = (words.select(F.col("page_id").alias(k), "word", F.col("n").alias(f"n_{i}")) for i, k in enumerate((a, b)))
    shared = pairs.select(a, b).join(x, a).join(y, [b, "word"]).groupBy(a, b).agg(F.sum(F.least("n_0", "n_1")).alias("shared"))
    sizes = [size.select(F.col("page_id").alias(k), F.col("size").alias(f"size_{i}")) for i, k in enumerate((a, b))]
    every = pairs.select(a, b).join(shared, [a, b], "left").join(sizes[0], a, "left").join(sizes[1], b, "left")
    common = F.coalesce("shared", F.lit(0))
    return every.select(a, b, ratio(common, F.coalesce("size_0", F.lit(0)) + F.coalesce("size_1", F.lit(0)) - common).alias("word_sim"))


def judgement_error(topk: DataFrame, status: DataFrame, winners: DataFrame, pages: DataFrame, truth: float = 0.9) -> DataFrame:
    """Wrong loser-winner judgements among top results, by a measure that detection doesn't use.

    A loser is judged wrongly if its words and its winner's agree by less than ``truth``
    (``word_similarity``). Counted for what is reported (losers verified against their winner), and
    for all group losers, whom the closure alone may have put there.
    status: page_id, group_id, status, verified; winners: group_id, winner_id; pages: page_id, tokens.
    """
    scratch = Scratch(topk.sparkSession, "judgement")
    seen = scratch.cut(topk.select("page_id").distinct().join(status.select("page_id", "group_id", "status", "sim"), "page_id"), "seen")
    losers = seen.where("sim IS NOT NULL").join(winners.select("group_id", F.col("winner_id").alias("w")), "group_id").select("page_id", "w", "status")
    losers = scratch.cut(losers, "losers")
    judged = losers.join(word_similarity(losers, pages, "page_id", "w"), ["page_id", "w"], "left")
    wrong = F.coalesce(F.col("word_sim"), F.lit(0.0)) < truth - 1e-12
    reported = F.col("status") == "loser"
    found = judged.agg(
        F.coalesce(F.sum(reported.cast("long")), F.lit(0)).alias("losers"), F.coalesce(F.sum((reported & wrong).cast("long")), F.lit(0)).alias("errors"),
        F.count("*").alias("group_losers"), F.coalesce(F.sum(wrong.cast("long")), F.lit(0)).alias("group_errors"),
    )
    return seen.agg(F.count("*").alias("examined")).crossJoin(found)  # one row each


def size_skew(hist: DataFrame) -> DataFrame:
    """Share of the most frequent length, the length itself, and p99 over p50 (both weighted by pages)."""
    p = lambda q: F.percentile(F.col("len"), F.lit(q), F.col("pages"))
    return hist.agg(
        ratio(F.max("pages"), F.sum("pages")).alias("top_share"), F.max_by("len", F.struct("pages", -F.col("len"))).alias("top_len"), (p(0.99) / p(0.5)).alias("p99_over_p50")
    )


def status_lag(feed: DataFrame, asked: str = "asked_ts", answered: str = "answered_ts") -> DataFrame:
    """Distribution of the time between a status request and its answer, in seconds."""
    lag = (F.unix_micros(answered) - F.unix_micros(asked)) / 1e6
    return feed.select(lag.alias("lag")).agg(F.count("*").alias("n"), F.percentile("lag", F.lit(0.5)).alias("p50"), F.percentile("lag", F.lit(0.95)).alias("p95"), F.max("lag").alias("longest"))


def repair_cost(before: DataFrame, repaired: DataFrame, seconds: float) -> DataFrame:
    """Share of groups repaired, with the time it took."""
    n = before.agg(F.count("*").alias("n_groups")).crossJoin(repaired.agg(F.count("*").alias("n_repaired")))  # one row each
    return n.select("n_groups", "n_repaired", ratio(F.col("n_repaired"), F.col("n_groups")).alias("share"), F.lit(seconds).alias("seconds"))


def boxes_flat(vectors: DataFrame, grid: Grid, tau: float, rho: float) -> DataFrame:
    """Per page the number of cells its box meets, without widening rows."""
    n = F.lit(1)
    for lo, hi in box_ranges(F.col("len_vec"), grid, tau, rho):
        n = n * (hi - lo + 1)
    return vectors.select("page_id", n.cast("long").alias("cells"))
