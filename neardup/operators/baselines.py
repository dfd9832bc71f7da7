"""Single-feature and combined detectors that the grid method is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from neardup.functions.similarity import combined, hamming, majority_bits, minhash

def minhash_pairs(sig: DataFrame, num_hashes: int = 32, bands: int = 8, min_match: float = 0.5) -> DataFrame:
    """(lo_id, hi_id, est): pages agreeing in a band, with the share of equal sketch places.

    Equal sketches are one node before bands meet, so groups of copies don't pair up in
    each bucket; their pairs follow from the node.
    """
    rows = num_hashes // bands
    sketched = sig.where("n_shingles > 0").select("page_id", minhash("shingles", num_hashes).alias("sk"))
    nodes = sketched.groupBy("sk").agg(F.min("page_id").alias("node"))
    keys = [F.xxhash64(F.lit(b), *(F.col("sk")[b * rows + r] for r in range(rows))) for b in range(bands)]
    filed = nodes.select("node", "sk", F.explode(F.array(*keys)).alias("bucket"))
    a, b = filed.alias("a"), filed.alias("b")
    est = F.size(F.filter(F.arrays_zip(F.col("x"), F.col("y")), lambda p: p["x"] == p["y"])) / num_hashes
    met = a.join(b, (F.col("a.bucket") == F.col("b.bucket")) & (F.col("a.node") < F.col("b.node"))).select(F.col("a.node").alias("na"), F.col("b.node").alias("nb"), F.col("a.sk").alias("x"), F.col("b.sk").alias("y"))
    linked = met.dropDuplicates(["na", "nb"]).withColumn("est", est).where(F.col("est") >= min_match).select("na", "nb", "est")
    member = sketched.join(nodes, "sk").select("page_id", "node")
    m1, m2 = member.select(F.col("page_id").alias("pa"), F.col("node").alias("na")), member.select(F.col("page_id").alias("pb"), F.col("node").alias("nb"))
    across = linked.join(m1, "na").join(m2, "nb").select("pa", "pb", "est")
    within = m1.join(m2, F.col("na") == F.col("nb")).where("pa < pb").select("pa", "pb", F.lit(1.0).alias("est"))
    return across.unionByName(within).select(F.least("pa", "pb").alias("lo_id"), F.greatest("pa", "pb").alias("hi_id"), "est")


def fingerprints(sig: DataFrame) -> DataFrame:
    """(page_id, fp): sign-bit fingerprints as one aggregate over exploded shingles, which stays in generated code."""
    rows = sig.select("page_id", F.explode("shingles").alias("s"))
    ones = [F.sum(F.shiftrightunsigned("s", i).bitwiseAND(F.lit(1))).alias(f"b{i}") for i in range(64)]
    votes = rows.groupBy("page_id").agg(F.count("*").alias("n"), *ones)
    return votes.select("page_id", majority_bits([F.col(f"b{i}") for i in range(64)], F.col("n")).alias("fp"))


def simhash_pairs(sig: DataFrame, max_hamming: int = 3) -> DataFrame:
    """(lo_id, hi_id, distance) of pages whose sign-bit fingerprints differ in few bits.

    max_hamming + 1 blocks of bits: two such fingerprints agree in one block at least.
    """
    fp = fingerprints(sig)
    n = max_hamming + 1
    width = 64 // n
    keys = [F.struct(F.lit(b).alias("b"), F.shiftrightunsigned(F.col("fp"), b * width).bitwiseAND(F.lit((1 << width) - 1)).alias("v")) for b in range(n)]
    nodes = fp.groupBy("fp").agg(F.min("page_id").alias("node"))
    filed = nodes.select("fp", F.explode(F.array(*keys)).alias("key"))
    a, b = filed.alias("a"), filed.alias("b")
    d = hamming("a.fp", "b.fp")
    near = a.join(b, (F.col("a.key") == F.col("b.key")) & (F.col("a.fp") < F.col("b.fp")) & (d <= max_hamming)).select(F.col("a.fp").alias("fa"), F.col("b.fp").alias("fb"), d.alias("distance")).distinct()
    one = nodes.select(F.col("fp").alias("fa"), F.col("fp").alias("fb"), F.lit(0).alias("distance"))
    m1, m2 = fp.select(F.col("page_id").alias("pa"), F.col("fp").alias("fa")), fp.select(F.col("page_id").alias("pb"), F.col("fp").alias("fb"))
    pairs = near.unionByName(one).join(m1, "fa").join(m2, "fb").where("fa <> fb OR pa < pb")
    return pairs.select(F.least("pa", "pb").alias("lo_id"), F.greatest("pa", "pb").alias("hi_id"), "distance")


def combined_pairs(sig: DataFrame, num_hashes: int = 32, bands: int = 8, min_match: float = 0.5, max_hamming: int = 3) -> DataFrame:
    """Pairs that both single-feature detectors report."""
    a = minhash_pairs(sig, num_hashes, bands, min_match)
    return a.join(simhash_pairs(sig, max_hamming), ["lo_id", "hi_id"])


def combined_dup(pairs: DataFrame, rules: list, mode: str = "all") -> DataFrame:
    """Scored pairs that pass several heuristics; rules are boolean columns over ``pairs``."""
    return pairs.where(combined(rules, mode))


def centroid_rep(members: DataFrame, sig: DataFrame) -> DataFrame:
    """Ablation: per group the shingles of at least half of its pages, as a representative."""
    rows = members.join(sig.select("page_id", "shingles"), "page_id")
    size = rows.groupBy("group_id").agg(F.count("*").alias("g"))
    votes = rows.select("group_id", F.explode("shingles").alias("s")).groupBy("group_id", "s").agg(F.count("*").alias("v"))
    return votes.join(size, "group_id").where("2 * v >= g").groupBy("group_id").agg(F.collect_list("s").alias("rep"))
