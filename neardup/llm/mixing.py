"""Mixing sources to target weights by entropy balancing.

Find document rates w in [0, limit] that move the least, in relative entropy, from a base
rate of one copy, while each source's expected tokens equal its target. The dual is convex
with one multiplier per constraint, and the optimum tilts every document's rate
exponentially by its tokens:

    w_d = min(limit, exp(lambda_source * tokens_d / scale_source))

so that a source which is to grow does so by its long documents first, and one which is to
shrink loses them first. Newton steps on the logarithm of the constraint, kept inside a
bracket that shrinks, are Spark aggregations over a (source, size) histogram of the corpus:
no step sees a document, and the state is a table with a row per source, never a driver-side
map. Rates, in millionths, then become whole copies: floor(w) each, and one more where it
brings the words taken so far nearer to what the rates ask. This runs in whole numbers through
salted groups of a source, largest documents first, so that small ones settle what large
ones leave, and a source's words come near its target. Nothing depends on how rows were dealt.

Defined results: null text has size 0; null sources form one source, ordered last;
documents of size 0 have rate 1 and take 0 words; repeated rows are separate documents; a
source of total size 0 gets target 0; a source whose target is ``limit`` times its size takes every
document so often. Ties in the rounding order fall to a hash of the id; other columns
are left out.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window, functions as F

from neardup.operators.scratch import Scratch

from .ordinals import counted, numbered

WORD = r"[^\x20\x09-\x0D]+"
MAX_COPIES = 3
#: Documents per rounding group; large sources are dealt over count / GROUP_ROWS groups.
GROUP_ROWS = 2_000
#: Rates are whole numbers of this share of a copy.
UNIT = 1_000_000


def word_count(text: Column) -> Column:
    """Number of words of a text, separators being the six ASCII blanks."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def waterfill_targets(sources: DataFrame, weight: str = "weight", size: str = "source_size", limit: int = MAX_COPIES) -> DataFrame:
    """Split the total size by weight, no source above ``limit`` times its own size.

    Excess is shared anew by weight among sources below their stop. Each pass is one
    aggregate; a source once at its stop stays there, so passes end.
    """
    cur = sources.withColumn("stopped", F.lit(False)).withColumn("target", F.lit(0.0))
    total = float(sources.agg(F.sum(size)).first()[0] or 0)
    fixed, before = F.lit(False), -1
    while True:
        state = cur.withColumn("stopped", fixed)
        got = state.agg(
            F.sum(F.when(F.col("stopped"), limit * F.col(size).cast("double")).otherwise(0.0)).alias("spent"),
            F.sum(F.when(F.col("stopped"), 0.0).otherwise(F.col(weight).cast("double"))).alias("open"),
            F.sum(F.col("stopped").cast("long")).alias("n"),
        ).first()
        share = (total - (got["spent"] or 0.0)) / got["open"] if got["open"] else 0.0
        if (got["n"] or 0) == before or not got["open"]:
            return state.withColumn(
                "target", F.when(F.col("stopped"), limit * F.col(size).cast("double")).otherwise(share * F.col(weight))
            ).drop("stopped")
        before = got["n"] or 0
        fixed = fixed | (limit * F.col(size).cast("double") < share * F.col(weight))


def newton_rates(histogram: DataFrame, targets: DataFrame, key: str, scratch: Scratch, steps: int = 60, tol: float = 1e-9, limit: int = MAX_COPIES) -> DataFrame:
    """(key, target, lam, scale, full) of each source: Newton on the dual, sums made by Spark.

    ``histogram`` has key, size, n; targets lie between 0 and ``limit`` times the source's
    size. A step that leaves the bracket known so far is replaced by halving it.
    """
    some = histogram.where("size > 0")
    shape = some.groupBy(F.col(key).alias("k")).agg(
        F.sum(F.col("size") * F.col("n")).cast("double").alias("total"), F.min("size").cast("double").alias("least"),
        (F.sum(F.col("size").cast("double") ** 2 * F.col("n")) / F.sum(F.col("size") * F.col("n"))).alias("scale"),
    )
    t, total, room = F.col("target"), F.col("total"), F.col("scale") / F.col("least")
    full = t >= limit * total * (1 - 1e-12)
    state = targets.select(key, "target").join(shape, F.col(key).eqNullSafe(F.col("k")), "left").drop("k")
    state = state.select(
        key, "target", "scale", F.coalesce(full, F.lit(False)).alias("full"), F.lit(0.0).alias("lam"),
        F.when(t < total, F.log(t / total) * room).otherwise(0.0).alias("lo"), F.when(t > total, (math.log(limit) + 1e-9) * room).otherwise(0.0).alias("hi"),
        (total.isNull() | full | (t <= 0) | (F.abs(t - total) <= tol * t)).alias("done"),
    )
    state = scratch.cut(state, "dual")
    for _ in range(steps):
        if not state.where("NOT done").limit(1).count():
            break
        moving = state.where("NOT done").select(F.col(key).alias("k"), "scale", "lam")
        x = F.col("size") / F.col("scale")
        w = F.exp(F.col("lam") * x)
        sums = (
            some.join(moving, F.col(key).eqNullSafe(F.col("k"))).groupBy("k")
            .agg(F.sum(F.col("n") * F.col("size") * F.least(F.lit(float(limit)), w)).alias("mass"), F.sum(F.when(w < limit, F.col("n") * F.col("size") * x * w).otherwise(0.0)).alias("slope"))
        )
        at = state.join(sums, F.col(key).eqNullSafe(F.col("k")), "left")
        mass, lam = F.col("mass"), F.col("lam")
        lo, hi = F.when(mass < t, lam).otherwise(F.col("lo")), F.when(mass > t, lam).otherwise(F.col("hi"))
        newton = lam + F.when((F.col("slope") > 0) & (mass > 0), (F.log(t) - F.log(mass)) * mass / F.col("slope"))
        inside = newton.isNotNull() & (newton > lo) & (newton < hi)
        met = F.col("done") | (F.abs(mass - t) <= tol * t) | (hi - lo <= 1e-14 * F.greatest(F.abs(lo), F.abs(hi)))
        moved = at.select(
            key, "target", "scale", "full", F.when(met, lam).when(inside, newton).otherwise((lo + hi) / 2).alias("lam"),
            F.when(F.col("done"), F.col("lo")).otherwise(lo).alias("lo"), F.when(F.col("done"), F.col("hi")).otherwise(hi).alias("hi"), met.alias("done"),
        )
        nxt = scratch.cut(moved, "dual")
        scratch.drop(state)
        state = nxt
    return state.select(key, "target", F.round("lam", 11).alias("lam"), "scale", "full")


def rate_units(size: Column, limit: int = MAX_COPIES) -> Column:
    """A document's rate in millionths of a copy, from its source's lam, scale, target and full."""
    tilted = F.least(F.lit(float(limit)), F.exp(F.col("lam") * size / F.col("scale")))
    rate = F.when(F.col("full"), float(limit)).when(F.col("target") > 0, tilted).otherwise(0.0)
    return F.when(size == 0, UNIT).otherwise(F.round(F.coalesce(rate, F.lit(0.0)) * UNIT)).cast("long")


def round_copies(size: np.ndarray, units: np.ndarray) -> np.ndarray:
    """Whole copies of documents in order: floors, and one more when the words owed reach half the document."""
    copies, owed = units // UNIT, 0
    for i, (n, part) in enumerate(zip(size.tolist(), (units % UNIT).tolist(), strict=True)):
        owed += n * part
        if n and part and 2 * owed >= n * UNIT:
            copies[i] += 1
            owed -= n * UNIT
    return copies


def _round_group(rows: pa.Table) -> pa.Table:
    rows = rows.sort_by([("size", "descending"), ("turn", "ascending"), ("doc_id", "ascending"), ("ordinal", "ascending")])
    size, units = rows["size"].to_numpy(), rows["units"].to_numpy()
    copies = round_copies(size, units)
    kept = rows.select(["doc_id", "source", "size", "source_size", "target"]).append_column("rate", pa.array(units / UNIT))
    return kept.append_column("copies", pa.array(copies.astype(np.int32))).append_column("taken", pa.array(copies * size))


def ordered_weights(sources: DataFrame, weights: tuple[int, ...], scratch: Scratch) -> DataFrame:
    """Adds ``weight``: the weights in turn, over sources by code point, null last. No task sees all sources."""
    order = F.col("source").asc_nulls_last()
    dealt = scratch.cut(sources.repartitionByRange(order).withColumn("part", F.spark_partition_id()), "by_source")
    sizes = dealt.groupBy("part").agg(F.count("*").alias("c"))  # a row a partition
    before = sizes.alias("a").join(sizes.select(F.col("part").alias("p"), F.col("c").alias("ahead")), F.col("p") < F.col("part"), "left").groupBy("part").agg(F.coalesce(F.sum("ahead"), F.lit(0)).alias("ahead"))
    place = F.row_number().over(Window.partitionBy("part").orderBy(order)) - 1 + F.col("ahead")
    weight = F.element_at(F.array(*map(F.lit, weights)), (place % len(weights) + 1).cast("int"))
    return scratch.cut(dealt.join(before, "part").withColumn("weight", weight).drop("part", "ahead"), "sources")


def balance(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: tuple[int, ...] = (1, 2, 3), limit: int = MAX_COPIES) -> DataFrame:
    """Per document: doc_id, source, size, source_size, target, rate, copies, taken.

    Sources in code-point order (null last) weigh ``weights`` in turn.
    """
    scratch = Scratch(docs.sparkSession, "mixing")
    sized = counted(docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), word_count(F.col(text_col)).alias("size")), scratch, "sizes")
    hist = scratch.cut(sized.groupBy("source", "size").agg(F.sum("n_equal").alias("n")), "histogram")
    sources = hist.groupBy("source").agg(F.sum(F.col("size") * F.col("n")).alias("source_size"), F.sum("n").alias("n_docs"))
    sources = ordered_weights(sources, weights, scratch)
    goals = scratch.cut(waterfill_targets(sources, limit=limit), "targets")
    rates = newton_rates(hist, goals.select("source", "target"), "source", scratch, limit=limit)
    plan = goals.select(F.col("source").alias("_source"), "source_size", "n_docs").join(rates, F.col("_source").eqNullSafe(F.col("source"))).drop("source")
    plan = scratch.cut(plan, "plan")
    every = numbered(sized).join(plan, F.col("source").eqNullSafe(F.col("_source"))).drop("_source").withColumn("units", rate_units(F.col("size"), limit))
    turn = F.xxhash64(F.lit(17), "doc_id", "size", "ordinal")
    every = every.withColumn("turn", turn).withColumn("salt", F.pmod("turn", F.ceil(F.col("n_docs") / GROUP_ROWS)))
    every = every.select("doc_id", "ordinal", "source", "size", "source_size", "target", "units", "turn", "salt")
    kinds = dict(every.dtypes)
    schema = f"doc_id {kinds['doc_id']}, source {kinds['source']}, size long, source_size long, target double, rate double, copies int, taken long"
    return every.groupBy("source", "salt").applyInArrow(_round_group, schema)
