"""Quality rules: base measures, and a hashed n-gram log-likelihood ratio.

Words and word pairs, A-Z folded, are hashed into ``BINS`` bins. The target multinomial
is counted over every trusted document (labelled good and not held back), the raw one over
every document; the target is smoothed towards the raw one so that unseen bins are
neutral. A document's score is the mean log ratio of its n-grams.

The cut is fixed by labelled rows that the target didn't count: trusted ones held back (a
quarter of them) and ones labelled bad. Of all cuts that keep the share ``KEEP`` of the
former, the one that rejects most of the latter is taken, in the middle of the scores that
reject as many. Without bad rows it is the held-back rows' mean less ``Z`` standard
deviations. The same tables give the same cut and the same verdicts: bin counts are whole
numbers, and scores and cut don't depend on how rows were dealt.

Two passes read the text: one counts bins, one measures and scores. Between them only
bin counts travel, a bounded table. Up to ``BROADCAST_IDS`` trusted ids go to the texts;
with more of them the first pass joins by shuffle, which moves the texts once. The cut is
found over all labelled scores where they lie; histograms of them go to the driver.

Defined results: a null or blank text has no words, fails the base rule and has score
null; without trusted documents the ratio rule rejects nothing; repeated rows are judged
alike; null ids are kept as they are; other columns are left out.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from neardup.operators.scratch import Scratch

from .textbytes import ASCII_FOLD, Rolling, Words, mix, per_row_sum, slices

BIN_BITS = 16
BINS = 1 << BIN_BITS
WINDOW = 8
MIN_WORDS = 20
MAX_REPEAT_PERCENT = 30
#: Trusted ids that are broadcast rather than joined by shuffle; both ways count the same.
BROADCAST_IDS = 1_000_000
#: The smoothing mass drawn from the raw corpus.
SMOOTHING = float(BINS)
KEEP, Z = 0.98, 4.0
#: Bins of a histogram of scores.
SCORE_BINS = 4_096
_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(b"#*$%&|<>")] = True


def _repeats(owner: np.ndarray, value: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of (owner, value) items: which occur more than once, and which are the first of their kind."""
    if not len(value):
        return np.zeros(0, bool), np.zeros(0, bool)
    key = mix(value ^ (owner.astype(np.uint64) * np.uint64(0xA24BAED4963EE407)))
    order = np.argsort(key, kind="stable")
    key = key[order]
    new = np.r_[True, key[1:] != key[:-1]]
    group = np.cumsum(new) - 1
    often, first = np.empty(len(key), bool), np.empty(len(key), bool)
    often[order] = (np.bincount(group) > 1)[group]
    first[order] = new
    return often, first


def base_measures(data: np.ndarray, offsets: np.ndarray, words: Words) -> dict[str, np.ndarray]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words of every text of a slice."""
    raw = Rolling(data)
    chars = ~words.blank & ((data & 0xC0) != 0x80)
    n = words.per_row
    # Lines end at newlines and at text ends; only those with a word count.
    cuts = np.flatnonzero(data == 0x0A)
    begin = np.sort(np.r_[offsets[:-1], cuts + 1], kind="stable")
    end = np.sort(np.r_[offsets[1:], cuts], kind="stable")
    with_word = np.searchsorted(words.start, end) > np.searchsorted(words.start, begin)
    begin, end = begin[with_word], end[with_word]
    line_row = np.searchsorted(offsets, begin, "right") - 1
    _, first = _repeats(line_row, raw.of(begin, end))
    # Windows of words within a text; equal words have equal hashes.
    count = np.maximum(n - WINDOW + 1, 0)
    base = np.zeros(len(n) + 1, np.int64)
    np.cumsum(count, out=base[1:])
    at = np.repeat(words.first[:-1] - base[:-1], count) + np.arange(base[-1])
    often, _ = _repeats(np.repeat(np.arange(len(n)), count), Rolling(raw.of(words.start, words.end)).of(at, at + WINDOW))
    edge = np.zeros(len(words.start) + 1, np.int64)
    np.add.at(edge, at[often], 1)
    np.add.at(edge, at[often] + WINDOW, -1)
    return {
        "n_words": n.astype(np.int64),
        "word_chars": per_row_sum(chars, offsets),
        "n_symbols": per_row_sum(_SYMBOL[data], offsets),
        "n_dup_lines": np.bincount(line_row[~first], minlength=len(n)).astype(np.int64),
        "n_repeat_words": per_row_sum(np.cumsum(edge[:-1]) > 0, words.first),
    }


def gram_bins(data: np.ndarray, words: Words) -> tuple[np.ndarray, np.ndarray]:
    """Bins and rows of all words and adjacent word pairs of a slice."""
    h = Rolling(ASCII_FOLD[data]).of(words.start, words.end)
    rows = words.rows()
    pair = rows[1:] == rows[:-1]
    two = mix(h[:-1] * np.uint64(3) + h[1:])[pair]
    shift = np.uint64(64 - BIN_BITS)
    return (np.concatenate([h, two]) >> shift).astype(np.int64), np.concatenate([rows, rows[1:][pair]])


def labelled_ids(labels: DataFrame, quality: int, bound: int | None = None) -> DataFrame:
    """All ids of documents labelled good (1) or bad (0), or ``bound`` of them if one is given; an id labelled both ways is neither."""
    known = labels.where("quality IN (0, 1) AND doc_id IS NOT NULL").groupBy("doc_id").agg(F.min("quality").alias("lo"), F.max("quality").alias("hi"))
    some = known.where(f"lo = {quality} AND hi = {quality}").select("doc_id")
    return some if bound is None else some.limit(bound)


def _kept_rank(n: int, keep: float) -> int:
    """Place, from 0, of the highest cut that keeps the share ``keep`` of ``n`` good scores."""
    return n - math.ceil(keep * n)


def _below(top: float, least_bad: float, most_gone: float | None) -> float:
    """Cut at ``top`` at most; ``most_gone`` is the highest bad score below it.

    From just above that score up to ``top`` as many are rejected: the middle is taken.
    """
    return min(top, least_bad) if most_gone is None else (most_gone + top) / 2


def cut_of(good: np.ndarray, bad: np.ndarray, keep: float = KEEP, z: float = Z) -> float | None:
    """Least score that passes, from scores of good and bad rows; None without good ones."""
    if not len(good):
        return None
    good = np.sort(good)
    if not len(bad):
        return float(good.mean() - z * good.std())
    top = good[_kept_rank(len(good), keep)]
    gone = bad[bad < top]
    return float(_below(top, bad.min(), gone.max() if len(gone) else None))


def at_rank(scores: DataFrame, rank: int) -> float:
    """The score with ``rank`` scores before it in order; each round looks into one bin of the last one's histogram."""
    lo, hi = scores.agg(F.min("score"), F.max("score")).first()
    while lo < hi:
        # Bins follow the order of scores, and lo and hi lie in different ones.
        width = (hi - lo) / SCORE_BINS or hi - lo
        part = F.floor((F.col("score") - lo) / width).alias("bin")
        found = scores.groupBy(part).agg(F.count("*").alias("n"), F.min("score").alias("lo"), F.max("score").alias("hi")).collect()
        for row in sorted(found, key=lambda r: r["bin"]):
            lo, hi = row["lo"], row["hi"]
            if rank < row["n"]:
                break
            rank -= row["n"]
        scores = scores.where(F.col("score").between(lo, hi))
    return lo


def cut_over(scored: DataFrame, keep: float = KEEP, z: float = Z) -> float | None:
    """``cut_of`` over a table (role, score) of any size; role is ``held back`` (good) or ``bad``."""
    good, bad = (scored.where(F.col("role") == r).select("score") for r in ("held back", "bad"))
    n, least = good.agg(F.count("*"), F.min("score")).first()
    if not n:
        return None
    least_bad = bad.agg(F.min("score")).first()[0]
    if least_bad is None:
        # Sums of decimals are the same in any order.
        above = F.col("score") - least
        first, second = (Fraction(x) / n for x in good.agg(*(F.sum(x.cast("decimal(38, 18)")) for x in (above, above * above))).first())
        return float(least + first) - z * math.sqrt(max(0, second - first * first))
    top = at_rank(good, _kept_rank(n, keep))
    return _below(top, least_bad, bad.where(F.col("score") < top).agg(F.max("score")).first()[0])


def bin_counts(docs: DataFrame) -> DataFrame:
    """(bin, raw, target) summed over all of ``docs`` (text, trusted); one row a bin and task is moved."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        raw, target = np.zeros(BINS, np.int64), np.zeros(BINS, np.int64)
        for batch in batches:
            flags = batch.column(1).to_numpy(zero_copy_only=False).astype(bool)
            for lo, hi, data, offsets in slices(batch.column(0)):
                bins, rows = gram_bins(data, Words(data, offsets))
                raw += np.bincount(bins, minlength=BINS)
                good = flags[lo:hi][rows]
                if good.any():
                    target += np.bincount(bins[good], minlength=BINS)
        used = np.flatnonzero(raw)
        yield pa.RecordBatch.from_arrays([pa.array(used), pa.array(raw[used]), pa.array(target[used])], ["bin", "raw", "target"])

    parts = docs.select("text", "trusted").mapInArrow(run, "bin long, raw long, target long")
    return parts.groupBy("bin").agg(F.sum("raw").alias("raw"), F.sum("target").alias("target"))


def log_ratios(raw: np.ndarray, target: np.ndarray, smoothing: float = SMOOTHING) -> np.ndarray:
    """Per bin log p_target - log p_raw; zeros when there is no target."""
    if not target.sum() or not raw.sum():
        return np.zeros(len(raw))
    p_raw = (raw + 1.0) / (raw.sum() + len(raw))
    p_target = (target + smoothing * p_raw) / (target.sum() + smoothing)
    return np.log(p_target) - np.log(p_raw)


def judge(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", z: float = Z) -> DataFrame:
    """doc_id, base measures, score, base_failed, kept of every document."""
    spark = docs.sparkSession
    scratch = Scratch(spark, "quality")
    narrow = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    role = F.when(F.pmod(F.xxhash64("doc_id", F.lit(5)), F.lit(4)) == 0, "held back").otherwise("target")
    known = labelled_ids(labels, 1).select(F.col("doc_id").alias("known_id"), role.alias("role"))
    known = known.unionByName(labelled_ids(labels, 0).select(F.col("doc_id").alias("known_id"), F.lit("bad").alias("role")))
    known = scratch.cut(known, "labelled")
    trusted = known.where("role = 'target'").select("known_id")
    if trusted.count() <= BROADCAST_IDS:
        trusted = F.broadcast(trusted)
    flagged = narrow.join(trusted, F.col("doc_id") == F.col("known_id"), "left").select("text", F.col("known_id").isNotNull().alias("trusted"))
    counts = bin_counts(flagged).toPandas()  # BINS rows at most
    raw, target = np.zeros(BINS, np.int64), np.zeros(BINS, np.int64)
    raw[counts["bin"]], target[counts["bin"]] = counts["raw"], counts["target"]
    model = spark.sparkContext.broadcast(log_ratios(raw, target))
    kind = dict(narrow.dtypes)["doc_id"]
    longs = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ratio = model.value
        for batch in batches:
            for lo, hi, data, offsets in slices(batch.column(1)):
                words = Words(data, offsets)
                found = base_measures(data, offsets, words)
                bins, rows = gram_bins(data, words)
                n = np.bincount(rows, minlength=hi - lo)
                score = np.bincount(rows, ratio[bins], minlength=hi - lo) / np.maximum(n, 1)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), *(pa.array(found[c]) for c in longs), pa.array(score, mask=n == 0)],
                    ["doc_id", *longs, "score"],
                )

    schema = f"doc_id {kind}, " + ", ".join(f"{c} long" for c in longs) + ", score double"
    scored = scratch.cut(narrow.mapInArrow(run, schema), "scored")
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))
    scored = scored.withColumn("base_failed", failed)
    # An id may stand in several rows: one score of each labelled id goes into the cut.
    labelled = known.where("role <> 'target'").join(scored.where("NOT base_failed"), F.col("known_id") == F.col("doc_id"))
    cut = cut_over(scratch.cut(labelled.groupBy("role", "known_id").agg(F.min("score").alias("score")), "cut"), z=z)
    passed = F.lit(True) if cut is None else F.coalesce(F.col("score") >= cut, F.lit(False))
    return scored.withColumn("kept", ~F.col("base_failed") & passed)
