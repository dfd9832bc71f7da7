"""Toxicity scores: boosted trees over dense text features, calibrated isotonically.

Features of a text: densities of lexicon words by category, hits near second-person
words, hits that appear only after undoing obfuscation, capitals, punctuation and
lengthening rates. Part of the lexicon is fixed below, part is learned: hashed words
that mark toxic training rows far more than others. Hashed word starts that are dense in
toxic training rows are features as well; they need no word list of a text's language.

Training uses labelled rows whose crc32(id) mod 5 is not 0, at most ``TRAIN_ROWS`` of
each class, chosen by hash; a fifth of these is kept for calibration. The sample's
texts are written once, word counts and features are made by tasks, and only the
feature matrix of the bounded sample reaches the driver. Every document is scored where
it is read.

Defined results: null and empty texts have the feature vector zero and its score;
without labelled rows of both classes every score is the share of toxic ones, or 0;
repeated rows score alike; labels, language, source and id are no features.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from neardup.operators.scratch import Scratch

from .boosting import Trees, fit_isotonic, fit_trees
from .textbytes import ASCII_FOLD, Rolling, Words, per_row_sum, slices

FOLDS, HELD_OUT, CALIBRATE = 5, 0, 1
TRAIN_ROWS = 10_000
LEARNED_WORDS = 1_000
#: A learned word or start stands in so many toxic training rows at least, however large the sample.
LEAST_ROWS = 5
#: Word starts: lengths in bytes, hash bins, how many are learned, steps of density, tokens added to a text's own.
START_BYTES, START_BITS, STARTS, STEPS, PRIOR_TOKENS = (2, 3, 4), 16, 96, 24, 30

# Fixed word lists, by category; matched whole, A-Z folded.
LEXICON = {
    "insult": "idiot idiots moron morons stupid dumb fool fools loser losers clown clowns scum trash garbage pathetic worthless disgusting imbecile cretin pig pigs freak creep coward liar ugly idiota imbecil estupido tonto basura asqueroso idiote imbecile stupide ordure minable dumm dummkopf trottel abschaum versager",
    "profanity": "damn crap shit shitty fuck fucking fucked bitch bastard ass asshole dick piss bullshit mierda puta cabron merde putain connard scheisse arschloch hurensohn",
    "threat": "kill hurt destroy murder shoot stab burn punch hang matar morir tuer crever sterben umbringen",
}
SECOND_PERSON = "you your yours yourself u ur ya tu te toi vous votre vos du dich dir dein deine euch usted ustedes vosotros ti"
CATEGORIES = [*LEXICON, "learned"]

_LETTER = np.zeros(256, bool)
_LETTER[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True
_NOT_LETTER = ~_LETTER
_UPPER = np.zeros(256, bool)
_UPPER[65:91] = True
_DIGIT = np.zeros(256, bool)
_DIGIT[48:58] = True
_PUNCT = np.zeros(256, bool)
_PUNCT[[*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)]] = True
#: Characters that stand for letters in obfuscated words; other marks vanish (0).
_PLAIN = np.where(_PUNCT, 0, ASCII_FOLD).astype(np.uint8)
for _mark, _for in zip(b"013457@$!", b"oieastasi", strict=True):
    _PLAIN[_mark] = _for

FEATURES = [
    "log_words", *(f"{c}_density" for c in CATEGORIES), *(f"{c}_hits" for c in CATEGORIES), "hits_near_you", "you_density", "hidden_density", "hidden_hits",
    "upper_share", "upper_words", "punct_share", "exclaim_rate", "question_rate", "punct_runs", "digit_mixed", "stretched",
]


def _hash_words(words: list[str]) -> np.ndarray:
    raw = [w.encode() for w in words]
    data = np.frombuffer(b"".join(raw), np.uint8)
    ends = np.cumsum([len(w) for w in raw])
    return Rolling(data).of(ends - [len(w) for w in raw], ends)


@dataclass
class Lexicon:
    """Sorted word hashes with a category number each."""

    hashes: np.ndarray
    category: np.ndarray
    #: Sorted hash bins of learned word starts.
    starts: np.ndarray

    @classmethod
    def build(cls, learned: np.ndarray, starts: np.ndarray | None = None) -> Lexicon:
        parts = [_hash_words(sorted(set(LEXICON[c].split()))) for c in LEXICON] + [learned.astype(np.uint64)]
        h = np.concatenate(parts)
        c = np.concatenate([np.full(len(p), k) for k, p in enumerate(parts)])
        order = np.argsort(h, kind="stable")
        return cls(h[order], c[order], np.zeros(0, np.int64) if starts is None else np.sort(starts))

    def find(self, h: np.ndarray) -> np.ndarray:
        """Category of each hash, -1 if it is none's; the learned list also counts words of others."""
        at = np.minimum(np.searchsorted(self.hashes, h), len(self.hashes) - 1)
        return np.where(self.hashes[at] == h, self.category[at], -1)


_YOU = np.sort(_hash_words(SECOND_PERSON.split()))


def token_hashes(data: np.ndarray, offsets: np.ndarray) -> tuple[Words, np.ndarray]:
    tokens = Words(data, offsets, _NOT_LETTER)
    return tokens, Rolling(ASCII_FOLD[data]).of(tokens.start, tokens.end)


def word_starts(data: np.ndarray, tokens: Words, but: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Row and hash bin of every start of the tokens, without the tokens of ``but``."""
    rolling, row = Rolling(ASCII_FOLD[data]), tokens.rows()
    rows, bins = [], []
    for k in START_BYTES:
        on = np.flatnonzero((tokens.end - tokens.start >= k) & ~but)
        rows.append(row[on])
        bins.append((rolling.of(tokens.start[on], tokens.start[on] + k) >> np.uint64(64 - START_BITS)).astype(np.int64))
    return np.concatenate(rows), np.concatenate(bins)


def features(data: np.ndarray, offsets: np.ndarray, lexicon: Lexicon) -> np.ndarray:
    """Feature matrix of a slice's texts, columns as in FEATURES and then the densities of learned word starts."""
    rows, many = len(offsets) - 1, len(lexicon.starts)
    if not len(data):
        return np.zeros((rows, len(FEATURES) + many))
    tokens, h = token_hashes(data, offsets)
    words = Words(data, offsets)
    n = np.maximum(tokens.per_row, 1)
    kind = lexicon.find(h)
    hit = kind >= 0
    out = {"log_words": np.log1p(tokens.per_row)}
    for k, name in enumerate(CATEGORIES):
        count = per_row_sum(kind == k, tokens.first)
        out[f"{name}_hits"], out[f"{name}_density"] = np.minimum(count, 20), 100 * count / n
    you = np.isin(h, _YOU)
    # Second person within five tokens, in the same text.
    seen = np.zeros(len(h) + 1, np.int64)
    np.cumsum(you, out=seen[1:])
    row = tokens.rows()
    at = np.arange(len(h))
    near = seen[np.minimum(at + 6, tokens.first[row + 1])] > seen[np.maximum(at - 5, tokens.first[row])]
    out["hits_near_you"] = per_row_sum(hit & near, tokens.first)
    out["you_density"] = 100 * per_row_sum(you, tokens.first) / n
    # Words as written between blanks, with look-alikes undone and marks taken out.
    plain = _PLAIN[data]
    kept = plain != 0
    place = np.zeros(len(data) + 1, np.int64)
    np.cumsum(kept, out=place[1:])
    shown = np.zeros(len(data) + 1, np.int64)
    np.add.at(shown, tokens.start[hit], 1)
    shown = np.cumsum(shown)
    open_hit = np.append(0, shown[:-1])
    open_hit = open_hit[words.end] > open_hit[words.start]
    hidden = (lexicon.find(Rolling(plain[kept]).of(place[words.start], place[words.end])) >= 0) & ~open_hit
    out["hidden_hits"] = np.minimum(per_row_sum(hidden, words.first), 20)
    out["hidden_density"] = 100 * out["hidden_hits"] / n
    upper, letters = _UPPER[data], np.maximum(per_row_sum(_LETTER[data], offsets), 1)
    size = np.maximum(np.diff(offsets), 1)
    ups = np.zeros(len(data) + 1, np.int64)
    np.cumsum(upper, out=ups[1:])
    length = tokens.end - tokens.start
    out["upper_share"] = per_row_sum(upper, offsets) / letters
    out["upper_words"] = per_row_sum((ups[tokens.end] - ups[tokens.start] == length) & (length > 1), tokens.first) / n
    punct = _PUNCT[data]
    out["punct_share"] = per_row_sum(punct, offsets) / size
    out["exclaim_rate"] = 100 * per_row_sum(data == 0x21, offsets) / n
    out["question_rate"] = 100 * per_row_sum(data == 0x3F, offsets) / n
    again = np.zeros(len(data), bool)
    again[1:] = (data[1:] == data[:-1]) & punct[1:]
    out["punct_runs"] = per_row_sum(again, offsets) / size
    digits = np.zeros(len(data) + 1, np.int64)
    np.cumsum(_DIGIT[data], out=digits[1:])
    some = digits[tokens.end] - digits[tokens.start]
    out["digit_mixed"] = per_row_sum((some > 0) & (some < length), tokens.first) / n
    thrice = np.zeros(len(data), bool)
    thrice[2:] = (data[2:] == data[1:-1]) & (data[1:-1] == data[:-2]) & _LETTER[data[2:]] & ~_DIGIT[data[2:]]
    out["stretched"] = per_row_sum(thrice, offsets) / size
    x = np.stack([np.asarray(out[f], np.float64) for f in FEATURES], 1)
    if not many:
        return x
    which = np.full(1 << START_BITS, -1)
    which[lexicon.starts] = np.arange(many)
    at, bins = word_starts(data, tokens, hit)
    mark = which[bins]
    at, mark = at[mark >= 0], mark[mark >= 0]
    dense = np.bincount(at * many + mark, minlength=rows * many).reshape(rows, many) / (tokens.per_row + PRIOR_TOKENS)[:, None]
    return np.hstack([x, 100 * dense])


def fold_of(doc_id: object) -> int:
    return zlib.crc32(str(doc_id).encode()) % FOLDS if doc_id is not None else CALIBRATE


def fold_column(id_col: str):
    return F.when(F.col(id_col).isNull(), F.lit(CALIBRATE)).otherwise(F.crc32(F.col(id_col).cast("string").cast("binary")) % FOLDS)


@dataclass
class Model:
    lexicon: Lexicon
    trees: Trees | None
    knots: tuple[np.ndarray, np.ndarray]
    share: float

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.trees is None:
            return np.full(len(x), self.share)
        return np.clip(np.interp(self.trees.margin(x), *self.knots), 0.0, 1.0)


def training_sample(docs: DataFrame, labels: DataFrame, scratch: Scratch, bound: int = TRAIN_ROWS) -> DataFrame:
    """(doc_id, toxic, text) of at most ``bound`` labelled rows of each class, held-out rows left out."""
    marked = labels.where("toxic IN (0, 1) AND doc_id IS NOT NULL").groupBy("doc_id").agg(F.max("toxic").alias("toxic")).where(fold_column("doc_id") != HELD_OUT)
    counts = {r["toxic"]: r["count"] for r in marked.groupBy("toxic").count().collect()}
    parts = 1 << 30
    picked = None
    for value in (0, 1):
        n = counts.get(value, 0)
        keep = parts if n <= bound else int(0.95 * bound / n * parts)
        some = marked.where((F.col("toxic") == value) & (F.pmod(F.xxhash64("doc_id"), F.lit(parts)) < keep)).limit(bound)
        picked = some if picked is None else picked.unionByName(some)
    picked = scratch.cut(picked.withColumnRenamed("doc_id", "_id"), "picked")
    rows = docs.select("doc_id", "text").join(F.broadcast(picked), F.col("doc_id") == F.col("_id")).select("doc_id", "toxic", "text")
    return scratch.cut(rows, "training")


def learn_words(sample: DataFrame, most: int = LEARNED_WORDS) -> np.ndarray:
    """Hashes of words far more frequent in toxic than in other training rows (calibration rows left out)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            toxic = batch.column(0).to_numpy(zero_copy_only=False).astype(bool)
            for lo, hi, data, offsets in slices(batch.column(1)):
                tokens, h = token_hashes(data, offsets)
                pairs = np.unique(np.stack([tokens.rows().astype(np.uint64), h], 1), axis=0) if len(h) else np.zeros((0, 2), np.uint64)
                word, back = np.unique(pairs[:, 1], return_inverse=True)
                bad = np.bincount(back, toxic[lo:hi][pairs[:, 0].astype(np.int64)], minlength=len(word)).astype(np.int64)
                every = np.bincount(back, minlength=len(word)).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(word.view(np.int64)), pa.array(bad), pa.array(every - bad)], ["h", "bad", "good"])

    fit = sample.where(fold_column("doc_id") != CALIBRATE)
    totals = fit.agg(F.sum(F.col("toxic").cast("long")).alias("bad"), F.count("*").alias("n")).first()
    bad = totals["bad"] or 0
    good = totals["n"] - bad
    if not bad or not good:
        return np.zeros(0, np.uint64)
    counts = fit.select("toxic", "text").mapInArrow(run, "h long, bad long, good long").groupBy("h").agg(F.sum("bad").alias("bad"), F.sum("good").alias("good"))
    odds = (F.col("bad") / bad) / ((F.col("good") + 1) / good)
    strong = counts.where((F.col("bad") >= LEAST_ROWS) & (odds >= 10)).orderBy(F.col("bad").desc(), "h").limit(most).collect()
    return np.array([r["h"] for r in strong], np.int64).view(np.uint64)


def learn_starts(sample: DataFrame, learned: np.ndarray, most: int = STARTS) -> np.ndarray:
    """Bins of word starts whose density parts toxic from other training rows best; lexicon words left out.

    Tasks count rows by bin, class and step of density, so that the driver gets bounded counts.
    """
    shared = sample.sparkSession.sparkContext.broadcast(Lexicon.build(learned))
    size = 1 << START_BITS

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            toxic = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64)
            for lo, hi, data, offsets in slices(batch.column(1)):
                tokens, h = token_hashes(data, offsets)
                if not len(h):
                    continue
                row, bins = word_starts(data, tokens, shared.value.find(h) >= 0)
                key, n = np.unique(row * size + bins, return_counts=True)
                row, bins = key // size, key % size
                step = np.clip(np.floor(2 * np.log2(1000 * n / (tokens.per_row[row] + PRIOR_TOKENS))), 0, STEPS - 1).astype(np.int64)
                key, n = np.unique((bins * 2 + toxic[lo:hi][row]) * STEPS + step, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(n)], ["key", "n"])

    fit = sample.where(fold_column("doc_id") != CALIBRATE)
    totals = {r["toxic"]: r["count"] for r in fit.groupBy("toxic").count().collect()}
    if not totals.get(0) or not totals.get(1):
        return np.zeros(0, np.int64)
    got = fit.select("toxic", "text").mapInArrow(run, "key long, n long").groupBy("key").agg(F.sum("n").alias("n")).toPandas()
    rows = np.zeros(size * 2 * STEPS)
    rows[got["key"].to_numpy(np.int64)] = got["n"].to_numpy()
    # Rows with at least a step's density, by bin, class and step.
    rows = rows.reshape(size, 2, STEPS)[:, :, ::-1].cumsum(2)[:, :, ::-1]
    good, bad = rows[:, 0], rows[:, 1]
    odds = ((bad + 0.5) / totals[1]) / ((good + 0.5) / totals[0])
    gain = np.where((bad >= LEAST_ROWS) & (odds >= 3), bad * np.log(np.maximum(odds, 1)), 0).max(1)
    best = np.lexsort((np.arange(size), -gain))[:most]
    return best[gain[best] > 0]


def fit(docs: DataFrame, labels: DataFrame, scratch: Scratch) -> Model:
    sample = training_sample(docs, labels, scratch)
    learned = learn_words(sample)
    lexicon = Lexicon.build(learned, learn_starts(sample, learned))
    shared = docs.sparkSession.sparkContext.broadcast(lexicon)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, data, offsets in slices(batch.column(2)):
                x = features(data, offsets, shared.value)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), batch.column(1).slice(lo, hi - lo), pa.array(list(x), pa.list_(pa.float64()))], ["doc_id", "toxic", "x"]
                )

    kinds = dict(sample.dtypes)
    got = sample.mapInArrow(run, f"doc_id {kinds['doc_id']}, toxic {kinds['toxic']}, x array<double>").toPandas()  # 2 x TRAIN_ROWS rows at most
    if not len(got) or got["toxic"].nunique() < 2:
        return Model(lexicon, None, (np.zeros(1), np.zeros(1)), float(got["toxic"].mean()) if len(got) else 0.0)
    got = got.sort_values("doc_id", kind="stable")
    x, y = np.stack(got["x"].to_numpy()), got["toxic"].to_numpy(np.float64)
    later = np.array([fold_of(d) == CALIBRATE for d in got["doc_id"]])
    if later.all() or len(set(y[~later])) < 2 or len(set(y[later])) < 2:
        later = np.zeros(len(y), bool)
    trees = fit_trees(x[~later], y[~later])
    held = later if later.any() else ~later
    return Model(lexicon, trees, fit_isotonic(trees.margin(x[held]), y[held]), float(y.mean()))


def score(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, score, predicted of every document."""
    spark = docs.sparkSession
    narrow = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    model = spark.sparkContext.broadcast(fit(narrow, labels, Scratch(spark, "toxicity")))
    kind = dict(narrow.dtypes)["doc_id"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = model.value
        for batch in batches:
            for lo, hi, data, offsets in slices(batch.column(1)):
                s = m.score(features(data, offsets, m.lexicon))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(s)], ["doc_id", "score"])

    out = narrow.mapInArrow(run, f"doc_id {kind}, score double")
    return out.select("doc_id", (fold_column("doc_id") == HELD_OUT).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def drop_toxic(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Documents with a score below 0.5, with all their columns; texts stay in their task."""
    spark = docs.sparkSession
    model = spark.sparkContext.broadcast(fit(docs, labels, Scratch(spark, "toxicity")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = model.value
        for batch in batches:
            at = batch.schema.get_field_index("text")
            keep = np.concatenate([m.score(features(data, offsets, m.lexicon)) < 0.5 for _, _, data, offsets in slices(batch.column(at))] or [np.zeros(0, bool)])
            yield batch.filter(pa.array(keep))

    return docs.mapInArrow(run, docs.schema)
