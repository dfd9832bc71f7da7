"""Page signatures: exact-duplicate removal, sub-dictionaries, length vectors, histograms."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from neardup.functions.text import exact_signature, length_of, shingles, tokens

from .ordering import running_before
from .scratch import Scratch

#: Dictionaries up to this many words are shipped to every executor; beyond it they join by shuffle.
MAX_BROADCAST_WORDS = 2_000_000


def tokenized(pages: DataFrame, text_col: str = "text") -> DataFrame:
    """Adds tokens and len; the text isn't needed afterwards."""
    return pages.withColumn("tokens", tokens(text_col)).withColumn("len", length_of("tokens"))


def by_language(pages: DataFrame, langs: list[str] | None = None) -> DataFrame:
    """Only the named languages, or all; language leads every comparison key."""
    return pages.where(F.col("lang").isin(langs)) if langs else pages


def drop_exact(pages: DataFrame, id_col: str = "page_id", key: Column | None = None) -> tuple[DataFrame, DataFrame]:
    """Survivors (least id per signature) and the map (dup_id, kept_id).

    Signatures meet through a map-side combined minimum; texts stay where they are.
    """
    signed = pages.withColumn("signature", key if key is not None else exact_signature("text"))
    kept = signed.groupBy("signature").agg(F.min(id_col).alias("kept_id"), F.count("*").alias("copies"))
    joined = signed.join(kept, "signature")
    survivors = joined.where(F.col(id_col) == F.col("kept_id")).drop("signature", "kept_id", "copies")
    return survivors, joined.where(F.col(id_col) != F.col("kept_id")).select(F.col(id_col).alias("dup_id"), "kept_id")


def portable_dim(word: Column | str, n_dims: int) -> Column:
    """Sub-dictionary of a word by the first 32 bits of its MD5: no table, the same in every engine."""
    w = F.col(word) if isinstance(word, str) else word
    return F.pmod(F.conv(F.substring(F.md5(w), 1, 8), 16, 10).cast("long"), F.lit(n_dims)).cast("int")


def build_dictionary(toks: DataFrame, n_dims: int, method: str = "balanced") -> DataFrame:
    """(word, freq, dim): every word in one of ``n_dims`` sub-dictionaries.

    hash: by MD5; alphabetic: consecutive word ranges of equal token mass; balanced:
    words by frequency dealt in zigzag, so that sub-dictionaries carry equal masses.
    """
    freq = toks.select(F.explode("tokens").alias("word")).groupBy("word").agg(F.count("*").alias("freq"))
    if method == "hash":
        return freq.withColumn("dim", portable_dim("word", n_dims))
    scratch = Scratch(toks.sparkSession, "dictionary")
    freq = scratch.cut(freq, "frequencies")
    if method == "alphabetic":
        # Word ranges by the mass of first characters; words themselves are never put in order.
        total = freq.agg(F.sum("freq")).first()[0] or 1
        heads = freq.groupBy(F.substring("word", 1, 2).alias("lead")).agg(F.sum("freq").alias("mass"))
        middle = (F.col("before") + F.col("mass") / 2) * n_dims / total
        cut = running_before(heads, [F.col("lead")], "mass", scratch).select("lead", F.least(F.lit(n_dims - 1), F.floor(middle)).cast("int").alias("dim"))
        return freq.join(cut, F.substring("word", 1, 2) == F.col("lead")).select("word", "freq", "dim")
    if method != "balanced":
        raise ValueError(f"unknown dictionary method {method}")
    # Frequencies repeat heavily: rank by frequency class, then within the class by salt and word.
    classes = freq.groupBy(F.col("freq").alias("f"), F.substring(F.md5("word"), 1, 2).alias("salt")).agg(F.count("*").alias("words"))
    starts = scratch.cut(running_before(classes, [F.col("f").desc(), F.col("salt")], "words", scratch, "ahead").select("f", "salt", "ahead"), "classes")
    salted = freq.withColumn("word_salt", F.substring(F.md5("word"), 1, 2)).join(starts, (F.col("freq") == F.col("f")) & (F.col("word_salt") == F.col("salt")))
    rank = F.row_number().over(Window.partitionBy("f", "salt").orderBy("word")) + F.col("ahead") - 1
    turn = F.pmod(rank, F.lit(2 * n_dims))
    return salted.withColumn("turn", turn).select("word", "freq", F.when(F.col("turn") < n_dims, F.col("turn")).otherwise(2 * n_dims - 1 - F.col("turn")).cast("int").alias("dim"))


def length_vector(toks: DataFrame, n_dims: int, dictionary: DataFrame | None = None, floor: int = 0, id_col: str = "page_id") -> DataFrame:
    """Adds len_vec: word occurrences per sub-dictionary, each at least ``floor``.

    Without a dictionary words fall by hash, in one projection without a shuffle. With one,
    words are exploded, looked up and counted per page; unknown words fall by hash.
    """
    if n_dims == 1:
        return toks.withColumn("len_vec", F.array(F.greatest(F.col("len"), F.lit(floor))))
    if dictionary is None:
        dims = F.transform("tokens", lambda w: portable_dim(w, n_dims))
        toks = toks.withColumn("__dims", dims)

        def count(i: int) -> Column:
            return F.greatest(F.size(F.filter("__dims", lambda d: d == i)), F.lit(floor))

        counts = [count(i) for i in range(n_dims)]
        return toks.withColumn("len_vec", F.array(*counts)).drop("__dims")
    small = dictionary.limit(MAX_BROADCAST_WORDS + 1).count() <= MAX_BROADCAST_WORDS
    table = dictionary.select("word", "dim")
    words = toks.select(id_col, F.explode("tokens").alias("word")).groupBy(id_col, "word").agg(F.count("*").alias("n"))
    found = words.join(F.broadcast(table) if small else table, "word", "left").withColumn("dim", F.coalesce("dim", portable_dim("word", n_dims)))
    sums = found.groupBy(F.col(id_col).alias("__id")).agg(*(F.sum(F.when(F.col("dim") == i, F.col("n")).otherwise(0)).alias(f"__l{i}") for i in range(n_dims)))
    vec = F.array(*(F.greatest(F.coalesce(f"__l{i}", F.lit(0)), F.lit(floor)).cast("int") for i in range(n_dims)))
    return toks.join(sums, F.col(id_col) == F.col("__id"), "left").withColumn("len_vec", vec).drop("__id", *(f"__l{i}" for i in range(n_dims)))


def signatures(pages: DataFrame, n_dims: int = 3, k: int = 3, dictionary: DataFrame | None = None, floor: int = 1, hashed: bool = True) -> DataFrame:
    """page_id, lang, version, len, len_vec, n_shingles, shingles of pages with text; texts end here."""
    toks = tokenized(pages)
    vec = length_vector(toks, n_dims, dictionary, floor)
    version = F.col("version") if "version" in pages.columns else F.lit(0)
    full = vec.withColumn("shingles", shingles("tokens", k, hashed))
    return full.select("page_id", "lang", version.alias("version"), "len", "len_vec", F.size("shingles").alias("n_shingles"), "shingles")


def size_histogram(toks: DataFrame, lo: int | None = 20, hi: int | None = 1686) -> DataFrame:
    """(len, pages) for lengths in [lo, hi]."""
    kept = toks if lo is None else toks.where(F.col("len").between(lo, hi))
    return kept.groupBy("len").agg(F.count("*").alias("pages"))


def epsilon(n_shingles: Column | str, length: Column | str) -> Column:
    """Relative gap between shingle set size and page length; null for empty pages."""
    m, n = (F.col(x) if isinstance(x, str) else x for x in (n_shingles, length))
    return F.when(n > 0, F.abs(m / n - 1))


def delta(length: Column | str, vec: Column | str, n_dims: int) -> Column:
    """Largest relative gap between page length and N times a sub-length; null if a sub-document is empty."""
    n, v = (F.col(x) if isinstance(x, str) else x for x in (length, vec))
    gaps = F.array_max(F.transform(v, lambda x: F.abs(n / (n_dims * x) - 1)))
    return F.when(F.forall(v, lambda x: x > 0), gaps)
