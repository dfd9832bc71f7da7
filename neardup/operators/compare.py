"""Pair detection: routed all-to-all and many-to-all comparison, and exact baselines.

Comparison is partitioned: every page resides on the machine that hosts its home cell, and is
sent to the machines that its box meets. On a machine pages meet by (language, prefix
shingle), so the keys of the join are (place, language, token): a frequent shingle is spread
over the machines, and adaptive execution splits what is still skewed.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, functions as F

from neardup.functions.similarity import JACCARD, TOLERANCE, Similarity, size_ratio_ok

from .routing import box_ranges, cells_between, inside_box, machine_at, machines_at
from .scratch import Scratch
from .slicing import Grid

#: Frequent shingles that are put last in every prefix; order only changes cost, never results.
HEAVY_SHINGLES, HEAVY_SAMPLE = 32_768, 20_000
#: A shingle is frequent if it stands in so many sampled pages, and in this share of them.
HEAVY_PAGES, HEAVY_SHARE = 16, 0.001
#: Bits by which pages tell frequent shingles; a rare one that shares a bit is only put later.
HEAVY_BITS = 1 << 18
POSTINGS = "place long, lang string, page_id long, n_shingles int, len_vec array<int>, token long, at int"
#: Up to so many ids of candidates are shipped to the signatures; beyond it they meet by shuffle.
MAX_BROADCAST_IDS = 2_000_000


def heavy_shingles(sig: DataFrame, most: int = HEAVY_SHINGLES) -> list[int]:
    """The most frequent shingles of a bounded sample of pages."""
    n = sig.count()
    part = sig if n <= HEAVY_SAMPLE else sig.sample(HEAVY_SAMPLE / n, 11)
    least = max(HEAVY_PAGES, int(HEAVY_SHARE * min(n, HEAVY_SAMPLE)))
    top = part.select(F.explode("shingles").alias("s")).groupBy("s").count().where(F.col("count") > least).orderBy(F.col("count").desc(), "s").limit(most)
    return [r["s"] for r in top.collect()]


def few(ids: DataFrame, key: str = "page_id") -> DataFrame:
    """Distinct ids of a written table, to be sent to the table that they pick rows of, unless they are too many."""
    return few_rows(ids.select(key).distinct())


def few_rows(rows: DataFrame) -> DataFrame:
    """Rows of ids, to be sent to the table that they meet, unless they are too many."""
    return F.broadcast(rows) if rows.limit(MAX_BROADCAST_IDS + 1).count() <= MAX_BROADCAST_IDS else rows


def prefix(shingles: Column, tau: float, heavy: list[int] | None = None) -> Column:
    """Rare-first prefix of a set: two sets similar at tau share an element of both prefixes."""
    rare = F.sort_array(shingles)
    if heavy:
        is_late = frequent(heavy)
        rare = F.concat(F.sort_array(F.filter(shingles, lambda s: ~is_late(s))), F.sort_array(F.filter(shingles, is_late)))
    return F.slice(rare, 1, prefix_size(F.size(shingles), tau))


def frequent(heavy: list[int]) -> Callable[[Column], Column]:
    """Whether a shingle's bit is one of a frequent shingle's; its cost doesn't grow with their number."""
    words = [0] * (HEAVY_BITS // 64)
    for s in heavy:
        words[s % HEAVY_BITS // 64] |= 1 << s % 64
    # As one text, which the planner turns into an array once.
    table = F.split(F.lit(",".join(str(w - (1 << 64) if w >> 63 else w) for w in words)), ",").cast("array<bigint>")

    def test(s: Column) -> Column:
        at = s.bitwiseAND(F.lit(HEAVY_BITS - 1))
        return F.getbit(F.get(table, F.shiftright(at, 6).cast("int")), at.bitwiseAND(F.lit(63)).cast("int")) == 1

    return test


def prefix_size(n: Column, tau: float) -> Column:
    return F.greatest(n - F.ceil(n * tau - TOLERANCE).cast("int") + 1, F.lit(0))


def home_place(grid: Grid | None, meet: str) -> Column:
    """Where a page resides: its cell, the machine of its cell, or one place for all."""
    if grid is None or meet == "token":
        return F.lit(0).cast("long")
    home = grid.home(F.col("len_vec"))
    if meet == "cell":
        return home
    if meet != "machine":
        raise ValueError(f"unknown meeting {meet}")
    return machine_at(grid, home).cast("long")


def sent(rows: DataFrame, grid: Grid | None, tau: float, rho: float, meet: str = "machine") -> DataFrame:
    """One row for each place that a page (len_vec) is sent to, in a column place."""
    if grid is None or meet == "token":
        return rows.withColumn("place", F.lit(0).cast("long"))
    # The box's ends go through a generator, so that they are found once a page and not once a cell.
    ends = [x.alias(f"__{k}{i}") for i, pair in enumerate(box_ranges(F.col("len_vec"), grid, tau, rho)) for k, x in zip(("lo", "hi"), pair, strict=True)]
    boxed = rows.select("*", F.inline(F.array(F.struct(*ends))))
    cells = cells_between([(F.col(f"__lo{i}"), F.col(f"__hi{i}")) for i in range(grid.n_dims)], grid)
    if meet == "machine":
        cells = F.array_distinct(machines_at(grid, cells)).cast("array<long>")
    return boxed.select(*rows.columns, F.explode(cells).alias("place"))


def prefixes(sig: DataFrame, tau: float, heavy: list[int], *more: Column) -> DataFrame:
    """(lang, page_id, n_shingles, len_vec, prefix, and ``more``) of pages with content."""
    return sig.where("n_shingles > 0").select("lang", "page_id", "n_shingles", "len_vec", prefix(F.col("shingles"), tau, heavy).alias("prefix"), *more)


def met_again(cut: DataFrame, among: DataFrame | None, scratch: Scratch) -> DataFrame:
    """``cut`` with only those prefix shingles, as (at, token), that stand in two prefixes of ``among`` (itself if None) or more; only they bring pages together.

    Either may be postings instead of prefixes. ``among`` holds the pages of ``cut``, and those they are to meet.

    Most shingles of rare-first prefixes stand in one page. They are told by 32 bits: a shingle alone on its
    page that shares them with another stays, which only costs. Positions are those of the whole prefix.
    """
    among = scratch.again(cut) if among is None else among
    tokens = among if "token" in among.columns else among.select(F.explode("prefix").alias("token"))
    often = tokens.select(F.hash("token").alias("h")).groupBy("h").agg(F.count("*").alias("n")).where("n > 1").select("h")
    if "token" in cut.columns:
        return cut.withColumn("h", F.hash("token")).join(often, "h", "left_semi").select(cut.columns)
    rows = cut.select("lang", "page_id", "n_shingles", "len_vec", F.posexplode("prefix").alias("at", "token"))
    kept = rows.withColumn("h", F.hash("token")).join(often, "h", "left_semi")
    return kept.groupBy("page_id").agg(*(F.first(c).alias(c) for c in ("lang", "n_shingles", "len_vec")), F.collect_list(F.struct("at", "token")).alias("prefix")).select("lang", "page_id", "n_shingles", "len_vec", "prefix")


def _shingle(rows: DataFrame) -> Column:
    """(at, token) of a row's prefix, all of it or what ``met_again`` left."""
    whole = rows.schema["prefix"].dataType.elementType.typeName() == "long"
    return F.posexplode("prefix").alias("at", "token") if whole else F.inline("prefix").alias("at", "token")


def resident_postings(cut: DataFrame, grid: Grid | None, meet: str = "machine") -> DataFrame:
    """(place, lang, page_id, n_shingles, len_vec, token, at): prefix shingles, with their positions, of pages where they reside."""
    rows = cut.select("lang", "page_id", "n_shingles", "len_vec", _shingle(cut))
    return rows.select(home_place(grid, meet).alias("place"), "lang", "page_id", "n_shingles", "len_vec", "token", "at")


def probe_postings(cut: DataFrame, grid: Grid | None, tau: float, rho: float, meet: str = "machine") -> DataFrame:
    """The same rows of pages at every place they are sent to."""
    if grid is None or meet == "token":
        # One place for all: the residents' very plan, so that a join of pages with themselves deals them once.
        return resident_postings(cut, None)
    rows = sent(cut, grid, tau, rho, meet)
    return rows.select("place", "lang", "page_id", "n_shingles", "len_vec", _shingle(cut))


def may_reach(shared: Column, a: tuple[Column, Column], b: tuple[Column, Column], tau: float) -> Column:
    """Whether two sets can be similar at tau, from what their prefixes show; never false for a similar pair.

    ``a``, ``b``: size, and position of the last shared prefix shingle. Prefixes follow one order, so
    shingles up to the end of the prefix that ends first are all counted in ``shared``; the rest of that
    set, and what the other has behind the last shared one, bound what is still to come.
    """
    (na, ia), (nb, ib) = a, b
    more = F.greatest(F.least(na - prefix_size(na, tau), nb - ib - 1), F.least(nb - prefix_size(nb, tau), na - ia - 1))
    return (shared + more) * (1 + tau) >= (na + nb) * tau - 1e-6


def may_meet(a: tuple[Column, Column], b: tuple[Column, Column], tau: float) -> Column:
    """The same from one shared shingle alone, by size and position: what stands before it in both sets, and behind it, bounds what they share."""
    (na, ia), (nb, ib) = a, b
    return (F.least(ia, ib) + 1 + F.least(na - ia - 1, nb - ib - 1)) * (1 + tau) >= (na + nb) * tau - 1e-6


def candidates(probes: DataFrame, residents: DataFrame, grid: Grid | None, tau: float, rho: float, ordered: bool, beyond: bool = False) -> DataFrame:
    """Distinct (lo_id, hi_id) that share a place, language and enough prefix shingles, sizes and box permitting.

    ``ordered``: every page is probe and resident, so that one direction of a pair is enough.
    ``beyond``: only pairs outside the box. A page resides in one place, so a shared shingle is met once.
    """
    p, r = probes.alias("p"), residents.alias("r")
    on = [F.col("p.place") == F.col("r.place"), F.col("p.lang").eqNullSafe(F.col("r.lang")), F.col("p.token") == F.col("r.token"), size_ratio_ok("p.n_shingles", "r.n_shingles", tau)]
    on.append(may_meet((F.col("p.n_shingles"), F.col("p.at")), (F.col("r.n_shingles"), F.col("r.at")), tau))
    if grid is not None:
        inside = inside_box(F.col("p.len_vec"), F.col("r.len_vec"), grid.n_dims, tau, rho)
        on.append(~inside if beyond else inside)
    on.append(F.col("p.page_id") < F.col("r.page_id") if ordered else F.col("p.page_id") != F.col("r.page_id"))
    met = p.join(r, on).groupBy(F.col("p.page_id").alias("a"), F.col("r.page_id").alias("b"), F.col("p.n_shingles").alias("na"), F.col("r.n_shingles").alias("nb"))
    met = met.agg(F.count("*").alias("shared"), F.max("p.at").alias("ia"), F.max("r.at").alias("ib"))
    near = met.where(may_reach(F.col("shared"), (F.col("na"), F.col("ia")), (F.col("nb"), F.col("ib")), tau))
    out = near.select(F.least("a", "b").alias("lo_id"), F.greatest("a", "b").alias("hi_id"))
    return out if ordered else out.distinct()


def verify(pairs: DataFrame, sig: DataFrame, tau: float, similarity: Similarity = JACCARD) -> DataFrame:
    """(lo_id, hi_id, sim) of candidates that are similar at tau, on full sets."""
    whole = F.struct(*similarity.columns)
    ids = pairs.select(F.explode(F.array("lo_id", "hi_id")).alias("page_id")).distinct()
    if getattr(pairs, "_neardup_path", None) and ids.limit(MAX_BROADCAST_IDS + 1).count() <= MAX_BROADCAST_IDS:
        sig = sig.join(F.broadcast(ids), "page_id", "left_semi")
    a = sig.select(F.col("page_id").alias("lo_id"), whole.alias("a"))
    b = sig.select(F.col("page_id").alias("hi_id"), whole.alias("b"))
    both = pairs.join(a, "lo_id").join(b, "hi_id")
    sim = similarity.score(F.col("a"), F.col("b"))
    return both.select("lo_id", "hi_id", sim.alias("sim")).where(F.col("sim") >= tau - TOLERANCE)


def node_pairs(
    sig: DataFrame, grid: Grid | None, tau: float, rho: float, meet: str, similarity: Similarity, scratch: Scratch, within_language: bool = True, complete: bool = False
) -> tuple[DataFrame, DataFrame]:
    """((lo_id, hi_id, sim) of similar nodes, (page_id, node)): pages that comparison can't tell apart are one node, the least of them."""
    full = sig.where("n_shingles > 0")
    if not within_language:
        full = full.withColumn("lang", F.lit(None).cast("string"))
    told = [F.coalesce("lang", F.lit("-")), F.col("lang").isNull(), F.sort_array("shingles"), *(F.col(c) for c in similarity.columns if c != "shingles"), *([] if grid is None else [F.col("len_vec")])]
    key = F.struct(F.xxhash64(F.lit(1), *told).alias("x"), F.xxhash64(F.lit(2), *told).alias("y")).alias("key")
    # Prefixes are cut once and read on both sides; without a grid lengths don't travel.
    vec = F.col("len_vec") if grid is not None else F.lit(None).cast("array<int>")
    cut = scratch.cut(prefixes(full, tau, heavy_shingles(full), key).withColumn("len_vec", vec), "prefixes")
    least = cut.groupBy("key").agg(F.min("page_id").alias("node"))
    member = scratch.cut(cut.select("page_id", "key").join(least, "key").select("page_id", "node"), "nodes")
    first = scratch.cut(cut.join(member.where("page_id = node").select("page_id"), "page_id", "left_semi").drop("key"), "first")
    scratch.drop(cut)
    scratch.tidy()
    found = candidates(probe_postings(first, grid, tau, rho, meet), resident_postings(scratch.again(first), grid, meet), grid, tau, rho, True)
    if complete and grid is not None:
        found = found.unionByName(candidates(probe_postings(first, None, tau, rho), resident_postings(scratch.again(first), None), grid, tau, rho, True, beyond=True))
    met = scratch.cut(found, "candidates")
    # Dealt postings and prefixes are done with; their disk is free before whole sets are dealt.
    scratch.drop(first)
    scratch.tidy()
    return verify(met, full, tau, similarity), member


def all_pairs(
    sig: DataFrame, grid: Grid | None, tau: float = 0.8, rho: float = 1.1, meet: str = "machine", similarity: Similarity = JACCARD, scratch: Scratch | None = None,
    within_language: bool = True, complete: bool = False,
) -> DataFrame:
    """All-to-all: every similar pair whose vectors lie in each other's box; without a grid, or ``complete``, every similar pair."""
    scratch = scratch or Scratch(sig.sparkSession, "all_pairs")
    linked, member = node_pairs(sig, grid, tau, rho, meet, similarity, scratch, within_language, complete)
    copies = member.where("page_id <> node")
    across = (
        linked.join(member.select(F.col("node").alias("lo_id"), F.col("page_id").alias("pa")), "lo_id").join(member.select(F.col("node").alias("hi_id"), F.col("page_id").alias("pb")), "hi_id")
        .select(F.least("pa", "pb").alias("lo_id"), F.greatest("pa", "pb").alias("hi_id"), "sim")
    )
    a, b = copies.alias("a"), scratch.again(member).where("page_id <> node").alias("b")
    alike = a.join(b, (F.col("a.node") == F.col("b.node")) & (F.col("a.page_id") < F.col("b.page_id"))).select(F.col("a.page_id").alias("lo_id"), F.col("b.page_id").alias("hi_id"))
    alike = alike.unionByName(copies.select(F.col("node").alias("lo_id"), F.col("page_id").alias("hi_id")))
    return across.unionByName(alike.withColumn("sim", F.lit(1.0)))


def new_pairs(
    new: DataFrame, existing: DataFrame, grid: Grid | None, tau: float = 0.8, rho: float = 1.1, meet: str = "machine", similarity: Similarity = JACCARD, scratch: Scratch | None = None,
    within_language: bool = True, complete: bool = False,
) -> DataFrame:
    """Many-to-all: new pages against existing ones and among themselves; a new page replaces an existing version.

    ``complete``: pairs outside each other's box as well.
    """
    scratch = scratch or Scratch(new.sparkSession, "new_pairs")
    fresh = new.where("n_shingles > 0")
    # Sets of the corpus stay where they are; ids of new pages are sent to them, unless they are too many.
    ids = few(scratch.cut(fresh.select("page_id"), "new_ids"))
    every = existing.where("n_shingles > 0").join(ids, "page_id", "left_anti").unionByName(fresh, allowMissingColumns=True)
    if not within_language:
        fresh, every = (x.withColumn("lang", F.lit(None).cast("string")) for x in (fresh, every))
    heavy = heavy_shingles(every)
    residents = scratch.cut(prefixes(every, tau, heavy), "prefixes")
    probes = scratch.cut(prefixes(fresh, tau, heavy), "new_prefixes")
    if grid is not None and meet != "token":
        whole, again = (residents, probes), scratch.again(residents)
        probes, residents = scratch.cut(met_again(probes, again, scratch), "new_met_again"), scratch.cut(met_again(residents, again, scratch), "met_again")
        scratch.drop(*whole)
        scratch.tidy()
    found = candidates(probe_postings(probes, grid, tau, rho, meet), resident_postings(residents, grid, meet), grid, tau, rho, False)
    if complete and grid is not None:
        found = found.unionByName(candidates(probe_postings(probes, None, tau, rho), resident_postings(residents, None), grid, tau, rho, False, beyond=True))
    met = scratch.cut(found, "candidates")
    scratch.drop(residents, probes)
    scratch.tidy()
    return verify(met, existing.join(ids, "page_id", "left_anti").unionByName(new, allowMissingColumns=True), tau, similarity)


def brute_pairs(sig: DataFrame, tau: float = 0.8, within_language: bool = False) -> DataFrame:
    """Centralised baseline: every similar pair, no grid and no approximation.

    ``within_language``: pages of different languages aren't compared, as in the partitioned comparison.
    """
    return all_pairs(sig, None, tau, within_language=within_language, scratch=Scratch(sig.sparkSession, "brute_pairs"))


def setsize_pairs(sig: DataFrame, tau: float = 0.8, within_language: bool = True) -> DataFrame:
    """Baseline: one dimension over shingle-set sizes with factor 1, which loses nothing."""
    from .slicing import build_grid

    by_size = sig.where("n_shingles > 0").withColumn("len_vec", F.array("n_shingles"))
    return all_pairs(by_size, build_grid(by_size, 1, tau), tau, 1.0, "cell", within_language=within_language)


def length_filter_pairs(sig: DataFrame, tau: float = 0.8, rho: float = 1.1, within_language: bool = True) -> DataFrame:
    """Baseline of one dimension over page lengths: pages are compared within the length window, and then those outside it."""
    from .slicing import build_grid

    by_length = sig.where("n_shingles > 0").withColumn("len_vec", F.array(F.greatest("len", F.lit(1))))
    return all_pairs(by_length, build_grid(by_length, 1, tau), tau, rho, "cell", within_language=within_language, complete=True)
