"""Two-tier incremental clustering: state, update rules, status queries and repair.

State tables: membership (page_id, group_id), groups (group_id, winner_id, size, rejects),
signatures (page_id, lang, version, len, len_vec, n_shingles, shingles) of pages with
content, redirects (src_id, dst_id). A group's id is its least member; its representative
is its winner's signature. Beside them stands the index that Tier 2 compares with: prefix
shingles of all pages, in a folder for each place (machine) of the grid.

Tables are layered: a batch writes what it changes, and the keys it changes, and leaves the
base alone; layers are merged once they outgrow a share of the base. A batch reads ids of
the corpus, and of the index only the places that its pages' boxes meet; it writes rows of
the pages and groups it touches.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, functions as F

from neardup.functions.similarity import JACCARD, TOLERANCE, Similarity

from .compare import POSTINGS, all_pairs, brute_pairs, candidates, few, few_rows, heavy_shingles, prefixes, probe_postings, resident_postings, sent, verify
from .features import signatures
from .groups import star_edges
from .redirects import resolve_redirects
from .scratch import Scratch, together
from .slicing import Grid
from .winners import FEATURES, Policy, select_winners

SCHEMAS = {
    "membership": "page_id long, group_id long",
    "groups": "group_id long, winner_id long, size long, rejects long",
    "signatures": "page_id long, lang string, version int, len int, len_vec array<int>, n_shingles int, shingles array<bigint>",
    "redirects": "src_id long, dst_id long",
    "postings": POSTINGS,
}
KEYS = {"membership": "page_id", "groups": "group_id", "signatures": "page_id", "redirects": "src_id", "postings": "page_id"}
MEMBERSHIP, GROUPS, SIGNATURES, REDIRECTS = (SCHEMAS[t] for t in ("membership", "groups", "signatures", "redirects"))
#: Layers are merged when the layer's files exceed this share of the base's, and this many bytes.
COMPACT, SMALL_LAYER = 0.25, 1 << 20


@dataclass(frozen=True)
class Config:
    tau: float = 0.8
    tau_rep: float = 0.8
    rho: float = 1.1
    n_dims: int = 3
    k: int = 3
    floor: int = 1
    grid: Grid | None = None
    tier1: bool = True
    split: str = "lazy"  # or recompute
    singleton: str = "stay"  # or recompare
    policy: Policy = Policy()
    similarity: Similarity = JACCARD
    meet: str = "machine"
    within_box: bool = True  # or compare with all pages of a visited place

    def index_mark(self) -> str:
        """What stored postings depend on."""
        return repr(("order by bits", self.tau, self.n_dims, self.k, self.floor, self.meet, self.grid and (self.grid.bounds, self.grid.machines, sorted(self.grid.machine_of.items()))))


@dataclass(frozen=True)
class Layered:
    """A table as a base, and a layer of rows that stand for some keys of it (keys without rows are gone)."""

    name: str
    base: DataFrame | None  # None: no row yet
    delta: DataFrame | None = None
    keys: DataFrame | None = None
    stored: str | None = None  # the base's name in a store that has it already
    bytes: int = 0  # of the base's files, where known

    def current(self) -> DataFrame:
        if self.keys is None:
            return self.base
        return self.base.join(self.keys, KEYS[self.name], "left_anti").unionByName(self.delta)

    def update(self, rows: DataFrame, touched: DataFrame, scratch: Scratch, written: bool = False) -> Layered:
        """The table after ``rows`` have taken the place of all rows of the touched keys.

        ``written``: rows are a table of their own already. Whether layers are merged is told by the size of their files.
        """
        key, by = KEYS[self.name], "place" if self.name == "postings" else None
        if self.base is None:
            base = rows if written else scratch.cut(_dealt(rows, by), self.name, by)
            return Layered(self.name, base, bytes=scratch.size(base))
        touched = touched.select(key).distinct()
        if self.keys is None:
            keys, delta = scratch.cut(touched, f"{self.name}-keys"), rows if written else scratch.cut(_dealt(rows, by), f"{self.name}-delta", by)
        else:
            keys = scratch.cut(self.keys.unionByName(touched).distinct(), f"{self.name}-keys")
            delta = scratch.cut(_dealt(self.delta.join(touched, key, "left_anti").unionByName(rows), by), f"{self.name}-delta", by)
        out = Layered(self.name, self.base, delta, keys, self.stored, self.bytes)
        if scratch.size(keys) + scratch.size(delta) <= max(COMPACT * self.bytes, SMALL_LAYER):
            return out
        base = scratch.cut(_dealt(out.current(), by), self.name, by)
        return Layered(self.name, base, bytes=scratch.size(base))


def _dealt(rows: DataFrame, by: str | None) -> DataFrame:
    """Rows of a place together, so that a place is a few files; a crowded place is dealt over several tasks."""
    return rows if by is None else rows.repartition(by, F.pmod("page_id", F.lit(8)))


@dataclass(frozen=True)
class Index:
    """What Tier 2 compares with, and the order of shingles that its prefixes follow."""

    postings: Layered
    heavy: list[int]
    mark: str


class State:
    """The four tables, and the index of a configuration if there is one."""

    def __init__(self, membership: DataFrame | Layered, groups: DataFrame | Layered, signatures: DataFrame | Layered, redirects: DataFrame | Layered, index: Index | None = None, spark: SparkSession | None = None):
        given = {"membership": membership, "groups": groups, "signatures": signatures, "redirects": redirects}
        self.tables = {t: x if isinstance(x, Layered) else Layered(t, x) for t, x in given.items()}
        self.index = index
        self.spark = spark or next(x.base.sparkSession for x in self.tables.values() if x.base is not None)

    def _rows(self, name: str) -> DataFrame:
        table = self.tables[name]
        return self.spark.createDataFrame([], SCHEMAS[name]) if table.base is None else table.current()

    @classmethod
    def empty(cls, spark: SparkSession) -> State:
        return cls(*(Layered(t, None) for t in ("membership", "groups", "signatures", "redirects")), spark=spark)

    membership = property(lambda self: self._rows("membership"))
    groups = property(lambda self: self._rows("groups"))
    signatures = property(lambda self: self._rows("signatures"))
    redirects = property(lambda self: self._rows("redirects"))

    def replaced(self, **tables: DataFrame | Layered) -> State:
        return State(**(self.tables | tables), index=self.index, spark=self.spark)


def latest(batch: DataFrame, stored: DataFrame) -> DataFrame:
    """One row a page, of its highest version; versions not above the stored one are late and dropped."""
    rows = batch.groupBy("page_id").agg(F.max_by(F.struct(*[c for c in batch.columns if c != "page_id"]), F.struct("version", F.coalesce(F.xxhash64("text"), F.lit(0)))).alias("r")).select("page_id", "r.*")
    known = stored.select("page_id", F.col("version").alias("stored_version"))
    return rows.join(known, "page_id", "left").where("stored_version IS NULL OR version > stored_version").drop("stored_version")


def _of(table: DataFrame, ids: DataFrame, key: str) -> DataFrame:
    """Rows of a large table with the keys of a small written one, which the planner sends to the table."""
    return table.join(ids.select(key).distinct(), key, "left_semi")


def lookup(state: State, ids: DataFrame) -> DataFrame:
    """Tier 1 lookup: group, winner and size of known pages."""
    return ids.join(state.membership, "page_id").join(state.groups, "group_id")


def representatives(state: State, groups: DataFrame | None = None, similarity: Similarity = JACCARD) -> DataFrame:
    """(group_id, winner_id, size, rep, rep_all): each group's winner's shingles, and what F looks at."""
    wanted = state.groups if groups is None else groups
    s = state.signatures if groups is None else _of(state.signatures, groups.select(F.col("winner_id").alias("page_id")), "page_id")
    s = s.select(F.col("page_id").alias("winner_id"), F.col("shingles").alias("rep"), F.struct(*similarity.columns).alias("rep_all"))
    return wanted.select("group_id", "winner_id", "size").join(s, "winner_id", "left")


def tier1_check(updates: DataFrame, state: State, cfg: Config, scratch: Scratch | None = None) -> DataFrame:
    """Signatures of changed pages with ``stay``: still similar to their group's representative.

    Equi-joins on page and group; of the corpus only rows of these pages, groups and winners
    travel. Pages new to the state don't stay.
    """
    scratch = scratch or Scratch(updates.sparkSession, "tier1")
    if state.tables["membership"].base is None:
        return updates.select("*", F.lit(None).cast("long").alias("group_id"), F.lit(False).alias("stay"))
    mine = scratch.cut(_of(state.membership, updates, "page_id"), "own")
    around = scratch.cut(_of(state.groups, mine, "group_id"), "own_groups")
    reps = scratch.cut(representatives(state, around, cfg.similarity), "representatives")
    at = updates.join(mine, "page_id", "left").join(reps, "group_id", "left")
    similar = cfg.similarity.similar(F.struct(*cfg.similarity.columns), F.col("rep_all"), cfg.tau_rep)
    alone = (F.col("size") == 1) & F.lit(cfg.singleton == "recompare")
    known = F.col("group_id").isNotNull() & F.col("rep_all").isNotNull()
    return at.withColumn("stay", known & similar & ~alone & F.lit(cfg.tier1)).select(*updates.columns, "group_id", "stay")


def index_of(state: State, cfg: Config, scratch: Scratch, fresh: DataFrame | None = None) -> Index:
    """The state's index, or a new one where it has none for this configuration.

    ``fresh``: signatures that frequent shingles are taken from while the state is empty.
    """
    if state.index is not None and state.index.mark == cfg.index_mark():
        return state.index
    if state.tables["signatures"].base is None:
        return Index(Layered("postings", None), heavy_shingles(fresh) if fresh is not None else [], cfg.index_mark())
    heavy = heavy_shingles(state.signatures)
    posted = resident_postings(prefixes(state.signatures, cfg.tau, heavy), cfg.grid, cfg.meet)
    return Index(Layered("postings", None).update(posted, posted, scratch), heavy, cfg.index_mark())


def tier2_detect(pending: DataFrame, index: Index, corpus: DataFrame, cfg: Config, scratch: Scratch) -> DataFrame:
    """Tier 2: pending pages against the indexed corpus, themselves included.

    Only places that a pending page is sent to are read (their number is bounded by the
    grid's machines or cells), and only signatures of candidates are fetched.
    """
    places = [r[0] for r in sent(pending.where("n_shingles > 0").select("len_vec"), cfg.grid, cfg.tau, cfg.rho, cfg.meet).select("place").distinct().collect()]
    there = index.postings.current().where(F.col("place").isin(places) if places else F.lit(False))
    probes = probe_postings(prefixes(pending, cfg.tau, index.heavy), cfg.grid, cfg.tau, cfg.rho, cfg.meet)
    found = scratch.cut(candidates(probes, there, cfg.grid if cfg.within_box else None, cfg.tau, cfg.rho, False), "candidates")
    ids = found.select(F.explode(F.array("lo_id", "hi_id")).alias("page_id"))
    sig = scratch.cut(_of(corpus, ids, "page_id").select("page_id", *cfg.similarity.columns), "candidate_signatures")
    return verify(found, sig, cfg.tau, cfg.similarity)


def _relabel(nodes: DataFrame, edges: DataFrame, scratch: Scratch) -> DataFrame:
    """(page_id, group_id) after joining nodes along edges; nodes has page_id, node."""
    stars = star_edges(edges, "a", "b", scratch).withColumnRenamed("node", "s_node")
    merged = nodes.join(stars, nodes["node"] == stars["s_node"], "left").select("page_id", F.coalesce("root", "node").alias("node"))
    least = merged.groupBy("node").agg(F.min("page_id").alias("group_id"))
    return merged.join(least, "node").select("page_id", "group_id")


def apply_updates(state: State, batch: DataFrame, cfg: Config, features: DataFrame | None = None, scratch: Scratch | None = None) -> tuple[State, dict[str, int]]:
    """State after a batch (page_id, version, lang, text, redirect_to, op in new, recrawl, dead), and counts.

    All updates of a batch apply at once: resolve redirects, test Tier 1, store new
    signatures, detach failing and dead pages, detect, attach or merge, let redirectors
    follow their targets, elect winners of touched groups. Groups that no page of the batch
    leaves, joins or redirects to are neither read as a whole nor written.
    """
    spark = batch.sparkSession
    scratch = scratch or Scratch(spark, "updates")
    old = state.tables
    rows = scratch.cut(latest(batch, state.signatures), "batch")
    dead = rows.where("op = 'dead'").select("page_id")
    live = rows.where("op <> 'dead'")
    # Redirects: a page's new fetch replaces its old redirect.
    turned = live.where("redirect_to IS NOT NULL").select(F.col("page_id").alias("src_id"), F.col("redirect_to").alias("dst_id"))
    redirects, targets = old["redirects"], None
    if redirects.base is not None or turned.limit(1).count():
        redirects = redirects.update(turned, rows.select(F.col("page_id").alias("src_id")), scratch)
        targets = scratch.cut(resolve_redirects(redirects.current(), scratch).select(F.col("src_id").alias("page_id"), "target_id"), "targets")
    fresh = scratch.cut(signatures(live.where("redirect_to IS NULL"), cfg.n_dims, cfg.k, floor=cfg.floor), "signatures")
    index = index_of(state, cfg, scratch, fresh)
    checked, posted, stored = together(
        lambda: scratch.cut(tier1_check(fresh, state, cfg, scratch), "tier1"),
        lambda: index.postings.update(resident_postings(prefixes(fresh, cfg.tau, index.heavy), cfg.grid, cfg.meet), rows, scratch),
        lambda: old["signatures"].update(fresh, rows, scratch, written=True),
    )
    pending = checked.where("NOT stay").select(*fresh.columns)
    index, sig = Index(posted, index.heavy, index.mark), stored.current()
    pairs = scratch.cut(tier2_detect(pending, index, sig, cfg, scratch), "pairs")
    # Pages that leave their place: pending, dead and redirecting ones.
    movers = pending.select("page_id").unionByName(dead)
    met = pairs.select(F.explode(F.array("lo_id", "hi_id")).alias("page_id"))
    if targets is not None:
        movers, met = movers.unionByName(targets.select("page_id")), met.unionByName(targets.select(F.col("target_id").alias("page_id")))
    movers = movers.distinct()
    first = old["membership"].base is None
    if first:
        nothing = spark.createDataFrame([], SCHEMAS["membership"])
        members, touched = nothing, nothing.select("group_id")
    else:
        touched = scratch.cut(_of(old["membership"].current(), movers.unionByName(met), "page_id").select("group_id").distinct(), "touched")
        members = scratch.cut(_of(old["membership"].current(), touched, "group_id"), "members")
    with_content = pending.select("page_id")
    if first:
        nodes = nothing.select("page_id", "group_id", F.col("page_id").alias("node"))
    else:
        with_content = scratch.cut(_of(sig.select("page_id"), members.select("page_id").unionByName(with_content), "page_id"), "with_content")
        stayers = members.join(with_content, "page_id", "left_semi").join(movers, "page_id", "left_anti")
        residue = stayers.groupBy("group_id").agg(F.min("page_id").alias("node"))
        nodes = stayers.join(residue, "group_id").select("page_id", "group_id", "node")
    if cfg.split == "recompute" and not first:
        left = members.join(movers, "page_id", "left_semi").select("group_id").distinct()
        broken = scratch.cut(nodes.join(left, "group_id", "left_semi").select("page_id", "group_id"), "broken")
        inner = all_pairs(scratch.cut(_of(sig, broken, "page_id"), "broken_signatures"), cfg.grid, cfg.tau, cfg.rho, cfg.meet, cfg.similarity)
        same = inner.join(broken.select(F.col("page_id").alias("lo_id"), F.col("group_id").alias("ga")), "lo_id").join(broken.select(F.col("page_id").alias("hi_id"), F.col("group_id").alias("gb")), "hi_id").where("ga = gb")
        parts = _relabel(broken.select("page_id", F.col("page_id").alias("node")), same.select(F.col("lo_id").alias("a"), F.col("hi_id").alias("b")), scratch)
        nodes = nodes.join(left, "group_id", "left_anti").select("page_id", "node").unionByName(parts.withColumnRenamed("group_id", "node"))
    own = pending.select("page_id", F.col("page_id").alias("node"))
    nodes = own if first else scratch.cut(nodes.select("page_id", "node").unionByName(pending.select("page_id", F.col("page_id").alias("node"))), "nodes")
    a = nodes.select(F.col("page_id").alias("lo_id"), F.col("node").alias("a"))
    b = nodes.select(F.col("page_id").alias("hi_id"), F.col("node").alias("b"))
    placed = scratch.cut(_relabel(nodes, pairs.join(a, "lo_id").join(b, "hi_id").select("a", "b"), scratch), "placed")
    now = placed
    if targets is not None:
        # Redirectors join their target's group; a target without content is a placeholder of its own.
        holders = targets.select(F.col("target_id").alias("page_id")).distinct().join(placed.select("page_id"), "page_id", "left_anti")
        holders = holders.join(targets.select("page_id"), "page_id", "left_anti").select("page_id", F.col("page_id").alias("group_id"))
        based = placed.unionByName(holders)
        follow = targets.join(based.select(F.col("page_id").alias("target_id"), "group_id"), "target_id", "left").select("page_id", F.coalesce("group_id", "target_id").alias("group_id"))
        every = based.unionByName(follow)
        least = every.groupBy("group_id").agg(F.min("page_id").alias("least"))
        now = scratch.cut(every.join(least, "group_id").select("page_id", F.col("least").alias("group_id")), "now")
    voters = now.join(with_content, "page_id", "left_semi")
    known = spark.createDataFrame([], FEATURES) if features is None else _of(features, voters, "page_id")
    winners = select_winners(voters, known, cfg.policy).select("group_id", "winner_id")
    sizes = now.groupBy("group_id").agg(F.count("*").alias("size"))
    before = state.groups if first else _of(old["groups"].current(), touched, "group_id")
    before = before.select("group_id", F.col("rejects").alias("r"), F.col("size").alias("old_size"))
    groups = sizes.join(winners, "group_id", "left").join(before, "group_id", "left").select(
        "group_id", F.coalesce("winner_id", "group_id").alias("winner_id"), "size", F.when(F.col("size") == F.col("old_size"), F.col("r")).otherwise(0).cast("long").alias("rejects")
    )

    def write_groups() -> Layered:
        new = scratch.cut(groups, "now_groups")
        return old["groups"].update(new, touched.unionByName(new.select("group_id")), scratch, written=True)

    counts = checked.agg(
        F.count("*").alias("content"), F.sum(F.col("stay").cast("long")).alias("stay"), F.sum(F.col("group_id").isNotNull().cast("long")).alias("known")
    ).crossJoin(pairs.agg(F.count("*").alias("pairs")))  # one row each
    gone = members.select("page_id").unionByName(now.select("page_id")).unionByName(dead)
    membership, grouped, counts = together(lambda: old["membership"].update(now, gone, scratch, written=True), write_groups, counts.first)
    out = State(membership, grouped, stored, redirects, index, spark)
    return out, {"content": counts["content"], "known": counts["known"] or 0, "stayed": counts["stay"] or 0, "pairs": counts["pairs"]}


def recompute(corpus: DataFrame, cfg: Config, scratch: Scratch | None = None) -> DataFrame:
    """Baseline: groups of all pages from scratch, by the same comparison; corpus holds signatures."""
    scratch = scratch or Scratch(corpus.sparkSession, "recompute")
    pairs = all_pairs(corpus, cfg.grid, cfg.tau, cfg.rho, cfg.meet, cfg.similarity)
    return _relabel(corpus.select("page_id", F.col("page_id").alias("node")), pairs.select(F.col("lo_id").alias("a"), F.col("hi_id").alias("b")), scratch)


def centralized_groups(corpus: DataFrame, tau: float = 0.8, scratch: Scratch | None = None) -> DataFrame:
    """Baseline: groups of all pages from exact pairs of one language, without grid, Tier 1 or any approximation."""
    scratch = scratch or Scratch(corpus.sparkSession, "centralized")
    pairs = brute_pairs(corpus, tau, within_language=True).select(F.col("lo_id").alias("a"), F.col("hi_id").alias("b"))
    return _relabel(corpus.select("page_id", F.col("page_id").alias("node")), pairs, scratch)


def duplicate_status(state: State, tau_verify: float = 0.8, ids: DataFrame | None = None, similarity: Similarity = JACCARD) -> DataFrame:
    """(page_id, group_id, status, winner_id, sim, verified): losers are tested against their winner again.

    A loser that isn't similar to its winner is reported unique and unverified.
    """
    m = state.membership if ids is None else state.membership.join(ids.select("page_id"), "page_id", "left_semi")
    scratch = Scratch(state.spark, "duplicate_status")
    groups = state.groups.select("group_id", "winner_id", "size")
    placed = scratch.cut(m.join(groups, "group_id").withColumn("is_loser", (F.col("page_id") != F.col("winner_id")) & (F.col("size") > 1)), "placed")
    scratch.tidy()
    # Only losers and their winners need their signatures; ids are sent to the sets, which stay where they are.
    losers = placed.where("is_loser").select("page_id", "group_id", "winner_id")
    own = state.signatures.select("page_id", F.struct(*similarity.columns).alias("own"))
    reps = own.join(few(losers.select(F.col("winner_id").alias("page_id"))), "page_id", "left_semi").select(F.col("page_id").alias("winner_id"), F.col("own").alias("rep"))
    redirected = state.redirects.select(F.col("src_id").alias("page_id"), F.lit(True).alias("redirects")).distinct()
    score = similarity.score(F.col("own"), F.col("rep")).alias("sim")
    met = own.join(few_rows(losers), "page_id").join(reps, "winner_id", "left").select("page_id", "group_id", "winner_id", score)
    unmet = losers.join(own.select("page_id"), "page_id", "left_anti").withColumn("sim", F.lit(None).cast("double"))
    judged = met.unionByName(unmet).join(redirected, "page_id", "left").withColumn("redirects", F.coalesce("redirects", F.lit(False)))
    good = F.coalesce(F.col("sim") >= tau_verify - TOLERANCE, F.lit(False)) | F.col("redirects")
    tested = judged.select(
        "page_id", "group_id", F.when(good, "loser").otherwise("unique").alias("status"), F.when(good, F.col("winner_id")).alias("winner_id"), "sim", good.alias("verified")
    )
    rest = placed.where("NOT is_loser").select(
        "page_id", "group_id", F.when(F.col("size") == 1, "unique").otherwise("winner").alias("status"), F.lit(None).cast("long").alias("winner_id"), F.lit(None).cast("double").alias("sim"), F.lit(True).alias("verified")
    )
    return rest.unionByName(tested)


def count_rejects(state: State, status: DataFrame) -> State:
    """Adds this status run's rejections to the groups' counters."""
    r = status.where("NOT verified").groupBy("group_id").agg(F.count("*").alias("more"))
    return state.replaced(groups=state.groups.join(r, "group_id", "left").select("group_id", "winner_id", "size", (F.col("rejects") + F.coalesce("more", F.lit(0))).alias("rejects")))


def groups_to_repair(state: State, max_reject_ratio: float = 0.3) -> DataFrame:
    return state.groups.where((F.col("size") > 1) & (F.col("rejects") / F.col("size") > max_reject_ratio)).select("group_id")


def repair(state: State, group_ids: DataFrame, cfg: Config, features: DataFrame | None = None) -> State:
    """Membership of the named groups anew, from pairs among their members only."""
    spark = state.membership.sparkSession
    scratch = Scratch(spark, "repair")
    features = features if features is not None else spark.createDataFrame([], FEATURES)
    ids = scratch.cut(group_ids.distinct(), "ids")
    members = scratch.cut(state.membership.join(ids, "group_id", "left_semi"), "members")
    # Picked once; ids are sent to the signatures, which stay where they are.
    sig = scratch.cut(state.signatures.join(few(members), "page_id", "left_semi"), "signatures")
    pairs = all_pairs(sig, cfg.grid, cfg.tau, cfg.rho, cfg.meet, cfg.similarity)
    g = members.select("page_id", "group_id")
    same = pairs.join(g.select(F.col("page_id").alias("lo_id"), F.col("group_id").alias("ga")), "lo_id").join(g.select(F.col("page_id").alias("hi_id"), F.col("group_id").alias("gb")), "hi_id").where("ga = gb")
    # Redirectors stay with their targets.
    targets = resolve_redirects(state.redirects, scratch).select(F.col("src_id").alias("a"), F.col("target_id").alias("b"))
    edges = same.select(F.col("lo_id").alias("a"), F.col("hi_id").alias("b")).unionByName(targets)
    parts = _relabel(members.select("page_id", F.col("page_id").alias("node")), edges, scratch)
    membership = scratch.cut(state.membership.join(ids, "group_id", "left_anti").select("page_id", "group_id").unionByName(parts), "membership")
    content = membership.join(sig.select("page_id"), "page_id", "left_semi")
    fresh = select_winners(content, features, cfg.policy).select("group_id", "winner_id")
    sizes = membership.join(members.select("page_id"), "page_id", "left_semi").groupBy("group_id").agg(F.count("*").alias("size"))
    new = sizes.join(fresh, "group_id", "left").select("group_id", F.coalesce("winner_id", "group_id").alias("winner_id"), "size", F.lit(0).cast("long").alias("rejects"))
    groups = scratch.cut(state.groups.join(ids, "group_id", "left_anti").unionByName(new), "groups")
    return state.replaced(membership=membership, groups=groups)


def retire(state: State, dead: DataFrame, cfg: Config, features: DataFrame | None = None) -> State:
    """Dead pages leave; a group whose winner died elects another of its members."""
    batch = dead.select("page_id", F.lit(1 << 30).alias("version"), F.lit(None).cast("string").alias("lang"), F.lit(None).cast("string").alias("text"), F.lit(None).cast("long").alias("redirect_to"), F.lit("dead").alias("op"))
    return apply_updates(state, batch, cfg, features)[0]
