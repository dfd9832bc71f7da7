"""The experiment workloads, over the given tables. Each returns the rows of its figure or table.

Machine counts, thresholds and milestones follow the published settings; times are this
session's and don't compare with published machines.
"""

from __future__ import annotations

import time
from functools import partial

from pyspark.sql import DataFrame, SparkSession, functions as F

from neardup.functions.similarity import is_dup
from neardup.operators import baselines, compare, features, groups, incremental, routing, serving, slicing
from neardup.operators.incremental import Config, State
from neardup.operators.winners import FEATURES, select_winners
from neardup.operators.scratch import Scratch, together
from neardup.sources.tables import document_pages, load
from neardup.sources.traces import recrawl

from . import costmodel, metrics
from .queries import REGISTRY, _benchmark_queries, fine_grid, grouped, page_features, placed_grid, query, sigs, state_of, toks
from .sqltext import RHO, TAU

MACHINES = (2, 4, 8, 16, 32, 64)
TABLE1_MACHINES = (12, 24, 36)
TABLE1_STEPS = (0.1, 0.2, 0.3, 0.5, 0.75, 1.0)
GROWTH_STEPS = (0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.7, 0.8, 0.9, 1.0)
RHOS = (1.0, 1.05, 1.1, 1.15, 1.2, 1.25, 1.3)


def _balanced(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    t = toks(spark, sf_dir)
    v = features.length_vector(t, n, features.build_dictionary(t, n, "balanced") if n > 1 else None, 1)
    return Scratch(spark, "balanced").cut(v.select("page_id", "lang", "source", "len", "len_vec"), "vectors")


def _loads(cells: list[tuple[int, int]], grid: slicing.Grid) -> list[int]:
    out = [0] * grid.machines
    for c, n in cells:
        out[grid.machine_of[c]] += n
    return out


@query("w2_imbalance", None)
def w2_imbalance(spark, sf_dir, machines: tuple[int, ...] = (*MACHINES, 12, 24, 36)):
    """Imbalance factor by machines and dimensions, for three constructions of the mapping.

    merged one to one: intervals merged so that each product cell is a machine; merged and
    packed: about four cells a machine; fine: unmerged cells, by Z-order or largest first.
    """
    rows = []
    for n in (1, 2, 3):
        v = _balanced(spark, sf_dir, n)
        hist = slicing.histograms(v, n)
        fine = slicing.grid_of(hist, TAU)
        cells = slicing.cell_counts(v, fine)
        # Merged bounds are fine bounds, so merged cells are sums of fine cells: no further job.
        for s in machines:
            for method in ("zorder", "lpt", "round_robin"):
                rows.append((s, n, "fine", method, metrics.imbalance_of(_loads(cells, slicing.assign_machines(fine, cells, s, method)))))
            for merge in ("greedy", "optimal"):
                g = slicing.grid_of(hist, TAU, merge, s)
                c = slicing.coarser_counts(cells, fine, g)
                rows.append((s, n, f"merged {merge}", "one_to_one", metrics.imbalance_of(_loads(c, slicing.assign_machines(g, c, s, "one_to_one")))))
            g = slicing.grid_of(hist, TAU, "greedy", 4 * s)
            c = slicing.coarser_counts(cells, fine, g)
            rows.append((s, n, "merged greedy", "lpt", metrics.imbalance_of(_loads(c, slicing.assign_machines(g, c, s, "lpt")))))
    return spark.createDataFrame(rows, "machines int, n_dims int, construction string, assignment string, imbalance double")


@query("w3_communication", None)
def w3_communication(spark, sf_dir, machines: tuple[int, ...] = MACHINES):
    """Messages saved by the 1D, 2D, 3D and fingerprint mappings against sending to all."""
    out = None
    for n in (1, 2, 3):
        v = _balanced(spark, sf_dir, n)
        fine = fine_grid(v, n)
        cells = slicing.cell_counts(v, fine)
        for s in machines:
            g = slicing.assign_machines(fine, cells, s, "zorder")
            c = metrics.machines_contacted(v, g, TAU, RHO, [x for x, _ in cells])
            row = metrics.comm_reduction(c, s).crossJoin(metrics.fanout(c)).select(F.lit(s).alias("machines"), F.lit(f"{n}d").alias("mapping"), "reduction", "mean_machines")  # one row each
            out = row if out is None else out.unionByName(row)
    s = sigs(spark, sf_dir)
    for m in machines:
        per = routing.route_lsh(s.select("page_id", "n_shingles", "shingles"), 8, m).groupBy("page_id").agg(F.countDistinct("machine").alias("machines"))
        row = per.agg((1 - metrics.ratio(F.sum(F.col("machines") - 1), F.count("*") * (m - 1))).alias("reduction"), F.avg("machines").alias("mean_machines"))
        out = out.unionByName(row.select(F.lit(m).alias("machines"), F.lit("fingerprint").alias("mapping"), "reduction", "mean_machines"))
    return out


@query("w4_speedup", None)
def w4_speedup(spark, sf_dir, machines: tuple[int, ...] = MACHINES):
    """Modelled throughput speedup by machines and dimensions: comparisons of all pages over the busiest machine's."""
    rows = []
    for n in (1, 2, 3):
        v = _balanced(spark, sf_dir, n)
        fine = fine_grid(v, n)
        cells = slicing.cell_counts(v, fine)
        work = {r["cell_id"]: r["work"] for r in metrics.cell_work(v, fine, TAU, RHO).collect()}  # a row a cell
        for s in machines:
            g = slicing.assign_machines(fine, cells, s, "zorder")
            per = [0] * s
            for c, w in work.items():
                per[g.machine_of[c]] += w
            rows.append((s, n, sum(work.values()) / max(per), float(sum(work.values()))))
    top = {n: min(r[3] for r in rows if r[1] == n) for n in (1, 2, 3)}
    return spark.createDataFrame([(s, n, x, t, top[1] / top[n] * x) for s, n, x, t in rows], "machines int, n_dims int, speedup double, work double, speedup_vs_1d_single double")


@query("w5_drift_cv", None)
def w5_drift_cv(spark, sf_dir, machines: tuple[int, ...] = (2, 4, 8, 16)):
    """CV of the imbalance over ten later data sets, and over sources, under a mapping trained before them."""
    out = None
    for n in (1, 2, 3):
        v = _balanced(spark, sf_dir, n).withColumn("part", F.col("page_id") % 11)
        train = v.where("part = 0")
        fine = fine_grid(train, n)
        cells = slicing.cell_counts(train, fine)
        for s in machines:
            g = slicing.assign_machines(fine, cells, s, "zorder")
            for by in ("part", "source"):
                cv = metrics.imbalance_cv(v.where("part > 0"), g, by)
                row = cv.select(F.lit(n).alias("n_dims"), F.lit(s).alias("machines"), F.lit(by).alias("slices"), "cv", "mean_imbalance")
                out = row if out is None else out.unionByName(row)
    return out


@query("w5_migration", None)
def w5_migration(spark, sf_dir, machines: int = 16):
    """Share of pages that move when the mapping is rebuilt from all pages instead of a sample."""
    out = None
    for n in (1, 2, 3):
        v = _balanced(spark, sf_dir, n)
        grids = []
        for sample in (0.2, None):
            g = slicing.build_grid(v, n, TAU, sample=sample)
            grids.append(slicing.assign_machines(g, slicing.cell_counts(v, g), machines, "zorder"))
        row = routing.migration(v, *grids).select(F.lit(n).alias("n_dims"), "migrated")
        out = row if out is None else out.unionByName(row)
    return out


def _as_batch(pages: DataFrame, op: str = "new") -> DataFrame:
    return pages.select("page_id", "version", "lang", "text", F.lit(None).cast("long").alias("redirect_to"), F.lit(op).alias("op"))


def growth(spark: SparkSession, sf_dir: str, steps: tuple[float, ...], recrawled: bool = True):
    """Yields (share, batch, texts): pages that are new or changed since the last step, and all pages as they are then."""
    d = document_pages(spark, sf_dir)
    n = (d.agg(F.max("page_id")).first()[0] or 0) + 1
    again, before = Scratch(spark, "recrawl").cut(recrawl(d), "pages"), 0.0
    for k, share in enumerate(steps):
        batch = _as_batch(d.where((F.col("page_id") >= before * n) & (F.col("page_id") < share * n)).withColumn("version", F.lit(k)))
        changed = [j for j in range(1, k + 1) if recrawled]
        if changed:
            # A tenth of the pages known by then comes again, changed.
            old = again.where((F.col("page_id") < before * n) & (F.col("page_id") % 10 == k % 10)).withColumn("version", F.lit(k))
            batch = batch.unionByName(_as_batch(old, "recrawl"))
        # A page's text at this step: its recrawl's, once step j recrawled it (classes by id, known before step j).
        seen = F.lit(False)
        for j in changed:
            seen = seen | ((F.col("page_id") < steps[j - 1] * n) & (F.col("page_id") % 10 == j % 10))
        now = d.where(F.col("page_id") < share * n)
        texts = now.where(~seen).select("page_id", "lang", "text", "version").unionByName(again.where((F.col("page_id") < share * n) & seen).select("page_id", "lang", "text", "version"))
        yield share, batch, texts
        before = share


@query("w6_time_ratio", None)
def w6_time_ratio(spark, sf_dir, steps: tuple[float, ...] = GROWTH_STEPS):
    """Time of clustering all pages from scratch over the time of the incremental batch, each from texts to groups with winners."""
    s = sigs(spark, sf_dir)
    cfg = Config(grid=placed_grid(s, 3))
    state, rows = State.empty(spark), []
    for share, batch, texts in growth(spark, sf_dir, steps):
        t = time.perf_counter()
        state, _ = incremental.apply_updates(state, batch, cfg)
        mid = time.perf_counter()
        scratch = Scratch(spark, "from_scratch")
        corpus = scratch.cut(features.signatures(texts, 3), "signatures")
        members = scratch.cut(incremental.recompute(corpus, cfg, scratch), "membership")
        scratch.cut(select_winners(members, spark.createDataFrame([], FEATURES)), "winners")
        rows.append((share, mid - t, time.perf_counter() - mid, (time.perf_counter() - mid) / (mid - t)))
        scratch.close()
    return spark.createDataFrame(rows, "share double, incremental_s double, scratch_s double, ratio double")


@query("table1_errors", None)
def table1_errors(spark, sf_dir, steps: tuple[float, ...] = TABLE1_STEPS, machines: tuple[int, ...] = TABLE1_MACHINES):
    """Relative precision and recall errors of incremental groups against centralised ones, by milestone and machines.

    Each machine count is a replay of its own: pages are sent to the machines that their boxes
    meet, and compared with all pages there, so that more machines see fewer pairs. The
    baseline has neither grid nor Tier 1 nor lazy splits.
    """
    s = sigs(spark, sf_dir)
    cfgs = {m: Config(grid=placed_grid(s, 3, m), rho=1.0, within_box=False) for m in machines}
    states = {m: State.empty(spark) for m in machines}
    out = None
    for share, batch, texts in growth(spark, sf_dir, steps):
        scratch = Scratch(spark, "milestone")
        batch = scratch.cut(batch, "batch")

        def centralised(texts=texts, scratch=scratch):
            return scratch.cut(incremental.centralized_groups(scratch.cut(features.signatures(texts, 3), "signatures"), TAU, scratch), "base")

        def replayed(m, batch=batch):
            return incremental.apply_updates(states[m], batch, cfgs[m])[0]

        base, *after = together(centralised, *(partial(replayed, m) for m in machines))
        states = dict(zip(machines, after, strict=True))
        for m in machines:
            row = metrics.closure_errors(states[m].membership, base).select(F.lit(share).alias("share"), F.lit(m).alias("machines"), "n_ours", "n_base", "rep", "rer")
            row = scratch.cut(row, "row")
            out = row if out is None else out.unionByName(row)
    return out


@query("w9_rho_sweep", None)
def w9_rho_sweep(spark, sf_dir, taus: tuple[float, ...] = (0.7, 0.8, 0.9), rhos: tuple[float, ...] = RHOS):
    """Recall of true pairs and cells contacted, by threshold, factor and dimensions."""
    s = sigs(spark, sf_dir)
    truth = Scratch(spark, "truth").cut(compare.brute_pairs(s, min(taus)), "pairs")
    out = None
    for n in (1, 2, 3):
        v = Scratch(spark, "v").cut(features.length_vector(toks(spark, sf_dir), n, floor=1).select("page_id", "len_vec"), "vectors")
        both = truth.join(v.select(F.col("page_id").alias("lo_id"), F.col("len_vec").alias("x")), "lo_id").join(v.select(F.col("page_id").alias("hi_id"), F.col("len_vec").alias("y")), "hi_id")
        for tau in taus:
            g = slicing.build_grid(v, n, tau)
            for rho in rhos:
                hit = both.where(F.col("sim") >= tau).agg(F.avg(routing.inside_box(F.col("x"), F.col("y"), n, tau, rho).cast("double")).alias("recall"))
                cells = metrics.boxes_flat(v, g, tau, rho).agg(F.avg("cells").alias("mean_cells"))
                row = hit.crossJoin(cells).select(F.lit(n).alias("n_dims"), F.lit(tau).alias("tau"), F.lit(rho).alias("rho"), "recall", "mean_cells")  # one row each
                out = row if out is None else out.unionByName(row)
    return out


@query("w12_cost_saving", None)
def w12_cost_saving(spark, sf_dir):
    """Machine-cost saving of aggressive against conservative removal over the published parameter ranges."""
    return costmodel.saving_table(spark)


@query("w12_cost_saving_measured", None)
def w12_cost_saving_measured(spark, sf_dir):
    """The same model with this corpus's verified removal share for the aggressive scheme."""
    share = metrics.removal_share(incremental.duplicate_status(state_of(spark, sf_dir), TAU)).first()["share"] or 0.0
    from dataclasses import replace

    return costmodel.saving_table(spark, b=replace(costmodel.SCHEME_B, removed=max(share, costmodel.SCHEME_A.removed)))


@query("pair_quality", None)
def pair_quality(spark, sf_dir):
    """Precision and recall of single-feature and combined detectors against exact similarity."""
    s = sigs(spark, sf_dir)
    scratch = Scratch(spark, "quality")
    truth = scratch.cut(compare.brute_pairs(s, TAU).select("lo_id", "hi_id"), "truth")
    a = scratch.cut(baselines.minhash_pairs(s).select("lo_id", "hi_id"), "minhash")
    b = scratch.cut(baselines.simhash_pairs(s, 7).select("lo_id", "hi_id"), "simhash")
    out = None
    for name, p in (("min-hash", a), ("sign bits", b), ("combined", a.join(b, ["lo_id", "hi_id"])), ("grid", compare.all_pairs(s, placed_grid(s, 3), TAU, RHO).select("lo_id", "hi_id"))):
        row = metrics.pair_quality(p, truth).select(F.lit(name).alias("detector"), "n_pairs", "n_true", "precision", "recall")
        out = row if out is None else out.unionByName(row)
    return out


@query("w15_representatives", None)
def w15_representatives(spark, sf_dir):
    """Share of changed pages that stay: winner's signature against majority shingles as representative."""
    s, m = grouped(spark, sf_dir)
    state = state_of(spark, sf_dir)
    changed = features.signatures(recrawl(document_pages(spark, sf_dir)), 3).select("page_id", "shingles")
    rows = Scratch(spark, "changed").cut(changed.join(m, "page_id"), "changed")
    reps = incremental.representatives(state).select("group_id", "rep")
    cent = baselines.centroid_rep(m, s)
    out = None
    for name, r in (("winner", reps), ("centroid", cent)):
        stay = F.coalesce(is_dup("shingles", "rep", TAU), F.lit(False))
        row = rows.join(r, "group_id", "left").agg(F.lit(name).alias("representative"), F.count("*").alias("updated"), F.avg(stay.cast("double")).alias("stay_rate"))
        out = row if out is None else out.unionByName(row)
    return out


@query("w16_dimensions", None)
def w16_dimensions(spark, sf_dir, machines: int = 36):
    """Imbalance and machines contacted for one to five dimensions."""
    rows = []
    for n in (1, 2, 3, 4, 5):
        v = _balanced(spark, sf_dir, n)
        g = fine_grid(v, n)
        cells = slicing.cell_counts(v, g)
        g = slicing.assign_machines(g, cells, machines, "zorder")
        mean = metrics.fanout(metrics.machines_contacted(v, g, TAU, RHO, [x for x, _ in cells])).first()["mean_machines"]
        rows.append((n, len(cells), metrics.imbalance_of(_loads(cells, g)), mean))
    return spark.createDataFrame(rows, "n_dims int, cells int, imbalance double, mean_machines double")


@query("w17_ablation", None)
def w17_ablation(spark, sf_dir):
    """Errors of one recrawl of all pages by cause: Tier 1, lazy splits, old versions, the box, the language split, and the closure itself."""
    s = sigs(spark, sf_dir)
    grid = placed_grid(s, 3)
    d = document_pages(spark, sf_dir)
    scratch = Scratch(spark, "ablation")
    first, _ = incremental.apply_updates(State.empty(spark), _as_batch(d), Config(grid=grid))
    batch = scratch.cut(_as_batch(recrawl(d), "recrawl"), "batch")
    corpus = scratch.cut(features.signatures(batch, 3), "signatures")
    truth = scratch.cut(compare.brute_pairs(corpus, TAU, within_language=True).select("lo_id", "hi_id"), "truth")
    base = scratch.cut(groups.connected_groups(corpus, truth), "base")
    rows = []

    def add(cause: str, e: DataFrame) -> None:
        r = e.first()
        rows.append((cause, r["n_ours"], r["n_base"], r["rep"], r["rer"]))

    causes = (
        ("tier 1 and lazy splits", Config(grid=grid)), ("lazy splits", Config(grid=grid, tier1=False)), ("tier 1", Config(grid=grid, split="recompute")),
        ("box", Config(grid=grid, tier1=False, split="recompute")), ("none", Config(tier1=False, split="recompute")),
    )
    after = together(*(partial(incremental.apply_updates, first, batch, cfg) for _, cfg in causes))
    for (cause, _), (state, _) in zip(causes, after, strict=True):
        add(cause, metrics.closure_errors(state.membership, base))
    # Half of the pages are compared with versions from before the recrawl.
    late = corpus.where("page_id % 2 = 0").unionByName(s.where("page_id % 2 = 1").select(*corpus.columns))
    seen = compare.new_pairs(corpus.where("page_id % 2 = 0"), late, grid, TAU, RHO).select("lo_id", "hi_id")
    add("old versions", metrics.relative_errors(seen, truth.where("lo_id % 2 = 0 OR hi_id % 2 = 0")))
    # A recrawled page may carry text of another language than its own.
    r = metrics.relative_errors(truth, compare.brute_pairs(corpus, TAU).select("lo_id", "hi_id")).first()
    rows.append(("language split", r["n_ours"], r["n_base"], r["rep"], r["rer"]))
    # The closure of true pairs, against the pairs.
    n = metrics.closure_errors(base, base).first()["n_base"]
    t = truth.count()
    rows.append(("closure", n, t, (n - t) / n if n else None, 0.0))
    return spark.createDataFrame(rows, "cause string, n_ours long, n_base long, rep double, rer double")


@query("w18_staleness", None)
def w18_staleness(spark, sf_dir):
    """Errors when Tier 2 compares with versions that are 0, 1 or 2 batches old."""
    d = document_pages(spark, sf_dir)
    scratch = Scratch(spark, "staleness")
    versions = [scratch.cut(features.signatures(d, 3), "version")]
    grid = placed_grid(versions[0], 3)
    fresh = scratch.cut(features.signatures(recrawl(d), 3), "fresh")
    for k in (1, 2):
        part = fresh.where(F.col("page_id") % 4 == k)
        versions.append(scratch.cut(versions[-1].where(F.col("page_id") % 4 != k).unionByName(part), "version"))
    pending = versions[-1].where("page_id % 4 = 2")
    touched = scratch.cut(compare.new_pairs(pending, versions[-1], grid, TAU, RHO).select("lo_id", "hi_id"), "truth")
    out = None
    for lag in (0, 1, 2):
        seen = scratch.cut(compare.new_pairs(pending, versions[-1 - lag], grid, TAU, RHO).select("lo_id", "hi_id"), "seen")
        row = metrics.relative_errors(seen, touched).select(F.lit(lag).alias("lag"), "n_ours", "n_base", "rep", "rer")
        out = row if out is None else out.unionByName(row)
    return out


@query("repair_cost", None)
def repair_cost(spark, sf_dir, tau_verify: float = 0.9):
    """How many groups need repair at a stricter check, and how long it takes."""
    st = state_of(spark, sf_dir)
    st = incremental.count_rejects(st, incremental.duplicate_status(st, tau_verify))
    wanted = Scratch(spark, "wanted").cut(incremental.groups_to_repair(st, 0.3), "groups")
    seconds = metrics.timed(lambda: incremental.repair(st, wanted, Config(tau=tau_verify, grid=placed_grid(st.signatures, 3))).membership)
    return metrics.repair_cost(st.groups, wanted, round(seconds, 3))


@query("w12_replication", None)
def w12_replication(spark, sf_dir):
    """Saving by replication of the online system."""
    return costmodel.replication_table(spark)


@query("w12_saving_region", None)
def w12_saving_region(spark, sf_dir):
    """Least and greatest saving over all parameters that aren't published."""
    return costmodel.saving_region(spark)


@query("w4_throughput", None)
def w4_throughput(spark, sf_dir, machines: tuple[int, ...] = (1, 4, 16, 64)):
    """Pages a second of Tier 2, measured in this session, by dimensions and places that comparison is partitioned over."""
    rows = []
    for n in (1, 3):
        s = sigs(spark, sf_dir, n)
        new, old = s.where("page_id % 4 = 0"), s.where("page_id % 4 <> 0")
        pages = new.count()
        for m in machines:
            grid = placed_grid(s, n, m)
            t = metrics.throughput(lambda grid=grid, new=new, old=old: compare.new_pairs(new, old, grid, TAU, RHO), pages)
            rows.append((n, m, round(t["seconds"], 3), round(t["pages_per_second"], 3)))
    return spark.createDataFrame(rows, "n_dims int, machines int, seconds double, pages_per_second double")


@query("removal_schemes", None)
def removal_schemes(spark, sf_dir):
    """Both schemes after exact copies are gone: pages removed offline, and results that are left to online removal."""
    s = sigs(spark, sf_dir)
    scratch = Scratch(spark, "schemes")
    survivors = scratch.cut(features.drop_exact(document_pages(spark, sf_dir))[0].select("page_id", "lang", "text", "version"), "survivors")
    left = scratch.cut(s.join(survivors.select("page_id"), "page_id", "left_semi"), "left")
    src = load(spark, sf_dir, "documents").select("doc_id", "source")
    grid = placed_grid(s, 3)
    strict = compare.all_pairs(left, grid, 0.98, RHO)
    same = strict.join(src.withColumnRenamed("doc_id", "lo_id").withColumnRenamed("source", "sa"), "lo_id").join(src.withColumnRenamed("doc_id", "hi_id").withColumnRenamed("source", "sb"), "hi_id").where("sa = sb")
    state, _ = incremental.apply_updates(State.empty(spark), _as_batch(survivors), Config(grid=grid), page_features(spark, sf_dir))
    status = incremental.duplicate_status(state, TAU)
    removed = {"A": scratch.cut(same.select(F.col("hi_id").alias("page_id")).distinct(), "a"), "B": scratch.cut(serving.removed_losers(status).select("page_id"), "b")}
    total, asked, rows = left.count(), _benchmark_queries(spark, sf_dir), []
    for scheme, gone in removed.items():
        online = scratch.cut(left.join(gone, "page_id", "left_anti"), "online")
        top = scratch.cut(serving.top_results(asked, online), "top")
        shown, kept, n = top.count(), serving.dedup_results_exact(top, online, TAU).count(), gone.count()
        rows.append((scheme, total, n, n / total if total else None, shown, shown - kept))
    return spark.createDataFrame(rows, "scheme string, pages long, removed long, share double, results long, removed_online long")


WORKLOADS = [name for name in REGISTRY if name.startswith("w") or name in ("table1_errors", "pair_quality", "removal_schemes", "repair_cost")]
