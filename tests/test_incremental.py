import random

import pytest

from neardup.operators.incremental import Config, State, apply_updates, count_rejects, duplicate_status, groups_to_repair, recompute, repair, retire
from neardup.operators.state import StateStore

SCHEMA = "page_id long, version int, lang string, text string, redirect_to long, op string"
A = "one two three four five six seven eight nine ten eleven twelve"
B = "red orange yellow green blue indigo violet black white grey pink brown"
CFG = Config(tau=0.6, tau_rep=0.6, n_dims=1, rho=1.3)


def batch(spark, *rows):
    return spark.createDataFrame([(p, v, "en", t, r, op) for p, v, t, r, op in rows], SCHEMA)


def page(p, text, v=0, op="new"):
    return (p, v, text, None, op)


def groups(state):
    out = {}
    for r in state.membership.collect():
        out.setdefault(r.group_id, set()).add(r.page_id)
    assert all(g == min(m) for g, m in out.items())
    assert sum(map(len, out.values())) == state.membership.count()
    winners = {r.group_id: (r.winner_id, r.size) for r in state.groups.collect()}
    assert set(winners) == set(out) and all(w in out[g] and n == len(out[g]) for g, (w, n) in winners.items())
    return sorted(map(sorted, out.values()))


@pytest.fixture(scope="module")
def first(spark):
    rows = [page(1, A), page(2, A + " extra"), page(3, B), page(4, B + " more"), (5, 0, None, 1, "new"), page(6, "something else entirely different from all of that")]
    return apply_updates(State.empty(spark), batch(spark, *rows), CFG)[0]


def test_new_pages_group_and_redirects_follow(first):
    assert groups(first) == [[1, 2, 5], [3, 4], [6]]


def test_changed_page_joins_another_group_with_its_redirector(spark, first):
    state, n = apply_updates(first, batch(spark, page(1, B + " words", 1, "recrawl")), CFG)
    assert groups(state) == [[1, 3, 4, 5], [2], [6]] and n["stayed"] == 0


def test_changed_page_alone(spark, first):
    state, _ = apply_updates(first, batch(spark, page(1, "nothing like any other page in here at all today", 1, "recrawl")), CFG)
    assert groups(state) == [[1, 5], [2], [3, 4], [6]]


def test_small_change_stays_in_tier_1_and_late_versions_are_ignored(spark, first):
    state, n = apply_updates(first, batch(spark, page(2, A + " changed", 1, "recrawl")), CFG)
    assert n["stayed"] == 1 and groups(state) == groups(first)
    again, _ = apply_updates(state, batch(spark, page(2, B, 1, "recrawl"), page(3, A, 0, "recrawl")), CFG)
    assert groups(again) == groups(first)


def test_page_matching_two_groups_merges_them(spark):
    cfg = Config(tau=0.3, tau_rep=0.3, n_dims=1, rho=2.0)
    state, _ = apply_updates(State.empty(spark), batch(spark, page(1, A), page(2, B)), cfg)
    assert groups(state) == [[1], [2]]
    state, _ = apply_updates(state, batch(spark, page(3, A + " " + B)), cfg)
    assert groups(state) == [[1, 2, 3]]


def test_redirect_chain_moves_together_and_unseen_target_waits(spark, first):
    state, _ = apply_updates(first, batch(spark, (7, 0, None, 5, "new"), (8, 0, None, 99, "new")), CFG)
    assert groups(state) == [[1, 2, 5, 7], [3, 4], [6], [8, 99]]
    state, _ = apply_updates(state, batch(spark, page(99, B)), CFG)
    assert groups(state) == [[1, 2, 5, 7], [3, 4, 8, 99], [6]]


def test_dead_winner_is_replaced(spark, first):
    assert groups(retire(first, spark.createDataFrame([(3,)], "page_id long"), CFG)) == [[1, 2, 5], [4], [6]]


def test_bridge_leaves_lazy_and_exact(spark):
    w = [f"w{i}" for i in range(30)]
    chain = [" ".join(w[:20]), " ".join(w[5:25]), " ".join(w[10:30])]
    cfg = Config(tau=0.4, tau_rep=0.4, n_dims=1, rho=1.5)
    state, _ = apply_updates(State.empty(spark), batch(spark, *(page(i + 1, t) for i, t in enumerate(chain))), cfg)
    assert groups(state) == [[1, 2, 3]]
    move = batch(spark, page(2, "entirely new words that match nothing", 1, "recrawl"))
    assert groups(apply_updates(state, move, cfg)[0]) == [[1, 3], [2]]
    assert groups(apply_updates(state, move, Config(tau=0.4, tau_rep=0.4, n_dims=1, rho=1.5, split="recompute"))[0]) == [[1], [2], [3]]
    # Page 3 is similar to the bridge only: it is not reported as a duplicate of the winner.
    status = {r.page_id: (r.status, r.verified) for r in duplicate_status(state, 0.4).collect()}
    assert status == {1: ("winner", True), 2: ("loser", True), 3: ("unique", False)}
    counted = count_rejects(state, duplicate_status(state, 0.4))
    assert groups_to_repair(counted, 0.3).count() == 1
    assert groups(repair(counted, groups_to_repair(counted, 0.3), Config(tau=0.45, n_dims=1, rho=1.5))) == [[1, 2, 3]]


def test_random_replay_without_shortcuts_equals_from_scratch(spark):
    rnd = random.Random(9)
    base = [" ".join(rnd.choice("abcdefgh") + rnd.choice("xyzuv") for _ in range(25)) for _ in range(6)]

    def text():
        words = rnd.choice(base).split()
        for _ in range(rnd.randint(0, 4)):
            words[rnd.randrange(len(words))] = "zz" + rnd.choice("abc")
        return " ".join(words)

    cfg = Config(tau=0.6, n_dims=1, rho=2.0, tier1=False, split="recompute")
    state = State.empty(spark)
    for v in range(3):
        ids = rnd.sample(range(40), 18)
        state, _ = apply_updates(state, batch(spark, *(page(p, text(), v, "recrawl") for p in ids)), cfg)
        want = {r.page_id: r.group_id for r in recompute(state.signatures, cfg).collect()}
        assert {r.page_id: r.group_id for r in state.membership.collect()} == want


def test_update_reads_and_writes_only_what_it_touches(spark, tmp_path):
    """A page is sent to one place of the grid: the other places aren't scanned, and the base of no table is written again."""
    from neardup.operators import compare, features, slicing

    rows = [page(k, " ".join(f"w{k}x{i}" for i in range(5 + 10 * (k % 12)))) for k in range(240)]
    pages = batch(spark, *rows)
    sig = features.signatures(pages, 2)
    grid = slicing.build_grid(sig, 2, 0.8)
    grid = slicing.assign_machines(grid, slicing.cell_counts(sig, grid), 6, "zorder")
    cfg = Config(n_dims=2, grid=grid)
    state, _ = apply_updates(State.empty(spark), pages, cfg)
    one = batch(spark, page(1_000, rows[3][2] + " more"))
    places = {r[0] for r in compare.sent(features.signatures(one, 2), grid, 0.8, 1.1).select("place").collect()}
    assert 0 < len(places) < 6
    scanned = state.index.postings.current().where(compare.F.col("place").isin(sorted(places)))
    plan = scanned._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [place" in plan or "PartitionFilters: [isnotnull(place" in plan
    assert {int(r.f.split("place=")[1].split("/")[0]) for r in scanned.select(compare.F.input_file_name().alias("f")).distinct().collect()} <= places
    after, n = apply_updates(state, one, cfg)
    assert n["pairs"] == 1 and {r.group_id for r in after.membership.collect() if r.page_id in (3, 1_000)} == {3}
    for t in ("membership", "groups", "signatures"):
        assert after.tables[t].base is state.tables[t].base and after.tables[t].delta.count() <= 2
    assert after.index.postings.base is state.index.postings.base
    store = StateStore(spark, f"file://{tmp_path}/state")
    assert store.commit(state, 0)
    loaded = store.load()
    assert store.commit(apply_updates(loaded, one, cfg)[0], 1)
    names = [f for f in (tmp_path / "state").iterdir() if f.is_dir()]
    assert len([f for f in names if f.name.startswith("signatures-base")]) == 1
    again = store.load()
    assert again.membership.count() == 241 and again.index.mark == cfg.index_mark()
    assert sorted(map(tuple, again.membership.collect())) == sorted(map(tuple, after.membership.collect()))


def test_layers_are_merged_when_they_grow(spark, monkeypatch):
    from neardup.operators import incremental

    monkeypatch.setattr(incremental, "SMALL_LAYER", 0)
    state = State.empty(spark)
    for k in range(4):
        state, _ = apply_updates(state, batch(spark, *(page(10 * k + i, f"{A} n{k} m{i} " + " ".join(f"q{k}{i}{j}" for j in range(30))) for i in range(4))), CFG)
    members = state.tables["membership"]
    assert members.current().count() == 16 and members.keys is None and members.base.count() == 16


def test_baselines_can_keep_languages_apart(spark):
    from pyspark.sql import functions as F

    from neardup.operators import compare, features, incremental

    pages = batch(spark, page(1, A), page(2, A), page(3, A), page(4, A)).withColumn("lang", F.expr("CASE WHEN page_id <= 2 THEN 'en' END"))
    sig = features.signatures(pages, 1)
    pairs = lambda **k: sorted((r.lo_id, r.hi_id) for r in compare.brute_pairs(sig, 0.8, **k).collect())
    assert pairs() == [(1, 2), (1, 3), (1, 4), (2, 3), (2, 4), (3, 4)]
    assert pairs(within_language=True) == [(1, 2), (3, 4)]
    assert {r.page_id: r.group_id for r in incremental.centralized_groups(sig, 0.8).collect()} == {1: 1, 2: 1, 3: 3, 4: 3}


def test_centralized_groups_and_another_pair_test(spark):
    from neardup.functions.similarity import agreeing
    from neardup.operators import features, incremental

    pages = batch(spark, page(1, A), page(2, A + " extra"), page(3, A + " one two three four five six"), page(4, B))
    sig = features.signatures(pages, 1)
    got = {r.page_id: r.group_id for r in incremental.centralized_groups(sig, 0.5).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 4: 4}
    strict = Config(tau=0.5, tau_rep=0.5, n_dims=1, rho=1.5, similarity=agreeing(0.9, 0.5))
    assert groups(apply_updates(State.empty(spark), pages, strict)[0]) == [[1, 2], [3], [4]]
    moved = batch(spark, page(2, A + " extra", 1, "recrawl"), page(1, A + " one two three four five six", 1, "recrawl"))
    first, _ = apply_updates(State.empty(spark), pages, strict)
    assert groups(apply_updates(first, moved, strict)[0]) == [[1, 3], [2], [4]]


def test_store_commits_once(spark, tmp_path, first):
    store = StateStore(spark, f"file://{tmp_path}/state")
    assert store.load().membership.count() == 0
    assert store.commit(first, 3) and not store.commit(first, 3)
    assert groups(store.load()) == groups(first) and store.pointer() == {"version": 1, "batch": 3}


def test_stream_of_batches(spark, tmp_path):
    from neardup.streaming import crawl

    src = str(tmp_path / "in")
    for k, rows in enumerate(([(1, A), (2, B)], [(3, A + " extra"), (4, "some other page with its own words")])):
        df = spark.createDataFrame([(p, 0, "en", t, None, "new") for p, t in rows], SCHEMA).selectExpr("*", f"timestamp'2024-01-0{k + 1} 00:00:00' AS crawl_ts")
        df.coalesce(1).write.mode("append").parquet(src)
    seen = []
    store = StateStore(spark, f"file://{tmp_path}/state")
    q = crawl.run_two_tier(crawl.crawl_stream(spark, src, files_per_trigger=1), store, CFG, str(tmp_path / "ck"), str(tmp_path / "pending"), on_commit=seen.append)
    q.awaitTermination(300)
    assert q.exception() is None and groups(store.load()) == [[1, 3], [2], [4]] and len(seen) == 2
    batch_counts = crawl.update_rate(spark.read.parquet(src)).count()
    assert batch_counts == 2


def test_status_sends_ids_to_the_signatures(spark, first):
    set_to = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        status = duplicate_status(first, 0.6)
        # Only sets of losers and winners are dealt: both scans of the signatures are cut down by ids before that.
        assert status._jdf.queryExecution().sparkPlan().toString().count("BroadcastHashJoin") == 2
        got = {r.page_id: (r.status, r.winner_id, r.sim is None, r.verified) for r in status.collect()}
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", set_to)
    # Page 5 redirects: it has no signature of its own, and stays a loser.
    assert got == {
        1: ("winner", None, True, True), 2: ("loser", 1, False, True), 5: ("loser", 1, True, True),
        3: ("winner", None, True, True), 4: ("loser", 3, False, True), 6: ("unique", None, True, True),
    }
