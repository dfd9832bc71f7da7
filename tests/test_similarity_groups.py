import itertools
import random

from pyspark.sql import functions as F

from neardup.functions.similarity import jaccard
from neardup.functions.text import canonical_url, shingles, tokens
from neardup.operators import compare, features, groups, redirects, routing, slicing, winners
from neardup.plans import metrics


def test_jaccard_examples(spark):
    rows = [("a b c d", "a b c d", 1.0), ("a b c d", "a b c e", 2 / 6), ("a b a b", "a b", 2 / 3), ("", "", None)]
    df = spark.createDataFrame(rows, "a string, b string, want double")
    got = df.select("want", jaccard(shingles(tokens("a"), 2), shingles(tokens("b"), 2)).alias("j")).collect()
    assert all(r.want == r.j or abs(r.want - r.j) < 1e-12 for r in got)


def corpus(rnd, n=120):
    base = [[rnd.choice("abcdefghijklmnopqrstuvwxyz") + rnd.choice("aeiou") for _ in range(rnd.randint(5, 60))] for _ in range(25)]
    rows = []
    for k in range(n):
        words = list(rnd.choice(base))
        for _ in range(rnd.randint(0, 3)):
            words[rnd.randrange(len(words))] = rnd.choice("xyz")
        rows.append((k, "en", " ".join(words)))
    return [*rows, (n, "en", ""), (n + 1, None, "lonely words here"), (n + 2, None, "lonely words here"), (n + 3, "en", None)]


def model(rows, k=3):
    out = {}
    for d, lang, t in rows:
        w = (t or "").lower().split()
        p = w + ["_"] * (k - 1)
        out[d] = (lang, {" ".join(p[i : i + k]) for i in range(len(w))})
    return out


def slow_pairs(rows, tau):
    sets = model(rows)
    out = set()
    for a, b in itertools.combinations(sorted(sets), 2):
        (la, x), (lb, y) = sets[a], sets[b]
        if la == lb and x and y and len(x & y) / len(x | y) >= tau - 1e-12:
            out.add((a, b))
    return out


def slow_groups(ids, pairs):
    parent = {i: i for i in ids}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in pairs:
        a, b = find(a), find(b)
        parent[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def test_pairs_and_groups_match_brute_force(spark):
    rows = corpus(random.Random(5))
    pages = spark.createDataFrame(rows, "page_id long, lang string, text string")
    sig = features.signatures(pages, 2).cache()
    want = slow_pairs(rows, 0.7)
    assert want
    got = lambda p: {(r.lo_id, r.hi_id) for r in p.collect()}
    grid = slicing.build_grid(sig, 2, 0.7)
    inside = {(a, b) for a, b in want}
    vec = {r.page_id: list(r.len_vec) for r in sig.collect()}
    inside = {(a, b) for a, b in want if not routing.outside_box(vec[a], vec[b], 0.7, 1.3)}
    dealt = slicing.assign_machines(grid, slicing.cell_counts(sig, grid), 5, "zorder")
    for meet in ("token", "cell", "machine"):
        assert got(compare.all_pairs(sig, dealt, 0.7, 1.3, meet)) == inside
    assert got(compare.setsize_pairs(sig, 0.7)) == want
    assert got(compare.all_pairs(sig, None, 0.7)) == want
    new = {(a, b) for a, b in want if a % 3 == 0 or b % 3 == 0}
    assert got(compare.new_pairs(sig.where("page_id % 3 = 0"), sig.where("page_id % 3 <> 0"), None, 0.7)) == new
    pairs = spark.createDataFrame(sorted(want), "lo_id long, hi_id long")
    members = {r.page_id: r.group_id for r in groups.connected_groups(pages, pairs).collect()}
    assert members == slow_groups([r[0] for r in rows], want)


def test_components_of_long_chain_and_hub(spark):
    edges = [(i, i + 1) for i in range(100, 300)] + [(5, x) for x in range(1000, 1400)]
    stars = {r.node: r.root for r in groups.star_edges(spark.createDataFrame(edges, "a long, b long"), "a", "b").collect()}
    assert stars == {**{i: 100 for i in range(100, 301)}, **{x: 5 for x in (5, *range(1000, 1400))}}


def test_pairwise_selection_is_inconsistent_and_groups_are_not(spark):
    # Pairs (x, z), (x, y); quality y > x > z.
    pairs = spark.createDataFrame([(1, 3), (1, 2)], "lo_id long, hi_id long")
    feats = spark.createDataFrame([(1, 3.0), (2, 9.0), (3, 0.0)], "page_id long, popularity double").select("*", F.lit(0).cast("long").alias("clicks"), F.lit(1).alias("url_len"), F.lit(False).alias("is_dynamic"), F.lit("com").alias("tld"))
    judged = winners.pairwise_winners(pairs, feats)
    ids = feats.select("page_id")
    kept = lambda mode: sorted(r[0] for r in winners.survivors_by_pairs(ids, judged, mode).collect())
    assert kept("won_any") == [1, 2] and kept("lost_none") == [2]
    members = groups.connected_groups(ids, pairs)
    assert [(r.group_id, r.winner_id, r.size) for r in winners.select_winners(members, feats).collect()] == [(1, 2, 3)]


def test_redirect_chains_and_cycles(spark):
    edges = [(1, 2), (2, 3), (3, 4), (10, 11), (20, 21), (21, 22), (22, 20), (30, 21), (5, 5)]
    got = {r.src_id: (r.target_id, r.in_cycle) for r in redirects.resolve_redirects(spark.createDataFrame(edges, "src_id long, dst_id long")).collect()}
    assert got == {1: (4, False), 2: (4, False), 3: (4, False), 10: (11, False), 20: (20, True), 21: (20, True), 22: (20, True), 30: (20, True), 5: (5, True)}


def test_measures(spark):
    ours = spark.createDataFrame([(1, 2), (1, 3), (2, 3)], "lo_id long, hi_id long")
    base = spark.createDataFrame([(1, 2), (2, 3), (4, 5)], "lo_id long, hi_id long")
    e = metrics.relative_errors(ours, base).first()
    assert abs(e.rep - 1 / 3) < 1e-12 and abs(e.rer - 1 / 3) < 1e-12
    g1 = spark.createDataFrame([(1, 1), (2, 1), (3, 1), (4, 4), (5, 5)], "page_id long, group_id long")
    g2 = spark.createDataFrame([(1, 1), (2, 1), (3, 3), (4, 4), (5, 4)], "page_id long, group_id long")
    c = metrics.closure_errors(g1, g2).first()
    assert (c.n_ours, c.n_base, c.n_both) == (3, 2, 1)
    assert metrics.relative_errors(ours.limit(0), base).first().rep is None
    contacted = spark.createDataFrame([(1, 2, 1), (2, 2, 1)], "page_id long, machines int, remote int")
    assert abs(metrics.comm_reduction(contacted, 4).first()[0] - (1 - 2 / 6)) < 1e-12


def test_saving_model():
    from dataclasses import replace

    from neardup.plans import costmodel as m

    more = [m.saving(replace(m.SCHEME_A, replication=n), replace(m.SCHEME_B, replication=n)) for n in (1, 2, 3, 4)]
    assert more == sorted(more) and m.saving(m.SCHEME_A, replace(m.SCHEME_B, collect_gain=0.1)) > m.saving(m.SCHEME_A, m.SCHEME_B)

    assert m.saving(m.SCHEME_A, m.SCHEME_A) == 0
    assert m.serving_cost(replace(m.SCHEME_A, removed=0.4)) < m.serving_cost(m.SCHEME_A)
    assert 0 < m.saving(m.SCHEME_A, m.SCHEME_B) < 1


def test_canonical_urls(spark):
    urls = ["https://www.a.org/en/5.html?x=1#top", "http://a.org/en/5/", "http://m.a.org/en/5"]
    got = spark.createDataFrame([(u,) for u in urls], "u string").select(canonical_url("u")).distinct().collect()
    assert [r[0] for r in got] == ["a.org/en/5"]


def test_sql_surface(spark):
    from neardup.functions import sql

    sql.register(spark)
    row = spark.sql("SELECT nd_tokens('A b, c') AS t, nd_jaccard(array(1L, 2L), array(2L, 3L)) AS j, nd_length_vector(nd_tokens('a b c'), 2) AS v").first()
    assert row.t == ["a", "b", "c"] and abs(row.j - 1 / 3) < 1e-12 and sum(row.v) == 3
    cells = spark.sql("SELECT cell_id FROM nd_route(array(280, 500), array(array(0, 300), array(0, 300)), 0.9D, 1.0D)").collect()
    assert [r[0] for r in cells] == [2, 3]


def test_plans_have_no_cartesian_or_python(spark):
    pages = spark.createDataFrame(corpus(random.Random(6), 40), "page_id long, lang string, text string")
    sig = features.signatures(pages, 3)
    plan = compare.all_pairs(sig, slicing.build_grid(sig, 3, 0.8), 0.8, 1.1)._jdf.queryExecution().executedPlan().toString()
    assert not any(x in plan for x in ("CartesianProduct", "BroadcastNestedLoopJoin", "Python", "Arrow"))


def test_local_contraction():
    import numpy as np

    rnd = np.random.default_rng(4)
    for n in (1, 5, 200):
        u, v = rnd.integers(0, n + 1, 2 * n), rnd.integers(0, n + 1, 2 * n)
        node, root = groups.local_forest(u, v)
        want = slow_groups(sorted({*u.tolist(), *v.tolist()}), [*zip(u.tolist(), v.tolist(), strict=True)])
        assert dict(zip(node.tolist(), root.tolist(), strict=True)) == {a: b for a, b in want.items() if a != b}


def test_components_over_many_partitions(spark, monkeypatch):
    monkeypatch.setattr(groups, "CHUNK_EDGES", 20)
    rnd = random.Random(3)
    edges = [(rnd.randrange(400), rnd.randrange(400)) for _ in range(380)] + [(7, 7)]
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        got = {r.node: r.root for r in groups.star_edges(spark.createDataFrame(edges, "a long, b long"), "a", "b").collect()}
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    want = slow_groups(sorted({x for a, b in edges if a != b for x in (a, b)}), edges)
    assert got == want


def test_running_totals(spark):
    from neardup.operators.ordering import running_before
    from neardup.operators.scratch import Scratch

    rows = [(k, (k * 37) % 11) for k in range(500)]
    got = {r.k: r.before for r in running_before(spark.createDataFrame(rows, "k long, n long").repartition(7), [F.col("k")], "n", Scratch(spark, "t")).collect()}
    assert got == {k: sum(n for j, n in rows if j < k) for k, _ in rows}


def test_dictionary_keeps_every_word(spark):
    """More frequency classes than any bound on them, and words of all classes."""
    rnd = random.Random(2)
    words = [f"w{k}" for k in range(300) for _ in range(k + 1)]
    rnd.shuffle(words)
    toks = spark.createDataFrame([(i, words[i::50]) for i in range(50)], "page_id long, tokens array<string>")
    for method in ("balanced", "alphabetic", "hash"):
        got = features.build_dictionary(toks, 3, method).collect()
        assert sorted((r.word, r.freq) for r in got) == sorted((f"w{k}", k + 1) for k in range(300))
        mass = [sum(r.freq for r in got if r.dim == d) for d in range(3)]
        assert method != "balanced" or max(mass) - min(mass) <= 300


# Brute-force versions of the sketch baselines: the published 64-bit hash of eight and four byte numbers, chained by seed.


def _hash(value, seed, size):
    import xxhash

    return xxhash.xxh64_intdigest((value % (1 << 8 * size)).to_bytes(size, "little"), seed % (1 << 64))


def _signed(x):
    return x - (1 << 64) if x >> 63 else x


def _sketch(shingle_set, n):
    return [min(_signed(_hash(1_000_003 + s, _hash(x, 42, 8), 4)) for x in shingle_set) for s in range(n)]


def _fingerprint(shingle_set):
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in shingle_set) > len(shingle_set))


def test_sketch_baselines_match_brute_force(spark):
    from neardup.operators import baselines

    rows = corpus(random.Random(8), 60)
    sig = features.signatures(spark.createDataFrame(rows, "page_id long, lang string, text string"), 1).cache()
    sets = {r.page_id: set(r.shingles) for r in sig.where("n_shingles > 0").collect()}
    sk = {p: _sketch(x, 32) for p, x in sets.items()}
    want = {}
    for a, b in itertools.combinations(sorted(sets), 2):
        if any(sk[a][4 * k : 4 * k + 4] == sk[b][4 * k : 4 * k + 4] for k in range(8)):
            est = sum(x == y for x, y in zip(sk[a], sk[b], strict=True)) / 32
            if est >= 0.5:
                want[a, b] = est
    got = {(r.lo_id, r.hi_id): r.est for r in baselines.minhash_pairs(sig).collect()}
    assert want and got == want
    fp = {p: _fingerprint(x) for p, x in sets.items()}
    near = {(a, b): (fp[a] ^ fp[b]).bit_count() for a, b in itertools.combinations(sorted(sets), 2) if (fp[a] ^ fp[b]).bit_count() <= 3}
    assert near and {(r.lo_id, r.hi_id): r.distance for r in baselines.simhash_pairs(sig).collect()} == near
    assert {(r.lo_id, r.hi_id) for r in baselines.combined_pairs(sig).collect()} == set(want) & set(near)
    # Fingerprint mapping: two bands of eight places each; matches are counted over bands.
    counts = {}
    for a, b in itertools.combinations(sorted(sets), 2):
        s = [sk[p][:16] for p in (a, b)]
        if n := sum(s[0][8 * k : 8 * k + 8] == s[1][8 * k : 8 * k + 8] for k in range(2)):
            counts[a, b] = n
    routed = routing.route_lsh(sig.select("page_id", "n_shingles", "shingles"), 2, 4, 16)
    assert {(r.lo_id, r.hi_id): r.matches for r in routing.lsh_match_counts(routed).collect()} == counts
    assert routing.route_all(sig.select("page_id"), 4).groupBy("machine").count().select("count").distinct().collect()[0][0] == len(rows)


def test_serving_tiers_and_status_feed(spark, tmp_path):
    from datetime import datetime, timedelta

    from neardup.operators import feed, serving

    pages = spark.createDataFrame([(k, float(k % 10)) for k in range(1_000)], "page_id long, quality double")
    tiers = {r.page_id: r.tier for r in serving.assign_serving_tier(pages, 300).collect()}
    first = {p for p, t in tiers.items() if t == 1}
    assert 290 <= len(first) <= 310 and {p % 10 for p in first} == {7, 8, 9}
    results = spark.createDataFrame([(q, r, 10 * r + 9 - (q if r % 2 else 0)) for q in (0, 5) for r in range(1, 13)], "query_id long, rank int, page_id long")
    got = serving.tiered_search(results, spark.createDataFrame(list(tiers.items()), "page_id long, tier int"), 5, 5).collect()
    for q in (0, 5):
        mine = [(r.rank if hasattr(r, "rank") else None, r.page_id) for r in got if r.query_id == q]
        listed = sorted((r.rank, r.page_id) for r in results.collect() if r.query_id == q)
        top = [p for _, p in listed if tiers[p] == 1]
        assert [p for _, p in mine] == (top if len(top) >= 5 else [p for _, p in listed])[:5]
    day = datetime(2024, 1, 1)
    answers = [(1, day, day + timedelta(hours=2), "unique", None), (1, day, day + timedelta(hours=5), "loser", 7), (2, day, day + timedelta(hours=1), "unique", None)]
    for b, a in enumerate(answers):
        feed.append_answers(spark, str(tmp_path / "feed"), spark.createDataFrame([a], "page_id long, asked_ts timestamp, answered_ts timestamp, status string, winner_id long"), b)
    feed.append_answers(spark, str(tmp_path / "feed"), spark.createDataFrame([answers[0]], "page_id long, asked_ts timestamp, answered_ts timestamp, status string, winner_id long"), 0)
    stored = feed.stored_answers(spark, str(tmp_path / "feed"))
    assert stored.count() == 3
    assert {r.page_id: (r.status, r.winner_id) for r in feed.latest_status(stored).collect()} == {1: ("loser", 7), 2: ("unique", None)}
    asked = spark.createDataFrame([(10, 1, day + timedelta(hours=1)), (11, 1, day + timedelta(hours=3)), (12, 1, day + timedelta(hours=5)), (13, 3, day)], "seq long, page_id long, asked_ts timestamp")
    used = feed.served(asked, stored.select("page_id", "answered_ts", F.col("batch").alias("answer")))
    assert {r.seq: r.used for r in used.collect()} == {10: None, 11: 0, 12: 1, 13: None}


def test_bucketed_tables_join_without_exchange(spark):
    from neardup.sources.tables import write_bucketed

    rows = spark.range(100).withColumnRenamed("id", "page_id")
    for t in ("bucketed_a", "bucketed_b"):
        write_bucketed(rows, t, "page_id", 4)
    try:
        joined = spark.table("bucketed_a").hint("merge").join(spark.table("bucketed_b"), "page_id")
        assert joined.count() == 100 and "Exchange hashpartitioning" not in joined._jdf.queryExecution().executedPlan().toString()
    finally:
        for t in ("bucketed_a", "bucketed_b"):
            spark.sql(f"DROP TABLE IF EXISTS {t}")


def test_pair_queries_lose_no_pair_outside_boxes_or_across_languages(spark, tmp_path):
    """Texts whose repeats or word classes put them outside each other's boxes, and a copy under another language."""
    from neardup.plans.queries import REGISTRY

    words = [f"w{k}" for k in range(10)]
    texts = [("en", " ".join(words)), ("en", " ".join([*words[1:], "w10"])), ("fr", " ".join(words)), ("en", " ".join(words * 3)), ("en", " ".join(words * 9)), ("de", ""), ("en", "alone")]
    rnd = random.Random(4)
    for _ in range(60):  # short texts with one word changed at an end fall in and out of boxes
        base = [rnd.choice("abcdefghijklmnop") * 2 for _ in range(rnd.randint(9, 30))]
        texts += [("en", " ".join(base)), (None, " ".join([*base, rnd.choice("qrstuv")]))]
    rows = [(k, t, lang, "web", len(t)) for k, (lang, t) in enumerate(texts)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(str(tmp_path / "documents.parquet"))
    want = {(a, b) for a, b in slow_pairs([(k, "one", t) for k, (_, t) in enumerate(texts)], 0.8)}
    sig = features.signatures(spark.createDataFrame([(k, "en", t) for k, (_, t) in enumerate(texts)], "page_id long, lang string, text string"), 3)
    vec = {r.page_id: list(r.len_vec) for r in sig.collect()}
    assert any(routing.outside_box(vec[a], vec[b], 0.8, 1.1) for a, b in want) and any(texts[a][0] != texts[b][0] for a, b in want)
    run = lambda name: REGISTRY[name][0](spark, str(tmp_path)).collect()
    for name in ("pairs_all_to_all", "pairs_by_cell", "pairs_by_set_size", "pairs_length_filter", "pairs_centralized"):
        got = [(r.lo_id, r.hi_id) for r in run(name)]
        assert len(got) == len(set(got)) and set(got) == want, name
    assert {(r.lo_id, r.hi_id) for r in run("pairs_new_vs_existing")} == {(a, b) for a, b in want if a % 4 == 0 or b % 4 == 0}
    sizes = list(slow_groups(range(len(texts)), want).values())
    assert sorted(n for r in run("group_sizes") for n in [r["size"]] * r.n_groups) == sorted(sizes.count(g) for g in set(sizes))


def test_candidates_keep_every_similar_pair(spark):
    """Random sets around the threshold, with repeats and sizes apart: the bound on what follows the prefixes may not drop one."""
    rnd = random.Random(9)
    sets = []
    for _ in range(60):
        base = rnd.sample(range(400), rnd.randint(1, 40))
        for _ in range(5):
            x = set(base)
            for _ in range(rnd.randint(0, 5)):
                x ^= {rnd.choice(base) if rnd.random() < 0.6 else rnd.randrange(400)}
            sets.append(sorted(x))
    rows = [(k, "en", len(x), [1], len(x), x) for k, x in enumerate(sets)]
    sig = spark.createDataFrame(rows, "page_id long, lang string, len int, len_vec array<int>, n_shingles int, shingles array<bigint>")
    for tau in (0.5, 0.8, 0.9):
        want = {(a, b) for a, b in itertools.combinations(range(len(sets)), 2) if sets[a] and len(set(sets[a]) & set(sets[b])) >= tau * len(set(sets[a]) | set(sets[b])) - 1e-9}
        got = compare.all_pairs(sig, None, tau).collect()
        assert want and len(got) == len(want) and {(r.lo_id, r.hi_id) for r in got} == want
        new = compare.new_pairs(sig.where("page_id % 3 = 0"), sig.where("page_id % 3 <> 0"), None, tau)
        assert {(r.lo_id, r.hi_id) for r in new.collect()} == {(a, b) for a, b in want if a % 3 == 0 or b % 3 == 0}


def test_postings_of_pages_with_themselves_are_dealt_once(spark):
    from neardup.operators.scratch import Scratch

    rows = [(i, "en", [i, i + 1, i + 2, i + 3, i + 4]) for i in range(40)]
    sig = spark.createDataFrame(rows, "page_id long, lang string, shingles array<long>").withColumn("n_shingles", F.size("shingles")).withColumn("len_vec", F.lit(None).cast("array<int>"))
    first = Scratch(spark, "dealt").cut(compare.prefixes(sig, 0.6, []), "first")
    met = compare.candidates(compare.probe_postings(first, None, 0.6, 1.1), compare.resident_postings(Scratch(spark, "x").again(first), None), None, 0.6, 1.1, True)
    kept = {k: spark.conf.get(k) for k in ("spark.sql.autoBroadcastJoinThreshold",)}
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        assert {tuple(r) for r in met.collect()} >= {(i, i + 1) for i in range(39)}
        assert "ReusedExchange" in met._jdf.queryExecution().executedPlan().toString()
    finally:
        for k, v in kept.items():
            spark.conf.set(k, v)


def test_texts_in_many_files_are_not_dealt_anew(spark, tmp_path):
    from neardup.sources.tables import document_pages

    docs = spark.range(400).selectExpr("id AS doc_id", "concat('w', id) AS text", "'en' AS lang", "'s' AS source", "2L AS n_chars")
    cores = spark.sparkContext.defaultParallelism
    for name, files, dealt in (("many", cores, False), ("few", 1, True)):
        docs.repartition(files).write.parquet(str(tmp_path / name / "documents.parquet"))
        pages = document_pages(spark, str(tmp_path / name))
        assert ("Exchange" in pages._jdf.queryExecution().executedPlan().toString()) == dealt
        assert pages.count() == 400


def test_frequent_shingles_are_told_by_bits_and_put_last(spark):
    rnd = random.Random(5)
    heavy = [rnd.randrange(-(1 << 63), 1 << 63) for _ in range(5000)] + [-1, -(1 << 63), (1 << 63) - 1]
    sets = [[*rnd.sample(heavy, 5), *(rnd.randrange(-(1 << 63), 1 << 63) for _ in range(30))] for _ in range(20)] + [[-1, -(1 << 63), 7]]
    df = spark.createDataFrame([(x,) for x in sets], "s array<long>")
    bits = {x % compare.HEAVY_BITS for x in heavy}
    for r in df.select("s", compare.prefix(F.col("s"), 0.01, heavy).alias("p")).collect():
        want = sorted(r.s, key=lambda x: (x % compare.HEAVY_BITS in bits, x))
        assert list(r.p) == want[: len(r.p)] and len(r.p) == len(r.s)
