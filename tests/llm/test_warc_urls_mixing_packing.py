import io
import random

import numpy as np

from neardup.llm import mixing, packing, urls, warc
from neardup.llm.queries import QUERIES, URL_RULES


def test_archive_round_trip():
    records = [warc.build_record(k, f"http://e.org/{k}", f"<p>page {k} shared words</p>".encode() * (k % 5), None if k % 3 else k + 1) for k in range(-3, 60)]
    raw = warc.train_dictionary(records, 2_000)
    out = io.BytesIO()
    writer = warc.ArchiveWriter(out, raw)
    places = [writer.add(r) for r in records]
    blob = out.getvalue()
    assert int.from_bytes(blob[:4], "little") == warc.SKIPPABLE_MAGIC
    assert list(warc.read_archive(io.BytesIO(blob))) == records
    # A record can be read from its own offset.
    import zstandard

    start, size = places[7]
    one = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(raw)) if raw else zstandard.ZstdDecompressor()
    assert one.decompress(blob[start : start + size]) == records[7]
    parsed = [warc.parse_record(r) for r in records]
    assert [p["page_id"] for p in parsed] == list(range(-3, 60))
    assert all((p["record_type"] == "revisit") == (p["refers_to"] is not None) for p in parsed)


def test_pages_round_trip_with_odd_rows(spark, tmp_path):
    rows = [(1, "u1", "same"), (5, "u5", "same"), (3, None, None), (4, "u4", ""), (None, "u", "other"), (7, "u7", "é" * 70_000), (8, "a\r\nb", "x"), (9, "u9", "tiny")]
    pages = spark.createDataFrame([(a, b, c, 1) for a, b, c in rows], "page_id long, url string, html string, refers_to int")
    manifest, folder = warc.archive_pages(pages, str(tmp_path / "out"))
    got = {r.page_id: r for r in warc.read_archives(manifest, folder).collect()}
    assert len(got) == len(rows)
    assert got[1].refers_to == 5 and got[1].payload is None and got[5].record_type == "response" and bytes(got[5].payload) == b"same"
    assert got[3].refers_to == 4 and got[7].payload_bytes == 140_000 and bytes(got[7].payload).decode() == "é" * 70_000
    manifest, folder = warc.archive_pages(pages, str(tmp_path / "big"), min_bytes=10)
    assert all(r.record_type == "response" for r in warc.read_archives(manifest, folder).collect())
    manifest, folder = warc.archive_pages(pages.limit(0), str(tmp_path / "none"))
    assert warc.read_archives(manifest, folder).count() == 0


def slow_rule(rules, url):
    host, path = urls.split_url(url)
    fit = [r for r in rules if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path)]
    return max(fit, key=lambda r: (r.host.count("."), len(r.path), r.verdict == "block"), default=None)


def test_trie_and_join_match_brute_force(spark):
    rnd = random.Random(2)
    hosts, paths = ["org", "com", "example.org", "a.example.org", "b.com"], ["", "/", "/en/", "/en/1", "/en", "/fr/x/y"]
    rules = [urls.Rule(rnd.choice(hosts), rnd.choice(paths), rnd.choice(["allow", "block"])) for _ in range(14)]
    made = [f"http://{rnd.choice(['', 'www.', 'A.'])}{rnd.choice(hosts)}{rnd.choice(['', '/', '/en/12', '/en/', '/fr/x/yz', '/enough'])}{rnd.choice(['', '?q=/en/', '#x'])}" for _ in range(300)]
    made += [None, "", "no scheme", "://", "http://", "http:///en/1", "ftp://EXAMPLE.ORG/en/1"]
    rows = [(k, u) for k, u in enumerate(made)]
    frame = spark.createDataFrame(rows, "page_id long, url string")
    want = {}
    for k, u in rows:
        r = slow_rule(rules, u)
        want[k] = (*urls.split_url(u), r.text if r else None, r.verdict if r else "allow")
    for got in (urls.judge(frame, rules, "page_id"), urls.judge_by_join(frame, spark.createDataFrame([(r.host, r.path, r.verdict) for r in rules], "host string, path string, verdict string"), "page_id")):
        assert {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in got.collect()} == want
    assert urls.judge(frame.limit(0), URL_RULES, "page_id").count() == 0


def test_mix_meets_targets(spark):
    sf_dir = "/root/testdata/sf0.01"
    rows = QUERIES["op4_mixing"](spark, sf_dir).collect()
    src = {r.doc_id: r.source for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    assert len(rows) == len(src)
    total = sum(r.size for r in rows)
    by = {}
    for r in rows:
        assert r.taken % max(r.size, 1) == 0 and r.taken <= 3 * r.size
        x = by.setdefault(src[r.doc_id], [0, 0, r.target, r.source_size])
        x[0] += r.size
        x[1] += r.taken
    assert abs(sum(x[2] for x in by.values()) - total) < 1e-3 * total
    for size, taken, target, stated in by.values():
        assert size == stated and target <= 3 * size + 1e-6 and abs(taken - target) <= 0.01 * target + 10
    again = {r.doc_id: r.taken for r in QUERIES["op4_mixing"](spark, sf_dir).collect()}
    assert again == {r.doc_id: r.taken for r in rows}


def test_mix_waterfills_and_handles_odd_rows(spark):
    rows = [(k, "w " * 10, "a") for k in range(40)] + [(100 + k, "w " * 100, "b") for k in range(40)] + [(200, None, "c"), (201, "", None), (202, "w w", None), (None, "w", "a"), (None, "w", "a")]
    got = mixing.balance(spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, source string, size int")).collect()
    assert len(got) == len(rows)
    targets = {r.source: (r.source_size, r.target) for r in got}
    total = sum(s for s, _ in targets.values())
    assert abs(sum(t for _, t in targets.values()) - total) < 1e-6 * total or all(abs(t - 3 * s) < 1e-6 for s, t in targets.values() if s)
    assert targets["a"][1] <= 3 * targets["a"][0] + 1e-9 and targets["c"] == (0, 0.0) and targets[None][1] == 6.0
    assert mixing.balance(spark.createDataFrame([], "doc_id long, text string, source string")).count() == 0


def test_packing_holds_every_word(spark):
    rnd = random.Random(4)
    rows = [(k, "w " * rnd.choice([0, 1, 5, 300, 700, 2_000, 9_000, 20_000])) for k in range(150)] + [(None, None), (3, "w " * 5)]
    got = packing.pack(spark.createDataFrame([(*r, 0) for r in rows], "doc_id long, text string, bin int")).collect()
    assert sum(r.size for r in got) == sum((t or "").count("w") for _, t in rows)
    bins = {}
    for r in got:
        if r.size:
            bins.setdefault(r.bin, []).append(r)
        else:
            assert r.bin is None and r.capacity == 0
    for members in bins.values():
        members.sort(key=lambda r: r.position)
        at = 0
        for r in members:
            assert r.position == at
            at += r.size
        capacity = members[0].capacity
        assert at <= capacity and capacity == min(c for c in packing.LENGTHS if c >= at)
    assert packing.pack(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def slow_pack(sizes, lengths):
    """Best fit by the docstring's words: plain lists, every open bin looked at."""
    bins, todo = [], sorted(sizes, reverse=True)  # bins in the order in which they were last put into
    held = lambda words: min(c for c in lengths if c >= words)
    while todo:
        size = todo.pop(0)
        fits = [b for b in bins if b[0] - sum(b[1:]) >= size]
        if fits:
            best = min(reversed(fits), key=lambda b: b[0] - sum(b[1:]))
            best.append(size)
            bins = [b for b in bins if b is not best] + [best]
            continue
        costs = []
        for c in [c for c in lengths if c >= size]:
            words, left = size, todo[:]
            while left:
                first = left.pop(0)
                words += first if words + first <= c else 0
            costs.append((packing.bin_cost(held(words)) / words, c))
        least = min(x for x, _ in costs)
        bins.append([next(c for x, c in costs if x <= least + 1e-12), size])
    return sorted((held(sum(b[1:])), sum(b[1:])) for b in bins)


def test_packing_opens_the_least_cost_bin():
    rnd = random.Random(6)
    for _ in range(30):
        sizes = np.array([rnd.choice([rnd.randint(1, 60), rnd.randint(1, 900), rnd.randint(400, 8_192)]) for _ in range(rnd.randint(1, 60))])
        where, offset, capacity = packing.pack_sizes(sizes)
        filled = np.bincount(where, sizes).astype(int)
        got = sorted(zip([int(capacity[list(where).index(b)]) for b in range(len(filled))], filled.tolist(), strict=True))
        assert got == slow_pack(sizes.tolist(), packing.LENGTHS)
        assert (offset + sizes <= capacity).all()


def test_packing_beats_any_single_length():
    rnd = random.Random(7)
    sizes = np.array([min(8_192, int(rnd.lognormvariate(5.5, 1.2)) + 1) for _ in range(3_000)])
    where, _, capacity = packing.pack_sizes(sizes)
    ours = sum(packing.bin_cost(c) for c in dict(zip(where, capacity, strict=True)).values())
    where, _, capacity = packing.pack_sizes(sizes, (8_192,))
    assert ours < sum(packing.bin_cost(c) for c in dict(zip(where, capacity, strict=True)).values())


def test_packing_and_mixing_do_not_depend_on_partitions(spark, monkeypatch):
    monkeypatch.setattr(packing, "SHARD_ITEMS", 100)
    monkeypatch.setattr(mixing, "GROUP_ROWS", 60)
    rnd = random.Random(9)
    rows = [(None if k % 3 == 0 else k % 400, "w " * (4 if k % 3 == 0 else rnd.randint(0, 900)), rnd.choice(["a", "b", None])) for k in range(900)]
    frame = spark.createDataFrame(rows, "doc_id long, text string, source string")
    for run in (packing.pack, mixing.balance):
        one, two = (sorted(run(frame.repartition(n)).collect(), key=str) for n in (1, 13))
        assert one == two and len(one) >= 900


def test_numbers_of_many_equal_rows(spark, monkeypatch, tmp_path):
    from neardup.llm import ordinals
    from neardup.operators.scratch import Scratch

    monkeypatch.setattr(ordinals, "RUN", 7)
    frame = spark.createDataFrame([(None, 1)] * 50 + [(3, 1)] * 7 + [(4, 2)], "a int, b int")
    got = ordinals.numbered(ordinals.counted(frame, Scratch(spark, "t"))).collect()
    assert sorted((r.a or 0, r.b, r.ordinal) for r in got) == sorted([(0, 1, k) for k in range(50)] + [(3, 1, k) for k in range(7)] + [(4, 2, 0)])


def test_rates_are_the_entropy_optimum(spark):
    """Rates against the dual solved by bisection, document by document."""
    rnd = random.Random(10)
    rows = [(k, "w " * max(0, int(rnd.lognormvariate(3, 1))), "abc"[min(2, k // 300)]) for k in range(700)]
    got = mixing.balance(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()
    for name in "abc":
        mine = [r for r in got if r.source == name]
        size, target = np.array([r.size for r in mine], float), mine[0].target
        scale = (size**2).sum() / size.sum()
        if target >= 3 * size.sum() - 1e-6:
            assert all(r.rate == 3 for r in mine)
            continue
        lo, hi = -1e3, 1e3
        for _ in range(200):
            lam = (lo + hi) / 2
            mass = (size * np.minimum(3, np.exp(np.minimum(50, lam * size / scale)))).sum()
            lo, hi = (lam, hi) if mass < target else (lo, lam)
        want = np.minimum(3, np.exp(np.minimum(50, lam * size / scale)))
        assert np.abs(np.array([r.rate for r in mine]) - want).max() < 2e-6
        assert len({r.rate for r in mine}) > 5  # documents of a source differ by their tokens
        assert abs(sum(r.taken for r in mine) - target) <= 0.02 * target


def test_dictionary_sample_is_spread_over_the_table(spark, monkeypatch):
    monkeypatch.setattr(warc, "SAMPLE_RECORDS", 100)
    seen = []
    monkeypatch.setattr(warc, "train_dictionary", lambda samples: seen.extend(samples) or b"")
    pages = spark.createDataFrame([(k, f"http://site{k // 1_000}.org/{k}", "x") for k in range(4_000)], "page_id long, url string, html string").coalesce(1)
    warc.archive_pages(pages)
    assert 50 < len(seen) <= 100 and all(sum(b"site%d.org" % k in x for x in seen) >= 8 for k in range(4))
