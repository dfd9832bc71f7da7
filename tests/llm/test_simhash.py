import random

import xxhash

from neardup.llm import simhash
from neardup.llm.queries import QUERIES


def slow_fingerprint(text):
    import re

    text = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    if not words:
        return 0
    shingles = [" ".join(words[i : i + 4]) for i in range(len(words) - 3)] if len(words) >= 4 else [" ".join(words)]
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def slow_components(fp):
    """{id: smallest linked id} by comparing all pairs of distinct fingerprints."""
    least, values = {}, sorted(set(fp.values()))
    parent = {v: v for v in values}

    def find(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for i, a in enumerate(values):
        for b in values[i + 1 :]:
            if (a ^ b).bit_count() <= 4:
                parent[find(a)] = find(b)
    for d, v in fp.items():
        r = find(v)
        least[r] = min(least.get(r, d), d)
    return {d: least[find(v)] for d, v in fp.items()}


def test_query_matches_brute_force(spark, sf_dir):
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    fp = {d: slow_fingerprint(t) for d, t in docs.items()}
    want = slow_components(fp)
    got = QUERIES["op5_simhash"](spark, sf_dir).collect()
    assert {(r.doc_id, r.fingerprint, r.component_id) for r in got} == {(d, f"{fp[d]:016x}", want[d]) for d in docs}


def test_odd_rows(spark):
    rows = [(1, None, 1), (2, "", 2), (3, " \t\n", 3), (4, "One", 4), (5, "one", 5), (6, "a b c", 6), (7, "a  b\tC", 7), (7, "a b c", 7), (8, "é " * 900, 8)]
    frame = spark.createDataFrame(rows, "doc_id long, text string, fp long")
    got = sorted((r.doc_id, r.fingerprint, r.component_id) for r in simhash.near_duplicates(frame).collect())
    fp = {d: slow_fingerprint(t) for d, t, _ in rows}
    want = slow_components(fp)
    assert got == sorted((d, f"{fp[d]:016x}", want[d]) for d, _, _ in rows)
    assert simhash.near_duplicates(frame.limit(0)).count() == 0


def links_of(spark, values, list_rows=None):
    from neardup.operators.scratch import Scratch

    signed = [v - (1 << 64) if v >> 63 else v for v in values]
    edges = simhash.link_fingerprints(spark.createDataFrame([(v,) for v in signed], "fp long"), Scratch(spark, "t")).collect()
    return {(r.a & (1 << 64) - 1, r.b & (1 << 64) - 1) for r in edges}


def test_dense_cluster_and_far_points(spark):
    rnd = random.Random(3)
    center = rnd.getrandbits(64)
    values = {center}
    while len(values) < 150:
        v = center
        for b in rnd.sample(range(64), rnd.randint(1, 5)):
            v ^= 1 << b
        values.add(v)
    values |= {rnd.getrandbits(64) for _ in range(100)}
    edges = links_of(spark, values)
    assert all((a ^ b).bit_count() <= 4 for a, b in edges)
    parent = {v: v for v in values}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        parent[find(a)] = find(b)
    want = slow_components({v: v for v in values})
    for a in values:
        for b in values:
            assert (find(a) == find(b)) == (want[a] == want[b])


def test_over_long_lists_are_exact(spark, monkeypatch):
    import pyarrow as pa

    rnd = random.Random(5)
    fps = sorted({rnd.getrandbits(10) | 0xAB << 56 for _ in range(400)})
    key = 19 << 24 | 0xAB
    rows = spark.createDataFrame([(key, v - (1 << 64)) for v in fps], "key long, fp long")
    edges = {(r.a & (1 << 64) - 1, r.b & (1 << 64) - 1) for r in simhash._neighbourhood_edges(rows).collect()}
    assert edges and all((a ^ b).bit_count() <= 4 for a, b in edges)
    monkeypatch.setattr(simhash, "LIST_ROWS", 50)
    batch = pa.RecordBatch.from_arrays([pa.array([key] * len(fps)), pa.array([v - (1 << 64) for v in fps])], ["key", "fp"])
    out = list(simhash._postings_to_edges(iter([batch.slice(0, 100), batch.slice(100)])))
    assert sum(b.num_rows for b in out if b.column(0)[0].as_py() == 1) == len(fps)
