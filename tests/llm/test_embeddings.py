import math
import random

import numpy as np

from neardup.llm import embeddings


def slow(rows):
    good = []
    for k, (_, v, label) in enumerate(rows):
        if label is None or v is None or any(x is None or math.isnan(x) or math.isinf(x) for x in v) or not any(v):
            continue
        n = math.sqrt(sum(x * x for x in v))
        good.append((k, [x / n for x in v], label))
    parent = list(range(len(rows)))
    links = [0] * len(rows)

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, (a, u, la) in enumerate(good):
        for b, v, lb in good[i + 1 :]:
            if la == lb and len(u) == len(v) and sum(x * y for x, y in zip(u, v, strict=True)) >= 0.93:
                links[a] += 1
                links[b] += 1
                parent[find(a)] = find(b)
    least = {}
    for k, (d, _, _) in enumerate(rows):
        r = find(k)
        least[r] = d if r not in least else min(least[r], d)
    return sorted((rows[k][0], links[k], least[find(k)], least[find(k)] == rows[k][0]) for k in range(len(rows)))


def cluster_rows(rnd, n):
    f32 = lambda x: float(__import__("numpy").float32(x))
    rows, centers = [], [[rnd.gauss(0, 1) for _ in range(16)] for _ in range(12)]
    for d in range(n):
        c = rnd.choice(centers)
        noise = rnd.choice([0.05, 0.05, 2.0])
        rows.append((d, [f32(x + rnd.gauss(0, noise)) for x in c], rnd.randint(0, 1)))
    rows += [(n + k, rows[0][1], rows[0][2]) for k in range(5)]
    return rows


def run(spark, rows):
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    return sorted((r.vec_id, r.n_links, r.component_id, r.kept) for r in embeddings.near_duplicates(frame).collect())


def test_clusters_match_brute_force(spark, monkeypatch):
    monkeypatch.setattr(embeddings, "BLOCK", 20)
    monkeypatch.setattr(embeddings, "CELL_ROWS", 40)
    monkeypatch.setattr(embeddings, "TARGET_RECALL", 1.0)
    rows = cluster_rows(random.Random(4), 400)
    rows += [(900, None, 1), (901, [0.0] * 16, 1), (902, [float("nan")] * 16, 1), (903, [1.0] + [None] * 15, 1), (904, rows[0][1], None), (905, [float("inf")] + [0.0] * 15, 0)]
    got, want = run(spark, rows), slow(rows)
    found, true = sum(r[1] for r in got), sum(r[1] for r in want)
    assert true > 1000 and found >= 0.99 * true
    if found == true:
        assert got == want


def test_empty_and_alone(spark):
    assert run(spark, []) == []
    assert run(spark, [(5, None, 1)]) == [(5, 0, 5, True)]
    assert run(spark, [(5, [1.0, 2.0], 1), (3, [2.0, 4.0], 1), (4, [2.0, 4.0], 2)]) == [(3, 1, 3, True), (4, 0, 4, True), (5, 1, 3, False)]


def rare_rows(n, pairs, dim=32, copies=0):
    """Vectors without near duplicates, but for a few pairs near the threshold, and near copies of one vector."""
    rng = np.random.default_rng(5)
    x = rng.normal(size=(n, dim))
    x /= np.sqrt((x**2).sum(1, keepdims=True))
    w = rng.normal(size=(pairs, dim))
    w -= (w * x[:pairs]).sum(1, keepdims=True) * x[:pairs]
    near = 0.935 * x[:pairs] + math.sqrt(1 - 0.935**2) * w / np.sqrt((w**2).sum(1, keepdims=True))
    tight = x[-1] + rng.normal(size=(copies, dim)) * 0.02
    return [(k, v.tolist(), 1) for k, v in enumerate(np.r_[x, near, tight])]


def links_of(spark, rows, cap):
    got = {d: k for d, k, _, _ in run(spark, rows)}
    return sum(got[d] > 0 for d in range(cap))


def test_rare_pairs_of_a_larger_table(spark, monkeypatch):
    monkeypatch.setattr(embeddings, "QUERY_ROWS", 40)
    monkeypatch.setattr(embeddings, "BLOCK", 100)
    monkeypatch.setattr(embeddings, "CELL_ROWS", 60)
    assert links_of(spark, rare_rows(3_000, 16), 16) == 16


def test_pairs_beside_a_cluster_and_above_most_visits(spark, monkeypatch):
    for name, value in (("QUERY_ROWS", 400), ("BLOCK", 300), ("CELL_ROWS", 30), ("EXACT_BLOCKS", 1), ("MOST_VISITS", 4)):
        monkeypatch.setattr(embeddings, name, value)
    rows = rare_rows(2_000, 24, copies=1_000)
    assert links_of(spark, rows, 24) == 24


def test_few_rows_of_a_label_miss_nothing(spark, monkeypatch):
    monkeypatch.setattr(embeddings, "visits_assumed", lambda *_: 1)
    monkeypatch.setattr(embeddings, "visits_needed", lambda *_: 1)
    assert links_of(spark, rare_rows(1_500, 20), 20) == 20


def test_true_partners_weigh_by_home_cell(spark):
    grid = embeddings.Grid(np.eye(4)[:3], np.eye(4)[:3])
    unit = np.array([[1, 0, 0, 0, 1, 0, 0, 0]] * 30 + [[0.8, 0.6, 0, 0, 0, 0, 1, 0]], float) / math.sqrt(2)
    near = np.array([[0.6, 0.8, 0, 0, 0, 0, 1, 0]]) / math.sqrt(2)
    vectors = np.r_[unit, near]
    nodes = spark.createDataFrame([(k, 1, v.tolist()) for k, v in enumerate(vectors)], "node long, label int, v array<double>")
    queries = [{"node": k, "label": 1, "v": v.tolist()} for k, v in enumerate(unit)]
    assert embeddings.visits_needed(nodes, queries, grid, 8, 0.93, 0.995) >= 2


def test_lengths_meet_only_their_own(spark):
    rng = np.random.default_rng(9)
    rows, k = [], 0
    for dim, n in ((8, 60), (5, 30), (1, 4), (2, 6)):
        base = rng.normal(size=(n, dim))
        for v in np.r_[base, base + 0.02 * rng.normal(size=base.shape)]:
            rows.append((k, v.tolist(), 1))
            k += 1
    unit = [np.array(v) / np.linalg.norm(v) for _, v, _ in rows]
    want = {d: sum(e != d and len(a) == len(b) and a @ b >= 0.93 for e, b in enumerate(unit)) for d, a in enumerate(unit)}
    assert {d: n for d, n, _, _ in run(spark, rows)} == want


def test_recall_of_the_index(spark, monkeypatch):
    for name, value in (("BLOCK", 100), ("CELL_ROWS", 40), ("EXACT_BLOCKS", 1), ("MOST_VISITS", 10**6)):
        monkeypatch.setattr(embeddings, name, value)
    rows = spark.createDataFrame([(k, v, label, 0.0, 1) for k, v, label in rare_rows(2_000, 200)], "vec_id long, embedding array<float>, label int, n double, lk int")
    got = embeddings.measured_recall(rows, queries=1_000).first()
    assert got.n_true > 50 and got.recall >= 0.99
    assert embeddings.measured_recall(rows.limit(0)).first().recall is None
