from collections import Counter, defaultdict

import corpus_pipeline
import numpy as np
import xxhash
from pyspark.sql import functions as F
from test_warc_urls_mixing_packing import slow_pack

from neardup.llm import mixing, packing, toxicity

STAGES = dict(corpus_pipeline.STAGES)


def words(text):
    return [w for w in (text or "").translate({c: " " for c in range(9, 14)}).split(" ") if w]


def slow_fingerprint(text):
    fold = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    w = words((text or "").translate(fold))
    grams = [" ".join(w[i : i + 4]) for i in range(max(1, len(w) - 3))] if w else []
    hashes = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def slow_copies(rows):
    """rows: (id, size, source, turn). Copies by the dual of each source solved by bisection, then error diffusion."""
    by = defaultdict(list)
    for r in rows:
        by[r[2]].append(r)
    total, size = sum(r[1] for r in rows), {s: sum(r[1] for r in g) for s, g in by.items()}
    order = sorted((s for s in by if s is not None), key=str) + [s for s in by if s is None]
    weight = {s: k % 3 + 1 for k, s in enumerate(order)}
    stopped, target = set(), {}
    while True:
        left = total - sum(3 * size[s] for s in stopped)
        unit = left / max(1, sum(weight[s] for s in by if s not in stopped))
        more = {s for s in by if s not in stopped and 3 * size[s] < unit * weight[s]}
        if not more:
            break
        stopped |= more
    for s in by:
        target[s] = 3 * size[s] if s in stopped else unit * weight[s]
    out = {}
    for s, group in by.items():
        n = np.array([r[1] for r in group], float)
        scale, lo, hi = (n**2).sum() / max(n.sum(), 1), -1e4, 1e4
        for _ in range(300):
            lam = (lo + hi) / 2
            lo, hi = (lam, hi) if (n * np.minimum(3, np.exp(np.minimum(9, lam * n / max(scale, 1))))).sum() < target[s] else (lo, lam)
        owed = 0
        for d, k, _, turn in sorted(group, key=lambda r: (-r[1], r[3], r[0])):
            rate = 1 if not k else 3 if s in stopped else 0 if not target[s] else min(3, np.exp(min(9, lam * k / scale)))
            units = round(rate * 10**6)
            copies, owed = units // 10**6, owed + k * (units % 10**6)
            if k and units % 10**6 and 2 * owed >= k * 10**6:
                copies, owed = copies + 1, owed - k * 10**6
            out[d] = copies
    return out


def test_stages_match_brute_force(spark, sf_dir, tmp_path):
    """Every stage on its own input against a slow version: scores by the scoring operator, pairs by all pairs, texts piece by piece."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, sf_dir)
        if name != "packing":
            assert out.dtypes == docs.dtypes
        out.write.parquet(f"{tmp_path}/{k}")
        out = spark.read.parquet(f"{tmp_path}/{k}")
        before, after = docs.collect(), out.collect()
        was = {r.doc_id: r for r in before}
        if name == "toxicity":
            bad = {r.doc_id for r in toxicity.score(docs, labels).where("score >= 0.5").collect()}
            assert sorted(after) == sorted(r for r in before if r.doc_id not in bad) and len(after) > 190
        if name == "near_duplicates":
            fps = {d: slow_fingerprint(r.text) for d, r in was.items()}
            root = {}
            for d in sorted(fps):
                if d not in root:
                    todo = [d]
                    while todo:
                        x = todo.pop()
                        root[x] = d
                        todo += [y for y in fps if y not in root and y not in todo and (fps[x] ^ fps[y]).bit_count() <= 4]
            assert sorted(after) == sorted(was[d] for d in set(root.values())) and len(after) < len(before)
        if name == "personal_data":
            assert len(after) == len(before)
            for r in after:
                old = was[r.doc_id]
                assert (r.lang, r.source) == (old.lang, old.source) and r.n_chars == (old.n_chars if r.text == old.text else len(r.text))
                if r.text != old.text:
                    assert len(words(r.text)) == len(words(old.text))
                    new = [(a, b) for a, b in zip(words(old.text), words(r.text), strict=True) if a != b]
                    assert new and all(any(c.isdigit() or c == "@" for c in a) for a, _ in new)
        if name == "source_mix":
            turns = {r.doc_id: r.t for r in docs.select("doc_id", "text", mixing.word_count(F.col("text")).alias("n")).select("doc_id", F.xxhash64(F.lit(17), "doc_id", "n", F.lit(0).cast("long")).alias("t")).collect()}
            want = slow_copies([(r.doc_id, len(words(r.text)), r.source, turns[r.doc_id]) for r in before])
            assert Counter(r.doc_id for r in after) == Counter({d: n for d, n in want.items() if n})
            assert all(r == was[r.doc_id] for r in after)
        if name == "packing":
            sizes = [len(words(r.text)) for r in before]
            pieces = [min(8192, n - at) for n in sizes for at in range(0, n, 8192)]
            bins = defaultdict(list)
            for r in after:
                if r.size:
                    bins[r.bin, r.capacity].append(r.size)
            assert sorted((c, sum(x)) for (_, c), x in bins.items()) == slow_pack(pieces, packing.LENGTHS)
        docs = out


def test_odd_rows(spark, sf_dir, tmp_path):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").limit(60)
    extra = spark.createDataFrame([(9_000, None, "en", "src1", 0), (9_001, "", None, None, None), (9_002, "same text twice over here", "en", "src1", 1), (9_003, "same text twice over here", "en", "src1", 1), (9_003, "same text twice over here", "en", "src1", 1), (None, "no id at all", "en", None, 1)], docs.schema)
    docs = docs.unionByName(extra)
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{tmp_path}/{k}")
        out = spark.read.parquet(f"{tmp_path}/{k}")
        ids = [r[0] for r in out.select("doc_id").collect()]
        if name == "near_duplicates":
            assert len(ids) == len(set(ids)) < docs.count() and not {9_003} & set(ids) and None in ids
        if name == "personal_data":
            assert len(ids) == docs.count() and not out.where("text LIKE '%@mail%.example.com%'").count()
        if name == "source_mix":
            assert max(Counter(ids).values()) <= 3
        docs = out


def test_clashing_names_stay(spark, sf_dir):
    """Columns with the names that stages use inside come through with their values."""
    extra = ["rk", "copies", "copy", "n_entities", "toxic", "score", "component_id", "root", "fp", "node", "found", "map", "size", "target", "bin", "doc", "old", "id", "n"]
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").limit(80)
    for c in extra:
        docs = docs.withColumn(c, F.concat(F.lit(c), F.col("doc_id")))
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, sf_dir)
        if name == "packing":
            assert out.count() > 0
            break
        assert out.dtypes == docs.dtypes
        rows = out.collect()
        assert rows and all(r[c] == f"{c}{r.doc_id}" for r in rows for c in extra)


def test_empty(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, sf_dir)
        assert out.count() == 0
