import hashlib
import random
from collections import Counter

import numpy as np

from neardup.llm import suffix
from neardup.llm.queries import QUERIES


def slow(rows, length):
    """rows: (id, text) list; brute force over every window."""
    raws = [(d, (t or "").encode()) for d, t in rows]
    seen = Counter(raw[i : i + length] for _, raw in raws for i in range(len(raw) - length + 1))
    out = []
    for d, raw in raws:
        cover = bytearray(len(raw))
        for i in range(len(raw) - length + 1):
            if seen[raw[i : i + length]] > 1:
                cover[i : i + length] = b"\x01" * length
        spans = sum(1 for i, c in enumerate(cover) if c and (i == 0 or not cover[i - 1]))
        kept = bytes(b for b, c in zip(raw, cover, strict=True) if not c)
        out.append((d, len(raw), sum(cover), spans, hashlib.sha256(kept).hexdigest()))
    return Counter(out)


def as_counter(df):
    return Counter((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in df.collect())


def test_query_matches_brute_force(spark, sf_dir):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").collect()]
    got = as_counter(QUERIES["op6_suffix"](spark, sf_dir))
    assert got == slow(rows, 400)
    assert sum(r[2] for r in got) > 0


def test_small_windows_random_texts(spark):
    rnd = random.Random(1)
    passages = ["".join(rnd.choice("abcé \n") for _ in range(60)) for _ in range(6)]
    rows = []
    for d in range(60):
        text = "".join(rnd.choice([*passages, "".join(rnd.choice("xyzü ") for _ in range(rnd.randint(0, 50)))]) for _ in range(rnd.randint(0, 6)))
        rows.append((d, text))
    rows += [(70, None), (71, ""), (72, "a" * 200), (73, "ab" * 90), (74, "short"), (74, "short"), (75, "q" * 39), (76, passages[0]), (76, passages[0]), (None, passages[1] + "!")]
    frame = spark.createDataFrame([(d, t, 1, 2) for d, t in rows], "doc_id long, text string, rk int, pos int")
    assert as_counter(suffix.remove_repeats(frame, length=40, gram=16, batches=3)) == slow(rows, 40)


def test_empty(spark):
    assert suffix.remove_repeats(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_family_levels_double(spark, tmp_path):
    family = suffix.SuffixFamily(spark, str(tmp_path / "f"), length=12, gram=4)
    shared, sizes = "shared passage of some bytes", []
    for b in range(5):
        own = hashlib.sha256(str(b).encode()).hexdigest()
        family.extend(spark.createDataFrame([(b, shared + own)], "rk long, text string"))
        sizes.append(family.sizes)
    assert sizes == [[1], [1, 1], [2, 1], [2, 1, 1], [4, 1]]
    level = family.level(0).collect()
    heads = [bytes(r.head) for r in level]
    assert heads == sorted(set(heads))
    for a, r in zip(heads, level[1:], strict=False):
        assert r.lcp == next(i for i in range(5) if i == 4 or a[i] != r.head[i])
    repeated = {bytes(r.head) for r in family.repeats().collect()}
    assert repeated == {h for h, r in zip(heads, level, strict=True) if r.n > 1} and repeated


def test_family_stays_between_runs(spark, tmp_path):
    rnd = random.Random(5)
    passages = ["".join(rnd.choice("abcdefg") for _ in range(70)) for _ in range(5)]
    rows = [(d, "".join(rnd.choice([*passages, "".join(rnd.choice("xyz") for _ in range(rnd.randint(0, 40)))]) for _ in range(rnd.randint(0, 4)))) for d in range(50)]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    where = str(tmp_path / "family")
    for part in ("doc_id < 20", "doc_id >= 20 AND doc_id < 35", "doc_id >= 35"):
        family = suffix.SuffixFamily(spark, where, 40, 16)  # opened anew for each batch
        family.extend(suffix.with_texts(frame).where(part).select("rk", "text"))
    assert as_counter(suffix.remove_repeats(frame, family=suffix.SuffixFamily(spark, where, 40, 16))) == slow(rows, 40)


def test_equal_hashes_are_told_apart_by_bytes(monkeypatch):
    rnd = np.random.default_rng(3)
    core = rnd.integers(0, 256, (6, 16)).astype(np.uint8)
    core[3], core[5] = core[0], core[0]
    around = np.repeat(rnd.integers(97, 100, (1, 62)), 6, 0).astype(np.uint8)
    around[5, 40] += 1
    row, i = np.repeat(np.arange(6), 4), np.tile([0, 5, 12, 31], 6)

    def groups():
        order, new = suffix.equal_windows(core, around, row, i)
        return sorted(tuple(sorted((int(row[k]), int(i[k])) for k in part)) for part in np.split(order, np.flatnonzero(new)[1:]))

    right = groups()
    assert ((0, 31), (3, 31)) in right and ((0, 5), (3, 5), (5, 5)) in right
    monkeypatch.setattr(suffix, "_window_keys", lambda c, a: np.zeros((len(c), suffix.BLOCK), np.uint64))
    assert groups() == right


def test_kept_text_and_clashing_columns(spark):
    twice = "".join(random.Random(8).choice("abcdef") for _ in range(60))
    rows = [(1, "é" + twice + "end", "x", 1, 2), (2, twice, "y", 3, 4), (3, "clean", None, 5, 6), (4, None, None, 7, 8)]
    frame = spark.createDataFrame(rows, "doc_id long, text string, rk string, runs int, w_rk int")
    got = {r.doc_id: r.text for r in suffix.remove_repeats(frame, length=40, gram=16).collect()}
    assert got == {1: "éend", 2: "", 3: "clean", 4: ""}


def test_hot_cores_take_the_hashed_way(spark, monkeypatch):
    rnd = random.Random(2)
    line = "".join(rnd.choice("abcdefgh") for _ in range(55))
    rows = [(d, "".join(rnd.choice("xyz") for _ in range(rnd.randint(0, 30))) + line + "".join(rnd.choice("xyz") for _ in range(rnd.randint(0, 30)))) for d in range(40)]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    monkeypatch.setattr(suffix, "HOT_SEGMENTS", 3)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "5")
    try:
        got = as_counter(suffix.remove_repeats(frame, length=40, gram=16, batches=2))
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert got == slow(rows, 40)
