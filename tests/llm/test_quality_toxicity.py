import re

import numpy as np
import pytest

from neardup.llm import boosting, quality, toxicity
from neardup.llm.queries import QUERIES


def slow_base(text):
    text = text or ""
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    seen, dup = set(), 0
    for line in text.split("\n"):
        if re.search(r"[^\x20\x09-\x0D]", line):
            dup += line in seen
            seen.add(line)
    windows = [tuple(words[i : i + 8]) for i in range(len(words) - 7)]
    often = {w for w in windows if windows.count(w) > 1} if len(windows) < 3000 else {w for w, n in __import__("collections").Counter(windows).items() if n > 1}
    cover = [False] * len(words)
    for i, w in enumerate(windows):
        if w in often:
            cover[i : i + 8] = [True] * 8
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), dup, sum(cover)


def test_base_measures_match_brute_force(spark, sf_dir):
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    rows = QUERIES["op1_quality"](spark, sf_dir).collect()
    assert len(rows) == len(texts)
    for r in rows:
        want = slow_base(texts[r.doc_id])
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == want
        assert r.base_failed == (want[0] < 20 or 100 * want[4] > 30 * want[0])
        assert not (r.kept and r.base_failed)
    assert sum(r.kept for r in rows) > len(rows) / 2


ODD = [(1, None), (2, ""), (3, " \t\n\x0b"), (4, "a b c d e f g h " * 40), (5, "x\n\nx\ny x\nx"), (6, "é ü # $ <b> | 漢字 \n" * 3), (6, "é ü # $ <b> | 漢字 \n" * 3), (None, "w " * 30_000)]


def test_odd_rows(spark):
    docs = spark.createDataFrame([(d, t, True, 1.0) for d, t in ODD], "doc_id long, text string, trusted boolean, score double")
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    got = sorted(((r.doc_id or 0, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in quality.judge(docs, none).collect()))
    assert got == sorted((d or 0, *slow_base(t)) for d, t in ODD)
    assert quality.judge(docs.limit(0), none).count() == 0
    scores = [r.score for r in toxicity.score(docs, none).collect()]
    assert scores == [0.0] * len(ODD)


def test_ratio_prefers_target_words(spark):
    good, junk = "alpha beta gamma delta " * 10, "zork blip quux fnord " * 10
    docs = spark.createDataFrame([(k, (good if k % 2 else junk) + f"n{k}") for k in range(80)], "doc_id long, text string")
    labels = spark.createDataFrame([(k, k % 2, 0) for k in range(40)], "doc_id long, quality int, toxic int")
    score = {r.doc_id: r.score for r in quality.judge(docs, labels, z=2.0).collect()}
    assert min(score[k] for k in range(81) if k in score and k % 2) > max(score[k] for k in score if not k % 2)


def test_cut_rejects_bad_and_keeps_good():
    good, bad = np.linspace(0.5, 1, 100), np.linspace(-1, 0.45, 40)
    assert 0.45 < quality.cut_of(good, bad) <= good[2]
    assert quality.cut_of(good, np.array([])) == pytest.approx(good.mean() - 4 * good.std())
    assert quality.cut_of(np.array([]), bad) is None
    mixed = quality.cut_of(good, np.linspace(0.4, 2, 50))
    assert (good < mixed).sum() <= 2
    assert quality.cut_of(np.array([0.2]), np.array([0.9])) <= 0.2


def test_verdict_of_labelled_documents(spark):
    sf_dir = "/root/testdata/sf0.01"
    rows = {r.doc_id: r for r in QUERIES["op1_quality"](spark, sf_dir).collect()}
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").where("quality IS NOT NULL").collect()
    good, bad = ([rows[r.doc_id].kept for r in labels if r.quality == q and r.doc_id in rows] for q in (1, 0))
    print(sum(good), len(good), sum(bad), len(bad))
    assert sum(good) >= 0.95 * len(good) and sum(bad) <= 0.2 * len(bad)


def test_scores_match_brute_force(spark):
    """Scores and verdicts against dictionaries of words and pairs, in as many bins as words."""
    sf_dir = "/root/testdata/sf0.001"
    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    rows = {r.doc_id: r for r in QUERIES["op1_quality"](spark, sf_dir).collect()}
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    role = quality.F.pmod(quality.F.xxhash64("doc_id", quality.F.lit(5)), quality.F.lit(4)) == 0
    good = {r.doc_id: r.held for r in quality.labelled_ids(labels, 1, 10**6).withColumn("held", role).collect()}
    bad = {r.doc_id for r in quality.labelled_ids(labels, 0, 10**6).collect()}

    def bins(text):
        data = np.frombuffer(text.encode(), np.uint8)
        out = {}
        for w in re.findall(r"[^\x20\x09-\x0D]+", text):
            if w not in cache:
                raw = np.frombuffer(w.encode(), np.uint8)
                cache[w] = int(quality.Rolling(quality.ASCII_FOLD[raw]).of(np.array([0]), np.array([len(raw)]))[0])
            out.setdefault("h", []).append(cache[w])
        del data
        h = np.array(out.get("h", []), np.uint64)
        return [int(x) >> 48 for x in h] + [int(x) >> 48 for x in quality.mix(h[:-1] * np.uint64(3) + h[1:])]

    cache, raw, target = {}, np.zeros(quality.BINS), np.zeros(quality.BINS)
    grams = {d: bins(t) for d, t in texts.items()}
    for d, g in grams.items():
        np.add.at(raw, g, 1)
        if d in good and not good[d]:
            np.add.at(target, g, 1)
    p = (raw + 1) / (raw.sum() + quality.BINS)
    ratio = np.log((target + quality.SMOOTHING * p) / (target.sum() + quality.SMOOTHING)) - np.log(p)
    score = {d: float(np.mean(ratio[g])) if g else None for d, g in grams.items()}
    for d in texts:
        assert (rows[d].score is None) == (score[d] is None) and (score[d] is None or abs(rows[d].score - score[d]) < 1e-9)
    passed = {d for d in texts if not rows[d].base_failed}
    cut = quality.cut_of(np.array([rows[d].score for d in passed if good.get(d)]), np.array([rows[d].score for d in passed & bad]))
    assert {d for d in texts if rows[d].kept} == {d for d in passed if cut is None or rows[d].score >= cut}


def test_all_labelled_rows_count(spark, monkeypatch):
    """45,000 labelled documents: every one of them goes into the target counts or the cut, broadcast or not."""
    n, words = 45_000, 24
    shape = "doc_id, concat_ws(' ', transform(sequence(1, {0}), i -> concat('w', pmod(hash(doc_id, i), IF(doc_id % 2 = 0, 300, 400))))) AS text"
    docs = spark.range(n).withColumnRenamed("id", "doc_id").selectExpr(*[x.strip() for x in shape.format(words).split(",", 1)])
    labels = docs.selectExpr("doc_id", "CAST(doc_id % 2 = 0 AS int) AS quality", "0 AS toxic")
    counted, cuts, bin_counts, cut_over = [], [], quality.bin_counts, quality.cut_over

    def seen(flagged):
        counted.append(bin_counts(flagged).toPandas())
        return spark.createDataFrame(counted[-1])

    def cut(scored, **how):
        cuts.append({r["role"]: r["count"] for r in scored.groupBy("role").count().collect()})
        return cut_over(scored, **how)

    monkeypatch.setattr(quality, "bin_counts", seen)
    monkeypatch.setattr(quality, "cut_over", cut)
    rows = {r.doc_id: r for r in quality.judge(docs, labels).collect()}
    good = labels.where("quality = 1").withColumn("held", quality.F.pmod(quality.F.xxhash64("doc_id", quality.F.lit(5)), quality.F.lit(4)) == 0).collect()
    held = [r.doc_id for r in good if r.held and not rows[r.doc_id].base_failed]
    bad = [d for d in rows if d % 2 and not rows[d].base_failed]
    assert counted[0]["target"].sum() == sum(not r.held for r in good) * (2 * words - 1)
    assert cuts[0] == {"held back": len(held), "bad": len(bad)} and len(bad) > 20_000
    want = quality.cut_of(np.array([rows[d].score for d in held]), np.array([rows[d].score for d in bad]))
    assert all(r.kept == (not r.base_failed and r.score >= want) for r in rows.values())
    monkeypatch.setattr(quality, "BROADCAST_IDS", 10)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        assert {r.doc_id: r for r in quality.judge(docs, labels).collect()} == rows
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_cut_over_a_table_equals_cut_of_arrays(spark, monkeypatch):
    monkeypatch.setattr(quality, "SCORE_BINS", 5)
    rng = np.random.default_rng(4)
    spread = np.r_[rng.normal(size=300), [0.25] * 40, 1e-12, 2e-12, -7.0, 900.0]
    for rank in (0, 1, 5, 150, 200, 342, 343):
        assert quality.at_rank(spark.createDataFrame([(float(x),) for x in spread], "score double"), rank) == np.sort(spread)[rank]
    for good, bad in ((spread, rng.normal(-1, 1, 200)), (spread, []), ([0.1], []), ([0.1] * 7, []), ([], [1.0]), ([0.2], [0.9]), ([0.5, 0.6], [0.1]), ([], [])):
        rows = [("held back", float(x)) for x in good] + [("bad", float(x)) for x in bad]
        got = quality.cut_over(spark.createDataFrame(rows, "role string, score double"))
        want = quality.cut_of(np.array(good), np.array(bad))
        assert got == want if want is None or len(bad) else got == pytest.approx(want, rel=1e-9)
        assert len(set(good)) != 1 or got <= good[0]


def test_toxicity_takes_any_id(spark):
    docs = spark.createDataFrame([(f"id{k}", "you idiot " * (k % 3) + f"plain words {k}", 1) for k in range(60)], "doc_id string, text string, toxic int")
    labels = spark.createDataFrame([(f"id{k}", 1, int(k % 3 > 0)) for k in range(60)], "doc_id string, quality int, toxic int")
    got = {r.doc_id: r.predicted for r in toxicity.score(docs, labels).collect()}
    assert len(got) == 60 and sum(got[f"id{k}"] == (k % 3 > 0) for k in range(60)) > 50
    kept = toxicity.drop_toxic(docs, labels)
    assert kept.dtypes == docs.dtypes and 10 < kept.count() < 40


def test_toxicity_held_out(spark):
    sf_dir = "/root/testdata/sf0.1"
    got = {r.doc_id: r for r in QUERIES["op8_toxicity"](spark, sf_dir).collect()}
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").collect()}
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{sf_dir}/labels.parquet").collect()}
    held = [d for d in labels if got[d].held_out]
    assert len(held) > 500 and all(0 <= got[d].score <= 1 and got[d].predicted == (got[d].score >= 0.5) for d in got)
    clean = [d for d in held if not labels[d]]
    assert sum(got[d].predicted for d in clean) / len(clean) < 0.01
    plain = re.compile("idiot|moron|stupid|trash|scum|loser|clown|pathetic|worthless|disgusting")
    worded = [d for d in held if labels[d] and plain.search(texts[d].lower())]
    assert len(worded) > 20 and sum(got[d].predicted for d in worded) / len(worded) > 0.9


def test_toxicity_held_out_of_all_languages(spark):
    sf_dir = "/root/testdata/sf0.1"
    got = {r.doc_id: r.predicted for r in QUERIES["op8_toxicity"](spark, sf_dir).where("held_out").collect()}
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{sf_dir}/labels.parquet").collect() if r.doc_id in got}
    toxic, clean = ([d for d in labels if labels[d] == k] for k in (1, 0))
    found, wrong = sum(got[d] for d in toxic), sum(got[d] for d in clean)
    print(found, len(toxic), wrong, len(clean))
    assert len(toxic) > 90 and found / len(toxic) > 0.75 and wrong / len(clean) < 0.01


def test_trees_and_isotonic():
    rng = np.random.default_rng(1)
    x = rng.normal(size=(3000, 4))
    y = ((x[:, 0] > 0.3) ^ (x[:, 1] > 0)).astype(float)
    trees = boosting.fit_trees(x[:2000], y[:2000])
    assert ((trees.margin(x[2000:]) > 0) == y[2000:]).mean() > 0.93
    knots = boosting.fit_isotonic(trees.margin(x[2000:]), y[2000:])
    assert (np.diff(knots[0]) > 0).all() and (np.diff(knots[1]) >= 0).all()


@pytest.mark.parametrize("text, hidden", [("you are an 1d10t today", 1), ("an idiot today", 0), ("i.d.i.o.t here", 1), ("nothing bad", 0)])
def test_obfuscation(text, hidden):
    data = np.frombuffer(text.encode(), np.uint8)
    x = toxicity.features(data, np.array([0, len(data)]), toxicity.Lexicon.build(np.zeros(0, np.uint64)))
    assert x[0, toxicity.FEATURES.index("hidden_hits")] == hidden
