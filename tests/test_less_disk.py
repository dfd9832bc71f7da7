"""Only shingles that can be met are sent to places."""

from __future__ import annotations

from neardup.operators import compare
from neardup.operators.scratch import Scratch


def test_met_again_keeps_what_pages_share(spark):
    rows = [(1, [1, 2, 3]), (2, [3, 4, 5]), (3, [6, 7]), (4, [5, 3])]
    cut = spark.createDataFrame([(None, i, 3, [1], p) for i, p in rows], "lang string, page_id long, n_shingles int, len_vec array<int>, prefix array<long>")
    scratch = Scratch(spark, "met")
    left = compare.met_again(scratch.cut(cut, "cut"), None, scratch)
    got = {r["page_id"]: sorted((x["at"], x["token"]) for x in r["prefix"]) for r in left.collect()}
    # Positions stay those of the whole prefix; page 3 shares nothing.
    assert got == {1: [(2, 3)], 2: [(0, 3), (2, 5)], 4: [(0, 5), (1, 3)]}
    assert sorted((r["page_id"], r["at"], r["token"]) for r in compare.resident_postings(left, None).collect()) == sorted((i, *x) for i, p in got.items() for x in p)
