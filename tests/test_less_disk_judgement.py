"""Word counts are taken of the judged pages only, which are picked by ids sent to the texts."""

from __future__ import annotations

from pyspark.sql import functions as F

from neardup.plans import metrics


def test_words_of_judged_pages_alone(spark):
    pages = spark.createDataFrame([(1, ["a", "b", "b"]), (2, ["a", "b", "c"]), (3, ["x"]), (4, ["x", "y"])], "page_id long, tokens array<string>")
    pairs = spark.createDataFrame([(1, 2), (3, 2)], "page_id long, w long")
    set_to = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        found = metrics.word_similarity(pairs, pages, "page_id", "w")
        assert "BroadcastHashJoin" in found._jdf.queryExecution().sparkPlan().toString()
        got = {(r.page_id, r.w): r.s for r in found.select("page_id", "w", F.round("word_sim", 6).alias("s")).collect()}
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", set_to)
    assert got == {(1, 2): 0.5, (3, 2): 0.0}
