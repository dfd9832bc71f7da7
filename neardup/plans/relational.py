"""Surrounding relational operators, each as a query over the given tables with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from neardup.sources.tables import load


def _q(name: str, sql: str):
    """Registers a query with the SQL that gives the same rows."""
    def add(f):
        REGISTRY[name] = (f, sql)
        return f

    return add


REGISTRY: dict[str, tuple] = {}


@_q("rel_project_filter", """
SELECT l_orderkey, l_linenumber, l_quantity * l_extendedprice AS gross, CASE WHEN l_discount > 0.05 THEN 'high' ELSE 'low' END AS band
FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND l_tax IS NOT NULL""")
def project_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = load(spark, sf_dir, "lineitem")
    return li.where(F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("A", "R") & F.col("l_tax").isNotNull()).select(
        "l_orderkey", "l_linenumber", (F.col("l_quantity") * F.col("l_extendedprice")).alias("gross"), F.when(F.col("l_discount") > 0.05, "high").otherwise("low").alias("band")
    )


@_q("rel_like_filter", "SELECT doc_id, lang FROM documents WHERE text LIKE '%the%' AND regexp_matches(text, '[0-9]{4}') AND source IS NOT NULL")
def like_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = load(spark, sf_dir, "documents")
    return d.where(d.text.like("%the%") & d.text.rlike("[0-9]{4}") & d.source.isNotNull()).select("doc_id", "lang")


@_q("rel_inner_join", """
SELECT o_orderpriority, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1""")
def inner_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    o, li = load(spark, sf_dir, "orders"), load(spark, sf_dir, "lineitem")
    return o.join(li, o.o_orderkey == li.l_orderkey).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("quantity"))


@_q("rel_broadcast_join", "SELECT n_name, count(*) AS suppliers FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY 1")
def broadcast_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    s, n = load(spark, sf_dir, "supplier"), load(spark, sf_dir, "nation")
    return s.join(F.broadcast(n), s.s_nationkey == n.n_nationkey).groupBy("n_name").agg(F.count("*").alias("suppliers"))


@_q("rel_outer_join", """
SELECT coalesce(d.doc_id, l.doc_id) AS doc_id, d.doc_id IS NOT NULL AS has_doc, l.quality FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id""")
def outer_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    d, la = load(spark, sf_dir, "documents").select("doc_id", F.lit(True).alias("d")), load(spark, sf_dir, "labels")
    return d.join(la, "doc_id", "full").select("doc_id", F.col("d").isNotNull().alias("has_doc"), "quality")


@_q("rel_hash_join", "SELECT c_mktsegment, round(sum(o_totalprice), 2) AS total FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def hash_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    c, o = load(spark, sf_dir, "customer"), load(spark, sf_dir, "orders")
    return o.join(c.hint("shuffle_hash"), c.c_custkey == o.o_custkey).groupBy("c_mktsegment").agg(F.round(F.sum("o_totalprice"), 2).alias("total"))


@_q("rel_semi_join", "SELECT doc_id, source FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE toxic = 0)")
def semi_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "documents").join(load(spark, sf_dir, "labels").where("toxic = 0"), "doc_id", "left_semi").select("doc_id", "source")


@_q("rel_anti_join", "SELECT doc_id, source FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def anti_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "documents").join(load(spark, sf_dir, "labels"), "doc_id", "left_anti").select("doc_id", "source")


def range_join(left: DataFrame, right: DataFrame, key: str, width: int, id_col: str) -> DataFrame:
    """Ordered pairs of rows whose keys differ by ``width`` at most: buckets of that width and their neighbours."""
    bucket = F.floor(F.col(key) / (width + 1)).cast("long")
    a = left.select(F.col(id_col).alias("a_id"), F.col(key).alias("a_key"), F.explode(F.array(bucket - 1, bucket, bucket + 1)).alias("bucket"))
    b = right.select(F.col(id_col).alias("b_id"), F.col(key).alias("b_key"), bucket.alias("bucket"))
    return a.join(b, "bucket").where((F.col("a_id") < F.col("b_id")) & (F.abs(F.col("a_key") - F.col("b_key")) <= width)).drop("bucket")


@_q("rel_range_join", """
SELECT a.doc_id AS a_id, a.n_chars AS a_key, b.doc_id AS b_id, b.n_chars AS b_key
FROM documents a JOIN documents b ON a.doc_id < b.doc_id AND abs(a.n_chars - b.n_chars) <= 2""")
def range_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = load(spark, sf_dir, "documents")
    return range_join(d, d, "n_chars", 2, "doc_id")


@_q("rel_interval_join", """
WITH b(lo, hi, band) AS (VALUES (0, 500, 'short'), (500, 2000, 'medium'), (2000, 1000000000, 'long'))
SELECT band, count(*) AS n FROM documents JOIN b ON n_chars >= lo AND n_chars < hi GROUP BY 1""")
def interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    bands = spark.createDataFrame([(0, 500, "short"), (500, 2000, "medium"), (2000, 10**9, "long")], "lo long, hi long, band string")
    d = load(spark, sf_dir, "documents")
    return d.join(F.broadcast(bands), (d.n_chars >= bands.lo) & (d.n_chars < bands.hi)).groupBy("band").agg(F.count("*").alias("n"))


def as_of_join(facts: DataFrame, versions: DataFrame, key: str, fact_ts: str, version_ts: str, value: str) -> DataFrame:
    """For each fact the value of its key's latest version at or before it: union, then the last value seen."""
    f = facts.withColumn("__ts", F.col(fact_ts)).withColumn("__v", F.lit(None)).withColumn("__fact", F.lit(1))
    v = versions.select(key, F.col(version_ts).alias("__ts"), F.struct(F.col(value).alias("x")).alias("__v")).withColumn("__fact", F.lit(0))
    f = f.withColumn("__v", F.lit(None).cast(v.schema["__v"].dataType))
    w = Window.partitionBy(key).orderBy("__ts", "__fact").rowsBetween(Window.unboundedPreceding, 0)
    both = f.unionByName(v, allowMissingColumns=True).withColumn("__last", F.last("__v", True).over(w))
    return both.where("__fact = 1").select(*facts.columns, F.col("__last.x").alias(value))


@_q("rel_asof_join", """
SELECT c.event_id, c.user_id, v.event_id AS last_view
FROM (SELECT * FROM events WHERE event_type = 'click') c
ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'view' GROUP BY 1, 2) v ON c.user_id = v.user_id AND c.ts >= v.ts""")
def asof_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events")
    views = e.where("event_type = 'view'").groupBy("user_id", "ts").agg(F.max("event_id").alias("last_view"))
    return as_of_join(e.where("event_type = 'click'").select("event_id", "user_id", "ts"), views, "user_id", "ts", "ts", "last_view").drop("ts")


@_q("rel_cross_join", "SELECT a.r_name AS a_name, b.r_name AS b_name FROM region a CROSS JOIN region b")
def cross_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = load(spark, sf_dir, "region")  # five rows
    return r.select(F.col("r_name").alias("a_name")).crossJoin(r.select(F.col("r_name").alias("b_name")))


@_q("rel_self_join", """
SELECT a.c_custkey AS a_key, b.c_custkey AS b_key FROM customer a JOIN customer b
ON a.c_nationkey = b.c_nationkey AND a.c_mktsegment = b.c_mktsegment AND a.c_custkey < b.c_custkey AND a.c_custkey % 10 = b.c_custkey % 10""")
def self_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = load(spark, sf_dir, "customer").withColumn("m", F.col("c_custkey") % 10)
    a, b = c.alias("a"), c.alias("b")
    on = (F.col("a.c_nationkey") == F.col("b.c_nationkey")) & (F.col("a.c_mktsegment") == F.col("b.c_mktsegment")) & (F.col("a.m") == F.col("b.m")) & (F.col("a.c_custkey") < F.col("b.c_custkey"))
    return a.join(b, on).select(F.col("a.c_custkey").alias("a_key"), F.col("b.c_custkey").alias("b_key"))


@_q("rel_aggregate", """
SELECT l_returnflag, l_linestatus, count(*) AS n, count(DISTINCT l_suppkey) AS suppliers, CAST(sum(l_quantity) AS BIGINT) AS quantity,
       round(avg(l_extendedprice), 4) AS mean_price, round(stddev_pop(l_quantity), 6) AS sd_quantity, min_by(l_orderkey, l_extendedprice * 100000 + l_linenumber) AS cheapest
FROM lineitem GROUP BY 1, 2""")
def aggregate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(
        F.count("*").alias("n"), F.countDistinct("l_suppkey").alias("suppliers"), F.sum("l_quantity").cast("long").alias("quantity"), F.round(F.avg("l_extendedprice"), 4).alias("mean_price"),
        F.round(F.stddev_pop("l_quantity"), 6).alias("sd_quantity"), F.min_by("l_orderkey", F.col("l_extendedprice") * 100000 + F.col("l_linenumber")).alias("cheapest"),
    )


@_q("rel_histogram", "SELECT CAST(floor(n_chars / 500) AS BIGINT) AS bucket, count(*) AS n FROM documents GROUP BY 1")
def histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "documents").groupBy(F.floor(F.col("n_chars") / 500).alias("bucket")).agg(F.count("*").alias("n"))


@_q("rel_rollup", "SELECT lang, source, count(*) AS n, grouping(lang) * 2 + grouping(source) AS level FROM documents GROUP BY ROLLUP (lang, source)")
def rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "documents").rollup("lang", "source").agg(F.count("*").alias("n"), F.grouping_id().alias("level"))


@_q("rel_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@_q("rel_grouping_sets", "SELECT p_brand, p_size, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_brand), (p_size), ())")
def grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = load(spark, sf_dir, "part")
    return p.groupingSets([[p.p_brand], [p.p_size], []], p.p_brand, p.p_size).agg(F.count("*").alias("n"))


@_q("rel_window", """
SELECT event_id, row_number() OVER w AS rn, lag(event_id) OVER w AS prev_id, sum(CASE WHEN event_type = 'click' THEN 1 ELSE 0 END) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS clicks,
       ntile(4) OVER w AS quarter
FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)""")
def window(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    run = w.rowsBetween(Window.unboundedPreceding, 0)
    return load(spark, sf_dir, "events").select(
        "event_id", F.row_number().over(w).alias("rn"), F.lag("event_id").over(w).alias("prev_id"), F.sum(F.when(F.col("event_type") == "click", 1).otherwise(0)).over(run).alias("clicks"), F.ntile(4).over(w).alias("quarter")
    )


@_q("rel_rank", "SELECT p_partkey, rank() OVER w AS r, dense_rank() OVER w AS dr FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size)")
def rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("p_brand").orderBy("p_size")
    return load(spark, sf_dir, "part").select("p_partkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"))


@_q("rel_top_k", "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 20")
def top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "documents").select("doc_id", "n_chars").orderBy(F.col("n_chars").desc(), "doc_id").limit(20)


@_q("rel_top_k_per_group", """
SELECT source, doc_id, n_chars FROM (SELECT *, row_number() OVER (PARTITION BY source ORDER BY n_chars DESC, doc_id) AS rn FROM documents) WHERE rn <= 3""")
def top_k_per_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("source").orderBy(F.col("n_chars").desc(), "doc_id")
    return load(spark, sf_dir, "documents").select("source", "doc_id", "n_chars", F.row_number().over(w).alias("rn")).where("rn <= 3").drop("rn")


@_q("rel_set_ops", """
SELECT doc_id FROM ((SELECT doc_id FROM labels WHERE quality = 1) EXCEPT (SELECT doc_id FROM labels WHERE toxic = 1))
UNION ((SELECT doc_id FROM labels WHERE toxic = 1) INTERSECT (SELECT doc_id FROM documents WHERE lang = 'en'))""")
def set_ops(spark: SparkSession, sf_dir: str) -> DataFrame:
    la, d = load(spark, sf_dir, "labels"), load(spark, sf_dir, "documents")
    bad = la.where("toxic = 1").select("doc_id")
    good = la.where("quality = 1").select("doc_id").subtract(bad)
    return good.union(bad.intersect(d.where("lang = 'en'").select("doc_id"))).distinct()


@_q("rel_strings", """
SELECT p_partkey, upper(substr(p_name, 1, 5)) AS head, length(p_name) AS n, levenshtein(p_name, p_type) AS distance, concat_ws('/', p_brand, p_type) AS label, replace(p_name, ' ', '_') AS slug FROM part""")
def strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "part").select(
        "p_partkey", F.upper(F.substring("p_name", 1, 5)).alias("head"), F.length("p_name").alias("n"), F.levenshtein("p_name", "p_type").alias("distance"),
        F.concat_ws("/", "p_brand", "p_type").alias("label"), F.replace("p_name", F.lit(" "), F.lit("_")).alias("slug"),
    )


@_q("rel_arrays", """
WITH t AS (SELECT doc_id, string_split(source || ' ' || lang || ' ' || source, ' ') AS a FROM documents)
SELECT doc_id, len(a) AS n, len(list_distinct(a)) AS n_distinct, array_to_string(list_sort(a), ',') AS sorted, array_to_string(a[2:3], ',') AS tail,
       list_sum(list_transform(a, lambda x: length(x))) AS chars FROM t""")
def arrays(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = load(spark, sf_dir, "documents").select("doc_id", F.split(F.concat_ws(" ", "source", "lang", "source"), " ").alias("a"))
    return t.select(
        "doc_id", F.size("a").alias("n"), F.size(F.array_distinct("a")).alias("n_distinct"), F.array_join(F.array_sort("a"), ",").alias("sorted"), F.array_join(F.slice("a", 2, 2), ",").alias("tail"),
        F.aggregate(F.transform("a", lambda x: F.length(x)), F.lit(0), lambda acc, x: acc + x).cast("long").alias("chars"),
    )


@_q("rel_maps", "SELECT source, count(*) FILTER (WHERE lang = 'en') AS en, count(*) FILTER (WHERE lang = 'fr') AS fr FROM documents GROUP BY 1")
def maps(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = load(spark, sf_dir, "documents").groupBy("source", "lang").count().groupBy("source").agg(F.map_from_entries(F.collect_list(F.struct("lang", "count"))).alias("m"))
    kept = n.withColumn("m", F.map_filter("m", lambda k, v: k.isin("en", "fr")))
    return kept.select("source", F.coalesce(F.col("m")["en"], F.lit(0)).alias("en"), F.coalesce(F.col("m")["fr"], F.lit(0)).alias("fr"))


@_q("rel_json", "SELECT event_type, CAST(sum(CAST(json_extract(props, '$.k') AS BIGINT)) AS BIGINT) AS k FROM events GROUP BY 1")
def json(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events").withColumn("p", F.from_json("props", "k int"))
    return e.groupBy("event_type").agg(F.sum("p.k").alias("k"))


@_q("rel_dates", """
SELECT date_trunc('month', o_orderdate) AS month, count(*) AS n, max(date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE))) AS days FROM orders GROUP BY 1""")
def dates(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = load(spark, sf_dir, "orders")
    day = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1990-01-01").cast("date"))
    return o.groupBy(F.date_trunc("month", "o_orderdate").alias("month")).agg(F.count("*").alias("n"), F.max(day).cast("long").alias("days"))


@_q("rel_math_bits", """
SELECT l_orderkey, l_linenumber, bit_count(l_orderkey) AS bits, ((l_orderkey % 7) + 7) % 7 AS m, l_orderkey << 2 AS shifted, xor(l_partkey, l_suppkey) AS x, CAST(ceil(l_quantity / 3) AS BIGINT) AS c,
       greatest(l_partkey, l_suppkey) AS g, round(sqrt(l_quantity), 6) AS root FROM lineitem""")
def math_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = load(spark, sf_dir, "lineitem")
    return li.select(
        "l_orderkey", "l_linenumber", F.bit_count("l_orderkey").alias("bits"), F.pmod("l_orderkey", F.lit(7)).alias("m"), F.shiftleft("l_orderkey", 2).alias("shifted"), F.col("l_partkey").bitwiseXOR(F.col("l_suppkey")).alias("x"),
        F.ceil(F.col("l_quantity") / 3).alias("c"), F.greatest("l_partkey", "l_suppkey").alias("g"), F.round(F.sqrt("l_quantity"), 6).alias("root"),
    )


@_q("rel_hashes", "SELECT doc_id, md5(text) AS m, sha256(text) AS s FROM documents")
def hashes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "documents").select("doc_id", F.md5("text").alias("m"), F.sha2("text", 256).alias("s"))


@_q("rel_sample", "SELECT doc_id FROM documents WHERE CAST('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 8) AS BIGINT) % 10 = 0")
def sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A deterministic tenth: this sampling operator's limit is its feature."""
    key = F.conv(F.substring(F.md5(F.col("doc_id").cast("string")), 1, 8), 16, 10).cast("long")
    return load(spark, sf_dir, "documents").where(key % 10 == 0).select("doc_id")


@_q("rel_pivot", """
SELECT source, count(*) FILTER (WHERE lang = 'de') AS de, count(*) FILTER (WHERE lang = 'en') AS en, count(*) FILTER (WHERE lang = 'es') AS es, count(*) FILTER (WHERE lang = 'fr') AS fr FROM documents GROUP BY 1""")
def pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "documents").groupBy("source").pivot("lang", ["de", "en", "es", "fr"]).count().na.fill(0)


@_q("rel_unpivot", "SELECT doc_id, 'quality' AS label, quality AS v FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels")
def unpivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "labels").unpivot("doc_id", ["quality", "toxic"], "label", "v")


@_q("rel_frequent_words", """
SELECT word, n FROM (SELECT unnest(list_filter(regexp_split_to_array(lower(text), '[^\\p{L}\\p{N}]+'), lambda w: w <> '')) AS word FROM documents) GROUP BY word HAVING count(*) >= 200
""".replace("word, n FROM", "word, count(*) AS n FROM"))
def frequent_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    from neardup.functions.text import tokens

    return load(spark, sf_dir, "documents").select(F.explode(tokens("text")).alias("word")).groupBy("word").agg(F.count("*").alias("n")).where("n >= 200")


def sketches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Approximate counts next to exact ones: distinct users, and length quantiles (no SQL: engines' sketches differ)."""
    e = load(spark, sf_dir, "events")
    return e.agg(
        F.approx_count_distinct("user_id", 0.02).alias("approx_users"), F.countDistinct("user_id").alias("users"),
        F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("hll_users"), F.theta_sketch_estimate(F.theta_sketch_agg("user_id")).alias("theta_users"),
        F.kll_sketch_get_quantile_double(F.kll_sketch_agg_double("value"), F.lit(0.5)).alias("kll_median"), F.length(F.count_min_sketch("user_id", F.lit(0.01), F.lit(0.99), F.lit(7))).alias("count_min_bytes"), F.percentile_approx("value", 0.5, 10_000).alias("approx_median"), F.percentile("value", F.lit(0.5)).alias("median"),
    )


REGISTRY["rel_sketches"] = (sketches, None)


@_q("rel_conversations", "SELECT conv_id, count(*) AS turns, sum(length(text)) AS chars FROM conversations GROUP BY 1")
def conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.count("*").alias("turns"), F.sum(F.length("text")).alias("chars"))


@_q("rel_event_windows", """
SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2""")
def event_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").groupBy(F.date_trunc("day", "ts").alias("start"), "event_type").agg(F.count("*").alias("n"))
