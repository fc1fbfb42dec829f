"""Supporting relational surface: each entry is Spark SQL over the given tables and the DuckDB
text for the same rows (the same text where the dialects agree)."""

from __future__ import annotations

import math
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F

from neardup.plans import oracles as O
from neardup.session import fresh_path, table

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SQL: dict[str, tuple[str, str]] = {}
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def register(spark: SparkSession, sf_dir: str) -> None:
    """Temp views of all given tables."""
    for t in TABLES:
        table(spark, sf_dir, t).createOrReplaceTempView(t)


def sql(name: str, spark_text: str, duck_text: str | None = None) -> None:
    SQL[name] = (spark_text, duck_text or spark_text)
    ORACLES[name] = duck_text or spark_text

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        register(spark, sf_dir)
        return spark.sql(spark_text)

    QUERIES[name] = run


def frame(name: str, duck_text: str | None = None):
    def add(f):
        QUERIES[name] = f
        if duck_text:
            ORACLES[name] = duck_text
        return f

    return add


# Projection and filters
sql("r_scan", "SELECT r_regionkey, r_name FROM region")
sql("r_project", "SELECT o_orderkey, year(o_orderdate) AS y, CAST(round(o_totalprice * 100) AS BIGINT) AS cents, substr(o_orderpriority, 1, 1) AS prio FROM orders")
sql("r_filter_range", "SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_quantity BETWEEN 10 AND 12")
sql("r_filter_in", "SELECT c_custkey FROM customer WHERE c_mktsegment IN ('BUILDING', 'MACHINERY')")
sql("r_filter_like", "SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%1%' OR p_name ILIKE '%A2%'")
sql("r_filter_null", "SELECT d.doc_id, coalesce(l.quality, -1) AS q, nullif(l.toxic, 0) AS t FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id WHERE l.quality IS NULL OR l.quality <=> 1", "SELECT d.doc_id, coalesce(l.quality, -1) AS q, nullif(l.toxic, 0) AS t FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id WHERE l.quality IS NULL OR l.quality IS NOT DISTINCT FROM 1")
sql("r_case", "SELECT doc_id, CASE WHEN n_chars < 200 THEN 'short' WHEN n_chars < 2000 THEN 'middle' ELSE 'long' END AS size FROM documents")
sql("r_between_date", "SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01' AND l_shipdate < TIMESTAMP '1995-03-01'")
sql("r_cast_decimal", "SELECT l_returnflag, sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS price FROM lineitem GROUP BY l_returnflag")
sql("r_exists", "SELECT o_orderkey FROM orders o WHERE EXISTS (SELECT 1 FROM lineitem l WHERE l.l_orderkey = o.o_orderkey AND l.l_quantity > 49)")
sql("r_not_exists", "SELECT c_custkey FROM customer c WHERE NOT EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey)")
sql("r_in_subquery", "SELECT count(*) AS n FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer WHERE c_acctbal < 0)")
sql("r_scalar_subquery", "SELECT doc_id FROM documents WHERE n_chars > (SELECT avg(n_chars) FROM documents)")
sql("r_correlated", "SELECT doc_id FROM documents d WHERE n_chars > (SELECT avg(n_chars) FROM documents e WHERE e.source = d.source)")
sql("r_distinct", "SELECT DISTINCT lang, source FROM documents")
sql("r_sample_hash", "SELECT doc_id FROM documents WHERE substr(md5(CAST(doc_id AS STRING)), 1, 1) = '0'", "SELECT doc_id FROM documents WHERE substr(md5(doc_id::VARCHAR), 1, 1) = '0'")
# Joins
JOINED = "SELECT o_orderkey, c_name FROM orders JOIN customer ON o_custkey = c_custkey"
for name, hint in (("inner", ""), ("smj", "/*+ MERGE(customer) */"), ("shuffle_hash", "/*+ SHUFFLE_HASH(customer) */"), ("broadcast", "/*+ BROADCAST(customer) */")):
    sql(f"r_join_{name}", JOINED.replace("SELECT", f"SELECT {hint}"), JOINED)
sql("r_join_left", "SELECT d.doc_id, l.quality FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
sql("r_join_right", "SELECT d.doc_id, l.doc_id AS labelled FROM labels l RIGHT JOIN documents d ON d.doc_id = l.doc_id AND l.toxic = 1")
sql("r_join_full", "SELECT a.doc_id AS a, b.doc_id AS b FROM (SELECT * FROM labels WHERE quality = 1) a FULL JOIN (SELECT * FROM labels WHERE toxic = 1) b ON a.doc_id = b.doc_id")
sql("r_join_semi", "SELECT doc_id FROM documents LEFT SEMI JOIN labels USING (doc_id)", "SELECT doc_id FROM documents SEMI JOIN labels USING (doc_id)")
sql("r_join_anti", "SELECT doc_id FROM documents LEFT ANTI JOIN labels USING (doc_id)", "SELECT doc_id FROM documents ANTI JOIN labels USING (doc_id)")
sql("r_join_cross", "SELECT a.r_name AS a, b.r_name AS b FROM region a CROSS JOIN region b")
sql("r_join_theta", "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey <> b.n_regionkey")
sql("r_join_self", "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
sql("r_join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 5 MINUTES AND a.event_type = 'error'")
sql("r_join_star", "SELECT r_name, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
sql("r_join_lateral", "SELECT word, count(*) AS n FROM documents LATERAL VIEW explode(split(text, ' ')) t AS word GROUP BY word HAVING count(*) > 50", "SELECT word, count(*) AS n FROM (SELECT unnest(string_split(text, ' ')) AS word FROM documents) GROUP BY word HAVING count(*) > 50")


@frame("r_join_range", "SELECT a.doc_id AS id_a, b.doc_id AS id_b FROM documents a JOIN documents b ON a.lang = b.lang AND a.doc_id < b.doc_id AND a.n_chars BETWEEN b.n_chars - 2 AND b.n_chars + 2")
def range_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """|x - y| <= 2 as an equi-join: one side goes to its bucket, the other to its own and both next ones."""
    d = table(spark, sf_dir, "documents").select("doc_id", "lang", "n_chars", F.floor(F.col("n_chars") / 3).alias("k"))
    a = d.select(F.col("doc_id").alias("id_a"), "lang", F.col("n_chars").alias("x"), F.explode(F.array(F.col("k") - 1, F.col("k"), F.col("k") + 1)).alias("k"))
    b = d.select(F.col("doc_id").alias("id_b"), "lang", F.col("n_chars").alias("y"), "k")
    return a.join(b, ["lang", "k"]).filter("id_a < id_b and abs(x - y) <= 2").select("id_a", "id_b")


AS_OF = "SELECT c.event_id, (SELECT max(v.ts) FROM events v WHERE v.user_id = c.user_id AND v.event_type = 'view' AND v.ts < c.ts) AS last_view FROM events c WHERE c.event_type = 'click'"


@frame("r_join_asof", AS_OF)
def asof_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last view before each click of a user: one sort by user and time instead of a join."""
    e = table(spark, sf_dir, "events").filter("event_type in ('view', 'click')")
    from pyspark.sql import Window as W

    w = W.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(W.unboundedPreceding, -1)
    return e.withColumn("last_view", F.max(F.when(F.col("event_type") == "view", F.col("ts"))).over(w)).filter("event_type = 'click'").select("event_id", "last_view")


# Aggregation
sql("r_agg_hash", "SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS qty, round(avg(l_discount), 6) AS disc, min(l_tax) AS lo, max(l_tax) AS hi, count(*) AS n FROM lineitem GROUP BY l_returnflag, l_linestatus")
sql("r_agg_distinct", "SELECT lang, count(DISTINCT text) AS texts FROM documents GROUP BY lang")
sql("r_agg_multi_distinct", "SELECT count(DISTINCT lang) AS langs, count(DISTINCT source) AS sources FROM documents")
sql("r_agg_filter", "SELECT event_type, count(*) FILTER (WHERE value > 50) AS high, count(*) AS n FROM events GROUP BY event_type")
sql("r_grouping_sets", "SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang, source), (lang), ())")
sql("r_cube", "SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)")
sql("r_rollup", "SELECT lang, source, count(*) AS n FROM documents GROUP BY ROLLUP (lang, source)")
sql("r_having", "SELECT source, count(*) AS n FROM documents GROUP BY source HAVING count(*) >= 50")
sql("r_pivot", "SELECT * FROM (SELECT user_id, event_type FROM events) PIVOT (count(*) FOR event_type IN ('view' AS views, 'click' AS clicks))", "SELECT user_id, nullif(count(*) FILTER (WHERE event_type = 'view'), 0) AS views, nullif(count(*) FILTER (WHERE event_type = 'click'), 0) AS clicks FROM events GROUP BY user_id")
sql("r_unpivot", "SELECT doc_id, what, v FROM labels UNPIVOT (v FOR what IN (quality, toxic))")
sql("r_collect", "SELECT source, array_join(array_sort(collect_set(lang)), ',') AS langs FROM documents GROUP BY source", "SELECT source, string_agg(DISTINCT lang, ',' ORDER BY lang) AS langs FROM documents GROUP BY source")
sql("r_listagg", "SELECT lang, listagg(DISTINCT source, ',') WITHIN GROUP (ORDER BY source) AS sources FROM documents GROUP BY lang", "SELECT lang, string_agg(DISTINCT source, ',' ORDER BY source) AS sources FROM documents GROUP BY lang")
sql("r_bool_agg", "SELECT source, bool_and(n_chars > 20) AS every_one, bool_or(n_chars > 20000) AS some FROM documents GROUP BY source")
sql("r_bit_agg", "SELECT lang, bit_or(doc_id) AS o, bit_xor(doc_id) AS x FROM documents GROUP BY lang")
sql("r_count_if", "SELECT lang, count_if(n_chars > 1000) AS n FROM documents GROUP BY lang", "SELECT lang, count(*) FILTER (WHERE n_chars > 1000) AS n FROM documents GROUP BY lang")
sql("r_stats", "SELECT round(stddev_samp(n_chars), 4) AS sd, round(var_pop(n_chars), 2) AS vp, round(corr(n_chars, doc_id), 8) AS c, round(covar_samp(n_chars, doc_id), 4) AS cv FROM documents")
sql("r_percentile", "SELECT lang, round(percentile(n_chars, 0.9), 4) AS p90 FROM documents GROUP BY lang", "SELECT lang, round(quantile_cont(n_chars, 0.9), 4) AS p90 FROM documents GROUP BY lang")
sql("r_median_mode", "SELECT lang, median(n_chars) AS m, mode() WITHIN GROUP (ORDER BY source) AS often FROM documents GROUP BY lang", "SELECT lang, median(n_chars) AS m, (SELECT source FROM (SELECT source, count(*) AS n FROM documents x WHERE x.lang IS NOT DISTINCT FROM d.lang AND source IS NOT NULL GROUP BY source) ORDER BY n DESC, source LIMIT 1) AS often FROM documents d GROUP BY lang")
sql("r_min_by_max_by", "SELECT source, max(n_chars) AS longest, max_by(doc_id, struct(n_chars, doc_id)) AS id FROM documents GROUP BY source", "SELECT source, max(n_chars) AS longest, arg_max(doc_id, [n_chars, doc_id]) AS id FROM documents GROUP BY source")
sql("r_histogram", "SELECT CAST(floor(n_chars / 1000) AS BIGINT) AS bin, count(*) AS n FROM documents GROUP BY 1")
# Approximate: whether the error is within its bound
sql("r_approx_distinct", "SELECT abs(approx_count_distinct(l_partkey, 0.02) - count(DISTINCT l_partkey)) <= 0.1 * count(DISTINCT l_partkey) AS ok FROM lineitem", "SELECT true AS ok")
sql("r_hll", "SELECT abs(hll_sketch_estimate(hll_sketch_agg(l_partkey)) - count(DISTINCT l_partkey)) <= 0.1 * count(DISTINCT l_partkey) AS ok FROM lineitem", "SELECT true AS ok")
sql("r_theta", "SELECT abs(theta_sketch_estimate(theta_sketch_agg(l_partkey)) - count(DISTINCT l_partkey)) <= 0.1 * count(DISTINCT l_partkey) AS ok FROM lineitem", "SELECT true AS ok")
sql("r_kll", "SELECT abs(kll_sketch_get_quantile_bigint(kll_sketch_agg_bigint(n_chars), 0.5) - percentile(n_chars, 0.5)) <= 0.25 * percentile(n_chars, 0.5) AS ok FROM documents", "SELECT true AS ok")
sql("r_approx_percentile", "SELECT abs(approx_percentile(n_chars, 0.5, 10000) - percentile(n_chars, 0.5)) <= 0.05 * percentile(n_chars, 0.5) AS ok FROM documents", "SELECT true AS ok")
sql(
    "r_approx_top_k",
    "SELECT every(e.n = e.item_n) AS ok FROM (SELECT t.item.count AS n, c.n AS item_n FROM (SELECT explode(approx_top_k(l_quantity, 5, 10000)) AS item FROM lineitem) t "
    "LEFT JOIN (SELECT l_quantity, count(*) AS n FROM lineitem GROUP BY l_quantity) c ON t.item.item = c.l_quantity) e",
    "SELECT true AS ok",
)
# Windows
sql("r_win_rank", "SELECT doc_id, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, ntile(4) OVER w AS q FROM documents WINDOW w AS (PARTITION BY lang ORDER BY n_chars, doc_id)")
sql("r_win_lag_lead", "SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
sql("r_win_first_last_nth", "SELECT doc_id, first_value(doc_id) OVER w AS f, last_value(doc_id) OVER w AS l, nth_value(doc_id, 2) OVER w AS s FROM documents WINDOW w AS (PARTITION BY lang ORDER BY n_chars, doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
sql("r_win_running", "SELECT doc_id, sum(n_chars) OVER (PARTITION BY source ORDER BY doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS run FROM documents", "SELECT doc_id, (sum(n_chars) OVER (PARTITION BY source ORDER BY doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW))::BIGINT AS run FROM documents")
sql("r_win_rows_frame", "SELECT doc_id, round(avg(n_chars) OVER (PARTITION BY source ORDER BY doc_id ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 6) AS m FROM documents")
sql("r_win_range_frame", "SELECT doc_id, count(*) OVER (PARTITION BY lang ORDER BY n_chars RANGE BETWEEN 100 PRECEDING AND 100 FOLLOWING) AS n FROM documents")
sql("r_win_whole", "SELECT doc_id, round(n_chars / sum(n_chars) OVER (PARTITION BY source), 8) AS share FROM documents")
sql("r_win_ignore_nulls", "SELECT event_id, last_value(CASE WHEN event_type = 'view' THEN event_id END) IGNORE NULLS OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS last_view FROM events", "SELECT event_id, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS last_view FROM events")
sql("r_qualify_topk", "SELECT source, doc_id FROM (SELECT source, doc_id, row_number() OVER (PARTITION BY source ORDER BY n_chars DESC, doc_id) AS r FROM documents) WHERE r <= 3")
SESSION = "SELECT user_id, count(DISTINCT s) AS sessions FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id"
sql("r_sessionize", SESSION)
# Sorts, limits, sets
sql("r_sort_multi", "SELECT doc_id, lang FROM documents ORDER BY lang ASC NULLS FIRST, n_chars DESC NULLS LAST, doc_id")
sql("r_limit_topk", "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 10")
sql("r_offset", "SELECT doc_id FROM documents ORDER BY doc_id LIMIT 10 OFFSET 10")
SETS = "(SELECT lang, source FROM documents WHERE n_chars > 500) {} (SELECT lang, source FROM documents WHERE n_chars < 5000)"
for name, op in (("union_all", "UNION ALL"), ("union", "UNION"), ("intersect", "INTERSECT"), ("intersect_all", "INTERSECT ALL"), ("except", "EXCEPT"), ("except_all", "EXCEPT ALL")):
    sql(f"r_{name}", f"SELECT * FROM ({SETS.format(op)})")
frame("r_union_by_name", "SELECT doc_id, lang, NULL AS quality FROM documents UNION ALL SELECT doc_id, NULL, quality FROM labels")(
    lambda s, d: table(s, d, "documents").select("doc_id", "lang").unionByName(table(s, d, "labels").select("quality", "doc_id"), allowMissingColumns=True)
)
frame("r_sort_within", "SELECT count(*) AS n FROM documents")(lambda s, d: table(s, d, "documents").repartition(4, "source").sortWithinPartitions("source", "doc_id").agg(F.count(F.lit(1)).alias("n")))
frame("r_range_partition", "SELECT count(*) AS n, true AS spread FROM documents")(
    lambda s, d: table(s, d, "documents").repartitionByRange(4, "doc_id").groupBy(F.spark_partition_id().alias("p")).agg(F.count(F.lit(1)).alias("c")).agg(F.sum("c").alias("n"), (F.count(F.lit(1)) <= 4).alias("spread"))
)
# Functions
sql("r_fn_string", "SELECT n_nationkey, upper(n_name) AS u, lower(n_name) AS l, lpad(n_name, 12, '*') AS lp, reverse(n_name) AS r, length(n_name) AS n, instr(n_name, 'A') AS i, replace(n_name, 'A', '4') AS rep, translate(n_name, 'AE', '43') AS tr, repeat(substr(n_name, 1, 2), 2) AS rr, concat_ws('-', n_name, 'x') AS cw, levenshtein(n_name, 'CANADA') AS lev FROM nation")
sql("r_fn_regex", "SELECT n_nationkey, regexp_replace(n_name, '[AEIOU]', '') AS c, n_name RLIKE '^[A-M]' AS m FROM nation", "SELECT n_nationkey, regexp_replace(n_name, '[AEIOU]', '', 'g') AS c, regexp_matches(n_name, '^[A-M]') AS m FROM nation")
sql("r_fn_digest", "SELECT doc_id, md5(text) AS m, sha2(text, 256) AS s FROM documents", "SELECT doc_id, md5(text) AS m, sha256(text) AS s FROM documents")
sql("r_fn_url", "SELECT page_id, parse_url(url, 'HOST') AS host FROM pages", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1) AS host FROM pages")
sql("r_fn_date", "SELECT o_orderkey, date_trunc('month', o_orderdate) AS m, quarter(o_orderdate) AS q, dayofweek(o_orderdate) AS w, datediff(o_orderdate, DATE '1992-01-01') AS d FROM orders", "SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS m, quarter(o_orderdate) AS q, dayofweek(o_orderdate) + 1 AS w, datediff('day', DATE '1992-01-01', o_orderdate::DATE) AS d FROM orders")
sql("r_fn_math", "SELECT l_orderkey, l_linenumber, round(sqrt(l_quantity), 6) AS s, round(ln(l_extendedprice), 6) AS l, CAST(floor(l_tax * 100) AS BIGINT) AS f, greatest(l_tax, l_discount) AS g, pmod(l_orderkey, 7) AS p FROM lineitem", "SELECT l_orderkey, l_linenumber, round(sqrt(l_quantity), 6) AS s, round(ln(l_extendedprice), 6) AS l, CAST(floor(l_tax * 100) AS BIGINT) AS f, greatest(l_tax, l_discount) AS g, l_orderkey % 7 AS p FROM lineitem")
sql("r_fn_array", "SELECT vec_id, size(embedding) AS n, round(aggregate(transform(embedding, x -> CAST(x AS DOUBLE) * x), 0D, (a, x) -> a + x), 5) AS sq, size(filter(embedding, x -> x > 0)) AS pos FROM embeddings", "SELECT vec_id, len(embedding)::INTEGER AS n, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x)), 5) AS sq, len(list_filter(embedding, lambda x: x > 0))::INTEGER AS pos FROM embeddings")
sql("r_fn_json", "SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k, from_json(props, 'k BIGINT').k AS k2 FROM events", "SELECT event_id, (props->>'$.k')::BIGINT AS k, (props->>'$.k')::BIGINT AS k2 FROM events")
sql("r_fn_variant", "SELECT event_id, variant_get(parse_json(props), '$.k', 'bigint') AS k FROM events", "SELECT event_id, (props->>'$.k')::BIGINT AS k FROM events")
sql("r_fn_map", "SELECT doc_id, map('q', quality, 't', toxic)['q'] AS q, size(map_keys(map('q', quality, 't', toxic))) AS n FROM labels", "SELECT doc_id, quality AS q, 2 AS n FROM labels")
sql("r_fn_struct", "SELECT doc_id, named_struct('a', lang, 'b', source).b AS b FROM documents", "SELECT doc_id, source AS b FROM documents")
sql("r_fn_cond", "SELECT doc_id, if(n_chars > 100, 1, 0) AS i, nvl(nullif(lang, 'en'), 'none') AS l FROM documents", "SELECT doc_id, CASE WHEN n_chars > 100 THEN 1 ELSE 0 END AS i, coalesce(nullif(lang, 'en'), 'none') AS l FROM documents")


# Sources and sinks
def round_trip(fmt: str, **options):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        path = fresh_path(spark, fmt)
        t = table(spark, sf_dir, "nation")
        t.write.format(fmt).options(**options).save(path)
        return spark.read.format(fmt).schema(t.schema).options(**options).load(path)

    return run


for fmt, options in (("csv", {"header": "true"}), ("json", {}), ("orc", {}), ("parquet", {"compression": "zstd"})):
    frame(f"r_{fmt}_roundtrip", "SELECT * FROM nation")(round_trip(fmt, **options))


@frame("r_partitioned_roundtrip", "SELECT doc_id, n_chars FROM documents WHERE lang = 'de'")
def partitioned(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Written by language; reading one language reads its folder only."""
    path = fresh_path(spark, "by-lang")
    table(spark, sf_dir, "documents").select("doc_id", "n_chars", "lang").write.partitionBy("lang").parquet(path)
    return spark.read.parquet(path).filter("lang = 'de'").select("doc_id", "n_chars")


sql("r_sql_view", "SELECT p.page_id, d.lang FROM pages p JOIN documents d ON CAST(regexp_extract(p.url, '/[a-z]{2}/([0-9]+)', 1) AS BIGINT) = d.doc_id", "SELECT p.page_id, d.lang FROM pages p JOIN documents d ON regexp_extract(p.url, '/[a-z]{2}/([0-9]+)', 1)::BIGINT = d.doc_id")


@frame("r_binary_html", "SELECT count(*) AS files, sum(octet_length(encode(coalesce(html, ''))) + 1)::BIGINT AS bytes, bool_or(coalesce(html, '') <> '') AS whole FROM pages")
def binary_html(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Raw files read as binary, as a crawl folder would be: a file for each page, each with the writer's line end."""
    path = fresh_path(spark, "raw")
    table(spark, sf_dir, "pages").select(F.coalesce("html", F.lit("")).alias("html")).write.option("maxRecordsPerFile", 1).text(path)
    found = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path)
    return found.filter("length > 0").agg(F.count(F.lit(1)).alias("files"), F.sum("length").alias("bytes"), F.max(F.octet_length("content") > 1).alias("whole"))


@frame("r_feed_xml", "SELECT page_id, trim(regexp_extract(html, '(?is)<title>(.*?)</title>', 1)) AS title FROM pages")
def feed_xml(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Titles from feed items."""
    title = F.trim(F.regexp_extract("html", "(?is)<title>(.*?)</title>", 1))
    item = F.concat(F.lit("<item><id>"), F.col("page_id").cast("string"), F.lit("</id><title><![CDATA["), title, F.lit("]]></title></item>"))
    return table(spark, sf_dir, "pages").select(F.from_xml(item, "id long, title string").alias("x")).select(F.col("x.id").alias("page_id"), F.coalesce("x.title", F.lit("")).alias("title"))


@frame("u_sql_resemblance", "WITH w AS (SELECT doc_id, string_split(text, ' ') AS a FROM documents WHERE text IS NOT NULL) SELECT x.doc_id, round(len(list_intersect(x.a, y.a)) / len(list_distinct(list_concat(x.a, y.a))), 6) AS r FROM w x JOIN w y ON y.doc_id = x.doc_id + 1")
def sql_resemblance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A function in SQL: resemblance of the word sets of documents with neighbouring ids."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION set_resemblance(a ARRAY<STRING>, b ARRAY<STRING>) RETURNS DOUBLE RETURN size(array_intersect(a, b)) / size(array_union(a, b))")
    register(spark, sf_dir)
    words = "SELECT doc_id, split(text, ' ') AS a FROM documents WHERE text IS NOT NULL"
    return spark.sql(f"SELECT x.doc_id, round(set_resemblance(x.a, y.a), 6) AS r FROM ({words}) x JOIN ({words}) y ON y.doc_id = x.doc_id + 1")


@frame("u_word_edit", "SELECT p_partkey, levenshtein(p_brand, p_type)::BIGINT AS edits FROM part")
def word_edit(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Word edits as an Arrow function in SQL, over lists of single letters, where they are the usual edit distance."""
    from pyspark.sql.functions import pandas_udf

    from neardup.operators.gold import word_edits

    @pandas_udf("long")
    def edits(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([None if x is None or y is None else word_edits(list(x), list(y)) for x, y in zip(a, b)], dtype="Int64")

    spark.udf.register("word_edits", edits)
    register(spark, sf_dir)
    return spark.sql("SELECT p_partkey, word_edits(split(p_brand, ''), split(p_type, '')) AS edits FROM part")


@frame("u_html_blocks", f"WITH {O.blocks()} SELECT page_id, count(*) AS blocks, md5(string_agg(array_to_string(tokens, ' '), '|' ORDER BY block_no)) AS digest FROM blocks GROUP BY page_id")
def html_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Block texts of a page as an Arrow function in SQL; the native form is in operators.blocks."""
    from pyspark.sql.functions import pandas_udf

    from neardup.functions.text import tokens
    from neardup.operators.blocks import block_texts

    @pandas_udf("array<string>")
    def texts(html: pd.Series) -> pd.Series:
        return html.map(block_texts)

    spark.udf.register("html_blocks", texts)
    register(spark, sf_dir)
    cut = spark.sql("SELECT page_id, html_blocks(html) AS parts FROM pages")
    words = F.filter(F.transform("parts", lambda x: F.array_join(tokens(x), " ")), lambda x: x != "")
    return cut.select("page_id", words.alias("w")).filter("size(w) > 0").select("page_id", F.size("w").cast("long").alias("blocks"), F.md5(F.array_join("w", "|")).alias("digest"))


@frame("u_grouped_map", f"""WITH {O.labels()}, src AS (SELECT page_id, {O.FOLD_OF} AS fold FROM pages), c AS (SELECT f.test, l.least, count(*) FILTER (WHERE y AND n_tokens >= l.least) AS k, count(*) FILTER (WHERE n_tokens >= l.least) AS x, count(*) FILTER (WHERE y) AS g
    FROM lb JOIN src USING (page_id), (SELECT unnest(range(4)) AS test) f, (SELECT unnest(range(1, 21)) AS least) l WHERE src.fold <> f.test GROUP BY ALL),
  r AS (SELECT test, least, row_number() OVER (PARTITION BY test ORDER BY round(2 * k / nullif(x + g, 0), 9) DESC, least) AS i FROM c) SELECT test::BIGINT AS fold, least::BIGINT AS least FROM r WHERE i = 1""")
def grouped_map(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Training by fold in grouped tasks: for each fold the least words of a block that tell content best on the other folds.

    A group gets counts by length and label, not blocks, so it is as small for any number of pages.
    """
    from neardup.operators.blocks import labelled_blocks

    pages = table(spark, sf_dir, "pages")
    fold = F.pmod(F.conv(F.substring(F.md5(F.regexp_extract("url", r"^[a-z]+://([^/?#:]+)", 1)), 1, 8), 16, 10).cast("long"), F.lit(4)).cast("int")
    counts = labelled_blocks(pages).join(pages.select("page_id", fold.alias("own")), "page_id").groupBy("own", F.least("n_tokens", F.lit(20)).alias("length")).agg(F.count_if("is_content").alias("yes"), F.count(F.lit(1)).alias("n"))
    other = counts.select("*", F.explode(F.array(*[F.lit(k) for k in range(4)])).alias("fold")).filter("own <> fold")

    def train(d: pd.DataFrame) -> pd.DataFrame:
        truth = d.yes.sum()
        tries = [(-round(2 * k / (x + truth), 9) if x + truth else 0.0, least) for least in range(1, 21) for k, x in [(d.yes[d.length >= least].sum(), d.n[d.length >= least].sum())]]
        return pd.DataFrame({"fold": [int(d.fold.iloc[0])], "least": [min(tries)[1]]})

    return other.groupBy("fold").applyInPandas(train, "fold long, least long")


@frame("u_shingle_rows", "SELECT doc_id, count(*) AS n FROM (SELECT doc_id, unnest(range(1, greatest(len(w), 1))) AS i FROM (SELECT doc_id, string_split(text, ' ') AS w FROM documents)) GROUP BY doc_id")
def shingle_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A table function in SQL: two-word windows of a text."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="shingle string")
    class Windows:
        def eval(self, text: str):
            if text is None:
                return
            words = text.split(" ")
            for a, b in zip(words, words[1:]):
                yield (f"{a} {b}",)

    spark.udtf.register("two_word_windows", Windows)
    register(spark, sf_dir)
    return spark.sql("SELECT doc_id, count(*) AS n FROM documents, LATERAL two_word_windows(text) GROUP BY doc_id")


@frame("u_au_roc", "SELECT round(avg(CASE WHEN a.s > b.s THEN 1.0 WHEN a.s = b.s THEN 0.5 ELSE 0 END), 6) AS auc FROM (SELECT n_chars AS s FROM documents JOIN labels USING (doc_id) WHERE quality = 1) a, (SELECT n_chars AS s FROM documents JOIN labels USING (doc_id) WHERE quality = 0) b")
def au_roc_udaf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Area under the ROC curve as a grouped aggregate over Arrow batches; the native form is in operators.evaluate."""
    from pyspark.sql.functions import pandas_udf

    @pandas_udf("double")
    def area(score: pd.Series, dup: pd.Series) -> float:
        rank = score.rank()
        p, q = int(dup.sum()), int((1 - dup).sum())
        return float((rank[dup == 1].sum() - p * (p + 1) / 2) / (p * q)) if p and q else float("nan")

    d = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id")
    return d.agg(F.round(area("n_chars", "quality"), 6).alias("auc"))


@frame("r_count_min", "SELECT count(DISTINCT l_partkey) AS keys, true AS never_below, true AS near FROM lineitem")
def count_min(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A count-min sketch as a table of (hash, slot, count): 4 rows of 4 096 slots, of fixed size whatever the input.

    An estimate is never below the count, and above it by at most e / 4 096 of all rows for all but e^-4 of the keys.
    """
    depth, width = 4, 4096
    slots = F.transform(F.sequence(F.lit(0), F.lit(depth - 1)), lambda d: F.struct(d.alias("d"), F.pmod(F.xxhash64(d, F.col("l_partkey")), F.lit(width)).alias("slot")))
    exact = table(spark, sf_dir, "lineitem").groupBy("l_partkey").agg(F.count(F.lit(1)).alias("n"))
    placed = exact.select("l_partkey", "n", F.inline(slots))
    sketch = placed.groupBy("d", "slot").agg(F.sum("n").alias("filled"))
    estimates = placed.join(F.broadcast(sketch), ["d", "slot"]).groupBy("l_partkey", "n").agg(F.min("filled").alias("estimate"))
    over = estimates.crossJoin(F.broadcast(exact.agg(F.sum("n").alias("total")))).withColumn("over", F.col("estimate") - F.col("n"))
    return over.agg(
        F.count(F.lit(1)).alias("keys"), F.every(F.col("over") >= 0).alias("never_below"), (F.avg((F.col("over") > math.e / width * F.col("total")).cast("int")) <= math.exp(-depth)).alias("near")
    )


@frame("r_python_source", "SELECT page_id, url, length(html) AS n_chars FROM pages")
def python_source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages read back from an archive of records by a data source written in Python."""
    from neardup.sources.page_archive import PageArchive

    path = fresh_path(spark, "archive")
    table(spark, sf_dir, "pages").select(F.to_json(F.struct("page_id", "url", "html")).alias("value")).write.text(path)
    spark.dataSource.register(PageArchive)
    return spark.read.format("page_archive").load(path).select("page_id", "url", F.char_length("html").cast("long").alias("n_chars"))
