"""Operators a user needs around the methods: scans, filters, joins, aggregates, windows, functions, streams."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from deid_engine import synth
from deid_engine.catalog import sql
from deid_engine.functions.text import tokens
from deid_engine.operators import linking, measures
from deid_engine.operators import principles as pri
from deid_engine.queries.registry import query
from deid_engine.session import load, own_folder, stored
from deid_engine.streaming import windows as sw

P = f"({synth.PERSONS}) p"


def _same(name: str, text: str, duck: str | None = None) -> None:
    """A query whose plan is declared in SQL; DuckDB runs the same text unless it has its own."""
    query(name, duck or text)(lambda spark, d: sql(spark, d, text))


# filters, projections, subqueries
_same("project_drop_identifiers", f"SELECT age, gender, zipcode, diagnosis FROM {P}")
_same("filter_between", "SELECT c_custkey, c_acctbal FROM customer WHERE c_acctbal BETWEEN 1000 AND 5000")
_same("filter_in", "SELECT c_custkey FROM customer WHERE c_mktsegment IN ('BUILDING', 'MACHINERY')")
_same("filter_like", "SELECT p_partkey FROM part WHERE p_type LIKE '%S%'")
_same("filter_regex_identifiers", "SELECT doc_id FROM documents WHERE regexp_like(text, '[0-9]{16}')", "SELECT doc_id FROM documents WHERE regexp_matches(text, '[0-9]{16}')")
_same("filter_null_safe", "SELECT a.doc_id FROM documents a LEFT JOIN labels b ON a.doc_id = b.doc_id WHERE b.toxic IS NOT DISTINCT FROM NULL")
_same("suppress_cells", f"SELECT person_id, CASE WHEN age > 85 THEN '*' ELSE CAST(age AS STRING) END AS age FROM {P}")
_same("sample_hash", "SELECT c_custkey FROM customer WHERE substr(md5(CAST(c_custkey AS STRING)), 1, 1) = '0'")
_same("subquery_scalar", "SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer)")
_same("subquery_exists", "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM events e WHERE e.user_id = c.c_custkey)")
_same("subquery_in", "SELECT n_name FROM nation WHERE n_nationkey IN (SELECT s_nationkey FROM supplier)")
_same("subquery_correlated", "SELECT c_custkey FROM customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer x WHERE x.c_nationkey = c.c_nationkey)")
_same("scan_pruned_orders", "SELECT o_orderkey FROM orders WHERE o_orderstatus = 'O' AND o_totalprice > 100000")
_same("sql_view_k_anonymity", f"SELECT gender, nation, count(*) AS n FROM {P} GROUP BY gender, nation HAVING count(*) >= 5")

# joins
_same("join_person_orders", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
_same("join_broadcast_hierarchy", "SELECT c_custkey, n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
_same("join_shuffle_hash", "SELECT /*+ SHUFFLE_HASH(labels) */ source, sum(toxic) AS toxic FROM documents JOIN labels ON documents.doc_id = labels.doc_id GROUP BY source", "SELECT source, CAST(sum(toxic) AS BIGINT) AS toxic FROM documents JOIN labels ON documents.doc_id = labels.doc_id GROUP BY source")
_same("join_full_upsert", "SELECT coalesce(c_custkey, s_suppkey) AS id, c_name, s_name FROM customer FULL OUTER JOIN supplier ON c_custkey = s_suppkey")
_same("semi_presence", "SELECT c_custkey FROM customer LEFT SEMI JOIN events ON c_custkey = user_id", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT user_id FROM events)")
_same("anti_unlinked", "SELECT c_custkey FROM customer LEFT ANTI JOIN events ON c_custkey = user_id", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT user_id FROM events)")
_same("join_theta_fuzzy", "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND levenshtein(a.n_name, b.n_name) <= 2")
_BANDS = "SELECT * FROM (VALUES (0, 29, 'young'), (30, 64, 'middle'), (65, 200, 'old')) AS v(lo, hi, band)"
_same("join_range_bands", f"SELECT person_id, band FROM {P} JOIN ({_BANDS}) b ON age BETWEEN lo AND hi")


@query("asof_last_report", "SELECT event_id, o_orderkey FROM (SELECT event_id, o_orderkey, row_number() OVER (PARTITION BY event_id ORDER BY o_orderdate DESC, o_orderkey DESC) AS r FROM events JOIN orders ON o_custkey = user_id AND o_orderdate <= ts) WHERE r = 1")
def asof_last_report(spark, d):
    """Latest report of a person at each event: one sort by person over the union of both, no pair is formed."""
    o = load(spark, d, "orders").select(F.col("o_custkey").alias("u"), F.col("o_orderdate").alias("t"), "o_orderkey", F.lit(None).cast("long").alias("event_id"), F.lit(0).alias("k"))
    e = load(spark, d, "events").select(F.col("user_id").alias("u"), F.col("ts").alias("t"), F.lit(None).cast("long").alias("o_orderkey"), "event_id", F.lit(1).alias("k"))
    w = Window.partitionBy("u").orderBy("t", "k", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return o.unionByName(e).withColumn("o_orderkey", F.last("o_orderkey", ignorenulls=True).over(w)).where("event_id IS NOT NULL AND o_orderkey IS NOT NULL").select("event_id", "o_orderkey")


# aggregates
_same("agg_group_sizes", f"SELECT age, count(*) AS n, min(zipcode) AS lo, max(zipcode) AS hi FROM {P} GROUP BY age")
_same("agg_distinct_sa", f"SELECT nation, count(DISTINCT diagnosis) AS l FROM {P} GROUP BY nation")
_same("agg_sensitive_sets", f"SELECT nation, array_join(array_sort(collect_set(diagnosis)), ',') AS s FROM {P} GROUP BY nation", f"SELECT nation, string_agg(DISTINCT diagnosis, ',' ORDER BY diagnosis) AS s FROM {P} GROUP BY nation")
_same("agg_grouping_sets_lattice", f"SELECT gender, region, count(*) AS n FROM {P} GROUP BY GROUPING SETS ((gender, region), (gender), ())")
_same("agg_cube_qi", f"SELECT gender, diagnosis, count(*) AS n FROM {P} GROUP BY CUBE (gender, diagnosis)")
_same("agg_rollup_geo", f"SELECT region, nation, count(*) AS n FROM {P} GROUP BY ROLLUP (region, nation)")
_same("agg_median_disc", f"SELECT gender, percentile_disc(0.5) WITHIN GROUP (ORDER BY age) AS med FROM {P} GROUP BY gender", f"SELECT gender, quantile_disc(age, 0.5) AS med FROM {P} GROUP BY gender")
_same("agg_count_if", f"SELECT count_if(age > 60) AS old, count_if(gender = 'Male') AS men FROM {P}", f"SELECT count(*) FILTER (WHERE age > 60) AS old, count(*) FILTER (WHERE gender = 'Male') AS men FROM {P}")
_same("agg_utility_stats", "SELECT CAST(round(stddev_samp(c_acctbal) * 1000) AS BIGINT) AS sd, CAST(round(corr(c_acctbal, c_custkey) * 1000000) AS BIGINT) AS r FROM customer")
_same("having_violations", f"SELECT zipcode, gender, count(*) AS n FROM {P} GROUP BY zipcode, gender HAVING count(*) < 2")
_same("resolve_most_recent", "SELECT o_custkey, max_by(o_orderpriority, o_orderkey) AS v FROM orders GROUP BY o_custkey", "SELECT o_custkey, arg_max(o_orderpriority, o_orderkey) AS v FROM orders GROUP BY o_custkey")


@query("agg_approx_sa")
def agg_approx_sa(spark, d):
    return synth.persons(spark, d).groupBy("nation").agg(F.approx_count_distinct("zipcode").alias("zips"), F.percentile_approx("age", 0.5).alias("age"))


@query("unpivot_qi", f"SELECT person_id, 'gender' AS attr, gender AS value FROM {P} UNION ALL SELECT person_id, 'zipcode', zipcode FROM {P}")
def unpivot_qi(spark, d):
    return synth.persons(spark, d).unpivot("person_id", ["gender", "zipcode"], "attr", "value")


# windows, sorts, sets
_same("win_rank_reports", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
_same("win_ntile_bands", "SELECT c_custkey, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS q FROM customer")
_same("win_percent_rank", "SELECT c_custkey, CAST(round(percent_rank() OVER (PARTITION BY c_nationkey ORDER BY c_custkey) * 1000000) AS BIGINT) AS pr FROM customer")
_same("win_last_value", "SELECT o_orderkey, first_value(o_orderpriority) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS v, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS prev FROM orders")
_same("win_cumulative_hist", f"SELECT age, CAST(sum(count(*)) OVER (ORDER BY age) AS BIGINT) AS cum FROM {P} GROUP BY age")
_same("win_range_30d", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY CAST(o_orderdate AS DATE) RANGE BETWEEN INTERVAL 30 DAYS PRECEDING AND CURRENT ROW) AS n FROM orders")
_same("win_islands", "SELECT user_id, min(event_id) AS lo, count(*) AS n FROM (SELECT user_id, event_id, event_type, row_number() OVER (PARTITION BY user_id ORDER BY event_id) - row_number() OVER (PARTITION BY user_id, event_type ORDER BY event_id) AS island FROM events) x GROUP BY user_id, event_type, island")
_same("topk_rare_cells", f"SELECT nation, gender, diagnosis, count(*) AS n FROM {P} GROUP BY 1, 2, 3 ORDER BY n, nation, gender, diagnosis LIMIT 20")
_same("topk_per_group", "SELECT c_nationkey, c_custkey FROM (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) x WHERE r <= 3")
_same("set_union_sources", "SELECT c_name AS name FROM customer UNION SELECT s_name FROM supplier")
_same("set_intersect_members", "SELECT c_custkey AS id FROM customer INTERSECT SELECT user_id FROM events")
_same("set_except_fixpoint", "SELECT c_custkey AS id FROM customer EXCEPT SELECT user_id FROM events")
_same("set_distinct_texts", "SELECT count(DISTINCT text) AS n FROM documents")

# scalar functions
_same("str_prefix_zip", f"SELECT person_id, rpad(substr(zipcode, 1, 3), 5, '*') AS z FROM {P}")
_same("str_mask", f"SELECT person_id, mask(record_no, '*', '*', '*') AS v FROM {P}", f"SELECT person_id, regexp_replace(record_no, '[A-Za-z0-9]', '*', 'g') AS v FROM {P}")
_same("str_levenshtein", "SELECT n_name, levenshtein(n_name, 'FRANCE') AS d FROM nation")
_same("hash_pseudonym", "SELECT c_custkey, sha2(concat('salt', c_name), 256) AS h FROM customer", "SELECT c_custkey, sha256('salt' || c_name) AS h FROM customer")
_same("luhn_cards", "SELECT count(*) AS cards, count_if(luhn_check(v)) AS valid FROM (SELECT explode(regexp_extract_all(text, '\\\\b[0-9]{16}\\\\b', 0)) AS v FROM documents) x",
      "SELECT count(*) AS cards, count(*) FILTER (WHERE s % 10 = 0) AS valid FROM (SELECT list_sum(list_transform(range(16), lambda i: CASE WHEN i % 2 = 1 THEN CAST(v[i + 1] AS INT) WHEN CAST(v[i + 1] AS INT) > 4 THEN CAST(v[i + 1] AS INT) * 2 - 9 ELSE CAST(v[i + 1] AS INT) * 2 END)) AS s FROM (SELECT unnest(regexp_extract_all(text, '\\b[0-9]{16}\\b')) AS v FROM documents))")
_same("date_generalise", f"SELECT person_id, year(birth_date) AS y, CAST(floor(year(birth_date) / 10.0) * 10 AS INT) AS decade FROM {P}")
_same("date_shift", f"SELECT person_id, birth_date + CAST(person_id % 61 - 30 AS INT) AS d FROM {P}")
_same("math_bands", "SELECT c_custkey, CAST(floor(c_acctbal / 500) AS BIGINT) AS band FROM customer")
_same("null_coalesce", "SELECT d.doc_id, coalesce(quality, -1) AS q, nullif(toxic, 0) AS t FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
_same("json_props", "SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k FROM events", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
_same("map_sa_hist", f"SELECT gender, diagnosis, count(*) AS n FROM {P} GROUP BY gender, diagnosis")


@query("arr_ngrams", "SELECT item_id, count(*) AS n FROM (SELECT item_id, unnest(range(1, greatest(len(string_split(text, ' ')) - 1, 1))) FROM benchmark) b GROUP BY 1")
def arr_ngrams(spark, d):
    b = load(spark, d, "benchmark").select("item_id", F.split("text", " ").alias("w")).where(F.size("w") >= 3)
    return b.select("item_id", F.size(F.transform(F.sequence(F.lit(1), F.size("w") - 2), lambda i: F.array_join(F.slice("w", i, 3), " "))).cast("long").alias("n"))


# sources and sinks: write in a format under the shared folder and read back
for _fmt in ("csv", "json", "orc"):

    def _trip(spark, d, fmt=_fmt):
        path = own_folder(spark, f"trip_{fmt}_")
        c = load(spark, d, "customer")
        c.write.format(fmt).option("header", "true").save(path)
        return spark.read.format(fmt).schema(c.schema).option("header", "true").load(path)

    query(f"roundtrip_{_fmt}", "SELECT * FROM customer")(_trip)


@query("sink_partitioned", f"SELECT release_id, count(*) AS n FROM ({synth.RELEASES}) r GROUP BY 1")
def sink_partitioned(spark, d):
    path = own_folder(spark, "releases_")
    synth.releases(spark, d).write.partitionBy("release_id").parquet(path)
    return spark.read.parquet(path).groupBy("release_id").agg(F.count("*").alias("n"))


@query("stored_table", "SELECT c_custkey FROM customer")
def stored_table(spark, d):
    return stored(load(spark, d, "customer").select("c_custkey"))


# streams, run to completion over the events table (complete mode equals the batch result)
query("stream_tumbling", "SELECT epoch_us(time_bucket(INTERVAL 1 DAY, ts)) // 1000000 AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")(lambda spark, d: sw.tumbling(spark, d))
query("stream_k_gate", "SELECT epoch_us(time_bucket(INTERVAL 1 DAY, ts)) // 1000000 AS start, event_type, count(*) AS n, count(DISTINCT user_id) AS persons FROM events GROUP BY 1, 2 HAVING count(DISTINCT user_id) >= 5")(lambda spark, d: sw.k_gate(spark, d, 5))
query("stream_sliding", "SELECT epoch_us(s) // 1000000 AS start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS s FROM events) x GROUP BY 1")(lambda spark, d: sw.sliding(spark, d))
query("stream_dedup", "SELECT DISTINCT user_id, event_type FROM events")(lambda spark, d: sw.dedup(spark, d))
query("stream_static_generalise", f"SELECT event_id, zip FROM (SELECT event_id, substr(zipcode, 1, 2) || '***' AS zip FROM events JOIN {P} ON user_id = person_id) x")(lambda spark, d: sw.static_join(spark, d))
query("stream_stateless_scrub", "SELECT doc_id, md5(regexp_replace(text, '[A-Za-z0-9._%+-]+@[A-Za-z0-9.-]+\\.[a-z]+', '[Email]', 'g')) AS h FROM documents")(lambda spark, d: sw.scrub(spark, d))
query("stream_session", "SELECT user_id, epoch_us(min(ts)) // 1000000 AS start, count(*) AS n FROM (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 1 HOUR THEN 0 ELSE 1 END AS fresh FROM events) a) b GROUP BY user_id, s")(lambda spark, d: sw.sessions(spark, d))
query("stream_hold_until_k", "SELECT event_type, count(DISTINCT user_id) AS persons FROM events GROUP BY 1 HAVING count(DISTINCT user_id) >= 5")(lambda spark, d: sw.held(spark, d, 5))


@query("stream_upsert", "SELECT coalesce(c_custkey, user_id) AS user_id, coalesce(c_mktsegment, v) AS segment FROM customer FULL OUTER JOIN (SELECT user_id, max(event_type) AS v FROM events GROUP BY 1) e ON c_custkey = user_id")
def stream_upsert(spark, d):
    """Persons completed, and unknown ones added, by batches of events."""
    view = load(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment"))
    return sw.upsert_batches(sw.table_stream(spark, d, "events").select("user_id", F.col("event_type").alias("segment")), view, "user_id", ["segment"])


# further operators around the methods, by the library's functions
@query("scan_customer", "SELECT c_custkey, c_name FROM customer")
def scan_customer(spark, d):
    return spark.read.schema("c_custkey long, c_name string").parquet(f"{d}/customer.parquet")


@query("join_left_view", f"SELECT person_id, count(o_orderkey) AS reports FROM {P} LEFT JOIN orders ON o_custkey = person_id GROUP BY 1")
def join_left_view(spark, d):
    o = load(spark, d, "orders").groupBy(F.col("o_custkey").alias("k")).agg(F.count("*").alias("reports"))
    p = synth.persons(spark, d).select("person_id")
    return p.join(o, F.col("person_id") == F.col("k"), "left").select("person_id", F.coalesce("reports", F.lit(0)).alias("reports"))


@query("join_span_overlap", f"WITH g AS ({synth.GOLD}) SELECT label, count(*) AS gold, count(*) FILTER (WHERE stop > start + 2) AS touched FROM g GROUP BY 1")
def join_span_overlap(spark, d):
    """Known spans that are touched by what was found two characters further on."""
    g = synth.gold(spark, d)
    return measures.overlap_scores(g.withColumns({"start": F.col("start") + 2, "stop": F.col("stop") + 2}), g)


_same("lateral_spans", "SELECT doc_id, v FROM documents, LATERAL explode(regexp_extract_all(text, '[0-9]{16}', 0)) AS x(v)", "SELECT doc_id, unnest(regexp_extract_all(text, '[0-9]{16}')) AS v FROM documents")


@query("agg_median_approx")
def agg_median_approx(spark, d):
    return synth.persons(spark, d).groupBy("gender").agg(F.percentile_approx("age", 0.5, 1000).alias("median"))


_ENT = "CAST(round((ln(sum(c)) - sum(c * ln(c)) / sum(c)) * 1000000) AS BIGINT)"


@query("agg_entropy", f"SELECT nation, {_ENT} AS entropy FROM (SELECT nation, diagnosis, count(*) AS c FROM {P} GROUP BY 1, 2) x GROUP BY 1")
def agg_entropy(spark, d):
    return pri.diversity(synth.persons(spark, d), ["nation"], "diagnosis").select("nation", "entropy")


@query("math_entropy", f"SELECT {_ENT} AS entropy FROM (SELECT gender, count(*) AS c FROM {P} GROUP BY 1) x")
def math_entropy(spark, d):
    return pri.diversity(synth.persons(spark, d).withColumn("every", F.lit(1)), ["every"], "gender").select("entropy")


@query("resolve_most_frequent", "SELECT o_custkey, 'priority' AS attribute, o_orderpriority AS value FROM (SELECT o_custkey, o_orderpriority, row_number() OVER (PARTITION BY o_custkey ORDER BY count(*) DESC, o_orderpriority) AS r FROM orders GROUP BY 1, 2) x WHERE r = 1")
def resolve_most_frequent(spark, d):
    o = load(spark, d, "orders").select("o_custkey", F.lit("priority").alias("attribute"), F.col("o_orderpriority").alias("value"))
    return linking.resolve(o, "o_custkey", "most_frequent")


@query("pivot_identifier_view", f"SELECT person_id, gender, zipcode FROM {P}")
def pivot_identifier_view(spark, d):
    long = synth.persons(spark, d).unpivot("person_id", ["gender", "zipcode"], "attribute", "value")
    return linking.identifier_view(long, "person_id", ("gender", "zipcode"))


_same("str_regexp_all", "SELECT doc_id, CAST(size(regexp_extract_all(text, '[0-9]+', 0)) AS BIGINT) AS n FROM documents WHERE text IS NOT NULL", "SELECT doc_id, len(regexp_extract_all(text, '[0-9]+')) AS n FROM documents WHERE text IS NOT NULL")
_same("str_overlay", f"SELECT person_id, overlay(record_no PLACING '**' FROM 4 FOR 2) AS v FROM {P}", f"SELECT person_id, substr(record_no, 1, 3) || '**' || substr(record_no, 6) AS v FROM {P}")
_same("date_age", f"SELECT person_id, datediff(DATE '2024-01-01', birth_date) AS days FROM {P}", f"SELECT person_id, date_diff('day', birth_date, DATE '2024-01-01') AS days FROM {P}")


@query("arr_tokens", r"SELECT item_id, len(regexp_extract_all(text, '[\p{L}]+|[0-9]+|[^\s\p{L}0-9]')) AS n FROM benchmark WHERE text IS NOT NULL")
def arr_tokens(spark, d):
    return load(spark, d, "benchmark").where("text IS NOT NULL").select("item_id", F.size(tokens(F.col("text"))).cast("long").alias("n"))


@query("arr_signature", f"WITH r AS ({synth.RELEASES}) SELECT r.release_id, person_id, s AS signature FROM r JOIN (SELECT release_id, gender, string_agg(DISTINCT sensitive, ',' ORDER BY sensitive) AS s FROM r GROUP BY 1, 2) g ON g.release_id = r.release_id AND g.gender = r.gender")
def arr_signature(spark, d):
    return pri.signatures(synth.releases(spark, d), ["gender"], 2).select("release_id", "person_id", "signature")


_same("json_report", "SELECT to_json(named_struct('id', o_orderkey, 'status', o_orderstatus)) AS j FROM orders", "SELECT '{\"id\":' || o_orderkey || ',\"status\":\"' || o_orderstatus || '\"}' AS j FROM orders")
