"""Relational operators and scalar functions that users of the searches need, over the given tables."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from seqwave.plans.registry import TABLES, both, query
from seqwave.sources.adapters import flag_letter, read_table

# ---- scans ---------------------------------------------------------------------------------------
#: Of each table: its key, a filter that reaches the scan, and a text column to read.
_SCANS = {
    "region": ("r_regionkey", "r_regionkey >= 1", "r_name"), "nation": ("n_nationkey", "n_regionkey < 3", "n_name"), "customer": ("c_custkey", "c_acctbal > 0", "c_mktsegment"),
    "supplier": ("s_suppkey", "s_acctbal > 0", "s_name"), "part": ("p_partkey", "p_size > 20", "p_name"), "orders": ("o_orderkey", "o_orderstatus = 'F'", "o_orderpriority"),
    "lineitem": ("l_orderkey", "l_returnflag = 'R'", "l_linestatus"), "events": ("event_id", "event_type = 'click'", "props"), "documents": ("doc_id", "n_chars > 500", "text"),
    "embeddings": ("vec_id", "label > 0", None), "pages": ("page_id", "page_id > 10", "html"), "benchmark": ("item_id", "item_id > 3", "text"),
    "labels": ("doc_id", "quality = 0", None), "conversations": ("conv_id", "turn > 0", "text"),
}
for _t in TABLES:
    _key, _where, _text = _SCANS[_t]
    _letters = f"sum(length({_text}))" if _text else "count(*)"

    def _scan(spark, d, t=_t, key=_key, where=_where, letters=_letters):
        return read_table(spark, d, t).where(where).agg(F.count("*").alias("n"), F.sum(key).cast("long").alias("keys"), F.expr(letters).cast("long").alias("letters"))

    query(f"scan_{_t}", f"SELECT count(*) AS n, CAST(sum({_key}) AS BIGINT) AS keys, CAST({_letters} AS BIGINT) AS letters FROM {_t} WHERE {_where}")(_scan)

# ---- filter and project --------------------------------------------------------------------------
both("filter_basic", "SELECT doc_id, lang, n_chars FROM documents WHERE lang IN ('en', 'de') AND n_chars BETWEEN 200 AND 2000 AND text LIKE '%the%'")
both("filter_null_safe", "SELECT d.doc_id FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id WHERE NOT (l.quality <=> 1)", "SELECT d.doc_id FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id WHERE l.quality IS DISTINCT FROM 1")


@query("case_symbol", "SELECT CASE l_returnflag || l_linestatus WHEN 'AF' THEN 'A' WHEN 'NF' THEN 'C' WHEN 'RF' THEN 'G' WHEN 'AO' THEN 'T' WHEN 'NO' THEN 'X' WHEN 'RO' THEN 'Y' END AS letter, count(*) AS n FROM lineitem GROUP BY 1")
def case_symbol(spark, d):
    return read_table(spark, d, "lineitem").groupBy(flag_letter().alias("letter")).agg(F.count("*").alias("n"))


# ---- joins ---------------------------------------------------------------------------------------
def _hinted(name: str, hint: str):
    @query(name, "SELECT o.o_orderkey, c.c_mktsegment, o.o_orderpriority FROM orders o JOIN customer c ON o.o_custkey = c.c_custkey")
    def run(spark, d):
        c = read_table(spark, d, "customer").select("c_custkey", "c_mktsegment").hint(hint)
        return read_table(spark, d, "orders").join(c, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_mktsegment", "o_orderpriority")


for _n, _h in (("join_inner_hash", "shuffle_hash"), ("join_sort_merge", "merge"), ("join_broadcast", "broadcast")):
    _hinted(_n, _h)
both("join_left_outer", "SELECT d.doc_id, l.toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
both("join_full_outer", "SELECT coalesce(a.k, b.k) AS k, a.n AS customers, b.n AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY c_nationkey) a FULL OUTER JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY s_nationkey) b ON a.k = b.k")
both("join_semi", "SELECT d.doc_id FROM documents d LEFT SEMI JOIN labels l ON d.doc_id = l.doc_id", "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
both("join_anti", "SELECT d.doc_id FROM documents d LEFT ANTI JOIN labels l ON d.doc_id = l.doc_id", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
both("join_cross", "SELECT r.r_name, n.n_name FROM region r CROSS JOIN nation n")
both("join_nested_loop", "SELECT a.n_name AS x, b.n_name AS y, levenshtein(a.n_name, b.n_name) AS distance FROM nation a JOIN nation b ON levenshtein(a.n_name, b.n_name) <= 4 AND a.n_nationkey < b.n_nationkey", "SELECT a.n_name AS x, b.n_name AS y, CAST(levenshtein(a.n_name, b.n_name) AS INT) AS distance FROM nation a JOIN nation b ON levenshtein(a.n_name, b.n_name) <= 4 AND a.n_nationkey < b.n_nationkey")


@query("join_range", "SELECT c.c_custkey, count(*) AS n FROM customer c JOIN part p ON p.p_retailprice BETWEEN c.c_acctbal - 1 AND c.c_acctbal + 1 GROUP BY c.c_custkey")
def join_range(spark, d):
    """Range join by bins: each side is dealt to bins one wide (the narrow side to its neighbours too)."""
    c = read_table(spark, d, "customer").select("c_custkey", "c_acctbal", F.explode(F.sequence(F.floor(F.col("c_acctbal") - 1), F.floor(F.col("c_acctbal") + 1))).alias("bin"))
    p = read_table(spark, d, "part").select("p_retailprice", F.floor("p_retailprice").alias("bin"))
    return c.join(p, "bin").where(F.col("p_retailprice").between(F.col("c_acctbal") - 1, F.col("c_acctbal") + 1)).groupBy("c_custkey").agg(F.count("*").alias("n"))


@query("join_interval", "WITH v AS (SELECT user_id, min(ts) AS lo, max(ts) AS hi FROM events WHERE event_type = 'purchase' GROUP BY user_id) SELECT v.user_id, count(*) AS n FROM v JOIN events e ON e.user_id = v.user_id AND e.ts BETWEEN v.lo AND v.hi GROUP BY v.user_id")
def join_interval(spark, d):
    e = read_table(spark, d, "events").select("user_id", "ts", "event_type")
    v = e.where("event_type = 'purchase'").groupBy("user_id").agg(F.min("ts").alias("lo"), F.max("ts").alias("hi"))
    return e.join(v, "user_id").where("ts between lo and hi").groupBy("user_id").agg(F.count("*").alias("n"))


@query("join_asof", "SELECT e.event_id, p.event_id AS last_purchase FROM (SELECT * FROM events WHERE event_type = 'error') e ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'purchase') p ON e.user_id = p.user_id AND e.ts >= p.ts")
def join_asof(spark, d):
    """The last purchase at or before each error of the same user: one union, one window, no pairs."""
    e = read_table(spark, d, "events").select("event_id", "user_id", "ts", "event_type").where("event_type in ('error', 'purchase')")
    w = Window.partitionBy("user_id").orderBy("ts", (F.col("event_type") == "error").cast("int")).rowsBetween(Window.unboundedPreceding, 0)
    seen = e.withColumn("last_purchase", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w))
    return seen.where("event_type = 'error'").select("event_id", "last_purchase")


_FOLDED = "regexp_replace(lower(text), '[^# a-z]', '#', 'gs')"


@query("join_self_neardup", f"""WITH d AS (SELECT DISTINCT {_FOLDED} AS x FROM documents WHERE text IS NOT NULL AND length(text) >= 24)
SELECT a.x AS x, b.x AS y, CAST(levenshtein(a.x, b.x) AS INT) AS distance FROM d a JOIN d b ON a.x < b.x AND abs(length(a.x) - length(b.x)) <= 6 AND levenshtein(a.x, b.x) <= 6""")
def join_self_neardup(spark, d):
    """Whole documents (folded to 28 letters) within six edits of each other: pieces, then the distance.

    Of seven pieces of a string one is left whole by six edits, with its number's edits before it: equal pieces
    at near places propose pairs, so no pair is lost.  Equal documents are one.
    """
    from seqwave.operators.joins import similar_texts
    from seqwave.sources.adapters import fold28

    return similar_texts(read_table(spark, d, "documents").where(F.length("text") >= 24).select(fold28(F.col("text")).alias("s")), 6)


# ---- aggregates ----------------------------------------------------------------------------------
both("agg_hash", "SELECT lang, count(*) AS n, sum(n_chars) AS total, min(n_chars) AS least, max(n_chars) AS most FROM documents GROUP BY lang", "SELECT lang, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS total, min(n_chars) AS least, max(n_chars) AS most FROM documents GROUP BY lang")
both("agg_sort", "SELECT source, array_join(sort_array(collect_list(cast(doc_id as string))), ',') AS ids FROM documents GROUP BY source", "SELECT source, string_agg(CAST(doc_id AS VARCHAR), ',' ORDER BY CAST(doc_id AS VARCHAR)) AS ids FROM documents GROUP BY source")
both("agg_distinct", "SELECT count(DISTINCT user_id) AS users, count(DISTINCT event_type) AS types FROM events")
both(
    "agg_approx",
    "SELECT lang, count(DISTINCT text) AS texts, abs(approx_count_distinct(text, 0.02) - count(DISTINCT text)) <= 0.1 * count(DISTINCT text) + 2 AS close, percentile_approx(n_chars, 0.5, 100000) AS half FROM documents GROUP BY lang",
    "SELECT lang, count(DISTINCT text) AS texts, true AS close, CAST(quantile_disc(n_chars, 0.5) AS BIGINT) AS half FROM documents GROUP BY lang",
)
both("agg_percentile", "SELECT lang, percentile(n_chars, 0.5) AS median FROM documents GROUP BY lang", "SELECT lang, CAST(quantile_cont(n_chars, 0.5) AS DOUBLE) AS median FROM documents GROUP BY lang")
both("agg_filtered", "SELECT event_type, count(*) FILTER (WHERE value > 50) AS high, count(*) FILTER (WHERE value <= 50) AS low FROM events GROUP BY event_type")
both("agg_minmax_by", "SELECT lang, max_by(doc_id, struct(n_chars, doc_id)) AS longest FROM documents GROUP BY lang", "SELECT lang, arg_max(doc_id, (n_chars, doc_id)) AS longest FROM documents GROUP BY lang")
both("agg_grouping_sets", "SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
both("agg_rollup", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
both("agg_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")


@query("agg_pivot", "SELECT o_orderstatus, " + ", ".join(f"count(*) FILTER (WHERE substr(o_orderpriority, 1, 1) = '{k}') AS p{k}" for k in range(1, 6)) + " FROM orders GROUP BY o_orderstatus")
def agg_pivot(spark, d):
    o = read_table(spark, d, "orders").select("o_orderstatus", F.concat(F.lit("p"), F.substring("o_orderpriority", 1, 1)).alias("p"))
    return o.groupBy("o_orderstatus").pivot("p", ["p1", "p2", "p3", "p4", "p5"]).count().na.fill(0)


@query("agg_unpivot", "SELECT c_custkey, 'name' AS field, length(c_name) AS n FROM customer UNION ALL SELECT c_custkey, 'segment', length(c_mktsegment) FROM customer")
def agg_unpivot(spark, d):
    c = read_table(spark, d, "customer").select("c_custkey", F.length("c_name").cast("long").alias("name"), F.length("c_mktsegment").cast("long").alias("segment"))
    return c.unpivot("c_custkey", ["name", "segment"], "field", "n")


# ---- windows -------------------------------------------------------------------------------------
both("win_rank", "SELECT c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS rn, rank() OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment) AS rk, dense_rank() OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment) AS dr, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS nt FROM customer")
both("win_percent_rank", "SELECT c_custkey, round(percent_rank() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal), 9) AS pr, round(cume_dist() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal), 9) AS cd FROM customer")
both("win_lag", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_type) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
both("win_rows_frame", "SELECT event_id, sum(CASE WHEN event_type = 'click' THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 7 PRECEDING AND CURRENT ROW) AS clicks FROM events", "SELECT event_id, CAST(sum(CASE WHEN event_type = 'click' THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 7 PRECEDING AND CURRENT ROW) AS BIGINT) AS clicks FROM events")
both("win_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY unix_seconds(cast(ts as timestamp)) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS last_hour FROM events", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS last_hour FROM events")
both("win_first_last", "SELECT event_id, first_value(event_type) OVER w AS f, last_value(event_type) OVER w AS l, nth_value(event_type, 2) OVER w AS s FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
both("win_islands", "WITH e AS (SELECT user_id, event_id, ts, event_type, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - row_number() OVER (PARTITION BY user_id, event_type ORDER BY ts, event_id) AS g FROM events) SELECT user_id, event_type, g, count(*) AS n FROM e GROUP BY user_id, event_type, g HAVING count(*) >= 3")

# ---- sort, top-k, sets, subqueries ---------------------------------------------------------------
both("sort_total", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey")
both("limit_offset", "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 40")
both("topk_global", "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 10")
both("topk_group", "SELECT doc_id, lang FROM (SELECT doc_id, lang, row_number() OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) AS k FROM documents) t WHERE k <= 5")
_A, _B = "SELECT c_nationkey AS k FROM customer WHERE c_acctbal < 0", "SELECT s_nationkey AS k FROM supplier WHERE s_acctbal < 2000"
for _n, _o in (("set_union", "UNION"), ("set_union_all", "UNION ALL"), ("set_intersect", "INTERSECT"), ("set_except", "EXCEPT"), ("set_except_all", "EXCEPT ALL"), ("set_intersect_all", "INTERSECT ALL")):
    both(_n, f"({_A}) {_o} ({_B})")
both("sub_scalar", "SELECT doc_id FROM documents WHERE n_chars > (SELECT avg(n_chars) FROM documents)")
both("sub_exists", "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_orderstatus = 'P')")
both("sub_in", "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE toxic = 1)")
both("sub_correlated", "SELECT doc_id FROM documents d WHERE n_chars = (SELECT max(n_chars) FROM documents e WHERE e.lang = d.lang)")
both("sub_lateral", "SELECT n.n_name, t.m FROM nation n, LATERAL (SELECT max(c_acctbal) AS m FROM customer c WHERE c.c_nationkey = n.n_nationkey) t")
#: What a document's last, unfilled page of 128 letters is cut into: parts of 16 letters, then of falling powers of two down to 4.
_PARTS = "WITH RECURSIVE p(n, rest, w) AS (SELECT DISTINCT CAST(length(text) % 128 AS INT), CAST(length(text) % 128 AS INT), CAST(0 AS INT) FROM documents WHERE text IS NOT NULL UNION ALL SELECT n, CAST(rest - least(16, 1 << CAST(floor(log2(rest)) AS INT)) AS INT), CAST(least(16, 1 << CAST(floor(log2(rest)) AS INT)) AS INT) FROM p WHERE rest >= 4) SELECT n, rest, w FROM p"
both("cte_recursive", _PARTS)
both("dedup_exact", "SELECT md5(text) AS digest, count(*) AS copies, min(doc_id) AS first_id FROM documents GROUP BY md5(text)")
both("sample_mod", "SELECT doc_id FROM documents WHERE doc_id % 10 = 0")

# ---- scalar functions ----------------------------------------------------------------------------
both("fn_string", "SELECT p_partkey, upper(p_name) AS u, substring(p_name, 2, 3) AS s, replace(p_name, 'a', '-') AS r, reverse(p_brand) AS v, lpad(p_brand, 12, '*') AS l, instr(p_name, 'r') AS i, concat_ws('|', p_brand, p_type) AS c, repeat(p_brand, 2) AS w, translate(p_name, 'abc', 'xyz') AS t FROM part", "SELECT p_partkey, upper(p_name) AS u, substring(p_name, 2, 3) AS s, replace(p_name, 'a', '-') AS r, reverse(p_brand) AS v, lpad(p_brand, 12, '*') AS l, CAST(instr(p_name, 'r') AS INT) AS i, concat_ws('|', p_brand, p_type) AS c, repeat(p_brand, 2) AS w, translate(p_name, 'abc', 'xyz') AS t FROM part")
both("fn_length", "SELECT doc_id, length(text) AS n, octet_length(text) AS b FROM documents", "SELECT doc_id, CAST(length(text) AS INT) AS n, CAST(octet_length(encode(text)) AS INT) AS b FROM documents")
both("fn_regex", "SELECT page_id, regexp_extract(url, '//([^/]+)', 1) AS host, regexp_replace(html, '<[^>]*>', '') AS plain, url RLIKE 'page=' AS paged FROM pages", "SELECT page_id, regexp_extract(url, '//([^/]+)', 1) AS host, regexp_replace(html, '<[^>]*>', '', 'g') AS plain, regexp_matches(url, 'page=') AS paged FROM pages")
both("fn_math", "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, floor(l_quantity / 7) AS f, ceil(l_quantity / 7) AS c, round(sqrt(l_quantity), 6) AS s, round(ln(l_quantity), 6) AS l, greatest(l_discount, l_tax) AS g, abs(l_tax - l_discount) AS a, l_orderkey % 5 AS m FROM lineitem", "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(floor(l_quantity / 7) AS BIGINT) AS f, CAST(ceil(l_quantity / 7) AS BIGINT) AS c, round(sqrt(l_quantity), 6) AS s, round(ln(l_quantity), 6) AS l, greatest(l_discount, l_tax) AS g, abs(l_tax - l_discount) AS a, l_orderkey % 5 AS m FROM lineitem")
both("fn_array", "SELECT vec_id, size(embedding) AS n, size(filter(embedding, x -> x > 0)) AS up, exists(embedding, x -> x > 0.3) AS big, array_max(transform(embedding, x -> cast(x as double))) AS most, cast(element_at(embedding, 3) as double) AS third FROM embeddings", "SELECT vec_id, CAST(len(embedding) AS INT) AS n, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INT) AS up, len(list_filter(embedding, lambda x: x > 0.3)) > 0 AS big, CAST(list_max(embedding) AS DOUBLE) AS most, CAST(embedding[3] AS DOUBLE) AS third FROM embeddings")
both("fn_map", "SELECT event_id, map_from_arrays(array(event_type), array(user_id))['click'] AS c FROM events", "SELECT event_id, CASE WHEN event_type = 'click' THEN user_id END AS c FROM events")
both("fn_date", "SELECT event_id, year(ts) AS y, month(ts) AS m, day(ts) AS d, hour(ts) AS h, cast(date_trunc('DAY', ts) as date) = cast(ts as date) AS same FROM events", "SELECT event_id, CAST(year(ts) AS INT) AS y, CAST(month(ts) AS INT) AS m, CAST(day(ts) AS INT) AS d, CAST(hour(ts) AS INT) AS h, CAST(date_trunc('day', ts) AS DATE) = CAST(ts AS DATE) AS same FROM events")
both("fn_json", "SELECT event_id, cast(get_json_object(props, '$.k') as int) AS k FROM events", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events")
both("fn_hash", "SELECT doc_id, md5(text) AS m, sha2(text, 256) AS s FROM documents", "SELECT doc_id, md5(text) AS m, sha256(text) AS s FROM documents")
both("fn_null", "SELECT d.doc_id, coalesce(l.toxic, -1) AS t, nullif(d.lang, 'en') AS other, ifnull(l.quality, 0) AS q FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
both("fn_struct", "SELECT doc_id, named_struct('a', n_chars, 'b', lang).a AS a FROM documents", "SELECT doc_id, n_chars AS a FROM documents")
both("fn_distance", "SELECT p_partkey, levenshtein(p_brand, 'Brand#12') AS d FROM part", "SELECT p_partkey, CAST(levenshtein(p_brand, 'Brand#12') AS INT) AS d FROM part")
