"""Operators around the methods, each a query over the star schema, events, texts or vectors.

Most are one SQL text that both engines run: the plan is declared, and Catalyst picks the physical strategy. Where a physical
operator is the point (a join strategy, a range join, an as-of join), the DataFrame form asks for it, behind a checked bound
where something is broadcast.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pairsieve.plans.staging import views

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

#: One text for both engines.
SHARED = {
    "op_project": "SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS net, CASE WHEN l_quantity > 25 THEN 'bulk' ELSE 'small' END AS size_class FROM lineitem",
    "op_filter_between": "SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND l_shipdate >= TIMESTAMP '1995-01-01 00:00:00'",
    "op_filter_like": "SELECT p_partkey, p_name FROM part WHERE p_type LIKE '%A%' AND p_size <> 5",
    "op_filter_null_safe": "SELECT d.doc_id, l.quality IS NOT DISTINCT FROM 1 AS is_good FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id",
    "op_join_left": "SELECT c_custkey, count(o_orderkey) AS n_orders FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey",
    "op_join_right": "SELECT n_name, count(s_suppkey) AS n_suppliers FROM supplier RIGHT JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name",
    "op_join_full": "SELECT coalesce(d.doc_id, l.doc_id) AS doc_id, d.lang, l.toxic FROM documents d FULL OUTER JOIN labels l ON d.doc_id = l.doc_id",
    "op_join_semi": "SELECT c_custkey FROM customer LEFT SEMI JOIN orders ON c_custkey = o_custkey",
    "op_join_anti": "SELECT c_custkey FROM customer LEFT ANTI JOIN (SELECT o_custkey FROM orders WHERE o_totalprice > 200000) o ON c_custkey = o_custkey",
    "op_join_self": "SELECT a.conv_id, a.turn, a.role AS role, b.role AS next_role FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1",
    "op_join_cross": "SELECT r_name, f.l_returnflag AS flag FROM region CROSS JOIN (SELECT DISTINCT l_returnflag FROM lineitem) f",
    "op_join_theta": "SELECT a.n_nationkey AS a_key, b.n_nationkey AS b_key FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_name < b.n_name",
    "op_join_star": "SELECT n_name, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name",
    "op_agg_pricing": "SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS sum_qty, round(sum(l_extendedprice), 2) AS sum_base, round(avg(l_discount), 6) AS avg_disc, count(*) AS n FROM lineitem WHERE l_shipdate <= TIMESTAMP '1998-09-02 00:00:00' GROUP BY l_returnflag, l_linestatus",
    "op_agg_distinct": "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type",
    "op_agg_stats": "SELECT event_type, round(stddev_samp(value), 6) AS sd, round(var_pop(value), 6) AS var, round(corr(value, user_id), 6) AS cor, round(covar_pop(value, user_id), 4) AS cov FROM events GROUP BY event_type",
    "op_agg_minmax_by": "SELECT l_returnflag, max_by(l_orderkey, l_extendedprice * 1000000 + l_orderkey) AS dearest, min_by(l_orderkey, l_extendedprice * 1000000 + l_orderkey) AS cheapest FROM lineitem GROUP BY l_returnflag",
    "op_agg_bool": "SELECT o_orderstatus, bool_or(o_totalprice > 400000) AS any_large, bool_and(o_totalprice > 1000) AS all_large FROM orders GROUP BY o_orderstatus",
    "op_agg_percentile": "SELECT o_orderpriority, round(percentile_cont(0.5) WITHIN GROUP (ORDER BY o_totalprice), 4) AS median_price FROM orders GROUP BY o_orderpriority",
    "op_agg_filter": "SELECT l_linestatus, count(*) FILTER (WHERE l_discount > 0.05) AS discounted, round(sum(l_tax) FILTER (WHERE l_quantity < 10), 4) AS tax FROM lineitem GROUP BY l_linestatus",
    "op_agg_having": "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) > 12",
    "op_agg_rollup": "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)",
    "op_agg_cube": "SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)",
    "op_agg_grouping_sets": "SELECT lang, source, grouping(lang) AS no_lang, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())",
    "op_win_ranks": "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS quarter FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderpriority)",
    "op_win_distribution": "SELECT o_orderkey, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM orders WINDOW w AS (PARTITION BY o_orderstatus ORDER BY o_totalprice, o_orderkey)",
    "op_win_lag_lead": "SELECT event_id, round(value - lag(value) OVER w, 6) AS step, lead(event_type) OVER w AS next_type FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
    "op_win_running": "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 4) AS running FROM events",
    "op_win_moving": "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 6) AS moving FROM events",
    "op_win_first_last": "SELECT event_id, first_value(event_type) OVER w AS first_type, last_value(event_type) OVER w AS last_type, nth_value(event_type, 2) OVER w AS second_type FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)",
    "op_win_range_interval": "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL '1' HOUR PRECEDING AND CURRENT ROW) AS last_hour FROM events",
    "op_sort_topk": "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 100",
    "op_sort_topk_group": "SELECT c_custkey, c_nationkey FROM (SELECT c_custkey, c_nationkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS rn FROM customer) x WHERE rn <= 3",
    "op_sort_offset": "SELECT s_suppkey FROM supplier ORDER BY s_acctbal, s_suppkey LIMIT 20 OFFSET 5",
    "op_sort_nulls": "SELECT doc_id, quality FROM (SELECT d.doc_id, l.quality FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id) x ORDER BY quality DESC NULLS LAST, doc_id LIMIT 50",
    "op_set_union": "SELECT c_nationkey AS nation FROM customer UNION SELECT s_nationkey FROM supplier",
    "op_set_union_all": "SELECT c_nationkey AS nation FROM customer UNION ALL SELECT s_nationkey FROM supplier",
    "op_set_intersect": "SELECT c_nationkey AS nation FROM customer INTERSECT SELECT s_nationkey FROM supplier",
    "op_set_intersect_all": "SELECT c_nationkey AS nation FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier",
    "op_set_except": "SELECT doc_id FROM documents EXCEPT SELECT doc_id FROM labels",
    "op_set_except_all": "SELECT c_nationkey AS nation FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier",
    "op_set_distinct": "SELECT DISTINCT lang, source FROM documents",
    "op_str_basic": "SELECT p_partkey, upper(p_name) AS up, trim(concat('  ', p_brand, ' ')) AS t, substr(p_type, 1, 5) AS head, replace(p_name, 'e', '3') AS r, length(p_name) AS n, reverse(p_brand) AS rev FROM part",
    "op_str_pad": "SELECT s_suppkey, lpad(CAST(s_suppkey AS STRING), 8, '0') AS padded, rpad(s_name, 30, '.') AS wide, instr(s_name, '#') AS at, concat_ws('-', s_name, 'x') AS joined FROM supplier",
    "op_str_hash": "SELECT c_custkey, md5(c_name) AS h, ascii(c_name) AS a, translate(c_mktsegment, 'AEIOU', 'aeiou') AS t FROM customer",
    "op_str_distance": "SELECT a.n_name AS a_name, b.n_name AS b_name, levenshtein(a.n_name, b.n_name) AS d FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey",
    "op_math": "SELECT o_orderkey, round(ln(o_totalprice), 6) AS l, round(sqrt(o_totalprice), 6) AS s, round(power(o_totalprice, 0.25), 6) AS p, CAST(floor(o_totalprice) AS BIGINT) AS f, CAST(ceil(o_totalprice) AS BIGINT) AS c, abs(-o_totalprice) AS a, greatest(o_totalprice, 1000.0) AS g, least(o_totalprice, 1000.0) AS le, o_orderkey % 7 AS m, sign(o_totalprice - 100000) AS sg FROM orders",
    "op_math_bits": "SELECT o_orderkey, o_orderkey & 255 AS a, o_orderkey | 3 AS o, bit_count(o_orderkey) AS b FROM orders",
    "op_math_decimal": "SELECT l_orderkey, l_linenumber, CAST(l_extendedprice AS DECIMAL(12, 2)) * CAST(l_discount AS DECIMAL(4, 2)) AS cut FROM lineitem",
    "op_date_parts": "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, day(o_orderdate) AS d, quarter(o_orderdate) AS q, date_trunc('month', o_orderdate) AS first_day FROM orders",
    "op_subq_scalar": "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM orders)",
    "op_subq_exists": "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 300000)",
    "op_subq_in": "SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_quantity > 45)",
    "op_subq_not_exists": "SELECT c_custkey FROM customer c WHERE NOT EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 200000)",
    "op_subq_correlated": "SELECT o.o_orderkey FROM orders o WHERE o.o_totalprice = (SELECT max(i.o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)",
    "op_case_pivot": "SELECT source, sum(CASE WHEN lang = 'en' THEN 1 ELSE 0 END) AS en, sum(CASE WHEN lang = 'de' THEN 1 ELSE 0 END) AS de, sum(CASE WHEN lang = 'fr' THEN 1 ELSE 0 END) AS fr FROM documents GROUP BY source",
    "op_nullif_coalesce": "SELECT l_orderkey, l_linenumber, coalesce(nullif(l_returnflag, 'N'), 'none') AS flag FROM lineitem",
}

#: A text per engine.
EACH = {
    "op_scan_pruned": ("SELECT o_orderkey, o_totalprice FROM orders WHERE o_orderpriority = '1-URGENT'", "SELECT o_orderkey, o_totalprice FROM orders WHERE o_orderpriority = '1-URGENT'"),
    "op_agg_mode": ("SELECT lang, source, n FROM (SELECT lang, source, count(*) AS n, row_number() OVER (PARTITION BY lang ORDER BY count(*) DESC, source) AS rn FROM documents GROUP BY lang, source) WHERE rn = 1",) * 2,
    "op_agg_collect": ("SELECT o_custkey, array_join(array_sort(collect_list(CAST(o_orderkey AS STRING))), ',') AS orders FROM orders GROUP BY o_custkey", "SELECT o_custkey, array_to_string(list_sort(list(o_orderkey::VARCHAR)), ',') AS orders FROM orders GROUP BY o_custkey"),
    "op_agg_pivot": ("SELECT * FROM (SELECT l_returnflag, l_linestatus, l_quantity FROM lineitem) PIVOT (count(l_quantity) FOR l_linestatus IN ('O' AS o, 'F' AS f))", "SELECT l_returnflag, count(*) FILTER (l_linestatus = 'O') AS o, count(*) FILTER (l_linestatus = 'F') AS f FROM lineitem GROUP BY 1"),
    "op_unpivot": ("SELECT doc_id, label, flag FROM labels UNPIVOT (flag FOR label IN (quality, toxic))", "SELECT doc_id, label, flag FROM labels UNPIVOT (flag FOR label IN (quality, toxic))"),
    "op_str_regex": (r"SELECT page_id, regexp_extract(url, '^(https?)://([^/]+)', 2) AS host, regexp_replace(url, '[0-9]+', '#') AS shape, url RLIKE 'page=[0-9]' AS paged FROM pages", r"SELECT page_id, regexp_extract(url, '^(https?)://([^/]+)', 2) AS host, regexp_replace(url, '[0-9]+', '#', 'g') AS shape, regexp_matches(url, 'page=[0-9]') AS paged FROM pages"),
    "op_str_split": ("SELECT page_id, size(split(url, '/')) AS parts, element_at(split(url, '/'), -1) AS last FROM pages", "SELECT page_id, len(string_split(url, '/')) AS parts, string_split(url, '/')[-1] AS last FROM pages"),
    "op_str_sha": ("SELECT page_id, sha2(html, 256) AS h, length(html) AS n FROM pages", "SELECT page_id, sha256(html) AS h, length(html) AS n FROM pages"),
    "op_date_arith": ("SELECT o_orderkey, datediff(DATE '1998-12-31', CAST(o_orderdate AS DATE)) AS age, CAST(add_months(CAST(o_orderdate AS DATE), 2) AS STRING) AS later, date_format(o_orderdate, 'yyyy/MM/dd') AS shown, CAST(last_day(o_orderdate) AS STRING) AS month_end FROM orders", "SELECT o_orderkey, date_diff('day', o_orderdate::DATE, DATE '1998-12-31') AS age, (o_orderdate::DATE + INTERVAL 2 MONTH)::DATE::VARCHAR AS later, strftime(o_orderdate, '%Y/%m/%d') AS shown, last_day(o_orderdate)::VARCHAR AS month_end FROM orders"),
    "op_date_bucket": ("SELECT CAST(w.start AS TIMESTAMP_NTZ) AS start, n FROM (SELECT window(CAST(ts AS TIMESTAMP), '1 hour') AS w, count(*) AS n FROM events GROUP BY 1)", "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, count(*) AS n FROM events GROUP BY 1"),
    "op_math_bucket": ("SELECT width_bucket(o_totalprice, 0, 600000, 60) AS b, count(*) AS n FROM orders GROUP BY 1", "SELECT least(61, floor(o_totalprice / 10000)::BIGINT + 1) AS b, count(*) AS n FROM orders GROUP BY 1"),
    "op_math_try": ("SELECT event_id, round(try_divide(1.0D, value), 6) AS inverse FROM events", "SELECT event_id, round(CASE WHEN value = 0 THEN NULL ELSE 1.0 / value END, 6) AS inverse FROM events"),
    "op_array_hof": ("SELECT vec_id, round(aggregate(transform(embedding, x -> CAST(x AS DOUBLE) * x), 0D, (a, x) -> a + x), 6) AS norm2, size(filter(embedding, x -> x > 0)) AS positive, exists(embedding, x -> x > 0.3) AS spiky FROM embeddings", "SELECT vec_id, round(list_sum([x::DOUBLE * x FOR x IN embedding]), 6) AS norm2, len([x FOR x IN embedding IF x > 0]) AS positive, len([x FOR x IN embedding IF x > 0.3]) > 0 AS spiky FROM embeddings"),
    "op_array_sets": ("SELECT item_id, size(array_distinct(split(text, ' '))) AS kinds, size(array_intersect(split(text, ' '), array('the', 'of', 'and'))) AS common, size(array_except(array('the', 'of', 'zzz'), split(text, ' '))) AS missing FROM benchmark", "SELECT item_id, len(list_distinct(string_split(text, ' '))) AS kinds, len(list_intersect(string_split(text, ' '), ['the', 'of', 'and'])) AS common, len([x FOR x IN ['the', 'of', 'zzz'] IF NOT list_contains(string_split(text, ' '), x)]) AS missing FROM benchmark"),
    "op_array_slice": ("SELECT item_id, array_join(slice(split(text, ' '), 2, 3), '|') AS some, element_at(sort_array(split(text, ' ')), 1) AS first FROM benchmark", "SELECT item_id, array_to_string(string_split(text, ' ')[2:4], '|') AS some, list_sort(string_split(text, ' '))[1] AS first FROM benchmark"),
    "op_array_explode": ("SELECT item_id, pos, w FROM (SELECT item_id, posexplode(split(text, ' ')) AS (pos, w) FROM benchmark)", "SELECT item_id, generate_subscripts(string_split(text, ' '), 1) - 1 AS pos, unnest(string_split(text, ' ')) AS w FROM benchmark"),
    "op_map_histogram": ("SELECT item_id, map_from_entries(transform(array_distinct(w), x -> struct(x, size(filter(w, y -> y = x)))))['the'] AS n_the FROM (SELECT item_id, split(lower(text), ' ') AS w FROM benchmark)", "SELECT item_id, nullif(len([y FOR y IN w IF y = 'the']), 0) AS n_the FROM (SELECT item_id, string_split(lower(text), ' ') AS w FROM benchmark)"),
    "op_map_functions": ("SELECT doc_id, map_keys(map_filter(m, (k, v) -> v = 1))[0] AS first_on, size(transform_values(m, (k, v) -> v + 1)) AS n FROM (SELECT doc_id, map('quality', quality, 'toxic', toxic) AS m FROM labels WHERE quality = 1 OR toxic = 1)", "SELECT doc_id, CASE WHEN quality = 1 THEN 'quality' ELSE 'toxic' END AS first_on, 2 AS n FROM labels WHERE quality = 1 OR toxic = 1"),
    "op_html_links": ("SELECT page_id, size(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS links, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title FROM pages", "SELECT page_id, len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS links, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title FROM pages"),
    "op_url_parts": ("SELECT page_id, parse_url(url, 'HOST') AS host, coalesce(parse_url(url, 'PATH'), '') AS path FROM pages", r"SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) AS path FROM pages"),
    "op_json_object": ("SELECT event_id, props IS NOT NULL AND get_json_object(props, '$') IS NOT NULL AS valid FROM events", "SELECT event_id, props IS NOT NULL AND json_valid(props) AS valid FROM events"),
    "op_sample_hash": ("SELECT o_orderkey FROM orders WHERE conv(substr(md5(CAST(o_orderkey AS STRING)), 1, 4), 16, 10) % 100 < 5", "SELECT o_orderkey FROM orders WHERE ('0x' || substr(md5(o_orderkey::VARCHAR), 1, 4))::BIGINT % 100 < 5"),
    "op_sample_reservoir": ("SELECT lang, doc_id FROM (SELECT lang, doc_id, row_number() OVER (PARTITION BY lang ORDER BY md5(CAST(doc_id AS STRING))) AS rn FROM documents) WHERE rn <= 10", "SELECT lang, doc_id FROM (SELECT lang, doc_id, row_number() OVER (PARTITION BY lang ORDER BY md5(doc_id::VARCHAR)) AS rn FROM documents) WHERE rn <= 10"),
}


def _sql(text: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        views(spark, sf_dir, *[t for t in TABLES if t in text])
        return spark.sql(text)

    return run


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def hinted(hint: str):
    """Orders and customers by a named join strategy."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        c = read(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
        return read(spark, sf_dir, "orders").join(c.hint(hint), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_mktsegment")

    return run


def broadcast_checked(left: DataFrame, small: DataFrame, key: str, most_rows: int = 1_000_000) -> DataFrame:
    """A broadcast join behind a check of its size; a shuffled join beyond it."""
    fits = small.limit(most_rows + 1).count() <= most_rows
    return left.join(F.broadcast(small) if fits else small.hint("merge"), key)


def range_join(left: DataFrame, point: str, right: DataFrame, low: str, high: str, wide: float) -> DataFrame:
    """Rows whose ``point`` lies in [low, high]: both sides meet on buckets of width ``wide``, intervals in each bucket they touch."""
    a = left.withColumn("_b", F.floor(F.col(point) / wide))
    b = right.withColumn("_b", F.explode(F.sequence(F.floor(F.col(low) / wide), F.floor(F.col(high) / wide))))
    return a.join(b, "_b").filter(F.col(point).between(F.col(low), F.col(high))).drop("_b")


def asof(left: DataFrame, right: DataFrame, key: str, at: str, values: list[str]) -> DataFrame:
    """``left`` with the ``values`` of the last row of ``right`` at or before it: one union, one window, no pairs."""
    marked = left.withColumn("_own", F.lit(1)).withColumns({f"last_{v}": F.lit(None).cast(right.schema[v].dataType) for v in values})
    other = right.select(key, at, F.lit(0).alias("_own"), *[F.col(v).alias(f"last_{v}") for v in values])
    w = Window.partitionBy(key).orderBy(at, "_own").rowsBetween(Window.unboundedPreceding, 0)
    both = marked.unionByName(other, allowMissingColumns=True)
    return both.withColumns({f"last_{v}": F.last(f"last_{v}", ignorenulls=True).over(w) for v in values}).filter("_own = 1").drop("_own")


def op_join_broadcast(spark, d):
    n = read(spark, d, "nation").select(F.col("n_nationkey").alias("k"), "n_name")
    return broadcast_checked(read(spark, d, "customer").withColumn("k", F.col("c_nationkey")), n, "k").select("c_custkey", "n_name")


def op_join_range(spark, d):
    bands = spark.createDataFrame([(i, i * 50_000.0, i * 50_000.0 + 49_999.0) for i in range(12)], "band int, low double, high double")
    return range_join(read(spark, d, "orders"), "o_totalprice", bands, "low", "high", 50_000.0).select("o_orderkey", "band")


def op_join_interval(spark, d):
    e = read(spark, d, "events")
    b = e.select("user_id", F.col("event_id").alias("later_id"), F.col("ts").alias("later"))
    e = e.withColumn("m", F.floor(F.unix_timestamp("ts") / 600))
    b = b.withColumn("m", F.explode(F.array(F.floor(F.unix_timestamp("later") / 600) - 1, F.floor(F.unix_timestamp("later") / 600))))
    return e.join(b, ["user_id", "m"]).filter("later > ts and later <= ts + interval 10 minutes").select("event_id", "later_id")


def op_join_asof(spark, d):
    e = read(spark, d, "events")
    p, c = e.filter("event_type = 'purchase'").select("event_id", "user_id", "ts"), e.filter("event_type = 'click'").select("user_id", "ts", "value")
    return asof(p, c, "user_id", "ts", ["value"]).select("event_id", F.round("last_value", 6).alias("last_value"))


def op_udf_arrow(spark, d):
    @F.pandas_udf("double")
    def harmonic(a: pd.Series, b: pd.Series) -> pd.Series:
        return (2 * a * b / (a + b)).round(6)

    return read(spark, d, "lineitem").filter("l_tax > 0 and l_discount > 0").select("l_orderkey", "l_linenumber", harmonic("l_tax", "l_discount").alias("h"))


def op_udf_grouped(spark, d):
    """Grouped map: each customer's orders centred on their mean."""

    def centred(x):
        x["gap"] = (x["o_totalprice"] - x["o_totalprice"].mean()).round(4)
        return x[["o_orderkey", "gap"]]

    return read(spark, d, "orders").select("o_custkey", "o_orderkey", "o_totalprice").groupBy("o_custkey").applyInPandas(centred, "o_orderkey long, gap double")


def op_udf_table(spark, d):
    from pyspark.sql.functions import udtf

    @udtf(returnType="gram string")
    class Bigrams:
        def eval(self, text: str):
            w = text.split(" ")
            yield from ((f"{a} {b}",) for a, b in zip(w, w[1:]))

    spark.udtf.register("bigrams_of", Bigrams)
    views(spark, d, "benchmark")
    return spark.sql("SELECT item_id, gram FROM benchmark, LATERAL bigrams_of(text)")


def op_udf_sql(spark, d):
    views(spark, d, "lineitem")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION net_price(p DOUBLE, x DOUBLE) RETURNS DOUBLE RETURN round(p * (1 - x), 4)")
    return spark.sql("SELECT l_orderkey, l_linenumber, net_price(l_extendedprice, l_discount) AS net FROM lineitem")


def op_agg_approx(spark, d):
    """Sketches for what exact distinct counts cost too much at scale, next to the exact numbers."""
    e = read(spark, d, "events")
    g = e.groupBy("event_type").agg(F.count_distinct("user_id").alias("exact"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id", F.lit(12))).alias("sketch"))
    return g.select("event_type", "exact", (F.abs(F.col("sketch") - F.col("exact")) <= 0.1 * F.col("exact")).alias("close"))


QUERIES = {k: _sql(v) for k, v in SHARED.items()} | {k: _sql(v[0]) for k, v in EACH.items()}
SQL = {k: v.replace("AS STRING", "AS VARCHAR").replace("LEFT SEMI JOIN", "SEMI JOIN").replace("LEFT ANTI JOIN", "ANTI JOIN") for k, v in SHARED.items()} | {k: v[1] for k, v in EACH.items()}
_HINT = "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey"
for _h in ("merge", "shuffle_hash"):
    QUERIES[f"op_join_{_h}"], SQL[f"op_join_{_h}"] = hinted(_h), _HINT
QUERIES |= {f.__name__: f for f in (op_join_broadcast, op_join_range, op_join_interval, op_join_asof, op_udf_arrow, op_udf_grouped, op_udf_table, op_udf_sql, op_agg_approx)}
SQL |= {
    "op_join_broadcast": "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey",
    "op_join_range": "SELECT o_orderkey, band FROM orders JOIN (SELECT i AS band, i * 50000.0 AS low, i * 50000.0 + 49999.0 AS high FROM range(12) t(i)) ON o_totalprice BETWEEN low AND high",
    "op_join_interval": "SELECT a.event_id, b.event_id AS later_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE",
    "op_join_asof": "SELECT p.event_id, round(c.value, 6) AS last_value FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON p.user_id = c.user_id AND p.ts >= c.ts",
    "op_udf_arrow": "SELECT l_orderkey, l_linenumber, round(2 * l_tax * l_discount / (l_tax + l_discount), 6) AS h FROM lineitem WHERE l_tax > 0 AND l_discount > 0",
    "op_udf_grouped": "SELECT o_orderkey, round(o_totalprice - avg(o_totalprice) OVER (PARTITION BY o_custkey), 4) AS gap FROM orders",
    "op_udf_table": "SELECT item_id, w[i] || ' ' || w[i + 1] AS gram FROM (SELECT item_id, w, unnest(range(1, len(w))) AS i FROM (SELECT item_id, string_split(text, ' ') AS w FROM benchmark))",
    "op_udf_sql": "SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS net FROM lineitem",
    "op_agg_approx": "SELECT event_type, count(DISTINCT user_id) AS exact, true AS close FROM events GROUP BY event_type",
}
