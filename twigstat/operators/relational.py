"""Relational operators around the twig methods: scans, joins, aggregates, windows, sets, functions.

Each entry is a query over the given tables with the DuckDB statement that must return the same
rows. They show the operators that forests, summaries and reports are made of.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

Query = Callable[[Callable[[str], DataFrame], SparkSession], DataFrame]
_ENTRIES: dict[str, tuple[Query, str | None]] = {}


def _add(name: str, query: Query, sql: str | None = None) -> None:
    _ENTRIES[name] = (query, sql)


def _long(column: str | F.Column) -> F.Column:
    return (F.col(column) if isinstance(column, str) else column).cast("long")


def _money(c: F.Column) -> F.Column:
    return F.round(c, 2)


# scans and projections
_add("scan_lineitem", lambda t, s: t("lineitem").select("l_orderkey", "l_partkey", "l_returnflag", "l_linestatus", "l_quantity").where("l_returnflag = 'R'"), "SELECT l_orderkey, l_partkey, l_returnflag, l_linestatus, l_quantity FROM lineitem WHERE l_returnflag = 'R'")
_add("scan_pages_tokens", lambda t, s: t("pages").select("page_id", F.posexplode(F.regexp_extract_all("html", F.lit("<(/?[a-zA-Z][a-zA-Z0-9]*)"), 1)).alias("pos", "tag")).groupBy("tag").agg(F.count("*").alias("n")), "SELECT tag, count(*) AS n FROM (SELECT unnest(regexp_extract_all(html, '<(/?[a-zA-Z][a-zA-Z0-9]*)', 1)) AS tag FROM pages) GROUP BY tag")
_add("scan_events_json", lambda t, s: t("events").select("event_id", F.from_json("props", "k int").k.cast("long").alias("k")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
_add("project_part", lambda t, s: t("part").select("p_partkey", F.upper("p_type").alias("kind"), _long(F.col("p_size") * 2).alias("double_size")), "SELECT p_partkey, upper(p_type) AS kind, CAST(p_size * 2 AS BIGINT) AS double_size FROM part")
_add("filter_events", lambda t, s: t("events").where(F.col("event_type").isin("click", "purchase") & F.col("value").between(10, 50) & ~(F.col("user_id") % 2 == 0)).select("event_id", "event_type"), "SELECT event_id, event_type FROM events WHERE event_type IN ('click', 'purchase') AND value BETWEEN 10 AND 50 AND NOT user_id % 2 = 0")
_add("filter_like_null", lambda t, s: t("documents").join(t("labels"), "doc_id", "left").where(F.col("source").like("src1%") & F.col("quality").isNull()).select("doc_id", F.coalesce(_long("toxic"), F.lit(-1)).alias("toxic")), "SELECT doc_id, coalesce(CAST(toxic AS BIGINT), -1) AS toxic FROM documents LEFT JOIN labels USING (doc_id) WHERE source LIKE 'src1%' AND quality IS NULL")
_add("case_bucket", lambda t, s: t("documents").select(F.when(F.col("n_chars") < 500, "short").when(F.col("n_chars") < 5000, "middle").otherwise("long").alias("bucket")).groupBy("bucket").agg(F.count("*").alias("n")), "SELECT CASE WHEN n_chars < 500 THEN 'short' WHEN n_chars < 5000 THEN 'middle' ELSE 'long' END AS bucket, count(*) AS n FROM documents GROUP BY ALL")

# joins
_add("join_inner", lambda t, s: t("orders").join(t("lineitem").hint("shuffle_hash"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n")), "SELECT o_orderstatus, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
_add("join_broadcast", lambda t, s: t("supplier").join(F.broadcast(t("nation")), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name"), "SELECT s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey")
_add("join_merge", lambda t, s: t("orders").join(t("customer").hint("merge"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n")), "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
_add("join_left_labels", lambda t, s: t("documents").join(t("labels"), "doc_id", "left").select("doc_id", _long("quality").alias("quality")), "SELECT doc_id, CAST(quality AS BIGINT) AS quality FROM documents LEFT JOIN labels USING (doc_id)")
_add("join_right", lambda t, s: t("supplier").join(t("nation"), F.col("s_nationkey") == F.col("n_nationkey"), "right").groupBy("n_name").agg(F.count("s_suppkey").alias("n")), "SELECT n_name, count(s_suppkey) AS n FROM supplier RIGHT JOIN nation ON s_nationkey = n_nationkey GROUP BY 1")
_add("join_full", lambda t, s: t("customer").groupBy("c_nationkey").count().withColumnRenamed("count", "customers").join(t("supplier").groupBy("s_nationkey").count().withColumnRenamed("count", "suppliers"), F.col("c_nationkey") == F.col("s_nationkey"), "full").select(_long(F.coalesce("c_nationkey", "s_nationkey")).alias("nation"), "customers", "suppliers"), "SELECT CAST(coalesce(c_nationkey, s_nationkey) AS BIGINT) AS nation, customers, suppliers FROM (SELECT c_nationkey, count(*) AS customers FROM customer GROUP BY 1) FULL JOIN (SELECT s_nationkey, count(*) AS suppliers FROM supplier GROUP BY 1) ON c_nationkey = s_nationkey")
_add("semi_order_item", lambda t, s: t("orders").join(t("lineitem").where("l_returnflag = 'R'"), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_returnflag = 'R')")
_add("anti_customer_order", lambda t, s: t("customer").join(t("orders"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey"), "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
_add("cross_region_type", lambda t, s: t("region").select("r_name").crossJoin(t("part").select("p_type").distinct()), "SELECT r_name, p_type FROM region, (SELECT DISTINCT p_type FROM part)")
_add("range_label_draw", lambda t, s: _label_draw(t), "WITH n AS (SELECT event_type, count(*) AS n FROM events GROUP BY 1), c AS (SELECT event_type, sum(n) OVER (ORDER BY event_type) - n AS lo, sum(n) OVER (ORDER BY event_type) AS hi FROM n), d AS (SELECT event_id, (event_id * 7919) % (SELECT count(*) FROM events) AS u FROM events) SELECT event_id, event_type AS drawn FROM d JOIN c ON u >= lo AND u < hi")
_add("theta_price", lambda t, s: t("part").alias("x").join(t("part").alias("y"), F.expr("x.p_brand = y.p_brand and x.p_retailprice < y.p_retailprice and x.p_size = y.p_size")).select(F.col("x.p_partkey").alias("cheap"), F.col("y.p_partkey").alias("dear")), "SELECT x.p_partkey AS cheap, y.p_partkey AS dear FROM part x JOIN part y ON x.p_brand = y.p_brand AND x.p_retailprice < y.p_retailprice AND x.p_size = y.p_size")
_add("asof_purchase", lambda t, s: t("events").withColumn("before", F.last(F.when(F.col("event_type") != "purchase", F.col("event_id")), True).over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1))).where("event_type = 'purchase'").select("event_id", "before"), "SELECT event_id, before FROM (SELECT *, last_value(CASE WHEN event_type <> 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM events) WHERE event_type = 'purchase'")
_add("interval_events", lambda t, s: t("events").where("event_type = 'error'").alias("e").join(t("events").alias("x"), F.expr("e.user_id = x.user_id and x.ts > e.ts and x.ts <= e.ts + interval 1 hour")).select(F.col("e.event_id").alias("error"), F.col("x.event_id").alias("after")), "SELECT e.event_id AS error, x.event_id AS after FROM events e JOIN events x ON e.user_id = x.user_id AND x.ts > e.ts AND x.ts <= e.ts + INTERVAL 1 HOUR WHERE e.event_type = 'error'")
_add("self_sibling_pairs", lambda t, s: t("lineitem").select("l_orderkey", "l_returnflag").distinct().alias("x").join(t("lineitem").select("l_orderkey", "l_returnflag").distinct().alias("y"), F.expr("x.l_orderkey = y.l_orderkey and x.l_returnflag < y.l_returnflag")).groupBy(F.col("x.l_returnflag").alias("a"), F.col("y.l_returnflag").alias("b")).agg(F.count("*").alias("n")), "WITH f AS (SELECT DISTINCT l_orderkey, l_returnflag FROM lineitem) SELECT x.l_returnflag AS a, y.l_returnflag AS b, count(*) AS n FROM f x JOIN f y ON x.l_orderkey = y.l_orderkey AND x.l_returnflag < y.l_returnflag GROUP BY 1, 2")
_add("lateral_topitem", lambda t, s: s.sql("SELECT o_orderkey, top FROM orders, LATERAL (SELECT max(l_extendedprice) AS top FROM lineitem WHERE l_orderkey = o_orderkey) WHERE o_orderstatus = 'P'"), "SELECT o_orderkey, (SELECT max(l_extendedprice) FROM lineitem WHERE l_orderkey = o_orderkey) AS top FROM orders WHERE o_orderstatus = 'P'")

# aggregates
_add("agg_flag", lambda t, s: t("lineitem").groupBy("l_returnflag", "l_linestatus").agg(_money(F.sum("l_quantity")).alias("total"), F.round(F.avg("l_quantity"), 6).alias("mean"), F.min("l_quantity").alias("least"), F.max("l_quantity").alias("most"), F.count("*").alias("n")), "SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS total, round(avg(l_quantity), 6) AS mean, min(l_quantity) AS least, max(l_quantity) AS most, count(*) AS n FROM lineitem GROUP BY 1, 2")
_add("agg_distinct", lambda t, s: t("events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users")), "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
_add("agg_approx_distinct", lambda t, s: t("events").groupBy(F.to_date("ts").alias("day")).agg(F.approx_count_distinct("user_id", 0.02).alias("users")))
_add("agg_filter", lambda t, s: t("orders").groupBy("o_orderpriority").agg(F.count_if(F.col("o_orderstatus") == "F").alias("done"), F.count("*").alias("n")), "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS done, count(*) AS n FROM orders GROUP BY 1")
_add("agg_moments", lambda t, s: t("lineitem").groupBy("l_orderkey").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("q")).agg(F.round(F.var_pop("n"), 6).alias("variance"), F.round(F.stddev_samp("n"), 6).alias("deviation"), F.round(F.covar_pop("n", "q"), 4).alias("covariance")), "SELECT round(var_pop(n), 6) AS variance, round(stddev_samp(n), 6) AS deviation, round(covar_pop(n, q), 4) AS covariance FROM (SELECT count(*) AS n, sum(l_quantity) AS q FROM lineitem GROUP BY l_orderkey)")
_add("agg_percentile", lambda t, s: t("orders").agg(F.round(F.percentile("o_totalprice", 0.5), 4).alias("median"), F.expr("percentile_disc(0.1) within group (order by o_totalprice)").alias("tenth")), "SELECT round(quantile_cont(o_totalprice, 0.5), 4) AS median, quantile_disc(o_totalprice, 0.1) AS tenth FROM orders")
_add("agg_product", lambda t, s: t("region").agg(F.product(F.col("r_regionkey") + 1).alias("product"), F.round(F.exp(F.sum(F.log(F.col("r_regionkey") + 1))), 6).alias("by_logs")), "SELECT product(r_regionkey + 1) AS product, round(exp(sum(ln(r_regionkey + 1))), 6) AS by_logs FROM region")
_add("agg_collect", lambda t, s: t("lineitem").groupBy("l_orderkey").agg(F.array_join(F.sort_array(F.collect_list("l_returnflag")), ",").alias("flags")), "SELECT l_orderkey, string_agg(l_returnflag, ',' ORDER BY l_returnflag) AS flags FROM lineitem GROUP BY 1")
_add("rollup_region", lambda t, s: t("nation").join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).rollup("r_name", "n_name").agg(F.count("*").alias("n"), _long(F.grouping_id()).alias("level")), "SELECT r_name, n_name, count(*) AS n, CAST(grouping_id(r_name, n_name) AS BIGINT) AS level FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
_add("cube_order", lambda t, s: t("orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")), "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
_add("gsets_order", lambda t, s: s.sql("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())"), "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
_add("pivot_error", lambda t, s: t("lineitem").groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1))).select("l_linestatus", *(F.coalesce(c, F.lit(0)).alias(c) for c in "ANR")), "SELECT l_linestatus, count(*) FILTER (WHERE l_returnflag = 'A') AS \"A\", count(*) FILTER (WHERE l_returnflag = 'N') AS \"N\", count(*) FILTER (WHERE l_returnflag = 'R') AS \"R\" FROM lineitem GROUP BY 1")
_add("unpivot_error", lambda t, s: t("part").agg(F.min("p_size").cast("long").alias("low"), F.max("p_size").cast("long").alias("high")).unpivot([], ["low", "high"], "what", "value"), "SELECT what, value FROM (SELECT min(p_size)::BIGINT AS low, max(p_size)::BIGINT AS high FROM part) UNPIVOT (value FOR what IN (low, high))")
_add("agg_sort_agg", lambda t, s: t("customer").groupBy("c_nationkey").agg(F.max("c_mktsegment").alias("last")).select(_long("c_nationkey").alias("nation"), "last"), "SELECT CAST(c_nationkey AS BIGINT) AS nation, max(c_mktsegment) AS last FROM customer GROUP BY 1")
_add("agg_two_phase", lambda t, s: t("lineitem").groupBy("l_suppkey").agg(F.count("*").alias("n")), "SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY 1")
_add("agg_having", lambda t, s: t("part").groupBy("p_brand").agg(F.count("*").alias("n")).where("n > 5"), "SELECT p_brand, count(*) AS n FROM part GROUP BY 1 HAVING count(*) > 5")

# windows
_price = lambda: Window.partitionBy("l_orderkey").orderBy(F.desc("l_extendedprice"), "l_linenumber", "l_partkey", "l_suppkey")
_by_qty = lambda: Window.partitionBy("l_orderkey").orderBy("l_quantity")
_LINE = "l_orderkey, l_partkey, l_quantity"
_add("win_row_number", lambda t, s: t("lineitem").select("l_orderkey", "l_extendedprice", _long(F.row_number().over(_price())).alias("r")), "SELECT l_orderkey, l_extendedprice, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_extendedprice DESC, l_linenumber, l_partkey, l_suppkey) AS r FROM lineitem")
_add("win_rank", lambda t, s: t("lineitem").select("l_orderkey", "l_partkey", "l_quantity", _long(F.rank().over(_by_qty())).alias("r")), f"SELECT {_LINE}, rank() OVER (PARTITION BY l_orderkey ORDER BY l_quantity) AS r FROM lineitem")
_add("win_dense_rank", lambda t, s: t("lineitem").select("l_orderkey", "l_partkey", "l_quantity", _long(F.dense_rank().over(_by_qty())).alias("r")), f"SELECT {_LINE}, dense_rank() OVER (PARTITION BY l_orderkey ORDER BY l_quantity) AS r FROM lineitem")
_by_total = lambda: Window.partitionBy("o_orderstatus").orderBy("o_totalprice", "o_orderkey")
_add("win_ntile", lambda t, s: t("orders").select("o_orderkey", _long(F.ntile(4).over(_by_total())).alias("q")), "SELECT o_orderkey, ntile(4) OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice, o_orderkey) AS q FROM orders")
_add("win_percent_rank", lambda t, s: t("orders").select("o_orderkey", F.round(F.percent_rank().over(_by_total()), 6).alias("q")), "SELECT o_orderkey, round(percent_rank() OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice, o_orderkey), 6) AS q FROM orders")
_add("win_cume_dist", lambda t, s: t("orders").select("o_orderkey", F.round(F.cume_dist().over(_by_total()), 6).alias("q")), "SELECT o_orderkey, round(cume_dist() OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice, o_orderkey), 6) AS q FROM orders")
_of_user = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id")
_add("win_lag_lead", lambda t, s: t("conversations").select("conv_id", "turn", F.lag("role").over(Window.partitionBy("conv_id").orderBy("turn")).alias("before"), F.lead("role").over(Window.partitionBy("conv_id").orderBy("turn")).alias("after")), "SELECT conv_id, turn, lag(role) OVER w AS before, lead(role) OVER w AS after FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)")
_add("win_first_last_ignore", lambda t, s: t("events").select("event_id", F.first(F.when(F.col("event_type") == "click", F.col("event_id")), True).over(_of_user().rowsBetween(Window.unboundedPreceding, 0)).alias("first_click"), F.last(F.when(F.col("event_type") == "click", F.col("event_id")), True).over(_of_user().rowsBetween(Window.unboundedPreceding, 0)).alias("last_click")), "SELECT event_id, first_value(CASE WHEN event_type = 'click' THEN event_id END IGNORE NULLS) OVER w AS first_click, last_value(CASE WHEN event_type = 'click' THEN event_id END IGNORE NULLS) OVER w AS last_click FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)")
_add("win_running_rows", lambda t, s: t("events").select("event_id", F.round(F.sum("value").over(_of_user().rowsBetween(Window.unboundedPreceding, 0)), 4).alias("total")), "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 4) AS total FROM events")
_add("win_range_time", lambda t, s: t("events").withColumn("second", F.unix_timestamp(F.col("ts").cast("timestamp"))).select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("second").rangeBetween(-86400, 0)).alias("n")), "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS n FROM events")
_add("win_ratio_to_total", lambda t, s: t("events").groupBy("event_type").agg(F.count("*").alias("n")).select("event_type", F.round(F.col("n") / F.sum("n").over(Window.partitionBy()), 6).alias("share")), "SELECT event_type, round(count(*) / sum(count(*)) OVER (), 6) AS share FROM events GROUP BY 1")

# order and limits
_add("sort_orders", lambda t, s: t("orders").orderBy(F.desc_nulls_last("o_totalprice"), F.asc_nulls_first("o_orderkey")).select("o_orderkey", "o_totalprice"), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY 2 DESC NULLS LAST, 1 NULLS FIRST")
_add("topk_patterns", lambda t, s: t("lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "l_returnflag", "l_linestatus").limit(3), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY 1, 2 ORDER BY n DESC, 1, 2 LIMIT 3")
_add("topk_per_group", lambda t, s: t("part").withColumn("r", F.row_number().over(Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey"))).where("r <= 3").select("p_brand", "p_partkey"), "SELECT p_brand, p_partkey FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) <= 3")
_add("offset_page", lambda t, s: t("part").orderBy("p_partkey").offset(20).limit(10).select("p_partkey"), "SELECT p_partkey FROM part ORDER BY 1 LIMIT 10 OFFSET 20")


# sets
def _nations(t, who):
    return t(who).select(_long(f"{who[0]}_nationkey").alias("k"))


_CN, _SN = "SELECT CAST(c_nationkey AS BIGINT) AS k FROM customer", "SELECT CAST(s_nationkey AS BIGINT) AS k FROM supplier"
_add("set_union_all", lambda t, s: _nations(t, "customer").union(_nations(t, "supplier")), f"{_CN} UNION ALL {_SN}")
_add("set_union", lambda t, s: _nations(t, "customer").union(_nations(t, "supplier")).distinct(), f"{_CN} UNION {_SN}")
_add("set_intersect", lambda t, s: _nations(t, "customer").intersect(_nations(t, "supplier")), f"{_CN} INTERSECT {_SN}")
_add("set_intersect_all", lambda t, s: _nations(t, "customer").intersectAll(_nations(t, "supplier")), f"{_CN} INTERSECT ALL {_SN}")
_add("set_except", lambda t, s: _nations(t, "customer").subtract(_nations(t, "supplier")), f"{_CN} EXCEPT {_SN}")
_add("set_except_all", lambda t, s: _nations(t, "customer").exceptAll(_nations(t, "supplier")), f"{_CN} EXCEPT ALL {_SN}")
_add("distinct_rows", lambda t, s: t("lineitem").select("l_returnflag", "l_linestatus").distinct(), "SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem")
_add("drop_dup", lambda t, s: t("events").select("user_id", "event_type").dropDuplicates(["user_id", "event_type"]), "SELECT DISTINCT user_id, event_type FROM events")

# functions
_add("fn_string", lambda t, s: t("nation").select("n_name", F.lower("n_name").alias("low"), F.substring("n_name", 2, 3).alias("part"), F.concat_ws("-", "n_name", F.lit("x")).alias("joined"), F.translate("n_name", "AE", "ae").alias("tr"), F.length("n_name").cast("long").alias("n"), F.lpad("n_name", 12, "*").alias("padded"), F.instr("n_name", "A").cast("long").alias("at")), "SELECT n_name, lower(n_name) AS low, substr(n_name, 2, 3) AS part, concat_ws('-', n_name, 'x') AS joined, translate(n_name, 'AE', 'ae') AS tr, CAST(length(n_name) AS BIGINT) AS n, lpad(n_name, 12, '*') AS padded, CAST(instr(n_name, 'A') AS BIGINT) AS at FROM nation")
_add("fn_regex", lambda t, s: t("pages").select("page_id", F.regexp_extract("url", "//([^/]+)", 1).alias("host"), F.regexp_replace("url", "[0-9]+", "#").alias("masked"), F.regexp_count("url", F.lit("/")).cast("long").alias("slashes")), "SELECT page_id, regexp_extract(url, '//([^/]+)', 1) AS host, regexp_replace(url, '[0-9]+', '#', 'g') AS masked, CAST(len(regexp_extract_all(url, '/')) AS BIGINT) AS slashes FROM pages")
_add("fn_date", lambda t, s: t("events").select("event_id", _long(F.year("ts")).alias("y"), _long(F.month("ts")).alias("m"), F.date_format("ts", "yyyy-MM-dd").alias("day"), _long(F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date"))).alias("d")), "SELECT event_id, year(ts) AS y, month(ts) AS m, strftime(ts, '%Y-%m-%d') AS day, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS d FROM events")
_add("fn_math", lambda t, s: t("supplier").select("s_suppkey", F.round(F.abs("s_acctbal"), 2).alias("a"), _long(F.ceil("s_acctbal")).alias("c"), _long(F.floor("s_acctbal")).alias("f"), F.round(F.log(F.abs("s_acctbal") + 1), 6).alias("l"), F.greatest("s_acctbal", F.lit(0.0)).alias("g"), F.pmod("s_suppkey", F.lit(7)).alias("m")), "SELECT s_suppkey, round(abs(s_acctbal), 2) AS a, CAST(ceil(s_acctbal) AS BIGINT) AS c, CAST(floor(s_acctbal) AS BIGINT) AS f, round(ln(abs(s_acctbal) + 1), 6) AS l, greatest(s_acctbal, 0.0) AS g, s_suppkey % 7 AS m FROM supplier")
_add("fn_hash_md5", lambda t, s: t("customer").select("c_custkey", F.md5(F.col("c_custkey").cast("string").cast("binary")).alias("h"), (F.conv(F.substring(F.md5(F.col("c_custkey").cast("string").cast("binary")), 1, 12), 16, 10).cast("long") % 1000).alias("u")), "SELECT c_custkey, md5(CAST(c_custkey AS VARCHAR)) AS h, CAST('0x' || substr(md5(CAST(c_custkey AS VARCHAR)), 1, 12) AS BIGINT) % 1000 AS u FROM customer")
_add("fn_array", lambda t, s: t("region").select("r_regionkey", F.array_join(F.slice(F.sequence(F.lit(1), F.col("r_regionkey") + 3), 2, 2), ",").alias("part"), _long(F.size(F.array_union(F.array(F.lit(1), F.lit(2)), F.array("r_regionkey")))).alias("n")), "SELECT r_regionkey, array_to_string(range(1, r_regionkey + 4)[2:3], ',') AS part, CAST(len(list_distinct(list_concat([1, 2], [r_regionkey]))) AS BIGINT) AS n FROM region")
_add("fn_array_hof", lambda t, s: t("part").select("p_partkey", _long(F.aggregate(F.filter(F.transform(F.sequence(F.lit(1), F.col("p_size")), lambda x: x * x), lambda x: x % 2 == 1), F.lit(0), lambda a, x: a + x)).alias("odd_squares"), F.exists(F.sequence(F.lit(1), F.col("p_size")), lambda x: x == 7).alias("has7")), "SELECT p_partkey, CAST(coalesce(list_sum(list_filter(list_transform(range(1, p_size + 1), lambda x: x * x), lambda x: x % 2 = 1)), 0) AS BIGINT) AS odd_squares, p_size >= 7 AS has7 FROM part")
_add("fn_explode", lambda t, s: t("nation").select("n_nationkey", F.posexplode(F.split("n_name", "")).alias("i", "c")).where("c <> ''").groupBy("c").agg(F.count("*").alias("n")), "SELECT c, count(*) AS n FROM (SELECT unnest(string_split(n_name, '')) AS c FROM nation) WHERE c <> '' GROUP BY c")
_add("fn_map", lambda t, s: t("lineitem").groupBy("l_orderkey", "l_returnflag").agg(F.count("*").alias("n")).groupBy("l_orderkey").agg(F.map_from_entries(F.collect_list(F.struct("l_returnflag", "n"))).alias("m")).select("l_orderkey", F.coalesce(F.try_element_at("m", F.lit("R")), F.lit(0)).alias("returned"), _long(F.size(F.map_keys("m"))).alias("kinds")), "SELECT l_orderkey, count(*) FILTER (WHERE l_returnflag = 'R') AS returned, count(DISTINCT l_returnflag) AS kinds FROM lineitem GROUP BY 1")
_add("fn_json", lambda t, s: t("events").select("event_id", F.get_json_object("props", "$.k").alias("k"), F.to_json(F.struct(F.col("event_type").alias("t"))).alias("j")), "SELECT event_id, json_extract_string(props, '$.k') AS k, '{\"t\":\"' || event_type || '\"}' AS j FROM events")
_add("fn_struct", lambda t, s: t("nation").select(F.struct(F.col("n_name").alias("name"), F.struct("n_regionkey").alias("inner")).alias("x")).select("x.name", _long("x.inner.n_regionkey").alias("region")), "SELECT n_name AS name, CAST(n_regionkey AS BIGINT) AS region FROM nation")
_add("fn_null_safe", lambda t, s: t("documents").join(t("labels"), "doc_id", "left").select("doc_id", F.col("quality").eqNullSafe(F.lit(None)).alias("none"), F.try_divide(F.lit(1.0), F.nullif("toxic", F.lit(0))).alias("d")), "SELECT doc_id, quality IS NULL AS none, 1.0::DOUBLE / nullif(toxic, 0) AS d FROM documents LEFT JOIN labels USING (doc_id)")
_add("fn_decimal", lambda t, s: t("orders").select("o_orderkey", (F.col("o_orderkey").cast("decimal(19,0)") * F.col("o_custkey").cast("decimal(19,0)")).cast("string").alias("p")), "SELECT o_orderkey, CAST(o_orderkey::HUGEINT * o_custkey::HUGEINT AS VARCHAR) AS p FROM orders")
_add("fn_vector", lambda t, s: t("embeddings").select("vec_id", F.round(F.aggregate(F.zip_with("embedding", "embedding", lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda a, x: a + x), 4).alias("norm2")), "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS norm2 FROM embeddings")

# samples, subqueries, recursion, views
_add("sample_md5", lambda t, s: t("part").withColumn("r", F.row_number().over(Window.partitionBy("p_type").orderBy(F.md5(F.col("p_partkey").cast("string").cast("binary"))))).where("r <= 5").select("p_type", "p_partkey"), "SELECT p_type, p_partkey FROM part QUALIFY row_number() OVER (PARTITION BY p_type ORDER BY md5(CAST(p_partkey AS VARCHAR))) <= 5")
_add("sample_stratified", lambda t, s: t("lineitem").select("l_returnflag").sampleBy("l_returnflag", {"A": 0.5, "N": 0.1, "R": 0.5}, 7).groupBy("l_returnflag").agg(F.count("*").alias("n")))
_add("subq_scalar", lambda t, s: s.sql("SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders)"), "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders)")
_add("subq_exists", lambda t, s: s.sql("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')"), "SELECT DISTINCT c_custkey FROM customer JOIN orders ON o_custkey = c_custkey WHERE o_orderstatus = 'P'")
_add("subq_in", lambda t, s: s.sql("SELECT p_partkey FROM part WHERE p_brand IN (SELECT p_brand FROM part GROUP BY p_brand HAVING count(*) > 8)"), "SELECT p_partkey FROM part WHERE p_brand IN (SELECT p_brand FROM part GROUP BY p_brand HAVING count(*) > 8)")
_add("cte_recursive", lambda t, s: s.sql("WITH RECURSIVE chain(conv_id, turn, depth) AS (SELECT conv_id, turn, 1 FROM conversations WHERE turn = 0 UNION ALL SELECT c.conv_id, c.turn, depth + 1 FROM chain JOIN conversations c ON c.conv_id = chain.conv_id AND c.turn = chain.turn + 1) SELECT conv_id, CAST(max(depth) AS BIGINT) AS depth FROM chain GROUP BY conv_id"), "SELECT conv_id, count(*) AS depth FROM conversations GROUP BY 1")


def _label_draw(t) -> DataFrame:
    """Each event draws a label by frequency: its number falls into one label's cumulative interval."""
    running = Window.orderBy("event_type").rowsBetween(Window.unboundedPreceding, 0)
    cumulative = t("events").groupBy("event_type").agg(F.count("*").alias("n")).withColumn("hi", F.sum("n").over(running)).withColumn("lo", F.col("hi") - F.col("n"))
    total = t("events").agg(F.count("*").alias("total"))
    drawn = t("events").select("event_id").crossJoin(F.broadcast(total)).withColumn("u", F.col("event_id") * 7919 % F.col("total"))
    return drawn.join(F.broadcast(cumulative), (F.col("u") >= F.col("lo")) & (F.col("u") < F.col("hi"))).select("event_id", F.col("event_type").alias("drawn"))


TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def _run(query: Query) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        def table(name: str) -> DataFrame:
            return spark.read.parquet(f"{sf_dir}/{name}.parquet")

        for name in ("orders", "customer", "lineitem", "part", "conversations"):
            table(name).createOrReplaceTempView(name)
        return query(table, spark)

    return run


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: _run(q) for name, (q, _) in _ENTRIES.items()}


def oracles() -> dict[str, str]:
    return {name: sql for name, (_, sql) in _ENTRIES.items() if sql}
