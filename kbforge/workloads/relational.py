"""The surrounding relational operators, each on a given table beside its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kbforge.functions.names import name_key, ngrams, ppm, tokens
from kbforge.registry import table
from kbforge.workloads import REGISTRY

Tables = Callable[[str], DataFrame]


def op(name: str, sql: str | None, f: Callable[[Tables], DataFrame]) -> None:
    """Registers f, which gets a function from a table's name to the table."""
    REGISTRY.query(name, sql)(lambda spark, d: f(lambda t: table(spark, d, t)))


def cents(c: str):
    """Money as exact integers."""
    return F.round(F.col(c) * 100).cast("long")


def micros(c):
    """Microseconds since 1970 of a timestamp without zone."""
    return F.timestamp_diff("MICROSECOND", F.lit("1970-01-01").cast("timestamp_ntz"), F.col(c) if isinstance(c, str) else c)


_C = "CAST(round({} * 100) AS BIGINT)"
def n():
    """A count of rows."""
    return F.count(F.lit(1))
day = lambda c: F.date_format(c, "yyyy-MM-dd")

op("op_scan_columns", "SELECT l_orderkey, l_linenumber, l_returnflag FROM lineitem", lambda t: t("lineitem").select("l_orderkey", "l_linenumber", "l_returnflag"))
op("op_project", f"SELECT p_partkey, upper(p_brand) AS brand, {_C.format('p_retailprice')} AS cents, p_size * 2 AS twice FROM part", lambda t: t("part").select("p_partkey", F.upper("p_brand").alias("brand"), cents("p_retailprice").alias("cents"), (F.col("p_size") * 2).alias("twice")))
op("op_filter_range", "SELECT o_orderkey FROM orders WHERE o_orderdate >= TIMESTAMP '1996-01-01' AND o_orderdate < TIMESTAMP '1997-01-01'", lambda t: t("orders").where((F.col("o_orderdate") >= F.lit("1996-01-01").cast("timestamp_ntz")) & (F.col("o_orderdate") < F.lit("1997-01-01").cast("timestamp_ntz"))).select("o_orderkey"))
op("op_filter_in", "SELECT c_custkey FROM customer WHERE c_nationkey IN (1, 5, 9)", lambda t: t("customer").where(F.col("c_nationkey").isin(1, 5, 9)).select("c_custkey"))
op("op_filter_like", "SELECT p_partkey FROM part WHERE p_name LIKE '%ring%'", lambda t: t("part").where(F.col("p_name").like("%ring%")).select("p_partkey"))
op("op_filter_rlike", "SELECT p_partkey FROM part WHERE regexp_matches(p_brand, '^Brand#1[0-9]$')", lambda t: t("part").where(F.col("p_brand").rlike("^Brand#1[0-9]$")).select("p_partkey"))
op("op_filter_null", "SELECT c_custkey FROM customer LEFT JOIN orders ON o_custkey = c_custkey AND o_orderpriority = '1-URGENT' AND o_orderstatus = 'F' WHERE o_orderkey IS NULL",
   lambda t: t("customer").join(t("orders").where("o_orderpriority = '1-URGENT' and o_orderstatus = 'F'"), F.col("o_custkey") == F.col("c_custkey"), "left").where("o_orderkey is null").select("c_custkey"))
op("op_filter_nullsafe", "SELECT count(*) AS n FROM nation WHERE nullif(n_regionkey, 0) IS NOT DISTINCT FROM NULL", lambda t: t("nation").where(F.nullif("n_regionkey", F.lit(0)).eqNullSafe(F.lit(None))).agg(n().alias("n")))
op("op_filter_case", "SELECT o_orderkey, CASE WHEN o_totalprice > 200000 THEN 'high' WHEN o_totalprice > 100000 THEN 'middle' ELSE 'low' END AS band FROM orders", lambda t: t("orders").select("o_orderkey", F.when(F.col("o_totalprice") > 200000, "high").when(F.col("o_totalprice") > 100000, "middle").otherwise("low").alias("band")))
op("op_join_inner_broadcast", "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey", lambda t: t("customer").join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name"))
for hint in ("merge", "shuffle_hash"):
    op(f"op_join_{'sortmerge' if hint == 'merge' else hint}", "SELECT o_custkey, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1", lambda t, hint=hint: t("orders").join(t("lineitem").hint(hint), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_custkey").agg(n().alias("n")))
op("op_join_left", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1", lambda t: t("customer").join(t("orders"), F.col("o_custkey") == F.col("c_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n")))
op("op_join_right", "SELECT c_custkey, o_orderkey FROM orders RIGHT JOIN customer ON o_custkey = c_custkey", lambda t: t("orders").join(t("customer"), F.col("o_custkey") == F.col("c_custkey"), "right").select("c_custkey", "o_orderkey"))
op("op_join_full", "SELECT coalesce(a.k, b.k) AS k, a.n AS suppliers, b.n AS customers FROM (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY 1) a FULL JOIN (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1) b ON a.k = b.k", lambda t: t("supplier").groupBy(F.col("s_nationkey").alias("k")).agg(n().alias("suppliers")).join(t("customer").groupBy(F.col("c_nationkey").alias("k")).agg(n().alias("customers")), "k", "full"))
op("op_join_semi", "SELECT p_partkey FROM part WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey)", lambda t: t("part").join(t("lineitem"), F.col("l_partkey") == F.col("p_partkey"), "left_semi").select("p_partkey"))
op("op_join_anti", "SELECT p_partkey FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 48)",
   lambda t: t("part").join(t("lineitem").where("l_quantity > 48"), F.col("l_partkey") == F.col("p_partkey"), "left_anti").select("p_partkey"))
op("op_join_nested_loop", "SELECT r_name, count(*) AS n FROM region JOIN nation ON r_regionkey < n_regionkey GROUP BY 1", lambda t: t("nation").join(F.broadcast(t("region")), F.col("r_regionkey") < F.col("n_regionkey")).groupBy("r_name").agg(n().alias("n")))


def _range(t: Tables) -> DataFrame:
    """Orders and lineitems shipped within 7 days, by buckets of a week: each order looks into its week and the next."""
    week = lambda c: F.floor(micros(c) / 604_800_000_000)
    o = t("orders").where("o_orderpriority = '1-URGENT'").select("o_orderkey", F.col("o_orderdate").alias("d"), F.explode(F.array(week("o_orderdate"), week("o_orderdate") + 1)).alias("w"))
    li = t("lineitem").select("l_orderkey", F.col("l_shipdate").alias("s"), week("l_shipdate").alias("w"))
    close = (F.col("s") >= F.col("d")) & (micros("s") - micros("d") < 604_800_000_000)
    return o.join(li, "w").where(close & (F.col("o_orderkey") == F.col("l_orderkey"))).groupBy("o_orderkey").agg(n().alias("n"))


op("op_join_range", "SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey AND l_shipdate >= o_orderdate AND epoch(l_shipdate) - epoch(o_orderdate) < 604800 WHERE o_orderpriority = '1-URGENT' GROUP BY 1", _range)


def _asof(t: Tables) -> DataFrame:
    """The last view before each purchase of the same user: one pass over both in order of time."""
    e = t("events").where(F.col("event_type").isin("view", "purchase")).select("user_id", "ts", "event_id", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "view", 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    seen = F.last(F.when(F.col("event_type") == "view", F.col("ts")), ignorenulls=True).over(w)
    return e.withColumn("v", seen).where("event_type = 'purchase'").select("event_id", micros("v").alias("viewed"))


op("op_join_asof", "SELECT p.event_id, epoch_us(v.ts) AS viewed FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT user_id, ts FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts", _asof)
op("op_join_interval", "SELECT a.event_id AS click, b.event_id AS after FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'click' AND b.event_type = 'error'", lambda t: t("events").where("event_type = 'click'").select("user_id", F.col("ts").alias("x"), F.col("event_id").alias("click")).join(t("events").where("event_type = 'error'").select("user_id", F.col("ts").alias("y"), F.col("event_id").alias("after")), "user_id").where("y > x and y <= x + interval 1 hour").select("click", "after"))
op("op_agg_hash", f"SELECT l_returnflag, l_linestatus, CAST(sum({_C.format('l_extendedprice')}) AS BIGINT) AS cents, count(*) AS n FROM lineitem GROUP BY 1, 2", lambda t: t("lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.sum(cents("l_extendedprice")).alias("cents"), n().alias("n")))
op("op_agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1", lambda t: t("events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users")))
op("op_agg_filter", "SELECT user_id, count(*) FILTER (event_type = 'view') AS views, count(*) FILTER (event_type = 'error') AS errors FROM events GROUP BY 1", lambda t: t("events").groupBy("user_id").agg(F.count_if(F.col("event_type") == "view").alias("views"), F.count_if(F.col("event_type") == "error").alias("errors")))
for how in ("rollup", "cube"):
    op(f"op_agg_{how}", f"SELECT n_name, c_mktsegment, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY {how.upper()}(n_name, c_mktsegment)", lambda t, how=how: getattr(t("customer").join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey")), how)("n_name", "c_mktsegment").agg(n().alias("n")))
op("op_agg_grouping_sets", "SELECT p_type, p_brand, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_type), (p_brand), ())", lambda t: t("part").groupingSets([["p_type"], ["p_brand"], []], "p_type", "p_brand").agg(n().alias("n")))
op("op_agg_pivot", "SELECT strftime(ts, '%Y-%m-%d') AS d, count(*) FILTER (event_type = 'view') AS view, count(*) FILTER (event_type = 'click') AS click FROM events GROUP BY 1", lambda t: t("events").groupBy(day("ts").alias("d")).pivot("event_type", ["view", "click"]).agg(n()).na.fill(0))
op("op_agg_argmax", "SELECT type AS p_type, brand FROM (SELECT p_type AS type, p_brand AS brand, row_number() OVER (PARTITION BY p_type ORDER BY count(*) DESC, p_brand DESC) AS k FROM part GROUP BY 1, 2) WHERE k = 1", lambda t: t("part").groupBy("p_type", "p_brand").agg(n().alias("n")).groupBy("p_type").agg(F.max_by("p_brand", F.struct("n", "p_brand")).alias("brand")))
op("op_agg_collect", "SELECT p_type, string_agg(DISTINCT p_brand, ',' ORDER BY p_brand) AS brands FROM part GROUP BY 1", lambda t: t("part").groupBy("p_type").agg(F.array_join(F.sort_array(F.collect_set("p_brand")), ",").alias("brands")))
op("op_agg_stats", "SELECT o_orderstatus, CAST(round(quantile_cont(o_totalprice, 0.5)) AS BIGINT) AS median, CAST(round(stddev_samp(o_totalprice)) AS BIGINT) AS spread FROM orders GROUP BY 1", lambda t: t("orders").groupBy("o_orderstatus").agg(F.round(F.percentile("o_totalprice", 0.5)).cast("long").alias("median"), F.round(F.stddev_samp("o_totalprice")).cast("long").alias("spread")))
op("op_agg_approx", None, lambda t: t("events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users"), F.approx_percentile("value", 0.5).alias("median")))
def by_price():
    """Parts of a type, dearest first."""
    return Window.partitionBy("p_type").orderBy(F.desc("p_retailprice"), "p_partkey")


_PS = "OVER (PARTITION BY p_type ORDER BY p_retailprice DESC, p_partkey)"
op("op_win_rank", "SELECT p_partkey, rank() OVER (PARTITION BY p_type ORDER BY p_size) AS r FROM part", lambda t: t("part").select("p_partkey", F.rank().over(Window.partitionBy("p_type").orderBy("p_size")).cast("long").alias("r")))
op("op_win_dense", "SELECT p_partkey, dense_rank() OVER (PARTITION BY p_type ORDER BY p_size) AS r FROM part", lambda t: t("part").select("p_partkey", F.dense_rank().over(Window.partitionBy("p_type").orderBy("p_size")).cast("long").alias("r")))
op("op_win_ntile", f"SELECT p_partkey, ntile(4) {_PS} AS r FROM part", lambda t: t("part").select("p_partkey", F.ntile(4).over(by_price()).cast("long").alias("r")))
op("op_win_percent", "SELECT p_partkey, CAST(floor(1000000 * cume_dist() OVER (PARTITION BY p_type ORDER BY p_size)) AS BIGINT) AS r FROM part", lambda t: t("part").select("p_partkey", F.floor(1_000_000 * F.cume_dist().over(Window.partitionBy("p_type").orderBy("p_size"))).alias("r")))
def by_time():
    """A user's events in order."""
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


_ES = "OVER (PARTITION BY user_id ORDER BY ts, event_id"
op("op_win_lag_lead", f"SELECT event_id, epoch_us(ts) - epoch_us(lag(ts) {_ES})) AS gap, lead(event_type) {_ES}) AS nxt FROM events", lambda t: t("events").select("event_id", (micros("ts") - micros(F.lag("ts").over(by_time()))).alias("gap"), F.lead("event_type").over(by_time()).alias("nxt")))
op("op_win_first_last", f"SELECT event_id, first_value(event_type) {_ES} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS a, last_value(event_type) {_ES} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS b FROM events", lambda t: t("events").select("event_id", F.first("event_type").over(by_time().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("a"), F.last("event_type").over(by_time().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("b")))
op("op_win_nth", f"SELECT event_id, nth_value(event_type, 2) {_ES} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS a FROM events", lambda t: t("events").select("event_id", F.nth_value("event_type", 2).over(by_time().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("a")))
op("op_win_rows", f"SELECT o_orderkey, CAST(sum({_C.format('o_totalprice')}) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS running FROM orders", lambda t: t("orders").select("o_orderkey", F.sum(cents("o_totalprice")).over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)).alias("running")))
op("op_win_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 604800 PRECEDING AND CURRENT ROW) AS week FROM events", lambda t: t("events").select("event_id", n().over(Window.partitionBy("user_id").orderBy(F.floor(micros("ts") / 1_000_000)).rangeBetween(-604800, 0)).alias("week")))
op("op_topk_global", f"SELECT c_custkey, {_C.format('c_acctbal')} AS cents FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT 10", lambda t: t("customer").orderBy(F.desc("c_acctbal"), "c_custkey").limit(10).select("c_custkey", cents("c_acctbal").alias("cents")))
op("op_topk_group", "SELECT c_nationkey, c_custkey FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS k FROM customer) WHERE k <= 3", lambda t: t("customer").withColumn("k", F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey"))).where("k <= 3").select("c_nationkey", "c_custkey"))
op("op_topk_offset", "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 10", lambda t: t("orders").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(10).limit(10).select("o_orderkey"))
op("op_sample_seeded", "SELECT p_partkey FROM part ORDER BY md5(p_partkey || ':7'), p_partkey LIMIT 20", lambda t: t("part").orderBy(F.md5(F.concat(F.col("p_partkey").cast("string"), F.lit(":7"))), "p_partkey").limit(20).select("p_partkey"))
_S, _T = "SELECT s_nationkey AS k FROM supplier", "SELECT c_nationkey AS k FROM customer WHERE c_nationkey < 12"
_sets = lambda t: (t("supplier").select(F.col("s_nationkey").alias("k")), t("customer").where("c_nationkey < 12").select(F.col("c_nationkey").alias("k")))
op("op_set_union", f"{_S} UNION {_T}", lambda t: _sets(t)[0].union(_sets(t)[1]).distinct())
op("op_set_unionall", f"{_S} UNION ALL {_T}", lambda t: _sets(t)[0].unionByName(_sets(t)[1]))
op("op_set_intersect", f"{_S} INTERSECT {_T}", lambda t: _sets(t)[0].intersect(_sets(t)[1]))
op("op_set_except", f"{_S} EXCEPT {_T}", lambda t: _sets(t)[0].subtract(_sets(t)[1]))
op("op_set_intersect_all", f"{_S} INTERSECT ALL {_T}", lambda t: _sets(t)[0].intersectAll(_sets(t)[1]))
op("op_set_except_all", f"{_T} EXCEPT ALL {_S}", lambda t: _sets(t)[1].exceptAll(_sets(t)[0]))
op("op_str_clean", "SELECT p_partkey, regexp_replace(trim(regexp_replace(lower('Category:' || p_name || '  X '), '^category:', '')), ' +', ' ', 'g') AS k FROM part", lambda t: t("part").select("p_partkey", name_key(F.concat(F.lit("Category:"), "p_name", F.lit("  X "))).alias("k")))
op("op_str_split", r"SELECT conv_id, turn, count(*) AS n FROM (SELECT conv_id, turn, unnest(regexp_split_to_array(lower(text), '[^\p{L}\p{N}]+')) AS w FROM conversations) WHERE w <> '' GROUP BY 1, 2", lambda t: t("conversations").select("conv_id", "turn", F.explode(tokens(F.col("text"))).alias("w")).groupBy("conv_id", "turn").agg(n().alias("n")))
op("op_str_regex", "SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title FROM pages", lambda t: t("pages").select("page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title")))
op("op_str_distance", "SELECT a.n_name AS x, b.n_name AS y, levenshtein(a.n_name, b.n_name) AS d FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey", lambda t: t("nation").alias("a").join(t("nation").alias("b"), (F.col("a.n_regionkey") == F.col("b.n_regionkey")) & (F.col("a.n_nationkey") < F.col("b.n_nationkey"))).select(F.col("a.n_name").alias("x"), F.col("b.n_name").alias("y"), F.levenshtein("a.n_name", "b.n_name").cast("long").alias("d")))
op("op_str_url", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]*)', 1) AS host FROM pages", lambda t: t("pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host")))
op("op_str_hash", "SELECT p_partkey, md5(p_name) AS h FROM part", lambda t: t("part").select("p_partkey", F.md5("p_name").alias("h")))
op("op_date_trunc", "SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS m, count(*) AS n FROM orders GROUP BY 1", lambda t: t("orders").groupBy(day(F.date_trunc("month", "o_orderdate")).alias("m")).agg(n().alias("n")))
op("op_date_diff", "SELECT l_orderkey, l_linenumber, date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE)) AS days FROM lineitem JOIN orders ON o_orderkey = l_orderkey", lambda t: t("lineitem").join(t("orders"), F.col("o_orderkey") == F.col("l_orderkey")).select("l_orderkey", "l_linenumber", F.date_diff("l_shipdate", "o_orderdate").cast("long").alias("days")))
op("op_date_extract", "SELECT quarter(o_orderdate) AS q, count(*) AS n FROM orders GROUP BY 1", lambda t: t("orders").groupBy(F.quarter("o_orderdate").cast("long").alias("q")).agg(n().alias("n")))
op("op_date_window", "SELECT epoch_us(time_bucket(INTERVAL 1 HOUR, ts)) AS h, count(*) AS n FROM events GROUP BY 1", lambda t: t("events").groupBy(F.window("ts", "1 hour").alias("w")).agg(n().alias("n")).select(micros("w.start").alias("h"), "n"))
op("op_math_ppm", "SELECT c_nationkey, 1000000 * count(*) FILTER (c_acctbal < 0) // count(*) AS share FROM customer GROUP BY 1", lambda t: t("customer").groupBy("c_nationkey").agg(ppm(F.count_if(F.col("c_acctbal") < 0), n()).alias("share")))
op("op_math_log", "SELECT CAST(floor(log2(l_quantity)) AS BIGINT) AS bucket, count(*) AS n FROM lineitem GROUP BY 1", lambda t: t("lineitem").groupBy(F.floor(F.log2("l_quantity")).alias("bucket")).agg(n().alias("n")))
op("op_math_round", "SELECT p_partkey, CAST(round(p_retailprice) AS BIGINT) AS r, CAST(ceil(p_retailprice) AS BIGINT) AS c FROM part", lambda t: t("part").select("p_partkey", F.round("p_retailprice").cast("long").alias("r"), F.ceil("p_retailprice").alias("c")))
op("op_math_bits", "SELECT l_linenumber & 3 AS a, bit_or(l_linenumber) AS b, count(*) AS n FROM lineitem GROUP BY 1", lambda t: t("lineitem").groupBy(F.col("l_linenumber").bitwiseAND(3).alias("a")).agg(F.bit_or("l_linenumber").alias("b"), n().alias("n")))
op("op_arr_explode", "WITH w AS (SELECT p_partkey, string_split(p_name, ' ') AS t FROM part) SELECT p_partkey, unnest([t[1], t[2], t[1] || ' ' || t[2]]) AS gram FROM w", lambda t: t("part").select("p_partkey", F.explode(ngrams(F.split("p_name", " "), 2)).alias("g")).select("p_partkey", F.col("g.gram").alias("gram")))
op("op_arr_setops", "SELECT a.p_partkey, array_to_string(list_sort(list_intersect(string_split(a.p_name, ' '), string_split(b.p_name, ' '))), ',') AS both FROM part a JOIN part b ON b.p_partkey = a.p_partkey + 1", lambda t: t("part").alias("a").join(t("part").alias("b"), F.col("b.p_partkey") == F.col("a.p_partkey") + 1).select("a.p_partkey", F.array_join(F.sort_array(F.array_intersect(F.split("a.p_name", " "), F.split("b.p_name", " "))), ",").alias("both")))
op("op_arr_hof", "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS up FROM embeddings", lambda t: t("embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("up")))
op("op_arr_slice", "SELECT p_partkey, array_to_string(string_split(p_type || ' ' || p_name, ' ')[2:], '/') AS rest FROM part", lambda t: t("part").select("p_partkey", F.array_join(F.slice(F.split(F.concat_ws(" ", "p_type", "p_name"), " "), 2, 99), "/").alias("rest")))
op("op_arr_sort", "SELECT p_partkey, array_to_string(list_sort(string_split(p_name, ' ')), ' ') AS s FROM part", lambda t: t("part").select("p_partkey", F.array_join(F.array_sort(F.split("p_name", " ")), " ").alias("s")))
op("op_map_build", "SELECT p_type, string_agg(brand || '=' || n, ',' ORDER BY brand || '=' || n) AS m FROM (SELECT p_type, p_brand AS brand, count(*) AS n FROM part GROUP BY 1, 2) GROUP BY 1", lambda t: t("part").groupBy("p_type", "p_brand").agg(n().alias("n")).groupBy("p_type").agg(F.map_from_entries(F.collect_list(F.struct("p_brand", "n"))).alias("m")).select("p_type", F.array_join(F.array_sort(F.transform(F.map_entries("m"), lambda e: F.concat_ws("=", e["key"], e["value"].cast("string")))), ",").alias("m")))
op("op_json_get", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events", lambda t: t("events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")))
op("op_json_parse", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events", lambda t: t("events").select("event_id", F.from_json("props", "k long")["k"].alias("k")))
op("op_json_variant", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events", lambda t: t("events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "long").alias("k")))
op("op_json_to", """SELECT n_nationkey, '{"k":' || n_nationkey || ',"name":"' || n_name || '"}' AS j FROM nation""", lambda t: t("nation").select("n_nationkey", F.to_json(F.struct(F.col("n_nationkey").alias("k"), F.col("n_name").alias("name"))).alias("j")))
op("op_vec_cosine_topk", None, lambda t: _cosine(t))
op("op_sub_exists", "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 200000)", lambda t: t("customer").join(t("orders").where("o_totalprice > 200000"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey"))
op("op_sub_scalar", "SELECT o_orderkey FROM orders WHERE o_totalprice = (SELECT max(o_totalprice) FROM orders)", lambda t: t("orders").join(F.broadcast(t("orders").agg(F.max("o_totalprice").alias("m"))), F.col("o_totalprice") == F.col("m")).select("o_orderkey"))
op("op_sub_correlated", "SELECT o_orderkey FROM orders a WHERE o_totalprice = (SELECT max(o_totalprice) FROM orders b WHERE b.o_custkey = a.o_custkey)", lambda t: t("orders").withColumn("m", F.max("o_totalprice").over(Window.partitionBy("o_custkey"))).where("o_totalprice = m").select("o_orderkey"))
op("op_join_lateral", "SELECT l_orderkey, l_linenumber FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_extendedprice DESC, l_linenumber) AS k FROM lineitem) WHERE k <= 2", lambda t: t("lineitem").withColumn("k", F.row_number().over(Window.partitionBy("l_orderkey").orderBy(F.desc("l_extendedprice"), "l_linenumber"))).where("k <= 2").select("l_orderkey", "l_linenumber"))


def _cosine(t: Tables) -> DataFrame:
    """The 5 nearest vectors by cosine of every hundredth one."""
    e = t("embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    norm = lambda v: F.sqrt(F.aggregate(v, F.lit(0.0), lambda a, x: a + x * x))
    unit = e.withColumn("u", F.transform("v", lambda x: x / norm(F.col("v")))).drop("v")
    q = unit.where("vec_id % 100 = 0").select(F.col("vec_id").alias("q"), F.col("u").alias("qu"))
    s = unit.join(F.broadcast(q), F.col("q") != F.col("vec_id")).select("q", "vec_id", F.aggregate(F.zip_with("u", "qu", lambda a, b: a * b), F.lit(0.0), lambda a, x: a + x).alias("cos"))
    w = Window.partitionBy("q").orderBy(F.desc("cos"), "vec_id")
    return s.withColumn("k", F.row_number().over(w)).where("k <= 5").select("q", "vec_id", "k", F.round("cos", 6).alias("cos"))
