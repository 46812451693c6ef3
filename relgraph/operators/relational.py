"""Projection, filters, joins, aggregation, windows, sorting and set operations on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..catalog import Tables
from ..registry import query


def q(name, oracle=None):
    """Registers a function of the tables."""

    def keep(fn):
        query(name, oracle)(lambda spark, sf: fn(Tables(spark, sf)))
        return fn

    return keep


# ---- projection and filters -----------------------------------------------------------------------------------------------------


@q("project_features_customer", "SELECT c_custkey AS id, CAST(floor(c_acctbal / 100) AS DOUBLE) / 64 AS balance, CAST((c_mktsegment = 'BUILDING') AS INT) AS building FROM customer")
def project_features_customer(t):
    return t["customer"].select(F.col("c_custkey").alias("id"), (F.floor(F.col("c_acctbal") / 100).cast("double") / 64).alias("balance"), (F.col("c_mktsegment") == "BUILDING").cast("int").alias("building"))


@q("project_features_part", "SELECT p_partkey AS id, p_size, CAST(regexp_extract(p_brand, '([0-9]+)', 1) AS INT) AS brand, upper(p_type) AS kind FROM part")
def project_features_part(t):
    return t["part"].select(F.col("p_partkey").alias("id"), "p_size", F.regexp_extract("p_brand", "([0-9]+)", 1).cast("int").alias("brand"), F.upper("p_type").alias("kind"))


@q("project_features_event", "SELECT event_id AS id, CAST(hour(ts) AS INT) AS hour, round(value, 4) AS value, event_type FROM events")
def project_features_event(t):
    return t["events"].select(F.col("event_id").alias("id"), F.hour("ts").alias("hour"), F.round("value", 4).alias("value"), "event_type")


@q("filter_composite", "SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_quantity < 24 AND l_discount >= 0.05 AND l_shipdate >= TIMESTAMP '1995-01-01' AND l_returnflag <> 'N'")
def filter_composite(t):
    return t["lineitem"].where((F.col("l_quantity") < 24) & (F.col("l_discount") >= 0.05) & (F.col("l_shipdate") >= F.lit("1995-01-01").cast("timestamp")) & (F.col("l_returnflag") != "N")).select("l_orderkey", "l_linenumber")


@q("filter_in_between", "SELECT p_partkey FROM part WHERE p_size BETWEEN 10 AND 20 AND p_type IN (SELECT min(p_type) FROM part)")
def filter_in_between(t):
    first = t["part"].agg(F.min("p_type").alias("p_type"))
    return t["part"].where(F.col("p_size").between(10, 20)).join(F.broadcast(first), "p_type").select("p_partkey")


@q("filter_like", "SELECT c_custkey, c_name FROM customer WHERE c_name LIKE '%7' OR c_name LIKE '%1_'")
def filter_like(t):
    return t["customer"].where(F.col("c_name").like("%7") | F.col("c_name").like("%1_")).select("c_custkey", "c_name")


@q("filter_nullsafe", "SELECT o_orderkey FROM orders WHERE nullif(o_orderpriority, '1-URGENT') IS NOT DISTINCT FROM NULL")
def filter_nullsafe(t):
    return t["orders"].where(F.nullif(F.col("o_orderpriority"), F.lit("1-URGENT")).eqNullSafe(F.lit(None))).select("o_orderkey")


@q("case_expression", "SELECT o_orderkey, CASE WHEN o_totalprice > 200000 THEN 'high' WHEN o_totalprice > 100000 THEN 'mid' ELSE 'low' END AS band FROM orders")
def case_expression(t):
    p = F.col("o_totalprice")
    return t["orders"].select("o_orderkey", F.when(p > 200_000, "high").when(p > 100_000, "mid").otherwise("low").alias("band"))


@q("dedup_edges", "SELECT DISTINCT l_partkey, l_suppkey FROM lineitem")
def dedup_edges(t):
    return t["lineitem"].select("l_partkey", "l_suppkey").dropDuplicates()


@q("hash_split", "SELECT CAST('0x' || substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 8) AS BIGINT) % 10 AS bucket, count(*) AS n FROM orders GROUP BY bucket")
def hash_split(t):
    bucket = F.conv(F.substring(F.md5(F.col("o_orderkey").cast("string").cast("binary")), 1, 8), 16, 10).cast("long") % 10
    return t["orders"].groupBy(bucket.alias("bucket")).agg(F.count(F.lit(1)).alias("n"))


# ---- joins --------------------------------------------------------------------------------------------------------------------

JOIN_SQL = "SELECT c_mktsegment, count(*) AS n, CAST(sum(o_orderkey) AS BIGINT) AS keys FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment"


def _hinted(hint):
    def run(t):
        c = t["customer"].select("c_custkey", "c_mktsegment").hint(hint)
        return t["orders"].select("o_orderkey", F.col("o_custkey").alias("c_custkey")).join(c, "c_custkey").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"), F.sum("o_orderkey").alias("keys"))

    return run


for _name, _hint in (("join_inner_hash", "SHUFFLE_HASH"), ("join_sort_merge", "MERGE"), ("join_broadcast", "BROADCAST")):
    q(_name, JOIN_SQL)(_hinted(_hint))


@q("join_nested_loop", "SELECT n_nationkey, r_regionkey FROM nation JOIN region ON n_regionkey < r_regionkey")
def join_nested_loop(t):
    return t["nation"].hint("SHUFFLE_REPLICATE_NL").join(t["region"], F.col("n_regionkey") < F.col("r_regionkey")).select("n_nationkey", "r_regionkey")


@q("join_left", "SELECT o_orderkey, count(l_orderkey) AS n FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")
def join_left(t):
    lines = t["lineitem"].groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("n"))
    return t["orders"].select("o_orderkey").join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left").select("o_orderkey", F.coalesce("n", F.lit(0)).alias("n"))


@q("join_right", "SELECT c_custkey, count(o_orderkey) AS n FROM orders RIGHT JOIN customer ON o_custkey = c_custkey GROUP BY c_custkey")
def join_right(t):
    n = t["orders"].groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"))
    return n.join(t["customer"], F.col("o_custkey") == F.col("c_custkey"), "right").select("c_custkey", F.coalesce("n", F.lit(0)).alias("n"))


@q("join_full", "SELECT coalesce(a.k, b.k) AS k, a.n AS customers, b.n AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY k) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY k) b ON a.k = b.k")
def join_full(t):
    a = t["customer"].groupBy(F.col("c_nationkey").alias("k")).agg(F.count(F.lit(1)).alias("customers"))
    return a.join(t["supplier"].groupBy(F.col("s_nationkey").alias("k")).agg(F.count(F.lit(1)).alias("suppliers")), "k", "full")


@q("join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 250000)")
def join_semi(t):
    return t["customer"].join(t["orders"].where("o_totalprice > 250000"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey")


@q("join_anti", "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def join_anti(t):
    return t["orders"].join(t["lineitem"], F.col("l_orderkey") == F.col("o_orderkey"), "left_anti").select("o_orderkey")


@q("join_cross", "SELECT r_name, p_type FROM region CROSS JOIN (SELECT DISTINCT p_type FROM part)")
def join_cross(t):
    return t["region"].select("r_name").crossJoin(F.broadcast(t["part"].select("p_type").distinct()))


@q("join_theta", "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def join_theta(t):
    a, b = t["nation"].alias("a"), t["nation"].alias("b")
    return a.join(b, (F.col("a.n_regionkey") == F.col("b.n_regionkey")) & (F.col("a.n_nationkey") < F.col("b.n_nationkey"))).select(F.col("a.n_nationkey").alias("a"), F.col("b.n_nationkey").alias("b"))


@q("join_range_band", "SELECT band, count(*) AS n FROM orders JOIN (SELECT i AS band, i * 50000 AS low, (i + 1) * 50000 AS high FROM range(12) AS t(i)) ON o_totalprice >= low AND o_totalprice < high GROUP BY band")
def join_range_band(t):
    """A band table joined on the band's number instead of a nested loop over ranges."""
    bands = t.spark.range(12).select(F.col("id").alias("band"))
    return t["orders"].select(F.floor(F.col("o_totalprice") / 50_000).alias("band")).join(F.broadcast(bands), "band").groupBy("band").agg(F.count(F.lit(1)).alias("n"))


@q("join_interval_events", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def join_interval_events(t):
    """Events of one user within an hour: an equi-join on (user, hour) over the two hours an interval can touch, then the exact bound."""
    e = t["events"].select("event_id", "user_id", "ts", F.floor(F.unix_timestamp("ts") / 3600).alias("h"))
    a = e.select(F.col("event_id").alias("a"), "user_id", F.col("ts").alias("ta"), F.explode(F.array("h", F.col("h") + 1)).alias("h"))
    b = e.select(F.col("event_id").alias("b"), "user_id", F.col("ts").alias("tb"), "h")
    return a.join(b, ["user_id", "h"]).where("tb > ta AND tb <= ta + INTERVAL 1 HOUR").select("a", "b")


@q("join_asof_order", "SELECT e.event_id, o.o_orderkey FROM events e ASOF LEFT JOIN (SELECT o_custkey, o_orderdate, max(o_orderkey) AS o_orderkey FROM orders GROUP BY ALL) o ON e.user_id = o.o_custkey AND e.ts >= o.o_orderdate")
def join_asof_order(t):
    """Latest order of the user before each event: both streams in one sorted pass, carrying the last order forward."""
    o = t["orders"].groupBy(F.col("o_custkey").alias("user_id"), F.col("o_orderdate").alias("ts")).agg(F.max("o_orderkey").alias("o_orderkey")).withColumn("event_id", F.lit(None).cast("long"))
    e = t["events"].select("user_id", "ts", F.lit(None).cast("long").alias("o_orderkey"), "event_id")
    w = Window.partitionBy("user_id").orderBy("ts", F.col("event_id").isNotNull()).rowsBetween(Window.unboundedPreceding, 0)
    return o.unionByName(e).withColumn("o_orderkey", F.last("o_orderkey", ignorenulls=True).over(w)).where("event_id IS NOT NULL").select("event_id", "o_orderkey")


@q("join_self_copurchase", "SELECT n, count(*) AS pairs FROM (SELECT a.p AS a, b.p AS b, count(*) AS n FROM (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem) a JOIN (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem) b ON a.o = b.o AND a.p < b.p GROUP BY a.p, b.p) GROUP BY n")
def join_self_copurchase(t):
    e = t["lineitem"].select(F.col("l_orderkey").alias("o"), F.col("l_partkey").alias("p")).distinct()
    pairs = e.withColumnRenamed("p", "a").join(e.withColumnRenamed("p", "b"), "o").where("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("n"))
    return pairs.groupBy("n").agg(F.count(F.lit(1)).alias("pairs"))


@q("join_star", "SELECT r_name, n_name, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, n_name")
def join_star(t):
    dims = t["nation"].join(F.broadcast(t["region"]), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name")
    people = t["customer"].join(F.broadcast(dims), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name", "r_name")
    return t["orders"].join(people, F.col("o_custkey") == F.col("c_custkey")).groupBy("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@q("join_skew_salted", "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment")
def join_skew_salted(t):
    """A hot user's events are dealt over eight salts; the small side is copied to each salt."""
    e = t["events"].select("user_id", F.pmod("event_id", F.lit(8)).alias("salt"))
    c = t["customer"].select(F.col("c_custkey").alias("user_id"), "c_mktsegment", F.explode(F.sequence(F.lit(0), F.lit(7)).cast("array<long>")).alias("salt"))
    return e.join(c, ["user_id", "salt"]).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@q("join_lateral_topk", "SELECT n_nationkey, c_custkey FROM nation, LATERAL (SELECT c_custkey FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 3)")
def join_lateral_topk(t):
    c = t["customer"]
    inner = c.where(F.col("c_nationkey") == F.col("n_nationkey").outer()).orderBy(F.desc("c_acctbal"), "c_custkey").limit(3).select("c_custkey")
    return t["nation"].select("n_nationkey").lateralJoin(inner)


# ---- aggregation ----------------------------------------------------------------------------------------------------------------


@q("agg_basic", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS qty, round(avg(l_discount), 6) AS disc, min(l_tax) AS low, max(l_extendedprice) AS high FROM lineitem GROUP BY l_returnflag, l_linestatus")
def agg_basic(t):
    return t["lineitem"].groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("qty"), F.round(F.avg("l_discount"), 6).alias("disc"), F.min("l_tax").alias("low"), F.max("l_extendedprice").alias("high"))


@q("agg_partial_final", "SELECT user_id, count(*) AS n FROM events GROUP BY user_id")
def agg_partial_final(t):
    """Two levels: by (user, salt), then by user."""
    return t["events"].groupBy("user_id", F.pmod("event_id", F.lit(16)).alias("salt")).agg(F.count(F.lit(1)).alias("n")).groupBy("user_id").agg(F.sum("n").alias("n"))


@q("agg_distinct", "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_orderkey) AS orders FROM lineitem GROUP BY l_suppkey")
def agg_distinct(t):
    return t["lineitem"].groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_orderkey").alias("orders"))


@q("agg_filter", "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS done, count(*) FILTER (WHERE o_totalprice > 100000) AS big FROM orders GROUP BY o_orderpriority")
def agg_filter(t):
    return t["orders"].groupBy("o_orderpriority").agg(F.count_if(F.col("o_orderstatus") == "F").alias("done"), F.count_if(F.col("o_totalprice") > 100_000).alias("big"))


NATIONS = "(SELECT r_name, n_name, c_custkey FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"


def _nations(t) -> DataFrame:
    n = t["nation"].join(F.broadcast(t["region"]), F.col("n_regionkey") == F.col("r_regionkey"))
    return t["customer"].join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).select("r_name", "n_name", "c_custkey")


@q("agg_rollup", f"SELECT r_name, n_name, count(*) AS n FROM {NATIONS} GROUP BY ROLLUP (r_name, n_name)")
def agg_rollup(t):
    return _nations(t).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"))


@q("agg_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def agg_cube(t):
    return t["lineitem"].cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@q("agg_grouping_sets", f"SELECT r_name, n_name, count(*) AS n FROM {NATIONS} GROUP BY GROUPING SETS ((r_name), (n_name), ())")
def agg_grouping_sets(t):
    return _nations(t).groupingSets([[F.col("r_name")], [F.col("n_name")], []], F.col("r_name"), F.col("n_name")).agg(F.count(F.lit(1)).alias("n"))


@q("agg_pivot", "SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'F') AS F, count(*) FILTER (WHERE l_linestatus = 'O') AS O FROM lineitem GROUP BY l_returnflag")
def agg_pivot(t):
    return t["lineitem"].groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).na.fill(0)


@q("agg_percentile", "SELECT o_orderpriority, round(quantile_cont(o_totalprice, 0.5), 4) AS p50, round(quantile_cont(o_totalprice, 0.9), 4) AS p90 FROM orders GROUP BY o_orderpriority")
def agg_percentile(t):
    return t["orders"].groupBy("o_orderpriority").agg(F.round(F.percentile("o_totalprice", 0.5), 4).alias("p50"), F.round(F.percentile("o_totalprice", 0.9), 4).alias("p90"))


@q("agg_stats", "SELECT l_returnflag, round(stddev_samp(l_quantity), 6) AS sd, round(var_pop(l_discount), 9) AS var, round(corr(l_quantity, l_extendedprice), 6) AS corr FROM lineitem GROUP BY l_returnflag")
def agg_stats(t):
    return t["lineitem"].groupBy("l_returnflag").agg(F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.var_pop("l_discount"), 9).alias("var"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("corr"))


@q("agg_max_by", "SELECT c_nationkey, arg_max(c_custkey, (c_acctbal, c_custkey)) AS richest, arg_min(c_custkey, (c_acctbal, c_custkey)) AS poorest FROM customer GROUP BY c_nationkey")
def agg_max_by(t):
    key = F.struct("c_acctbal", "c_custkey")
    return t["customer"].groupBy("c_nationkey").agg(F.max_by("c_custkey", key).alias("richest"), F.min_by("c_custkey", key).alias("poorest"))


@q("agg_collect_sorted", "SELECT s_nationkey, array_to_string(list_sort(list(s_suppkey)), ',') AS suppliers FROM supplier GROUP BY s_nationkey")
def agg_collect_sorted(t):
    return t["supplier"].groupBy("s_nationkey").agg(F.array_join(F.array_sort(F.collect_list(F.col("s_suppkey").cast("long"))), ",").alias("suppliers"))


@q("agg_histogram_degree", "SELECT degree, count(*) AS n FROM (SELECT l_orderkey, count(DISTINCT l_partkey) AS degree FROM lineitem GROUP BY l_orderkey) GROUP BY degree")
def agg_histogram_degree(t):
    return t["lineitem"].groupBy("l_orderkey").agg(F.count_distinct("l_partkey").alias("degree")).groupBy("degree").agg(F.count(F.lit(1)).alias("n"))


@q("agg_bool", "SELECT c_mktsegment, bool_or(c_acctbal < 0) AS any_debt, bool_and(c_acctbal > -1000) AS all_above FROM customer GROUP BY c_mktsegment")
def agg_bool(t):
    return t["customer"].groupBy("c_mktsegment").agg(F.bool_or(F.col("c_acctbal") < 0).alias("any_debt"), F.bool_and(F.col("c_acctbal") > -1000).alias("all_above"))


@q("agg_vector_mean", "SELECT label, CAST(i - 1 AS INT) AS dim, round(avg(CAST(embedding[i] AS DOUBLE)) + 1e-9, 6) + 0.0 AS val FROM embeddings, range(1, 65) AS t(i) GROUP BY label, i")
def agg_vector_mean(t):
    from ..functions.vectors import long_form, vector_mean

    wide = t["embeddings"].select("label", F.transform("embedding", lambda x: x.cast("double")).alias("h"))
    return long_form(wide.groupBy("label").agg(vector_mean(F.col("h"), 64).alias("h")), ["label"])


@q("agg_approx_distinct", "SELECT true AS within")
def agg_approx_distinct(t):
    return t["lineitem"].agg((F.abs(F.approx_count_distinct("l_orderkey", 0.02) / F.count_distinct("l_orderkey") - 1) < 0.1).alias("within"))


@q("agg_approx_percentile", "SELECT true AS within")
def agg_approx_percentile(t):
    return t["orders"].agg((F.abs(F.percentile_approx("o_totalprice", 0.5, 1000) / F.percentile("o_totalprice", 0.5) - 1) < 0.02).alias("within"))


@q("agg_sketch_hll", "SELECT true AS within")
def agg_sketch_hll(t):
    by_day = t["events"].groupBy(F.to_date("ts").alias("d")).agg(F.hll_sketch_agg("user_id").alias("s"))
    both = by_day.agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("n"))
    return both.crossJoin(t["events"].agg(F.count_distinct("user_id").alias("m"))).select((F.abs(F.col("n") / F.col("m") - 1) < 0.1).alias("within"))


# ---- windows ------------------------------------------------------------------------------------------------------------------

def by_customer():
    return Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


OVER = "OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)"


@q("win_rank_family", f"SELECT o_orderkey, CAST(row_number() {OVER} AS INT) AS rn, CAST(rank() OVER w AS INT) AS rk, CAST(dense_rank() OVER w AS INT) AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def win_rank_family(t):
    w = Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return t["orders"].select("o_orderkey", F.row_number().over(by_customer()).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@q("win_ntile", f"SELECT o_orderkey, CAST(ntile(4) {OVER} AS INT) AS quarter FROM orders")
def win_ntile(t):
    return t["orders"].select("o_orderkey", F.ntile(4).over(by_customer()).alias("quarter"))


@q("win_lag_lead", f"SELECT o_orderkey, lag(o_orderkey) {OVER} AS before, lead(o_orderkey) {OVER} AS after FROM orders")
def win_lag_lead(t):
    return t["orders"].select("o_orderkey", F.lag("o_orderkey").over(by_customer()).alias("before"), F.lead("o_orderkey").over(by_customer()).alias("after"))


@q("win_first_last_nth", f"SELECT o_orderkey, first_value(o_orderkey) OVER w AS first, last_value(o_orderkey) OVER w AS last, nth_value(o_orderkey, 2) OVER w AS second FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_first_last_nth(t):
    w = by_customer().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return t["orders"].select("o_orderkey", F.first("o_orderkey").over(w).alias("first"), F.last("o_orderkey").over(w).alias("last"), F.nth_value("o_orderkey", 2).over(w).alias("second"))


@q("win_running_rows", f"SELECT o_orderkey, CAST(sum(o_orderkey) {OVER.replace(')', ' ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)')} AS BIGINT) AS running FROM orders")
def win_running_rows(t):
    return t["orders"].select("o_orderkey", F.sum("o_orderkey").over(by_customer().rowsBetween(Window.unboundedPreceding, 0)).alias("running"))


@q("win_range_days", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 259200000000 PRECEDING AND CURRENT ROW) AS n FROM events")
def win_range_days(t):
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3 * 86_400 * 1_000_000, 0)
    return t["events"].select("event_id", F.count(F.lit(1)).over(w).alias("n"))


@q("win_share", "SELECT c_custkey, round(c_acctbal / sum(c_acctbal) OVER (PARTITION BY c_nationkey), 6) AS share FROM customer")
def win_share(t):
    return t["customer"].select("c_custkey", F.round(F.col("c_acctbal") / F.sum("c_acctbal").over(Window.partitionBy("c_nationkey")), 6).alias("share"))


@q("win_topk", "SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 3")
def win_topk(t):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return t["orders"].withColumn("rn", F.row_number().over(w)).where("rn <= 3").select("o_custkey", "o_orderkey")


# ---- sorting and sets -----------------------------------------------------------------------------------------------------------


@q("sort_global", "SELECT o_orderkey, o_totalprice FROM orders")
def sort_global(t):
    return t["orders"].select("o_orderkey", "o_totalprice").orderBy("o_totalprice", "o_orderkey")


@q("sort_limit", "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def sort_limit(t):
    return t["orders"].orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey")


@q("sort_offset", "SELECT o_orderkey FROM orders ORDER BY o_orderdate, o_orderkey LIMIT 10 OFFSET 100")
def sort_offset(t):
    return t["orders"].orderBy("o_orderdate", "o_orderkey").offset(100).limit(10).select("o_orderkey")


@q("topk_similar", "SELECT b.vec_id, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) + 1e-9, 5) AS sim FROM embeddings a, embeddings b WHERE a.vec_id = 0 AND b.vec_id <> 0 ORDER BY list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) DESC, b.vec_id LIMIT 10")
def topk_similar(t):
    from ..functions.vectors import dot

    v = t["embeddings"].select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    one = v.where("vec_id = 0").select(F.col("v").alias("u"))
    sim = dot(F.col("u"), F.col("v")) / F.sqrt(dot(F.col("u"), F.col("u")) * dot(F.col("v"), F.col("v")))
    return v.where("vec_id <> 0").crossJoin(F.broadcast(one)).select("vec_id", sim.alias("s")).orderBy(F.desc("s"), "vec_id").limit(10).select("vec_id", F.round(F.col("s") + 1e-9, 5).alias("sim"))


SETS = {"union_all": "UNION ALL", "union": "UNION", "intersect": "INTERSECT", "intersect_all": "INTERSECT ALL", "except": "EXCEPT", "except_all": "EXCEPT ALL"}


def _sets(kind):
    def run(t):
        a = t["orders"].where("o_orderstatus = 'F'").select(F.col("o_custkey").alias("k"))
        b = t["orders"].where("o_totalprice > 150000").select(F.col("o_custkey").alias("k"))
        return {
            "union_all": lambda: a.unionAll(b), "union": lambda: a.union(b).distinct(), "intersect": lambda: a.intersect(b), "intersect_all": lambda: a.intersectAll(b),
            "except": lambda: a.subtract(b), "except_all": lambda: a.exceptAll(b),
        }[kind]()

    return run


for _kind, _op in SETS.items():
    q(f"set_{_kind}", f"SELECT o_custkey AS k FROM orders WHERE o_orderstatus = 'F' {_op} SELECT o_custkey FROM orders WHERE o_totalprice > 150000")(_sets(_kind))
