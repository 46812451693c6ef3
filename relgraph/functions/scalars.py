"""Scalar functions and the SQL surface."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators.relational import q


@q("fn_string", "SELECT p_partkey, concat_ws('-', p_brand, p_type) AS a, upper(substr(p_name, 1, 4)) AS b, len(string_split(p_name, ' ')) AS c, regexp_extract(p_brand, '([0-9]+)', 1) AS d, md5(p_name) AS e, levenshtein(p_brand, p_type) AS f, CAST(length(p_name) AS INT) AS g FROM part")
def fn_string(t):
    return t["part"].select("p_partkey", F.concat_ws("-", "p_brand", "p_type").alias("a"), F.upper(F.substring("p_name", 1, 4)).alias("b"), F.size(F.split("p_name", " ")).cast("long").alias("c"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("d"), F.md5("p_name").alias("e"), F.levenshtein("p_brand", "p_type").cast("long").alias("f"), F.length("p_name").alias("g"))


@q("fn_date", "SELECT o_orderkey, CAST(year(o_orderdate) AS INT) AS y, CAST(month(o_orderdate) AS INT) AS m, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS trunc, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INT) AS days, CAST(epoch(o_orderdate) AS BIGINT) AS unix FROM orders")
def fn_date(t):
    d = F.col("o_orderdate")
    return t["orders"].select("o_orderkey", F.year(d).alias("y"), F.month(d).alias("m"), F.date_trunc("month", d).cast("timestamp_ntz").alias("trunc"), F.datediff(d.cast("date"), F.lit("1992-01-01").cast("date")).alias("days"), F.unix_timestamp(d).alias("unix"))


@q("fn_math", "SELECT s_suppkey, round(exp(s_acctbal / 10000), 9) AS a, round(ln(abs(s_acctbal) + 1), 9) AS b, round(sqrt(abs(s_acctbal)), 9) AS c, CAST(floor(s_acctbal) AS BIGINT) AS d, CAST(s_suppkey % 7 AS BIGINT) AS e, greatest(s_acctbal, 0) AS f FROM supplier")
def fn_math(t):
    x = F.col("s_acctbal")
    return t["supplier"].select("s_suppkey", F.round(F.exp(x / 10_000), 9).alias("a"), F.round(F.log(F.abs(x) + 1), 9).alias("b"), F.round(F.sqrt(F.abs(x)), 9).alias("c"), F.floor(x).alias("d"), F.pmod("s_suppkey", F.lit(7)).cast("long").alias("e"), F.greatest(x, F.lit(0.0)).alias("f"))


@q("fn_array", "SELECT vec_id, round(list_sum(list_transform(embedding[1:8], lambda x: CAST(x AS DOUBLE) * x)) + 1e-9, 5) AS norm, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INT) AS positive, CAST(embedding[3] AS DOUBLE) AS third FROM embeddings")
def fn_array(t):
    e = F.col("embedding")
    square = F.aggregate(F.transform(F.slice(e, 1, 8), lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda s, x: s + x)
    return t["embeddings"].select("vec_id", F.round(square + 1e-9, 5).alias("norm"), F.size(F.filter(e, lambda x: x > 0)).alias("positive"), F.element_at(e, 3).cast("double").alias("third"))


@q("fn_map", "SELECT n_nationkey, n_name AS name, 2 AS entries FROM nation")
def fn_map(t):
    m = F.map_from_arrays(F.array(F.lit("name"), F.lit("key")), F.array("n_name", F.col("n_nationkey").cast("string")))
    return t["nation"].select("n_nationkey", F.element_at(m, "name").alias("name"), F.size(F.map_keys(F.transform_values(m, lambda k, v: F.upper(v)))).alias("entries"))


@q("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events")
def fn_json(t):
    return t["events"].select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@q("fn_json_variant", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json_variant(t):
    return t["events"].select("event_id", F.variant_get(F.parse_json("props"), "$.k", "bigint").alias("k"))


@q("fn_hash", "SELECT n_nationkey, md5(n_name) AS a, sha256(n_name) AS b FROM nation")
def fn_hash(t):
    return t["nation"].select("n_nationkey", F.md5("n_name").alias("a"), F.sha2("n_name", 256).alias("b"))


@q("fn_null", "SELECT o_orderkey, coalesce(nullif(o_orderstatus, 'F'), 'none') AS a, nullif(o_orderstatus, 'O') IS NULL AS b FROM orders")
def fn_null(t):
    s = F.col("o_orderstatus")
    return t["orders"].select("o_orderkey", F.coalesce(F.nullif(s, F.lit("F")), F.lit("none")).alias("a"), F.nullif(s, F.lit("O")).isNull().alias("b"))


@q("fn_cast", "SELECT l_orderkey, l_linenumber, CAST(floor(l_quantity) AS INT) AS a, CAST(l_linenumber AS VARCHAR) AS b, CAST(l_orderkey AS DOUBLE) AS c FROM lineitem")
def fn_cast(t):
    return t["lineitem"].select("l_orderkey", "l_linenumber", F.floor("l_quantity").cast("int").alias("a"), F.col("l_linenumber").cast("string").alias("b"), F.col("l_orderkey").cast("double").alias("c"))


@q("fn_interval", "SELECT event_id, CAST(floor(epoch(ts + INTERVAL 36 HOUR)) AS BIGINT) AS later FROM events")
def fn_interval(t):
    return t["events"].select("event_id", F.unix_timestamp(F.col("ts") + F.expr("INTERVAL 36 HOURS")).alias("later"))


# ---- SQL surface ---------------------------------------------------------------------------------------------------------------


def sql(name, spark_sql, oracle=None, **args):
    """The same text through ``spark.sql`` on temporary views."""

    def run(t):
        for n in ("orders", "customer", "lineitem", "nation", "part"):
            t[n].createOrReplaceTempView(n)
        return t.spark.sql(spark_sql, args=args or None)

    q(name, oracle or spark_sql)(run)


sql("sql_cte", "WITH big AS (SELECT o_custkey, count(*) AS n FROM orders WHERE o_totalprice > 100000 GROUP BY o_custkey) SELECT n, count(*) AS customers FROM big GROUP BY n")
sql("sql_recursive", "WITH RECURSIVE steps(k, n) AS (SELECT 0, 1 UNION ALL SELECT k + 1, n * 2 FROM steps WHERE k < 10), bands AS (SELECT CAST(floor(o_totalprice / 1000) AS INT) AS band, count(*) AS c FROM orders GROUP BY CAST(floor(o_totalprice / 1000) AS INT)) SELECT k, n, CAST(coalesce(sum(c), 0) AS BIGINT) AS orders FROM steps LEFT JOIN bands ON band >= n GROUP BY k, n")
sql("sql_scalar_subquery", "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM orders)")
sql("sql_correlated", "SELECT c_custkey, (SELECT max(o_totalprice) FROM orders WHERE o_custkey = c_custkey) AS top FROM customer")
sql("sql_exists", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')")
sql("sql_not_in", "SELECT p_partkey FROM part WHERE p_partkey NOT IN (SELECT l_partkey FROM lineitem WHERE l_quantity > 40)")
sql("sql_pipe", "FROM orders |> WHERE o_orderstatus = 'F' |> AGGREGATE count(*) AS n GROUP BY o_orderpriority", "SELECT o_orderpriority, count(*) AS n FROM orders WHERE o_orderstatus = 'F' GROUP BY o_orderpriority")
sql("sql_parameters", "SELECT count(*) AS n FROM orders WHERE o_totalprice > :low AND o_orderstatus = :s", "SELECT count(*) AS n FROM orders WHERE o_totalprice > 120000 AND o_orderstatus = 'O'", low=120_000, s="O")
