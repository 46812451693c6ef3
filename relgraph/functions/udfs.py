"""The Python function surface, each beside a built-in twin that gives the same rows."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf, pandas_udf, udf, udtf

from ..operators.relational import q

RELU_SQL = "SELECT vec_id, round(greatest(CAST(embedding[1] AS DOUBLE), 0) + 1e-9, 5) AS val FROM embeddings"


def _first(t):
    return t["embeddings"].select("vec_id", F.col("embedding")[0].cast("double").alias("x"))


@q("udf_scalar", RELU_SQL)
def udf_scalar(t):
    relu = udf(lambda x: max(x, 0.0), "double")
    return _first(t).select("vec_id", F.round(relu("x") + 1e-9, 5).alias("val"))


@q("udf_arrow", RELU_SQL)
def udf_arrow(t):
    @arrow_udf("double")
    def relu(x: pa.Array) -> pa.Array:
        return pa.compute.max_element_wise(x, 0.0)

    import pyarrow.compute  # noqa: F401

    return _first(t).select("vec_id", F.round(relu("x") + 1e-9, 5).alias("val"))


@q("udf_pandas", RELU_SQL)
def udf_pandas(t):
    @pandas_udf("double")
    def relu(x: pd.Series) -> pd.Series:
        return x.clip(lower=0.0)

    return _first(t).select("vec_id", F.round(relu("x") + 1e-9, 5).alias("val"))


@q("udaf_softmax", "SELECT label, round(ln(sum(exp(CAST(embedding[1] AS DOUBLE)))) + 1e-9, 5) AS lse FROM embeddings GROUP BY label")
def udaf_softmax(t):
    @pandas_udf("double")
    def log_sum_exp(x: pd.Series) -> float:
        m = x.max()
        return float(m + np.log(np.exp(x - m).sum()))

    return t["embeddings"].select("label", F.col("embedding")[0].cast("double").alias("x")).groupBy("label").agg(log_sum_exp("x").alias("l")).select("label", F.round(F.col("l") + 1e-9, 5).alias("lse"))


@q("udf_map_pandas", "SELECT vec_id, round(sum(CAST(embedding[i + 1] AS DOUBLE) * ((i % 5) - 2)) + 1e-9, 5) AS val FROM embeddings, range(64) AS t(i) GROUP BY vec_id")
def udf_map_pandas(t):
    """A dense map by numpy on batches, weights shipped once with the function."""
    w = np.array([(i % 5) - 2 for i in range(64)], float)

    def project(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            yield pd.DataFrame({"vec_id": f["vec_id"], "val": np.stack(f["embedding"].to_numpy()).astype(float) @ w if len(f) else []})

    return t["embeddings"].select("vec_id", "embedding").mapInPandas(project, "vec_id long, val double").select("vec_id", F.round(F.col("val") + 1e-9, 5).alias("val"))


@q("udf_apply_grouped", "SELECT user_id, count(*) AS n, CAST(date_diff('second', min(ts), max(ts)) AS BIGINT) AS span FROM events GROUP BY user_id")
def udf_apply_grouped(t):
    def span(f: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"user_id": [f["user_id"].iloc[0]], "n": [len(f)], "span": [int(f["s"].max() - f["s"].min())]})

    return t["events"].select("user_id", F.unix_timestamp("ts").alias("s")).groupBy("user_id").applyInPandas(span, "user_id long, n long, span long")


@q("udf_cogroup", "SELECT c_nationkey AS k, count(DISTINCT c_custkey) AS customers, count(DISTINCT s_suppkey) AS suppliers FROM customer LEFT JOIN supplier ON s_nationkey = c_nationkey GROUP BY c_nationkey")
def udf_cogroup(t):
    def both(key, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"k": [key[0]], "customers": [len(a)], "suppliers": [len(b)]}) if len(a) else pd.DataFrame({"k": [], "customers": [], "suppliers": []})

    a = t["customer"].select(F.col("c_nationkey").alias("k"), "c_custkey").groupBy("k")
    return a.cogroup(t["supplier"].select(F.col("s_nationkey").alias("k"), "s_suppkey").groupBy("k")).applyInPandas(both, "k int, customers long, suppliers long")


@udtf(returnType="step int, value long")
class Collatz:
    """Rows of a small iteration: the shape of a table function that walks a graph."""

    def eval(self, start: int, most: int):
        value = start
        for step in range(most):
            yield step, value
            value = value // 2 if value % 2 == 0 else 3 * value + 1


@q("udtf_steps", "WITH RECURSIVE s(step, value) AS (SELECT 0, CAST(27 AS BIGINT) UNION ALL SELECT step + 1, CASE WHEN value % 2 = 0 THEN value // 2 ELSE 3 * value + 1 END FROM s WHERE step < 9) SELECT step, value FROM s")
def udtf_steps(t):
    return Collatz(F.lit(27), F.lit(10))


@q("udf_sql", "SELECT o_orderkey, o_totalprice / 4 AS price FROM orders")
def udf_sql(t):
    t.spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION relgraph_quarter(x DOUBLE) RETURNS DOUBLE RETURN x / 4D")
    t["orders"].createOrReplaceTempView("orders")
    return t.spark.sql("SELECT o_orderkey, relgraph_quarter(o_totalprice) AS price FROM orders")
