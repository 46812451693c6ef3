"""Runs registered queries against their oracle SQL at one scale factor, the way the driver does."""

import decimal
import math
import os

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connection(sf: str):
    con = duckdb.connect()
    con.execute("set timezone='UTC'")
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


def plain(x):
    if isinstance(x, float):
        return None if math.isnan(x) else round(x, 9) + 0.0
    if isinstance(x, decimal.Decimal):
        return float(x)
    if isinstance(x, dict):
        return tuple(sorted((k, plain(v)) for k, v in x.items()))
    if isinstance(x, (list, tuple)):
        return tuple(plain(v) for v in x)
    return x


def differences(spark, con, name, fn, sql, sf):
    got = fn(spark, sf)
    columns = sorted(got.columns)
    rows = sorted((tuple(plain(r[c]) for c in columns) for r in got.collect()), key=repr)
    want = con.execute(sql)
    names = [d[0] for d in want.description]
    if sorted(names) != columns:
        return f"{name}: columns {columns} against {sorted(names)}"
    at = [names.index(c) for c in columns]
    other = sorted((tuple(plain(r[i]) for i in at) for r in want.fetchall()), key=repr)
    if rows != other:
        odd = next(((a, b) for a, b in zip(rows, other) if a != b), None)
        return f"{name}: {len(rows)} rows against {len(other)}; first difference {odd}"
    kinds = dict(got.dtypes)
    duck = dict(zip(names, (str(d[1]) for d in want.description), strict=True))
    wrong = [(c, kinds[c], duck[c]) for c in columns if {"bigint": "BIGINT", "int": "INTEGER", "double": "DOUBLE"}.get(kinds[c], duck[c]) != duck[c]]
    return f"{name}: types {wrong}" if wrong else None


if __name__ == "__main__":
    import sys
    import time

    sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    import __spark_entry__ as entry
    from pyspark.sql import SparkSession

    sf = os.environ.get("SF", "/root/testdata/sf0.01")
    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", os.environ.get("PARTS", "4")).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "6g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    queries, oracles, con = entry.queries(), entry.oracle_sql(), connection(sf)
    names = sys.argv[1:] or [n for n in queries if not n.startswith("op") and n != "pipeline"]
    for n in names:
        began = time.time()
        try:
            said = differences(spark, con, n, queries[n], oracles[n], sf) if n in oracles else f"{n}: rows {queries[n](spark, sf).count()}, no oracle"
        except Exception as e:
            said = f"{n}: FAILED {type(e).__name__} {str(e)[:600]}"
        print(f"{'ok ' if said is None else 'BAD'} {time.time() - began:5.1f}s {said or n}", flush=True)
