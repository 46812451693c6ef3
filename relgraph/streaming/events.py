"""Structured Streaming over the events: files in delivery order, watermarks, windows, state, and joins.

A stream runs with ``availableNow`` into a Parquet sink in the shared folder; the rows read back are what a batch query would give.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..catalog import Tables
from ..operators.relational import q
from ..sources.connectors import scratch

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def deliver(t: Tables, late_day: bool = False) -> str:
    """Writes events as one file for each five days, in order; ``late_day`` holds back part of the first day until the end."""
    path = scratch(t.spark, "events")
    first = t["events"].agg(F.min(F.to_date("ts"))).first()[0]
    day = F.datediff(F.to_date("ts"), F.lit(first))
    part = F.floor(day / 5).cast("int")
    if late_day:
        part = F.when((day == 0) & (F.pmod("event_id", F.lit(3)) == 0), F.lit(99)).otherwise(part)
    frame = t["events"].withColumn("part", part).withColumn("ts", F.col("ts").cast("timestamp"))
    for p in sorted(r[0] for r in frame.select("part").distinct().collect()):
        frame.where(F.col("part") == p).drop("part").coalesce(1).write.mode("append").parquet(path)
    return path


def stream(spark: SparkSession, path: str) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(path)


def drained(frame: DataFrame, mode: str = "append", schema: str | None = None) -> DataFrame:
    """Runs the stream over what is there and reads its sink; update and complete modes keep the last row of each key by batch."""
    spark = frame.sparkSession
    path = scratch(spark, "sink")
    if mode == "append":
        query = frame.writeStream.format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    else:
        query = frame.writeStream.foreachBatch(lambda b, i: b.withColumn("batch", F.lit(i)).write.mode("append").parquet(f"{path}/out")).outputMode(mode).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.parquet(f"{path}/out")


@q("stream_tumbling", "SELECT user_id, count(*) AS n FROM events GROUP BY user_id")
def stream_tumbling(t):
    """Counts of an hour's visits by user, summed again so that windows still open at the end are counted too."""
    s = stream(t.spark, deliver(t)).withWatermark("ts", "2 days").groupBy(F.window("ts", "1 day"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    out = drained(s, "update").groupBy("window", "user_id").agg(F.max_by("n", "batch").alias("n"))
    return out.groupBy("user_id").agg(F.sum("n").alias("n"))


@q("stream_sliding", "SELECT CAST(count(*) * 2 AS BIGINT) AS n FROM events")
def stream_sliding(t):
    """Two-day windows every day: each event counts twice."""
    s = stream(t.spark, deliver(t)).withWatermark("ts", "2 days").groupBy(F.window("ts", "2 days", "1 day")).agg(F.count(F.lit(1)).alias("n"))
    return drained(s, "update").groupBy("window").agg(F.max_by("n", "batch").alias("n")).agg(F.sum("n").alias("n"))


@q("stream_session", """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events)
SELECT CAST(sum(new) AS BIGINT) AS sessions FROM g""")
def stream_session(t):
    """Sessions with a gap of six hours; an end marker far in the future closes the last ones."""
    path = deliver(t)
    end = t["events"].limit(1).select("event_id", F.lit("2100-01-01").cast("timestamp").alias("ts"), F.lit(-1).cast("long").alias("user_id"), "event_type", "value", "props")
    for i in range(2):
        end.withColumn("ts", F.col("ts") + F.expr(f"INTERVAL {i * 400} DAYS")).coalesce(1).write.mode("append").parquet(path)
    s = stream(t.spark, path).withWatermark("ts", "1 day").groupBy(F.session_window("ts", "6 hours"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return drained(s).where("user_id >= 0").agg(F.count(F.lit(1)).alias("sessions"))


@q("stream_dedup", "SELECT count(*) AS n FROM events")
def stream_dedup(t):
    path = deliver(t)
    t["events"].where("event_id % 10 = 0").withColumn("ts", F.col("ts").cast("timestamp")).limit(50).coalesce(1).write.mode("append").parquet(path)
    s = stream(t.spark, path).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["event_id"])
    return drained(s).agg(F.count(F.lit(1)).alias("n"))


@q("stream_late", "SELECT CAST(1 AS BOOLEAN) AS late_dropped, CAST(1 AS BOOLEAN) AS batch_keeps")
def stream_late(t):
    """Rows of the first day that arrive last miss their closed window; the batch answer has them."""
    s = stream(t.spark, deliver(t, late_day=True)).withWatermark("ts", "2 days").groupBy(F.window("ts", "1 day")).agg(F.count(F.lit(1)).alias("n"))
    got = drained(s).orderBy("window").limit(1).select(F.col("n").alias("streamed"))
    first = t["events"].groupBy(F.to_date("ts").alias("d")).agg(F.count(F.lit(1)).alias("n"), F.count_if(F.pmod("event_id", F.lit(3)) == 0).alias("late")).orderBy("d").limit(1)
    return got.crossJoin(first).select((F.col("streamed") == F.col("n") - F.col("late")).alias("late_dropped"), (F.col("n") > F.col("streamed")).alias("batch_keeps"))


@q("stream_static_join", "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment")
def stream_static_join(t):
    c = t["customer"].select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    s = stream(t.spark, deliver(t)).join(c, "user_id").select("event_id", "c_mktsegment")
    return drained(s).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@q("stream_interval_join", "SELECT count(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR")
def stream_interval_join(t):
    path = deliver(t)
    a = stream(t.spark, path).select(F.col("event_id").alias("a"), F.col("user_id").alias("ua"), F.col("ts").alias("ta")).withWatermark("ta", "10 days")
    b = stream(t.spark, path).select(F.col("event_id").alias("b"), F.col("user_id").alias("ub"), F.col("ts").alias("tb")).withWatermark("tb", "10 days")
    s = a.join(b, F.expr("ua = ub AND a <> b AND tb >= ta AND tb <= ta + INTERVAL 1 HOUR")).select("a", "b")
    return drained(s).agg(F.count(F.lit(1)).alias("pairs"))


class Hotness(StatefulProcessor):
    """Running visits of a user with decay: halves with each batch in which the user is seen."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("visits", "total long, score double")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer_values) -> Iterator[pd.DataFrame]:
        total, score = self.state.get() if self.state.exists() else (0, 0.0)
        n = sum(len(r) for r in rows)
        total, score = total + n, score / 2 + n
        self.state.update((total, score))
        yield pd.DataFrame({"user_id": [key[0]], "total": [total], "score": [score]})

    def close(self) -> None:
        pass


@q("stream_stateful_hotness", "SELECT user_id, count(*) AS total FROM events GROUP BY user_id")
def stream_stateful_hotness(t):
    """Feeds the next visit profile; the state store is RocksDB for this query, as its processor needs."""
    name = "spark.sql.streaming.stateStore.providerClass"
    before = t.spark.conf.get(name, None)
    t.spark.conf.set(name, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        s = stream(t.spark, deliver(t)).groupBy("user_id").transformWithStateInPandas(Hotness(), "user_id long, total long, score double", "update", "none")
        out = drained(s, "update")
    finally:
        t.spark.conf.set(name, before) if before else t.spark.conf.unset(name)
    return out.groupBy("user_id").agg(F.max("total").alias("total"))


@q("stream_edges_upsert", "SELECT user_id AS dst, count(*) AS n FROM events WHERE user_id IN (SELECT c_custkey FROM customer) GROUP BY user_id")
def stream_edges_upsert(t):
    """New event edges are appended to their slice batch by batch; a batch that runs again replaces its own directory."""
    path = scratch(t.spark, "slice")
    customers = t["customer"].select(F.col("c_custkey").alias("user_id"))

    def add(batch: DataFrame, number: int) -> None:
        batch.join(customers, "user_id", "left_semi").select(F.col("event_id").alias("src"), F.col("user_id").alias("dst")).write.mode("overwrite").parquet(f"{path}/relation=event>customer/batch={number}")

    s = stream(t.spark, deliver(t))
    s.writeStream.foreachBatch(add).option("checkpointLocation", f"{path}-state").trigger(availableNow=True).start().awaitTermination()
    return t.spark.read.parquet(path).groupBy("dst").agg(F.count(F.lit(1)).alias("n"))
