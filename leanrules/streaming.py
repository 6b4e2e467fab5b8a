"""Streams: windows, sessions, deduplication, and the monitoring of mined rules over time. Each query drains its source (availableNow) and returns the sink's table."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from .model import shared_folder
from .queries import add

EVENTS = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str, files_per_trigger: int = 4) -> DataFrame:
    """The events table as a stream of files with a fixed schema."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", "*.parquet").parquet(_folder(spark, sf_dir))


def _folder(spark: SparkSession, sf_dir: str, parts: int = 4) -> str:
    """Event files written one after another in time order, the order in which a file source takes them."""
    path = f"{shared_folder(spark)}/events-{uuid.uuid4().hex}"
    events = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    cuts = events.agg(F.percentile_approx(F.unix_micros("ts"), F.array(*[F.lit(k / parts) for k in range(1, parts)]))).first()[0] or []
    at = sum((F.when(F.unix_micros("ts") > c, 1).otherwise(0) for c in cuts), F.lit(0))
    for k in range(len(cuts) + 1):
        events.where(at == k).coalesce(1).write.mode("append").parquet(path)
    return path


def drained(df: DataFrame, mode: str) -> DataFrame:
    """Runs a stream over all that is there, into Parquet for append, by way of foreachBatch for update and complete."""
    spark, base = df.sparkSession, f"{shared_folder(df.sparkSession)}/stream-{uuid.uuid4().hex}"
    writer = df.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True)
    if mode == "append":
        query = writer.format("parquet").option("path", f"{base}/out").start()
    else:
        query = writer.foreachBatch(lambda batch, k: batch.withColumn("batch", F.lit(k)).write.mode("append").parquet(f"{base}/out")).start()
    query.awaitTermination()
    if mode == "append":
        return spark.read.schema(df.schema).parquet(f"{base}/out")
    out = spark.read.parquet(f"{base}/out")
    if mode == "complete":
        return out.where(F.col("batch") == out.agg(F.max("batch")).first()[0]).drop("batch")
    return out


def latest(updates: DataFrame, *keys: str) -> DataFrame:
    """The last update of each key."""
    values = [c for c in updates.columns if c not in (*keys, "batch")]
    return updates.groupBy(*keys).agg(*[F.max_by(c, "batch").alias(c) for c in values])


def st_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = event_stream(spark, sf_dir).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return drained(got, "complete").select(F.col("w.start").cast("string").alias("start"), "event_type", "n")


add("st_tumbling", st_tumbling, "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY ALL")


def st_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = event_stream(spark, sf_dir).groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.count("*").alias("n"))
    return drained(got, "complete").select(F.col("w.start").cast("string").alias("start"), "n")


add("st_sliding", st_sliding, "SELECT strftime(date_trunc('day', ts) - k * INTERVAL 1 DAY, '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM events, (VALUES (0), (1)) v(k) GROUP BY 1")


def st_session_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions as baskets of event types."""
    got = event_stream(spark, sf_dir).groupBy(F.session_window("ts", "30 minutes").alias("s"), "user_id").agg(F.array_sort(F.collect_set("event_type")).alias("items"), F.count("*").alias("n"))
    done = drained(got, "complete")
    return done.select("user_id", F.col("s.start").cast("string").alias("start"), F.array_join("items", ",").alias("items"), "n")


add("st_session_baskets", st_session_baskets, "WITH e AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events), g AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e) SELECT user_id, regexp_replace(regexp_replace(strftime(min(ts), '%Y-%m-%d %H:%M:%S.%f'), '0+$', ''), '[.]$', '') AS start, array_to_string(list_sort(list(DISTINCT event_type)), ',') AS items, count(*) AS n FROM g GROUP BY user_id, k")


def st_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    twice = event_stream(spark, sf_dir)
    got = twice.unionByName(twice.where("event_id % 10 = 0")).withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["event_id"])
    return drained(got.select("event_id", "user_id"), "append")


add("st_dedup", st_dedup, "SELECT event_id, user_id FROM events")


def st_late_drop(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events before the watermark do not count: a file with the first day's events that comes after all others changes nothing."""
    folder = _folder(spark, sf_dir)
    early = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp")).where("ts < timestamp'2024-01-02'")
    src = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(folder)
    got = src.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n"))
    base = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    for late in (False, True):
        if late:
            early.write.mode("append").parquet(folder)
        got.writeStream.outputMode("append").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).format("parquet").option("path", f"{base}/out").start().awaitTermination()
    return spark.read.schema(got.schema).parquet(f"{base}/out").where("w.start < timestamp'2024-01-03'").select(F.col("w.start").cast("string").alias("start"), "n")


add("st_late_drop", st_late_drop, "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM events WHERE ts < TIMESTAMP '2024-01-03' GROUP BY 1")


def st_static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    customer = spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey", "c_mktsegment")
    got = event_stream(spark, sf_dir).join(customer, F.col("user_id") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"))
    return drained(got, "complete")


add("st_static_join", st_static_join, "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")

#: Rules to watch: name and antecedent over an event; the target is a purchase.
WATCHED = (("high", "value >= 80"), ("early", "hour(ts) < 12"), ("high_early", "value >= 80 and hour(ts) < 12"))


def st_rule_monitor(spark: SparkSession, sf_dir: str, drop: float = 0.05) -> DataFrame:
    """Counts and confidence of fixed rules per day, and whether confidence fell by `drop` below the rule's overall one so far known (.2)."""
    rules = F.array(*[F.when(F.expr(p), F.lit(n)) for n, p in WATCHED])
    rows = event_stream(spark, sf_dir).select("ts", (F.col("event_type") == "purchase").alias("t"), F.explode(F.filter(rules, lambda x: x.isNotNull())).alias("rule"))
    got = rows.groupBy(F.window("ts", "1 day").alias("w"), "rule").agg(F.count_if("t").alias("pos"), F.count_if(~F.col("t")).alias("neg"))
    conf = F.col("pos") / (F.col("pos") + F.col("neg"))
    return drained(got, "complete").select(F.col("w.start").cast("string").alias("start"), "rule", "pos", "neg", conf.alias("confidence"), (conf < 0.2 - drop).alias("alert"))


add("st_rule_monitor", st_rule_monitor, " UNION ALL ".join(f"SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, '{n}' AS rule, count(*) FILTER (WHERE event_type = 'purchase') AS pos, count(*) FILTER (WHERE event_type <> 'purchase') AS neg, count(*) FILTER (WHERE event_type = 'purchase') / CAST(count(*) AS DOUBLE) AS confidence, count(*) FILTER (WHERE event_type = 'purchase') / CAST(count(*) AS DOUBLE) < CAST(0.2 - 0.05 AS DOUBLE) AS alert FROM events WHERE {p} GROUP BY 1" for n, p in WATCHED))


def st_stateful_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Running counts per event type in a state of our own; the last update of each."""

    def count(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, total = state.get if state.exists else (0, 0)
        for b in batches:
            n += len(b)
            total += int((b["value"] >= 80).sum())
        state.update((n, total))
        yield pd.DataFrame({"event_type": [key[0]], "n": [n], "high": [total]})

    got = event_stream(spark, sf_dir).groupBy("event_type").applyInPandasWithState(count, "event_type string, n bigint, high bigint", "n bigint, high bigint", "update", GroupStateTimeout.NoTimeout)
    return latest(drained(got, "update"), "event_type")


add("st_stateful_counts", st_stateful_counts, "SELECT event_type, count(*) AS n, count(*) FILTER (WHERE value >= 80) AS high FROM events GROUP BY 1")
