"""Structured streaming over events: windows, deduplication, rule detection as rows arrive, keyed state, late rows."""

from __future__ import annotations

import sys
from collections.abc import Iterator

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..facts.entities import stage_folder

cloudpickle.register_pickle_by_value(sys.modules[__name__])  # executors need no copy of this package

QUERIES: dict = {}
ORACLE_SQL: dict = {}
DELAY = "1 hour"


def stream(sql: str | None = None):
    def add(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            ORACLE_SQL[fn.__name__] = sql
        return fn

    return add


def events(spark: SparkSession, path: str) -> DataFrame:
    """The event stream: timestamps with a zone, as watermarks need.  A table that is one file is named by a glob."""
    schema = spark.read.parquet(path).schema
    path = path.replace(".parquet", ".parque[t]")
    return spark.readStream.schema(schema).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def collected(df: DataFrame, mode: str = "append", folder: str | None = None) -> DataFrame:
    """Runs the stream over all that is there and reads back what it wrote; update batches carry their number."""
    spark = df.sparkSession
    folder = folder or stage_folder(spark)
    writer = df.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True)
    if mode == "append":
        run = writer.format("parquet").option("path", f"{folder}/out").start()
    else:
        run = writer.foreachBatch(lambda batch, number: batch.withColumn("batch", F.lit(number)).write.mode("append").parquet(f"{folder}/out")).start()
    run.awaitTermination()
    schema = df.schema if mode == "append" else df.schema.add("batch", "integer")
    return spark.read.schema(schema).parquet(f"{folder}/out")


def _ntz(column: str):
    return F.col(column).cast("timestamp_ntz")


_CLOSED = "HAVING {end} <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR"


@stream(f"""WITH e AS (SELECT event_type, time_bucket(INTERVAL 1 HOUR, ts) AS start FROM events)
SELECT start, event_type, count(*) AS n FROM e GROUP BY start, event_type {_CLOSED.format(end='start + INTERVAL 1 HOUR')}""")
def stream_tumbling(spark, sf_dir):
    """Hourly counts per type of the windows that the watermark has closed."""
    e = events(spark, f"{sf_dir}/events.parquet").withWatermark("ts", DELAY)
    out = e.groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")
    return collected(out).select(_ntz("start").alias("start"), "event_type", "n")


@stream(f"""WITH e AS (SELECT ts, time_bucket(INTERVAL 1 HOUR, ts) - k * INTERVAL 1 HOUR AS start FROM events, range(0, 2) r(k))
SELECT start, count(*) AS n FROM e GROUP BY 1 {_CLOSED.format(end='start + INTERVAL 2 HOUR')}""")
def stream_sliding(spark, sf_dir):
    e = events(spark, f"{sf_dir}/events.parquet").withWatermark("ts", DELAY)
    out = e.groupBy(F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")
    return collected(out).select(_ntz("start").alias("start"), "n")


@stream("""
WITH g AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 30 MINUTE OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM g)
SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, session HAVING max(ts) + INTERVAL 30 MINUTE <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR""")
def stream_session(spark, sf_dir):
    """Sessions per user with gaps under 30 minutes."""
    e = events(spark, f"{sf_dir}/events.parquet").withWatermark("ts", DELAY)
    out = e.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")
    return collected(out).select("user_id", _ntz("start").alias("start"), "n")


@stream("SELECT DISTINCT user_id, event_type FROM events")
def stream_dedupe(spark, sf_dir):
    e = events(spark, f"{sf_dir}/events.parquet").select("user_id", "event_type").dropDuplicates(["user_id", "event_type"])
    return collected(e)


@stream("SELECT p.event_id AS purchase, s.event_id AS signup FROM events p JOIN events s ON p.user_id = s.user_id AND p.event_type = 'purchase' AND s.event_type = 'signup' AND p.ts < s.ts AND p.ts >= s.ts - INTERVAL 24 HOUR")
def stream_detect_R13(spark, sf_dir):
    """Purchases within the day before a signup of the same user: violations of R13 found as rows arrive, state bounded by the interval."""
    e = events(spark, f"{sf_dir}/events.parquet")
    p = e.where("event_type = 'purchase'").select(F.col("user_id").alias("pu"), F.col("event_id").alias("purchase"), F.col("ts").alias("p_ts")).withWatermark("p_ts", DELAY)
    s = e.where("event_type = 'signup'").select(F.col("user_id").alias("su"), F.col("event_id").alias("signup"), F.col("ts").alias("s_ts")).withWatermark("s_ts", DELAY)
    met = p.join(s, F.expr("pu = su and p_ts < s_ts and p_ts >= s_ts - interval 24 hours"))
    return collected(met.select("purchase", "signup"))


@stream("SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey WHERE event_type = 'purchase'")
def stream_static_join(spark, sf_dir):
    e = events(spark, f"{sf_dir}/events.parquet").where("event_type = 'purchase'")
    return collected(e.join(spark.read.parquet(f"{sf_dir}/customer.parquet"), F.col("user_id") == F.col("c_custkey")).select("event_id", "c_mktsegment"))


@stream("SELECT user_id, max(ts) AS last_signup FROM events WHERE event_type = 'signup' GROUP BY 1")
def stream_stateful_last_signup(spark, sf_dir):
    """The last signup of every user, kept as state of the user."""
    def step(key, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last = state.get[0] if state.exists else None
        for pdf in batches:
            top = int(pdf["micros"].max())
            last = top if last is None else max(last, top)
        state.update((last,))
        yield pd.DataFrame({"user_id": [key[0]], "micros": [last]})

    e = events(spark, f"{sf_dir}/events.parquet").where("event_type = 'signup'").select("user_id", F.unix_micros("ts").alias("micros"))
    out = e.groupBy("user_id").applyInPandasWithState(step, "user_id long, micros long", "micros long", "update", GroupStateTimeout.NoTimeout)
    rows = collected(out, "update").groupBy("user_id").agg(F.max("micros").alias("micros"))
    return rows.select("user_id", F.timestamp_micros("micros").cast("timestamp_ntz").alias("last_signup"))


@stream()
def stream_late(spark, sf_dir):
    """Two runs over one state: every twentieth row comes in the second, behind the watermark; (counted, dropped)."""
    folder = stage_folder(spark)
    rows = spark.read.parquet(f"{sf_dir}/events.parquet")
    late = F.pmod(F.col("event_id"), F.lit(20)) == 0
    rows.where(~late).coalesce(1).write.mode("append").parquet(f"{folder}/in")
    def count():
        e = events(spark, f"{folder}/in").withWatermark("ts", DELAY)
        out = e.groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")
        return collected(out, folder=f"{folder}/run")

    count()
    rows.where(late).coalesce(1).write.mode("append").parquet(f"{folder}/in")
    after = count().agg(F.sum("n").alias("counted"))
    closed = rows.agg(F.max("ts").alias("top"), F.count("*").alias("total"))
    return after.crossJoin(closed).select("counted", (F.col("total") - F.col("counted")).alias("dropped_or_open"))
