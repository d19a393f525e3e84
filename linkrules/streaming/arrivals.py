"""Streams of events: windows, duplicates, and links of arrivals to an index with fixed rules.

Each query reads the events as a stream, runs until all available input is done, and returns what its sink holds.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkrules.plans.scratch import Scratch

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, d: str) -> DataFrame:
    """The events as a stream; the table may be a file or a folder of files."""
    jvm = spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(f"{d}/events.parquet")
    whole = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(path).isDirectory()
    reader = spark.readStream.schema(EVENTS)
    return reader.parquet(f"{d}/events.parquet") if whole else reader.option("pathGlobFilter", "events.parquet").parquet(d)


def drained(spark: SparkSession, stream: DataFrame, mode: str, name: str) -> DataFrame:
    """Runs a stream over all available input and returns the sink's rows."""
    scratch = Scratch(spark, name)
    out = scratch.place("sink")

    def put(batch: DataFrame, number: int) -> None:
        # complete results replace each other; appended batches are numbered, so a repeated batch replaces itself
        batch.write.mode("overwrite").parquet(out if mode == "complete" else f"{out}/batch={number}")

    stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", scratch.place("state")).trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.schema(stream.schema).parquet(out)
    return rows.select(*stream.columns)


def tumbling(spark: SparkSession, d: str) -> DataFrame:
    s = event_stream(spark, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"))
    return drained(spark, s.select(F.col("window.start").alias("day"), "event_type", "n"), "complete", "tumbling")


def sliding(spark: SparkSession, d: str) -> DataFrame:
    s = event_stream(spark, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "2 days", "1 day")).agg(F.count("*").alias("n"))
    return drained(spark, s.select(F.col("window.start").alias("start"), "n"), "complete", "sliding")


def sessions(spark: SparkSession, d: str) -> DataFrame:
    s = event_stream(spark, d).withWatermark("ts", "1 hour").groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count("*").alias("n"))
    return drained(spark, s.select("user_id", F.col("session_window.start").alias("start"), "n"), "complete", "sessions")


def once(spark: SparkSession, d: str) -> DataFrame:
    """Each event once, although the stream holds it twice."""
    e = event_stream(spark, d)
    s = e.unionAll(event_stream(spark, d)).withWatermark("ts", "400 days").dropDuplicatesWithinWatermark(["event_id"])
    return drained(spark, s.select("event_id"), "append", "once")


def arrival_links(spark: SparkSession, d: str) -> DataFrame:
    """Links of arriving events to the static index of customers by key: the rule is fixed, the index is read once."""
    index = spark.read.parquet(f"{d}/customer.parquet").select(F.col("c_custkey").alias("user_id"), F.col("c_nationkey").alias("nation"))
    s = event_stream(spark, d).join(index, "user_id").select("event_id", "user_id", "nation")
    return drained(spark, s, "append", "arrivals")


def stream_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of two streams in a band of time: a click and a view of one user that follows within an hour."""
    e = event_stream(spark, d).select("event_id", "user_id", "ts", "event_type")
    a = e.where("event_type = 'click'").select(F.col("event_id").alias("u"), F.col("user_id").alias("user_u"), F.col("ts").alias("at")).withWatermark("at", "400 days")
    b = event_stream(spark, d).where("event_type = 'view'").select(F.col("event_id").alias("v"), F.col("user_id").alias("user_v"), F.col("ts").alias("then")).withWatermark("then", "400 days")
    met = a.join(b, F.expr("user_u = user_v AND then >= at AND then <= at + INTERVAL 1 HOUR"))
    return drained(spark, met.select("u", "v"), "append", "pairs")


def first_seen(spark: SparkSession, d: str) -> DataFrame:
    """Per user, the number of events so far and the least event, held as state of the stream; the last state counts."""

    def update(key: tuple, batches, state):
        n, least = state.get if state.exists else (0, None)
        for pdf in batches:
            n += len(pdf)
            low = int(pdf["event_id"].min())
            least = low if least is None else min(least, low)
        state.update((n, least))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "least": [least]})

    kept = event_stream(spark, d).select("user_id", "event_id").groupBy("user_id").applyInPandasWithState(update, "user_id long, n long, least long", "n long, least long", "update", "NoTimeout")
    rows = drained(spark, kept, "update", "state")
    return rows.groupBy("user_id").agg(F.max("n").alias("n"), F.min("least").alias("least"))


def late(spark: SparkSession, d: str) -> DataFrame:
    """Daily counts that are final once the watermark of an hour has passed their end; later rows would be dropped."""
    s = event_stream(spark, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n"))
    return drained(spark, s.select(F.col("window.start").alias("day"), "n"), "append", "late")


def queries() -> dict:
    return {"st_tumbling": tumbling, "st_sliding": sliding, "st_session": sessions, "st_dedup": once, "st_arrival_link": arrival_links, "st_stream_pairs": stream_pairs, "st_state": first_seen, "st_final_days": late}


def oracle_sql() -> dict[str, str]:
    return {
        "st_tumbling": "SELECT date_trunc('day', ts)::TIMESTAMP AS day, event_type, count(*) AS n FROM events GROUP BY ALL",
        "st_sliding": "SELECT start, count(*) AS n FROM (SELECT unnest([date_trunc('day', ts)::TIMESTAMP, date_trunc('day', ts)::TIMESTAMP - INTERVAL 1 DAY]) AS start FROM events) GROUP BY start",
        "st_session": """WITH g AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER w IS NULL OR ts - lag(ts) OVER w >= INTERVAL 6 HOUR THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
          s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k""",
        "st_dedup": "SELECT DISTINCT event_id FROM events",
        "st_stream_pairs": "SELECT a.event_id AS u, b.event_id AS v FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'view' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR",
        "st_state": "SELECT user_id, count(*) AS n, min(event_id) AS least FROM events GROUP BY user_id",
        "st_final_days": "SELECT day, n FROM (SELECT date_trunc('day', ts)::TIMESTAMP AS day, count(*) AS n FROM events GROUP BY 1) WHERE day + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR",
        "st_arrival_link": "SELECT event_id, user_id, c_nationkey AS nation FROM events JOIN customer ON c_custkey = user_id",
    }
