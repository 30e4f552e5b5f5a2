"""Streams over the events table: every query reads it as a file stream and runs to the end of what is there.

Appended results go to Parquet; of aggregates in complete mode the last batch,
which is the whole result, is kept. The batch twin is the same SQL over the table.
"""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import cut, ensure_checkpoint_dir
from ..sources.tables import SCHEMAS, load_table

REGISTRY: dict = {}


def query(text: str | None = None):
    def put(f):
        REGISTRY[f.__name__] = (f, text)
        return f

    return put


def events_stream(spark: SparkSession, sf_dir: str, per_trigger: int = 1) -> DataFrame:
    """The events as a file stream; ts as an instant of the session's zone, which is UTC here."""
    s = spark.readStream.schema(SCHEMAS["events"]).option("maxFilesPerTrigger", per_trigger).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return s.withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all there is, to Parquet in append mode, else to what the last batch holds; return the result."""
    spark = stream.sparkSession
    base = f"{ensure_checkpoint_dir(spark)}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/log").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out")
    kept: list[DataFrame] = []

    def keep(batch: DataFrame, _: int) -> None:
        kept[:] = [cut(batch)]

    stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{base}/log").trigger(availableNow=True).start().awaitTermination()
    return kept[0]


def when(c: str) -> Column:
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss")


@query("SELECT count(*) AS n FROM events")
def stream_scan_count(spark, sf_dir):
    return drain(events_stream(spark, sf_dir).select("event_id")).agg(F.count("*").alias("n"))


@query("SELECT strftime(time_bucket(INTERVAL 1 HOUR, ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(spark, sf_dir):
    agg = events_stream(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n"))
    return drain(agg, "complete").select(when("window.start").alias("start"), "event_type", "n")


@query("SELECT strftime(time_bucket(INTERVAL 6 HOUR, ts) - to_hours(6 * k), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY ALL")
def stream_sliding(spark, sf_dir):
    agg = events_stream(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "12 hours", "6 hours")).agg(F.count("*").alias("n"))
    return drain(agg, "complete").select(when("window.start").alias("start"), "n")


@query("""
SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (
  SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (
    SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 2 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s""")
def stream_session(spark, sf_dir):
    agg = events_stream(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "2 hours"), "user_id").agg(F.count("*").alias("n"))
    return drain(agg, "complete").select("user_id", when("session_window.start").alias("start"), "n")


@query("SELECT event_id, user_id FROM events")
def stream_dedupe(spark, sf_dir):
    s = events_stream(spark, sf_dir)
    twice = s.union(events_stream(spark, sf_dir)).withWatermark("ts", "1000 days").dropDuplicatesWithinWatermark(["event_id"])
    return drain(twice.select("event_id", "user_id"))


@query("SELECT e.event_id, c.c_mktsegment FROM events e JOIN customer c ON e.user_id = c.c_custkey WHERE e.event_type = 'purchase'")
def stream_static_join(spark, sf_dir):
    customers = load_table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    e = events_stream(spark, sf_dir).filter("event_type = 'purchase'")
    return drain(e.join(customers, e["user_id"] == customers["c_custkey"]).select("event_id", "c_mktsegment"))


@query("SELECT a.event_id AS click, b.event_id AS buy FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 DAY WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def stream_interval_join(spark, sf_dir):
    clicks = events_stream(spark, sf_dir).filter("event_type = 'click'").select(F.col("event_id").alias("click"), "user_id", F.col("ts").alias("at")).withWatermark("at", "1 day")
    buys = events_stream(spark, sf_dir).filter("event_type = 'purchase'").select(F.col("event_id").alias("buy"), F.col("user_id").alias("buyer"), F.col("ts").alias("then")).withWatermark("then", "1 day")
    joined = clicks.join(buys, (F.col("user_id") == F.col("buyer")) & (F.col("then") >= F.col("at")) & F.expr("then <= at + interval 1 day"))
    return drain(joined.select("click", "buy"))


@query("SELECT * FROM (SELECT event_id AS src, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL")
def stream_edges_user(spark, sf_dir):
    """Each user's last event is the state; a new one makes an edge from it. In order within a batch."""

    def link(key, frames, state):
        last = state.get[0] if state.exists else None
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])["event_id"].tolist()
        ends = [last, *rows] if last is not None else rows
        if rows:
            state.update((rows[-1],))
        yield pd.DataFrame({"src": ends[:-1], "dst": ends[1:]}, dtype="int64")

    s = events_stream(spark, sf_dir).select("user_id", "event_id", "ts")
    return drain(s.groupBy("user_id").applyInPandasWithState(link, "src long, dst long", "last long", "append", "NoTimeout"))


def rerank_on_batches(batches: list[DataFrame], updates_each: int = 5) -> DataFrame:
    """Ranks after each micro-batch of edges, every batch going on from the ranks before it (a warm start)."""
    from ..plans.graph import from_edges
    from ..plans.iterate import updates

    edges, ranks = None, None
    for b in batches:
        edges = b.select("src", "dst") if edges is None else edges.union(b.select("src", "dst"))
        g = from_edges(edges)
        start = g.vertices.select("id", F.lit(1.0 / g.n).alias("pr"))
        if ranks is not None:
            old = ranks.select("id", F.col("pr").alias("old"))
            mixed = start.join(old, "id", "left").select("id", F.coalesce("old", "pr").alias("pr"))
            total = mixed.agg(F.sum("pr")).first()[0]
            start = mixed.select("id", (F.col("pr") / F.lit(total)).alias("pr"))
        ranks = cut(updates(g, start, updates_each))
    return ranks
