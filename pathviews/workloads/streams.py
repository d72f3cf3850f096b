"""Streaming queries over the events table and their SQL over the whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..lang.regex import automaton
from ..sources import graphs as g
from ..streaming import events, joins
from .oracle import EDGES

FORMAT = "yyyy-MM-dd HH:mm:ss"


def shown(frame: DataFrame) -> DataFrame:
    return frame.withColumn("start", F.date_format("start", FORMAT))


def st_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown(events.run_now(events.window_counts(events.event_stream(spark, sf_dir), "1 day"), "complete"))


def st_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown(events.run_now(events.window_counts(events.event_stream(spark, sf_dir), "1 day", "6 hours"), "complete"))


def st_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown(events.run_now(events.session_counts(events.event_stream(spark, sf_dir), "12 hours"), "complete"))


def st_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events by type after each row was sent twice and repeats were dropped."""
    stream = events.event_stream(spark, sf_dir).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2))))
    rows = events.run_now(events.without_repeats(stream, "event_id").select("event_id", "event_type"), "append")
    return rows.groupBy("event_type").agg(F.count("*").alias("n"))


LATE = "event_id % 7 = 0"


def timed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("at", F.col("ts").cast("timestamp"))


def st_watermark_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Daily counts that are final when the watermark passes; every seventh event comes in a second batch, and is dropped if its day is over by then."""
    e = timed(spark, sf_dir)
    end = e.groupBy().agg(F.max("at").alias("at")).select(F.expr("at + INTERVAL 60 DAYS").alias("at"), F.lit("end").alias("event_type"))  # closes all days
    rows = e.select("at", "event_type", F.expr(LATE).alias("late"))
    idle = e.groupBy().agg(F.min("at").alias("at")).select("at", F.lit("end").alias("event_type"))  # rows are late by the watermark of the batch before
    stream = joins.arrivals([rows.where(~F.col("late")).drop("late"), idle, rows.where("late").drop("late"), end, end]).withWatermark("at", "10 days")
    out = events.run_now(events.window_counts(stream, "1 day"), "append")
    return shown(out.where("event_type <> 'end'"))


def st_stream_static(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events by the market segment of the customer with the user's number."""
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey", "c_mktsegment")
    stream = joins.join_static(events.event_stream(spark, sf_dir), customers, "user_id", "c_custkey")
    return events.run_now(stream.groupBy("c_mktsegment").agg(F.count("*").alias("n")), "complete")


def st_interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clicks and the purchases of the same user within five days of them."""
    kind = lambda name: events.event_stream(spark, sf_dir).where(F.col("event_type") == name)
    return events.run_now(joins.followed_within(kind("click"), kind("purchase"), "user_id", "5 DAYS"), "append")


def st_stateful_dfa(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Paths `view.click` among each user's events, with the automaton's states kept over three batches."""
    e = timed(spark, sf_dir).select("user_id", "event_id", "event_type", "ts")
    cut = e.groupBy().agg(F.percentile("event_id", F.array(F.lit(0.33), F.lit(0.66))).alias("c")).first()[0]
    parts = [e.where(F.col("event_id") <= cut[0]), e.where((F.col("event_id") > cut[0]) & (F.col("event_id") <= cut[1])), e.where(F.col("event_id") > cut[1])]
    stream = joins.arrivals(parts)
    out = events.run_now(joins.automaton_hits(stream, automaton("view.click", g.EVENTS), "user_id", "event_id", "event_type"), "update")
    return out.groupBy("user_id").agg(F.max("hits").alias("hits"))


def st_foreach_delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of the view placed.item_R, kept up to date over three batches of edges."""
    edges = g.commerce(spark, sf_dir, ("placed", "item_R"))
    third = F.pmod(F.xxhash64("src", "dst"), F.lit(3))
    return joins.keep_two_step_view(joins.arrivals([edges.where(third == i) for i in range(3)]), "placed", "item_R")


QUERIES = {f.__name__: f for f in (st_tumbling, st_sliding, st_session, st_dedup, st_watermark_late, st_stream_static, st_interval_join, st_stateful_dfa, st_foreach_delta)}
ORACLES = {
    "st_tumbling": "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY ALL",
    "st_sliding": "SELECT strftime(date_trunc('day', ts) + to_hours(6 * (extract('hour' FROM ts)::BIGINT // 6 - k)), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events, range(4) AS r(k) GROUP BY ALL",
    "st_session": """
        WITH gaps AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w <= INTERVAL 12 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
        numbered AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS session FROM gaps)
        SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, user_id, count(*) AS n FROM numbered GROUP BY user_id, session""",
    "st_dedup": "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY event_type",
    "st_watermark_late": """
        WITH w AS (SELECT max(ts) FILTER (WHERE event_id % 7 <> 0) - INTERVAL 10 DAY AS mark FROM events)
        SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events, w
        WHERE event_id % 7 <> 0 OR date_trunc('day', ts) + INTERVAL 1 DAY > mark GROUP BY ALL""",
    "st_stream_static": "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment",
    "st_interval_join": """
        SELECT a.user_id, a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b
        ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 5 DAY""",
    "st_stateful_dfa": """
        SELECT user_id, count(*) FILTER (WHERE event_type = 'click' AND before = 'view') AS hits
        FROM (SELECT user_id, event_type, lag(event_type) OVER (PARTITION BY user_id ORDER BY event_id) AS before FROM events) GROUP BY user_id""",
    "st_foreach_delta": f"WITH e AS ({EDGES['commerce']}) SELECT DISTINCT a.src, b.dst FROM e a JOIN e b ON a.dst = b.src WHERE a.label = 'placed' AND b.label = 'item_R'",
}
