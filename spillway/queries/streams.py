"""Queries over the events table as a stream; each equals a batch result."""

from __future__ import annotations

from pyspark.sql import functions as F

from spillway.functions import keys
from spillway.sources.store import fresh
from spillway.sources.tables import load
from spillway.streaming import runs as streams

QUERIES: dict = {}
ORACLE: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLE[name] = sql
        return f

    return add


def naive(c: str):
    return F.col(c).cast("timestamp_ntz").alias(c)


@query("op_stream_runs", "select event_id, row_number() over (order by ts, event_id)::bigint as rank from events")
def op_stream_runs(spark, sf_dir):
    """Three micro-batches become runs keyed by time (20 digits), then one merge. The top bits of all times are alike, so bits can't deal them out: one destination."""
    events = load(spark, sf_dir, "events").select("event_id", "ts")
    stream = streams.arriving(spark, [events.where(F.col("event_id") % 3 == i) for i in range(3)])
    micros = keys.from_timestamp("ts")
    keyed = stream.select("event_id", F.lpad(F.lower(F.hex(micros)), 20, "0").alias("key")).withColumn("p56", keys.p56("key"))
    path = fresh(spark, "stream-runs")
    streams.append_runs(keyed, ("event_id",), 1, f"{path}/runs", f"{path}/state")
    return streams.merged_runs(spark, f"{path}/runs", ("event_id",), 1).select("event_id", "rank")


@query("op_stream_tumbling", "select date_trunc('day', ts) as start, event_type, count(*)::bigint as n from events group by all")
def op_stream_tumbling(spark, sf_dir):
    return streams.to_table(streams.tumbling(streams.event_stream(spark, sf_dir), "1 day"), "tumbling").select(naive("start"), "event_type", "n")


@query("op_stream_sliding", "select start, count(*)::bigint as n from (select date_trunc('day', ts) - i * interval 1 day as start from events, range(2) t(i)) group by 1")
def op_stream_sliding(spark, sf_dir):
    return streams.to_table(streams.sliding(streams.event_stream(spark, sf_dir), "2 days", "1 day"), "sliding").select(naive("start"), "n")


@query(
    "op_stream_session",
    """with a as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) >= interval 12 hours then 1 else 0 end as new from events),
        b as (select *, sum(new) over (partition by user_id order by ts) as s from a)
        select user_id, min(ts) as start, count(*)::bigint as n from b group by user_id, s""",
)
def op_stream_session(spark, sf_dir):
    return streams.to_table(streams.sessions(streams.event_stream(spark, sf_dir), "12 hours"), "session").select("user_id", naive("start"), "n")


@query(
    "op_stream_late",
    """with e as (select event_id, ts, case when 2 * event_id < n then 0 when 4 * event_id < 3 * n then 3 else 1 end as part from events, (select count(*) as n from events)),
        mark as (select max(ts) - interval 1 hour as w from e where part < 3)
        select date_trunc('day', ts) as start, count(*)::bigint as n from e, mark
        where (part < 3 or date_trunc('day', ts) + interval 1 day > w) and date_trunc('day', ts) + interval 1 day <= w group by 1""",
)
def op_stream_late(spark, sf_dir):
    """The third quarter of the events comes after the fourth, and behind the watermark: days that are closed by then lose its rows.

    A row is late by the watermark of the batch before its own, so a batch of
    one row stands between. Append mode gives the days that are closed at the end.
    """
    events = load(spark, sf_dir, "events").select("event_id", "ts")
    n = events.count()
    quarter = F.floor(F.col("event_id") * 4 / n)
    last = events.where(quarter == 3)
    parts = [events.where(quarter < 2), last.where(F.col("event_id") != n - 1), last.where(F.col("event_id") == n - 1), events.where(quarter == 2)]
    stream = streams.arriving(spark, parts).withWatermark("ts", "1 hour")
    days = stream.groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")
    return streams.to_table(days, "late", "append").select(naive("start"), "n")


@query("op_stream_dedup", "select distinct event_id, event_type from events")
def op_stream_dedup(spark, sf_dir):
    stream = streams.event_stream(spark, sf_dir)
    twice = stream.unionByName(stream).withWatermark("ts", "100 days").dropDuplicatesWithinWatermark(["event_id"])
    return streams.to_table(twice.select("event_id", "event_type"), "dedup", "append")


@query("op_stream_join", "select event_id, c_mktsegment from events join customer on user_id = c_custkey")
def op_stream_join(spark, sf_dir):
    customers = load(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    stream = streams.event_stream(spark, sf_dir)
    return streams.to_table(stream.join(customers, stream.user_id == customers.c_custkey).select("event_id", "c_mktsegment"), "join", "append")


@query("op_stream_state", "select user_id, count(*)::bigint as n from events group by user_id")
def op_stream_state(spark, sf_dir):
    counts = streams.running_counts(streams.event_stream(spark, sf_dir).select("user_id"), "user_id")
    return streams.to_table(counts, "state", "update").groupBy("user_id").agg(F.max("n").alias("n"))
