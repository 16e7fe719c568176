"""Streams over the given tables as queries, with batch twins: complete results, so rows don't depend on how the files are cut."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provspark.core import query, tests, train
from provspark.operators.bank import Bank
from provspark.sources.tables import load, new_path
from provspark.streaming import audit


def _stream(s, d) -> DataFrame:
    return audit.event_stream(s, audit.as_files(load(s, d, "events"), 4))


@query("stream_tumbling", "select date_trunc('hour', ts)::varchar as start, count(*) as n, round(avg(value), 6) as mean from events group by 1")
def _(s, d):
    x = audit.run_to_table(audit.tumbling(_stream(s, d)), "complete")
    return x.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n", F.round("mean", 6).alias("mean"))


@query("stream_sliding", "select (date_trunc('hour', ts) - to_hours(k.k))::varchar as start, count(*) as n, round(avg(value), 6) as mean from events, (select unnest(range(0, 6)) as k) k group by 1")
def _(s, d):
    x = audit.run_to_table(audit.tumbling(_stream(s, d), width="6 hours", slide="1 hour"), "complete")
    return x.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n", F.round("mean", 6).alias("mean"))


@query("stream_sessions", "select user_id, count(*) as n from (select user_id, sum(new) over (partition by user_id order by ts, event_id) as run from (select *, case when ts >= lag(ts, 1, timestamp '1900-01-01') over (partition by user_id order by ts, event_id) + interval 30 minute then 1 else 0 end as new from events)) group by user_id, run")
def _(s, d):
    return audit.run_to_table(audit.sessions(_stream(s, d), late=None), "complete").select("user_id", "n")


@query("w19_stream", "select test_id, n_tok, round(contam, 9) as contam from contam")
def _(s, d):
    """The benchmark as a request stream, audited batch by batch."""
    source, out = new_path(s, "requests"), new_path(s, "audited")
    load(s, d, "benchmark").select(F.col("item_id").alias("seq_id"), "text").repartition(3).write.parquet(source)
    requests = s.readStream.schema("seq_id long, text string").option("maxFilesPerTrigger", 1).parquet(source)
    audit.stream_audit(requests, Bank(train(s, d), layers=(1,)), out, new_path(s, "checkpoint"), 1).awaitTermination()
    return s.read.parquet(out).select("test_id", "n_tok", F.round("contam", 9).alias("contam"))



@query("stream_dedup", "select event_type, count(distinct event_id) as n from events group by event_type")
def _(s, d):
    """Every event twice; the second one goes."""
    events = load(s, d, "events")
    twice = audit.event_stream(s, audit.as_files(events.unionByName(events), 4))
    return audit.run_to_table(audit.deduplicated(twice, ["event_id"])).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@query("stream_feedback", "select event_id as request_id, value >= 50 as verdict from events where event_id % 3 = 0 and event_id % 2 = 0")
def _(s, d):
    """Requests with verdicts 10 minutes later, or too late: 2 hours."""
    events = load(s, d, "events").filter("event_id % 3 = 0")
    at = F.when(F.col("event_id") % 2 == 0, F.col("ts") + F.expr("interval 10 minutes")).otherwise(F.col("ts") + F.expr("interval 2 hours"))
    folder = audit.as_files(events.select(F.col("event_id").alias("request_id"), at.alias("at"), (F.col("value") >= 50).alias("verdict")), 4, "at")
    given = s.readStream.schema("request_id long, at timestamp, verdict boolean").option("maxFilesPerTrigger", 1).parquet(folder)
    requests = audit.event_stream(s, audit.as_files(events, 4)).select(F.col("event_id").alias("request_id"), "ts")
    return audit.run_to_table(audit.with_feedback(requests, given)).select("request_id", "verdict")


@query("stream_alerts", "select user_id, count(*) as n, max(value) as greatest, coalesce(arg_max(value >= 80, (ts, event_id)) filter (value >= 80 or value < 40), false) as alert from events group by user_id")
def _(s, d):
    """The last state of each user: an alert starts at 80 and ends below 40."""
    x = audit.run_to_table(audit.running_alerts(_stream(s, d), 80.0, 40.0), "update")
    return x.groupBy("user_id").agg(F.max(F.struct("n", "greatest", "alert")).alias("x")).select("user_id", "x.*")


@query("stream_bank", "select seq as seq_id, count(*) as n, cast(sum(n2) as bigint) as norm2 from qh1 where n2 > 0 group by all")
def _(s, d):
    """A bank kept up from a stream of sequences."""
    source, out = new_path(s, "sequences"), new_path(s, "bank")
    tests(s, d).repartition(3).write.parquet(source)
    stream = s.readStream.schema("seq_id long, toks array<string>").option("maxFilesPerTrigger", 1).parquet(source)
    audit.maintain_bank(stream, Bank(None, layers=(1,)), out, new_path(s, "checkpoint")).awaitTermination()
    return s.read.parquet(out).groupBy("seq_id").agg(F.count(F.lit(1)).alias("n"), F.sum("norm2").cast("long").alias("norm2"))
