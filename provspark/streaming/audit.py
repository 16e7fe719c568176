"""Audits of streams: requests scored against a bank, windows of scores, sessions, repeated requests, feedback, and per-user state.

Event times must be timestamps (sources.tables.load casts zone-less ones). The bank is static for a batch and small state is kept by key only.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from provspark.functions import columns as C
from provspark.operators import scores
from provspark.operators.bank import Bank
from provspark.operators.neighbors import topk_exact
from provspark.sources.tables import new_path

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, files_each: int = 1) -> DataFrame:
    """Files of events as a stream, with a declared schema."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_each).parquet(folder)


def tumbling(events: DataFrame, value: str = "value", width: str = "1 hour", late: str = "1 hour", slide: str | None = None) -> DataFrame:
    """(start, n, mean): windows of a score by event time; with slide, overlapping ones."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", late).groupBy(w).agg(F.count(F.lit(1)).alias("n"), F.avg(value).alias("mean")).select(F.col("window.start").alias("start"), "n", "mean")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str | None = "1 hour") -> DataFrame:
    """(user_id, start, end, n): runs of a user's requests without a longer gap. Without `late` all sessions are kept as state, for complete output."""
    events = events.withWatermark("ts", late) if late else events
    return events.groupBy("user_id", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n")


def deduplicated(events: DataFrame, keys: list[str], late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(keys)


def with_feedback(requests: DataFrame, verdicts: DataFrame, within: str = "1 hour") -> DataFrame:
    """Requests (request_id, ts) with verdicts (request_id, at, verdict) that come within a time: a join of two streams with bounded state."""
    r, v = requests.withWatermark("ts", within), verdicts.withWatermark("at", within).withColumnRenamed("request_id", "_r")
    return r.join(v, F.expr(f"request_id = _r and at >= ts and at <= ts + interval {within}")).drop("_r")


def running_alerts(events: DataFrame, on: float, off: float) -> DataFrame:
    """(user_id, n, greatest, alert): how many scores a user has had, the greatest, and an alert that starts at `on` and ends below `off`. State for a user is three values."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, greatest, alert = state.get if state.exists else (0, float("-inf"), False)
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        for v in rows["value"]:
            n += 1
            greatest = max(greatest, float(v))
            alert = float(v) >= on or (alert and float(v) >= off)
        state.update((n, greatest, alert))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "greatest": [greatest], "alert": [alert]})

    return events.groupBy("user_id").applyInPandasWithState(update, "user_id long, n long, greatest double, alert boolean", "n long, greatest double, alert boolean", "update", "NoTimeout")


def late_rows(query) -> int:
    """Rows (after partial aggregation) that a finished query's state operators dropped as too late."""
    return sum(op.numRowsDroppedByWatermark for p in query.recentProgress for op in p.stateOperators)


def maintain_bank(sequences: DataFrame, bank: Bank, path: str, checkpoint: str):
    """Adds the fingerprints of a stream of sequences (seq_id, toks) to a stored bank (partitioned by batch_id): batch by batch, under its own number, so a batch that is run again replaces itself."""

    def add(batch: DataFrame, batch_id: int) -> None:
        bank.over(batch).rows().write.mode("overwrite").parquet(f"{path}/batch_id={batch_id}")

    return sequences.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def stream_audit(requests: DataFrame, bank: Bank, path: str, checkpoint: str, k: int = 32, min_cos: float = -1.0):
    """Scores each micro-batch of requests (seq_id, text) against the bank and writes (batch_id, test_id, n_tok, contam) to path: batch by batch, under its own number, so a batch that is run again replaces itself."""

    def audit(batch: DataFrame, batch_id: int) -> None:
        requests = C.sequences(batch, "seq_id")
        nn = topk_exact(requests, bank, k, min_cos)
        scores.contamination(scores.token_scores(nn), scores.lengths(requests)).withColumn("batch_id", F.lit(batch_id)).write.mode("overwrite").parquet(f"{path}/batch_id={batch_id}")

    return requests.writeStream.foreachBatch(audit).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def run_to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there and returns its rows as a frame of the last state (mode 'complete') or of all appended rows."""
    spark, name = stream.sparkSession, f"t{abs(hash(new_path(stream.sparkSession, 'q')))}"
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", new_path(spark, "checkpoint")).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def as_files(df: DataFrame, files: int, by: str = "ts") -> str:
    """A folder with df in so many files of increasing event time, written one after the other as streams read files by age: for streams in tests and experiments."""
    path = new_path(df.sparkSession, "events")
    at = F.unix_micros(by)
    cuts = df.agg(F.percentile_approx(at, [i / files for i in range(1, files)], 10_000)).first()[0] if files > 1 else []
    part = sum((at > F.lit(c)).cast("int") for c in cuts or []) if cuts else F.lit(0)
    for i in range(files):
        df.filter(part == i).coalesce(1).sortWithinPartitions(by).write.mode("append").parquet(path)
    return path
