"""Streams that stop and go on, and rows that come too late."""

from pyspark.sql import functions as F

from provspark.functions import columns as C
from provspark.operators import scores
from provspark.operators.bank import Bank
from provspark.operators.neighbors import topk_exact
from provspark.sources.tables import new_path
from provspark.streaming import audit

TEXTS = [(i, f"some words {i} that a request number {i % 3} has in it") for i in range(9)]


def test_audit_goes_on_after_a_restart(spark):
    corpus = C.sequences(spark.createDataFrame(TEXTS[:5], "id long, text string"), "id")
    bank = Bank(corpus, layers=(1,))
    source, out, checkpoint = (new_path(spark, n) for n in ("requests", "audited", "checkpoint"))
    for part in (TEXTS[:4], TEXTS[4:6], TEXTS[6:]):  # each run sees what came since the last
        spark.createDataFrame(part, "seq_id long, text string").coalesce(1).write.mode("append").parquet(source)
        requests = spark.readStream.schema("seq_id long, text string").option("maxFilesPerTrigger", 1).parquet(source)
        audit.stream_audit(requests, bank, out, checkpoint, 1).awaitTermination()
    audit.stream_audit(requests, bank, out, checkpoint, 1).awaitTermination()  # nothing new
    every = C.sequences(spark.createDataFrame(TEXTS, "id long, text string"), "id")
    want = scores.contamination(scores.token_scores(topk_exact(every, bank, 1)), scores.lengths(every))
    assert sorted(map(tuple, spark.read.parquet(out).select("test_id", "n_tok", "contam").collect())) == sorted(map(tuple, want.collect()))


def test_late_rows_are_counted_and_left_out(spark):
    source = new_path(spark, "events")
    at = lambda hour, n: spark.createDataFrame([(hour * 10 + i, 1, 1.0) for i in range(n)], "event_id long, user_id long, value double").select("event_id", F.timestamp_seconds(F.lit(hour * 3600)).alias("ts"), "user_id", F.lit("x").alias("event_type"), "value", F.lit("").alias("props")).coalesce(1)
    checkpoint, name = new_path(spark, "checkpoint"), "late_windows"
    late = 0
    for hour, n in ((1, 2), (10, 3), (20, 1), (2, 4)):  # the last ones come 18 hours late
        at(hour, n).write.mode("append").parquet(source)
        q = audit.tumbling(audit.event_stream(spark, source)).writeStream.format("noop").outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).queryName(name).start()
        q.awaitTermination()
        late += audit.late_rows(q)
    assert late == 1  # one partial row of 4 events
