"""Measures of detection, attribution, cleaning and cost. scores: (test_id, contam); truth: (test_id, leaked)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from provspark.functions.columns import UNIT


def precision_at_k(scores: DataFrame, truth: DataFrame, k: int = 10) -> DataFrame:
    """Share of the k highest-scored tests that are leaked; 0 if there are no tests."""
    top = scores.orderBy(F.desc("contam"), "test_id").limit(k)
    return top.join(truth, "test_id", "left").agg((F.count_if(F.coalesce("leaked", F.lit(False))) / F.lit(k)).alias("p_at_k"))


def retrieval_precision(retrieved: DataFrame, pairs: DataFrame, k: int, denominator: str = "k") -> DataFrame:
    """Mean over tests with a true source of the share of their k best retrieved sequences that are true. retrieved: (test_id, seq_id, s); pairs: (test_id, seq_id)."""
    w = Window.partitionBy("test_id").orderBy(F.desc("s"), "seq_id")
    top = retrieved.withColumn("r", F.row_number().over(w)).filter(F.col("r") <= k)
    hits = top.join(pairs.withColumn("true", F.lit(1)), ["test_id", "seq_id"], "left").groupBy("test_id").agg(F.sum(F.coalesce("true", F.lit(0))).alias("hits"))
    each = pairs.groupBy("test_id").agg(F.count(F.lit(1)).alias("n")).join(hits, "test_id", "left")
    of = F.lit(k) if denominator == "k" else F.least(F.lit(k), F.col("n"))
    return each.agg(F.avg(F.coalesce("hits", F.lit(0)) / of).alias("p_at_k"))


def fingerprint_precision(nn: DataFrame, pairs: DataFrame, k: int) -> DataFrame:
    """Mean over tokens of tests with a true source of the share of their k nearest fingerprints that lie in one. nn: neighbour lists; pairs: (test_id, seq_id)."""
    true = pairs.select("test_id", "seq_id").distinct().withColumn("true", F.lit(1))
    x = nn.filter(F.col("rank") <= k).join(pairs.select("test_id").distinct(), "test_id", "left_semi").join(true, ["test_id", "seq_id"], "left")
    return x.groupBy("test_id", "t").agg(F.sum(F.coalesce("true", F.lit(0))).alias("h")).agg(F.avg(F.col("h") / k).alias("p_at_k"))


def roc_auc(scores: DataFrame, truth: DataFrame) -> DataFrame:
    """Mann-Whitney, ties counting half: from counts for each score, so what meets in one window is distinct scores, not tests. Null without leaked or without clean tests."""
    each = scores.join(truth, "test_id").groupBy("contam").agg(F.count_if("leaked").alias("p"), F.count_if(~F.col("leaked")).alias("n"))
    below = Window.orderBy("contam").rowsBetween(Window.unboundedPreceding, -1)
    x = each.withColumn("b", F.coalesce(F.sum("n").over(below), F.lit(0)))
    return x.agg(F.try_divide(F.sum(2 * F.col("p") * F.col("b") + F.col("p") * F.col("n")), 2 * F.sum("p") * F.sum("n")).alias("auc"))


def roc_curve(scores: DataFrame, truth: DataFrame) -> DataFrame:
    """(contam, tpr, fpr) at each distinct score as the threshold."""
    each = scores.join(truth, "test_id").groupBy("contam").agg(F.count_if("leaked").alias("p"), F.count_if(~F.col("leaked")).alias("n"))
    above = Window.orderBy(F.desc("contam")).rowsBetween(Window.unboundedPreceding, 0)
    all_ = Window.orderBy(F.desc("contam")).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return each.select("contam", F.try_divide(F.sum("p").over(above), F.sum("p").over(all_)).alias("tpr"), F.try_divide(F.sum("n").over(above), F.sum("n").over(all_)).alias("fpr"))


def tpr_at_fpr(curve: DataFrame, fpr: float) -> DataFrame:
    return curve.filter(F.col("fpr") <= fpr).agg(F.coalesce(F.max("tpr"), F.lit(0.0)).alias("tpr"))


def mean_contam(scores: DataFrame, truth: DataFrame) -> DataFrame:
    """(subset, n, contam) for all, leaked and clean tests."""
    x = scores.join(truth, "test_id")
    part = lambda name, y: y.agg(F.lit(name).alias("subset"), F.count(F.lit(1)).alias("n"), F.avg("contam").alias("contam"))
    return part("all", x).unionByName(part("leaked", x.filter("leaked"))).unionByName(part("clean", x.filter("not leaked")))


def token_f1(flags: DataFrame, truth: DataFrame, average: str = "micro") -> DataFrame:
    """F1 of flagged tokens. flags and truth: (test_id, t) of the tokens that are flagged, and leaked. 'macro' averages over tests that have either."""
    x = flags.select("test_id", "t", F.lit(1).alias("f")).join(truth.select("test_id", "t", F.lit(1).alias("l")), ["test_id", "t"], "full")
    n = [F.count_if(F.col("f").isNotNull() & F.col("l").isNotNull()).alias("tp"), F.count_if(F.col("l").isNull()).alias("fp"), F.count_if(F.col("f").isNull()).alias("fn")]
    f1 = 2 * F.col("tp") / (2 * F.col("tp") + F.col("fp") + F.col("fn"))
    if average == "micro":
        return x.agg(*n).select(f1.alias("f1"))
    return x.groupBy("test_id").agg(*n).agg(F.avg(f1).alias("f1"))


def span_iou(flags: DataFrame, truth: DataFrame) -> DataFrame:
    """Mean over tests with flagged or leaked tokens of their shared tokens over all of them."""
    x = flags.select("test_id", "t", F.lit(1).alias("f")).join(truth.select("test_id", "t", F.lit(1).alias("l")), ["test_id", "t"], "full")
    return x.groupBy("test_id").agg((F.count_if(F.col("f").isNotNull() & F.col("l").isNotNull()) / F.count(F.lit(1))).alias("iou")).agg(F.avg("iou").alias("iou"))


def best_span_iou(spans: DataFrame, truth: DataFrame) -> DataFrame:
    """Mean over true spans of the best overlap with a span of the same test. Both: (test_id, start, end), ends included."""
    t = truth.select("test_id", F.col("start").alias("ts"), F.col("end").alias("te"))
    x = t.join(spans, "test_id", "left")
    inter = F.greatest(F.lit(0), F.least("end", "te") - F.greatest("start", "ts") + 1)
    union = (F.col("end") - F.col("start") + 1) + (F.col("te") - F.col("ts") + 1) - inter
    return x.groupBy("test_id", "ts", "te").agg(F.coalesce(F.max(inter / union), F.lit(0.0)).alias("iou")).agg(F.avg("iou").alias("iou"))


def retrieval_cosine(nn: DataFrame, n: int = 1) -> DataFrame:
    return nn.filter(F.col("rank") <= n).agg((F.sum("cosq") / F.count(F.lit(1)) / UNIT).alias("cosine"))


def delta_contam(report: DataFrame) -> DataFrame:
    """Means before and after, their difference, and the reduction in percent."""
    x = report.agg(F.avg("before").alias("before"), F.avg("after").alias("after"))
    return x.withColumn("delta", F.col("before") - F.col("after")).withColumn("reduction_pct", F.when(F.col("before") != 0, 100 * F.col("delta") / F.col("before")))


def delta_attr(before: DataFrame, after: DataFrame, removed: DataFrame) -> DataFrame:
    """Share of mass on removed sequences before and after, and how all mass changed. Masses: (seq_id, mass)."""
    on = lambda m: m.join(removed.select("seq_id").distinct().withColumn("gone", F.lit(True)), "seq_id", "left").agg((F.sum(F.when(F.col("gone"), F.col("mass")).otherwise(0)) / F.sum("mass")).alias("share"), F.sum("mass").alias("total"))
    b, a = on(before), on(after)
    return b.select(F.col("share").alias("share_before"), F.col("total").alias("mass_before")).crossJoin(a.select(F.coalesce("share", F.lit(0.0)).alias("share_after"), F.coalesce("total", F.lit(0)).alias("mass_after"))).withColumn("delta_attr", F.col("share_before") - F.col("share_after"))


def neighbour_recall(exact: DataFrame, approx: DataFrame, k: int) -> DataFrame:
    """Share of the exact k nearest that an approximate search returns among its k."""
    keys = ["test_id", "layer", "t", "seq_id", "pos"]
    e = exact.filter(F.col("rank") <= k).select(*keys)
    got = approx.filter(F.col("rank") <= k).select(*keys).withColumn("hit", F.lit(1))
    return e.join(got, keys, "left").agg(F.avg(F.coalesce("hit", F.lit(0))).alias("recall"))


def bank_bytes(rows: DataFrame, bytes_each: int) -> DataFrame:
    """(layer, n, bytes) of fingerprints of so many bytes."""
    return rows.groupBy("layer").agg(F.count(F.lit(1)).alias("n")).withColumn("bytes", F.col("n") * bytes_each)
