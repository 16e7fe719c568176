"""Cleaning: by sequences (a threshold on attribution mass) and by fingerprints (each query's nearest), and what it changed. Nothing is trained again."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from provspark.operators import scores
from provspark.operators.bank import Bank, remove_sequences
from provspark.operators.neighbors import topk_exact


def culprits(mass: DataFrame, threshold: float | None = None, quantile: float | None = None, top_n: int | None = None, budget: float | None = None) -> DataFrame:
    """(seq_id, mass) of the sequences to remove: mass above a threshold, or above a quantile of the masses, or the top_n greatest, or the greatest that hold a share `budget` of all mass."""
    x = mass.select("seq_id", "mass")
    if top_n is not None:
        return x.orderBy(F.desc("mass"), "seq_id").limit(top_n)
    if budget is not None:
        # prefix sums in two levels, so that no task orders all sequences: sums of ranges of mass, then within each range
        cuts = x.agg(F.percentile_approx("mass", [i / 64 for i in range(1, 64)], 10_000).alias("cuts"), F.sum("mass").alias("total"))
        y = x.crossJoin(F.broadcast(cuts)).withColumn("r", F.coalesce(F.size(F.filter("cuts", lambda c: c >= F.col("mass"))), F.lit(0)))
        of_range = y.groupBy("r").agg(F.sum("mass").alias("m")).withColumn("above", F.coalesce(F.sum("m").over(Window.orderBy("r").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))  # 64 rows
        before = Window.partitionBy("r").orderBy(F.desc("mass"), "seq_id").rowsBetween(Window.unboundedPreceding, -1)
        y = y.withColumn("upto", F.coalesce(F.sum("mass").over(before), F.lit(0))).join(F.broadcast(of_range.select("r", "above")), "r")
        return y.filter(F.col("above") + F.col("upto") < budget * F.col("total")).select("seq_id", "mass")
    if quantile is not None:
        cut = x.agg(F.percentile("mass", F.lit(quantile)).alias("cut"))
        return x.crossJoin(cut).filter("mass > cut").select("seq_id", "mass")
    return x.filter(F.col("mass") > threshold)


def clean_corpus(train: DataFrame, removed: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """The corpus without the culprits: what no test retrieved has mass 0 and stays."""
    gone = removed.select(F.col("seq_id").alias("_gone")).distinct()
    return train.join(gone, train[id_col] == gone["_gone"], "left_anti")


def nearest_fingerprints(nn: DataFrame, k: int, scope: str = "global", by: str = "near") -> DataFrame:
    """Fingerprints to delete: of each query (a test) the k nearest of all its tokens' lists. scope='query' keeps test_id: a deletion is then seen by that query only. by='mass': the k with most summed attribution."""
    each = nn.groupBy("test_id", "seq_id", "layer", "pos").agg((F.max("cosq") if by == "near" else F.sum("cosq")).alias("s"))
    w = Window.partitionBy("test_id").orderBy(F.desc("s"), "seq_id", "layer", "pos")
    gone = each.withColumn("r", F.row_number().over(w)).filter(F.col("r") <= k)
    return gone.select("test_id", "seq_id", "layer", "pos") if scope == "query" else gone.select("seq_id", "layer", "pos").distinct()


def each_tokens_nearest(nn: DataFrame, k: int, scope: str = "global") -> DataFrame:
    """Every token's k nearest, as fingerprints to delete."""
    keys = (["test_id"] if scope == "query" else []) + ["seq_id", "layer", "pos"]
    return nn.filter(F.col("rank") <= k).select(*keys).distinct()


def without(nn: DataFrame, gone: DataFrame) -> DataFrame:
    """Lists after deletion, from lists fetched longer than needed. Exact for a token as long as its list isn't used up (see exhausted)."""
    return nn.join(gone, [c for c in ("test_id", "seq_id", "layer", "pos") if c in gone.columns], "left_anti")


def exhausted(nn: DataFrame, gone: DataFrame, fetched: int) -> DataFrame:
    """(test_id, layer, t) of tokens whose full list is all deleted: only these need a new search."""
    full = nn.groupBy("test_id", "layer", "t").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= fetched)
    left = without(nn, gone).select("test_id", "layer", "t").distinct()
    return full.join(left, ["test_id", "layer", "t"], "left_anti").select("test_id", "layer", "t")


def remove_fingerprints(bank: Bank, gone: DataFrame) -> Bank:
    return replace(bank, removed=gone.select("seq_id", "layer", "pos").distinct())


def rescore_fingerprints(tests: DataFrame, bank: Bank, nn: DataFrame, gone: DataFrame, k: int, min_cos: float = -1.0) -> DataFrame:
    """Lists (of k entries, as fetched) after fingerprints are deleted: a list that is used up is searched for again in the bank that is left. gone: (seq_id, layer, pos), and test_id if only that
    test loses them; then each test that needs it searches for as many more entries as it lost."""
    left = without(nn, gone)
    again = exhausted(nn, gone, k).select(F.col("test_id").alias("seq_id"), "layer", "t")
    if again.isEmpty():
        return left
    some = tests.join(again.select("seq_id").distinct(), "seq_id", "left_semi")
    keys = [F.col("seq_id").alias("test_id"), "layer", "t"]
    if "test_id" in gone.columns:
        most = gone.groupBy("test_id").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0]
        found = without(topk_exact(some, bank, k + most, min_cos), gone).drop("rank")
        from provspark.operators.neighbors import ranked

        found = ranked(found, k)
    else:
        found = topk_exact(some, remove_fingerprints(bank, gone), k, min_cos)
    return left.unionByName(found.join(again.select(*keys), ["test_id", "layer", "t"], "left_semi").select(left.columns))


def rescore_sequences(tests: DataFrame, bank: Bank, nn: DataFrame, removed: DataFrame, k: int, min_cos: float = -1.0) -> DataFrame:
    """Lists after sequences are removed. Only tests with a list that held a removed entry are searched again; deleting what a list doesn't hold can't change it."""
    touched = nn.join(removed.select("seq_id").distinct(), "seq_id", "left_semi").select(F.col("test_id").alias("seq_id")).distinct()
    again = topk_exact(tests.join(touched, "seq_id", "left_semi"), remove_sequences(bank, removed), k, min_cos)
    kept = nn.join(touched.withColumnRenamed("seq_id", "test_id"), "test_id", "left_anti")
    return kept.unionByName(again.select(kept.columns))


def report(before: DataFrame, after: DataFrame) -> DataFrame:
    """(test_id, before, after, delta) of two contamination tables; a test that nothing matches any more has 0."""
    b = before.select("test_id", F.col("contam").alias("before"))
    a = after.select("test_id", F.col("contam").alias("after"))
    return b.join(a, "test_id", "left").withColumn("after", F.coalesce("after", F.lit(0.0))).withColumn("delta", F.col("before") - F.col("after"))


def audit(tests: DataFrame, bank: Bank, k: int = 32, min_cos: float = -1.0) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Scores of tokens, scores of tests, and the attribution matrix. The lists are searched for once if the caller stores `alpha` (see plans.workloads.stored)."""
    nn = topk_exact(tests, bank, k, min_cos)
    gamma = scores.token_scores(nn)
    return gamma, scores.contamination(gamma), scores.attribution(nn)
