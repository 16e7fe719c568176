"""From neighbour lists to scores, attribution, spans and decisions. Cosines stay fixed-point integers (cosq); a score is their sum over UNIT."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from provspark.functions.columns import UNIT


def token_scores(nn: DataFrame, agg: str = "max", fuse: str = "union") -> DataFrame:
    """(test_id, t, gamma): a token's score is its best cosine ('max'), or the 'mean' or 'sum' of its list. Layers: 'union' takes all lists as one, 'mean' and 'max' join the layers' scores."""
    how = {"max": F.max("cosq"), "mean": F.floor(F.sum("cosq") / F.count(F.lit(1)) + 0.5), "sum": F.sum("cosq")}[agg]
    keys = ["test_id", "t"] if fuse == "union" else ["test_id", "t", "layer"]
    x = nn.groupBy(*keys).agg(how.cast("long").alias("gamma"))
    if fuse == "union":
        return x
    over = F.max("gamma") if fuse == "max" else F.floor(F.sum("gamma") / F.count(F.lit(1)) + 0.5)
    return x.groupBy("test_id", "t").agg(over.cast("long").alias("gamma"))


def lengths(tests: DataFrame) -> DataFrame:
    """(test_id, n_tok): how many tokens each test has. tests: seq_id, toks."""
    return tests.select(F.col("seq_id").alias("test_id"), F.size("toks").cast("long").alias("n_tok"))


def contamination(gamma: DataFrame, sizes: DataFrame | None = None) -> DataFrame:
    """(test_id, n_tok, contam): the mean of the scores over all of a test's tokens. sizes (test_id, n_tok; see lengths) says how many those are: a token without a score, as in
    a search with a floor or in an empty bank, counts 0, and a test without tokens has 0. Without sizes every token must have a score."""
    total = gamma.groupBy("test_id").agg(F.sum("gamma").alias("g"), F.count(F.lit(1)).alias("n"))
    if sizes is None:
        return total.select("test_id", F.col("n").alias("n_tok"), (F.col("g") / F.col("n") / UNIT).alias("contam"))
    x = sizes.join(total, "test_id", "left")
    return x.select("test_id", "n_tok", F.when(F.col("n_tok") > 0, F.coalesce("g", F.lit(0)) / F.col("n_tok") / UNIT).otherwise(0.0).alias("contam"))


def detect(scores: DataFrame, theta: float | None = None, top_n: int | None = None) -> DataFrame:
    """scores with `flagged`: contam of theta or more, or the top_n greatest."""
    if top_n is None:
        return scores.withColumn("flagged", F.col("contam") >= theta)
    top = scores.orderBy(F.desc("contam"), "test_id").limit(top_n).select("test_id", F.lit(True).alias("flagged"))
    return scores.join(top, "test_id", "left").withColumn("flagged", F.coalesce("flagged", F.lit(False)))


def calibrate(clean: DataFrame, fpr: float) -> float | None:
    """The threshold that this share of clean tests reaches."""
    return clean.agg(F.percentile("contam", F.lit(1 - fpr))).first()[0]


def attribution(nn: DataFrame) -> DataFrame:
    """The attribution matrix in coordinate form: it is never made dense."""
    return nn.select("test_id", "t", "layer", "seq_id", "pos", F.col("cosq").alias("alpha"))


def attribution_map(alpha: DataFrame, test_id: int) -> DataFrame:
    """For one test, each token's sources in order."""
    x = alpha.filter(F.col("test_id") == test_id).groupBy("t").agg(F.sort_array(F.collect_list(F.struct((-F.col("alpha")).alias("a"), "seq_id", "pos"))).alias("s"))  # k entries each
    return x.select("t", F.transform("s", lambda e: F.struct(e["seq_id"].alias("seq_id"), e["pos"].alias("pos"), (-e["a"]).alias("alpha"))).alias("sources"))


def attribution_mass(alpha: DataFrame, by: tuple[str, ...] = ("seq_id",), normalize: str | None = None) -> DataFrame:
    """(by..., mass, n_hits, n_tests): summed attribution. normalize='test' gives every test mass 1, 'token' every test token."""
    if normalize:
        keys = ["test_id"] if normalize == "test" else ["test_id", "t"]
        alpha = alpha.withColumn("alpha", F.col("alpha") / F.sum("alpha").over(Window.partitionBy(*keys)))
    return alpha.groupBy(*by).agg(F.sum("alpha").alias("mass"), F.count(F.lit(1)).alias("n_hits"), F.count_distinct("test_id").alias("n_tests"))


def spans(gamma: DataFrame, theta: float, min_len: int = 1, max_gap: int = 0) -> DataFrame:
    """(test_id, start, end, n_hot): runs of tokens whose score is theta or more, with gaps of up to max_gap tokens."""
    w = Window.partitionBy("test_id").orderBy("t")
    hot = gamma.filter(F.col("gamma") >= int(theta * UNIT)).withColumn("new", (F.col("t") - F.lag("t", 1, -(10**6)).over(w) > max_gap + 1).cast("int"))
    hot = hot.withColumn("run", F.sum("new").over(w))
    x = hot.groupBy("test_id", "run").agg(F.min("t").alias("start"), F.max("t").alias("end"), F.count(F.lit(1)).alias("n_hot"))
    return x.filter(F.col("end") - F.col("start") + 1 >= min_len).select("test_id", "start", "end", "n_hot")


def aligned_spans(alpha: DataFrame, min_len: int = 3) -> DataFrame:
    """(test_id, seq_id, start, end, source_start): runs of test tokens attributed to consecutive tokens of one sequence."""
    x = alpha.select("test_id", "seq_id", "t", (F.col("pos") - F.col("t")).alias("shift")).distinct()
    w = Window.partitionBy("test_id", "seq_id", "shift").orderBy("t")
    x = x.withColumn("run", F.col("t") - F.row_number().over(w))
    x = x.groupBy("test_id", "seq_id", "shift", "run").agg(F.min("t").alias("start"), F.max("t").alias("end"))
    return x.filter(F.col("end") - F.col("start") + 1 >= min_len).select("test_id", "seq_id", "start", "end", (F.col("start") + F.col("shift")).alias("source_start"))
