"""What the method is compared with. Each returns (test_id, contam) or a richer frame; the definitions are stated here, as the reference gives only names."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from provspark.functions import columns as C
from provspark.models import ngram
from provspark.models.encoder import pieces
from provspark.operators import scores
from provspark.operators.bank import Bank
from provspark.operators.neighbors import Queries, topk_exact, topk_rows
from provspark.sources.tables import stored


def chance(tests: DataFrame, seed: int = 0) -> DataFrame:
    """A score drawn by md5 of the id."""
    return tests.select(F.col("seq_id").alias("test_id"), (C.draw(seed, "seq_id") / 65536).alias("contam"))


def shingles(seqs: DataFrame, n: int) -> DataFrame:
    """(seq_id, pos, s): every run of n tokens."""
    runs = F.transform(F.sequence(F.lit(0), F.size("toks") - n), lambda i: F.array_join(F.slice("toks", i + 1, n), " "))
    return seqs.filter(F.size("toks") >= n).select("seq_id", F.posexplode(runs).alias("pos", "s"))


def shared_shingles(tests: DataFrame, train: DataFrame, n: int = 13) -> DataFrame:
    """(test_id, t, seq_id, pos) of shared runs. Test runs are few, so the training side is filtered by them before the join."""
    q = shingles(tests, n).select(F.col("seq_id").alias("test_id"), F.col("pos").alias("t"), F.xxhash64("s").alias("h"), "s")
    d = shingles(train, n).select("seq_id", "pos", F.xxhash64("s").alias("h"), "s")
    return q.join(d, ["h", "s"]).select("test_id", "t", "seq_id", "pos")


def true_pairs(tests: DataFrame, train: DataFrame, n: int = 13) -> DataFrame:
    """(test_id, seq_id) of tests and the sequences that they share a run with: the ground truth."""
    return shared_shingles(tests, train, n).select("test_id", "seq_id").distinct()


def shingle_overlap(tests: DataFrame, train: DataFrame, n: int = 8) -> DataFrame:
    """Share of a test's tokens that a shared run covers."""
    hit = shared_shingles(tests, train, n).select("test_id", "t").distinct()
    covered = hit.select("test_id", F.explode(F.sequence(F.col("t"), F.col("t") + n - 1)).alias("t")).distinct().groupBy("test_id").agg(F.count(F.lit(1)).alias("c"))
    x = tests.select(F.col("seq_id").alias("test_id"), F.size("toks").alias("n")).join(covered, "test_id", "left")
    return x.select("test_id", F.when(F.col("n") > 0, F.coalesce("c", F.lit(0)) / F.col("n")).otherwise(0.0).alias("contam"))


def likelihood_shift(tests: DataFrame, train: DataFrame, n: int = 3) -> DataFrame:
    """(test_id, loglik, loglik_perturbed, contam): mean log-probability of a test under an n-gram model of the training text, of the test with neighbouring tokens swapped, and their difference."""
    swapped = tests.select("seq_id", F.transform("toks", lambda t, i: F.coalesce(F.get("toks", F.when(i % 2 == 0, i + 1).otherwise(i - 1)), t)).alias("toks"))
    lm = stored(ngram.fit_asked(train, [tests, swapped], n), "lm")
    mean = lambda x, name: ngram.score(x.select("seq_id", F.posexplode("toks").alias("pos", "tok")), lm, n).groupBy("seq_id").agg(F.avg(F.log("p")).alias(name))
    a, b = mean(tests, "loglik"), mean(swapped, "loglik_perturbed")
    return a.join(b, "seq_id").select(F.col("seq_id").alias("test_id"), "loglik", "loglik_perturbed", (F.col("loglik") - F.col("loglik_perturbed")).alias("contam"))


def likelihood_ratios(tests: DataFrame, train: DataFrame, id_col: str, text_col: str = "text", n: int = 3) -> DataFrame:
    """(test_id, loglik, ratio_lower, ratio_zlib) of texts: the summed log-probability under an n-gram model of the training text, tokens as written; its ratio to that of the lower-cased text; and to the
    bits of the compressed text. tests and train: id_col and text_col."""
    from provspark.functions.udfs import compressed_size  # not where this module is imported by workers

    seqs = lambda x, lower: x.select(F.col(id_col).cast("long").alias("seq_id"), C.tokens(F.col(text_col), lower=lower).alias("toks"))
    cased, lowered = seqs(tests, False), seqs(tests, True)
    lm = stored(ngram.fit_asked(seqs(train, False), [cased, lowered], n), "lm")
    total = lambda x, name: ngram.score(x.select("seq_id", F.posexplode("toks").alias("pos", "tok")), lm, n).groupBy("seq_id").agg(F.sum(F.log("p")).alias(name))
    a, b = total(cased, "loglik"), total(lowered, "lower").withColumnRenamed("seq_id", "_b")
    size = tests.select(F.col(id_col).cast("long").alias("_s"), compressed_size(F.coalesce(F.col(text_col), F.lit(""))).alias("size"))
    x = a.join(b, a["seq_id"] == b["_b"]).join(size, F.col("seq_id") == F.col("_s"))
    return x.select(F.col("seq_id").alias("test_id"), "loglik", (F.col("loglik") / F.col("lower")).alias("ratio_lower"), (-F.col("loglik") / F.log(F.lit(2.0)) / (8 * F.col("size"))).alias("ratio_zlib"))


def output_peakedness(tests: DataFrame, train: DataFrame, samples: int = 8, length: int = 8, alpha: float = 0.5, seed: int = 0) -> DataFrame:
    """Share of sampled continuations of a test's first half that lie within alpha * length edits of the greedy one."""
    lm = ngram.fit(train.select("seq_id", F.posexplode("toks").alias("pos", "tok")), 2)
    half = tests.filter(F.size("toks") > 1).select("seq_id", F.slice("toks", F.lit(1), F.expr("size(toks) div 2")).alias("toks"))
    g = ngram.generate(half, lm, length).select("seq_id", F.col("toks").alias("g"))
    s = ngram.generate(half, lm, length, "sample", samples, seed)
    # each distinct token becomes one character, so that edits of characters are edits of tokens
    both = s.join(g, "seq_id").withColumn("names", F.array_distinct(F.concat("g", "toks")))
    code = lambda a: F.array_join(F.transform(a, lambda t: F.char(F.array_position("names", t).cast("long") + 64)), "")
    return both.groupBy(F.col("seq_id").alias("test_id")).agg(F.avg((F.levenshtein(code("g"), code("toks")) <= alpha * length).cast("double")).alias("contam"))


def prompt_extraction(tests: DataFrame, train: DataFrame, seed_tokens: int = 4) -> DataFrame:
    """Given a test's first half, how much of its second half follows somewhere in the training text: the longest run of equal tokens after a place where the last seed_tokens of the first half occur, over the half's length."""
    q = tests.filter(F.size("toks") >= 2 * seed_tokens).select(F.col("seq_id").alias("test_id"), "toks", F.expr("size(toks) div 2").alias("h"))
    q = q.select("test_id", F.expr(f"array_join(slice(toks, h - {seed_tokens} + 1, {seed_tokens}), ' ')").alias("s"), F.expr("slice(toks, h + 1, size(toks))").alias("rest"))
    d = shingles(train, seed_tokens)
    hit = q.join(d, "s").join(train, "seq_id").select("test_id", "rest", F.expr(f"slice(toks, pos + {seed_tokens} + 1, size(rest))").alias("next"))
    run = F.expr("coalesce(array_position(zip_with(rest, next, (a, b) -> a <=> b), false) - 1, -1)")
    best = hit.withColumn("run", F.when(run < 0, F.size("rest")).otherwise(run)).groupBy("test_id").agg(F.max(F.col("run") / F.size("rest")).alias("r"))
    return tests.select(F.col("seq_id").alias("test_id")).join(best, "test_id", "left").select("test_id", F.coalesce("r", F.lit(0.0)).alias("contam"))


def latent_knn(tests: DataFrame, bank: Bank, layer: int = 3, k: int = 5, min_cos: float = -1.0, mode: str = "token", chunk: int = 64) -> DataFrame:
    """Final layer only, no head. 'token': mean over tokens of the mean cosine of the k nearest; 'sequence': the mean-pooled vector of a test against those of chunks of the training text."""
    last = Bank(bank.seqs, bank.encoder, layers=(layer,))
    if mode == "token":
        return scores.contamination(scores.token_scores(topk_exact(tests, last, k, min_cos), "mean")).select("test_id", "contam")
    make, spark = last.maker, tests.sparkSession

    def pooled(size):
        def work(batches):
            for b in pieces(batches):
                ids = b.column(0).to_numpy()
                for _, bounds, m in make(b.column(1)):
                    seq, pos, f = [], [], []
                    for i in range(len(ids)):
                        for at in range(bounds[i], bounds[i + 1], size or max(1, bounds[i + 1] - bounds[i])):
                            part = m[at : min(at + (size or len(m)), bounds[i + 1])]
                            seq.append(ids[i])
                            pos.append(at - bounds[i])
                            f.append(part.sum(0))
                    f = np.array(f, np.float64).reshape(len(seq), -1)
                    lists = pa.ListArray.from_arrays(pa.array(np.arange(len(f) + 1, dtype=np.int32) * f.shape[1]), pa.array(f.ravel()))
                    yield pa.RecordBatch.from_arrays([pa.array(seq, pa.int64()), pa.array(np.full(len(seq), layer, np.int32)), pa.array(pos, pa.int32()), lists], names=["seq_id", "layer", "pos", "f"])

        return work

    schema = "seq_id long, layer int, pos int, f array<double>"
    q = tests.select("seq_id", "toks").mapInArrow(pooled(0), schema).orderBy("seq_id").toArrow()  # one vector for each test
    f = np.array(q.column("f").to_pylist(), np.float64)
    sent = spark.sparkContext.broadcast({layer: Queries(q.column("seq_id").to_numpy(), np.zeros(len(f), np.int64), f)})
    lists = topk_rows(bank.seqs.select("seq_id", "toks").mapInArrow(pooled(chunk), schema), sent, k, min_cos)
    w = Window.partitionBy("test_id").orderBy(F.desc("cosq"), "seq_id", "pos")
    nn = lists.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)
    return scores.contamination(scores.token_scores(nn, "mean")).select("test_id", "contam")


class Residual:
    """A fingerprint less its scalar-quantised copy: what the copy can't hold."""

    def __init__(self, step: float = 16.0):
        self.step = step

    def __call__(self, m: np.ndarray) -> np.ndarray:
        return m - np.floor(m / self.step + 0.5) * self.step


def layer_fingerprint(tests: DataFrame, bank: Bank, layer: int = 2, k: int = 5, min_cos: float = -1.0, residual: bool = True) -> DataFrame:
    """One middle layer, nothing trained: k nearest by the residual of scalar quantisation (or the raw state)."""
    one = Bank(bank.seqs, bank.encoder, layers=(layer,), after=Residual() if residual else None)
    return scores.contamination(scores.token_scores(topk_exact(tests, one, k, min_cos), "mean")).select("test_id", "contam")
