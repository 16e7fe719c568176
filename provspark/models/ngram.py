"""An n-gram language model as counts, scored with stupid backoff; perplexity, likelihood shifts and continuations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BACKOFF = 0.4


def fit(toks: DataFrame, n: int = 3) -> DataFrame:
    """(n, context, tok, c) for all orders to n, from (seq_id, pos, tok); context is the tokens before, joined by spaces. Partial counts before the shuffle."""
    w = Window.partitionBy("seq_id").orderBy("pos")
    x = toks
    for i in range(1, n):
        x = x.withColumn(f"b{i}", F.lag("tok", i).over(w))
    orders = F.array(*(F.struct(F.lit(k).alias("n"), F.concat_ws(" ", *(F.col(f"b{i}") for i in range(k - 1, 0, -1))).alias("context"), (F.col(f"b{k - 1}").isNotNull() if k > 1 else F.lit(True)).alias("ok")) for k in range(1, n + 1)))
    x = x.select("tok", F.explode(orders).alias("o")).filter("o.ok")
    return x.groupBy(F.col("o.n").alias("n"), F.col("o.context").alias("context"), "tok").agg(F.count(F.lit(1)).alias("c"))


def runs(seqs: DataFrame, n: int = 3) -> DataFrame:
    """(n, context, tok) of every token and order to n, from sequences (seq_id, toks): made within each row, so nothing is shuffled."""
    of = lambda k: F.transform(F.sequence(F.lit(0), F.size("toks") - k), lambda i: F.struct(F.lit(k).alias("n"), F.array_join(F.slice("toks", i + 1, k - 1), " ").alias("context"), F.get("toks", i + k - 1).alias("tok")))
    none = F.array().cast("array<struct<n:int,context:string,tok:string>>")
    return seqs.select(F.explode(F.concat(*(F.when(F.size("toks") >= k, of(k)).otherwise(none) for k in range(1, n + 1)))).alias("o")).select("o.n", "o.context", "o.tok")


def fit_asked(seqs: DataFrame, asked: list[DataFrame], n: int = 3) -> DataFrame:
    """The counts of fit that scoring the sequences of `asked` needs: those of their runs, and for each of their contexts one of all other tokens after it, which has no tok. Both (seq_id, toks);
    those to score are few (their runs are broadcast). A task sends at most as many counts as they have runs and contexts, whatever the training text has."""
    own = runs(asked[0], n)
    for more in asked[1:]:
        own = own.unionByName(runs(more, n))
    own = own.distinct()
    contexts = own.select("n", "context").unionByName(seqs.sparkSession.range(1).select(F.lit(1).alias("n"), F.lit("").alias("context"))).distinct()
    x = runs(seqs, n).join(F.broadcast(contexts), ["n", "context"], "left_semi")
    x = x.join(F.broadcast(own.withColumn("asked", F.lit(True))), ["n", "context", "tok"], "left")
    return x.groupBy("n", "context", F.when(F.col("asked"), F.col("tok")).alias("tok")).agg(F.count(F.lit(1)).alias("c"))


def score(toks: DataFrame, lm: DataFrame, n: int = 3) -> DataFrame:
    """(seq_id, pos, p): each token's score. The longest context seen with the token decides, at BACKOFF for each order given up; unseen tokens get BACKOFF ** n over all tokens and one."""
    w = Window.partitionBy("seq_id").orderBy("pos")
    x = toks
    for i in range(1, n):
        x = x.withColumn(f"b{i}", F.lag("tok", i).over(w))
    totals = lm.groupBy("n", "context").agg(F.sum("c").alias("total"))
    rates = lm.join(totals, ["n", "context"]).select("n", "context", "tok", (F.col("c") / F.col("total")).alias("r"))
    orders = F.array(*(F.struct(F.lit(k).alias("n"), F.concat_ws(" ", *(F.col(f"b{i}") for i in range(k - 1, 0, -1))).alias("context"), (F.col(f"b{k - 1}").isNotNull() if k > 1 else F.lit(True)).alias("ok")) for k in range(1, n + 1)))
    asked = x.select("seq_id", "pos", "tok", F.explode(orders).alias("o")).filter("o.ok").select("seq_id", "pos", "tok", "o.n", "o.context")
    hit = asked.join(rates, ["n", "context", "tok"], "left").groupBy("seq_id", "pos").agg(F.max(F.when(F.col("r").isNotNull(), F.struct("n", "r"))).alias("best"))
    all_ = lm.filter("n = 1").agg(F.sum("c").alias("all_tokens"))
    p = F.coalesce(F.pow(F.lit(BACKOFF), n - F.col("best.n")) * F.col("best.r"), F.pow(F.lit(BACKOFF), F.lit(n)) / (F.col("all_tokens") + 1))
    return hit.crossJoin(all_).select("seq_id", "pos", p.alias("p"))  # one row


def perplexity(scored: DataFrame) -> DataFrame:
    """(seq_id, n_tok, ppl)."""
    return scored.groupBy("seq_id").agg(F.count(F.lit(1)).alias("n_tok"), F.exp(-F.avg(F.log("p"))).alias("ppl"))


def generate(prefixes: DataFrame, lm: DataFrame, length: int, mode: str = "greedy", samples: int = 1, seed: int = 0) -> DataFrame:
    """(seq_id, sample, toks): continuations of prefixes (seq_id, toks) by the bigram counts of lm, a step for each token: 'greedy' takes the commonest next token, 'sample' the one with the
    greatest count ** (1 / u), u drawn by hash, which draws in proportion to counts."""
    bi = lm.filter("n = 2").select(F.col("context").alias("last"), F.col("tok").alias("next"), "c")
    x = prefixes.select("seq_id", F.element_at("toks", -1).alias("last"), F.array().cast("array<string>").alias("toks"))
    x = x.crossJoin(prefixes.sparkSession.range(samples).select(F.col("id").cast("int").alias("sample")))
    if mode == "greedy":
        best = bi.groupBy("last").agg(F.min_by("next", F.struct(-F.col("c"), F.col("next"))).alias("next"))
        for _ in range(length):
            x = x.join(best, "last", "left").select("seq_id", "sample", F.coalesce("next", "last").alias("last"), F.when(F.col("next").isNull(), F.col("toks")).otherwise(F.concat("toks", F.array("next"))).alias("toks"))
        return x.select("seq_id", "sample", "toks")
    for step in range(length):
        u = (F.pmod(F.xxhash64("seq_id", "sample", "next", F.lit(seed), F.lit(step)), F.lit(1 << 30)) + 1) / float((1 << 30) + 1)
        y = x.join(bi, "last", "left").withColumn("key", -F.log(u) / F.col("c"))
        x = y.groupBy("seq_id", "sample", "last", "toks").agg(F.min_by("next", F.struct("key", "next")).alias("next"))
        x = x.select("seq_id", "sample", F.coalesce("next", "last").alias("last"), F.when(F.col("next").isNull(), F.col("toks")).otherwise(F.concat("toks", F.array("next"))).alias("toks"))
    return x.select("seq_id", "sample", "toks")
