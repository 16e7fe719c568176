"""Contaminated corpora made from the given tables, by rules that any engine can repeat. Every frame: (seq_id, toks)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provspark.functions import columns as C
from provspark.sources.tables import load


def planted(train: DataFrame, items: DataFrame, every: int = 7, at: int = 3) -> DataFrame:
    """train with items spliced in: the j-th item (by id) goes to the end of the j-th sequence whose id leaves `at` modulo `every`, and where these are fewer than the items, they
    are dealt out again from the first one. Items are few, so their order is one window."""
    from pyspark.sql import Window

    w = Window.orderBy("seq_id")
    hosts = train.filter(F.col("seq_id") % every == at).select("seq_id").orderBy("seq_id").limit(items.count()).withColumn("j", F.row_number().over(w) - 1)
    n = hosts.count()
    if not n and not items.isEmpty():
        raise ValueError("no sequence can take the items in")
    x = items.withColumn("i", F.row_number().over(w) - 1).select((F.col("i") % max(n, 1)).alias("j"), F.struct("i", "toks").alias("x"))
    x = x.groupBy("j").agg(F.flatten(F.transform(F.array_sort(F.collect_list("x")), lambda e: e["toks"])).alias("more"))
    pairs = hosts.join(x, "j").select("seq_id", "more")
    return train.join(F.broadcast(pairs), "seq_id", "left").select("seq_id", F.when(F.col("more").isNull(), F.col("toks")).otherwise(F.concat("toks", "more")).alias("toks"))


def paraphrased(items: DataFrame, grade: str, seed: int = 11) -> DataFrame:
    """Edited copies: drop30, drop50, drop70 (tokens left out), every2 and every3 (tokens replaced by others), frag8 and frag5 (the middle tokens only), shuffled."""
    keep = lambda share: F.filter(F.transform("toks", lambda t, i: F.when(C.draw(seed, "seq_id", i) < int(share * 65536), t)), lambda t: t.isNotNull())
    if grade.startswith("drop"):
        x = keep(1 - int(grade[4:]) / 100)
    elif grade.startswith("every"):
        n = int(grade[5:])
        x = F.transform("toks", lambda t, i: F.when(i % n == n - 1, F.concat(F.lit("x"), F.substring(F.md5(t), 1, 6))).otherwise(t))
    elif grade.startswith("frag"):
        n = int(grade[4:])
        x = F.slice("toks", F.greatest(F.lit(1), F.floor((F.size("toks") - n) / 2).cast("int") + 1), F.lit(n))
    elif grade == "shuffled":
        x = F.transform(F.array_sort(F.transform("toks", lambda t, i: F.struct(C.draw(seed, "seq_id", i).alias("d"), i.alias("i"), t.alias("t")))), lambda e: e["t"])
    else:
        x = F.col("toks")
    return items.select("seq_id", x.alias("toks"))


GRADES = ["verbatim", "drop30", "drop50", "drop70", "every3", "every2", "frag8", "frag5", "shuffled"]


def markup(spark, sf_dir) -> DataFrame:
    """Pages as token sequences, markup and all: the stand-in for code."""
    return C.sequences(load(spark, sf_dir, "pages").select("page_id", F.col("html").alias("text")), "page_id")


def arithmetic(spark, sf_dir) -> DataFrame:
    """Line items of every 50th order as worked sums."""
    x = load(spark, sf_dir, "lineitem").filter("l_orderkey % 50 = 0")
    text = F.concat_ws(" ", F.lit("let q equal"), F.col("l_quantity").cast("string"), F.lit("and p equal"), F.col("l_extendedprice").cast("string"), F.lit("less"), F.col("l_discount").cast("string"), F.lit("then the total is"), F.round(F.col("l_quantity") * F.col("l_extendedprice") * (1 - F.col("l_discount")), 2).cast("string"))
    return C.sequences(x.select((F.col("l_orderkey") * 10 + F.col("l_linenumber")).alias("k"), text.alias("text")), "k")


def captions(spark, sf_dir) -> DataFrame:
    """A page title for each vector: the stand-in for image captions."""
    pages = load(spark, sf_dir, "pages").select("page_id", C.page_title(F.col("html")).alias("text"))
    n = pages.count()
    vecs = load(spark, sf_dir, "embeddings").select("vec_id", (F.col("vec_id") % n).alias("page_id"))
    return C.sequences(vecs.join(pages, "page_id").select("vec_id", "text"), "vec_id")


def noisy_vectors(spark, sf_dir, every: int = 10) -> tuple[DataFrame, DataFrame]:
    """(vectors as sequences, near copies of every 10th as tests): each number moved by 1/1024 up or down, by hash."""
    e = load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("seq_id"), F.col("embedding").cast("array<double>").alias("toks"))
    near = F.transform("toks", lambda v, i: v + F.when(C.draw(3, "seq_id", i) < 32768, 1 / 1024).otherwise(-1 / 1024))
    return e, e.filter(F.col("seq_id") % every == 0).select("seq_id", near.alias("toks"))
