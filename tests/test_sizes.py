"""Tables without tests, and batches of many long sequences."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from provspark import metrics
from provspark.models import ngram
from provspark.models.encoder import LexicalWindowEncoder, encode_hidden
from provspark.operators.bank import Bank
from provspark.operators.neighbors import topk_exact
from provspark.plans.workloads import summary
from provspark.twins import twin
from test_twins import TABLES, compare


@pytest.mark.parametrize("rows, p_at_10, auc", [([], 0.0, None), ([(1, True, 0.5)], 0.1, None), ([(1, False, 0.5)], 0.0, None), ([(1, True, 0.5), (2, False, 0.5)], 0.1, 0.5)])
def test_summary_without_leaked_or_clean_tests(spark, rows, p_at_10, auc):
    truth = spark.createDataFrame([r[:2] for r in rows], "test_id long, leaked boolean")
    scored = spark.createDataFrame([(r[0], r[2]) for r in rows], "test_id long, contam double")
    got = summary("x", scored, truth).collect()
    assert [(r["p_at_10"], r["auc"]) for r in got] == [(p_at_10, auc)]
    assert metrics.roc_curve(scored, truth).count() == len({r[2] for r in rows})


@pytest.mark.parametrize("name", ["w01_synthetic", "w03_code", "w11_layers"])
def test_workloads_where_every_item_is_leaked(spark, sf, tmp_path, name):
    """As at 0.1 GB: no clean item is left to plant."""
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
        if t != "benchmark":
            (tmp_path / f"{t}.parquet").symlink_to(f"{sf}/{t}.parquet")
    leaked = twin("select * from benchmark where item_id in (select test_id from truth_pairs)")
    con.execute(f"copy ({leaked}) to '{tmp_path}/benchmark.parquet' (format parquet)")
    compare(spark, str(tmp_path), name, entry.queries()[name], entry.oracle_sql()[name])


def test_tasks_encode_a_bounded_number_of_tokens(spark):
    """One Arrow batch of many long sequences is encoded in pieces, with the same rows and the same neighbours."""

    class Watched(LexicalWindowEncoder):
        def batches(self, lists, layers):
            assert len(lists.flatten()) <= 70_000
            yield from super().batches(lists, layers)

    seqs = spark.range(40).repartition(1).selectExpr("id as seq_id", "if(id = 7, array(), transform(sequence(1, if(id = 8, 70000, 5000)), i -> concat('w', i % 1000 + id))) as toks")
    bank = Bank(seqs, Watched())
    rows = bank.rows().groupBy("seq_id").agg(F.count(F.lit(1)).alias("n"), F.max("pos").alias("last"))
    assert {tuple(r) for r in rows.collect()} == {(i, n, n - 1) for i in range(40) if i != 7 for n in [70_000 if i == 8 else 5000]}
    one = topk_exact(seqs.filter("seq_id = 3").select("seq_id", F.slice("toks", 1, 4).alias("toks")), bank, 3)
    assert {(r["t"], r["cosq"], r["seq_id"], r["pos"]) for r in one.filter("rank = 1 and t in (1, 2)").collect()} == {(1, 10**9, 0, 4), (2, 10**9, 0, 5)}
    assert encode_hidden(seqs, Watched(), [1]).count() == 38 * 5000 + 70_000


def test_a_language_model_holds_what_is_asked(spark):
    """Scores by the counts that they need are those by all counts; of the other contexts nothing is kept."""
    seqs = lambda rows: spark.createDataFrame(list(enumerate(rows)), "seq_id long, toks array<string>")
    toks = lambda x: x.select("seq_id", F.posexplode("toks").alias("pos", "tok"))
    train = seqs([["a", "b", "c", "a", "b", "d"], ["x", "y", "z"], [], ["b"]])
    asked = seqs([["a", "b", "d", "q"], ["b"], []])
    lm, every = ngram.fit_asked(train, [asked], 3), ngram.fit(toks(train), 3)
    by = lambda m: sorted(map(tuple, ngram.score(toks(asked), m, 3).collect()))
    assert by(lm) == by(every) and len(by(lm)) == 5
    kept = {tuple(r)[:3]: r["c"] for r in lm.collect()}
    assert kept == {(1, "", "a"): 2, (1, "", "b"): 3, (1, "", "d"): 1, (1, "", None): 4, (2, "a", "b"): 2, (2, "b", "d"): 1, (2, "b", None): 1, (3, "a b", "d"): 1, (3, "a b", None): 1}


@pytest.mark.parametrize("name", ["base_likelihood_shift", "topk_exact", "ivf_full_probe", "bank_dedup"])
def test_twins_of_bounded_tasks(spark, sf, name):
    compare(spark, sf, name, entry.queries()[name], entry.oracle_sql()[name])


def test_recursion_reads_a_table(spark, sf):
    name = "sql_recursive"
    compare(spark, sf, name, entry.queries()[name], entry.oracle_sql()[name])
    df = entry.queries()[name](spark, sf)
    assert df.agg(F.max("total")).first()[0] == spark.read.parquet(f"{sf}/lineitem.parquet").count() and df.count() == 50


@pytest.mark.parametrize("k, min_cos", [(3, -1.0), (40, 0.3), (1, 0.9)])
def test_a_search_compares_what_can_be_near_only(spark, monkeypatch, k, min_cos):
    """The search by middle tokens finds what a comparison of all pairs does, by far fewer, with and without rounds before it."""
    from provspark.operators import neighbors, windows

    class Plain(LexicalWindowEncoder):
        """Not known to be sums of windows, so compared with all."""

    words = F.expr("transform(sequence(1, 30 + id % 7 * 40), i -> concat('w', pmod(xxhash64(id, i), if(i % 3 = 0, 5, 60))))")
    seqs = spark.range(150).repartition(3).select(F.col("id").alias("seq_id"), F.when(F.col("id") % 50 != 1, words).otherwise(F.array()).alias("toks"))
    asked = seqs.filter("seq_id < 4").select("seq_id", F.slice("toks", 3, 25).alias("toks"))
    monkeypatch.setattr(windows, "FEW", 3)
    cols = ["test_id", "layer", "t", "seq_id", "pos", "cosq", "rank"]
    rows = lambda x: sorted(map(tuple, x.select(cols).collect()))
    layers = (0, 1, 3)
    want = rows(topk_exact(asked, Bank(seqs, Plain(), layers=layers), k, min_cos))
    assert len(want) > 100
    for large in (1 << 60, 0):
        monkeypatch.setattr(windows, "LARGE", large)
        assert rows(topk_exact(asked, Bank(seqs, layers=layers), k, min_cos)) == want
    streamed = [rows(neighbors.topk_streamed(seqs, Bank(asked, e, layers=layers), k, min_cos)) for e in (Plain(), LexicalWindowEncoder())]
    assert streamed[0] == streamed[1]
    # in this process: how many pairs are compared
    bank = Bank(None)
    q = neighbors.pack(bank, asked)[0][1]
    batch = seqs.toArrow().combine_chunks().to_batches()[0]
    chunk = next(windows.chunks([batch], bank.maker))
    floors = np.full(len(q.d2), 0.9, np.float32)
    by_query = (q.distinct / np.sqrt(q.d2)[:, None]).astype(np.float32)
    monkeypatch.setattr(windows, "LEAST", 16)
    pairs = sum(len(at) * (len(q.d2) if only is None else len(only)) for at, _, only in chunk.blocks(1, by_query, lambda: floors))
    assert 0 < pairs < 0.5 * len(chunk.places) * len(q.d2)
