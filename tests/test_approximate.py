"""Compressions and indexes against the exact search; measures on small cases; the plan chooser."""

import numpy as np
from pyspark.sql import functions as F

from provspark import metrics
from provspark.functions import columns as C
from provspark.operators import compress, indexes
from provspark.operators.bank import Bank
from provspark.operators.neighbors import topk_exact, topk_streamed
from provspark.plans.chooser import plan_search

COLS = ["test_id", "layer", "t", "seq_id", "pos", "cosq", "rank"]


def corpus(spark):
    r = np.random.default_rng(0)
    words = [f"w{i}" for i in range(40)]
    return C.sequences(spark.createDataFrame([(i, " ".join(r.choice(words, 30))) for i in range(12)], "id long, text string"), "id")


def test_full_probe_and_full_rank_are_exact(spark):
    s = corpus(spark)
    bank = Bank(s, layers=(1,))
    rows = bank.rows().cache()
    tests = s.filter("seq_id < 2")
    exact = sorted(map(tuple, topk_exact(tests, bank, 4, 0.3).select(COLS).collect()))
    centres = indexes.fit_ivf(rows, 6, 3)
    index = indexes.build_index(bank, centres)
    assert sorted(map(tuple, indexes.search_index(index, tests, bank, 6, 4, 0.3).select(COLS).collect())) == exact
    assert sorted(map(tuple, indexes.search_index(index, tests, bank, 6, 4, 0.3, most=20).select(COLS).collect())) == exact
    assert sorted(map(tuple, topk_streamed(tests, bank, 4, 0.3).select(COLS).collect())) == exact
    assert sorted(map(tuple, topk_streamed(tests, bank, 4, 0.3, most=50).select(COLS).collect())) == exact
    few = set(map(tuple, indexes.search_index(index, tests, bank, 2, 4, 0.3).select("test_id", "t", "seq_id", "pos").collect()))
    assert few & {(e[0], e[2], e[3], e[4]) for e in exact}
    scored = indexes.scored_pairs(index, tests, bank, 6).first()
    assert scored["n_pairs"] == scored["all_pairs"] > indexes.scored_pairs(index, tests, bank, 2).first()["n_pairs"]
    pca = compress.fit_pca(rows, 32)
    assert np.allclose(pca.basis.T @ pca.basis, np.eye(32))
    turned = topk_exact(tests, Bank(s, layers=(1,), after=pca), 4, 0.3).select("test_id", "t", "seq_id", "pos").collect()
    assert len(set(map(tuple, turned)) & {(e[0], e[2], e[3], e[4]) for e in exact}) >= 0.95 * len(exact)
    lsh = {tuple(x) for x in indexes.topk_lsh(tests, bank, lambda w: indexes.random_planes(w, 4, 6), 6, 10**6, 0.3).select("test_id", "t", "seq_id", "pos", "cosq").collect()}
    every = {tuple(x) for x in topk_exact(tests, bank, 10**6, 0.3).select("test_id", "t", "seq_id", "pos", "cosq").collect()}
    assert lsh <= every and lsh


def test_codes_in_cells(spark):
    s = corpus(spark)
    bank = Bank(s, layers=(1,))
    tests = s.filter("seq_id < 2")
    m = np.array([r["f"] for r in bank.rows().select("f").collect()])
    lossless = compress.PQ(np.stack([np.unique(m[:, i * 2 : i * 2 + 2], axis=0)[:256] if len(np.unique(m[:, i * 2 : i * 2 + 2], axis=0)) >= 256 else np.resize(np.unique(m[:, i * 2 : i * 2 + 2], axis=0), (256, 2)) for i in range(16)]))
    index = indexes.build_index(bank, indexes.fit_ivf(bank.rows(), 6, 3), lossless)
    assert index.sizes().agg(F.sum("bytes") / F.sum("n")).first()[0] == 16
    exact = {(r["test_id"], r["t"], r["seq_id"], r["pos"]) for r in topk_exact(tests, bank, 4, 0.3).collect()}
    first = indexes.search_index(index, tests, bank, 6, 16, 0.2)
    got = {(r["test_id"], r["t"], r["seq_id"], r["pos"]) for r in indexes.refined(first, Bank(tests, layers=(1,)).rows(), bank.rows(), 4).collect()}
    assert len(got & exact) >= 0.9 * len(exact)


def test_pq_with_a_centroid_for_each_row_is_lossless():
    m = np.random.default_rng(1).normal(size=(50, 32))
    pq = compress.fit_pq(m, 16, 8, 2)
    assert np.allclose(pq(m), m)
    assert pq.encode(m).shape == (50, 16)


def test_alignment_undoes_a_turn(spark):
    r = np.random.default_rng(2)
    a = r.normal(size=(60, 8))
    turn = np.linalg.qr(r.normal(size=(8, 8)))[0]
    df = spark.createDataFrame([(x.tolist(), y.tolist()) for x, y in zip(a @ turn, a, strict=True)], "a array<double>, b array<double>")
    assert np.allclose(indexes.align_spaces(df), turn.T, atol=1e-8)


def test_measures(spark):
    s = spark.createDataFrame([(1, 0.9), (2, 0.8), (3, 0.8), (4, 0.1)], "test_id long, contam double")
    t = spark.createDataFrame([(1, True), (2, True), (3, False), (4, False)], "test_id long, leaked boolean")
    assert metrics.roc_auc(s, t).first()[0] == 3.5 / 4
    assert metrics.precision_at_k(s, t, 2).first()[0] == 1.0
    assert metrics.tpr_at_fpr(metrics.roc_curve(s, t), 0.0).first()[0] == 0.5
    assert metrics.roc_auc(s.withColumn("contam", -F.col("contam")), t).first()[0] == 0.5 / 4
    r = spark.createDataFrame([(1, 0.21, 0.12, 0.09)], "test_id long, before double, after double, delta double")
    assert round(metrics.delta_contam(r).first()["reduction_pct"], 1) == 42.9
    a = spark.createDataFrame([(1, 0, 4)], "test_id long, start int, end int")
    b = spark.createDataFrame([(1, 2, 6)], "test_id long, start int, end int")
    assert metrics.best_span_iou(a, b).first()[0] == 3 / 7


def test_chooser():
    assert plan_search(1000, 10**6, 32).search == "exact"
    assert plan_search(10**6, 10**9, 128).search == "ivf"
    assert plan_search(10**6, 25 * 10**12, 128).search == "ivfpq"
    assert plan_search(1000, 10**6, 32, attribution=False).k == 1
