"""The method on hand-computed vectors, its invariants, and training by finite differences."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from provspark.functions import columns as C
from provspark.models.encoder import LexicalWindowEncoder, VectorColumnEncoder, encode_hidden, encode_hidden_sql
from provspark.models.head import Adam, Head, contrastive_loss, gradient, train_head
from provspark.operators import detox, scores
from provspark.operators.bank import Bank
from provspark.operators.neighbors import topk_exact, topk_join

TINY = [(1, [1.0, 0.0]), (2, [0.6, 0.8]), (3, [0.8, 0.6]), (4, [0.0, 1.0]), (5, [-1.0, 0.0]), (6, [0.0, 0.0])]


def vectors(spark, rows):
    return spark.createDataFrame(rows, "seq_id long, toks array<double>")


def test_worked_example(spark):
    bank = Bank(vectors(spark, TINY), VectorColumnEncoder(2), layers=(0,))
    nn = topk_exact(vectors(spark, [(10, [2.0, 0.0])]), bank, 9)
    got = [(r["seq_id"], r["cosq"]) for r in nn.orderBy("rank").collect()]
    assert got == [(1, 10**9), (3, 8 * 10**8), (2, 6 * 10**8), (4, 0), (5, -(10**9))]  # the zero vector has no cosine
    top2 = nn.filter("rank <= 2")
    assert scores.contamination(scores.token_scores(top2)).first()["contam"] == 1.0
    assert scores.token_scores(top2, "mean").first()["gamma"] == 9 * 10**8
    mass = scores.attribution_mass(scores.attribution(top2))
    assert {r["seq_id"]: r["mass"] for r in mass.collect()} == {1: 10**9, 3: 8 * 10**8}
    assert {r["seq_id"] for r in detox.culprits(mass, threshold=8.5e8).collect()} == {1}
    gone = detox.each_tokens_nearest(nn, 2)
    assert scores.token_scores(detox.without(nn, gone)).first()["gamma"] == 6 * 10**8


def test_empty_bank_has_no_score(spark):
    bank = Bank(vectors(spark, []), VectorColumnEncoder(2), layers=(0,))
    assert topk_exact(vectors(spark, [(10, [2.0, 0.0])]), bank, 3).count() == 0


def seqs(spark, rows):
    return C.sequences(spark.createDataFrame(rows, "id long, text string"), "id")


TEXTS = [(1, "the cat sat on the mat"), (2, "a dog ran by the cat sat on"), (3, None), (4, ""), (5, "One"), (6, "Été, ça va? Straße 42\nnew line")]


def test_encoder_forms_agree(spark):
    s = seqs(spark, TEXTS)
    flat = s.select("seq_id", F.posexplode("toks").alias("pos", "tok"))
    for layer in range(4):
        a = {(r[0], r[2]): r["h"] for r in encode_hidden(s, LexicalWindowEncoder("x"), [layer]).collect()}
        b = {(r[0], r[2]): r["h"] for r in encode_hidden_sql(flat, "x", layer).collect()}
        assert a == b and len(a) == 6 + 8 + 1 + 7


def test_search_forms_agree_and_order_does_not_matter(spark):
    s = seqs(spark, TEXTS)
    bank = Bank(s, head=Head.seeded(), layers=(1, 2))
    cols = ["test_id", "layer", "t", "seq_id", "pos", "cosq", "rank"]
    want = sorted(map(tuple, topk_join(bank.rows(), bank.rows(), 3).select(cols).collect()))
    assert sorted(map(tuple, topk_exact(s, bank, 3).select(cols).collect())) == want
    assert sorted(map(tuple, topk_exact(s, bank.over(s.repartition(5)), 3, most=4).select(cols).collect())) == want


def test_verbatim_copy_scores_one_and_removal_never_raises(spark):
    s = seqs(spark, TEXTS)
    q = seqs(spark, [(1, "cat sat on")])
    g = {r["t"]: r["gamma"] for r in scores.token_scores(topk_exact(q, Bank(s, layers=(0,)), 4)).collect()}
    assert set(g.values()) == {10**9}
    less = {r["t"]: r["gamma"] for r in scores.token_scores(topk_exact(q, Bank(s.filter("seq_id = 1"), layers=(1,)), 4)).collect()}
    more = {r["t"]: r["gamma"] for r in scores.token_scores(topk_exact(q, Bank(s, layers=(1,)), 4)).collect()}
    assert all(more[t] >= less[t] for t in more)


def test_spans(spark):
    g = spark.createDataFrame([(1, t, x) for t, x in enumerate([10**9, 10**9, 0, 10**9, 0, 0, 10**9])], "test_id long, t int, gamma long")
    assert [(r["start"], r["end"], r["n_hot"]) for r in scores.spans(g, 0.9, 1, 1).orderBy("start").collect()] == [(0, 3, 3), (6, 6, 1)]
    assert [(r["start"], r["end"]) for r in scores.spans(g, 0.9, 2).collect()] == [(0, 1)]


def test_loss_of_equal_cosines(spark):
    rows = [(0, i, i, [1.0, 0.0], [1.0, 0.0]) for i in range(4)]
    p = spark.createDataFrame(rows, "batch_id long, pair_id long, seq_id long, f array<double>, g array<double>")
    assert [round(r["loss"], 9) for r in contrastive_loss(p).collect()] == [round(np.log(3), 9)] * 4
    assert [round(r["loss"], 9) for r in contrastive_loss(p, include_positive=True).collect()] == [round(np.log(4), 9)] * 4


@pytest.mark.parametrize("positive", [False, True])
def test_gradient_by_differences(positive):
    r = np.random.default_rng(0)
    head = Head(r.normal(size=(3, 4)), r.normal(size=4), r.normal(size=(4, 2)), r.normal(size=2))
    h1, h2, seq = r.normal(size=(5, 3)), r.normal(size=(5, 3)), np.array([0, 0, 1, 2, 3])
    _, _, g = gradient(head, h1, h2, seq, 0.5, positive)
    for name in ("w1", "b1", "w2", "b2"):
        w = getattr(head, name)
        for at in np.ndindex(w.shape):
            old = w[at]
            w[at] = old + 1e-6
            up = gradient(head, h1, h2, seq, 0.5, positive)[0]
            w[at] = old - 1e-6
            down = gradient(head, h1, h2, seq, 0.5, positive)[0]
            w[at] = old
            assert abs((up - down) / 2e-6 - getattr(g, name)[at]) < 1e-4


def test_adam_first_step_and_training():
    one = Head(np.zeros((1, 1)), np.zeros(1), np.zeros((1, 1)), np.zeros(1))
    g = Head(np.full((1, 1), 2.0), np.zeros(1), np.full((1, 1), -3.0), np.zeros(1))
    s = Adam(0.1).step(one, g)
    assert round(float(s.w1[0, 0]), 6) == -0.1 and round(float(s.w2[0, 0]), 6) == 0.1
    r = np.random.default_rng(1)
    h = r.normal(size=(64, 8))
    a, la = train_head(h, h + 0.1 * r.normal(size=h.shape), np.arange(64), Head.random(8, 16, 8), lr=1e-2, batch=32, steps=40, include_positive=True)
    assert np.mean(la[-5:]) < np.mean(la[:5])


def test_every_item_is_planted(spark):
    from provspark.plans import fixtures

    train = spark.createDataFrame([(i, [f"d{i}"]) for i in range(14)], "seq_id long, toks array<string>")
    items = spark.createDataFrame([(i, [f"a{i}", f"b{i}"]) for i in range(5)], "seq_id long, toks array<string>")
    got = {r[0]: r[1] for r in fixtures.planted(train, items).collect()}
    assert len(got) == 14 and got[3] == ["d3", "a0", "b0", "a2", "b2", "a4", "b4"] and got[10] == ["d10", "a1", "b1", "a3", "b3"] and got[4] == ["d4"]


def test_scores_count_tokens_without_a_near_neighbour(spark):
    from provspark.operators.bank import Bank
    from provspark.plans import workloads

    schema = "seq_id long, toks array<string>"
    bank = Bank(spark.createDataFrame([(1, ["alpha"])], schema), layers=workloads.LAYERS)
    tests = spark.createDataFrame([(1, ["alpha"]), (2, [f"other{i}" for i in range(20)])], schema)
    got = {r["test_id"]: (r["n_tok"], r["contam"]) for r in workloads.full(tests, bank).collect()}
    assert got[1] == (1, 1.0) and got[2][0] == 20 and got[2][1] < 0.5


def test_training_draws_from_whole_texts(spark):
    from provspark.models import head

    class Numbers:
        def batches(self, column, layers):
            bounds = np.append(0, np.cumsum([len(x) for x in column]))
            yield layers[0], bounds, np.array([[int(t)] for x in column.to_pylist() for t in x])

    seqs = spark.createDataFrame([(i, [str(t) for t in range(2000)]) for i in range(40)], "seq_id long, toks array<string>")
    h1, h2, seq = head.training_pairs(seqs, Numbers(), 1, 0.0, 0, 40)
    assert (h1 == h2).all() and len(seq) == 40 and (h1 >= 256).sum() > 20


def test_a_saved_head_is_the_same(tmp_path):
    head = Head.random(8, 16, 4, seed=3)
    r = np.random.default_rng(0)
    h1, seq = r.normal(size=(40, 8)), np.arange(40) // 2
    trained, losses = train_head(h1, h1 + r.normal(0, 0.1, (40, 8)), seq, head, batch=40, steps=30, lr=1e-2, include_positive=True)
    assert losses[-1] < losses[0]
    trained.save(str(tmp_path / "head.npz"))
    again = Head.load(str(tmp_path / "head.npz"))
    assert np.array_equal(trained(h1), again(h1))


def test_score_is_over_all_tokens(spark):
    """A token without a near entry lowers the score; it doesn't drop out."""
    bank = Bank(vectors(spark, [(1, [1.0, 0.0])]), VectorColumnEncoder(2), layers=(0,))
    lists = topk_exact(vectors(spark, [(10, [1.0, 0.0]), (11, [0.0, 1.0])]), bank, 1, 0.5)
    sizes = spark.createDataFrame([(10, 1), (11, 1), (12, 0)], "test_id long, n_tok long")
    assert {r["test_id"]: r["contam"] for r in scores.contamination(scores.token_scores(lists), sizes).collect()} == {10: 1.0, 11: 0.0, 12: 0.0}
    four = spark.createDataFrame([(10, 4)], "test_id long, n_tok long")
    assert scores.contamination(scores.token_scores(lists), four).first()["contam"] == 0.25
