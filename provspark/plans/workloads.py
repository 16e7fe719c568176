"""The experiments on the given tables. Each returns a summary row for each method, variant or setting; accuracy is that of the stand-in encoder, not of a language model."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provspark import baselines, metrics
from provspark.core import MIN_COS, K, mass, near, nn, pairs, query, tests, toks, train, truth
from provspark.functions import columns as C
from provspark.models import ngram
from provspark.models.encoder import LexicalWindowEncoder, VectorColumnEncoder, encode_hidden
from provspark.models.head import Head, separation, train_head, training_pairs
from provspark.operators import compress, detox, indexes, scores
from provspark.operators.bank import Bank
from provspark.operators.neighbors import pack, ranked, topk_exact, topk_rows, topk_streamed
from provspark.plans import fixtures
from provspark.plans.chooser import plan_search
from provspark.sources.tables import load, stored
from provspark.twins import summary_of

#: The full method's layers; its score joins the layers' scores by their mean.
LAYERS = (1, 2, 3)


def full(tests_: DataFrame, bank: Bank, k: int = 1, min_cos: float = -1.0) -> DataFrame:
    """(test_id, n_tok, contam) by all layers. The score is the best cosine, so one neighbour is enough; as it is the mean over all tokens and layers, no cosine is too low to count."""
    return scored(tests_, topk_exact(tests_, bank, k, min_cos), fuse="mean")


def scored(tests_: DataFrame, lists: DataFrame, **how) -> DataFrame:
    """(test_id, n_tok, contam) of neighbour lists, over all tokens of the tests."""
    return scores.contamination(scores.token_scores(lists, **how), scores.lengths(tests_))


def summary(name: str, scored: DataFrame, truth_: DataFrame) -> DataFrame:
    """One row: name, p_at_10, auc, contam, contam_leaked, contam_clean. A test that nothing matches has score 0."""
    x = stored(truth_.join(scored.select("test_id", "contam"), "test_id", "left").select("test_id", "leaked", F.coalesce("contam", F.lit(0.0)).alias("contam")), "summary")
    s, t = x.select("test_id", "contam"), x.select("test_id", "leaked")
    m = x.agg(F.avg("contam").alias("contam"), F.avg(F.when(F.col("leaked"), F.col("contam"))).alias("contam_leaked"), F.avg(F.when(~F.col("leaked"), F.col("contam"))).alias("contam_clean"))
    one = metrics.precision_at_k(s, t).withColumnRenamed("p_at_k", "p_at_10").crossJoin(metrics.roc_auc(s, t)).crossJoin(m)
    return one.select(F.lit(name).alias("name"), *(F.round(c, 6).alias(c) for c in ("p_at_10", "auc", "contam", "contam_leaked", "contam_clean")))


def union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def split(s, d):
    """Clean items (none of their 13-token runs is in the corpus), the even half to plant and the odd half as controls: (planted, controls, truth)."""
    leaked = pairs(s, d).select(F.col("test_id").alias("seq_id")).distinct()
    clean = stored(tests(s, d).join(leaked, "seq_id", "left_anti"), "clean")
    even = F.col("seq_id") % 2 == 0
    return clean.filter(even), clean.filter(~even), clean.select(F.col("seq_id").alias("test_id"), even.alias("leaked"))


def all_methods(tests_: DataFrame, corpus: DataFrame, truth_: DataFrame, layers=LAYERS) -> DataFrame:
    bank = Bank(corpus, layers=layers)
    return union([
        summary("fingerprints, all layers", full(tests_, bank), truth_),
        summary("output peakedness", baselines.output_peakedness(tests_, corpus), truth_),
        summary("likelihood shift", baselines.likelihood_shift(tests_, corpus), truth_),
        summary("latent k-NN, pooled", baselines.latent_knn(tests_, bank, 3, 5, mode="sequence"), truth_),
        summary("latent k-NN, tokens", baselines.latent_knn(tests_, bank, 3, 5), truth_),
        summary("prompt extraction", baselines.prompt_extraction(tests_, corpus), truth_),
        summary("single-layer fingerprint", baselines.layer_fingerprint(tests_, bank, 2, 5), truth_),
        summary("shingle overlap", baselines.shingle_overlap(tests_, corpus), truth_),
        summary("chance", baselines.chance(tests_), truth_),
    ])


def _timed(make):
    began = time.time()
    out = make()
    return out, round(time.time() - began, 2)


@query("w01_synthetic", summary_of("verbatim", "w1_contam_all", "clean_truth"))
def _(s, d):
    """Half of the clean items planted verbatim."""
    plant, control, t = split(s, d)
    return summary("verbatim", full(plant.unionByName(control), Bank(fixtures.planted(train(s, d), plant), layers=LAYERS)), t)


@query("w02_natural")
def _(s, d):
    """The leaks that the corpus has, then planted paraphrases by grade."""
    plant, control, t = split(s, d)
    both, out = plant.unionByName(control), [summary("as found", full(tests(s, d), Bank(train(s, d), layers=LAYERS)), truth(s, d))]
    for grade in fixtures.GRADES[1:]:
        out.append(summary(grade, full(both, Bank(fixtures.planted(train(s, d), fixtures.paraphrased(plant, grade)), layers=LAYERS)), t))
    return union(out)


@query("w03_code", summary_of("markup", "w3_contam_all", "clean_truth"))
def _(s, d):
    plant, control, t = split(s, d)
    return summary("markup", full(plant.unionByName(control), Bank(fixtures.planted(fixtures.markup(s, d), plant), layers=LAYERS)), t)


@query("w04_math")
def _(s, d):
    items = fixtures.arithmetic(s, d)
    even = F.floor(F.col("seq_id") / 10) % 100 == 0
    return summary("arithmetic", full(items, Bank(fixtures.planted(train(s, d), items.filter(even)), layers=LAYERS)), items.select(F.col("seq_id").alias("test_id"), even.alias("leaked")))


@query("w05_captions")
def _(s, d):
    caps = fixtures.captions(s, d).filter(F.size("toks") > 0)
    distinct = stored(caps.groupBy("toks").agg(F.min("seq_id").alias("seq_id")).select("seq_id", "toks"), "captions")
    even = F.col("seq_id") % 2 == 0
    text = summary("captions", full(distinct, Bank(distinct.filter(even), layers=LAYERS)), distinct.select(F.col("seq_id").alias("test_id"), even.alias("leaked")))
    vectors, near = fixtures.noisy_vectors(s, d)
    other = near.select((-F.col("seq_id") - 1).alias("seq_id"), F.reverse("toks").alias("toks"))
    both = near.unionByName(other)
    bank = Bank(vectors, VectorColumnEncoder(64), layers=(0,))
    return text.unionByName(summary("vectors", scores.contamination(scores.token_scores(topk_exact(both, bank, 1))), both.select(F.col("seq_id").alias("test_id"), (F.col("seq_id") >= 0).alias("leaked"))))


@query("w06_detection")
def _(s, d):
    """All methods on planted paraphrases (half of the tokens dropped)."""
    plant, control, t = split(s, d)
    return all_methods(plant.unionByName(control), stored(fixtures.planted(train(s, d), fixtures.paraphrased(plant, "drop50")), "corpus"), t)


def _flagged(layers: tuple[int, ...]) -> str:
    """Tokens of documents whose best cosines with the benchmark's, over layers, have a mean of 0.9."""
    each = " union all ".join(f"select * from flip{i}" for i in layers)
    return f"select seq as test_id, pos as t from ({each}) g group by all having sum(g) >= {900_000_000 * len(layers)}"


def _located(name: str, layers: tuple[int, ...]) -> str:
    return f"select '{name}' as name, round(2 * sum(hit) / (sum(f) + sum(l)), 6) as f1, round(avg(hit / n), 6) as iou from (select x, count(*) as n, count(f) as f, count(l) as l, count(*) filter (f is not null and l is not null) as hit from (select coalesce(f.test_id, l.test_id) as x, f.t as f, l.t as l from ({_flagged(layers)}) f full join true_tokens l on f.test_id = l.test_id and f.t = l.t) group by x)"


_LOCATED = {"fingerprints, all layers": (1, 2, 3), "final layer": (3,), "single layer": (2,)}


@query("w07_localisation", " union all ".join(_located(n, i) for n, i in _LOCATED.items()))
def _(s, d):
    """Which tokens of documents come from the benchmark: F1 and overlap by method, documents being the tests."""
    from provspark.core import flipped_truth

    true, out = stored(flipped_truth(s, d), "true"), []
    for name, layers in _LOCATED.items():
        theta = 0.9
        # a mean of theta over n layers needs 1 - n (1 - theta) of each, so a search with that floor finds all tokens that are flagged
        found = topk_streamed(train(s, d), Bank(tests(s, d), layers=layers), 1, round(1 - len(layers) * (1 - theta), 9))
        total = found.groupBy("test_id", "t").agg(F.sum("cosq").alias("g"))
        flags = stored(total.filter(F.col("g") >= int(round(theta * C.UNIT * len(layers)))).select("test_id", "t"), "flags")
        out.append(metrics.token_f1(flags, true).crossJoin(metrics.span_iou(flags, true)).select(F.lit(name).alias("name"), F.round("f1", 6).alias("f1"), F.round("iou", 6).alias("iou")))
    return union(out)


def _retrieved(name: str, layers: tuple[int, ...]) -> str:
    lists = " union all ".join(f"select * from top5_{i}" for i in layers)
    top = f"select test_id, seq_id, row_number() over (partition by test_id order by sum(cosq) desc, seq_id) as r from ({lists}) x group by test_id, seq_id qualify r <= 5"
    hits = f"select test_id, count(*) as hits from ({top}) y where (test_id, seq_id) in (select test_id, seq_id from truth_pairs) group by test_id"
    p = f"select avg(coalesce(hits, 0) / least(5, n)) from (select test_id, count(*) as n from truth_pairs group by test_id) e left join ({hits}) h using (test_id)"
    return f"select '{name}' as name, round(({p}), 6) as p_at_5, (select round(sum(cosq)::bigint / count(*) / 1e9, 6) from ({lists}) z) as cosine"


@query("w08_retrieval", " union all ".join(_retrieved(n, i) for n, i in _LOCATED.items()))
def _(s, d):
    out = []
    for name, layers in _LOCATED.items():
        found = stored(topk_exact(tests(s, d), Bank(train(s, d), layers=layers), 5), "found")
        per = found.groupBy("test_id", "seq_id").agg(F.sum("cosq").alias("s"))
        out.append(metrics.retrieval_precision(per, pairs(s, d), 5, "min(k,rel)").crossJoin(metrics.retrieval_cosine(found, 5)).select(F.lit(name).alias("name"), F.round("p_at_k", 6).alias("p_at_5"), F.round("cosine", 6).alias("cosine")))
    return union(out)


def detoxed(tests_, corpus, encoder, top_n, control=None, layers=(2,)):
    """One row of a cleaning report: the top_n culprits go."""
    bank = Bank(corpus, encoder, layers=layers)
    before = stored(topk_exact(tests_, bank, K), "before")
    m = scores.attribution_mass(scores.attribution(near(before)))
    removed = stored(detox.culprits(m, top_n=top_n), "removed")
    after = stored(detox.rescore_sequences(tests_, bank, before, removed, K), "after")
    change = metrics.delta_contam(detox.report(scored(tests_, before), scored(tests_, after)))
    x = change.crossJoin(metrics.delta_attr(m, scores.attribution_mass(scores.attribution(near(after))), removed).select("delta_attr"))
    if control is not None:
        mean = lambda c, n: ngram.perplexity(ngram.score(toks(control), stored(ngram.fit(toks(c), 3), "lm"), 3)).agg(F.exp(F.sum(F.col("n_tok") * F.log("ppl")) / F.sum("n_tok")).alias(n))
        clean = detox.clean_corpus(corpus, removed, "seq_id")
        x = x.crossJoin(mean(corpus, "p0")).crossJoin(mean(clean, "p1")).withColumn("delta_ppl", F.col("p1") - F.col("p0")).drop("p0", "p1")
    return x.select(*(F.round(c, 6).alias(c) for c in x.columns))


@query("w09_detox")
def _(s, d):
    """Two encoders by two settings, with two test sets: items, and their first 16 tokens; perplexity on conversations."""
    from provspark.core import control

    plant, _, _ = split(s, d)
    n, out = plant.count(), []
    sets = {"long": plant, "short": plant.select("seq_id", F.slice("toks", 1, 16).alias("toks"))}
    for enc_name, enc in (("A", LexicalWindowEncoder()), ("B", LexicalWindowEncoder("b", {2: (3, 2, 1)}))):
        for setting, grade in (("synthetic", "verbatim"), ("natural", "drop50")):
            for form, items in sets.items():
                corpus = stored(fixtures.planted(train(s, d), fixtures.paraphrased(items, grade)), "corpus")
                out.append(detoxed(items, corpus, enc, n, control(s, d)).select(F.lit(f"encoder {enc_name}, {setting}, {form}").alias("name"), "*"))
    return union(out)


@query("w10_fingerprint_removal")
def _(s, d):
    """Five scenarios, each query's tokens losing their nearest entries."""
    plant, _, _ = split(s, d)
    caps = fixtures.captions(s, d).filter(F.size("toks") > 0)
    sums = fixtures.arithmetic(s, d)
    scenes = {
        "verbatim": (plant, fixtures.planted(train(s, d), plant)), "paraphrase": (plant, fixtures.planted(train(s, d), fixtures.paraphrased(plant, "drop50"))), "code": (plant, fixtures.planted(fixtures.markup(s, d), plant)),
        "arithmetic": (sums, fixtures.planted(train(s, d), sums)), "captions": (caps, caps),
    }
    out = []
    for name, (t, corpus) in scenes.items():
        bank = Bank(corpus, layers=(2,))
        before = stored(topk_exact(t, bank, K), "before")
        after = detox.rescore_fingerprints(t, bank, before, stored(detox.each_tokens_nearest(before, 4, "query"), "gone"), K)
        change = metrics.delta_contam(detox.report(scored(t, before), scored(t, after)))
        out.append(change.select(F.lit(name).alias("name"), *(F.round(c, 6).alias(c) for c in change.columns)))
    return union(out)


@query("w11_ablation")
def _(s, d):
    """Components one at a time, on paraphrases with every other token replaced: heads are fitted on documents only."""
    plant, control, t = split(s, d)
    both = stored(plant.unionByName(control), "both")
    corpus = stored(fixtures.planted(train(s, d), fixtures.paraphrased(plant, "every2")), "corpus")
    h1, h2, seq = training_pairs(train(s, d), LexicalWindowEncoder(), 2, 0.3, 5, 512)
    first = Head.random(seed=1)
    printed = train_head(h1, h2, seq, first, lr=1e-4, batch=256, steps=200)[0]
    heads = {"trained head": train_head(h1, h2, seq, first, lr=1e-3, batch=128, steps=200, include_positive=True)[0], "trained head, negatives only and a tenth of the rate": printed, "untrained head": first, "no head": Head.identity(), "seeded head": Head.seeded()}
    out = [summary(f"all layers, {name}", full(both, Bank(corpus, head=h, layers=LAYERS)), t) for name, h in heads.items()]
    out += [summary(f"layer {i} only, no head", full(both, Bank(corpus, layers=(i,))), t) for i in (1, 2, 3)]
    return union(out)


@query("w11_layers", " union all ".join(summary_of(n, f"w11_contam_{p}", "clean_truth") for n, p in (("all layers, no head", "all"), ("layer 1 only, no head", "best1"), ("layer 2 only, no head", "best2"), ("layer 3 only, no head", "best3"))))
def _(s, d):
    """The part of the ablation without any head: all layers, and each alone."""
    plant, control, t = split(s, d)
    both = stored(plant.unionByName(control), "both")
    corpus = stored(fixtures.planted(train(s, d), fixtures.paraphrased(plant, "every2")), "corpus")
    return union([summary("all layers, no head", full(both, Bank(corpus, layers=LAYERS)), t)] + [summary(f"layer {i} only, no head", full(both, Bank(corpus, layers=(i,))), t) for i in LAYERS])


@query("w12_compression")
def _(s, d):
    """Each compression and index over the whole bank of layer 2 through the seeded head (128 numbers): bytes of a fingerprint as stored, recall of the 10 nearest, detection and localisation (and so
    what compression loses of them), seconds to build and to search, and the share of all cosines that a search computes."""
    head = Head.seeded()
    bank = Bank(train(s, d), head=head, layers=(2,))
    q = tests(s, d)
    rows = stored(bank.rows(), "rows")
    data = compress.sample(rows, 8000)
    true = stored(baselines.shared_shingles(q, train(s, d), 13).select("test_id", F.explode(F.sequence(F.col("t"), F.col("t") + 12)).alias("t")).distinct(), "true")
    leaked = stored(truth(s, d), "truth")
    pq, centres = compress.fit_pq(data, iters=5), indexes.fit_ivf(rows, 256, 5)
    exact, took = _timed(lambda: stored(topk_exact(q, bank, 10), "exact"))
    out = []

    def measure(name, lists, build, search, size=None, share=1.0):
        g = scores.token_scores(lists.filter("rank <= 10"))
        flags = g.filter(F.col("gamma") >= int(0.9 * C.UNIT)).select("test_id", "t")
        x = metrics.neighbour_recall(exact, lists, 10).crossJoin(metrics.precision_at_k(c := scores.contamination(g, scores.lengths(q)), leaked)).crossJoin(metrics.roc_auc(c, leaked)).crossJoin(metrics.token_f1(flags, true))
        cells = [F.lit(v).cast(t).alias(n) for v, t, n in ((size, "double", "bytes_each"), (build, "double", "build_s"), (search, "double", "search_s"), (share, "double", "share_scored"))]
        out.append(stored(x.select(F.lit(name).alias("name"), *(F.round(v, 6).alias(n) for v, n in (("recall", "recall"), ("p_at_k", "p_at_10"), ("auc", "auc"), ("f1", "f1"))), *cells), "row"))

    def indexed(name, made, asked, centres, codes=None, probes=(1,), refine=0):
        index, build = _timed(lambda: indexes.build_index(made, centres, codes))
        n, size = index.sizes().agg(F.sum("n"), F.sum("bytes")).first()
        for p in probes:
            lists, search = _timed(lambda p=p: stored(indexes.search_index(index, q, asked, p, 10 * max(1, refine)), "lists"))
            pairs_ = indexes.scored_pairs(index, q, asked, p).first()
            if refine:
                lists, more = _timed(lambda lists=lists: stored(indexes.refined(lists, Bank(q, head=head, layers=(2,)).rows(), rows, 10), "lists"))
                search += more
            measure(name.format(p), lists, build, round(search, 2), size / n, pairs_["n_pairs"] / pairs_["all_pairs"])

    one = np.ones((1, 128)) / 128**0.5
    measure("exact", exact, None, took)
    for dims in (64, 32):
        small = Bank(train(s, d), head=head, layers=(2,), after=compress.fit_pca(rows, dims))
        indexed(f"PCA {dims}", small, small, np.ones((1, dims)) / dims**0.5)
    indexed("PQ 16 x 8, asymmetric", bank, bank, one, pq)
    indexed("PQ 16 x 8, symmetric", bank, Bank(bank.seqs, head=head, layers=(2,), after=pq), one, pq)
    indexed("IVF {} of 256", bank, bank, centres, probes=(4, 16))
    indexed("IVF-PQ {} of 256", bank, bank, centres, pq, (16,))
    indexed("IVF-PQ {} of 256, refined", bank, bank, centres, pq, (16,), 4)
    lsh, took = _timed(lambda: stored(indexes.topk_lsh(q, bank, lambda w: indexes.random_planes(w, 12, 12), 12, 10), "lists"))
    measure("LSH 12 x 12", lsh, None, took, share=None)
    return union(out)


def index_latency(s, d, layer: int = 1, nlist: int = 1024, nprobe: int = 8, k: int = K) -> dict[str, float]:
    """The benchmark's tokens against all documents' fingerprints: entries, queries, seconds to fit cells and build the index, and seconds of the second search (the first starts the workers)."""
    bank, q = Bank(train(s, d), layers=(layer,)), tests(s, d)
    some = Bank(train(s, d).filter(F.pmod(F.xxhash64("seq_id"), F.lit(20)) == 0), layers=(layer,)).rows()
    index, build = _timed(lambda: indexes.build_index(bank, indexes.fit_ivf(some, nlist, 5)))
    for _ in range(2):
        _, took = _timed(lambda: indexes.search_index(index, q, bank, nprobe, k).write.format("noop").mode("overwrite").save())
    n_q = toks(q).count()
    return {"entries": index.sizes().agg(F.sum("n")).first()[0], "queries": n_q, "build_s": build, "search_s": took, "ms_512": 1000 * took / n_q * 512}


@query("w13_scale")
def _(s, d):
    """The corpus once, twice and four times over: entries, seconds to encode and search, milliseconds for 512 query tokens; the same with an index of cells over the corpus, and its building; and what the
    chooser says of 1M and 25e12 entries."""
    out = []
    n_q = toks(tests(s, d)).count()
    for times in (1, 2, 4):
        big = train(s, d).crossJoin(s.range(times)).select((F.col("seq_id") * times + F.col("id")).alias("seq_id"), "toks")
        entries = toks(big).count()
        _, took = _timed(lambda big=big: topk_exact(tests(s, d), Bank(big, layers=(1,)), K).write.format("noop").mode("overwrite").save())
        out.append((f"x{times}, exact", entries, n_q, None, took, 1000 * took / n_q * 512, plan_search(n_q, entries, 32).explain()))
    x = index_latency(s, d)
    out.append(("x1, 8 of 1024 cells", x["entries"], x["queries"], x["build_s"], x["search_s"], x["ms_512"], None))
    out += [(f"{e:.0e} entries", int(e), 10**6, None, None, None, plan_search(10**6, int(e), 128).explain()) for e in (1e6, 6e8, 25e12)]
    return s.createDataFrame(out, "name string, entries long, queries long, build_s double, seconds double, ms_512 double, plan string")


@query("w14_cross_domain")
def _(s, d):
    """A head fitted on English documents, used on the others and on conversations."""
    from provspark.core import control as turns

    docs = load(s, d, "documents").select(F.col("doc_id").alias("seq_id"), "lang")
    english = train(s, d).join(docs.filter("lang = 'en'"), "seq_id", "left_semi")
    others = train(s, d).join(docs.filter("lang <> 'en'"), "seq_id", "left_semi")
    plant, control, t = split(s, d)
    head = train_head(*training_pairs(english, LexicalWindowEncoder(), 2, 0.3, 5, 512), Head.random(seed=1), lr=1e-3, batch=128, steps=200, include_positive=True)[0]
    both, out = plant.unionByName(control), []
    for name, corpus in (("fitted on en, tested on others", others), ("fitted on en, tested on conversations", turns(s, d))):
        out.append(summary(name, full(both, Bank(fixtures.planted(corpus, fixtures.paraphrased(plant, "drop50")), head=head, layers=LAYERS)), t))
    return union(out)


class Aligned:
    """An encoder whose states are turned into another's space."""

    def __init__(self, encoder, turn: np.ndarray):
        self.encoder, self.turn = encoder, turn

    def batches(self, lists, layers):
        for layer, bounds, m in self.encoder.batches(lists, layers):
            yield layer, bounds, m @ self.turn


@query("w15_cross_model")
def _(s, d):
    """Bank by encoder A, queries by encoder B, with and without a linear alignment, which is fitted on documents that take no part otherwise. B is a turned and disturbed A; or one of other token
    vectors (another salt), whose space no linear map turns into A's."""
    plant, control, t = split(s, d)
    both = stored(plant.unionByName(control), "both")
    corpus = stored(fixtures.planted(train(s, d).filter("seq_id % 7 <> 1"), plant), "corpus")
    anchors = stored(train(s, d).filter("seq_id % 49 = 1"), "anchors")
    a = LexicalWindowEncoder()
    turn = np.linalg.qr(np.random.default_rng(9).normal(size=(32, 32)))[0]
    ha = stored(encode_hidden(anchors, a, [2]).select("seq_id", "pos", F.col("h").cast("array<double>").alias("b")), "a")
    out = []
    for name, b in (("turned", Aligned(LexicalWindowEncoder(kernels={2: (4, 2, 0)}), turn)), ("other tokens", LexicalWindowEncoder("b"))):
        hb = Bank(anchors, b, layers=(2,)).rows().select("seq_id", "pos", F.col("f").alias("a"))
        for how, enc in (("not aligned", b), ("aligned", Aligned(b, indexes.align_spaces(hb.join(ha, ["seq_id", "pos"]))))):
            blocks = pack(Bank(both, enc, layers=(2,)), both)
            rows = stored(Bank(corpus, a, layers=(2,)).rows(), "rows")
            lists = union([topk_rows(rows, s.sparkContext.broadcast(block), 1) for block in blocks])
            out.append(summary(f"{name}, {how}", scored(both, ranked(lists, 1)), t))
    return union(out)


@query("w16_zero_shot")
def _(s, d):
    """A head fitted on documents without any leak."""
    plant, control, t = split(s, d)
    clean = train(s, d).join(pairs(s, d).select("seq_id").distinct(), "seq_id", "left_anti")
    h1, h2, seq = training_pairs(clean, LexicalWindowEncoder(), 2, 0.3, 5, 512)
    head, history = train_head(h1, h2, seq, Head.random(seed=1), lr=1e-3, batch=128, steps=200, include_positive=True)
    x = summary("zero-shot", full(plant.unionByName(control), Bank(fixtures.planted(train(s, d), fixtures.paraphrased(plant, "drop50")), head=head, layers=LAYERS)), t)
    same, other = separation(head, h1, h2, seq)
    return x.withColumns({"loss_first": F.lit(round(history[0], 6)), "loss_last": F.lit(round(history[-1], 6)), "cos_positive": F.lit(round(same, 6)), "cos_negative": F.lit(round(other, 6))})


@query("w17_sensitivity_k", "select ks.k as k, count(*) as n_hits, round(avg(cosq) / 1e9, 6) as mean_cos, count(distinct seq_id) as n_seqs from nn1, (values (1), (5), (10), (32)) ks(k) where rank <= ks.k group by ks.k")
def _(s, d):
    ks = s.createDataFrame([(1,), (5,), (10,), (32,)], "k int")
    return nn(s, d).join(F.broadcast(ks), F.col("rank") <= F.col("k")).groupBy("k").agg(F.count(F.lit(1)).alias("n_hits"), F.round(F.avg("cosq") / 1e9, 6).alias("mean_cos"), F.count_distinct("seq_id").alias("n_seqs"))


@query("w17_sensitivity_threshold", "select t.x as threshold, count(*) as removed, round(sum(mass) / (select sum(mass) from mass), 6) as share from mass, (values (5), (10), (20), (40)) t(x) where mass > t.x * 1000000000::bigint group by t.x")
def _(s, d):
    m = mass(s, d)
    ts = s.createDataFrame([(5,), (10,), (20,), (40,)], "threshold int")
    total = m.agg(F.sum("mass").alias("total"))
    return m.join(F.broadcast(ts), F.col("mass") > F.col("threshold").cast("long") * C.UNIT).crossJoin(total).groupBy("threshold").agg(F.count(F.lit(1)).alias("removed"), F.round(F.sum("mass") / F.max("total"), 6).alias("share"))


def _mean_loss(tau: float) -> str:
    from provspark.core import _LOSS

    return f"select {tau}::double as tau, round(avg(loss), 5) as loss from ({_LOSS.format(plus='').replace('/ 0.07', f'/ {tau}').replace('5) as loss', '12) as loss')})"


@query("w17_sensitivity_tau", " union all ".join(map(_mean_loss, (0.05, 0.07, 0.1, 0.5))))
def _(s, d):
    from provspark.core import _pairs_for_loss
    from provspark.models.head import contrastive_loss

    p = stored(_pairs_for_loss(s, d), "pairs")
    return union([contrastive_loss(p, tau).agg(F.round(F.avg("loss"), 5).alias("loss")).select(F.lit(tau).alias("tau"), "loss") for tau in (0.05, 0.07, 0.1, 0.5)])


@query("w18_quality", "select lang, quality, toxic, count(*) as n, cast(sum(coalesce(mass, 0)) as bigint) as mass, count(*) filter (mass > 20000000000) as removed from documents join labels using (doc_id) left join mass on seq_id = doc_id group by cube(lang, quality, toxic)")
def _(s, d):
    x = load(s, d, "documents").select("doc_id", "lang").join(load(s, d, "labels"), "doc_id").join(mass(s, d), F.col("doc_id") == F.col("seq_id"), "left")
    return x.cube("lang", "quality", "toxic").agg(F.count(F.lit(1)).alias("n"), F.sum(F.coalesce("mass", F.lit(0))).alias("mass"), F.count_if(F.col("mass") > 2 * 10**10).alias("removed"))


@query("kmeans_one_step", "select cell, dim, count(*) as n, cast(sum(v) as bigint) as total from (select cell, unnest(range(0, 32)) as dim, unnest(h::int[]) as v from (select x.h, min_by(c.pos, (array_inner_product(c.h, c.h) - 2 * array_inner_product(x.h, c.h), c.pos)) as cell from (select seq, pos, h, n2 from qh1) x, (select pos, h from qh1 where seq = (select min(seq) from q) and pos < 8) c where x.n2 > 0 group by x.seq, x.pos, x.h)) group by all")
def _(s, d):
    from provspark.models.kmeans import one_step

    rows = Bank(tests(s, d), layers=(1,)).rows()
    first = rows.agg(F.min("seq_id")).first()[0]
    centres = rows.filter((F.col("seq_id") == first) & (F.col("pos") < 8)).select(F.col("pos").alias("cell"), F.col("f").alias("c"))
    x = one_step(rows, centres)
    return x.select("cell", "dim", "n", F.col("total").cast("long").alias("total"))


_EMB = "list_inner_product(a.embedding::double[], b.embedding::double[]) / sqrt(list_inner_product(a.embedding::double[], a.embedding::double[]) * list_inner_product(b.embedding::double[], b.embedding::double[]))"


@query("embeddings_topk", f"select a.vec_id as test_id, b.vec_id as seq_id, round({_EMB}, 6) as cos from embeddings a, embeddings b qualify row_number() over (partition by a.vec_id order by floor({_EMB} * 1e9 + 0.5) desc, b.vec_id) <= 3")
def _(s, d):
    v = load(s, d, "embeddings").select(F.col("vec_id").alias("seq_id"), F.col("embedding").cast("array<double>").alias("toks"))
    return topk_exact(v, Bank(v, VectorColumnEncoder(64), layers=(0,)), 3).select("test_id", "seq_id", F.round(F.col("cosq") / 1e9, 6).alias("cos"))


@query("ivf_full_probe", "select test_id, layer, t, seq_id, pos, cosq, rank from nn1 where rank <= 5")
def _(s, d):
    """All cells probed: the exact answer."""
    bank = Bank(train(s, d), layers=(1,))
    centres = indexes.fit_ivf(Bank(tests(s, d), layers=(1,)).rows(), 16, 3, most=2000)
    return indexes.search_index(indexes.build_index(bank, centres), tests(s, d), bank, len(centres), 5, MIN_COS).select("test_id", "layer", "t", "seq_id", "pos", "cosq", "rank")


def rule_centres(s, d) -> np.ndarray:
    """Cells by rule: the unit fingerprints of the first test's first 8 tokens."""
    first = tests(s, d).filter(F.size("toks") > 0).orderBy("seq_id").limit(1)
    f = np.array([r["f"] for r in Bank(first, layers=(1,)).rows().filter("pos < 8").orderBy("pos").collect()])
    return f / np.linalg.norm(f, axis=1, keepdims=True)


_NEAR_CELL = "floor(array_inner_product(x.h, c.h)::double / sqrt(x.n2 * c.n2) * 1e9 + 0.5)"
_CELLS = f"(select x.seq, x.pos, min_by(c.pos, (-{_NEAR_CELL}, c.pos)) as cell from dh1 x, (select pos, h, n2 from qh1 where seq = (select min(seq) from q) and pos < 8) c where x.n2 > 0 group by x.seq, x.pos)"


@query("ivf_assign", f"select cell, count(*) as n, count(*) * 128 as bytes from {_CELLS} group by cell")
def _(s, d):
    index = indexes.build_index(Bank(train(s, d), layers=(1,)), rule_centres(s, d))
    return index.sizes().select("cell", "n", "bytes")


@query("ivf_search", f"select test_id, layer, t, seq_id, pos, cosq, row_number() over (partition by test_id, t order by cosq desc, seq_id, pos) as rank from (select p.* from pairs1 p join {_CELLS} c on c.seq = p.seq_id and c.pos = p.pos join (select x.seq as test_id, x.pos as t, c.pos as cell from qh1 x, (select pos, h, n2 from qh1 where seq = (select min(seq) from q) and pos < 8) c where x.n2 > 0 qualify row_number() over (partition by x.seq, x.pos order by {_NEAR_CELL} desc, c.pos) <= 2) a on a.test_id = p.test_id and a.t = p.t and a.cell = c.cell) qualify rank <= 5")
def _(s, d):
    bank = Bank(train(s, d), layers=(1,))
    return indexes.search_index(indexes.build_index(bank, rule_centres(s, d)), tests(s, d), bank, 2, 5, MIN_COS).select("test_id", "layer", "t", "seq_id", "pos", "cosq", "rank")


#: Codebooks by rule for the states of layer 1: 16 x 16 points from -60 by 8.
_LEVEL = "list_transform(h::int[], lambda x: least(15, greatest(0, ceil((x + 60) / 8 - 0.5)::int)))"


def rule_pq():
    return compress.grid_pq(32, 16, -60, 8)


@query("pq_codes", f"select seq as seq_id, pos, array_to_string(list_transform(range(0, 16), lambda i: v[2 * i + 1] * 16 + v[2 * i + 2]), ',') as codes from (select seq, pos, {_LEVEL} as v from qh1 where n2 > 0)")
def _(s, d):
    codes = compress.encode_pq(Bank(tests(s, d), layers=(1,)).rows(), rule_pq())
    digits = F.array_join(F.transform(F.sequence(F.lit(1), F.lit(16)), lambda i: F.conv(F.hex(F.substring("code", i, F.lit(1))), 16, 10)), ",")
    return codes.select("seq_id", "pos", digits.alias("codes"))


@query("pq_adc", f"select test_id, t, seq_id, pos, cosq, row_number() over (partition by test_id, t order by cosq desc, seq_id, pos) as rank from (select a.seq as test_id, a.pos as t, b.seq as seq_id, b.pos as pos, floor(array_inner_product(a.h, b.g)::double / sqrt(a.n2 * array_inner_product(b.g, b.g)::double) * 1e9 + 0.5)::bigint as cosq from qh1 a, (select seq, pos, list_transform({_LEVEL}, lambda x: x * 8 - 60)::float[32] as g from qh1 where n2 > 0) b where a.n2 > 0) qualify rank <= 3")
def _(s, d):
    rows, blocks = Bank(tests(s, d), layers=(1,)).rows(), pack(Bank(None, layers=(1,)), tests(s, d))
    codes = stored(compress.encode_pq(rows, rule_pq()), "codes")
    lists = union([compress.topk_pq(s.sparkContext.broadcast(b), codes, rule_pq(), 3) for b in blocks])
    return ranked(lists, 3).drop("layer")


def rule_planes(width: int) -> np.ndarray:
    """4 x 6 projections by rule: weights 1 and -1 by md5."""
    return Head.seeded(width, 24, 1).w1


@query("lsh_candidates", """select band, key, count(*) as n from (select seq, pos, j // 6 as band, cast(sum(case when p > 0 then 1 << (j % 6)::int else 0 end) as bigint) as key from (select seq, pos, j, sum(x * w) as p from
(select seq, pos, unnest(range(0, 32)) as i, unnest(h::int[]) as x from qh1) a join (select i, j, (1 - 2 * ((instr('0123456789abcdef', substr(md5('1|1|' || i || '|' || j), 1, 1)) - 1) % 2)) as w from range(32) t(i), range(24) u(j)) w using (i) group by all) group by seq, pos, j // 6) group by all""")
def _(s, d):
    """How many test tokens have each key of each band."""
    return indexes.bands(Bank(tests(s, d), layers=(1,)).rows(), rule_planes, 6).groupBy("band", "key").agg(F.count(F.lit(1)).alias("n"))


@query("pca_gram", "select i, j, cast(sum(h[i + 1] * h[j + 1]) as bigint) as total from (select h::int[] as h from qh1) , range(32) a(i), range(32) b(j) group by all")
def _(s, d):
    """The sums of outer products that PCA starts from."""
    g, _, _ = compress.gram(Bank(tests(s, d), layers=(1,)).rows())
    return s.createDataFrame([(i, j, int(g[i, j])) for i in range(len(g)) for j in range(len(g))], "i long, j long, total long")
