"""The method as queries over the given tables: documents are the training corpus, benchmark items the tests."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from provspark import baselines, metrics
from provspark.functions import columns as C
from provspark.models import ngram
from provspark.models.encoder import encode_hidden, encode_hidden_sql, hidden_while_generating
from provspark.models.head import Head, contrastive_loss
from provspark.operators import detox, scores
from provspark.operators.bank import Bank, append_bank, compact, remove_sequences
from provspark.operators.neighbors import topk_exact, topk_join, topk_streamed
from provspark.sources.tables import load, spread, stored
from provspark.twins import K, MIN_COS, likelihood, twin

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
_KEPT: dict[tuple, DataFrame] = {}


def query(name: str, sql: str | None = None):
    def keep(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = twin(sql)
        return f

    return keep


def forget() -> None:
    """Drops the stored intermediate tables, so that the next query computes its own."""
    _KEPT.clear()


def once(spark: SparkSession, sf_dir: str, name: str, make: Callable[[], DataFrame]) -> DataFrame:
    """A table that several queries of a session start from, stored at its first use."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _KEPT:
        _KEPT[key] = stored(make(), name)
    return _KEPT[key]


def train(spark, sf_dir):
    return C.sequences(spread(load(spark, sf_dir, "documents").select("doc_id", "text")), "doc_id")


def tests(spark, sf_dir):
    return C.sequences(load(spark, sf_dir, "benchmark"), "item_id")


def toks(seqs):
    return seqs.select("seq_id", F.posexplode("toks").alias("pos", "tok"))


def every_nn(spark, sf_dir, layers=(1,)):
    """The K nearest entries of each token, however far they are: what scores are made of."""
    return once(spark, sf_dir, f"nn{layers}", lambda: topk_exact(tests(spark, sf_dir), Bank(train(spark, sf_dir), layers=layers), K))


def near(lists):
    """The entries of lists that attribution counts: those of MIN_COS or more."""
    return lists.filter(F.col("cosq") >= int(MIN_COS * C.UNIT))


def nn(spark, sf_dir, layers=(1,)):
    return near(every_nn(spark, sf_dir, layers))


def gamma(spark, sf_dir):
    return scores.token_scores(every_nn(spark, sf_dir))


def contam(spark, sf_dir):
    return scores.contamination(gamma(spark, sf_dir), scores.lengths(tests(spark, sf_dir)))


def mass(spark, sf_dir):
    return scores.attribution_mass(scores.attribution(nn(spark, sf_dir)))


def pairs(spark, sf_dir):
    return once(spark, sf_dir, "pairs", lambda: baselines.true_pairs(tests(spark, sf_dir), train(spark, sf_dir)))


def truth(spark, sf_dir):
    leaked = pairs(spark, sf_dir).select(F.col("test_id").alias("x")).distinct()
    t = tests(spark, sf_dir).select(F.col("seq_id").alias("test_id"))
    return t.join(leaked, t["test_id"] == leaked["x"], "left").select("test_id", F.col("x").isNotNull().alias("leaked"))


# --- encoding and bank -------------------------------------------------------------------------------------------


@query("tok_positions", "select seq as seq_id, pos, tok from q")
def _(s, d):
    return C.tokenize(load(s, d, "benchmark"), "item_id")


@query("tok_counts", "select tok, count(*) as n, count(distinct seq) as n_seqs from d group by all")
def _(s, d):
    return toks(train(s, d)).groupBy("tok").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("seq_id").alias("n_seqs"))


@query("hidden_l0", "select seq as seq_id, 0 as layer, pos, array_to_string(h::int[], ',') as h from qh0")
def _(s, d):
    return encode_hidden_sql(toks(tests(s, d)), "", 0).select("seq_id", "layer", "pos", F.array_join("h", ",").alias("h"))


@query("hidden_multi", " union all ".join(f"select seq as seq_id, {i} as layer, pos, array_to_string(h::int[], ',') as h from qh{i}" for i in range(4)))
def _(s, d):
    return encode_hidden(tests(s, d), Bank(None).encoder, [0, 1, 2, 3]).select("seq_id", "layer", "pos", F.array_join("h", ",").alias("h"))


_NEXT = "(select context as last, arg_min(tok, (-c, tok)) as tok from rates where n = 2 group by context)"
_GEN = "select l.seq, h0 as h, " + ", ".join(f"coalesce(g{i}.tok, null) as t{i}" for i in range(1, 5)) + " from (select seq, ts[1:len(ts) // 2] as h0, ts[len(ts) // 2] as last from q_l where len(ts) > 1) l" + "".join(f" left join {_NEXT} g{i} on g{i}.last = {'l.last' if i == 1 else f'g{i - 1}.tok'}" for i in range(1, 5))


@query("hidden_generated", f"select seq as seq_id, 2 as layer, i as pos, array_to_string(list_transform(range(1, 33), lambda k: 4 * v0[k] + 2 * coalesce(v1[k], 0) + coalesce(v2[k], 0)), ',') as h from (select seq, i, (select v from allvec where allvec.tok = ts[i + 1]) as v0, (select v from allvec where allvec.tok = ts[i]) as v1, (select v from allvec where allvec.tok = ts[i - 1]) as v2 from (select seq, ts, unnest(range(len(h), len(ts))) as i from (select seq, h, list_concat(h, list_filter([t1, t2, t3, t4], lambda x: x is not null)) as ts from ({_GEN}))))".replace("allvec", "vec"))
def _(s, d):
    half = tests(s, d).filter(F.size("toks") > 1).select("seq_id", F.slice("toks", F.lit(1), F.expr("size(toks) div 2")).alias("toks"))
    lm = stored(ngram.fit(toks(train(s, d)), 2), "lm")
    return hidden_while_generating(half, lm, Bank(None).encoder, [2], 4).select("seq_id", "layer", "pos", F.array_join("h", ",").alias("h"))


_SIGN = "(1 - 2 * ((instr('0123456789abcdef', substr(md5('1|{l}|' || {i} || '|' || {j}), 1, 1)) - 1) % 2))"


@query("head_seeded", f"""select seq as seq_id, pos, cast(sum(o) as bigint) as total, cast(sum(o * o) as bigint) as norm2 from (
select seq, pos, k, sum(r * w) as o from (select seq, pos, j, greatest(sum(x * w), 0) as r from (select seq, pos, unnest(range(0, 32)) as i, unnest(h::int[]) as x from qh1) a
join (select i, j, {_SIGN.format(l=1, i="i", j="j")} as w from range(32) t(i), range(64) u(j)) w using (i) group by all) b
join (select j, k, {_SIGN.format(l=2, i="j", j="k")} as w from range(64) t(j), range(128) u(k)) v using (j) group by all) c group by all""")
def _(s, d):
    f = Bank(tests(s, d), head=Head.seeded(), layers=(1,)).rows()
    return f.select("seq_id", "pos", F.aggregate("f", F.lit(0.0), lambda a, x: a + x).cast("long").alias("total"), F.col("norm2").cast("long").alias("norm2"))


@query("views_mask", "select seq as seq_id, v.v as view, pos, case when list_reduce(list_transform(range(1, 5), lambda i: instr('0123456789abcdef', substr(md5('7|' || seq || '|' || pos || '|' || v.v), i, 1)) - 1), lambda a, b: a * 16 + b) < 19660 then '[mask]' else tok end as tok from q, (values (0), (1)) v(v)")
def _(s, d):
    return C.mask_views(toks(tests(s, d)), 0.3, 7)


@query("views_dropout", "select seq as seq_id, layer, v.v as view, pos, array_to_string(list_transform(range(1, 33), lambda i: case when instr('0123456789abcdef', substr(md5('7|' || seq || '|1|' || pos || '|' || v.v), i, 1)) - 1 < 4 then 0 else h[i]::int end), ',') as h from (select *, 1 as layer from qh1), (values (0), (1)) v(v)")
def _(s, d):
    return C.dropout_views(encode_hidden(tests(s, d), Bank(None).encoder, [1]), 0.25, 7).select("seq_id", "layer", "view", "pos", F.array_join("h", ",").alias("h"))


def _pairs_for_loss(s, d):
    """Each test token's state in its context, and that of the next layer as its other view; batches by position."""
    h = encode_hidden(tests(s, d), Bank(None).encoder, [1, 2])
    f, g = h.filter("layer = 1"), h.filter("layer = 2").select("seq_id", "pos", F.col("h").alias("g"))
    return f.join(g, ["seq_id", "pos"]).select((F.col("pos") % 16).alias("batch_id"), (F.col("seq_id") * 1000 + F.col("pos")).alias("pair_id"), "seq_id", F.col("h").alias("f"), "g")


_LOSS = """select a.b as batch_id, a.p as pair_id, round(any_value(a.c), 6) as positive, round(ln(sum(exp(array_inner_product(a.f, b.g)::double / sqrt(a.nf * b.ng) / 0.07)){plus}) - any_value(a.c) / 0.07, 5) as loss from
(select x.seq, x.pos % 16 as b, x.seq * 1000 + x.pos as p, x.h as f, x.n2 as nf, array_inner_product(x.h, y.h)::double / sqrt(x.n2 * y.n2) as c from qh1 x join qh2 y using (seq, pos)) a
join (select seq, pos % 16 as b, h as g, n2 as ng from qh2) b on a.b = b.b and a.seq <> b.seq group by a.b, a.p"""


def _rounded(x):
    return x.select("batch_id", "pair_id", F.round("positive", 6).alias("positive"), F.round("loss", 5).alias("loss"))


@query("loss_negatives_only", _LOSS.format(plus=""))
def _(s, d):
    return _rounded(contrastive_loss(_pairs_for_loss(s, d)))


@query("loss_with_positive", _LOSS.format(plus=" + exp(any_value(a.c) / 0.07)"))
def _(s, d):
    return _rounded(contrastive_loss(_pairs_for_loss(s, d), include_positive=True))


@query("loss_all_other", _LOSS.format(plus="").replace("h as g, n2 as ng", "seq * 1000 + pos as p, h as g, n2 as ng").replace("a.seq <> b.seq", "a.p <> b.p"))
def _(s, d):
    """Negatives are all other pairs of the batch, those of the same sequence too."""
    return _rounded(contrastive_loss(_pairs_for_loss(s, d), negatives="all_other"))


@query("bank_build", "select seq as seq_id, count(*) as n, cast(sum(n2) as bigint) as norm2 from dh1 where n2 > 0 group by all")
def _(s, d):
    return Bank(train(s, d), layers=(1,)).rows().groupBy("seq_id").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("norm2").cast("long")).alias("norm2"))


@query("bank_dedup", "select n, count(*) as fingerprints from (select h, count(*) as n from dh1 group by h) group by n")
def _(s, d):
    return compact(Bank(train(s, d), layers=(1,)).rows()).groupBy("n").agg(F.count(F.lit(1)).alias("fingerprints"))


@query("bank_append", "select lang, count(*) as n from dh1 join documents on seq = doc_id group by all")
def _(s, d):
    rows = Bank(train(s, d), layers=(1,)).rows()
    ids = load(s, d, "documents").select(F.col("doc_id").alias("seq_id"), "lang")
    rows = rows.join(ids, "seq_id")
    both = append_bank(rows.filter("lang = 'en'"), rows)
    return both.groupBy("lang").agg(F.count(F.lit(1)).alias("n"))


@query("bank_bytes", "select 1 as layer, count(*) as n, count(*) * 16 as bytes from dh1")
def _(s, d):
    return metrics.bank_bytes(Bank(train(s, d), layers=(1,)).rows(), 16)


# --- search and scores -------------------------------------------------------------------------------------------


@query("cosine_pairs", "select a.seq as a, b.seq as b, a.pos as pos, cast(floor(array_inner_product(a.h, b.h)::double / sqrt(a.n2 * b.n2) * 1e9 + 0.5) as bigint) as cosq from qh1 a join qh1 b on a.pos = b.pos and a.seq < b.seq")
def _(s, d):
    f = Bank(tests(s, d), layers=(1,)).rows()
    a, b = f.select(F.col("seq_id").alias("a"), "pos", F.col("f").alias("x")), f.select(F.col("seq_id").alias("b"), "pos", F.col("f").alias("y"))
    return a.join(b, "pos").filter("a < b").select("a", "b", "pos", C.fixed(C.cosine(F.col("x"), F.col("y"))).alias("cosq"))


_NN = ["test_id", "layer", "t", "seq_id", "pos", "cosq", "rank"]


@query("topk_exact", "select test_id, layer, t, seq_id, pos, cosq, rank from nn1")
def _(s, d):
    return nn(s, d).select(*_NN)


@query("topk_relational", f"select a.seq as test_id, 1 as layer, a.pos as t, b.seq as seq_id, b.pos as pos, cast(floor(array_inner_product(a.h, b.h)::double / sqrt(a.n2 * b.n2) * 1e9 + 0.5) as bigint) as cosq, row_number() over (partition by a.seq, a.pos order by cosq desc, b.seq, b.pos) as rank from qh1 a, qh1 b qualify rank <= 5")
def _(s, d):
    rows = Bank(tests(s, d), layers=(1,)).rows()
    return topk_join(rows, rows, 5).select(*_NN)


@query("top1", "select test_id, layer, t, seq_id, pos, cosq from nn1 where rank = 1")
def _(s, d):
    return topk_exact(tests(s, d), Bank(train(s, d), layers=(1,)), 1, MIN_COS).drop("rank")


@query("gamma_max", "select * from gamma")
def _(s, d):
    return gamma(s, d)


@query("gamma_mean_topk", "select test_id, t, cast(floor(sum(cosq)::bigint / count(*) + 0.5) as bigint) as gamma from nn1 group by all")
def _(s, d):
    return scores.token_scores(nn(s, d), "mean")


@query("gamma_sum_topk", "select test_id, t, cast(sum(cosq) as bigint) as gamma from nn1 group by all")
def _(s, d):
    return scores.token_scores(nn(s, d), "sum")


@query("contam_seq", "select test_id, n_tok, round(contam, 9) as contam from contam")
def _(s, d):
    return _nine(contam(s, d))


def _nine(x: DataFrame) -> DataFrame:
    return x.select(*(F.round(c, 9).alias(c) if t == "double" else F.col(c) for c, t in x.dtypes))


for _fuse, _sql in {
    "union": "select test_id, t, max(gamma) as gamma from best12 group by all",
    "mean": "select test_id, t, cast(floor(sum(gamma)::bigint / count(*) + 0.5) as bigint) as gamma from best12 group by all",
    "max": "select test_id, t, max(g) as gamma from (select test_id, t, layer, max(gamma) as g from best12 group by all) group by all",
}.items():
    query(f"contam_fuse_{_fuse}", f"select test_id, count(*) as n_tok, round(sum(gamma)::bigint / count(*) / 1e9, 9) as contam from ({_sql}) group by all")(lambda s, d, fuse=_fuse: _nine(scores.contamination(scores.token_scores(every_nn(s, d, (1, 2)), fuse=fuse), scores.lengths(tests(s, d)))))


@query("contam_fuse_concat", "select test_id, count(*) as n_tok, round(sum(g)::bigint / count(*) / 1e9, 9) as contam from (select test_id, t, max(c) as g from (select a.seq as test_id, a.pos as t, cast(floor((array_inner_product(a.h, x.h)::double + array_inner_product(c.h, x.eh)::double) / sqrt((a.n2 + c.n2) * (x.n2 + x.en2)) * 1e9 + 0.5) as bigint) as c from qh1 a join qh2 c using (seq, pos), (select distinct b.h as h, b.n2 as n2, e.h as eh, e.n2 as en2 from dh1 b join dh2 e using (seq, pos)) x) group by all) group by all")
def _(s, d):
    return _nine(scores.contamination(scores.token_scores(topk_exact(tests(s, d), Bank(train(s, d), layers=(1, 2), concat=True), 1)), scores.lengths(tests(s, d))))


@query("attribution_coo", "select test_id, t, layer, seq_id, pos, cosq as alpha from nn1")
def _(s, d):
    return scores.attribution(nn(s, d))


@query("attribution_map", "select t, array_to_string(list(seq_id || ':' || pos || ':' || cosq order by cosq desc, seq_id, pos), ' ') as sources from nn1 where test_id = (select min(test_id) from nn1) group by t")
def _(s, d):
    alpha = scores.attribution(nn(s, d))
    first = alpha.agg(F.min("test_id")).first()[0]
    x = scores.attribution_map(alpha, first)
    return x.select("t", F.array_join(F.transform("sources", lambda e: F.concat_ws(":", e["seq_id"].cast("string"), e["pos"].cast("string"), e["alpha"].cast("string"))), " ").alias("sources"))


@query("spans_test", "select test_id, min(t) as start, max(t) as end, count(*) as n_hot from (select test_id, t, sum(new) over (partition by test_id order by t) as run from (select test_id, t, case when t - lag(t, 1, -1000000) over (partition by test_id order by t) > 2 then 1 else 0 end as new from gamma where gamma >= 900000000)) group by test_id, run having max(t) - min(t) + 1 >= 3")
def _(s, d):
    return scores.spans(gamma(s, d), 0.9, 3, 1)


@query("spans_aligned", "select test_id, seq_id, min(t) as start, max(t) as end, min(t) + shift as source_start from (select *, t - row_number() over (partition by test_id, seq_id, shift order by t) as run from (select distinct test_id, seq_id, t, pos - t as shift from nn1)) group by test_id, seq_id, shift, run having max(t) - min(t) + 1 >= 3")
def _(s, d):
    return scores.aligned_spans(scores.attribution(nn(s, d)))


@query("detect_threshold", "select test_id, round(contam, 9) as contam, contam >= 0.95 as flagged from contam")
def _(s, d):
    return _nine(scores.detect(contam(s, d), 0.95).select("test_id", "contam", "flagged"))


@query("detect_topn", "select test_id, row_number() over (order by contam desc, test_id) <= 10 as flagged from contam")
def _(s, d):
    return scores.detect(contam(s, d), top_n=10).select("test_id", "flagged")


@query("audit_end_to_end", "select c.test_id, c.n_tok, round(c.contam, 9) as contam, coalesce(a.n_attr, 0) as n_attr, coalesce(a.mass, 0) as mass from contam c left join (select test_id, count(*) as n_attr, cast(sum(cosq) as bigint) as mass from nn1 group by all) a using (test_id)")
def audit_end_to_end(s, d):
    x = stored(topk_exact(tests(s, d), Bank(train(s, d), layers=(1,)), K), "audit")
    c = scores.contamination(scores.token_scores(x), scores.lengths(tests(s, d)))
    a = near(x).groupBy("test_id").agg(F.count(F.lit(1)).alias("n_attr"), F.sum("cosq").alias("mass"))
    return _nine(c.join(a, "test_id", "left").select("test_id", "n_tok", "contam", F.coalesce("n_attr", F.lit(0)).alias("n_attr"), F.coalesce("mass", F.lit(0)).alias("mass")))


@query("calibrate", "select round(quantile_cont(contam, 0.9), 9) as theta from contam join truth using (test_id) where not leaked")
def _(s, d):
    theta = scores.calibrate(contam(s, d).join(truth(s, d), "test_id").filter("not leaked"), 0.1)
    return s.range(1).select(F.round(F.lit(theta).cast("double"), 9).alias("theta"))


# --- attribution mass and cleaning -------------------------------------------------------------------------------


@query("mass_by_seq", "select * from mass")
def _(s, d):
    return mass(s, d)


@query("mass_one_test", "select test_id, seq_id, cast(sum(cosq) as bigint) as mass from nn1 group by all")
def _(s, d):
    return scores.attribution_mass(scores.attribution(nn(s, d)), ("test_id", "seq_id")).select("test_id", "seq_id", "mass")


for _norm, _keys in {"test": "test_id", "token": "test_id, t"}.items():
    query(f"mass_normalised_{_norm}", f"select seq_id, round(sum(a), 9) as mass from (select seq_id, cosq / sum(cosq) over (partition by {_keys}) as a from nn1) group by all")(lambda s, d, norm=_norm: _nine(scores.attribution_mass(scores.attribution(nn(s, d)), normalize=norm).select("seq_id", "mass")))

_CUT = {"threshold": "mass > 20000000000", "quantile": "mass > (select quantile_cont(mass, 0.95) from mass)", "topn": "seq_id in (select seq_id from mass order by mass desc, seq_id limit 10)"}
for _how, _where in _CUT.items():
    query(f"detox_{_how}", f"select doc_id, lang from documents where doc_id not in (select seq_id from mass where {_where})")(
        lambda s, d, kw={"threshold": {"threshold": 2e10}, "quantile": {"quantile": 0.95}, "topn": {"top_n": 10}}[_how]: detox.clean_corpus(load(s, d, "documents"), detox.culprits(mass(s, d), **kw)).select("doc_id", "lang"))


@query("detox_budget", "select seq_id, mass from (select *, coalesce(sum(mass) over (order by mass desc, seq_id rows between unbounded preceding and 1 preceding), 0) as upto, sum(mass) over () as total from mass) where upto < 0.5 * total")
def _(s, d):
    return detox.culprits(mass(s, d), budget=0.5)


@query("clean_bank_equals_rebuild", "select seq as seq_id, count(*) as n from dh1 where seq not in (select seq_id from mass where mass > 20000000000) group by all")
def _(s, d):
    return remove_sequences(Bank(train(s, d), layers=(1,)), detox.culprits(mass(s, d), 2e10)).rows().groupBy("seq_id").agg(F.count(F.lit(1)).alias("n"))


def _gone(s, d, k=3, scope="global"):
    return detox.each_tokens_nearest(nn(s, d), k, scope)


@query("remove_fp_global", "select test_id, t, max(cosq) as gamma from nn1 where (seq_id, layer, pos) not in (select distinct seq_id, layer, pos from nn1 where rank <= 3) group by all")
def _(s, d):
    return scores.token_scores(detox.without(nn(s, d), _gone(s, d)))


@query("remove_fp_query", "select test_id, t, max(cosq) as gamma from nn1 where (test_id, seq_id, layer, pos) not in (select test_id, seq_id, layer, pos from nn1 where rank <= 3) group by all")
def _(s, d):
    return scores.token_scores(detox.without(nn(s, d), _gone(s, d, scope="query")))


@query("remove_fp_rescored", "select test_id, t, max(cosq) as gamma from pairs1 where (seq_id, pos) not in (select distinct seq_id, pos from nn1 where rank <= 3) group by all")
def _(s, d):
    """Lists of 4 that lose the 3 nearest of every token: those that are used up are searched for again."""
    bank = Bank(train(s, d), layers=(1,))
    lists = nn(s, d).filter("rank <= 4")
    return scores.token_scores(detox.rescore_fingerprints(tests(s, d), bank, lists, stored(_gone(s, d), "gone"), 4, MIN_COS))


@query("remove_fp_by_mass", "select distinct seq_id, layer, pos from (select *, row_number() over (partition by test_id order by s desc, seq_id, layer, pos) as r from (select test_id, seq_id, layer, pos, sum(cosq) as s from nn1 group by all)) where r <= 32")
def _(s, d):
    return detox.nearest_fingerprints(nn(s, d), 32, by="mass")


@query("remove_fp_exhausted", f"select test_id, layer, t from nn1 group by all having count(*) >= {K} and count(*) filter ((seq_id, layer, pos) not in (select distinct seq_id, layer, pos from nn1 where rank <= 3)) = 0")
def _(s, d):
    return detox.exhausted(nn(s, d), _gone(s, d), K)


_AFTER = f"select test_id, layer, t, seq_id, pos, cosq, row_number() over (partition by test_id, layer, t order by cosq desc, seq_id, pos) as rank from pairs1 where seq_id not in (select seq_id from mass where mass > 20000000000) qualify rank <= {K}"
_BEST_AFTER = "select a.seq as test_id, a.pos as t, cast(floor(max(array_inner_product(a.h, b.h)::double / sqrt(a.n2 * b.n2)) * 1e9 + 0.5) as bigint) as g from qh1 a, (select distinct h, n2 from dh1 where n2 > 0 and seq not in (select seq_id from mass where mass > 20000000000)) b where a.n2 > 0 group by all"
_REPORT = f"select b.test_id, round(b.contam, 9) as before, round(coalesce(a.contam, 0), 9) as after, round(b.contam - coalesce(a.contam, 0), 9) as delta from contam b left join (select test_id, sum(g)::bigint / any_value(n_tok) / 1e9 as contam from ({_BEST_AFTER}) join contam using (test_id) group by all) a using (test_id)"


def cleaned(s, d):
    removed = detox.culprits(mass(s, d), 2e10)
    return once(s, d, "cleaned", lambda: detox.rescore_sequences(tests(s, d), Bank(train(s, d), layers=(1,)), every_nn(s, d), stored(removed, "removed"), K))


def report(s, d):
    return detox.report(contam(s, d), scores.contamination(scores.token_scores(cleaned(s, d)), scores.lengths(tests(s, d))))


@query("detox_report", _REPORT)
def _(s, d):
    return _nine(report(s, d))


# --- baselines ---------------------------------------------------------------------------------------------------


@query("base_chance", "select item_id as test_id, list_reduce(list_transform(range(1, 5), lambda i: instr('0123456789abcdef', substr(md5('0|' || item_id), i, 1)) - 1), lambda a, b: a * 16 + b) / 65536 as contam from benchmark")
def _(s, d):
    return baselines.chance(tests(s, d))


@query("base_shingles", "select q_l.seq as test_id, round(coalesce(c, 0) / len(ts), 9) as contam from q_l left join (select seq, count(distinct pos + k.k) as c from qs8, (select unnest(range(0, 8)) as k) k where s in (select s from ds8) group by seq) x on x.seq = q_l.seq")
def _(s, d):
    return _nine(baselines.shingle_overlap(tests(s, d), train(s, d)))


@query("base_latent_knn_tok", "select test_id, round(sum(g)::bigint / count(*) / 1e9, 9) as contam from (select test_id, t, cast(floor(list_sum(cs)::bigint / len(cs) + 0.5) as bigint) as g from five3) group by all")
def _(s, d):
    return _nine(baselines.latent_knn(tests(s, d), Bank(train(s, d)), 3, 5))


@query("base_latent_knn_seq", "select test_id, round(floor(list_sum(cs)::bigint / len(cs) + 0.5) / 1e9, 9) as contam from (select a.seq as test_id, max(cast(floor(array_inner_product(a.h, b.h) / sqrt(a.n2 * b.n2) * 1e9 + 0.5) as bigint), 5) as cs from qpool a, dpool b where a.n2 > 0 and b.n2 > 0 group by all)")
def _(s, d):
    return _nine(baselines.latent_knn(tests(s, d), Bank(train(s, d)), 3, 5, mode="sequence"))


@query("base_layer_fp_raw", "select test_id, round(sum(g)::bigint / count(*) / 1e9, 9) as contam from (select test_id, t, cast(floor(list_sum(cs)::bigint / len(cs) + 0.5) as bigint) as g from five2) group by all")
def _(s, d):
    return _nine(baselines.layer_fingerprint(tests(s, d), Bank(train(s, d)), 2, 5, residual=False))


@query("base_layer_fp", "select test_id, round(sum(g)::bigint / count(*) / 1e9, 9) as contam from (select test_id, t, cast(floor(list_sum(cs)::bigint / len(cs) + 0.5) as bigint) as g from (select a.seq as test_id, a.pos as t, max(cast(floor(array_inner_product(a.h, b.h)::double / sqrt(a.n2 * b.n2) * 1e9 + 0.5) as bigint), 5) as cs from qr2 a, dr2 b where a.n2 > 0 and b.n2 > 0 group by all)) group by all")
def _(s, d):
    return _nine(baselines.layer_fingerprint(tests(s, d), Bank(train(s, d)), 2, 5))


@query("base_prompt_extract", """select q_l.seq as test_id, round(coalesce(max(r), 0), 9) as contam from q_l left join (
select a.seq, coalesce(list_position(list_transform(range(1, len(a.rest) + 1), lambda i: a.rest[i] is not distinct from b.next[i]), false), len(a.rest) + 1) - 1 as run, run / len(a.rest) as r
from (select seq, array_to_string(ts[len(ts) // 2 - 3:len(ts) // 2], ' ') as s, ts[len(ts) // 2 + 1:] as rest from q_l where len(ts) >= 8) a
join (select d4.s, l.ts[d4.pos + 5:] as next from (select seq, unnest(range(0, len(ts) - 3)) as pos, unnest(list_transform(range(1, len(ts) - 2), lambda i: array_to_string(ts[i:i + 3], ' '))) as s from d_l where len(ts) >= 4) d4 join d_l l on l.seq = d4.seq) b using (s)) x on x.seq = q_l.seq group by q_l.seq""")
def _(s, d):
    return _nine(baselines.prompt_extraction(tests(s, d), train(s, d)))


@query("base_likelihood_shift", f"select a.seq as test_id, round(a.l, 9) as loglik, round(b.l, 9) as loglik_perturbed, round(a.l - b.l, 9) as contam from (select seq, avg(ln(p)) as l from ({likelihood('q')}) group by seq) a join (select seq, avg(ln(p)) as l from ({likelihood('qsw')}) group by seq) b on a.seq = b.seq")
def _(s, d):
    return _nine(baselines.likelihood_shift(tests(s, d), train(s, d)))


@query("base_likelihood_ratios")
def _(s, d):
    return _nine(baselines.likelihood_ratios(load(s, d, "benchmark").withColumnRenamed("item_id", "id"), load(s, d, "documents").withColumnRenamed("doc_id", "id"), "id"))


@query("base_output_peakedness")
def _(s, d):
    return baselines.output_peakedness(tests(s, d), train(s, d))


# --- language model ----------------------------------------------------------------------------------------------


@query("ngram_counts", "select n, context, tok, count(*) as c from (select 1 as n, '' as context, tok from d union all select 2, lag(tok) over w, tok from d window w as (partition by seq order by pos) union all select 3, lag(tok, 2) over w || ' ' || lag(tok) over w, tok from d window w as (partition by seq order by pos)) where context is not null group by all")
def _(s, d):
    return ngram.fit(toks(train(s, d)), 3)


_PPL = likelihood("cv")


def control(s, d):
    """Conversations, which no test item reaches: one sequence for each turn."""
    return C.sequences(load(s, d, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("k"), "text"), "k")


def ppl(s, d, corpus):
    return ngram.perplexity(ngram.score(toks(control(s, d)), stored(ngram.fit(toks(corpus), 3), "lm"), 3))


@query("perplexity", f"select seq as seq_id, count(*) as n_tok, round(exp(-avg(ln(p))), 5) as ppl from ({_PPL}) group by seq")
def _(s, d):
    x = ppl(s, d, train(s, d))
    return x.select("seq_id", "n_tok", F.round("ppl", 5).alias("ppl"))


@query("delta_perplexity", f"select round(b, 5) as before, round(a, 5) as after, round(a - b, 5) as delta from (select exp(-avg(ln(p))) as b from ({likelihood('cv')})) x, (select exp(-avg(ln(p))) as a from ({likelihood('cv', 'rates_clean')})) y")
def _(s, d):
    clean = detox.clean_corpus(train(s, d), detox.culprits(mass(s, d), 2e10), "seq_id")
    mean = lambda x, n: x.agg((F.sum(F.col("n_tok") * F.log("ppl")) / F.sum("n_tok")).alias(n))
    b, a = mean(ppl(s, d, train(s, d)), "b"), mean(ppl(s, d, clean), "a")
    return b.crossJoin(a).select(F.round(F.exp("b"), 5).alias("before"), F.round(F.exp("a"), 5).alias("after"), F.round(F.exp("a") - F.exp("b"), 5).alias("delta"))


# --- measures ----------------------------------------------------------------------------------------------------


@query("m_p_at_10", "select count(*) filter (leaked) / 10 as p_at_k from (select test_id from contam order by contam desc, test_id limit 10) join truth using (test_id)")
def _(s, d):
    return metrics.precision_at_k(contam(s, d), truth(s, d))


@query("m_ret_p_at_5", "select avg(coalesce(h, 0) / 5) as p_at_k from (select test_id, count(*) as n from truth_pairs group by all) left join (select test_id, count(*) filter (true_) as h from (select test_id, seq_id, (test_id, seq_id) in (select test_id, seq_id from truth_pairs) as true_, row_number() over (partition by test_id order by sum(cosq) desc, seq_id) as r from nn1 group by test_id, seq_id) where r <= 5 group by all) using (test_id)")
def _(s, d):
    per = nn(s, d).groupBy("test_id", "seq_id").agg(F.sum("cosq").alias("s"))
    return metrics.retrieval_precision(per, pairs(s, d), 5)


@query("m_ret_p_at_5_fp", "select avg(h / 5) as p_at_k from (select test_id, t, count(*) filter ((test_id, seq_id) in (select test_id, seq_id from truth_pairs)) as h from nn1 where rank <= 5 and test_id in (select test_id from truth_pairs) group by all)")
def _(s, d):
    """Of the 5 fingerprints retrieved for each token of a leaked test, those of a true source."""
    return metrics.fingerprint_precision(nn(s, d), pairs(s, d), 5)


@query("m_auc", "select avg(case when a.contam > b.contam then 1.0 when a.contam = b.contam then 0.5 else 0 end) as auc from (select contam from contam join truth using (test_id) where leaked) a, (select contam from contam join truth using (test_id) where not leaked) b".replace("select avg(", "select round(avg(").replace(") as auc", "), 9) as auc"))
def _(s, d):
    return _nine(metrics.roc_auc(contam(s, d), truth(s, d)))


@query("m_roc_curve", "select round(x.contam, 9) as contam, round((select count(*) from contam c join truth using (test_id) where leaked and c.contam >= x.contam) / (select count(*) from truth where leaked), 9) as tpr, round((select count(*) from contam c join truth using (test_id) where not leaked and c.contam >= x.contam) / (select count(*) from truth where not leaked), 9) as fpr from (select distinct contam from contam) x")
def _(s, d):
    return _nine(metrics.roc_curve(contam(s, d), truth(s, d)))


@query("m_mean_contam", "select x.s as subset, count(*) as n, round(avg(contam), 9) as contam from contam join truth using (test_id), (values ('all'), ('leaked'), ('clean')) x(s) where x.s = 'all' or leaked = (x.s = 'leaked') group by all")
def _(s, d):
    return _nine(metrics.mean_contam(contam(s, d), truth(s, d)))


def flipped(s, d):
    """Documents tested against a bank of the benchmark."""
    return once(s, d, "flipped", lambda: topk_streamed(train(s, d), Bank(tests(s, d), layers=(1,)), 1, 0.9))


def flipped_truth(s, d):
    hit = baselines.shared_shingles(tests(s, d), train(s, d), 13)
    return hit.select(F.col("seq_id").alias("test_id"), F.explode(F.sequence(F.col("pos"), F.col("pos") + 12)).alias("t")).distinct()


_FLIP = "select distinct b.seq as test_id, b.pos as t from qh1 a, dh1 b where a.n2 > 0 and b.n2 > 0 and cast(floor(array_inner_product(a.h, b.h)::double / sqrt(a.n2 * b.n2) * 1e9 + 0.5) as bigint) >= 990000000"


def flags(s, d):
    return scores.token_scores(flipped(s, d)).filter("gamma >= 990000000").select("test_id", "t")


@query("m_token_f1", f"select round(2 * count(*) filter (f.t is not null and l.t is not null) / (count(f.t) + count(l.t)), 9) as f1 from ({_FLIP}) f full join true_tokens l on f.test_id = l.test_id and f.t = l.t")
def _(s, d):
    return _nine(metrics.token_f1(flags(s, d), flipped_truth(s, d)))


@query("m_span_iou", f"select round(avg(i), 9) as iou from (select coalesce(f.test_id, l.test_id) as x, count(*) filter (f.t is not null and l.t is not null) / count(*) as i from ({_FLIP}) f full join true_tokens l on f.test_id = l.test_id and f.t = l.t group by x)")
def _(s, d):
    return _nine(metrics.span_iou(flags(s, d), flipped_truth(s, d)))


@query("m_ret_cosine", "select round(sum(cosq)::bigint / count(*) / 1e9, 9) as cosine from nn1 where rank <= 5")
def _(s, d):
    return _nine(metrics.retrieval_cosine(nn(s, d), 5))


@query("m_reduction", f"select round(avg(before), 6) as before, round(avg(after), 6) as after, round(avg(before) - avg(after), 6) as delta, round(100 * (avg(before) - avg(after)) / avg(before), 4) as reduction_pct from ({_REPORT})")
def _(s, d):
    x = metrics.delta_contam(report(s, d))
    return x.select(*(F.round(c, 6).alias(c) for c in ("before", "after", "delta")), F.round("reduction_pct", 4).alias("reduction_pct"))


@query("m_delta_attr", f"select round(b.share, 9) as share_before, b.total as mass_before, 0.0::double as share_after, a.total as mass_after, round(b.share, 9) as delta_attr from (select sum(mass) filter (mass > 20000000000) / sum(mass) as share, cast(sum(mass) as bigint) as total from mass) b, (select cast(sum(cosq) as bigint) as total from ({_AFTER})) a")
def _(s, d):
    after = scores.attribution_mass(scores.attribution(near(cleaned(s, d))))
    return _nine(metrics.delta_attr(mass(s, d), after, detox.culprits(mass(s, d), 2e10)))
