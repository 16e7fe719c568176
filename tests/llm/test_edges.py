"""Every operator and the pipeline on nulls, empty and very long texts, ties, repeated rows, empty tables, and extra columns whose names clash with those used inside."""

import hashlib

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from provspark.llm import bpe, common, contamination, langid, nearmin, passages, quality, records, toxicity, urlrules

CLASHING = ["id", "h", "n", "doc", "pos", "source_pos", "score", "tokens", "part", "component", "component_id", "lang_pred", "w", "e", "x", "shard", "pieces", "whole", "band", "key", "kept", "d2", "g", "n_words", "rule", "_n", "_id", "_spans", "_w", "_gone", "common", "bucket", "base", "toxic", "item_id"]
LETTERS = str.maketrans("0123456789ABCDEFGHIJKLMNOP", "abcdefghijklmnopqrstuvwxyz")
LONG = " ".join("w" + np.base_repr(i, 26).translate(LETTERS) for i in range(60_000))
TEXTS = [(1, None), (2, ""), (3, " \n\t "), (4, "question"), (5, "x " * 3000), (6, "x " * 3000), (None, "no id here at all today"), (None, None), (8, "same text"), (8, "same text"), (9, "é ß \U0001f600 <|endoftext|> it's"), (10, LONG), (11, LONG + " more"), (12, " ".join(LONG.split()[30_000:30_200])), (-5, "!!! ???"), (2**62, "AAA BBB " * 40)]


@pytest.fixture(scope="module")
def docs(spark):
    x = spark.createDataFrame(TEXTS, "doc_id long, text string").withColumns({"lang": F.when(F.col("doc_id") > 4, "en"), "source": F.lit(None).cast("string"), "n_chars": F.length("text").cast("long")})
    return common.durable(x.withColumns({c: F.when(F.col("doc_id") % 2 == 0, F.lit("clash")) for c in CLASHING}), "edge")


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(i, None, i % 2) for i in range(12)] + [(4, 1, None), (None, 1, 1)], "doc_id long, quality int, toxic int").withColumn("score", F.lit("clash"))


@pytest.fixture(scope="module")
def items(spark):
    rows = [(1, " ".join(LONG.split()[100:140])), (1, " ".join(LONG.split()[100:140])), (2, None), (3, ""), (None, "same text"), (4, "question")]
    return spark.createDataFrame(rows, "item_id long, text string").withColumns({c: F.lit("clash") for c in ("id", "n", "part", "t", "w", "window")})


def rows_of(df):
    return [tuple(r) for r in df.collect()]


def test_passages(spark, docs):
    got = rows_of(passages.repeated_passages(docs).select("doc_id", "source_doc_id", "n_words"))
    assert {g[:2] for g in got} == {(6, 5), (11, 10), (12, 10)} and max(n for _, _, n in got) == 60_000 and {n for d, _, n in got if d == 12} == {200}
    spans = common.durable(passages.repeated_passages(docs), "spans")
    cut = passages.cut_passages(docs, spans)
    assert cut.columns == docs.columns
    left = rows_of(cut.select("doc_id", "text"))
    assert {d for d, _ in left} == {d for d, _ in TEXTS} - {6, 12} and len(left) == len(TEXTS) - 2 and dict(left)[11].split() == ["more"]
    assert rows_of(passages.repeated_passages(docs.limit(0))) == [] and passages.cut_passages(docs.limit(0), spans).count() == 0


def test_quality(docs):
    got = quality.query(docs)
    assert got.count() == len(TEXTS) and got.columns == quality.RESULT
    by = {r["doc_id"]: r for r in got.collect()}
    assert by[10]["n_words"] == 60_000 and by[10]["kept"] and by[1]["base_failed"] and not by[5]["kept"]
    x = quality.reject_outliers(docs)
    assert x.columns == docs.columns and {r[0] for r in rows_of(x.select("doc_id"))} == {10, 11, 12}
    assert quality.query(docs.limit(0)).count() == 0 and quality.reject_outliers(docs.limit(0)).count() == 0


def test_records_and_bpe(spark, docs, tmp_path):
    for some, n in ((docs, len(TEXTS)), (docs.limit(0), 0)):
        folder = str(tmp_path / str(n))
        m = common.durable(records.write_records(some, folder), "m")
        assert records.read_records(spark, m, folder).count() == n
    got = rows_of(bpe.encode_table(docs).select("doc_id", "decoded_sha256"))
    assert sorted(map(repr, got)) == sorted(repr((d, hashlib.sha256((t or "").encode()).hexdigest())) for d, t in TEXTS)
    assert bpe.encode_table(docs.limit(0)).count() == 0
    hist = bpe.length_histogram(common.durable(bpe.token_counts(docs), "n"))
    assert hist.agg(F.sum("n_docs")).first()[0] == len(TEXTS)
    assert bpe.length_histogram(common.durable(bpe.token_counts(docs.limit(0)), "n")).count() == 0


def test_leaks(docs, items):
    assert {r[:2] for r in rows_of(contamination.leaks(docs, items))} == {(10, 1), (11, 1), (4, 4)}
    x = contamination.drop_leaking(docs, items)
    assert x.columns == docs.columns and x.count() == len(TEXTS) - 3
    assert contamination.leaks(docs.limit(0), items).count() == 0 == contamination.leaks(docs, items.limit(0)).count()


def test_toxicity(docs, labels):
    for some, known, n in ((docs, labels, len(TEXTS)), (docs, labels.limit(0), len(TEXTS)), (docs.limit(0), labels, 0)):
        got = rows_of(toxicity.query(some, known))
        assert len(got) == n and all(0 <= r[2] <= 1 and r[3] == int(r[2] >= 0.3) for r in got)


def test_languages(docs):
    got = {r[0]: r[2:] for r in rows_of(langid.query(docs))}
    assert got[1] == got[2] == got[3] == got[-5] == ("und", 0.0) and got[10][0] == "en"
    assert langid.query(docs).count() == len(TEXTS) and langid.query(docs.limit(0)).count() == 0
    assert {r[2] for r in rows_of(langid.query(docs.withColumn("lang", F.lit(None).cast("string"))))} == {"und"}


def test_urls(spark):
    rows = [(None, None), (1, "http://a.net/x"), (1, "http://a.net/x"), (2, "http://" + "a." * 20_000 + "com/" + "p/" * 20_000), (3, "://")]
    pages = spark.createDataFrame(rows, "page_id long, url string").withColumns({c: F.lit("clash") for c in ("tokens", "blocked", "_hit", "_given", "t", "n", "all", "html")})
    got = rows_of(urlrules.query(pages))
    assert len(got) == len(rows) and [r[4] for r in got if r[0] == 1] == ["block", "block"]
    assert urlrules.query(pages.limit(0)).count() == 0
    assert urlrules.judge(pages).columns == [*pages.columns, "host", "path", "rule", "verdict"] and urlrules.judge(pages).filter("_hit = 'clash' and _given = 'clash' and tokens = 'clash'").count() == len(rows)


def test_near_duplicates(docs):
    got = rows_of(nearmin.near_duplicates(docs))
    assert len(got) == len(TEXTS)
    by = {r[0]: r for r in got if r[0] is not None}
    assert by[11][2] == 10 and by[6][2] == 5 and by[12][2] == 12 and by[1][1] == by[2][1] == by[3][1] == 0
    x = nearmin.drop_near_duplicates(docs, percent=80)
    assert x.columns == docs.columns
    assert {r[0] for r in rows_of(x.select("doc_id"))} >= {1, 2, 3, 4, 5, 10, 12, None} and not {6, 11} & {r[0] for r in rows_of(x.select("doc_id"))}
    assert nearmin.near_duplicates(docs.limit(0)).count() == 0 and nearmin.drop_near_duplicates(docs.limit(0)).count() == 0


def test_pipeline(spark, docs, items, tmp_path):
    for name, some in (("some", docs), ("none", docs.limit(0))):
        there = tmp_path / name
        some.write.parquet(f"{there}/documents.parquet")
        items.write.parquet(f"{there}/benchmark.parquet")
        got = rows_of(corpus_pipeline.run(spark, str(there)).select("doc_id", "decoded_sha256"))
        # the long text and its copy leak an item, and what is left of the copied part is nothing or new
        assert {d for d, _ in got} <= {12} and len(got) <= 1


def test_mcd_against_brute_force(spark):
    """The estimate written down again in numpy, and that more steps change next to nothing."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    stats = common.durable(quality.with_statistics(docs.select("doc_id", "text", "lang", "source")).drop("text"), "stats")
    got = {r["doc_id"]: r for r in quality.judge(stats).select("doc_id", "lang", "source", "base_failed", "d2", "kept").collect()}
    rows = [r for r in stats.collect() if not r["base_failed"]]
    rate = lambda r: [max(r["word_chars"], 1) / max(r["n_words"], 1), *(1 + 100 * r[c] / max(r[d], 1) for c, d in (("n_symbols", "word_chars"), ("n_capitals", "word_chars"), ("n_marks", "word_chars"), ("n_repeat_words", "n_words")))]
    x = np.array([np.floor(np.log(rate(r)) * 1024 + 0.5) for r in rows])
    lang, cell = np.array([r["lang"] or "" for r in rows]), np.array([f"{r['lang'] or ''}/{r['source'] or ''}" for r in rows])
    n = {c: (cell == c).sum() for c in set(cell)}
    small = {g: sum(n[c] for c in set(cell[lang == g]) if n[c] < quality.LEAST) for g in set(lang)}
    group = np.array([f"1{c}" if n[c] >= quality.LEAST else f"2{g}" if small[g] >= quality.LEAST else "3" for c, g in zip(cell, lang, strict=True)])
    floors = np.array(quality.FLOORS) * 1024

    def distances(v, steps):
        q = np.percentile(v, [25, 50, 75], axis=0)
        mean, cov = q[1], np.diag(np.maximum((q[2] - q[0]) / 1.349, floors) ** 2)
        for step in range(steps + 1):
            d2 = np.einsum("ij,jk,ik->i", v - mean, np.linalg.inv(cov), v - mean)
            if step == steps:
                return d2
            ring = np.floor(np.log1p(d2) * 64)
            inner = np.array([(ring < r).sum() for r in ring]) < quality.COVER * len(v)  # rings go in until they hold the share
            near = v[inner]
            mean = near.mean(0)
            cov = np.cov(near.T, bias=True) * quality.consistency(5, quality.COVER) + np.diag(floors**2)

    changed = 0
    for g in set(group):
        own = group == g
        if own.sum() < quality.LEAST:
            continue
        d2, later = distances(x[own], quality.STEPS), distances(x[own], 4 * quality.STEPS)
        changed += ((d2 <= quality.CUTOFF) != (later <= quality.CUTOFF)).sum()
        for r, want in zip([r for r, o in zip(rows, own, strict=True) if o], d2, strict=True):
            assert abs(got[r["doc_id"]]["d2"] - want) <= 1e-6 * max(1, want)
            assert got[r["doc_id"]]["kept"] == (want <= quality.CUTOFF)
    assert changed <= 0.01 * len(rows)


def test_pieces_are_encoded_as_by_the_library():
    """Lists with equal, odd and no pieces, over block bounds; the ids of one list stand side by side."""
    import pyarrow as pa

    from provspark.llm import records

    e = records.PieceEncoder(records.default_tokenizer())
    texts = ["word", " word", "éè", "日本", "\U0001f600", "\x00\x01", "\n\n", " 12345"]
    lists = [[], texts, texts[::-1], [], ["word"] * 5, []]
    got = list(e.encode(pa.array(lists, pa.list_(pa.string())), 2))
    assert got == [b"".join(e.encode_whole(p) for p in x) for x in lists]
    assert list(e.encode(pa.array([[]], pa.list_(pa.string())))) == [b""]
