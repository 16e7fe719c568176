"""The pipeline operators against brute force, round trips, planted cases and edge cases."""

import collections
import hashlib
import itertools
import re
import time
import zlib

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from provspark.llm import bpe, common, components, contamination, langid, nearmin, passages, quality, queries, records, textkit, toxicity, urlrules

EDGE = [(1, None), (2, ""), (3, "   \n\t "), (4, "word"), (5, "a b c d"), (6, "x " * 3000), (7, "x " * 3000), (None, "no id here at all today"), (8, "same text same text same text"), (8, "same text same text same text"), (9, "é\u2003ß \U0001f600 <|endoftext|> it's")]
SCHEMA = "doc_id long, text string"


def frame(spark, rows=EDGE, schema=SCHEMA):
    return spark.createDataFrame(rows, schema)


def rows_of(df):
    return [tuple(r) for r in df.collect()]


def words(text):
    return (text or "").encode().lower().split()


def shingles(text):
    w = words(text)
    return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def test_words_and_windows():
    texts = ["A b\tc", None, "", " lead", "trail ", "é Ü x"]
    got = [len(w.hashes[w.bounds[r] : w.bounds[r + 1]]) for w in textkit.split_words(pa.array(texts), block=4) for r in range(w.rows())]
    assert got == [len(words(t)) for t in texts]
    two = [w for w in textkit.split_words(pa.array(["a b a b", "a b"]))]
    h = two[0].hashes
    assert h[0] == h[2] == h[4] and h[1] == h[3] == h[5] and h[0] != h[1]


def test_components(spark):
    r = np.random.default_rng(0)
    edges = [(int(a), int(b)) for a, b in r.integers(0, 300, (220, 2))] + [(i, i + 1) for i in range(1000, 1040)]
    parent = {x: x for e in edges for x in e}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        a, b = find(a), find(b)
        parent[max(a, b)] = min(a, b)
    got = dict(rows_of(components.components(spark.createDataFrame(edges, "a long, b long"))))
    linked = {x for a, b in edges if a != b for x in (a, b)}
    assert got == {x: find(x) for x in linked}
    assert rows_of(components.components(spark.createDataFrame([], "a long, b long"))) == []


def test_near_duplicates(spark):
    r = np.random.default_rng(1)
    vocabulary = [f"w{i}" for i in range(500)]
    docs = []
    for g in range(6):
        base = list(r.choice(vocabulary, 12 if g == 5 else 150))
        for c in range(8):
            t = list(base)
            for p in r.choice(len(t), min(c, 3) if g < 5 else 0, replace=False):
                t[p] = "edit"
            docs.append((len(docs), " ".join(t)))
    docs += [(len(docs) + i, t) for i, (_, t) in enumerate(EDGE)] + [(None, "alone without id and quite short")]
    sets = collections.defaultdict(list)
    for i, t in docs:
        if i is not None and shingles(t):
            sets[i].append(shingles(t))
    parent = {i: i for i, _ in docs if i is not None}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = list(sets)
    for a in range(len(ids)):
        for b in range(a):
            if any(100 * len(x & y) >= 85 * len(x | y) for x in sets[ids[a]] for y in sets[ids[b]]):
                p, q = find(ids[a]), find(ids[b])
                parent[max(p, q)] = min(p, q)
    for chunk in (nearmin.CHUNK, 3):
        got = rows_of(nearmin.near_duplicates(frame(spark, docs), chunk=chunk))
        assert len(got) == len(docs)
        assert {r[0]: r[2] for r in got if r[0] is not None} == {i: find(i) for i in parent}
        assert all(r[3] == (r[0] == r[2]) for r in got if r[0] is not None)
    assert rows_of(nearmin.near_duplicates(frame(spark, []))) == []


def test_pipeline_drops_near_copies_from_80_percent(spark, sf):
    base = [f"u{i}" for i in range(110)]
    near = base[:50] + ["edit"] + base[51:70] + ["edit"] + base[71:]  # 106 shingles, 10 of them changed: 96 / 116
    x, y = shingles(" ".join(base)), shingles(" ".join(near))
    assert 0.8 <= len(x & y) / len(x | y) < 0.85
    docs = frame(spark, [(1, " ".join(base)), (2, " ".join(near)), (3, "nothing like the others at all here")])
    assert {r[0] for r in rows_of(corpus_pipeline.near_duplicates(spark, docs, sf))} == {1, 3}
    assert {r[0] for r in rows_of(nearmin.near_duplicates(docs, percent=85)) if r[3]} == {1, 2, 3}


def test_sketch_estimates():
    r = np.random.default_rng(2)
    for n in (30, 400, 5000):
        for j in (0.5, 0.85):
            common_ = r.integers(0, 2**63, int(n * j), dtype=np.uint64) * np.uint64(2)
            rest = r.integers(0, 2**63, (2, (n - len(common_)) // 2), dtype=np.uint64) * np.uint64(2) + np.uint64(1)
            a, b = (nearmin.unpacked(pa.array([nearmin.packed(nearmin.sketch(np.unique(np.concatenate([common_, x]))))])) for x in rest)
            true = len(common_) / (len(common_) + 2 * rest.shape[1])
            assert abs(float(nearmin.estimate((a[0] == b[0]).sum(), (a[1] == b[1]).sum())) - true) < 0.12


def test_chains_align():
    x, y = np.array([0, 5, 10, 200, 205]), np.array([100, 105, 110, 10, 15])
    assert sorted(map(list, passages.chains_of(x, y))) == [[0, 1, 2], [3, 4]]
    crossing = passages.chains_of(np.array([0, 1, 2, 3]), np.array([30, 10, 20, 5]))
    assert all((np.diff(np.array([30, 10, 20, 5])[c]) > 0).all() for c in crossing)
    a = np.arange(100, dtype=np.uint32)
    b = np.delete(a, 50)
    s, e, u, v, same = passages.align(a, b, np.array([10, 70]), np.array([10, 69]))
    assert (s, e, u, v) == (0, 100, 0, 99) and round(same, 2) == 0.99


def test_repeated_passages(spark):
    r = np.random.default_rng(3)
    text = lambda n: " ".join(f"v{i}" for i in r.integers(0, 10**6, n))
    shared, edited = text(70), None
    edited = shared.split()
    edited[35] = "other"
    docs = [(1, text(80) + " " + shared + " " + text(30)), (2, text(60) + " " + " ".join(edited)), (3, text(200)), (4, shared), *((i + 100 if i else None, t) for i, t in EDGE)]
    got = rows_of(passages.repeated_passages(frame(spark, docs)))
    mine = {(d, src): (s, e) for d, s, e, src, *_ in got if d < 100}
    assert mine == {(2, 1): (60, 130), (4, 1): (0, 70)}
    assert {d for d, *_ in got} == {2, 4, 107}
    spans = spark.createDataFrame([(d, s, e) for d, s, e, *_ in got], "doc_id long, start_word int, end_word int")
    kept = dict(rows_of(passages.cut_passages(frame(spark, docs).filter("doc_id is not null"), spans)))
    assert kept[1] == docs[0][1] and kept[2].split() == docs[1][1].split()[:60] and 4 not in kept and 107 not in kept and kept[102] == ""
    assert rows_of(passages.repeated_passages(frame(spark, []))) == []


def test_passages_with_many_edits(spark):
    r = np.random.default_rng(8)
    fresh = lambda n: [f"v{i}" for i in r.integers(0, 10**7, n)]
    docs, want = [], set()
    for share in (0.8, 0.85, 0.9):
        for n in (50, 60, 100):
            for _ in range(20):
                base = fresh(n)
                copy = list(base)
                inner = r.choice(np.arange(1, n - 1), int(n * (1 - share) + 1e-9), replace=False)  # the ends are equal
                for p in inner:
                    copy[p] = "edit"
                i = len(docs) + 1
                docs += [(i, " ".join(fresh(20) + base + fresh(20))), (i + 1, " ".join(fresh(30) + copy + fresh(10)))]
                want.add((i + 1, i, share, n))
    got = {r[:2] for r in rows_of(passages.repeated_passages(frame(spark, docs)).select("doc_id", "source_doc_id"))}
    lost = [w for w in want if w[:2] not in got]
    assert len(got) <= len(want) and not [w for w in lost if w[2] > 0.8 and w[3] > 50], lost
    assert len(lost) <= 0.02 * len(want), lost


def test_exact_passages_against_brute_force(spark, sf):
    """Every run of 50 words that an earlier document has is covered by what is found."""
    rows = rows_of(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").filter("text is not null"))
    first, runs = {}, collections.defaultdict(list)
    for i, t in sorted(rows):
        w = words(t)
        for p in range(len(w) - 49):
            key = hash(tuple(w[p : p + 50]))
            if first.setdefault(key, i) != i:
                runs[i].append(p)
    found = collections.defaultdict(set)
    for i, s, e in rows_of(passages.repeated_passages(spark.read.parquet(f"{sf}/documents.parquet")).select("doc_id", "start_word", "end_word")):
        found[i] |= set(range(s, e))
    want = {(i, p + k) for i, ps in runs.items() for p in ps for k in range(50)}
    lost = {(i, p) for i, p in want if p not in found[i]}
    assert want and len(lost) <= 0.002 * len(want), len(lost)


def test_common_passages_take_one_source_for_each_batch(spark):
    r = np.random.default_rng(13)
    fresh = lambda n: [f"v{i}" for i in r.integers(0, 10**7, n)]
    shared, piece = fresh(60), fresh(30)
    docs = [(i, " ".join(fresh(20) + shared + fresh(20))) for i in range(100)] + [(200 + i, " ".join(fresh(20) + piece + fresh(30))) for i in range(60)]
    whole = piece + fresh(30)  # its first half is common, the whole is in two documents only
    docs += [(300, " ".join(fresh(9) + whole + fresh(9))), (301, " ".join(fresh(30) + whole + fresh(30)))]
    got = rows_of(passages.repeated_passages(frame(spark, docs).repartition(3)).select("doc_id", "source_doc_id", "start_word", "end_word"))
    by = collections.defaultdict(list)
    for d, s, a, b in got:
        by[d].append((s, a, b))
    assert set(by) == set(range(1, 100)) | {301} and by[301] == [(300, 30, 90)]
    assert all(any((a, b) == (20, 80) for _, a, b in by[d]) for d in range(1, 100))
    assert sum(map(len, by.values())) <= 3 * len(by)  # links to representatives, not all pairs


def test_passages_of_common_seeds_only(spark):
    """Every piece of a passage is in ten earlier documents, the first of which differs from piece to piece, and edits part the pieces: no seed, nor run of seeds, is rare."""
    r = np.random.default_rng(21)
    fresh = lambda n: [f"v{i}" for i in r.integers(0, 10**7, n)]
    pieces = [fresh(12) for _ in range(7)]
    docs = [(10 * k + i, fresh(30) + p + fresh(30)) for k, p in enumerate(pieces) for i in range(10)]
    joined = lambda n: [w for p in pieces for w in p + fresh(n)]
    docs += [(1000 + i, fresh(20) + joined(1 + i % 2) + fresh(20)) for i in range(2)] + [(2000, fresh(90))]
    got = rows_of(passages.repeated_passages(frame(spark, [(i, " ".join(t)) for i, t in docs])).select("doc_id", "source_doc_id", "start_word", "end_word"))
    assert [x[:2] for x in got] == [(1001, 1000)] and got[0][2] <= 32 and got[0][3] >= 100


def test_unlinked_matches_against_brute_force(spark):
    """All documents of a pair of seeds are matched, but for those that spans join, whatever their number."""
    seeds = [(d, p, s) for d in range(1, 41) for p, s in ((5, 7), (25, 8), (90, 9))] + [(50, 1, 7), (50, 30, 11), (51, 9, 7), (51, 44, 11), (52, 9, 7), (52, 70, 8)]
    shared = spark.createDataFrame([(s, d, p, 1, 5, s != 11) for d, p, s in seeds], passages.MATCHES)
    spans = [(d, 0, 60, 1, 0, 60) for d in range(2, 38)] + [(39, 0, 60, 38, 0, 60)]
    found = rows_of(passages.unlinked(shared, spark.createDataFrame(spans, "doc_id long, start_word int, end_word int, source_doc_id long, source_start int, source_end int")))
    of = {d: 1 for d in range(1, 38)} | {38: 38, 39: 38, 40: 40}
    want = {(d, p, e, p) for d in of for e in of if e < d and of[e] != of[d] for p in (5, 25)} | {(51, 9, 50, 1), (51, 44, 50, 30)}
    assert set(found) == want


def test_common_line_gives_rows_for_passages_only(spark, monkeypatch):
    """A line of 25 words in 300 documents isn't matched between all of them, but those with an edited passage about it, of which no other run of four words is equal, are found: the same words, and with two put in."""
    r = np.random.default_rng(23)
    fresh = lambda n: [f"v{i}" for i in r.integers(0, 10**7, n)]
    edited = lambda t: ["edit" if k % 4 == 3 else w for k, w in enumerate(t)]
    line = fresh(25)
    docs = [(i, fresh(60) + line + fresh(60)) for i in range(300)]
    for i, put in ((1000, []), (1002, fresh(2))):
        left, right = fresh(16), fresh(24)
        docs += [(i, fresh(30) + left + line + right + fresh(30)), (i + 1, fresh(9) + edited(left) + line[:13] + put + line[13:] + edited(right) + fresh(40))]
    rows, write = {}, passages.durable

    def counted(df, name):
        out = write(df, name)
        rows[name] = out.count()
        return out

    monkeypatch.setattr(passages, "durable", counted)
    got = rows_of(passages.repeated_passages(frame(spark, [(i, " ".join(t)) for i, t in docs])).select("doc_id", "source_doc_id", "n_words"))
    assert {x[:2] for x in got} == {(1001, 1000), (1003, 1002)} and min(x[2] for x in got) >= 50
    assert rows["rest"] <= 2 * len(docs)


def test_passages_are_aligned_in_two_passes_and_leave_no_shuffle_files(spark, monkeypatch):
    """Shuffle files of a step are gone before the next one writes its own, and what the second search matched is aligned in one pass."""
    r = np.random.default_rng(29)
    fresh = lambda n: [f"v{i}" for i in r.integers(0, 10**7, n)]
    shared, line = fresh(60), fresh(30)
    docs = [(i, fresh(20) + (shared if i % 2 else line) + fresh(30)) for i in range(60)]
    files = lambda: set(re.findall(r"shuffle_\d+_\w+\.data", spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles().mkString(" ")))
    write, align, before, left, passes = passages.durable, passages.aligned, files(), [], []

    def counted(df, name):
        out = write(df, name)
        for _ in range(50):  # they are removed in the background
            if not files() - before:
                break
            time.sleep(0.1)
        left.extend([name] * bool(files() - before))
        return out

    monkeypatch.setattr(passages, "durable", counted)
    monkeypatch.setattr(passages, "aligned", lambda *a, **b: passes.append(1) or align(*a, **b))
    got = rows_of(passages.repeated_passages(frame(spark, [(i, " ".join(t)) for i, t in docs])).select("doc_id"))
    assert {x[0] for x in got} == set(range(3, 60, 2)) and not left and len(passes) == 2
    assert spark.conf.get("spark.sql.classic.shuffleDependency.fileCleanup.enabled", "false") == "false"


def test_chains_of_as_many_matches(spark):
    r = np.random.default_rng(30)
    for _ in range(50):
        x, y = np.sort(r.integers(0, 300, 40)), r.integers(0, 300, 40)
        order = np.lexsort((y, x))
        every = passages.chains_of(x[order], y[order])
        assert sorted(i for c in every for i in c) == list(range(40))
        assert all((np.diff(x[order][c]) > 0).all() and (np.diff(x[order][c]) <= passages.MAX_GAP).all() and (np.diff(y[order][c]) > 0).all() and (np.diff(y[order][c]) <= passages.MAX_GAP).all() for c in every)
        assert [c.tolist() for c in passages.chains_of(x[order], y[order], least=2)] == [c.tolist() for c in every if len(c) > 1]
        a, b = r.integers(0, 9, r.integers(0, 30)), r.integers(0, 9, r.integers(0, 30))
        row = [0] * (len(b) + 1)
        for w in a:
            new = [0]
            for j in range(len(b)):
                new.append(row[j] + 1 if b[j] == w else max(row[j + 1], new[j]))
            row = new
        assert passages._common(a, b) == row[-1]


def test_passages_in_pieces(spark):
    r = np.random.default_rng(9)
    fresh = lambda n: [f"v{i}" for i in r.integers(0, 10**7, n)]
    whole = fresh(60)
    parts = [whole[s : s + 30] for s in (0, 10, 20, 30)]  # every run of up to 20 words has an earlier document
    docs = [(i, fresh(40) + p + fresh(40)) for i, p in enumerate(parts)] + [(10, fresh(20) + whole + fresh(20)), (11, fresh(10) + whole + fresh(50))]
    got = {(d, src): (s, e) for d, s, e, src, *_ in rows_of(passages.repeated_passages(frame(spark, [(i, " ".join(t)) for i, t in docs])))}
    assert got == {(11, 10): (10, 70)}


def test_leaks(spark, sf):
    docs, items = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet")
    normal = lambda t: " " + " ".join("".join(c if c.isalpha() else " " for c in t.lower()).split()) + " "
    d, b = rows_of(docs.select("doc_id", "text")), rows_of(items.select("item_id", "text"))
    want = {(i, j) for i, t in d for j, q in b if normal(q) in normal(t)}
    got = {r[:2] for r in rows_of(contamination.leaks(docs, items))}
    assert got == want and want
    parts = {r[:2] for r in rows_of(contamination.leaks(docs, items, index_bytes=2000))}
    assert parts == want
    assert rows_of(contamination.leaks(frame(spark), items)) == [] == rows_of(contamination.leaks(docs, items.limit(0)))
    qa = spark.createDataFrame([(1, "alpha beta gamma delta epsilon zeta", "eta theta iota kappa lambda")], "item_id long, question string, answer string")
    some = frame(spark, [(1, "x alpha beta gamma delta epsilon zeta eta theta iota kappa lambda y"), (2, "alpha beta gamma delta epsilon zeta but no answer")])
    assert {r[:2] for r in rows_of(contamination.leaks(some, qa))} == {(1, 1)}


def test_leaks_of_short_items_and_answers(spark):
    q = "which of the old rivers runs north through the hills"
    items = [(1, q, "danube"), (2, q, "1867"), (3, "capital of peru", "lima"), (4, "12 + 30", "42"), (5, "", "")]
    docs = [(1, f"{q} ? The Danube ."), (2, f"{q} : 1867"), (3, f"{q} and nothing else, 1866"), (4, "The capital of Peru is Lima"), (5, "the capital of Chile, Lima; of Peru"), (6, "12 + 30 = 42"), (7, "12 + 30 = 43")]
    got = {r[:2] for r in rows_of(contamination.leaks(frame(spark, docs), spark.createDataFrame(items, "item_id long, question string, answer string")))}
    assert got == {(1, 1), (2, 2), (4, 3), (6, 4)}
    text = spark.createDataFrame([(7, "twice two is 4")], "item_id long, text string")
    assert {r[:2] for r in rows_of(contamination.leaks(frame(spark, [(1, "so Twice two is 4, yes"), (2, "twice two is 5")]), text))} == {(1, 7)}


def test_wand_finds_what_all_scores_find():
    r = np.random.default_rng(4)
    text = lambda n: " ".join(f"{chr(97 + i % 26)}{chr(97 + i // 26)}" for i in r.integers(0, 200, n))
    items = [text(20) for _ in range(60)]
    hashes = contamination.words_of(items)
    df = collections.Counter(t for w in hashes for t in set(w.tolist()))
    part = contamination.build([(i, [w[:10], w[10:]], [w[:10], w[10:]]) for i, w in enumerate(hashes)], df, 60, 20.0)
    column = pa.array([text(40) + " " + items[i] + " " + text(40) for i in range(20)])
    some = 0
    for w in textkit.split_words(column, textkit.NOT_LETTER):
        found = {(row, s, i): score for row, s, i, score in contamination.retrieve(part, w, 0.4)}
        for row in range(w.rows()):
            n = w.bounds[row + 1] - w.bounds[row]
            for s in range(0, max(1, n - 64 + 16), 16):
                words_ = set(w.hashes[w.bounds[row] + s : min(w.bounds[row + 1], w.bounds[row] + s + 64)].tolist())
                for i, item in enumerate(hashes):  # BM25 by its definition
                    tf = collections.Counter(item.tolist())
                    each = {t: np.log1p((60 - df[t] + 0.5) / (df[t] + 0.5)) * c * 2.2 / (c + 1.2 * (0.25 + 0.75 * len(item) / 20)) for t, c in tf.items()}
                    score = sum(v for t, v in each.items() if t in words_) / sum(each.values())
                    assert (score >= 0.4) == ((row, w.bounds[row] + s, i) in found)
                    if score >= 0.4:
                        some += 1
                        assert abs(found[row, w.bounds[row] + s, i] - score) < 1e-9
    assert some > 60


def test_leaks_do_not_depend_on_rounds(spark, sf):
    docs, items = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet")
    more = items.unionByName(items.selectExpr("item_id + 1000 as item_id", "concat(text, ' ', text, ' ', text) as text")).unionByName(items.selectExpr("item_id + 2000 as item_id", "substring(text, 1, 12) as text"))
    one = sorted(rows_of(contamination.leaks(docs, more)))
    assert one and sorted(rows_of(contamination.leaks(docs, more, index_bytes=2000))) == one
    known = {r[:2]: r for r in rows_of(contamination.leaks(docs, items))}
    assert {(r[0], r[1]) for r in one if r[1] < 1000} == set(known)


def test_bpe_round_trip(spark):
    e = bpe.encoding(bpe.default_ranks())
    long = "word " * 40000 + "x" * 5000
    for t in [x or "" for _, x in EDGE] + [long]:
        ids = bpe.encode(t, bpe.default_ranks())
        assert ids.tolist() == e.encode_ordinary(t) and bpe.decode(ids, bpe.default_ranks()) == t.encode()
    got = rows_of(bpe.encode_table(frame(spark)))
    assert sorted((r[3] for r in got)) == sorted(hashlib.sha256((t or "").encode()).hexdigest() for _, t in EDGE)
    h = {r["n_tokens"]: r for r in bpe.length_histogram(bpe.token_counts(frame(spark)), 4).collect()}
    n = sorted(len(e.encode_ordinary(t or "")) for _, t in EDGE)
    for k, r in h.items():
        assert (r["n_docs"], r["n_at_least"], r["n_at_most"], r["tokens_at_least"]) == (n.count(k), sum(x >= k for x in n), sum(x <= k for x in n), sum(x for x in n if x >= k))
        assert (r["truncated_total"], r["total"]) == (sum(min(x, k) for x in n), sum(n))
    hist = bpe.length_histogram(bpe.token_counts(frame(spark)))
    assert {r[0]: r[2] for r in rows_of(bpe.at_limits(hist, [3, 100]))} == {k: sum(min(x, k) for x in n) for k in (3, 100)}
    assert rows_of(bpe.length_quantiles(hist, [0.5])) == [(0.5, n[(len(n) + 1) // 2 - 1])]


def test_records(spark, tmp_path):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(records.default_tokenizer())
    m = common.durable(records.write_records(frame(spark), str(tmp_path), shards=3), "m")
    got = sorted(rows_of(records.read_records(spark, m, str(tmp_path))), key=lambda r: r[1])
    start = 0
    assert t.token_to_id("<|endoftext|>") in t.encode(EDGE[-1][1], add_special_tokens=False).ids  # the library finds its added token in a text
    for (doc, text), r in zip(sorted(EDGE, key=lambda x: (-1 if x[0] is None else x[0], x[1] or "")), got, strict=True):
        ids = np.array([*t.encode(text or "", add_special_tokens=False).ids, 0], "<u4")
        assert r[:4] == (doc, start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)
    shard = got[0][4]
    every = list(records.read_shard(str(tmp_path), shard))
    assert [x[1].tolist() for x in records.read_at(str(tmp_path), shard, [len(every) - 1, 0])] == [every[-1][1].tolist(), every[0][1].tolist()]
    assert records.crc32c_short(b"123456789") == 0xE3069283  # the check value of CRC-32C
    r = np.random.default_rng(5)
    messages = [r.bytes(int(n)) for n in [*range(0, 300, 7), 127, 128, 129, 1000, 5000]]
    assert records.crc32c(messages).tolist() == [records.crc32c_short(m) for m in messages] and records.crc32c([]).tolist() == []
    raw = bytearray(records.frame(b"payload"))
    raw[14] ^= 1
    with pytest.raises(ValueError):
        records.unframe(raw)


def test_records_of_one_id_are_dealt_over_shards(spark, tmp_path):
    rows = [(None, f"text {i}") for i in range(200)] + [(7, f"more {i}") for i in range(200)] + [(i, "x") for i in range(100)]
    m = common.durable(records.write_records(frame(spark, rows), str(tmp_path), shards=10), "m")
    assert m.agg(F.max("n_docs")).first()[0] <= 120
    got = sorted(rows_of(records.read_records(spark, m, str(tmp_path))), key=lambda r: r[1])
    assert [r[0] for r in got] == sorted((r[0] for r in rows), key=lambda x: -1 if x is None else x)
    assert [r[1] for r in got] == [0, *np.cumsum([r[2] for r in got])[:-1].tolist()]
    empty = common.durable(records.write_records(frame(spark, []), str(tmp_path / "none")), "m")
    assert rows_of(records.read_records(spark, empty, str(tmp_path / "none"))) == []


@pytest.mark.parametrize("name", ["op2_quality", "op9_urls"])
def test_twin(spark, sf, name):
    con = duckdb.connect()
    for t in ("documents", "pages"):
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    rel = con.execute(queries.ORACLES[name])
    names = [c[0] for c in rel.description]
    df = queries.QUERIES[name](spark, sf)
    assert sorted(map(repr, rows_of(df.select(names)))) == sorted(map(repr, rel.fetchall()))


def test_quality_edges(spark):
    x = frame(spark).withColumns({"lang": F.lit(None).cast("string"), "source": F.lit("s"), "kept": F.lit(7)})
    got = rows_of(quality.query(x))
    assert len(got) == len(EDGE)
    by = {r[0]: r for r in got}
    assert by[1][1:6] == (0, 0, 0, 0, 0) and by[6][1] == 3000 and by[6][5] == 3000 and not any(r[7] for r in got)
    assert quality.reject_outliers(x).columns == x.columns
    assert rows_of(quality.query(x.limit(0))) == []


def test_url_edges(spark):
    urls = [None, "", "nourl", "http://A.NET", "http://a.net/x", "https://x.example.net/en/1", "ftp://example.com/de/?q", "x://b.org/fr/a#b", "http://c.com/z", "http://c.com/z"]
    got = {(r[1], r[2]): (r[3], r[4]) for r in rows_of(urlrules.query(frame(spark, list(enumerate(urls)), "page_id long, url string")))}
    assert got[("", "")] == (None, "allow") and got[("a.net", "")][0] is None and got[("a.net", "/x")] == ("net/", "block")
    assert got[("x.example.net", "/en/1")] == ("example.net/en/", "allow") and got[("example.com", "/de/")] == ("example.com/de/", "block") and got[("b.org", "/fr/a")] == ("org/fr/", "allow")
    assert urlrules.query(frame(spark, [], "page_id long, url string")).count() == 0


def test_rules_of_wide_urls(spark):
    rows = [([f"w{i}" for i in range(30)] + ["y", "z"], True)] * 10 + [([f"w{i}" for i in range(30)] + [x], False) for x in "yz" for _ in range(10)]
    rows += [([f"v{i}", f"u{i}"], True) for i in range(150) for _ in range(2)] + [([f"{x}{i}"], False) for i in range(150) for x in "vu"]
    got = {tuple(sorted(r[0])): r[1:] for r in rows_of(urlrules.mine(spark.createDataFrame(rows, "tokens array<string>, blocked boolean")).select("tokens", "n", "n_blocked"))}
    assert got == {("y", "z"): (10, 10)} | {(f"u{i}", f"v{i}"): (2, 2) for i in range(150)}


def test_mining_by_growth_and_by_levels_agree(spark):
    r = np.random.default_rng(12)
    rows = [([f"t{i}" for i in sorted(r.choice(9, r.integers(1, 6), replace=False).tolist())],) for _ in range(400)]
    rows = [(t, ("t1" in t and "t2" in t) or ("t3" in t and r.random() < 0.95)) for (t,) in rows]
    x = spark.createDataFrame(rows, "tokens array<string>, blocked boolean")
    want = []
    for k in (1, 2, 3):
        for c in itertools.combinations([f"t{i}" for i in range(9)], k):
            hit = [b for t, b in rows if set(c) <= set(t)]
            if sum(hit) >= 0.02 * len(rows) and sum(hit) >= 0.9 * len(hit) and not any(set(w[0]) < set(c) for w in want):
                want.append((c, len(hit), sum(hit)))
    for widest in (16, 2):
        got = [(tuple(sorted(r_["tokens"])), r_["n"], r_["n_blocked"]) for r_ in urlrules.mine(x, support=0.02, widest=widest).collect()]
        assert sorted(got) == sorted(want) and want


def test_urls_that_only_share_a_suffix_with_blocked_ones_are_allowed(spark):
    urls = [f"http://a{i}.example.com/de/x" for i in range(50)] + [f"http://b{i}.com/en/" for i in range(50)] + [f"http://c{i}.net/" for i in range(50)]
    got = {r[0]: r[4] for r in rows_of(urlrules.query(frame(spark, list(enumerate(urls)), "page_id long, url string")))}
    assert all(v == ("allow" if 50 <= i < 100 else "block") for i, v in got.items())


def test_languages_held_out(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = langid.query(docs).join(docs.select("doc_id", "lang"), "doc_id").filter("held_out and lang_pred <> 'und'")
    right, n = got.agg(F.count_if(F.col("lang") == F.col("lang_pred")), F.count(F.lit(1))).first()
    assert right >= 0.97 * n
    edge = {r[0]: r[2] for r in rows_of(langid.query(frame(spark, [*EDGE, (10, "123 !?")]).withColumn("lang", F.lit(None).cast("string"))))}
    assert edge[1] == edge[2] == edge[10] == "und"


def test_filters_hold_all_languages(spark):
    r = np.random.default_rng(11)
    texts = {lang: [" ".join("".join(r.choice(list(letters), 4)) for _ in range(40)) for _ in range(30)] for lang, letters in {"aa": "abcdefgh", "bb": "efghijkl", "cc": "abijklmn"}.items()}
    rows = [(i, t, lang) for i, (t, lang) in enumerate((t, lang) for lang, ts in texts.items() for t in ts)]
    learn = [(i, t, lang) for i, t, lang in rows if zlib.crc32(str(i).encode()) % 4 != 2]
    grams = lambda t: {g for w in t.split() for p in [f" {w} "] for g in (p[k : k + 4] for k in range(len(p) - 3))}
    own = {lang: set().union(*(grams(t) for _, t, x in learn if x == lang)) for lang in texts}
    f = langid.fit(frame(spark, rows, "doc_id long, text string, lang string"))
    assert set(f.languages) == set(texts)
    every = sorted(set().union(*own.values()))
    masks = f.masks(np.array([int.from_bytes(g.encode(), "big") for g in every], np.uint32), 0)
    extra = 0
    for g, m in zip(every, masks.tolist(), strict=True):
        have = {lang for i, lang in enumerate(f.languages) if m >> i & 1}
        want = {lang for lang in own if g in own[lang]}
        assert want <= have
        extra += len(have - want)
    assert extra <= 0.15 * 2 * len(every)
    assert len([g for g in every if sum(g in x for x in own.values()) > 1]) > 0
    for i, lang in enumerate(f.languages):  # the false rate by brute force, but for the filter's chance
        n = [g in own[lang] for _, t, x in learn if x != lang for w in t.split() for g in (f" {w} "[k : k + 4] for k in range(len(w) - 1))]
        assert 0 <= f.false_rate[i] - sum(n) / len(n) < 0.15


def test_toxicity_held_out(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    got = toxicity.query(docs, labels).join(labels, "doc_id").filter("held_out")
    tp, fp, fn = got.agg(*(F.expr(f"count_if(predicted = {p} and toxic = {y})") for p, y in ((1, 1), (1, 0), (0, 1)))).first()
    assert tp >= 0.85 * (tp + fn) and fp <= 0.1 * tp
    assert len(rows_of(toxicity.query(frame(spark), labels.limit(0)))) == len(EDGE)


def test_pipeline(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    now = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        now = common.durable(stage(spark, now, sf), "stage")
        assert now.columns == docs.columns, name
    out = corpus_pipeline.STAGES[-1][1](spark, now, sf)
    assert out.count() == now.count() > 0.5 * docs.count()
    text = {r[0]: r[1] for r in rows_of(now.select("doc_id", "text"))}
    assert all(r["decoded_sha256"] == hashlib.sha256(text[r["doc_id"]].encode()).hexdigest() for r in out.collect())
    assert now.groupBy("text").count().filter("count > 1").count() == 0
