"""Language identification by n-gram filters that hold all languages at once.

A Bloom filter has a mask of languages, a bit for each, in every slot (a filter for each language, stored bit-sliced): the masks at an n-gram's
slots, and-ed, are all languages that have the n-gram (every n-gram of every fitted text is put in). A text's n-grams are counted for each language; the share of its n-grams that a
language has is corrected for false positives: for the rate at which n-grams of the other languages' fitted texts are found in that language's filter, be it by the filter's chance or because both
languages have them. The largest corrected share decides (of equal ones the language with more n-grams fitted), and its part of all languages' shares
is the score. N-grams are 4 bytes of lower-cased words with a space before and after.

The filter is fitted on at most about FIT_ROWS labelled texts (by a hash of their id) of those whose labels may be learned; it has SLOTS_EACH slots for each distinct n-gram of them, 2 ** MOST_LOG2 at
most (then false positives grow, and are corrected for). Texts are read whole, whatever their length. Null texts and those without a letter are `und` with score 0; texts whose n-grams no filter has
get the commonest language with score 0. Without any labelled text, as in an empty table, all others are `und` too. Rows are judged one by one, repeated or not; a null doc_id is kept and never learned
from. Only doc_id, text and lang are read, whatever other columns are called.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provspark.llm import textkit
from provspark.llm.common import held_out, may_learn

N = 4
FIT_ROWS = 20_000
HASHES, SLOTS_EACH, LEAST_LOG2, MOST_LOG2 = 3, 8, 16, 23
_ODD = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93], np.uint64)


def ngrams(column: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, n-grams as numbers, bounds of each row's) for blocks of rows."""
    for words in textkit.split_words(pc.utf8_lower(column.cast(pa.large_string())), textkit.NOT_LETTER):
        rows = words.row_starts + np.arange(len(words.row_starts))  # with a space before each row, and one at the end
        d = np.full(len(words.data) + len(rows), 0x20, np.uint8)
        d[np.arange(len(words.data)) + np.repeat(np.arange(1, len(rows)), np.diff(words.row_starts))] = np.where(textkit.NOT_LETTER[words.data], 0x20, words.data)
        n = len(d) - N + 1
        space = d == 0x20
        at = np.flatnonzero(~(space[1 : n + 1] | space[2 : n + 2])) if n > 0 else np.zeros(0, np.int64)
        g = np.zeros(len(at), np.uint32)
        for k in range(N):
            g = (g << np.uint32(8)) | d[at + k]
        yield words.first, g, np.searchsorted(at, rows)


@dataclass
class Filters:
    languages: list[str]  # those with more n-grams first
    slots: np.ndarray  # (words of 64 languages, slots)
    false_rate: np.ndarray

    def masks(self, grams: np.ndarray, word: int) -> np.ndarray:
        out = np.full(len(grams), np.uint64(0xFFFFFFFFFFFFFFFF))
        for k in range(HASHES):
            out &= self.slots[word][_slot(grams, k, self.slots.shape[1])]
        return out


def _slot(grams: np.ndarray, k: int, slots: int) -> np.ndarray:
    return ((grams.astype(np.uint64) + np.uint64(1)) * _ODD[k]) >> np.uint64(65 - int(slots).bit_length())


def build(languages: list[str], lang: np.ndarray, gram: np.ndarray) -> Filters:
    """Filters of the n-grams (gram) of languages (lang: their numbers), with false rates still 0."""
    log2 = int(np.clip(np.ceil(np.log2(max(1, SLOTS_EACH * len(np.unique(gram))))), LEAST_LOG2, MOST_LOG2))
    slots = np.zeros((max(1, -(-len(languages) // 64)), 1 << log2), np.uint64)
    for k in range(HASHES):
        np.bitwise_or.at(slots, (lang // 64, _slot(gram, k, 1 << log2)), np.uint64(1) << (lang % 64).astype(np.uint64))
    return Filters(languages, slots, np.zeros(len(languages)))


def hits(filters: Filters, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Each row's n-grams that each language's filter has, and each row's n-grams."""
    out, total = np.zeros((len(column), len(filters.languages)), np.int64), np.zeros(len(column), np.int64)
    for first, g, bounds in ngrams(column):
        n = np.diff(bounds)
        total[first : first + len(n)] = n
        for w in range(len(filters.slots)):
            masks = filters.masks(g, w)
            for i in range(64 * w, min(64 * w + 64, len(filters.languages))):
                found = np.append(0, np.cumsum((masks >> np.uint64(i % 64)) & np.uint64(1)).astype(np.int64))
                out[first : first + len(n), i] = found[bounds[1:]] - found[bounds[:-1]]
    return out, total


def fit(docs: DataFrame, fit_rows: int = FIT_ROWS) -> Filters:
    """docs: text, lang, and doc_id to choose rows by."""
    rows = docs.filter(may_learn() & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("doc_id", F.col("lang").cast("string"), F.col("text").cast("string"))
    share = min(1.0, fit_rows / max(1, rows.count()))
    some = rows.filter(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < int(share * (1 << 30))).select("lang", "text")

    def work(batches):
        for batch in batches:
            langs = batch.column(0).dictionary_encode()
            which, names = langs.indices.to_numpy(), langs.dictionary.to_pylist()
            keys = [np.zeros(0, np.uint64)]
            for first, g, bounds in ngrams(batch.column(1)):
                keys.append((np.repeat(which[first : first + len(bounds) - 1], np.diff(bounds)).astype(np.uint64) << np.uint64(32)) | g)
            found, n = np.unique(np.concatenate(keys), return_counts=True)
            lang = pa.DictionaryArray.from_arrays(pa.array((found >> np.uint64(32)).astype(np.int32)), pa.array(names, pa.string())).cast(pa.string())
            yield pa.RecordBatch.from_arrays([lang, pa.array((found & np.uint64(0xFFFFFFFF)).astype(np.int64)), pa.array(n.astype(np.int64))], names=["lang", "gram", "n"])

    found = some.mapInArrow(work, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n")).toArrow()  # distinct n-grams of the bounded sample
    coded = found.column("lang").combine_chunks().dictionary_encode() if found.num_rows else None
    if coded is None:
        return Filters([], np.zeros((1, 1), np.uint64), np.zeros(0))
    names = np.array(coded.dictionary.to_pylist(), dtype=object)
    totals = np.bincount(coded.indices.to_numpy(), found.column("n").to_numpy(), len(names))
    order = sorted(range(len(names)), key=lambda i: (-totals[i], names[i]))
    filters = build([names[i] for i in order], np.argsort(order)[coded.indices.to_numpy()], found.column("gram").to_numpy().astype(np.uint32))
    sent = some.sparkSession.sparkContext.broadcast(filters)

    def judge(batches):
        for batch in batches:
            langs, (found, n) = batch.column(0).to_pylist(), hits(sent.value, batch.column(1))
            for name in sorted(set(langs)):
                own = np.array([x == name for x in langs])
                yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([int(n[own].sum())]), pa.array([found[own].sum(0)], pa.list_(pa.int64()))], names=["lang", "n", "found"])

    each = some.mapInArrow(judge, "lang string, n long, found array<long>").select("lang", "n", F.posexplode("found").alias("i", "hits")).groupBy("lang", "i").agg(F.sum("n").alias("n"), F.sum("hits").alias("hits"))
    others = each.collect()  # languages x languages
    for i, name in enumerate(filters.languages):
        some_ = [r for r in others if r["i"] == i and r["lang"] != name and r["n"]]
        filters.false_rate[i] = sum(r["hits"] for r in some_) / max(1, sum(r["n"] for r in some_))
    return filters


def shares(filters: Filters, column: pa.Array) -> np.ndarray:
    """Each row's corrected share of each language; 0 for rows without n-grams."""
    found, n = hits(filters, column)
    rate = found / np.maximum(n, 1)[:, None]
    return np.maximum(0, (rate - filters.false_rate) / np.maximum(1e-9, 1 - filters.false_rate))


def predict(docs: DataFrame, filters: Filters) -> DataFrame:
    """doc_id, lang_pred, score: a row for each row."""
    sent = docs.sparkSession.sparkContext.broadcast(filters)  # 2 ** MOST_LOG2 slots at most

    def work(batches):
        for batch in batches:
            f, text = sent.value, batch.column(1)
            langs, score = ["und"] * batch.num_rows, np.zeros(batch.num_rows)
            if f.languages:
                c = np.round(shares(f, text), 12)
                best, total = c.argmax(1), c.sum(1)  # the commonest language is the first
                letter = pc.match_substring_regex(text.fill_null(""), r"\p{L}").to_numpy(zero_copy_only=False)
                langs = [f.languages[b] if ok else "und" for b, ok in zip(best.tolist(), letter, strict=True)]
                score = np.where(letter & (total > 0), c.max(1) / np.maximum(total, 1e-12), 0.0)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(langs, pa.string()), pa.array(score)], names=["doc_id", "lang_pred", "score"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(work, "doc_id long, lang_pred string, score double")


def query(docs: DataFrame) -> DataFrame:
    return predict(docs, fit(docs)).select("doc_id", held_out().alias("held_out"), "lang_pred", "score")
