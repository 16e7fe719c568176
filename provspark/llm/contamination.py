"""Benchmark decontamination: a BM25 inverted index of the test items, searched by block-max WAND with every training passage as a query.

Items are indexed in parts of about ITEMS, dealt by a hash of their id, in blocks of BLOCK. The index keeps for each term its postings (item, impact) by block, and its largest impact in each block.
An impact is a term's BM25 weight in an item, by document frequencies and the mean length of all items, over the sum of the item's own, so an item found whole scores about 1 and no other item changes
that by more than its terms' frequencies. Passages are windows of WINDOW words (for a longer item the next power of 2 that holds it), a quarter of that apart; items of different windows have different parts.

The search handles many passages at once. The largest impacts of a passage's terms in a block add up to the block's bound: blocks below the threshold are skipped. In the others the terms, by largest
impact, are parted at the pivot where the bounds of the lesser ones reach the threshold: only items with a term from the pivot on can score so much, and only their scores are added up. So
all items at or above the threshold are retrieved, and none else is scored without need. A retrieved item counts as leaked if in the passage and a window around it the word
pairs of its question and those of its answer are found to the share OVERLAP each (the word, if it is only one; digits are words where it has any); items without such
columns are halved. Items of fewer than LEAST_ITEM words are leaked where they are found whole.

The index is built by the executors, a part in a task, and stored. It goes to the executors in rounds of INDEX_BYTES at most (or one part), each of which reads all texts once; with more than one, each
round's leaks are stored before the next, so driver and tasks hold one round only. What is found doesn't depend on rounds or parts. Texts are read whole, whatever their length, in blocks.
Null texts and those without words match nothing; neither do items without words and digits, nor rows without an id. Repeated rows give the same pair once. Empty tables give no rows. Only doc_id and text,
and item_id, question and answer or text, are read, whatever other columns are called.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provspark.llm import textkit
from provspark.llm.common import durable

WINDOW, BLOCK, ITEMS = 64, 16, 512
INDEX_BYTES = 32 << 20
K1, B = 1.2, 0.75
THRESHOLD, OVERLAP, LEAST_ITEM = 0.5, 0.5, 8
#: Words of passages that are looked at together.
AT_ONCE = 1 << 18
#: As NOT_LETTER, but digits are no separators.
NOT_WORD = textkit.NOT_LETTER & np.array([not chr(b).isdigit() for b in range(256)])


@dataclass
class Part:
    """An index of some items, all arrays: terms (sorted hashes), postings by term and block, largest impacts by term and block (with a last row of zeros), and what each half of the items is verified by
    (see half). edges: where each term's postings in each block begin, and end in the last."""

    window: int
    items: np.ndarray
    terms: np.ndarray
    edges: np.ndarray
    item: np.ndarray
    impact: np.ndarray
    bounds: np.ndarray
    halves: list[tuple[tuple[np.ndarray, bool, bool], ...]]

    def lookup(self, hashes: np.ndarray) -> np.ndarray:
        """Numbers of terms, len(terms) for words that no item has."""
        at = np.searchsorted(self.terms, hashes)
        at[at == len(self.terms)] = 0
        return np.where(self.terms[at] == hashes, at, len(self.terms)).astype(np.int32)

    def score(self, terms: np.ndarray) -> np.ndarray:
        """Of every item, for a passage of distinct terms."""
        first, last = self.edges[terms, 0], self.edges[terms, -1]
        n = last - first
        at = np.repeat(first - np.cumsum(n) + n, n) + np.arange(n.sum())
        return np.bincount(self.item[at], self.impact[at], len(self.items))


def window_of(words: int) -> int:
    """The passage's words for an item of so many."""
    return max(WINDOW, 1 << (int(words) - 1).bit_length())


def _pairs(words: np.ndarray) -> np.ndarray:
    return np.unique(words[:-1] * np.uint64(0x9E3779B97F4A7C15) + words[1:]) if len(words) > 1 else words


def half(words: np.ndarray, every: np.ndarray | None = None) -> tuple[np.ndarray, bool, bool]:
    """Word pairs of a question or an answer, or its only word; whether digits count as words, as they do where it has any; and whether it is one word. every: its words with digits."""
    digits = every is not None and not np.array_equal(words, every)
    words = every if digits else words
    return _pairs(words), digits, len(words) == 1


def words_of(texts: list[str | None], apart: np.ndarray = textkit.NOT_LETTER) -> list[np.ndarray]:
    return [w.hashes[w.bounds[r] : w.bounds[r + 1]] for w in textkit.split_words(pc.utf8_lower(pa.array(texts, pa.string())), apart) for r in range(w.rows())]


class Short:
    """Items of fewer than LEAST_ITEM words, to be found whole: question and answer word for word, digits being words, at most WINDOW words apart. Items (id, [question's words, answer's words])."""

    def __init__(self, items: list[tuple[int, list[np.ndarray]]]):
        self.by_length: dict[int, dict[int, list[tuple[int, np.ndarray]]]] = {}
        for i, runs in items:
            runs = sorted((x for x in runs if len(x)), key=len)
            if runs:
                key = int(self._runs(runs[-1], len(runs[-1]))[0])
                self.by_length.setdefault(len(runs[-1]), {}).setdefault(key, []).append((i, runs[0] if len(runs) > 1 else runs[0][:0]))
        self.keys = {n: np.array(sorted(x), np.uint64) for n, x in self.by_length.items()}

    @staticmethod
    def _runs(words: np.ndarray, n: int) -> np.ndarray:
        return textkit.windows(textkit.Words(0, np.array([0, len(words)]), words, words, words, words, words), n)[0]

    def found(self, every: textkit.Words) -> Iterator[tuple[int, int, int]]:
        """(row, item's id, number of the first word) of the first place of each item in each row."""
        seen = set()
        for n, keys in self.keys.items():
            h, at = textkit.windows(every, n)
            row = every.row_of()
            for k in np.flatnonzero(np.isin(h, keys)).tolist():
                p, r = int(at[k]), int(row[at[k]])
                for i, other in self.by_length[n][int(h[k])]:
                    if (r, i) in seen:
                        continue
                    m = len(other)
                    lo, hi = max(int(every.bounds[r]), p - WINDOW - m), min(int(every.bounds[r + 1]), p + n + WINDOW + m)
                    near = every.hashes[lo:hi]
                    places = lo + np.flatnonzero((np.lib.stride_tricks.sliding_window_view(near, m) == other).all(1)) if m and len(near) >= m else np.zeros(0, np.int64)
                    if not m or ((places + m <= p) | (places >= p + n)).any():
                        seen.add((r, i))
                        yield r, i, p


def build(items: list[tuple], df: dict[int, int], n_items: int, mean: float) -> Part:
    """The index of items (id, [question's words, answer's words], and the same with digits as words), all of one window. df: of how many of all n_items a term is; mean: their mean length."""
    items = sorted(items, key=lambda x: (x[0], [h.tolist() for h in x[1]]))
    whole = [np.concatenate(x[1]) for x in items]
    rows = []
    for i, w in enumerate(whole):
        t, tf = np.unique(w, return_counts=True)
        n = np.array([df[x] for x in t.tolist()], np.float64)
        weight = np.log1p((n_items - n + 0.5) / (n + 0.5)) * tf * (K1 + 1) / (tf + K1 * (1 - B + B * len(w) / mean))
        rows.append((t, np.full(len(t), i), weight / weight.sum()))
    t, item, impact = (np.concatenate([r[k] for r in rows]) for k in range(3))
    order = np.lexsort((item, t))
    t, item, impact = t[order], item[order], impact[order]
    terms, starts = np.unique(t, return_index=True)
    blocks = -(-len(items) // BLOCK)
    number = np.searchsorted(terms, t)
    bounds = np.zeros((len(terms) + 1, blocks), np.float32)
    np.maximum.at(bounds, (number, item // BLOCK), impact.astype(np.float32) * np.float32(1 + 1e-6))
    edges = np.zeros((len(terms) + 1, blocks + 1), np.int32)
    edges[:-1, :-1] = np.searchsorted(number * blocks + item // BLOCK, np.arange(len(terms) * blocks)).reshape(-1, blocks)
    edges[:-1, -1] = np.append(starts[1:], len(t))
    return Part(window_of(max(map(len, whole))), np.array([x[0] for x in items], np.int64), terms, edges, item, impact, bounds, [tuple(half(*h) for h in zip(*x[1:], strict=True)) for x in items])


def wand(part: Part, terms: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(passage, item's number, score) of all items at or above the threshold. terms: a row of distinct term numbers for each passage, filled up with len(part.terms)."""
    bound = np.zeros((len(terms), part.bounds.shape[1]), np.float32)
    for c in range(terms.shape[1]):
        bound += part.bounds[terms[:, c]]
    passage, block = np.nonzero(bound >= threshold - 1e-4)  # all other blocks are skipped
    if not len(passage):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
    some = terms[passage]
    most = part.bounds[some, block[:, None]]
    order = np.argsort(most, 1)
    below = np.take_along_axis(most, order, 1).cumsum(1) < threshold - 1e-4
    opens = np.empty_like(below)
    np.put_along_axis(opens, order, ~below, 1)  # from the pivot on
    lo, hi = part.edges[some, block[:, None]], part.edges[some, block[:, None] + 1]
    n = (hi - lo).ravel()
    at = np.repeat(lo.ravel() - np.cumsum(n) + n, n) + np.arange(n.sum())
    cell = np.repeat(np.repeat(np.arange(len(some)), terms.shape[1]), n) * BLOCK + part.item[at] % BLOCK
    opened = np.zeros(len(some) * BLOCK, bool)
    opened[cell[np.repeat(opens.ravel(), n)]] = True
    scored = opened[cell]
    score = np.bincount(cell[scored], part.impact[at][scored], len(opened))
    found = np.flatnonzero(score >= threshold)
    return passage[found // BLOCK], block[found // BLOCK] * BLOCK + found % BLOCK, score[found]


def retrieve(part: Part, words: textkit.Words, threshold: float) -> Iterator[tuple[int, int, int, float]]:
    """(row, first word of the passage, item's number, score) of all items at or above the threshold."""
    none, w = len(part.terms), part.window
    ids = part.lookup(words.hashes)
    known = np.append(0, np.cumsum(ids < none))
    first, last = words.bounds[:-1], words.bounds[1:]
    step = max(1, w // 4)
    count = np.maximum(1, -(-(last - first - w) // step) + 1) * (last > first)
    row = np.repeat(np.arange(len(first)), count)
    s = first[row] + step * (np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count))
    e = np.minimum(s + w, last[row])
    some = known[e] > known[s]
    row, s, e = row[some], s[some], e[some]
    ids = np.append(ids, np.full(w, none, np.int32))
    for at in range(0, len(s), max(1, AT_ONCE // w)):
        part_of = slice(at, at + max(1, AT_ONCE // w))
        terms = ids[s[part_of, None] + np.arange(w)]
        terms[np.arange(w) >= (e[part_of] - s[part_of])[:, None]] = none
        terms.sort(1)
        terms[:, 1:][terms[:, 1:] == terms[:, :-1]] = none
        for k, i, score in zip(*(x.tolist() for x in wand(part, terms, threshold)), strict=True):
            yield int(row[at + k]), int(s[at + k]), i, score


def leaks_in(parts: list[Part], column: pa.Array, threshold: float, overlap: float, short: Short | None = None) -> Iterator[tuple[int, int, float, float, float, int]]:
    """(row, item's id, score, overlap of the question, of the answer, first word) of each row of a column and item that it leaks, at its best passage."""
    column = pc.utf8_lower(column)
    digits = bool(short and short.keys) or any(h[1] for part in parts for x in part.halves for h in x)
    with_digits = textkit.split_words(column, NOT_WORD) if digits else iter(())
    for words in textkit.split_words(column, textkit.NOT_LETTER):
        every = next(with_digits, None)  # blocks of the same rows
        if short and short.keys:
            for r, i, p in short.found(every):
                yield words.first + r, i, 1.0, 1.0, 1.0, int(np.searchsorted(words.starts, every.starts[p]) - words.bounds[r])
        for part in parts:
            best: dict[tuple[int, int], tuple] = {}
            region: dict[tuple, np.ndarray] = {}

            def around(r, s, counts, one, part=part, region=region, words=words, every=every):
                if (r, s, counts, one) not in region:
                    lo, hi = max(words.bounds[r], s - part.window), min(words.bounds[r + 1], s + 2 * part.window)
                    some = words.hashes[lo:hi]
                    if counts:  # up to the next words that are not in the region, so digits at its ends are
                        x = every.bounds[r] if lo == words.bounds[r] else np.searchsorted(every.starts, words.ends[lo - 1])
                        y = every.bounds[r + 1] if hi == words.bounds[r + 1] else np.searchsorted(every.starts, words.starts[hi])
                        some = every.hashes[x:y]
                    region[r, s, counts, one] = np.unique(some) if one else _pairs(some)
                return region[r, s, counts, one]

            for r, s, i, score in retrieve(part, words, threshold):
                q, a = (float(np.isin(h, around(r, s, counts, one), assume_unique=True).mean()) if len(h) else 1.0 for h, counts, one in part.halves[i])
                if q >= overlap and a >= overlap:
                    found = (score, q, a, s - int(words.bounds[r]))
                    best[r, i] = max(best.get((r, i), found), found, key=lambda x: (x[0], -x[3]))
            for (r, i), found in sorted(best.items()):
                yield words.first + r, int(part.items[i]), *found


def _item_words(benchmark: DataFrame) -> DataFrame:
    """(id, n, w, e): an item's words in letters and their number, and with digits as words, as lists for its question and its answer, or for the halves of its text."""
    halves = {"question", "answer"} <= set(benchmark.columns)
    texts = [F.col(c).cast("string") for c in (("question", "answer") if halves else ("text",))]
    parts = len(texts)

    def work(batches):
        for batch in batches:
            lists = [[words_of(batch.column(1 + i).to_pylist(), apart) for i in range(parts)] for apart in (textkit.NOT_LETTER, NOT_WORD)]
            rows = [], [], [], []
            for r in range(batch.num_rows):
                w, e = ([c[r] for c in one] for one in lists)
                n = sum(map(len, w))
                if not halves and n >= LEAST_ITEM:
                    w = e = [w[0][: n // 2], w[0][n // 2 :]]
                for column, x in zip(rows, (batch.column(0)[r].as_py(), n, [x.view(np.int64).tolist() for x in w], [x.view(np.int64).tolist() for x in e]), strict=True):
                    column.append(x)
            kind = pa.list_(pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(rows, (pa.int64(), pa.int32(), kind, kind), strict=True)], names=["id", "n", "w", "e"])

    return benchmark.filter("item_id is not null").select(F.col("item_id").cast("long"), *texts).mapInArrow(work, "id long, n int, w array<array<long>>, e array<array<long>>")


def _plain(lists: list[list[int]]) -> list[np.ndarray]:
    return [np.array(x, np.int64).view(np.uint64) for x in lists]


def index_parts(benchmark: DataFrame) -> DataFrame:
    """(part, blob): the stored index, a Part or a list of short items in each row."""
    items = durable(_item_words(benchmark), "items")
    long = items.filter(F.col("n") >= LEAST_ITEM)
    n_items, mean = long.agg(F.count(F.lit(1)), F.avg("n")).first()
    width = F.greatest(F.lit(WINDOW), F.pow(F.lit(2.0), F.ceil(F.log2(F.col("n")))).cast("int"))
    sizes = {r["window"]: r["count"] for r in long.groupBy(width.alias("window")).count().collect()}  # a row for each power of 2
    short = items.filter(F.col("n") < LEAST_ITEM)
    sizes[0] = short.count()
    deal = lambda window: F.concat_ws(":", window.cast("string"), F.pmod(F.xxhash64("id"), F.element_at(F.create_map(*(F.lit(x) for w, c in sizes.items() for x in (w, -(-max(c, 1) // ITEMS)))), window))).alias("part")
    dealt = long.select("*", deal(width))
    terms = dealt.select("part", F.explode(F.array_distinct(F.flatten("w"))).alias("t"))
    df = terms.groupBy("t").agg(F.count(F.lit(1)).alias("n"))
    of_part = terms.distinct().join(df, "t").select(F.col("part").alias("of"), "t", "n")

    def work(key, left, right):
        t = right.column("t").to_numpy().view(np.uint64).tolist()
        part = build([(r["id"], _plain(r["w"]), _plain(r["e"])) for r in left.select(["id", "w", "e"]).to_pylist()], dict(zip(t, right.column("n").to_pylist(), strict=True)), n_items, mean)
        return pa.Table.from_pydict({"part": [key[0].as_py()], "blob": [pickle.dumps(part)]}, schema)

    def few(table):
        rows = sorted((r["id"], r["e"]) for r in table.select(["id", "e"]).to_pylist())
        return pa.Table.from_pydict({"part": [table.column("part")[0].as_py()], "blob": [pickle.dumps([(i, _plain(e)) for i, e in rows])]}, schema)

    schema = pa.schema([("part", pa.string()), ("blob", pa.binary())])
    out = dealt.groupBy("part").cogroup(of_part.groupBy("of")).applyInArrow(work, "part string, blob binary")
    return durable(out.unionByName(short.select("id", "e", deal(F.lit(0))).groupBy("part").applyInArrow(few, "part string, blob binary")), "index")


def leaks(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, overlap: float = OVERLAP, index_bytes: int = INDEX_BYTES) -> DataFrame:
    """doc_id, item_id, score, question_overlap, answer_overlap, start_word: a row for each text and item that it leaks."""
    spark = docs.sparkSession
    index = index_parts(benchmark)
    rounds: list[list[str]] = []
    held = 0
    for r in index.select("part", F.octet_length("blob").alias("n")).orderBy("part").collect():  # a row for each part
        if not rounds or held + r["n"] > index_bytes:
            rounds.append([])
            held = 0
        rounds[-1].append(r["part"])
        held += r["n"]
    schema = "doc_id long, item_id long, score double, question_overlap double, answer_overlap double, start_word int"
    texts = docs.filter("doc_id is not null and text is not null").select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    out = spark.createDataFrame([], schema)
    for names in rounds:
        sent = spark.sparkContext.broadcast([bytes(r["blob"]) for r in index.filter(F.col("part").isin(names)).orderBy("part").collect()])  # index_bytes at most, or one part

        def work(batches, sent=sent):
            loaded = [pickle.loads(x) for x in sent.value]
            parts, short = [x for x in loaded if isinstance(x, Part)], Short([i for x in loaded if not isinstance(x, Part) for i in x])
            for batch in batches:
                ids = batch.column(0).to_pylist()
                found = [(ids[r], *x) for r, *x in leaks_in(parts, batch.column(1), threshold, overlap, short)]
                yield pa.RecordBatch.from_pylist([dict(zip(("doc_id", "item_id", "score", "question_overlap", "answer_overlap", "start_word"), (*x[:2], *(round(v, 4) for v in x[2:5]), x[5]), strict=True)) for x in found], SCHEMA)

        some = texts.mapInArrow(work, schema)
        if len(rounds) > 1:
            some = durable(some, "leaks")
            sent.destroy()
        out = some if len(rounds) == 1 else out.unionByName(some)
    return out.groupBy("doc_id", "item_id").agg(F.max(F.struct("score", "question_overlap", "answer_overlap", "start_word")).alias("x")).select("doc_id", "item_id", "x.*")


SCHEMA = pa.schema([("doc_id", pa.int64()), ("item_id", pa.int64()), ("score", pa.float64()), ("question_overlap", pa.float64()), ("answer_overlap", pa.float64()), ("start_word", pa.int32())])


def drop_leaking(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """docs without the documents that leak an item."""
    gone = leaks(docs, benchmark).select(F.col("doc_id").alias("_gone")).distinct()
    return docs.join(gone, docs["doc_id"].cast("long") == gone["_gone"], "left_anti")
