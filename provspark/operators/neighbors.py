"""Nearest neighbours by cosine: the exact search, its relational form, and products of both.

Order among neighbours: greater fixed-point cosine first, then lesser sequence, layer, position. A fingerprint of length 0 has no cosine and is never
found. Fewer than k entries in the bank: all of them. Only entries with a cosine of min_cos or more are returned.

The exact search is one scan of the bank against a block of queries: each task keeps the best k of each query, so what is shuffled is
bounded by tasks x queries x k and doesn't grow with the bank's rows. Queries (test tokens) are held by every task: up to MAX_QUERIES in one scan, more in several.
Fingerprints that are plain sums over windows meet only the queries that they can be near (see windows); others meet all.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from provspark.functions.columns import UNIT
from provspark.models.encoder import pieces
from provspark.operators import windows
from provspark.operators.bank import Bank

#: Query vectors that one scan holds (of 32 to 128 numbers of 8 bytes: 100 MB at most).
MAX_QUERIES = 100_000
#: Cosines that a task computes at once.
PRODUCTS = 1 << 24
#: And once floors are known, in memory that is kept: fresh pages cost more than the products.
TILE = 1 << 20
NN = "test_id long, layer int, t int, seq_id long, pos int, cosq long"


class Queries:
    """Query fingerprints of one layer, packed for matrix products."""

    def __init__(self, test: np.ndarray, t: np.ndarray, f: np.ndarray):
        n2 = (f * f).sum(1)
        ok = n2 > 0
        self.test, self.t, self.f, self.n2 = test[ok], t[ok], f[ok], n2[ok]
        # equal fingerprints are searched for once
        self.distinct, self.of = np.unique(self.f, axis=0, return_inverse=True) if len(self.f) else (self.f, np.zeros(0, np.int64))
        self.of = self.of.ravel()
        self.d2 = (self.distinct * self.distinct).sum(1)


def pack(bank: Bank, tests: DataFrame, most: int = MAX_QUERIES) -> list[dict[int, Queries]]:
    """Blocks of queries by layer, of at most `most` tokens each. tests: seq_id, toks (test sets are small; their size is what `most` blocks)."""
    rows = tests.select("seq_id", "toks").orderBy("seq_id").toArrow()
    out, start = [], 0
    ids = rows.column(0).to_numpy()
    lists = rows.column(1).combine_chunks()
    if isinstance(lists, pa.ChunkedArray):
        lists = pa.concat_arrays(lists.chunks) if lists.num_chunks else pa.array([], pa.list_(pa.string()))
    sizes = np.diff(lists.offsets.to_numpy()) if len(lists) else np.zeros(0, np.int64)
    while start < len(ids):
        end = max(start + 1, int(np.searchsorted(np.cumsum(sizes[start:]), most, "right")) + start)
        block = {}
        for layer, bounds, m in bank.maker(lists.slice(start, end - start)):
            n = np.diff(bounds)
            block[layer] = Queries(np.repeat(ids[start:end], n), np.arange(len(m)) - np.repeat(bounds[:-1], n), np.asarray(m, np.float64))
        out.append(block)
        start = end
    return out


def true_places(ok: np.ndarray) -> np.ndarray:
    """np.flatnonzero of a matrix with few true cells, eight cells at a time."""
    flat = ok.ravel()
    whole = len(flat) // 8 * 8
    words = np.flatnonzero(flat[:whole].view(np.uint64))
    at = (words[:, None] * 8 + np.arange(8)).ravel()
    return np.concatenate([at[flat[at]], np.flatnonzero(flat[whole:]) + whole])


class Best:
    """The best k bank entries of each distinct query met so far."""

    def __init__(self, q: Queries, k: int, min_cos: float, known: np.ndarray | None = None):
        """known: cosines of distinct queries that k entries of the bank reach."""
        self.q, self.k = q, k
        self.floor = np.full(len(q.d2), int(np.floor(min_cos * UNIT + 0.5)), np.int64)
        if known is not None:
            self.floor = np.maximum(self.floor, known)
        self.found = np.zeros((0, 4), np.int64)  # query, -cosq, seq, pos
        self.more, self.n_more, self.bound = [], 0, None
        self.by_query = (q.distinct / np.sqrt(q.d2)[:, None]).astype(np.float32)
        self.unit = self.by_query.T
        self.near, self.ok, self.some = np.empty(TILE, np.float32), np.empty(TILE, bool), np.empty_like(self.by_query)
        self.scored = 0

    def floors(self) -> np.ndarray:
        """The least cosine that each query still takes."""
        if self.bound is None:
            self.bound = (self.floor / UNIT).astype(np.float32)
        return self.bound

    def scan(self, chunk: windows.Chunk, layer: int) -> None:
        for at, f, only in chunk.blocks(layer, self.by_query, self.floors):
            self.add(*chunk.tags(at), f, only)

    def add(self, seq: np.ndarray, pos: np.ndarray, f: np.ndarray, only: np.ndarray | None = None) -> None:
        """Bank entries (seq, pos, f), for all queries or `only` some (their numbers)."""
        n2 = np.einsum("ij,ij->i", f, f)
        ok = n2 > 0
        if not ok.all():
            seq, pos, f, n2 = seq[ok], pos[ok], f[ok], n2[ok]
        n = len(self.q.d2) if only is None else len(only)
        unit = self.unit if only is None else np.take(self.by_query, only, 0, out=self.some[:n], mode="clip").T
        least = self.floors() if only is None else self.floors()[only]
        self.scored += len(f) * n
        scaled = (f / np.sqrt(n2)[:, None]).astype(np.float32)
        small = len(self.found) and n <= TILE
        block = min(4096, max(1, TILE // n) if small else max(256, PRODUCTS // max(1, n)))
        for at in range(0, len(f), block):
            rows = scaled[at : at + block]
            near = np.matmul(rows, unit, out=self.near[: len(rows) * n].reshape(len(rows), n)) if small else rows @ unit
            ok = np.greater_equal(near, least - np.float32(1e-5), out=self.ok[: len(rows) * n].reshape(len(rows), n) if small else None)
            if len(near) > self.k and np.count_nonzero(ok) > 2 * self.k * n:  # no floor yet: no more than the block's own best (and their ties)
                kth = np.partition(near, len(near) - self.k, axis=0)[len(near) - self.k]
                ok = near >= np.maximum(least - np.float32(1e-5), kth - np.float32(2e-5))[None, :]
            i, j = np.divmod(true_places(ok), n)
            if len(i):
                i += at
                self.add_pairs(seq, pos, f, n2, i, j if only is None else only[j])
                least = self.floors() if only is None else self.floors()[only]

    def add_pairs(self, seq: np.ndarray, pos: np.ndarray, f: np.ndarray, n2: np.ndarray, i: np.ndarray, j: np.ndarray) -> None:
        """Entries i for queries j, by exact cosines."""
        dots = np.concatenate([np.einsum("ij,ij->i", f[i[o : o + 65536]], self.q.distinct[j[o : o + 65536]], dtype=np.float64) for o in range(0, len(i), 65536)] or [np.zeros(0)])
        cosq = np.floor(dots / np.sqrt(n2[i].astype(np.float64) * self.q.d2[j]) * UNIT + 0.5).astype(np.int64)
        good = cosq >= self.floor[j]
        new = np.stack([j[good], -cosq[good], seq[i[good]], pos[i[good]]], 1)
        self.more.append(new)
        self.n_more += len(new)
        if self.n_more > max(16_384, len(self.found) // 2):
            self.trim()

    def trim(self) -> None:
        x = np.concatenate([self.found, *self.more])
        self.more, self.n_more = [], 0
        key = (x[:, 0] << 32) + x[:, 1]
        x, key = x[order := np.argsort(key)], key[order]
        starts = np.searchsorted(x[:, 0], np.arange(len(self.q.d2)))
        rank = np.arange(len(x)) - starts[x[:, 0]] if len(x) else np.zeros(0, np.int64)
        cut = np.flatnonzero((rank[1:] == self.k) & (key[1:] == key[:-1]))  # queries with equals on both sides of their end
        tied = np.zeros(len(starts), bool)
        tied[x[cut, 0]] = True
        if len(some := np.flatnonzero(tied[x[:, 0]])):
            y = x[some]
            x[some] = y[np.lexsort((y[:, 3], y[:, 2], y[:, 1], y[:, 0]))]
        self.found, self.bound = x[rank < self.k], None
        full = np.flatnonzero(np.bincount(self.found[:, 0], minlength=len(self.q.d2)) >= self.k)
        ends = np.searchsorted(self.found[:, 0], full, "right") - 1
        self.floor[full] = -self.found[ends, 1]

    def cosines(self, layer: int) -> pa.RecordBatch:
        self.trim()
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(self.found), layer, np.int32)), pa.array(self.found[:, 0]), pa.array(-self.found[:, 1])], names=["layer", "q", "cosq"])

    def rows(self, layer: int) -> pa.RecordBatch:
        """Expanded to every query that has the fingerprint."""
        self.trim()
        x = self.found
        starts = np.searchsorted(x[:, 0], np.arange(len(self.q.d2) + 1))
        n = (starts[1:] - starts[:-1])[self.q.of]
        at = np.repeat(starts[:-1][self.q.of] - np.cumsum(n) + n, n) + np.arange(n.sum())
        x, own = x[at], np.repeat(np.arange(len(self.q.of)), n)
        return pa.RecordBatch.from_arrays([pa.array(self.q.test[own].astype(np.int64)), pa.array(np.full(len(own), layer, np.int32)), pa.array(self.q.t[own].astype(np.int32)), pa.array(x[:, 2]), pa.array(x[:, 3].astype(np.int32)), pa.array(-x[:, 1])], names=["test_id", "layer", "t", "seq_id", "pos", "cosq"])


def ranked(lists: DataFrame, k: int) -> DataFrame:
    """Partial lists merged: adds rank, from 1 to k."""
    w = Window.partitionBy("test_id", "layer", "t").orderBy(F.desc("cosq"), "seq_id", "pos")
    return lists.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)


def topk_exact(tests: DataFrame, bank: Bank, k: int = 32, min_cos: float = -1.0, most: int = MAX_QUERIES, scope: DataFrame | None = None) -> DataFrame:
    """(test_id, layer, t, seq_id, pos, cosq, rank): the k nearest bank entries of each test token, within its layer. tests: seq_id, toks.

    scope (test_id, seq_id, layer, pos): entries hidden from one test only; then k + as many as a test hides are fetched."""
    spark, lists, make = bank.seqs.sparkSession, None, bank.maker
    for block in pack(bank, tests, most):
        if bank.removed is not None:
            x = _from_rows(bank, spark.sparkContext.broadcast(block), k, min_cos)
        else:
            known = None
            if windows.by_windows(make) and windows.worth_rounds(bank.seqs):
                for part in windows.ROUNDS:
                    some = bank.seqs.filter(F.pmod(F.xxhash64("seq_id"), F.lit(part)) == 0)
                    known = _known(_scan(some, make, spark.sparkContext.broadcast((block, known)), k, min_cos, True), block, k)
            x = _scan(bank.seqs, make, spark.sparkContext.broadcast((block, known)), k, min_cos)
        lists = x if lists is None else lists.unionByName(x)
    if lists is None:
        lists = spark.createDataFrame([], NN)
    return ranked(lists, k)


def _scan(seqs: DataFrame, make, sent, k: int, min_cos: float, short: bool = False) -> DataFrame:
    """Each task's best entries of a broadcast block of queries; or, short, the cosines of distinct queries (layer, q, cosq) only."""

    def work(batches):
        block, known = sent.value
        best = {layer: Best(q, k, min_cos, known and known[layer]) for layer, q in block.items()}
        if windows.by_windows(make):
            for chunk in windows.chunks(batches, make):
                for layer, b in best.items():
                    if b.q.d2.size:
                        b.scan(chunk, layer)
        else:
            for batch in pieces(batches):
                ids = batch.column(0).to_numpy()
                for layer, bounds, m in make(batch.column(1)):
                    n = np.diff(bounds)
                    if best[layer].q.d2.size:
                        best[layer].add(np.repeat(ids, n), np.arange(len(m)) - np.repeat(bounds[:-1], n), np.asarray(m, np.float64))
        for layer, b in best.items():
            yield b.cosines(layer) if short else b.rows(layer)

    return seqs.select("seq_id", "toks").mapInArrow(work, "layer int, q long, cosq long" if short else NN)


def _known(cosines: DataFrame, block: dict[int, Queries], k: int) -> dict[int, np.ndarray]:
    """The k-th greatest cosine of each distinct query, by layer; the least that there is where fewer were found."""
    out = {layer: np.full(len(q.d2), -UNIT, np.int64) for layer, q in block.items()}
    w = Window.partitionBy("layer", "q").orderBy(F.desc("cosq"))
    rows = cosines.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") == k).select("layer", "q", "cosq").toArrow()  # a row for each distinct query
    layers, q, cosq = (rows.column(i).to_numpy() for i in range(3))
    for layer, least in out.items():
        own = layers == layer
        least[q[own]] = cosq[own]
    return out


def _from_rows(bank: Bank, sent, k: int, min_cos: float) -> DataFrame:
    return topk_rows(bank.rows(), sent, k, min_cos)


def topk_rows(rows: DataFrame, sent, k: int, min_cos: float = -1.0) -> DataFrame:
    """Partial lists from stored bank rows (seq_id, layer, pos, f) for a broadcast block of queries."""

    def work(batches):
        best = {layer: Best(q, k, min_cos) for layer, q in sent.value.items()}
        for b in batches:
            if not b.num_rows:
                continue
            layers = b.column(1).to_numpy()
            f = b.column(3).flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, -1)
            for layer, one in best.items():
                own = layers == layer
                if own.any() and one.q.d2.size:
                    one.add(b.column(0).to_numpy()[own], b.column(2).to_numpy()[own], f[own])
        for layer, one in best.items():
            yield one.rows(layer)

    return rows.select("seq_id", "layer", "pos", "f").mapInArrow(work, NN)


def topk_streamed(tests: DataFrame, bank: Bank, k: int = 1, min_cos: float = -1.0, most: int = MAX_QUERIES) -> DataFrame:
    """The same as topk_exact for many tests and a small bank: the bank's fingerprints go to the executors, in blocks of at most `most`, and the tests stream past them. Nothing of the tests
    is collected; with one block a token's list is whole in its task, so nothing is shuffled either."""
    spark, lists, blocks = bank.seqs.sparkSession, None, pack(bank, bank.seqs, most)
    for block in blocks:
        sent, make = spark.sparkContext.broadcast(block), bank.maker

        def work(batches, sent=sent):
            units = {layer: (q.distinct / np.sqrt(q.d2)[:, None]).astype(np.float32).T for layer, q in sent.value.items()}
            entries = {layer: (order := np.lexsort((q.t, q.test, q.of)), np.searchsorted(q.of[order], np.arange(len(q.d2) + 1))) for layer, q in sent.value.items()}
            if windows.by_windows(make):
                floors = {layer: np.full(len(q.d2), min_cos, np.float32) for layer, q in sent.value.items()}
                for chunk in windows.chunks(batches, make):
                    for layer, q in sent.value.items():
                        if len(q.d2):
                            yield from _joined(_streamed(chunk, layer, q, units[layer], *entries[layer], floors[layer], k, min_cos))
            for batch in pieces(batches):  # none is left after a scan by windows
                ids = batch.column(0).to_numpy()
                for layer, bounds, m in make(batch.column(1)):
                    n = np.diff(bounds)
                    test, t, q = np.repeat(ids, n), np.arange(len(m)) - np.repeat(bounds[:-1], n), sent.value[layer]
                    if not len(q.d2):
                        continue
                    block = min(4096, max(256, PRODUCTS // len(q.d2)))
                    for at in range(0, len(m), block):
                        yield _best_entries(np.asarray(m[at : at + block], np.float64), test[at : at + block], t[at : at + block], q, units[layer], *entries[layer], layer, k, min_cos)

        x = tests.select("seq_id", "toks").mapInArrow(work, NN + ", rank int")
        lists = x if lists is None else lists.unionByName(x)
    if lists is None:
        lists = spark.createDataFrame([], NN + ", rank int")
    return lists if len(blocks) < 2 else ranked(lists.drop("rank"), k)


def _streamed(chunk: windows.Chunk, layer: int, q: Queries, unit, order, starts, floors, k: int, min_cos: float) -> Iterator[pa.RecordBatch]:
    by_query = np.ascontiguousarray(unit.T)
    for at, f, only in chunk.blocks(layer, by_query, lambda: floors):
        test, t = chunk.tags(at)
        block = max(1, TILE // (len(q.d2) if only is None else len(only)))
        for o in range(0, len(at), block):
            yield _best_entries(f[o : o + block].astype(np.float64), test[o : o + block], t[o : o + block], q, unit if only is None else by_query[only].T, order, starts, layer, k, min_cos, only)


def _joined(batches: Iterator[pa.RecordBatch], rows: int = 1 << 16) -> Iterator[pa.RecordBatch]:
    """Few batches of about so many rows, from many with few."""
    some, n = [], 0
    for b in batches:
        if b.num_rows:
            some.append(b)
            n += b.num_rows
        if n >= rows:
            yield from pa.Table.from_batches(some).combine_chunks().to_batches()
            some, n = [], 0
    if some:
        yield from pa.Table.from_batches(some).combine_chunks().to_batches()


def _best_entries(f, test, t, q: Queries, unit, order, starts, layer: int, k: int, min_cos: float, only: np.ndarray | None = None) -> pa.RecordBatch:
    """unit: of all queries, or of `only` some."""
    n2 = (f * f).sum(1)
    near = (f / np.sqrt(np.maximum(n2, 1e-12))[:, None]).astype(np.float32) @ unit
    least = np.full(len(near), min_cos - 1e-5, np.float32)
    if near.shape[1] > k:  # an entry among the k best has a vector among the k best
        least = np.maximum(least, (near.max(1) if k == 1 else np.partition(near, near.shape[1] - k, axis=1)[:, near.shape[1] - k]) - np.float32(2e-5))
    least[n2 == 0] = np.inf
    i, j = np.divmod(true_places(near >= least[:, None]), near.shape[1])
    j = j if only is None else only[j]
    cosq = np.floor(np.einsum("ij,ij->i", f[i], q.distinct[j]) / np.sqrt(n2[i] * q.d2[j]) * UNIT + 0.5).astype(np.int64)
    ok = cosq >= int(np.floor(min_cos * UNIT + 0.5))
    i, j, cosq = i[ok], j[ok], cosq[ok]
    n = np.minimum(starts[j + 1] - starts[j], k)
    entry = order[np.repeat(starts[j] - np.cumsum(n) + n, n) + np.arange(n.sum())]
    i, cosq = np.repeat(i, n), np.repeat(cosq, n)
    by = np.lexsort((q.t[entry], q.test[entry], -cosq, i))
    i, cosq, entry = i[by], cosq[by], entry[by]
    rank = np.arange(len(i)) - np.searchsorted(i, i) + 1
    i, cosq, entry, rank = (x[rank <= k] for x in (i, cosq, entry, rank))
    columns = [test[i].astype(np.int64), np.full(len(i), layer, np.int32), t[i].astype(np.int32), q.test[entry].astype(np.int64), q.t[entry].astype(np.int32), cosq, rank.astype(np.int32)]
    return pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["test_id", "layer", "t", "seq_id", "pos", "cosq", "rank"])


def topk_join(queries: DataFrame, rows: DataFrame, k: int, min_cos: float = -1.0) -> DataFrame:
    """The same from rows of both sides (seq_id, layer, pos, f) as a join: every pair of a layer, so for small sides only."""
    from provspark.functions.columns import cosine, fixed

    q = queries.select(F.col("seq_id").alias("test_id"), "layer", F.col("pos").alias("t"), F.col("f").alias("q"))
    x = q.join(rows.select("seq_id", "layer", "pos", "f"), "layer").withColumn("cosq", fixed(cosine(F.col("q"), F.col("f"))))
    x = x.filter(F.col("cosq") >= int(np.floor(min_cos * UNIT + 0.5)))
    return ranked(x.select("test_id", "layer", "t", "seq_id", "pos", "cosq"), k)


def top1(tests: DataFrame, bank: Bank, min_cos: float = -1.0) -> DataFrame:
    """All that the score needs: the best entry of each test token."""
    return topk_exact(tests, bank, 1, min_cos).drop("rank")
