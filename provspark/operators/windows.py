"""Scans of banks whose fingerprints are sums over windows of tokens: which queries a fingerprint can be near is told by its middle token.

With p the angle between a fingerprint and its middle token's vector, a query within the angle a of the fingerprint is within a + p of the vector. Fingerprints are taken by middle token, those with
the least p first, so one row of products (a token against all queries) leaves few queries for each of them, and only these are compared. Nothing that reaches a query's floor is left out: what is
skipped can't, whatever the texts are. A token that is rare in a chunk isn't worth its row, and fingerprints far from their token would widen their block: they meet all queries.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from provspark.models.encoder import LexicalWindowEncoder, pieces

#: Tokens that a task looks at together, as numbers of 4 bytes (fingerprints are made from them block by block). A longer sequence is a chunk of its own.
CHUNK = 3 << 20
#: Fingerprints of a block at most, and at least where there are more; tokens whose products with the queries are made at once; and places under which a token gets no row (as measured with 7,458 queries).
MOST, LEAST, ROWS, FEW = 2048, 128, 64, 24

#: Of a bank of so many bytes or more, the sequences with a hash that leaves 0 modulo these are searched first, to know cosines that k entries reach; then all sequences are.
LARGE, ROUNDS = 16 << 20, (64, 8)


def worth_rounds(seqs: DataFrame) -> bool:
    return int(str(seqs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) >= LARGE


def by_windows(maker) -> bool:
    """Whether a bank's fingerprints are the plain sums that this scan knows."""
    return type(maker.encoder) is LexicalWindowEncoder and maker.head.w1 is None and not maker.concat and maker.after is None


class Chunk:
    """Sequences as numbers of their tokens, with 0 between them as often as a window reaches. table: the numbers' vectors."""

    def __init__(self, encoder: LexicalWindowEncoder, known: dict[str, int], parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]], reach: int):
        self.encoder, self.ids = encoder, np.concatenate([p[0] for p in parts])
        sizes, codes = np.concatenate([p[1] for p in parts]), np.concatenate([p[2] for p in parts])
        self.starts = reach + np.cumsum(sizes + reach) - (sizes + reach)
        self.codes = np.zeros(reach + int((sizes + reach).sum()), np.int32)
        self.places = np.repeat(self.starts - (np.cumsum(sizes) - sizes), sizes) + np.arange(len(codes))
        self.codes[self.places] = codes
        self.table = np.zeros((len(known) + 1, encoder.width), np.float64 if max(sum(w[:1]) + 2 * sum(w[1:]) for w in encoder.kernels.values()) > 32 else np.float32)  # sums of squares stay exact
        if known:
            self.table[1:] = encoder.table(list(known))

    def tags(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(sequences, positions) of places."""
        row = np.searchsorted(self.starts, at, "right") - 1
        return self.ids[row], at - self.starts[row]

    def fingerprints(self, layer: int, at: np.ndarray) -> np.ndarray:
        first, *others = self.encoder.kernels[layer]
        out = self.table[self.codes[at]] * first
        for r, w in enumerate(others, 1):
            out += self.table[self.codes[at - r]] * w
            if not self.encoder.causal:
                out += self.table[self.codes[at + r]] * w
        return out

    def blocks(self, layer: int, by_query: np.ndarray, floors: Callable[[], np.ndarray]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray | None]]:
        """(places, fingerprints, queries): every place once, with the numbers of the queries whose floors it may reach, or None for all of them. by_query: the queries of length 1. floors: the queries'
        least cosines as they are by then."""
        at, kernel = self.places, self.encoder.kernels[layer]
        most = 15 * (kernel[0] + 2 * sum(kernel[1:]))
        made = np.zeros((len(at), self.encoder.width), np.int8 if most < 128 else np.int16 if most < 1 << 15 else self.table.dtype)
        middle, near = self.codes[at], np.zeros(len(at), np.float32)
        norm = np.sqrt(np.einsum("ij,ij->i", self.table, self.table))
        for o in range(0, len(at), 1 << 16):
            some = slice(o, o + (1 << 16))
            made[some] = f = self.fingerprints(layer, at[some])
            near[some] = np.einsum("ij,ij->i", f, self.table[middle[some]]) / np.maximum(np.sqrt(np.einsum("ij,ij->i", f, f)) * norm[middle[some]], 1e-9)
        counts = np.bincount(middle, minlength=len(self.table))
        alone = (counts < FEW)[middle]
        # far from the middle token: with all queries, unless that is the rule
        far = near < max(0.0, float(np.median(near)) - 0.12) if len(near) else near < 0
        every = np.flatnonzero(alone | far)
        for o in range(0, len(every), MOST):
            x = every[o : o + MOST]
            yield at[x], made[x].astype(self.table.dtype), None
        some = np.flatnonzero(~(alone | far))
        counts = np.bincount(middle[some], minlength=len(self.table))
        by, rank = np.argsort(-counts, kind="stable"), np.empty(len(counts), np.int64)  # tokens that are frequent come first
        rank[by] = np.arange(len(by))
        some = some[np.argsort((rank[middle[some]] << 20) + ((1 - near[some]) * (1 << 18)).astype(np.int64))]
        by = by[: int((counts > 0).sum())]
        ends, f, sines = np.cumsum(counts[by]).tolist(), None, None
        for g in range(0, len(by), ROWS):
            rows = (self.table[by[g : g + ROWS]] / norm[by[g : g + ROWS], None]).astype(np.float32) @ by_query.T
            for row, end, n in zip(rows, ends[g : g + ROWS], counts[by[g : g + ROWS]].tolist(), strict=True):
                block = min(MOST, max(LEAST, n // 4 + 1))
                for lo in range(end - n, end, block):
                    x = some[lo : min(end, lo + block)]
                    if f is not floors():
                        f = floors()
                        sines, least = np.sqrt(np.maximum(0, 1 - f.astype(np.float64) ** 2)).astype(np.float32), float(f.min())
                    p = float(near[x].min()) - 4e-6
                    bound = f * np.float32(p)
                    bound -= sines * np.float32(max(0.0, 1 - p * p + 2e-5) ** 0.5)
                    if least <= 1e-5 - p:  # as far away as it can be
                        bound[f <= 1e-5 - p] = -2
                    only = np.flatnonzero(row >= bound - np.float32(1e-4))
                    if len(only):
                        yield at[x], made[x].astype(self.table.dtype), only if len(only) < 0.6 * len(row) else None


def chunks(batches: Iterator[pa.RecordBatch], maker, most: int | None = None) -> Iterator[Chunk]:
    reach = max(len(maker.encoder.kernels[layer]) for layer in maker.layers) - 1
    known, parts, size = {}, [], 0
    for batch in pieces(batches):
        lists = batch.column(1)
        sizes = pc.list_value_length(lists).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        if parts and size + sizes.sum() > (most or CHUNK):
            yield Chunk(maker.encoder, known, parts, reach)
            known, parts, size = {}, [], 0
        coded = pc.dictionary_encode(lists.flatten())
        numbers = np.fromiter((known.setdefault(w, len(known) + 1) for w in coded.dictionary.to_pylist()), np.int32, len(coded.dictionary))
        parts.append((batch.column(0).to_numpy(), sizes, numbers[coded.indices.to_numpy()] if len(numbers) else numbers))
        size += int(sizes.sum())
    if parts:
        yield Chunk(maker.encoder, known, parts, reach)
