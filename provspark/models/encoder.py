"""Maps from tokens in context to a vector for each layer.

An encoder gets the token lists of a batch and yields, for each layer, one matrix with a row for each token. `LexicalWindowEncoder` is exact (integers):
a token's vector is drawn by md5, and a layer adds up those of a window whose radius grows with the layer. `VectorColumnEncoder`
takes vectors that exist; `PrecomputedStates` takes a table of a model's activations.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provspark.functions import columns as C

#: Weights of a window by distance from the token, for each layer.
KERNELS = {0: (1,), 1: (2, 1), 2: (4, 2, 1), 3: (4, 3, 2, 1)}
#: Tokens that a task encodes at once: an Arrow batch of 10,000 long texts would be gigabytes of vectors.
AT_ONCE = 1 << 16


def pieces(batches: Iterator[pa.RecordBatch], most: int = AT_ONCE) -> Iterator[pa.RecordBatch]:
    """Batches (seq_id, toks) cut between rows into pieces of at most `most` tokens. A longer sequence is a piece of its own."""
    for batch in batches:
        ends = np.cumsum(pc.list_value_length(batch.column(1)).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64))
        start = 0
        while start < len(ends):
            end = max(start + 1, int(np.searchsorted(ends, (ends[start - 1] if start else 0) + most, "right")))
            yield batch.slice(start, end - start)
            start = end


@dataclass(frozen=True)
class LexicalWindowEncoder:
    salt: str = ""
    kernels: dict[int, tuple[int, ...]] = field(default_factory=lambda: dict(KERNELS))
    width: int = 32
    #: A token sees what is before it only, as while a model generates.
    causal: bool = False

    def table(self, distinct: list[str]) -> np.ndarray:
        raw = np.frombuffer(b"".join(hashlib.md5((self.salt + t).encode()).digest() for t in distinct), np.uint8).reshape(-1, 16)
        return np.stack([raw >> 4, raw & 15], 2).reshape(-1, 32).astype(np.int32) * 2 - 15

    def batches(self, lists: pa.ListArray, layers: list[int]) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(layer, bounds of each list's tokens, matrix)."""
        flat = lists.flatten()
        bounds = np.append(0, np.cumsum(pc.list_value_length(lists).fill_null(0).to_numpy(zero_copy_only=False))).astype(np.int64)
        if not len(flat):
            v = np.zeros((0, self.width), np.int32)
        else:
            coded = pc.dictionary_encode(flat)
            v = self.table(coded.dictionary.to_pylist())[coded.indices.to_numpy()]
        n = len(v)
        row = np.repeat(np.arange(len(lists)), np.diff(bounds))
        for layer in layers:
            kernel = self.kernels[layer]
            out = v * kernel[0]
            for r, w in enumerate(kernel[1:], 1):
                if n > r:
                    same = (row[r:] == row[:-r])[:, None]
                    out[r:] += w * v[:-r] * same
                    if not self.causal:
                        out[:-r] += w * v[r:] * same
            yield layer, bounds, out


@dataclass(frozen=True)
class VectorColumnEncoder:
    """Sequences whose one token is a vector: lists of numbers in place of lists of tokens. There is one layer."""

    width: int

    def batches(self, lists: pa.ListArray, layers: list[int]) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        m = lists.flatten().to_numpy(zero_copy_only=False).reshape(-1, self.width)
        yield layers[0], np.arange(len(lists) + 1), m


def encode_hidden(seqs: DataFrame, encoder, layers: list[int]) -> DataFrame:
    """(seq_id, layer, pos, h): hidden states as rows. seqs: seq_id, toks."""

    def work(batches):
        for batch in pieces(batches):
            ids, lists = batch.column(0).to_numpy(), batch.column(1)
            for layer, bounds, m in encoder.batches(lists, layers):
                n = np.diff(bounds)
                pos = np.arange(len(m)) - np.repeat(bounds[:-1], n)
                h = pa.ListArray.from_arrays(pa.array(np.arange(len(m) + 1, dtype=np.int32) * m.shape[1]), pa.array(m.astype(np.int32).ravel()))
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids, n)), pa.array(np.full(len(m), layer, np.int32)), pa.array(pos.astype(np.int32)), h], names=["seq_id", "layer", "pos", "h"])

    return seqs.select("seq_id", "toks").mapInArrow(work, "seq_id long, layer int, pos int, h array<int>")


def hidden_while_generating(prefixes: DataFrame, lm: DataFrame, encoder: LexicalWindowEncoder, layers: list[int], length: int) -> DataFrame:
    """(seq_id, layer, pos, h): states of the tokens that greedy generation adds to prefixes (seq_id, toks), each as it is when the token is the last one. lm: counts of ngram.fit, of order 2 at least."""
    from provspark.models import ngram

    made = ngram.generate(prefixes, lm, length).select("seq_id", F.col("toks").alias("made"))
    both = prefixes.join(made, "seq_id").select("seq_id", F.concat("toks", "made").alias("toks"), F.size("toks").alias("_from"))
    states = encode_hidden(both, replace(encoder, causal=True), layers)
    return states.join(both.select("seq_id", "_from"), "seq_id").filter(F.col("pos") >= F.col("_from")).select("seq_id", "layer", "pos", "h")


def encode_hidden_sql(toks: DataFrame, salt: str, layer: int) -> DataFrame:
    """The same for one layer as joins and expressions: (seq_id, pos, tok) to (seq_id, layer, pos, h). For small inputs and as a check of the other form."""
    from pyspark.sql import Window

    v = toks.select("seq_id", "pos", C.token_vector(F.col("tok"), salt).alias("v"))
    w = Window.partitionBy("seq_id").orderBy("pos")
    h = F.transform("v", lambda x: x * KERNELS[layer][0])
    none = F.array_repeat(F.lit(0), 32)
    for r, k in enumerate(KERNELS[layer][1:], 1):
        v = v.withColumns({f"b{r}": F.coalesce(F.lag("v", r).over(w), none), f"f{r}": F.coalesce(F.lead("v", r).over(w), none)})
        for c in (f"b{r}", f"f{r}"):
            h = _plus(h, F.col(c), k)
    return v.select("seq_id", F.lit(layer).alias("layer"), "pos", h.alias("h"))


def _plus(a, b, k: int):
    return F.zip_with(a, b, lambda x, y: x + k * y)


class PrecomputedStates:
    """States that a model has left in Parquet: seq_id, layer, pos, h. What `hidden` returns goes where encode_hidden's rows go."""

    def __init__(self, path: str):
        self.path = path

    def hidden(self, spark, layers: list[int]) -> DataFrame:
        return spark.read.parquet(self.path).filter(F.col("layer").isin(layers)).select("seq_id", "layer", "pos", "h")
