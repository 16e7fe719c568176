"""The fingerprint bank: one fingerprint for each token and layer of a corpus, tagged with sequence, position and layer.

A `Bank` is a plan, not data: sequences of tokens, an encoder, a head and layers. Searches encode while they scan, so hidden states are never
stored. `write_bank` stores fingerprints, partitioned by layer (and cell), for indexes that are searched many times.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from provspark.models.encoder import LexicalWindowEncoder, pieces
from provspark.models.head import Head

TAGS = "seq_id long, layer int, pos int"


@dataclass(frozen=True)
class Maker:
    """What turns token lists into fingerprints; it goes to the executors."""

    encoder: object
    head: Head
    layers: tuple[int, ...]
    concat: bool = False
    after: object = None

    def __call__(self, lists: pa.ListArray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(layer, bounds, matrix) of a batch's token lists. With concat, the layers' fingerprints side by side as one layer."""
        f = (lambda m: self.after(self.head(m))) if self.after else self.head
        if not self.concat:
            for layer, bounds, m in self.encoder.batches(lists, list(self.layers)):
                yield layer, bounds, f(m)
            return
        parts = list(self.encoder.batches(lists, list(self.layers)))
        yield self.layers[0], parts[0][1], np.concatenate([f(m) for _, _, m in parts], 1)


@dataclass(frozen=True)
class Bank:
    seqs: DataFrame
    encoder: object = field(default_factory=LexicalWindowEncoder)
    head: Head = field(default_factory=Head.identity)
    layers: tuple[int, ...] = (1,)
    concat: bool = False
    #: Fingerprints (seq_id, layer, pos) that are left out; None or a frame.
    removed: DataFrame | None = None
    #: A further map of fingerprints, such as a compression's way there and back.
    after: object = None

    @property
    def maker(self) -> Maker:
        return Maker(self.encoder, self.head, self.layers, self.concat, self.after)

    def over(self, seqs: DataFrame) -> Bank:
        return replace(self, seqs=seqs)

    def rows(self) -> DataFrame:
        """(fp_id, seq_id, layer, pos, f, norm2): the bank as rows. fp_id is a hash of the tags."""
        make = self.maker

        def work(batches):
            for batch in pieces(batches):
                ids = batch.column(0).to_numpy()
                for layer, bounds, m in make(batch.column(1)):
                    n = np.diff(bounds)
                    pos = np.arange(len(m)) - np.repeat(bounds[:-1], n)
                    f = pa.ListArray.from_arrays(pa.array(np.arange(len(m) + 1, dtype=np.int32) * m.shape[1]), pa.array(m.ravel()))
                    yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids, n)), pa.array(np.full(len(m), layer, np.int32)), pa.array(pos.astype(np.int32)), f, pa.array((m * m).sum(1))], names=["seq_id", "layer", "pos", "f", "norm2"])

        x = self.seqs.select("seq_id", "toks").mapInArrow(work, f"{TAGS}, f array<double>, norm2 double").filter("norm2 > 0")
        if self.removed is not None:
            x = x.join(self.removed, ["seq_id", "layer", "pos"], "left_anti")
        return x.select(F.xxhash64("seq_id", "layer", "pos").alias("fp_id"), "*")


def write_bank(rows: DataFrame, path: str, by: list[str] | None = None, mode: str = "overwrite", files: int | None = None) -> None:
    """Stores bank rows partitioned by layer (and cell, if there). A partition's rows are salted over `files` tasks, so a layer with most of the corpus isn't one task's work."""
    keys = by or [c for c in ("layer", "cell") if c in rows.columns]
    n = files or int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows.repartition(n, *keys, F.pmod("fp_id", F.lit(n))).write.mode(mode).partitionBy(*keys).parquet(path)


def read_bank(spark: SparkSession, path: str, where: Column | None = None) -> DataFrame:
    x = spark.read.parquet(path)
    return x if where is None else x.filter(where)


def compact(rows: DataFrame) -> DataFrame:
    """Distinct fingerprints with how many tokens have each and the first tag: equal contexts are scored once. Postings stay with the rows, joined by value when asked for, so no list grows with the corpus."""
    return rows.groupBy("layer", "f").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("seq_id", "pos")).alias("first"))


def append_bank(rows: DataFrame, more: DataFrame) -> DataFrame:
    """New sequences' rows added; those already there (by fp_id) stay as they are."""
    return rows.unionByName(more.join(rows.select("fp_id"), "fp_id", "left_anti"))


def remove_sequences(bank: Bank, removed: DataFrame) -> Bank:
    """The bank without sequences (removed: seq_id): the same as the bank built from what is left."""
    return bank.over(bank.seqs.join(removed.select("seq_id").distinct(), "seq_id", "left_anti"))
