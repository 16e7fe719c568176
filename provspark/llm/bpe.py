"""Byte-level BPE: encoding with a local rank file, raw-byte decoding, and the exact histogram of encoded lengths.

Texts of any length are parted before the merges at places that no match of the pattern can span, so the ids are the
same as those of the whole text. Nulls count as empty texts, which have no ids and length 0; repeated rows and rows without an id stay; other columns are not looked at. An empty table gives
an empty one, and an empty histogram.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: A space after something else: every match ends before it, and what follows doesn't depend on what was before.
_SAFE = regex.compile(r"(?<=\S)(?=\s)")
#: Texts longer than this many characters are parted.
PART = 1 << 16


def default_ranks() -> str:
    from provspark import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


@cache
def encoding(ranks: str):
    """The tiktoken encoding of a rank file; one for each process."""
    from provspark import _tokenizer_assets
    import tiktoken

    with open(ranks, "rb") as lines:
        table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    return tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=table, special_tokens={})


def parts(text: str, size: int = PART) -> Iterator[str]:
    """The text cut at safe places, each part of about size characters; a text without such places stays whole."""
    at = 0
    while len(text) - at > size:
        found = _SAFE.search(text, at + size)
        if not found:
            break
        yield text[at : found.start()]
        at = found.start()
    yield text[at:]


def encode(text: str, ranks: str) -> np.ndarray:
    """The ids of a whole text, special tokens' strings being ordinary text."""
    e = encoding(ranks)
    if len(text) <= PART:
        return np.asarray(e.encode_ordinary(text), "<u4")
    return np.concatenate([np.asarray(e.encode_ordinary(x), "<u4") for x in parts(text)])


def decode(ids: np.ndarray, ranks: str) -> bytes:
    return encoding(ranks).decode_bytes(ids.tolist())


def encode_table(docs: DataFrame, ranks: str | None = None, digests: bool = True) -> DataFrame:
    """doc_id, ids (little-endian 32-bit numbers), n_tokens, decoded (the bytes made from ids); with digests, instead of ids and decoded their SHA-256.

    The contract's query wants digests only, and so the ids needn't leave the worker; both come from the same encode() and decode()."""
    ranks = ranks or default_ranks()

    def work(batches):
        for b in batches:
            out: list[list] = [[], [], []]
            for text in b.column(1).to_pylist():
                ids = encode(text or "", ranks)
                raw, back = ids.tobytes(), decode(ids, ranks)
                for column, x in zip(out, (len(ids), hashlib.sha256(raw).hexdigest() if digests else raw, hashlib.sha256(back).hexdigest() if digests else back), strict=True):
                    column.append(x)
            kind = pa.string() if digests else pa.binary()
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out[0], pa.int64()), pa.array(out[1], kind), pa.array(out[2], kind)], names=["doc_id", "n_tokens", *names])

    names = ["ids_sha256", "decoded_sha256"] if digests else ["ids", "decoded"]
    kind = "string" if digests else "binary"
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(work, f"doc_id long, n_tokens long, {names[0]} {kind}, {names[1]} {kind}")


def token_counts(docs: DataFrame, ranks: str | None = None) -> DataFrame:
    """n_tokens of every row, nothing else."""
    ranks = ranks or default_ranks()

    def work(batches):
        e = encoding(ranks)
        for b in batches:
            counts = [sum(len(e.encode_ordinary(x)) for x in parts(text)) if text else 0 for text in b.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(counts, pa.int64())], names=["n_tokens"])

    return docs.select(F.col("text").cast("string")).mapInArrow(work, "n_tokens long")


def length_histogram(counts: DataFrame, block: int = 1024) -> DataFrame:
    """For each length that occurs: how many rows have it, and what suffix sums answer for a context limit of that length.

    n_docs (rows of just this length), n_at_least and tokens_at_least (suffix sums), n_at_most (so n_at_most over the rows is
    the length's quantile), truncated_total (tokens kept if each row is cut at this length) and total. The sums run within blocks of lengths
    and then over the blocks, so no task holds more than one block of lengths or the list of blocks; the longest text bounds both.
    An empty table gives no rows.
    """
    lengths = counts.groupBy("n_tokens").agg(F.count(F.lit(1)).alias("n_docs")).withColumn("block", F.expr(f"n_tokens div {block}"))
    per_block = lengths.groupBy("block").agg(F.sum("n_docs").alias("d"), F.sum(F.col("n_docs") * F.col("n_tokens")).alias("t"))
    after = Window.orderBy(F.desc("block")).rowsBetween(Window.unboundedPreceding, -1)
    ever = Window.orderBy("block").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    per_block = per_block.select("block", *(F.coalesce(F.sum(c).over(after), F.lit(0)).alias(f"{c}_after") for c in "dt"), *(F.sum(c).over(ever).alias(f"{c}_all") for c in "dt"))
    down = Window.partitionBy("block").orderBy(F.desc("n_tokens"))
    x = lengths.join(F.broadcast(per_block), "block")  # one row for each 1,024 lengths
    x = x.withColumn("n_at_least", F.sum("n_docs").over(down) + F.col("d_after")).withColumn("tokens_at_least", F.sum(F.col("n_docs") * F.col("n_tokens")).over(down) + F.col("t_after"))
    return x.select(
        "n_tokens", "n_docs", "n_at_least", "tokens_at_least",
        (F.col("d_all") - F.col("n_at_least") + F.col("n_docs")).alias("n_at_most"),
        (F.col("t_all") - F.col("tokens_at_least") + F.col("n_tokens") * F.col("n_at_least")).alias("truncated_total"),
        F.col("t_all").alias("total"),
    )


def at_limits(histogram: DataFrame, limits: list[int]) -> DataFrame:
    """For any context limits, lengths that occur or not: n_over (rows longer than the limit) and truncated_total, from the histogram alone."""
    spark = histogram.sparkSession
    asked = spark.createDataFrame([(int(x),) for x in limits], "max_tokens long")
    return asked.join(histogram, F.lit(True), "left").groupBy("max_tokens").agg(
        F.coalesce(F.sum(F.when(F.col("n_tokens") > F.col("max_tokens"), F.col("n_docs"))), F.lit(0)).alias("n_over"),
        F.coalesce(F.sum(F.least("n_tokens", "max_tokens") * F.col("n_docs")), F.lit(0)).alias("truncated_total"),
    )


def length_quantiles(histogram: DataFrame, shares: list[float]) -> DataFrame:
    """For each share q the least length that at least q of all rows do not exceed."""
    spark = histogram.sparkSession
    asked = spark.createDataFrame([(float(q),) for q in shares], "share double")
    rows = F.col("n_at_least") + F.col("n_at_most") - F.col("n_docs")
    return asked.join(histogram, F.col("n_at_most") >= F.col("share") * rows).groupBy("share").agg(F.min("n_tokens").alias("n_tokens"))
