"""Near-duplicates of whole texts: HyperMinHash registers, banded, then a collision-corrected estimate, then the full sets.

A text's set holds its distinct runs of five words (ASCII letters lower-cased; fewer words: all of them as one run), as 64-bit
hashes. Texts with equal sets form a class, and only one text of each goes on. Its sketch has REGISTERS registers: the hashes are
dealt over as many buckets, and a register stores the leading zeros of the bucket's least hash and the MANTISSA bits that follow; an
empty bucket (short texts) takes the least of another hash over the whole set, so the chance that registers agree is the
similarity for sets of any size. Bands of ROWS registers deal texts to buckets. In a bucket every pair whose estimate (agreeing
registers, less those that agree by chance) is at most SLACK deviations below the threshold becomes a candidate, if the sets' sizes allow the similarity, and candidates are
confirmed on the full sets. A text pair at a threshold of 0.85 misses every band with chance 4e-7, at 0.8 with 5e-5.

Candidates are found twice. First each bucket of FIRST_BANDS bands gives only a spanning forest of its pairs, best estimates first; confirmed links give
components. Then all buckets give the other pairs, but only between different components. So a group of n alike texts costs
about n confirmations, and yet no link that would join two components is left out. Buckets of more than CHUNK texts are dealt out as
pairs of chunks.

A null text or one without words has an empty set and no links. Rows with the same doc_id are one document with several texts.
A row without a doc_id has no component and stays. An empty table gives an empty one. Other columns play no part.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provspark.llm import textkit
from provspark.llm.common import discard, durable, group_bounds, whole_groups
from provspark.llm.components import components

SHINGLE = 5
REGISTERS, ROWS, MANTISSA = 512, 5, 10
#: Bands of the first registers; the first search for candidates uses FIRST_BANDS of them.
BANDS, FIRST_BANDS = 25, 8
CHUNK = 1024
#: Hashes of full sets in a batch.
AT_ONCE = 1 << 20
#: Deviations of the estimate below the threshold at which pairs are still confirmed.
SLACK = 4.5
#: Registers by which pairs of large buckets are sorted out before the others are looked at; these are kept whole, the others with SHORT bits of mantissa and 8 - SHORT of the zeros.
PRELIMINARY, SHORT = 128, 5
SKETCH_BYTES = 2 * PRELIMINARY + REGISTERS - PRELIMINARY
_BUCKET_BITS = REGISTERS.bit_length() - 1
_OTHER = np.random.Generator(np.random.PCG64(7)).integers(1, 2**63, REGISTERS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def shingle_sets(column: pa.Array, n: int = SHINGLE):
    """(number of the row, sorted distinct hashes) for each row; none for rows without words."""
    for words in textkit.split_words(column):
        hashes, at = textkit.windows(words, n)
        edges = np.searchsorted(at, words.bounds)
        for r in range(words.rows()):
            lo, hi = edges[r], edges[r + 1]
            if hi > lo:
                yield words.first + r, np.unique(hashes[lo:hi])
            elif words.bounds[r + 1] > words.bounds[r]:
                x = np.uint64(0)
                for h in words.hashes[words.bounds[r] : words.bounds[r + 1]].tolist():
                    x = np.uint64((int(x) * 0x9E3779B97F4A7C15 + h) & 0xFFFFFFFFFFFFFFFF)
                yield words.first + r, textkit.mix(np.array([x], np.uint64) ^ np.uint64(0x5A5A5A5A5A5A5A5A))


def compressed(least: np.ndarray, bits: int) -> np.ndarray:
    """Registers of 16 bits: leading zeros of numbers of so many bits, then the bits after the leading one."""
    x = np.maximum(least, np.uint64(1))
    length = np.frexp(x.astype(np.float64))[1].astype(np.int64)
    length -= (x >> np.maximum(length - 1, 0).astype(np.uint64)) == 0  # rounding up to the next power
    zeros = np.minimum(bits - length, 63)
    rest = x ^ (np.uint64(1) << (length - 1).astype(np.uint64))
    shift = length - 1 - MANTISSA
    mantissa = np.where(shift >= 0, rest >> np.maximum(shift, 0).astype(np.uint64), rest << np.maximum(-shift, 0).astype(np.uint64))
    return ((zeros.astype(np.uint64) << np.uint64(MANTISSA)) | mantissa).astype(np.uint16)


def sketch(hashes: np.ndarray) -> np.ndarray:
    """Registers of a set of sorted distinct hashes."""
    width = 64 - _BUCKET_BITS
    edges = np.searchsorted(hashes, np.arange(REGISTERS, dtype=np.uint64) << np.uint64(width))
    ends = np.append(edges[1:], len(hashes))
    least = np.zeros(REGISTERS, np.uint64)
    full = ends > edges
    least[full] = hashes[edges[full]] & np.uint64((1 << width) - 1)
    registers = compressed(least, width)
    empty = np.flatnonzero(~full)
    for at in range(0, len(empty), 64):
        j = empty[at : at + 64]
        other = (hashes[None, :] * _OTHER[j][:, None]).min(1)
        registers[j] = compressed(other >> np.uint64(_BUCKET_BITS), width) ^ np.uint16(0xFFFF)
    return registers


def packed(registers: np.ndarray) -> bytes:
    tail = registers[PRELIMINARY:]
    short = (tail >> np.uint16(MANTISSA - SHORT)) & np.uint16(0xFF)
    return registers[:PRELIMINARY].tobytes() + short.astype(np.uint8).tobytes()


def unpacked(column) -> tuple[np.ndarray, np.ndarray]:
    """Whole and short registers of a column of sketches."""
    raw = np.frombuffer(b"".join(column.to_pylist()), np.uint8).reshape(-1, SKETCH_BYTES)
    return np.ascontiguousarray(raw[:, : 2 * PRELIMINARY]).view(np.uint16), np.ascontiguousarray(raw[:, 2 * PRELIMINARY :])


def expected_collisions(mantissa: int = MANTISSA) -> float:
    """The chance that registers of different hashes agree: as many leading zeros (a third) and the same mantissa. It hardly depends on the sets' sizes while
    these differ by less than the similarity allows."""
    return 1 / 3 / (1 << mantissa)


def estimate(whole: np.ndarray, short: np.ndarray) -> np.ndarray:
    """Similarity from the numbers of agreeing whole and short registers, less those that agree by chance."""
    c = (expected_collisions() * PRELIMINARY + expected_collisions(SHORT) * (REGISTERS - PRELIMINARY)) / REGISTERS
    return ((whole + short) / REGISTERS - c) / (1 - c)


def sketches(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, k1 and k2 (of the set; null for an empty one), registers."""

    def work(batches):
        for batch in batches:
            n = batch.num_rows
            sizes, keys, regs = np.zeros(n, np.int64), np.zeros((n, 2), np.int64), [None] * n
            for r, s in shingle_sets(batch.column(1)):
                sizes[r] = len(s)
                keys[r] = s.sum(dtype=np.uint64).astype(np.int64), textkit.mix(s ^ np.uint64(0x1234567)).sum(dtype=np.uint64).astype(np.int64)
                regs[r] = packed(sketch(s))
            empty = sizes == 0
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes), pa.array(keys[:, 0], mask=empty), pa.array(keys[:, 1], mask=empty), pa.array(regs, pa.binary())], names=["doc_id", "n_shingles", "k1", "k2", "registers"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(work, "doc_id long, n_shingles long, k1 long, k2 long, registers binary")


def band_keys(rows: DataFrame) -> DataFrame:
    """(band, key, id, k1) of each row of sketches."""

    def work(batches):
        for batch in batches:
            regs, _ = unpacked(batch.column(2))
            for band in range(BANDS):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(regs), band, np.int32)), pa.array(_band_key(regs, band)), *batch.columns[:2]], names=["band", "key", "id", "k1"])

    return rows.select(F.col("doc_id").alias("id"), "k1", "registers").mapInArrow(work, "band int, key long, id long, k1 long")


def _band_key(regs: np.ndarray, band: int) -> np.ndarray:
    x = np.full(len(regs), np.uint64(band))
    for j in range(band * ROWS, band * ROWS + ROWS):
        x = textkit.mix(x * np.uint64(0x9E3779B97F4A7C15) + regs[:, j].astype(np.uint64) + np.uint64(1))
    return x.astype(np.int64)


def crowded(rows: DataFrame, classes: DataFrame, chunk: int = CHUNK) -> DataFrame:
    """Rows (band, key, i, j, side, id, n_shingles, registers) of the buckets that hold two classes or more, a row for each class; chunks i <= j of a large bucket meet once each."""
    keys = band_keys(rows)  # made twice, as that costs less than keeping them
    full = keys.groupBy("band", "key").agg(F.min("k1").alias("lo"), F.max("k1").alias("hi")).filter("lo < hi").select("band", "key")
    few = durable(keys.join(full, ["band", "key"], "left_semi").join(classes.select("id"), "id", "left_semi").select("band", "key", "id"), "crowded")
    x = few
    x = x.join(x.groupBy("band", "key").agg(F.count(F.lit(1)).alias("n")), ["band", "key"]).withColumn("g", F.ceil(F.col("n") / chunk).cast("int"))
    x = x.withColumn("c", F.pmod(F.xxhash64("id"), F.col("g").cast("long")).cast("int"))
    x = x.withColumn("o", F.explode(F.sequence(F.lit(0), F.col("g") - 1)))
    x = x.select("band", "key", F.least("c", "o").alias("i"), F.greatest("c", "o").alias("j"), (F.col("c") > F.col("o")).cast("int").alias("side"), "id")
    out = durable(x.join(rows.select(F.col("doc_id").alias("id"), "n_shingles", "registers"), "id"), "buckets")
    discard(few)
    return out


def candidates(buckets: DataFrame, labels: DataFrame | None, threshold: float, span_only: bool) -> DataFrame:
    """(a, b) of pairs in a bucket whose estimate is high enough. span_only: only a spanning forest of each bucket (or pair of chunks), else all pairs of different labels, each from the first band that it shares."""
    rows = buckets
    if labels is None:
        rows = rows.filter(F.col("band") < FIRST_BANDS).withColumn("label", F.col("id"))
    else:
        rows = rows.join(labels.select("id", F.col("component").alias("label")), "id", "left").withColumn("label", F.coalesce("label", "id"))
    keys = ["band", "key", "i", "j"]
    rows = rows.select(*keys, "side", "id", "label", "n_shingles", "registers").repartition(*keys).sortWithinPartitions(*keys, "id")
    slack = lambda k: SLACK * (threshold * (1 - threshold) / k) ** 0.5
    least = threshold - slack(REGISTERS)
    early = (threshold - slack(PRELIMINARY) - 0.01) * PRELIMINARY

    def of_group(band, i, j, side, ids, labels_, sizes, regs, short):
        left, right = (np.arange(len(ids)),) * 2 if i == j else (np.flatnonzero(side == 0), np.flatnonzero(side == 1))
        if not span_only and labels_.min() == labels_.max():
            return
        found = []
        for at in range(0, len(left), 64):
            block = left[at : at + 64]
            equal = np.zeros((len(block), len(right)), np.int16)
            for r in range(PRELIMINARY):
                equal += regs[block, r][:, None] == regs[right, r][None, :]
            ok = equal >= early
            ok &= ids[block][:, None] != ids[right][None, :]
            n, m = sizes[block][:, None], sizes[right][None, :]
            ok &= np.minimum(n, m) >= threshold * np.maximum(n, m) - 1e-9
            if i == j:
                ok &= block[:, None] < right[None, :]
            if not span_only:
                ok &= labels_[block][:, None] != labels_[right][None, :]
            x, y = np.nonzero(ok)
            x, y = block[x], right[y]
            est = np.concatenate([estimate(*((v[x[o : o + 4096]] == v[y[o : o + 4096]]).sum(1) for v in (regs, short))) for o in range(0, len(x), 4096)] or [np.zeros(0)])
            good = est >= least
            found.append((x[good], y[good], est[good]))
        a, b, e = (np.concatenate([f[k] for f in found]) for k in range(3))
        if span_only:
            order, parent, keep = np.argsort(-e, kind="stable"), {}, []

            def find(x):
                while (p := parent.setdefault(x, x)) != x:
                    parent[x] = parent[p]
                    x = p
                return x

            for o in order.tolist():
                x, y = find(a[o]), find(b[o])
                if x != y:
                    parent[x] = y
                    keep.append(o)
                    if len(keep) == len(ids) - 1:
                        break
            a, b = a[keep], b[keep]
        elif len(a):
            for at in range(0, band):
                same = (regs[a, at * ROWS : at * ROWS + ROWS] == regs[b, at * ROWS : at * ROWS + ROWS]).all(1)
                a, b = a[~same], b[~same]
        if len(a):
            a, b = ids[a], ids[b]
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], names=["a", "b"])

    def work(batches):
        for table in whole_groups(batches, keys):
            band, key, i, j, side, ids, label, sizes = (table.column(c).to_numpy() for c in (*keys, "side", "id", "label", "n_shingles"))
            regs, short = unpacked(table.column("registers"))
            bounds = group_bounds(band, key, i, j)
            size = np.diff(bounds)
            two = bounds[:-1][(size == 2) & (i[bounds[:-1]] == j[bounds[:-1]])]
            if len(two):  # most buckets: all at once
                ok = estimate(*((v[two] == v[two + 1]).sum(1) for v in (regs, short))) >= least
                ok &= (ids[two] != ids[two + 1]) & (np.minimum(sizes[two], sizes[two + 1]) >= threshold * np.maximum(sizes[two], sizes[two + 1]) - 1e-9)
                if not span_only:
                    ok &= label[two] != label[two + 1]
                    equal = (regs[two, : BANDS * ROWS] == regs[two + 1, : BANDS * ROWS]).reshape(len(two), BANDS, ROWS).all(2)
                    ok &= equal.argmax(1) == band[two]
                two = two[ok]
                yield pa.RecordBatch.from_arrays([pa.array(np.minimum(ids[two], ids[two + 1])), pa.array(np.maximum(ids[two], ids[two + 1]))], names=["a", "b"])
            for g in np.flatnonzero((size > 2) | (i[bounds[:-1]] != j[bounds[:-1]]) & (size > 1)).tolist():
                s = slice(bounds[g], bounds[g + 1])
                yield from of_group(band[s.start], i[s.start], j[s.start], side[s], ids[s], label[s], sizes[s], regs[s], short[s])

    return rows.mapInArrow(work, "a long, b long").distinct()


def full_sets(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """(id, items) of the documents in ids: their whole sets, in batches of at most AT_ONCE hashes or one document."""

    def rows(ids: list, sets: list) -> pa.RecordBatch:
        edges = np.append(0, np.cumsum([len(s) for s in sets])).astype(np.int32)
        values = np.concatenate(sets).view(np.int64) if sets else np.zeros(0, np.int64)
        return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.ListArray.from_arrays(pa.array(edges), pa.array(values))], names=["id", "items"])

    def work(batches):
        for batch in batches:
            own, sets, held = [], [], 0
            names = batch.column(0).to_pylist()
            for r, s in shingle_sets(batch.column(1)):
                if held and held + len(s) > AT_ONCE:
                    yield rows(own, sets)
                    own, sets, held = [], [], 0
                own.append(names[r])
                sets.append(s)
                held += len(s)
            yield rows(own, sets)

    return docs.select(F.col("doc_id").cast("long").alias("id"), F.col("text").cast("string")).join(ids, "id", "left_semi").mapInArrow(work, "id long, items array<long>")


def confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) with 100 * intersection >= percent * union of their whole sets. Row by row in the JVM: a batch of pairs with both sets would be as large as the texts are long."""
    x = pairs.join(sets.select(F.col("id").alias("a"), F.col("items").alias("x")), "a").join(sets.select(F.col("id").alias("b"), F.col("items").alias("y")), "b")
    n, m = F.size("x"), F.size("y")
    x = x.filter(100 * F.least(n, m) >= percent * F.greatest(n, m)).withColumn("c", F.size(F.array_intersect("x", "y")))
    return x.filter(100 * F.col("c") >= percent * (n + m - F.col("c"))).select("a", "b").distinct()


def near_duplicates(docs: DataFrame, percent: int = 85, chunk: int = CHUNK) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: a row for each row of docs."""
    whole = durable(sketches(docs), "sketches")
    rows = durable(whole.drop("registers"), "sizes")
    named = rows.filter("doc_id is not null and k1 is not null")
    same = durable(named.groupBy("k1", "k2", "n_shingles").agg(F.min("doc_id").alias("id")), "classes")
    # A document is the least of its class, or of several classes if rows share its id; sets are looked up by document.
    buckets = crowded(whole.filter("doc_id is not null and k1 is not null"), same, chunk)
    discard(whole)
    first = durable(candidates(buckets, None, percent / 100, True), "pairs")
    sets = durable(full_sets(docs, buckets.select("id").distinct()), "sets")
    links = durable(confirmed(first, sets, percent), "links")
    second = candidates(buckets, components(links), percent / 100, False).join(first, ["a", "b"], "left_anti")
    links = links.union(durable(confirmed(second, sets, percent), "links"))
    discard(buckets, sets)
    members = named.select("k1", "k2", "n_shingles", "doc_id").distinct().join(same.select("k1", "k2", "n_shingles", "id"), ["k1", "k2", "n_shingles"])
    of = components(links.union(members.filter("doc_id <> id").select(F.col("id").alias("a"), F.col("doc_id").alias("b"))), "documents")
    out = rows.select("doc_id", "n_shingles").join(of.withColumnRenamed("id", "doc_id"), "doc_id", "left")
    out = out.select("doc_id", "n_shingles", F.coalesce("component", "doc_id").alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def drop_near_duplicates(docs: DataFrame, percent: int = 80) -> DataFrame:
    """docs with one document of each group: that of the least id. Rows that share an id stay or go together."""
    gone = near_duplicates(docs, percent).filter("not kept").select(F.col("doc_id").alias("_gone")).distinct()
    return docs.join(gone, docs["doc_id"].cast("long") == gone["_gone"], "left_anti")
