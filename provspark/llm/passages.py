"""Substring deduplication by collinear chaining: passages of LEAST_WORDS words or more that a text shares, but for some edits, with a text of a lesser id.

Seeds are runs of K words, of which a hash of the words takes every SAMPLED-th, and the least of any SPACED neighbours where it took none: so two texts take the same seeds
of what they share, and a run of SPACED + K - 1 equal words always has one. A seed of at most ALL_PAIRS documents is matched between all of them. A seed of more is matched with the least of
them only, so the matches stay as many as the seeds, and all its documents also try longer seeds, made of 2, 4 and 8 neighbouring seeds of this kind: two documents that share a passage
whose pieces are common elsewhere meet in those of its seeds that are rarer. A batch of texts in which a seed has more than LOCAL documents matches it within the batch and sends only its first
document on, so no task gets all documents of a common seed. What comes out links every text of a class to an earlier one of it, not all to each other.

What this leaves out comes in a second search (`unlinked`) over all documents of all common seeds: two of a text's seeds, one of them common, that lie less than LEAST_WORDS apart are a pair, and the documents of
a pair are joined to classes by the passages found so far that hold it there. Documents of the same pair in different classes are all compared with each other, whatever their number, by the words about the pair. Where
the two seeds are as far apart in both texts, a part of LEAST_WORDS words or more with the share of equal words makes one class of the two, and only what joins two classes is matched and aligned. Where they are not,
two texts are matched unless too few words have an equal one as near as edits can move it. So a pair of seeds gives about as many rows as it has documents; passages with many shifts at the least share of equal words may be lost (README has how many were). All pairs are compared, near enough to find a passage:
one of up to twice LEAST_WORDS words that holds the pair lies within the words that are compared, and a longer one has such a part. Words are compared by 16 bits of their hashes here.

For each pair of texts, matches in the same order in both are chained: a chain's score is K for a match less GAP for each word skipped on either side, its best predecessor is found with a
Fenwick tree of prefix maxima, and chains part where more than MAX_GAP words lie between matches. A chain that another of the same text covers, with as many matches there, is left out: its source
is linked through the other's. Then the two texts' words are aligned along the chain and beyond its ends, which gives the passage's bounds and the share of equal words.

An exact passage of LEAST_WORDS words has three seeds at least. Of passages with edits those are lost that have fewer than LEAST_SHARED seeds left, or all of them within LEAST_SPAN words of either text.

Null texts, empty ones and those of fewer than LEAST_WORDS words have no passages; nor have rows without a doc_id. Rows with the same doc_id are one document:
what they share with each other isn't reported. Repeats within a text aren't either. A text's length isn't limited: it is handled in blocks, and its seeds are as many as its words at most. Only
doc_id and text are read, whatever other columns are called. An empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provspark.llm import textkit
from provspark.llm.common import discard, durable, fresh, group_bounds, many_groups, release, shuffles_go, whole_groups

#: Words of a seed; of 50 words of which 40 are equal, 4 neighbours at least are equal.
K = 4
#: One seed of so many is taken, by its hash; and one at least of so many neighbours.
SAMPLED, SPACED = 3, 16
#: Documents of a seed that are all matched with each other; and how many of a batch's are, before it sends only the first.
ALL_PAIRS, LOCAL = 8, 16
#: Neighbouring common seeds that make a longer one, and the words that it may span.
RUNS, MOST_SPAN = (2, 4, 8), 128
#: What skipped words cost: less than a match, so that a chain only parts at MAX_GAP.
GAP, MAX_GAP = 0.04, 40
LEAST_WORDS, LEAST_SAME = 50, 0.8
#: Matches with one document that some 50 neighbouring places of every passage have, and words from the first to the last of a chain.
LEAST_SHARED, LEAST_SPAN = 2, 12
#: Words beyond the outer matches that the alignment may take in.
BEYOND = 128
#: Characters of text for each bucket of seeds.
BUCKET_CHARS = 2_000_000
#: Seeds that are packed at once, rows of matches that are handled at once, and pairs of places that are compared at once.
AT_ONCE, ROWS, COMPARED = 1 << 20, 1 << 18, 1 << 13
PACKED = "bucket int, base long, hs binary, docs binary, places binary, many binary, sources binary, source_places binary"
MATCHES = "h long, doc long, pos int, source long, source_pos int, common boolean"


def _narrow(v: np.ndarray, base: int) -> np.ndarray:
    """Numbers less `base` in as few bytes as they need."""
    v = v.astype(np.uint64) - np.uint64(base & 0xFFFFFFFFFFFFFFFF)
    return v.astype(np.uint16 if v.max(initial=0) < 1 << 16 else np.uint32 if v.max(initial=0) < 1 << 32 else np.uint64)


def _wide(raw: bytes, n: int) -> np.ndarray:
    return np.frombuffer(raw, f"u{len(raw) // n}").astype(np.int64)


def _to_first(h: np.ndarray, doc: np.ndarray, pos: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of seeds sorted by (h, doc, pos): the first document of each one's group, the place there that is as often repeated (or its first), and the number of the group's documents."""
    group, own = group_bounds(h), group_bounds(h, doc)
    size = np.diff(group)
    start = np.repeat(group[:-1], size)
    nth = np.arange(len(h)) - np.repeat(own[:-1], np.diff(own))
    of_group = np.searchsorted(own, group)
    times = np.repeat(np.diff(own)[of_group[:-1]], size)
    return doc[start], pos[start + np.where(nth < times, nth, 0)], np.repeat(np.diff(of_group), size)


def _packed(found: list[tuple[np.ndarray, np.ndarray, np.ndarray]], buckets: int) -> pa.RecordBatch:
    """Seeds as a row for each bucket of hashes: 6 bytes of the hash, the document less `base`, the place, and if it stands for more than LOCAL documents. Matches made here take buckets from `buckets` on."""
    key, doc, pos = (np.concatenate([f[k] for f in found]) for k in range(3))
    order = np.argsort(key, kind="stable")
    key, doc, pos = key[order], doc[order], pos[order].astype(np.int64)
    many = np.zeros(len(key), np.uint8)
    size = np.diff(group_bounds(key))
    rows = [np.zeros(0, np.int64)] * 5
    if size.max(initial=0) > LOCAL:
        large = np.flatnonzero(np.repeat(size > LOCAL, size))
        large = large[np.lexsort((pos[large], doc[large], key[large]))]
        h, d, p = key[large], doc[large], pos[large]
        source, at, n = _to_first(h, d, p)
        rest = (n > LOCAL) & (d != source)
        rows = [h[rest], d[rest], p[rest], source[rest], at[rest]]
        many[large] = n > LOCAL
        stay = np.ones(len(key), bool)
        stay[large[rest]] = False
        key, doc, pos, many = key[stay], doc[stay], pos[stay], many[stay]
    base = int(min(doc.min(initial=2**62), rows[1].min(initial=2**62))) if len(doc) else 0
    bucket = ((key >> np.uint64(48)) * np.uint64(buckets) >> np.uint64(16)).astype(np.int32)
    bounds = group_bounds(bucket)
    columns: list[list] = [[] for _ in range(8)]

    def put(bucket: int, *values: np.ndarray) -> None:
        h = np.ascontiguousarray(values[0]).view(np.uint8).reshape(-1, 8)[:, :6]
        for column, value in zip(columns, (bucket, base, h.tobytes(), *(v.tobytes() for v in values[1:])), strict=True):
            column.append(value)

    doc, pos, none = _narrow(doc, base), _narrow(pos, 0), np.zeros(0, np.uint8)
    for x, y in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        if y > x:
            put(int(bucket[x]), key[x:y], doc[x:y], pos[x:y], many[x:y], none, none)
    h, d, p, s, sp = rows
    d, p, s, sp = _narrow(d, base), _narrow(p, 0), _narrow(s, base), _narrow(sp, 0)
    for i, x in enumerate(range(0, len(h), 1 << 16)):
        y = x + (1 << 16)
        put(buckets + (int(h[0]) + i) % buckets, h[x:y], d[x:y], p[x:y], none, s[x:y], sp[x:y])
    kinds = [pa.int32(), pa.int64(), *[pa.binary()] * 6]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=[c.split()[0] for c in PACKED.split(", ")])


def _taken(h: np.ndarray, row: np.ndarray) -> np.ndarray:
    """Which seeds are taken: by their hash, or as the least of some SPACED neighbours of their row."""
    out = (h >> np.uint64(20)) % np.uint64(SAMPLED) == 0
    n = len(h) - SPACED + 1
    if n <= 0:
        return out
    least = h
    step = 1
    while step < SPACED:
        least = np.minimum(least[:-step], least[step:])
        step *= 2
    least = np.where(row[:n] == row[SPACED - 1 :], least, np.uint64(0))
    most = np.concatenate([np.zeros(SPACED - 1, np.uint64), least, np.zeros(SPACED - 1, np.uint64)])
    step = 1
    while step < SPACED:
        most = np.maximum(most[:-step], most[step:])
        step *= 2
    return out | (most == h)


def seeds(docs: DataFrame, buckets: int) -> DataFrame:
    """Seeds of texts of LEAST_WORDS words or more, packed."""

    def work(batches):
        found, held = [], 0
        for batch in batches:
            ids = batch.column(0).to_numpy()
            for words in textkit.split_words(batch.column(1)):
                h, at = textkit.windows(words, K)
                row = words.row_of()[at]
                take = _taken(h, row) & (np.diff(words.bounds)[row] >= LEAST_WORDS)
                h, at, row = h[take], at[take], row[take]
                found.append((h, ids[words.first + row], at - words.bounds[row]))
                held += len(h)
                if held >= AT_ONCE:
                    yield _packed(found, buckets)
                    found, held = [], 0
        if held:
            yield _packed(found, buckets)

    return docs.filter("doc_id is not null").select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(work, PACKED)


def _matches(h: np.ndarray, doc: np.ndarray, pos: np.ndarray, many: np.ndarray) -> list[np.ndarray]:
    """Columns of MATCHES for the seeds of a bucket. The first document of a seed that others have is matched with itself, so every document of it has a row."""
    order = np.argsort(h, kind="stable")
    bounds = group_bounds(h[order])
    size = np.diff(bounds)
    worth = (size > 1) | (np.maximum.reduceat(many[order], bounds[:-1]) > 0) if len(h) else size > 1
    order = order[np.repeat(worth, size)]
    order = order[np.lexsort((pos[order], doc[order], h[order]))]
    h, doc, pos, many = h[order], doc[order], pos[order], many[order]
    if not len(h):
        return [h.view(np.int64), doc, pos, doc, pos, many > 0]
    source, at, n = _to_first(h, doc, pos)
    group = group_bounds(h)
    common = (n > ALL_PAIRS) | np.repeat(np.maximum.reduceat(many, group[:-1]) > 0, np.diff(group))
    out = [[h[common], doc[common], pos[common], source[common], at[common]]]
    rare = ~common
    h, doc, pos = h[rare], doc[rare], pos[rare]
    own = group_bounds(h, doc)
    times = np.diff(own)
    nth = np.arange(len(h)) - np.repeat(own[:-1], times)
    of = np.repeat(np.arange(len(times)), times)
    first = np.repeat(group_bounds(h)[:-1], np.diff(group_bounds(h)))
    i = np.flatnonzero(doc == doc[first])
    out.append([h[i], doc[i], pos[i], doc[i], pos[i]])
    for back in range(1, ALL_PAIRS):
        other = of - back
        i = np.flatnonzero(other >= 0)
        i = i[h[own[other[i]]] == h[i]]
        if not len(i):
            break
        o = other[i]
        at = own[o] + np.where(nth[i] < times[o], nth[i], 0)
        out.append([h[i], doc[i], pos[i], doc[at], pos[at]])
    columns = [np.concatenate([x[k] for x in out]) for k in range(5)]
    return [columns[0].view(np.int64), *columns[1:], np.arange(len(columns[0])) < len(out[0][0])]


def shared_seeds(packed: DataFrame, buckets: int) -> DataFrame:
    """MATCHES of packed seeds: each occurrence (doc, pos) of a seed that several documents have with those of lesser documents, and the first one's with itself."""
    names = [c.split()[0] for c in MATCHES.split(", ")]

    def of_bucket(table):
        parts = []
        for row in table.to_pylist():
            n = len(row["hs"]) // 6
            wide = np.zeros((n, 8), np.uint8)
            wide[:, :6] = np.frombuffer(row["hs"], np.uint8).reshape(n, 6)
            part = [wide.view(np.uint64).ravel(), _wide(row["docs"], n) + row["base"], _wide(row["places"], n)]
            parts.append([*part, _wide(row["sources"], n) + row["base"], _wide(row["source_places"], n)] if row["sources"] else [*part, np.frombuffer(row["many"], np.uint8)])
        columns = [np.concatenate(v) for v in zip(*parts, strict=True)]
        columns = _matches(*columns) if len(columns) == 4 else [columns[0].view(np.int64), *columns[1:], np.ones(len(columns[0]), bool)]
        kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.bool_()]
        return pa.RecordBatch.from_arrays([pa.array(c).cast(k) for c, k in zip(columns, kinds, strict=True)], names=names)

    def work(batches):
        for table in whole_groups(batches, ["bucket"]):
            bounds = group_bounds(table.column("bucket").to_numpy())
            for lo, hi in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
                yield of_bucket(table.slice(lo, hi - lo))

    return packed.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(work, MATCHES)


def longer_seeds(shared: DataFrame, buckets: int) -> DataFrame:
    """Neighbouring common seeds of a document as longer ones, packed: their hashes and how far apart they are."""
    listed = shared.filter("common").select("doc", "pos", "h").repartition("doc").sortWithinPartitions("doc", "pos")

    def work(batches):
        found, held = [], 0
        for table in many_groups(batches, ["doc"], ROWS):
            doc, pos, h = (table.column(c).to_numpy() for c in ("doc", "pos", "h"))
            pos, h = pos.astype(np.int64), textkit.mix(h.view(np.uint64))
            for k in RUNS:
                n = len(pos) - k + 1
                if n <= 0:
                    continue
                total = np.full(n, np.uint64(k))
                for j in range(k):
                    total = total * np.uint64(0x9E3779B97F4A7C15) + (h[j : n + j] ^ (pos[j : n + j] - pos[:n]).astype(np.uint64))
                near = np.flatnonzero((doc[k - 1 :] == doc[:n]) & (pos[k - 1 :] - pos[:n] <= MOST_SPAN))
                found.append((textkit.mix(total[near]), doc[near], pos[near]))
                if k > 2:  # matched at both ends, so that a chain shows how far it reaches
                    found.append((textkit.mix(~total[near]), doc[near], pos[near + k - 1]))
                held += 2 * len(near)
            if held >= AT_ONCE:
                yield _packed(found, buckets)
                found, held = [], 0
        if held:
            yield _packed(found, buckets)

    return listed.mapInArrow(work, PACKED)


def chains_of(x: np.ndarray, y: np.ndarray, weight: float = K, gap: float = GAP, max_gap: int = MAX_GAP, least: int = 1) -> list[np.ndarray]:
    """Chains (indices, in order) of at least so many matches at x and y, x ascending; each match is in one chain at most."""
    n = len(x)
    dx, dy = x[1:] - x[:-1], y[1:] - y[:-1]
    if n > 1 and (dy > 0).all() and (gap * (dx + dy) < weight).all():  # all in order and close: nothing to choose
        far = np.flatnonzero((dx > max_gap) | (dy > max_gap)) + 1
        return [c for c in np.split(np.arange(n), far) if len(c) >= least] if len(far) else [np.arange(n)] if n >= least else []
    xs, ys = x.tolist(), y.tolist()
    rank = {v: r for r, v in enumerate(sorted(set(ys)))}
    ranks = [rank[v] for v in ys]
    size = len(rank) + 1
    best, holder = [-1e300] * size, [-1] * size
    score, before = [0.0] * n, [-1] * n
    waiting: list[int] = []
    for i in range(n):
        if waiting and xs[waiting[-1]] < xs[i]:  # matches at the same x can't follow each other
            for j in waiting:
                value, r = score[j] + gap * (xs[j] + ys[j]), ranks[j] + 1
                while r < size:
                    if value > best[r]:
                        best[r], holder[r] = value, j
                    r += r & -r
            waiting = []
        r, top, who = ranks[i], -1e300, -1
        while r > 0:
            if best[r] > top:
                top, who = best[r], holder[r]
            r -= r & -r
        gained = top - gap * (xs[i] + ys[i])
        score[i], before[i] = (weight + gained, who) if gained > 0 else (weight, -1)
        waiting.append(i)
    used, out = [False] * n, []
    for i in sorted(range(n), key=lambda i: -score[i]):
        chain: list[int] = []
        while i >= 0 and not used[i]:
            used[i] = True
            if chain and (xs[chain[-1]] - xs[i] > max_gap or ys[chain[-1]] - ys[i] > max_gap):
                if len(chain) >= least:
                    out.append(np.array(chain[::-1]))
                chain = []
            chain.append(i)
            i = before[i]
        if chain and len(chain) >= least:
            out.append(np.array(chain[::-1]))
    return out


def twos_of(x: np.ndarray, y: np.ndarray, least: int = 2) -> list[np.ndarray]:
    """Chains of two matches each at x and y, x ascending: all that leave room for a passage and lie as near as matches of a chain."""
    out = []
    for i in range(len(x)):
        j = np.arange(i + 1, np.searchsorted(x, x[i] + MAX_GAP, "right"))
        j = j[(x[j] - x[i] >= LEAST_SPAN - K) & (y[j] > y[i]) & (y[j] - y[i] <= MAX_GAP)]
        out += [np.array([i, k]) for k in j.tolist()]
    return out


def _needed(found: list[tuple[int, np.ndarray, np.ndarray]]) -> list[tuple[int, np.ndarray, np.ndarray]]:
    """The chains (source, xs, ys) of a text without those that another covers, with as many matches there."""
    found = sorted(found, key=lambda c: (-len(c[1]), c[0], c[1][0]))
    starts, ends, kept = np.zeros(len(found), np.int64), np.zeros(len(found), np.int64), []
    for c in found:
        x = c[1]
        n = len(kept)
        over = np.flatnonzero((starts[:n] <= x[0]) & (ends[:n] >= x[-1])).tolist()
        if any(np.searchsorted(kept[i][1], x[-1], "right") - np.searchsorted(kept[i][1], x[0]) >= len(x) for i in over):
            continue
        starts[n], ends[n] = x[0], x[-1]
        kept.append(c)
    return kept


def _long_chains(x: np.ndarray, y: np.ndarray, of=chains_of) -> list[np.ndarray]:
    """Chains of matches at x and y with as many matches and words as a passage has."""
    return [c for c in of(x, y, least=LEAST_SHARED) if x[c[-1]] - x[c[0]] + K >= LEAST_SPAN]


def chains(found: DataFrame, every: bool = False) -> DataFrame:
    """(doc, source, xs, ys): chains of matches where a passage has room, by the number of matches with one document, but for those that another covers; or every match there, a row for each doc and source."""
    listed = found.select("doc", "source", "pos", "source_pos").repartition("doc").sortWithinPartitions("doc")

    def work(batches):
        for table in many_groups(batches, ["doc"], ROWS):
            doc, source, x, y = (table.column(c).to_numpy().astype(np.int64) for c in ("doc", "source", "pos", "source_pos"))
            order = np.lexsort((y, x, source, doc))
            order = order[group_bounds(doc[order], source[order], x[order], y[order])[:-1]]  # a seed and a longer one may give the same match
            doc, source, x, y = doc[order], source[order], x[order], y[order]
            places = group_bounds(doc, source, x)
            first, n = places[:-1], LEAST_SHARED - 1
            a, b = first[: max(len(first) - n, 0)], first[n:]
            full = np.flatnonzero((x[b] - x[a] < LEAST_WORDS) & (source[a] == source[b]) & (doc[a] == doc[b]))
            near = np.zeros(len(first), bool)
            for k in range(n + 1):
                near[full + k] = True
            near = np.repeat(near, np.diff(places))
            doc, source, x, y = doc[near], source[near], x[near], y[near]
            bounds = group_bounds(doc, source)
            docs, sources, xs, ys = [], [], [], []
            mine: list[tuple[int, np.ndarray, np.ndarray]] = []
            for lo, hi in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
                mine += [(int(source[lo]), x[lo + c], y[lo + c]) for c in ([np.arange(hi - lo)] if every else _long_chains(x[lo:hi], y[lo:hi]))]
                if hi < len(doc) and doc[hi] == doc[lo]:
                    continue
                for s, cx, cy in mine if every else _needed(mine):
                    docs.append(int(doc[lo]))
                    sources.append(s)
                    xs.append(cx.astype(np.int32))
                    ys.append(cy.astype(np.int32))
                mine = []
            yield pa.RecordBatch.from_arrays([pa.array(docs, pa.int64()), pa.array(sources, pa.int64()), pa.array(xs, pa.list_(pa.int32())), pa.array(ys, pa.list_(pa.int32()))], names=["doc", "source", "xs", "ys"])

    return listed.mapInArrow(work, "doc long, source long, xs array<int>, ys array<int>")


def _binaries(values: np.ndarray, counts: np.ndarray) -> pa.Array:
    """Runs of values as binary rows."""
    raw = np.ascontiguousarray(values)
    offsets = np.append(0, np.cumsum(counts * raw.itemsize)).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(counts), [None, pa.py_buffer(offsets), pa.py_buffer(raw.tobytes())])


def _of_binaries(column: pa.ChunkedArray, kind: type) -> tuple[np.ndarray, np.ndarray]:
    """The values of binary rows, and how many each has."""
    rows = column.combine_chunks().cast(pa.large_binary())
    offsets = np.frombuffer(rows.buffers()[1], np.int64)[rows.offset : rows.offset + len(rows) + 1]
    data = np.frombuffer(rows.buffers()[2] or b"", np.uint8)[offsets[0] : offsets[-1]]
    return np.frombuffer(data.tobytes(), kind), np.diff(offsets) // np.dtype(kind).itemsize


def _runs(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Indices starts..starts + counts of all runs, one after the other."""
    return np.repeat(starts - np.cumsum(counts) + counts, counts) + np.arange(counts.sum())


def _seed_pairs(doc: np.ndarray, pos: np.ndarray, h: np.ndarray, common: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(seed, name of the other, words to it) for seeds of a document, sorted by (doc, pos), that have room for a passage and of which one at least is common: that one, the left one if both are. A pair that comes back before
    LEAST_WORDS words have passed (texts that go on repeating themselves) is left to the first of each LEAST_WORDS words of its run, from which alignments reach the others."""
    names = (textkit.mix(h.view(np.uint64)) >> np.uint64(32)).astype(np.uint32)
    found = [(np.zeros(0, np.int64), np.zeros(0, np.uint32), np.zeros(0, np.int8))]
    for j in range(1, len(doc)):
        gap = pos[j:] - pos[:-j]
        near = (doc[j:] == doc[:-j]) & (gap < LEAST_WORDS)
        if not near.any():
            break
        i = np.flatnonzero(near & (gap >= LEAST_SPAN - K) & (common[j:] | common[:-j]))
        left = common[i]
        found.append((np.where(left, i, i + j), np.where(left, names[i + j], ~names[i]), np.where(left, gap[i], -gap[i]).astype(np.int8)))
    own, name, gap = (np.concatenate([f[k] for f in found]) for k in range(3))
    code = textkit.mix(h[own].view(np.uint64) + textkit.mix(doc[own].astype(np.uint64))) ^ (name.astype(np.uint64) << np.uint64(16))
    order = np.lexsort((pos[own], code))
    own, name, gap, code = own[order], name[order], gap[order], code[order]
    again = np.zeros(len(own), bool)
    again[1:] = (code[1:] == code[:-1]) & (doc[own[1:]] == doc[own[:-1]]) & (pos[own[1:]] - pos[own[:-1]] < LEAST_WORDS)
    begin = np.maximum.accumulate(np.where(again, 0, np.arange(len(own))))
    nth = (pos[own] - pos[own[begin]]) // LEAST_WORDS
    again[1:] &= nth[1:] == nth[:-1]
    own, name, gap = own[~again], name[~again], gap[~again]
    order = np.argsort(own, kind="stable")
    return own[order], name[order], gap[order]


def _classes(group: np.ndarray, doc: np.ndarray, at: np.ndarray, label: np.ndarray, docs: int) -> np.ndarray:
    """The class of each (group, doc), of documents 0..docs, where row at[i] is joined with document label[i] within its group."""
    nodes, of = np.unique(np.concatenate([group * docs + doc, group[at] * docs + label]), return_inverse=True)
    of, other = of[: len(group)], of[len(group) :]
    one, now = of[at], np.arange(len(nodes))
    while True:
        least = np.minimum(now[one], now[other])
        new = now.copy()
        np.minimum.at(new, now[one], least)
        np.minimum.at(new, now[other], least)
        new = new[new]
        if (new == now).all():
            return now[of]
        now = new


def _about(texts: pa.Array, of: np.ndarray, pos: np.ndarray, reach: int) -> np.ndarray:
    """16 bits of each word from `reach` words before the seeds at `pos` of the texts `of` (ascending) to as many after them; 0 beyond a text's ends."""
    out = np.zeros((len(pos), 2 * reach + K), np.uint16)
    step = np.arange(-reach, reach + K)
    for words in textkit.split_words(texts):
        values = np.maximum(words.hashes.astype(np.uint16), 1)
        lo, hi = np.searchsorted(of, (words.first, words.first + words.rows()))
        for i in range(lo, hi, COMPARED):
            rows = slice(i, min(i + COMPARED, hi))
            begin, end = (words.bounds[of[rows] - words.first + k][:, None] for k in (0, 1))
            at = begin + pos[rows, None] + step
            out[rows] = np.where((at >= begin) & (at < end), values[np.clip(at, 0, len(values) - 1)], 0)
    return out


def _parts(same: np.ndarray, within: np.ndarray, least_words: int, least_same: float) -> np.ndarray:
    """For each row the columns from the first to the last part of least_words or more, all within, of which a share of least_same is the same; (0, 0) if there is none."""
    out = np.zeros((len(same), 2), np.int64)
    total = np.zeros((len(same), same.shape[1] + 1), np.float32)
    np.cumsum(np.where(within, same - np.float32(least_same), np.float32(-same.shape[1])), axis=1, out=total[:, 1:])
    begin, end = total[:, :-least_words], total[:, least_words:]
    good = end - np.minimum.accumulate(begin, axis=1) > -1e-3
    some = np.flatnonzero(good.any(axis=1))
    out[some, 1] = total.shape[1] - 1 - good[some, ::-1].argmax(axis=1)
    out[some, 0] = (np.maximum.accumulate(end[some, ::-1], axis=1)[:, ::-1] - begin[some] > -1e-3).argmax(axis=1)
    return out


def _alike(a: np.ndarray, b: np.ndarray, shifts: int, least_words: int, least_same: float) -> np.ndarray:
    """`_parts` of rows a and b (of `_about`), each word of a being compared with those of b up to `shifts` further on either side."""
    within = (a > 0) & (b > 0) if not shifts else a > 0
    same = (a == b) & within
    if shifts:
        wide = np.zeros((len(b), b.shape[1] + 2 * shifts), b.dtype)
        wide[:, shifts:-shifts] = b
        for k in range(2 * shifts + 1):
            same |= (a == wide[:, k : k + a.shape[1]]) & within
    out = np.zeros((len(a), 2), np.int64)
    enough = np.count_nonzero(same, axis=1) >= least_same * least_words - 1e-3
    out[enough] = _parts(same[enough], within[enough], least_words, least_same)
    return out


def _edited(a: np.ndarray, b: np.ndarray, at: int, gap_a: int, gap_b: int, least_words: int, least_same: float) -> tuple[int, int]:
    """The part of a that is aligned with one of b, as `align_part` has it, along the seed at `at` and another; (0, 0) if there is none."""
    i, j = np.flatnonzero(a)[[0, -1]], np.flatnonzero(b)[[0, -1]]
    x, y = np.array(sorted((at, at + gap_a))) - i[0], np.array(sorted((at, at + gap_b))) - j[0]
    found = align_part(a[i[0] : i[1] + 1], b[j[0] : j[1] + 1], x, y, least_words, least_same)
    good = found and found[1] - found[0] >= least_words and found[4] >= least_same - 1e-9
    return (found[0] + int(i[0]), found[1] + int(i[0])) if good else (0, 0)


def unlinked(shared: DataFrame, spans: DataFrame, docs: DataFrame | None = None, least_words: int = LEAST_WORDS, least_same: float = LEAST_SAME) -> DataFrame:
    """(doc, pos, source, source_pos): matches of documents that share two seeds, one of them common, with room for a passage, and that the spans which hold them don't join. With docs, only
    where the words about them leave room for a passage, and so many as join those that have one; without, of all such documents."""
    reach, most = 2 * least_words - K, int((1 - least_same) * (2 * least_words - 1) + 1e-9)
    marks = spans.select(F.col("doc_id").alias("doc"), F.col("start_word").alias("pos"), F.col("source_doc_id").alias("h"), F.col("end_word").alias("end"), F.lit(False).alias("common"))
    listed = shared.select("doc", "pos", "h", F.lit(-1).alias("end"), "common").union(marks).repartition("doc").sortWithinPartitions("doc")

    names_of = ["h", "doc", "pos", "labels", "others", "gaps"]

    def pairs(batches):
        for table in many_groups(batches, ["doc"], ROWS // 4):
            doc, pos, h, end, common = (table.column(c).to_numpy() for c in ("doc", "pos", "h", "end", "common"))
            pos, end = pos.astype(np.int64), end.astype(np.int64)
            mark = end >= 0
            span_doc, start, span_end, source = doc[mark], pos[mark], end[mark], h[mark]
            order = np.flatnonzero(~mark)
            order = order[np.lexsort((h[order], pos[order], doc[order]))]
            order = order[group_bounds(doc[order], pos[order], h[order])[:-1]]
            doc, pos, h, common = doc[order], pos[order], h[order], common[order].astype(bool)
            own, name, gap = _seed_pairs(doc, pos, h, common)
            if not len(own):
                continue
            edges = group_bounds(own)
            rows = own[edges[:-1]]
            names = np.unique(doc)
            place = np.searchsorted(names, doc) * (1 << 32) + pos
            number = np.searchsorted(names, span_doc)
            known = number < len(names)
            known[known] = names[number[known]] == span_doc[known]
            base, start, span_end, source = number[known] * (1 << 32), start[known], span_end[known], source[known]
            lo = np.searchsorted(place[rows], base + start)
            n = np.maximum(np.searchsorted(place[rows], base + span_end - K, "right") - lo, 0)
            row, label = _runs(lo, n), np.repeat(source, n)
            order = np.argsort(row, kind="stable")
            columns = [pa.array(h[rows]), pa.array(doc[rows]), pa.array(pos[rows].astype(np.int32)), _binaries(label[order], np.bincount(row, minlength=len(rows))), _binaries(name, np.diff(edges)), _binaries(gap, np.diff(edges))]
            yield pa.RecordBatch.from_arrays(columns, names=names_of)

    def groups(table):
        """(key, row, gap, class, number among the table's pairs) of each part of a table's pairs: groups of one seed and another that hold several classes, sorted by key."""
        h, doc = (table.column(c).to_numpy() for c in ("h", "doc"))
        (labels, n_labels), (others, n_others), (gaps, _) = _of_binaries(table.column("labels"), np.int64), _of_binaries(table.column("others"), np.uint32), _of_binaries(table.column("gaps"), np.int8)
        seed = np.repeat(np.arange(len(group_bounds(h)) - 1), np.diff(group_bounds(h))).astype(np.uint64)
        names, number = np.unique(np.concatenate([doc, labels]), return_inverse=True)
        label, number, first = number[len(doc) :], number[: len(doc)], np.cumsum(n_labels) - n_labels
        of = np.repeat(np.arange(len(doc)), n_others)
        parts = 1 + len(of) // AT_ONCE
        for part in range(parts):
            i = np.flatnonzero(others % np.uint32(parts) == part) if parts > 1 else np.arange(len(of))
            key = (seed[of[i]] << np.uint64(32)) | others[i].astype(np.uint64)
            order = np.argsort(key, kind="stable")
            key, nth = key[order], i[order]
            row, gap = of[nth], gaps[nth].astype(np.int64)
            for c in (number, None):  # groups of one document, then those of one class
                if not len(key):
                    break
                bounds = group_bounds(key)
                size = np.diff(bounds)
                if c is None:
                    group = np.repeat(np.arange(len(size)), size)
                    c = _classes(group, number[row], np.repeat(np.arange(len(row)), n_labels[row]), label[_runs(first[row], n_labels[row])], len(names))
                else:
                    c = c[row]
                several = np.repeat(np.minimum.reduceat(c, bounds[:-1]) != np.maximum.reduceat(c, bounds[:-1]), size)
                key, row, gap, c, nth = key[several], row[several], gap[several], c[several], nth[several]
            if len(key):
                yield key, row, gap, c, nth

    def contested(batches):
        for table in many_groups(batches, ["h"], 1 << 14):
            (others, n_others), (gaps, _) = _of_binaries(table.column("others"), np.uint32), _of_binaries(table.column("gaps"), np.int8)
            keep, left = np.zeros(len(others), bool), np.zeros(table.num_rows, np.int64)
            for _, row, _, _, nth in groups(table):
                keep[nth] = True
                left += np.bincount(row, minlength=len(left))
            rows = table.select(names_of[:4]).filter(pa.array(left > 0)).combine_chunks()
            if rows.num_rows:
                columns = [rows.column(c).combine_chunks() for c in names_of[:4]]
                yield pa.RecordBatch.from_arrays([*columns, _binaries(others[keep], left[left > 0]), _binaries(gaps[keep], left[left > 0])], names=names_of)

    def placed(batches):
        for table in many_groups(batches, ["doc"], ROWS // 4):
            whole = table.column("text").is_valid().to_numpy(zero_copy_only=False)
            doc = table.column("doc").to_numpy()
            text_doc, rows = doc[whole], table.filter(pa.array(~whole)).combine_chunks()
            if not rows.num_rows:
                continue
            of = np.searchsorted(text_doc, doc[~whole])
            one = np.searchsorted(text_doc, doc[~whole], "right") - of == 1  # a place of a document with several rows may be any one's: it is matched without a comparison
            texts = table.column("text").filter(pa.array(whole)).combine_chunks()
            about = _about(texts, of[one], rows.column("pos").to_numpy().astype(np.int64)[one], reach) if one.any() else np.zeros(0, np.uint16)
            columns = [rows.column(c).combine_chunks() for c in names_of]
            yield pa.RecordBatch.from_arrays([*columns, _binaries(about, one * (2 * reach + K))], names=[*names_of, "about"])

    def matched(doc, pos, gap, x, y):
        x, y = np.where(doc[x] > doc[y], x, y), np.where(doc[x] > doc[y], y, x)
        columns = [np.concatenate(v) for v in ((doc[x], doc[x]), (pos[x], pos[x] + gap[x]), (doc[y], doc[y]), (pos[y], pos[y] + gap[y]))]
        order = np.lexsort(columns[::-1])
        columns = [c[order] for c in columns]
        once = group_bounds(*columns)[:-1]
        kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int32()]
        return pa.RecordBatch.from_arrays([pa.array(c[once]).cast(k) for c, k in zip(columns, kinds, strict=True)], names=["doc", "pos", "source", "source_pos"])

    def joining(row, joined, reached, gap, doc, about, known, x, y):
        """Of the pairs x, y: those that have a passage about the seed and join rows which what was found at this seed hasn't joined, or reach further in the later text; and those that can't be compared. joined and reached
        are kept up for all rows."""
        both = known[x] & known[y]
        rest = np.flatnonzero(~both & (joined[row[x]] != joined[row[y]]))
        x, y, rest_x, rest_y = x[both], y[both], x[rest], y[rest]
        x, y = np.where(doc[x] > doc[y], x, y), np.where(doc[x] > doc[y], y, x)
        shift, wide = np.abs(gap[x] - gap[y]), np.maximum(np.abs(gap[x]), np.abs(gap[y]))
        taken, parts, maybe = [], [], np.zeros(0, np.int64)
        for kind, shifts in ((shift == 0, 0), ((shift > 0) & (shift <= most), most)):
            i = np.flatnonzero(kind & (wide <= MAX_GAP))  # where no two matches are this near, chains part
            i = i[np.unique(row[x[i]] << 32 | row[y[i]], return_index=True)[1]]  # groups of one seed share rows
            for at in range(0, len(i), COMPARED):
                j = i[at : at + COMPARED]
                part = _alike(about(row[x[j]]), about(row[y[j]]), shifts, least_words, least_same)
                j, part = j[part[:, 1] > 0], part[part[:, 1] > 0]
                if shifts and len(j):
                    # a part as wide as the bound says may be new: the alignment tells
                    j = j[(joined[row[x[j]]] != joined[row[y[j]]]) | (part[:, 0] < reached[row[x[j]], 0]) | (part[:, 1] > reached[row[x[j]], 1])]
                    part = np.array([_edited(u, v, reach, int(gap[x[k]]), int(gap[y[k]]), least_words, least_same) for k, u, v in zip(j.tolist(), about(row[x[j]]), about(row[y[j]]), strict=True)], np.int64).reshape(-1, 2)
                    maybe = np.append(maybe, j[part[:, 1] == 0])  # with more edits than between the two seeds
                    j, part = j[part[:, 1] > 0], part[part[:, 1] > 0]
                taken.append(j)
                parts.append(part)
        i, part = np.concatenate([*taken, np.zeros(0, np.int64)]), np.concatenate([*parts, np.zeros((0, 2), np.int64)])
        later = row[x[i]]
        keep = np.zeros(len(i), bool)
        for side in (0, 1):  # the one that reaches furthest to each side
            far = -part[:, 0] if side == 0 else part[:, 1]
            now = -reached[later, 0] if side == 0 else reached[later, 1]
            order = np.lexsort((-far, later))
            order = order[group_bounds(later[order])[:-1]]
            keep[order[far[order] > now[order]]] = True
        k = np.flatnonzero(keep)
        np.minimum.at(reached[:, 0], later[k], part[k, 0])
        np.maximum.at(reached[:, 1], later[k], part[k, 1])
        parent: dict[int, int] = {}

        def find(v):
            while (p := parent.setdefault(v, v)) != v:
                parent[v] = parent[p]
                v = p
            return v

        ends = joined[later], joined[row[y[i]]]
        for k in np.append(np.flatnonzero(keep), np.flatnonzero(~keep & (ends[0] != ends[1]))).tolist():
            u, v = find(int(ends[0][k])), find(int(ends[1][k]))
            if u != v:
                keep[k] = True
                parent[max(u, v)] = min(u, v)
        if parent:
            old = np.array(sorted(parent), np.int64)
            new = np.array([find(v) for v in old.tolist()], np.int64)
            at = np.minimum(np.searchsorted(old, joined), len(old) - 1)
            joined[:] = np.where(old[at] == joined, new[at], joined)
        maybe = maybe[joined[row[x[maybe]]] != joined[row[y[maybe]]]]
        return np.concatenate([x[i[keep]], x[maybe], rest_x]), np.concatenate([y[i[keep]], y[maybe], rest_y])

    def apart(batches):
        for table in many_groups(batches, ["h"], 1 << 14):
            h, doc, pos = (table.column(c).to_numpy() for c in ("h", "doc", "pos"))
            words, n_words = _of_binaries(table.column("about"), np.uint16)
            given = n_words > 0
            words, of_words = words.reshape(-1, 2 * reach + K), np.cumsum(given) - 1
            joined, reached = np.arange(len(doc)), np.tile((2 * reach + K, 0), (len(doc), 1))
            for key, row, gap, c, _ in groups(table):
                bounds = group_bounds(key)
                d, p, known = doc[row], pos[row].astype(np.int64), given[row]
                begin, xs, ys, held = 0, [], [], 0
                for lo, hi in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
                    step = max(16, COMPARED // (hi - lo))
                    for at in range(lo, hi, step):
                        to = min(at + step, hi)
                        x, y = np.nonzero((c[at:to, None] != c[None, at:hi]) & (np.arange(at, to)[:, None] < np.arange(at, hi)[None, :]))
                        xs.append(x + at)
                        ys.append(y + at)
                        held += len(x)
                        if held and (held >= COMPARED or to < hi or hi == len(key)):
                            shown = slice(begin, hi)
                            x, y = joining(row[shown], joined, reached, gap[shown], d[shown], lambda r: words[of_words[r]], known[shown], np.concatenate(xs) - begin, np.concatenate(ys) - begin)
                            if len(x):
                                yield matched(d[shown], p[shown], gap[shown], x, y)
                            xs, ys, held = [], [], 0
                            begin = lo if to < hi else hi

    kinds = "h long, doc long, pos int, labels binary, others binary, gaps binary"
    found = listed.mapInArrow(pairs, kinds).repartition("h").sortWithinPartitions("h").mapInArrow(contested, kinds)
    found = found.withColumn("text", F.lit(None).cast("string"))
    if docs is not None:
        texts = docs.filter("doc_id is not null and text is not null").select(F.col("doc_id").cast("long").alias("doc"), F.col("text").cast("string"))
        found = found.unionByName(texts, allowMissingColumns=True)
    found = found.repartition("doc").sortWithinPartitions("doc").mapInArrow(placed, kinds + ", about binary")
    return found.repartition("h").sortWithinPartitions("h").mapInArrow(apart, "doc long, pos int, source long, source_pos int")


def _reach(a: np.ndarray, b: np.ndarray) -> tuple[int, int]:
    """How far to go along two runs of words, and how many are equal so far: where a point for each equal word, less two for each other, is most."""
    n = min(len(a), len(b))
    if not n:
        return 0, 0
    same = a[:n] == b[:n]
    total = np.cumsum(np.where(same, 1, -2))
    i = int(total.argmax())
    return (i + 1, int(same[: i + 1].sum())) if total[i] > 0 else (0, 0)


def _common(a: np.ndarray, b: np.ndarray) -> int:
    """Words that two short runs have in common, in the same order."""
    places: dict[int, int] = {}
    for j, w in enumerate(b.tolist()):
        places[w] = places.get(w, 0) | 1 << j
    full = (1 << len(b)) - 1
    row = full  # a bit is 0 where one more word is common than before it
    for w in a.tolist():
        if m := row & places.get(w, 0):
            row = (row + m | row - m) & full
    return (full ^ row).bit_count()


def align(a: np.ndarray, b: np.ndarray, x: np.ndarray, y: np.ndarray) -> tuple[int, int, int, int, float]:
    """(start, end, start, end, share of equal words) in words a and b along the matches at x and y."""
    same, at = 0, 0
    diagonal = y - x
    turns = np.append(np.flatnonzero(np.diff(diagonal)), len(x) - 1)
    px, py = int(x[0]), int(y[0])  # up to here both are aligned
    for t in turns.tolist():
        sx, sy = int(x[at]), int(y[at])
        if sx >= px and sy >= py:
            same += _common(a[px:sx], b[py:sy]) if sx > px and sy > py else 0
        else:  # overlapping matches on different diagonals
            step = max(px - sx, py - sy)
            sx, sy = sx + step, sy + step
        ex, ey = int(x[t]) + K, int(y[t]) + K
        if ex > sx:
            same += int((a[sx:ex] == b[sy:ey]).sum())
            px, py = ex, ey
        at = t + 1
    left, more = _reach(a[: x[0]][::-1], b[: y[0]][::-1])
    right, most = _reach(a[px:], b[py:])
    s, e, u, v = int(x[0]) - left, px + right, int(y[0]) - left, py + right
    return s, e, u, v, (same + more + most) / max(e - s, v - u, 1)


def align_part(a: np.ndarray, b: np.ndarray, x: np.ndarray, y: np.ndarray, least_words: int, least_same: float) -> tuple[int, int, int, int, float] | None:
    """Like align, but the part of the alignment, of least_words or more, that is most above the share of equal words; none if no part reaches it."""
    n = min(int(x[0]), int(y[0]))
    px, py = int(x[0]) - n, int(y[0]) - n
    cols: list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]] = []  # words of a and b, equal or not, and if no part may begin or end before the column
    turns = np.append(np.flatnonzero(np.diff(y - x)), len(x) - 1)
    at = 0
    for t in turns.tolist():
        sx, sy = int(x[at]), int(y[at])
        if not at:
            sx, sy = px, py
        elif sx >= px and sy >= py:
            da, db = sx - px, sy - py
            if m := max(da, db):
                step, equal = np.arange(m), _common(a[px:sx], b[py:sy]) if da and db else 0
                cols.append((np.minimum(px + step, sx - 1), np.minimum(py + step, sy - 1), step < equal, step > 0))
        else:
            step = max(px - sx, py - sy)
            sx, sy = sx + step, sy + step
        ex, ey = int(x[t]) + K, int(y[t]) + K
        if t == len(x) - 1:
            m = min(len(a) - ex, len(b) - ey)
            ex, ey = ex + m, ey + m
        if ex > sx:
            cols.append((np.arange(sx, ex), np.arange(sy, ey), a[sx:ex] == b[sy:ey], np.zeros(ex - sx, bool)))
            px, py = ex, ey
        at = t + 1
    u, v, same, inner = (np.concatenate([c[k] for c in cols]) for k in range(4))
    if len(same) < least_words:
        return None
    total = np.append(0.0, np.cumsum(same - least_same))
    within = np.append(inner, False)
    begin = np.where(within, np.inf, total)
    value = np.where(within, -np.inf, total)[least_words:] - np.minimum.accumulate(begin)[: len(total) - least_words]
    j = int(value.argmax())
    if value[j] < -1e-6:
        return None
    i = int(begin[: j + 1].argmin())
    j += least_words
    s, e, x0, y0 = int(u[i]), int(u[j - 1]) + 1, int(v[i]), int(v[j - 1]) + 1
    return s, e, x0, y0, int(same[i:j].sum()) / max(e - s, y0 - x0)


def _slices(batch: pa.RecordBatch, text: str, lo: np.ndarray, hi: np.ndarray) -> list[np.ndarray]:
    """Words lo..hi of the text in each row, as 32-bit hashes. Texts that several rows have are split once."""
    column = batch.column(text).dictionary_encode()
    of = column.indices.to_numpy()
    out: list = [None] * len(of)
    rows = np.split(np.argsort(of, kind="stable"), np.cumsum(np.bincount(of))[:-1])
    for words in textkit.split_words(column.dictionary):
        for r in range(words.rows()):
            s, e = words.bounds[r], words.bounds[r + 1]
            for i in rows[words.first + r].tolist():
                out[i] = words.hashes[s + max(0, lo[i]) : min(e, s + hi[i])].astype(np.uint32)
    return out


def repeated_passages(docs: DataFrame, least_words: int = LEAST_WORDS, least_same: float = LEAST_SAME) -> DataFrame:
    """doc_id, start_word, end_word (exclusive), source_doc_id, source_start, source_end, n_words, same: a row for each passage and source."""
    spark = docs.sparkSession
    with shuffles_go(spark):
        chars = docs.agg(F.coalesce(F.sum(F.length(F.col("text").cast("string"))), F.lit(0))).first()[0]
        buckets = min(1 << 16, max(16, chars // BUCKET_CHARS))
        shared = durable(shared_seeds(seeds(docs, buckets), buckets), "shared")
        longer = durable(shared_seeds(longer_seeds(shared, buckets), buckets), "longer")
        found = durable(chains(shared.union(longer).filter("doc <> source").select("doc", "pos", "source", "source_pos")), "chains")
        discard(longer)
        spans = durable(aligned(docs, found, least_words, least_same), "spans")
        discard(found)
        rest = durable(unlinked(shared, spans, docs, least_words, least_same), "rest")
        discard(shared)
        found = durable(chains(rest, every=True), "chains")
        discard(rest)
    release(spark)
    return spans.union(aligned(docs, found, least_words, least_same, every=True)).distinct()


def aligned(docs: DataFrame, found: DataFrame, least_words: int, least_same: float, every: bool = False) -> DataFrame:
    """The passages along the chains in found; or, where every match is in it, along the chains of these, and any two of them where the chains miss the passage that the matches were taken for."""
    texts = docs.filter("doc_id is not null and text is not null").select(F.col("doc_id").cast("long").alias("id"), F.col("text").cast("string"))

    def ends(batch, column):
        lists = batch.column(column)
        values, edges = lists.flatten().to_numpy().astype(np.int64), lists.offsets.to_numpy()
        edges = edges - edges[0]
        return values, edges, np.minimum.reduceat(values, edges[:-1]) - BEYOND, np.maximum.reduceat(values, edges[:-1]) + K + BEYOND

    def cut(batches):
        for batch in batches:
            if batch.num_rows:
                _, _, lo, hi = ends(batch, "xs")
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("doc", "source", "xs", "ys")), pa.array([x.tobytes() for x in _slices(batch, "text", lo, hi)], pa.binary())], names=["doc", "source", "xs", "ys", "a"])

    def passage(a, b, x, y):
        found = align(a, b, x, y)
        if found[1] - found[0] < least_words or found[4] < least_same:
            found = align_part(a, b, x, y, least_words, least_same) or found
        return found if found[1] - found[0] >= least_words and found[4] >= least_same - 1e-9 else None

    def passages(a, b, x, y, la, lb):
        """The passages of a pair of texts' words from la and lb on, of which those from a chain's BEYOND before to as many after it are looked at."""
        for of in (chains_of, twos_of):
            out = []
            for c in _long_chains(x + la, y + lb, of):
                u, v = max(0, x[c[0]] - BEYOND), max(0, y[c[0]] - BEYOND)
                one = passage(a[u : x[c[-1]] + K + BEYOND], b[v : y[c[-1]] + K + BEYOND], x[c] - u, y[c] - v)
                if one:
                    out.append((one[0] + u, one[1] + u, one[2] + v, one[3] + v, one[4]))
            if out:
                return out
        return []

    def work(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            x, edges, lo_a, _ = ends(batch, "xs")
            y, _, lo_b, hi_b = ends(batch, "ys")
            rows: list[list] = [[] for _ in range(8)]
            docs_, sources = batch.column("doc").to_pylist(), batch.column("source").to_pylist()
            for i, (a, b) in enumerate(zip(batch.column("a"), _slices(batch, "text", lo_b, hi_b), strict=True)):
                la, lb = max(0, int(lo_a[i])), max(0, int(lo_b[i]))
                a = np.frombuffer(a.as_buffer(), np.uint32)
                one = a, b, x[edges[i] : edges[i + 1]] - la, y[edges[i] : edges[i + 1]] - lb
                for s, e, u, v, same in passages(*one, la, lb) if every else filter(None, [passage(*one)]):
                    for column, value in zip(rows, (docs_[i], s + la, e + la, sources[i], u + lb, v + lb, e - s, round(same, 4)), strict=True):
                        column.append(value)
            kinds = [pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.float64()]
            yield pa.RecordBatch.from_arrays([pa.array(r, k) for r, k in zip(rows, kinds, strict=True)], names=names)

    names = ["doc_id", "start_word", "end_word", "source_doc_id", "source_start", "source_end", "n_words", "same"]
    left = found.join(texts, found["doc"] == texts["id"]).select("doc", "source", "xs", "ys", "text").mapInArrow(cut, "doc long, source long, xs array<int>, ys array<int>, a binary")
    both = left.join(texts, left["source"] == texts["id"]).select("doc", "source", "xs", "ys", "a", "text")
    return both.mapInArrow(work, "doc_id long, start_word int, end_word int, source_doc_id long, source_start int, source_end int, n_words int, same double").distinct()


def cut_passages(docs: DataFrame, spans: DataFrame) -> DataFrame:
    """docs without the words of the spans (doc_id, start_word, end_word): the passage's first occurrence stays where it is. n_chars is counted again for changed texts, and rows of which no word is left go."""
    own, marked = fresh(docs, "id"), fresh(docs, "spans")
    listed = spans.groupBy(F.col("doc_id").alias(own)).agg(F.collect_set(F.struct("start_word", "end_word")).alias(marked))  # bounded by the text
    joined = docs.join(listed, docs["doc_id"].cast("long") == listed[own], "left").drop(own)

    def work(batches):
        for batch in batches:
            at = batch.schema.get_field_index("text")
            texts, marks = batch.column(at).to_pylist(), batch.column(batch.schema.get_field_index(marked)).to_pylist()
            keep, counts = [], []
            for words in textkit.split_words(batch.column(at), lower=False):
                for r in range(words.rows()):
                    i = words.first + r
                    counts.append(None)
                    keep.append(True)
                    if not marks[i]:
                        continue
                    base, lo, n = words.row_starts[r], words.bounds[r], words.bounds[r + 1] - words.bounds[r]
                    raw, gone = texts[i].encode(), np.zeros(words.row_starts[r + 1] - base, bool)
                    for m in marks[i]:
                        s, e = min(m["start_word"], n), min(m["end_word"], n)
                        if e > s:
                            gone[words.starts[lo + s] - base : words.ends[lo + e - 1] - base] = True
                    rest = np.frombuffer(raw, np.uint8)[~gone].tobytes()
                    texts[i] = rest.decode()
                    keep[i], counts[i] = bool(rest.split()), len(texts[i])
            columns = [pa.array(texts, pa.string()) if f.name == "text" else c for f, c in zip(batch.schema, batch.columns, strict=True) if f.name != marked]
            names = [f.name for f in batch.schema if f.name != marked]
            if "n_chars" in names:
                k = names.index("n_chars")
                old = columns[k].to_pylist()
                columns[k] = pa.array([o if c is None else c for o, c in zip(old, counts, strict=True)], columns[k].type)
            yield pa.RecordBatch.from_arrays(columns, names=names).filter(pa.array(keep))

    return joined.mapInArrow(work, docs.schema)
