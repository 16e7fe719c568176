"""Toxicity by weak supervision: many voters, a generative label model, and a linear classifier on its posterior labels.

Lexicon voters are words and beginnings of words (4 to 6 bytes) that go with label 1 in the fitted rows, found by a likelihood ratio; of voters that fire for nearly the same rows the best is kept.
Pattern voters fire for texts with 2, 3 or 5 lexicon voters, with many capitals, and with many exclamation marks. Given labels choose the voters and say which share of rows has label 1; nothing else of
them is used. The label model takes each vote as drawn given a hidden label: expectation-maximisation estimates each voter's rates under both labels (its accuracies) from the votes, and the votes'
correlations given the hidden label, by which a voter's say is divided. A voter that is silent abstains: silence says nothing, as the voters of one language are silent in texts of all others. The
posterior's mean is held at the share of label 1. A logistic regression is then fitted to the posterior labels, on the votes and on counts and densities of hits, and scores every text.

Fitted on at most about FIT_ROWS labelled texts, chosen by a hash of their id among those whose labels may be learned; only their counts and votes reach the driver. Scores use the text alone, whole,
whatever its length; null and empty texts are scored as texts without words. Rows are scored one by one, repeated or not; a null doc_id is kept. Without fitted rows of both labels, as with an empty
table of labels, every score is 0. If rows of labels share an id, the greatest label counts. An empty table of documents gives none. Only doc_id and text (of labels, doc_id and toxic) are read, whatever
other columns are called.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provspark.llm import textkit
from provspark.llm.common import held_out, may_learn

FIT_ROWS = 12_000
VOTERS = 192
BEGINNINGS = (4, 5, 6)
PREDICT_AT = 0.3
#: Pattern voters: how many lexicon voters fire at least; then capitals and exclamation marks.
FIRED = (2, 3, 5)
PATTERNS = len(FIRED) + 2
#: Voters that share so much of the rows they fire for are one; and correlations from here on count.
SAME, ALIKE = 0.9, 0.2


def _features(words: textkit.Words) -> list[np.ndarray]:
    return [words.hashes, *(words.prefix(n) for n in BEGINNINGS)]


def _lower(column: pa.Array) -> pa.Array:
    return pc.utf8_lower(column.cast(pa.large_string()).fill_null(""))


def mine(some: DataFrame, voters: int = VOTERS) -> np.ndarray:
    """Hashes of the words and beginnings that go with label 1, best first. some: text, toxic."""

    def work(batches):
        for batch in batches:
            toxic = batch.column(1).to_numpy(zero_copy_only=False) == 1
            for words in textkit.split_words(_lower(batch.column(0)), textkit.NOT_LETTER, False):
                row = words.row_of()
                pairs = np.unique(np.stack([np.concatenate(_features(words)), np.tile(row, 1 + len(BEGINNINGS)).astype(np.uint64)], 1), axis=0) if len(row) else np.zeros((0, 2), np.uint64)
                t = toxic[words.first + pairs[:, 1].astype(np.int64)]
                f, inverse = np.unique(pairs[:, 0], return_inverse=True)
                a = np.bincount(inverse, t, len(f)).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(f.astype(np.int64)), pa.array(a), pa.array(np.bincount(inverse, minlength=len(f)).astype(np.int64) - a)], names=["f", "a", "b"])

    n1, n0 = some.agg(F.coalesce(F.sum("toxic"), F.lit(0)), F.count(F.lit(1)) - F.coalesce(F.sum("toxic"), F.lit(0))).first()
    if not n1 or not n0:
        return np.zeros(0, np.uint64)
    x = some.select("text", "toxic").mapInArrow(work, "f long, a long, b long").groupBy("f").agg(F.sum("a").alias("a"), F.sum("b").alias("b"))
    a, b = F.col("a"), F.col("b")
    # the one-sided likelihood ratio of the rates in both classes
    n = float(n1 + n0)
    part = lambda k, e: F.when(k > 0, k * F.log(k / e)).otherwise(0.0)
    ratio = part(a, (a + b) * (n1 / n)) + part(b, (a + b) * (n0 / n))
    x = x.filter((a >= max(4, int(0.002 * n1))) & (a / (a + b) >= max(0.5, min(0.9, 4.0 * n1 / n)))).withColumn("g", ratio)
    return np.array([r["f"] for r in x.orderBy(F.desc("g"), "f").limit(voters).collect()], np.int64).astype(np.uint64)


def _votes(lexicon: np.ndarray, column: pa.Array) -> np.ndarray:
    """Columns: a count for each lexicon voter, pattern votes, words."""
    order = np.argsort(lexicon)
    known = lexicon[order]
    m = len(lexicon)
    out = np.zeros((len(column), m + PATTERNS + 1), np.float32)
    raw = column.cast(pa.large_string()).fill_null("")
    for words in textkit.split_words(_lower(raw), textkit.NOT_LETTER, False):
        row = words.first + words.row_of()
        for f in _features(words):
            if m:
                at = np.searchsorted(known, f)
                at[at == m] = 0
                hit = known[at] == f
                np.add.at(out, (row[hit], order[at[hit]]), 1)
        out[words.first : words.first + words.rows(), -1] = np.diff(words.bounds)
    size = np.maximum(pc.utf8_length(raw).to_numpy(zero_copy_only=False), 1)
    capitals = pc.count_substring_regex(raw, "[A-Z]").to_numpy(zero_copy_only=False)
    shouts = pc.count_substring(raw, "!").to_numpy(zero_copy_only=False)
    distinct = (out[:, :m] > 0).sum(1)
    for i, n in enumerate(FIRED):
        out[:, m + i] = distinct >= n
    out[:, m + len(FIRED)] = capitals > 0.3 * size
    out[:, m + len(FIRED) + 1] = shouts > 0.02 * size
    return out


@dataclass
class LabelModel:
    rates: np.ndarray  # (2, voters): the chance of a vote under each label
    say: np.ndarray  # what is left of each voter's weight after correlations
    offset: float

    def evidence(self, votes: np.ndarray) -> np.ndarray:
        return votes @ (np.log(self.rates[1] / self.rates[0]) * self.say)

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        return _share_of(self.evidence(votes) + self.offset)


def _share_of(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def _offset(evidence: np.ndarray, share: float) -> float:
    """What makes the mean posterior the share of label 1."""
    lo, hi = -60.0, 60.0
    for _ in range(60):
        mid = (lo + hi) / 2
        lo, hi = (lo, mid) if _share_of(evidence + mid).mean() > share else (mid, hi)
    return (lo + hi) / 2


def label_model(votes: np.ndarray, share: float, rounds: int = 60) -> tuple[LabelModel, np.ndarray]:
    """The model and the posterior labels of rows from their votes (0 or 1; every voter speaks for label 1) and the share of label 1. Starts from rows with two voters or more. A voter whose vote is no
    likelier under label 1 has nothing to say in that round, so the hidden label can't turn round."""
    p = np.where(votes.sum(1) >= 2, 0.9, 0.02)
    model = LabelModel(np.zeros((2, votes.shape[1])), np.ones(votes.shape[1]), 0.0)
    for r in range(rounds):
        rates = np.clip(np.stack([((1 - p) @ votes + 2) / ((1 - p).sum() + 4), (p @ votes + 0.5) / (p.sum() + 1)]), 1e-4, 1 - 1e-4)
        blind = rates[1] <= rates[0]
        rates[:, blind] = rates.mean(0)[blind]
        model.rates = rates
        if r % 5 == 0:
            rest = votes - p[:, None] * rates[1] - (1 - p)[:, None] * rates[0]
            cov = rest.T @ rest / len(votes)
            sd = np.sqrt(np.maximum(np.diag(cov), 1e-9))
            alike = np.clip(cov / sd[:, None] / sd[None, :], 0, 1)
            np.fill_diagonal(alike, 0)
            model.say = 1 / np.sqrt(1 + np.where(alike > ALIKE, alike, 0).sum(1))
        evidence = model.evidence(votes)
        model.offset = _offset(evidence, share)
        p = _share_of(evidence + model.offset)
    return model, p


@dataclass
class Classifier:
    lexicon: np.ndarray
    weights: np.ndarray

    def score(self, column: pa.Array) -> np.ndarray:
        if not len(self.weights):
            return np.zeros(len(column))
        z = inputs(_votes(self.lexicon, column)) @ self.weights
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def inputs(v: np.ndarray) -> np.ndarray:
    """What the classifier sees: votes, and sums of the lexicon's hits."""
    m = v.shape[1] - PATTERNS - 1
    hits = v[:, :m].sum(1)
    return np.column_stack([v[:, :m] > 0, v[:, m:-1], np.log1p(hits), np.log1p(100 * hits / np.maximum(v[:, -1], 20)), np.ones(len(v))]).astype(np.float64)


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 10.0, steps: int = 25) -> np.ndarray:
    """Weights for soft labels y, by Newton's method; the last column is the constant and isn't shrunk."""
    w = np.zeros(x.shape[1])
    shrink = np.full(len(w), ridge)
    shrink[-1] = 1e-6
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        h = (x * (p * (1 - p))[:, None]).T @ x + np.diag(shrink)
        w = w - np.linalg.solve(h, x.T @ (p - y) + shrink * w)
    return w


def fit(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS) -> Classifier:
    known = labels.filter(may_learn() & F.col("toxic").isNotNull()).groupBy(F.col("doc_id").cast("long").alias("_id")).agg(F.max("toxic").cast("long").alias("toxic"))
    part = min(1.0, fit_rows / max(1, known.count()))
    known = known.filter(F.pmod(F.xxhash64("_id"), F.lit(1 << 30)) < int(part * (1 << 30)))  # about fit_rows rows, whatever the input
    some = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(known), F.col("doc_id") == F.col("_id")).select("text", "toxic")
    share = some.agg(F.avg("toxic")).first()[0]
    lexicon = mine(some)
    if not len(lexicon):
        return Classifier(lexicon, np.zeros(0))

    def work(batches):
        for batch in batches:
            v = _votes(lexicon, batch.column(0))
            yield pa.RecordBatch.from_arrays([pa.array([x.tobytes() for x in v], pa.binary())], names=["v"])

    rows = some.select("text").mapInArrow(work, "v binary").toArrow()  # about fit_rows rows
    v = np.frombuffer(b"".join(rows.column(0).to_pylist()), np.float32).reshape(-1, len(lexicon) + PATTERNS + 1)
    v = v[np.lexsort(v.T)]  # the same sums whatever the order of rows
    own, m = _apart(v[:, : len(lexicon)] > 0), len(lexicon)
    v = np.column_stack([v[:, own], _patterns(v[:, own], v[:, m:])])
    votes = np.column_stack([v[:, : len(own)] > 0, v[:, len(own) : -1]]).astype(np.float64)
    return Classifier(lexicon[own], logistic(inputs(v), label_model(votes, share)[1]))


def _apart(fired: np.ndarray) -> np.ndarray:
    """Voters, best first, without those that fire for nearly the same rows as one before."""
    both = fired.T.astype(np.float32) @ fired.astype(np.float32)
    n = np.diag(both)
    alike = both >= SAME * (n[:, None] + n[None, :] - both)
    kept: list[int] = []
    for j in range(len(n)):
        if n[j] and not alike[j, kept].any():
            kept.append(j)
    return np.array(kept, np.int64)


def _patterns(hits: np.ndarray, rest: np.ndarray) -> np.ndarray:
    """The pattern columns again, for fewer lexicon voters."""
    distinct = (hits > 0).sum(1)
    return np.column_stack([*(distinct >= n for n in FIRED), rest[:, len(FIRED) :]]).astype(np.float32)


def score(docs: DataFrame, model: Classifier) -> DataFrame:
    """doc_id, score: a row for each row."""

    def work(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(model.score(batch.column(1)))], names=["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(work, "doc_id long, score double")


def query(docs: DataFrame, labels: DataFrame) -> DataFrame:
    return score(docs, fit(docs, labels)).select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= PREDICT_AT).cast("int").alias("predicted"))
