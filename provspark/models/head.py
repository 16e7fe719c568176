"""The projection head (two layers, ReLU) and its contrastive training on frozen states."""

from __future__ import annotations

import hashlib
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Head:
    """f = relu(h W1 + b1) W2 + b2; without weights it is the identity."""

    w1: np.ndarray | None = None
    b1: np.ndarray | None = None
    w2: np.ndarray | None = None
    b2: np.ndarray | None = None

    @staticmethod
    def identity() -> Head:
        return Head()

    @staticmethod
    def seeded(d: int = 32, width: int = 64, out: int = 128, seed: int = 1) -> Head:
        """Weights 1 or -1, by the parity of the first digit of md5('seed|layer|row|column'): integers stay integers."""
        sign = lambda layer, rows, cols: np.array([[1 - 2 * (hashlib.md5(f"{seed}|{layer}|{i}|{j}".encode()).digest()[0] >> 4 & 1) for j in range(cols)] for i in range(rows)], np.float64)
        return Head(sign(1, d, width), np.zeros(width), sign(2, width, out), np.zeros(out))

    @staticmethod
    def random(d: int = 32, width: int = 256, out: int = 128, seed: int = 0) -> Head:
        r = np.random.default_rng(seed)
        return Head(r.normal(0, (2 / d) ** 0.5, (d, width)), np.zeros(width), r.normal(0, width**-0.5, (width, out)), np.zeros(out))

    @staticmethod
    def load(path: str) -> Head:
        with np.load(path) as f:
            return Head(f["w1"], f["b1"], f["w2"], f["b2"])

    def save(self, path: str) -> None:
        np.savez(path, w1=self.w1, b1=self.b1, w2=self.w2, b2=self.b2)

    def __call__(self, h: np.ndarray) -> np.ndarray:
        if self.w1 is None:
            return h.astype(np.float64)
        return np.maximum(h @ self.w1 + self.b1, 0) @ self.w2 + self.b2


def project(hidden: DataFrame, head: Head) -> DataFrame:
    """(seq_id, layer, pos, f): hidden states through the head, in Arrow batches."""

    def work(batches):
        for b in batches:
            if b.num_rows:
                h = b.column(3).flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, -1)
                f = head(h)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(f) + 1, dtype=np.int32) * f.shape[1]), pa.array(f.ravel()))
                yield pa.RecordBatch.from_arrays([*b.columns[:3], lists], names=["seq_id", "layer", "pos", "f"])

    return hidden.select("seq_id", "layer", "pos", "h").mapInArrow(work, "seq_id long, layer int, pos int, f array<double>")


def contrastive_loss(pairs: DataFrame, tau: float = 0.07, include_positive: bool = False, negatives: str = "other_seq") -> DataFrame:
    """(batch_id, pair_id, positive, loss) of pairs (batch_id, pair_id, seq_id, f, g): g is the other view of f. Negatives are the other views of the batch's other sequences
    ('other_seq'), or of all its other pairs ('all_other'). A pair without negatives has no loss."""
    from provspark.functions.columns import cosine

    a, b = pairs.alias("a"), pairs.alias("b")
    apart = F.col("a.seq_id") != F.col("b.seq_id") if negatives == "other_seq" else F.col("a.pair_id") != F.col("b.pair_id")
    x = a.join(b, (F.col("a.batch_id") == F.col("b.batch_id")) & apart)
    x = x.groupBy(F.col("a.batch_id").alias("batch_id"), F.col("a.pair_id").alias("pair_id")).agg(
        F.sum(F.exp(cosine(F.col("a.f"), F.col("b.g")) / tau)).alias("z"), F.first(cosine(F.col("a.f"), F.col("a.g"))).alias("positive"))
    z = F.col("z") + F.exp(F.col("positive") / tau) if include_positive else F.col("z")
    return x.select("batch_id", "pair_id", "positive", (F.log(z) - F.col("positive") / tau).alias("loss"))


def gradient(head: Head, h1: np.ndarray, h2: np.ndarray, seq: np.ndarray, tau: float, include_positive: bool) -> tuple[float, int, Head]:
    """Loss sum, number of pairs with negatives, and the gradient of the sum, for a batch of hidden pairs."""
    a1, a2 = h1 @ head.w1 + head.b1, h2 @ head.w1 + head.b1
    r1, r2 = np.maximum(a1, 0), np.maximum(a2, 0)
    f, g = r1 @ head.w2 + head.b2, r2 @ head.w2 + head.b2
    nf, ng = np.linalg.norm(f, axis=1) + 1e-12, np.linalg.norm(g, axis=1) + 1e-12
    u, v = f / nf[:, None], g / ng[:, None]
    c = u @ v.T
    neg = seq[:, None] != seq[None, :]
    ok = neg.any(1)
    e = np.where(neg, np.exp(c / tau), 0.0)
    if include_positive:
        e[np.diag_indices(len(c))] = np.exp(np.diag(c) / tau)
    z = np.where(ok, e.sum(1), 1.0)
    loss = float((np.log(z) - np.diag(c) / tau)[ok].sum())
    d = e / z[:, None] / tau
    d[np.diag_indices(len(c))] -= 1 / tau
    d[~ok] = 0
    du, dv = d @ v, d.T @ u
    df = (du - u * (du * u).sum(1, keepdims=True)) / nf[:, None]
    dg = (dv - v * (dv * v).sum(1, keepdims=True)) / ng[:, None]
    dr1, dr2 = (df @ head.w2.T) * (a1 > 0), (dg @ head.w2.T) * (a2 > 0)
    return loss, int(ok.sum()), Head(h1.T @ dr1 + h2.T @ dr2, dr1.sum(0) + dr2.sum(0), r1.T @ df + r2.T @ dg, df.sum(0) + dg.sum(0))


class Adam:
    def __init__(self, lr: float = 1e-4, betas: tuple[float, float] = (0.9, 0.999), eps: float = 1e-8):
        self.lr, self.betas, self.eps, self.t, self.m, self.v = lr, betas, eps, 0, {}, {}

    def step(self, head: Head, grad: Head) -> Head:
        self.t += 1
        out = {}
        for k in ("w1", "b1", "w2", "b2"):
            g = getattr(grad, k)
            self.m[k] = self.betas[0] * self.m.get(k, 0) + (1 - self.betas[0]) * g
            self.v[k] = self.betas[1] * self.v.get(k, 0) + (1 - self.betas[1]) * g * g
            m, v = self.m[k] / (1 - self.betas[0] ** self.t), self.v[k] / (1 - self.betas[1] ** self.t)
            out[k] = getattr(head, k) - self.lr * m / (np.sqrt(v) + self.eps)
        return replace(head, **out)


def training_pairs(seqs: DataFrame, encoder, layer: int, rate: float, seed: int, most: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hidden states of two masked views of at most `most` tokens (the lowest by hash, one for each sequence): arrays h1, h2, seq. A sample for fitting, bounded by the parameter."""
    from provspark.functions.columns import draw

    def view(k):
        hide = lambda t, i: F.when(draw(seed, "seq_id", i, F.lit(k)) < int(rate * 65536), F.lit("[mask]")).otherwise(t)
        return F.transform("toks", hide).alias("toks")

    some = seqs.filter(F.size("toks") > 0).orderBy(F.xxhash64("seq_id", F.lit(seed)), "seq_id").limit(most)
    some = some.select("seq_id", "toks", F.pmod(F.xxhash64("seq_id", F.lit(seed + 1)), F.size("toks").cast("long")).cast("int").alias("at"))
    start = F.greatest(F.col("at") - 128, F.lit(0))  # the encoder sees a few tokens on each side
    some = some.select("seq_id", F.slice("toks", start + 1, F.lit(256)).alias("toks"), (F.col("at") - start).alias("at"))
    rows = some.select("seq_id", "at", view(0).alias("x"), view(1).alias("y")).orderBy("seq_id").toArrow()
    seq, at = rows.column(0).to_numpy(), rows.column(1).to_numpy()
    sides = []
    for c in (2, 3):
        _, bounds, m = next(encoder.batches(rows.column(c).combine_chunks(), [layer]))
        sides.append(m[bounds[:-1] + at].astype(np.float64))
    return sides[0], sides[1], seq


def train_head(h1: np.ndarray, h2: np.ndarray, seq: np.ndarray, head: Head, tau: float = 0.07, lr: float = 1e-4, batch: int = 256, steps: int = 500, include_positive: bool = False, seed: int = 0) -> tuple[Head, list[float]]:
    """Adam on batches of pairs; the mean loss of each step. The sample is bounded, so training costs the same whatever the corpus."""
    rng, adam, history = np.random.default_rng(seed), Adam(lr), []
    for _ in range(steps):
        at = np.sort(rng.choice(len(seq), min(batch, len(seq)), replace=False))
        loss, n, g = gradient(head, h1[at], h2[at], seq[at], tau, include_positive)
        if not n:
            continue
        history.append(loss / n)
        head = adam.step(head, Head(g.w1 / n, g.b1 / n, g.w2 / n, g.b2 / n))
    return head, history


def separation(head: Head, h1: np.ndarray, h2: np.ndarray, seq: np.ndarray) -> tuple[float, float]:
    """Mean cosine of positive pairs and of pairs of different sequences."""
    f, g = head(h1), head(h2)
    f, g = f / (np.linalg.norm(f, axis=1, keepdims=True) + 1e-12), g / (np.linalg.norm(g, axis=1, keepdims=True) + 1e-12)
    c = f @ g.T
    return float(np.diag(c).mean()), float(c[seq[:, None] != seq[None, :]].mean())
