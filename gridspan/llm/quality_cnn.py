"""Quality classification by a convolutional network over bytes, in NumPy.

The bytes of a whole text are read in overlapping chunks; in each chunk, a window of 8 bytes at every
byte meets learned filters. A filter's answer is a sum of learned table entries, one for each pair
of bytes and place; pairs that no learning text holds add nothing. Each filter's answers are rectified and max-pooled within the chunk;
over the chunks their maximum and mean are combined by a logistic layer into one probability.

Defined cases: null texts are empty; an empty text is one chunk of padding; learning leaves out
rows without doc_id or label; repeated rows and texts of any length are scored whole; an empty
table gives an empty result; without labels of both kinds the score is the share of label 1 (1 if
there are none, so that nothing is rejected).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import small_batches, text_slices, trimmed

#: Bound of the learning sample; bytes of a text that one training step reads (chunks drawn at random).
SAMPLE_DOCS, EPOCHS, BATCH, TRAIN_CHUNKS = 3_000, 6, 32, 6
WINDOW, CHUNK, FILTERS, PAIRS = 8, 512, 12, 1 << 16
#: First windows of successive chunks lie so far apart: chunks overlap by a window, so that none is lost between them.
STEP = CHUNK - WINDOW
#: Windows that meet the filters at once, whole chunks of them: bounds what one long text holds.
AT_ONCE = 128 * STEP
SCORED = "doc_id long, score double"


def byte_pairs(data: np.ndarray) -> np.ndarray:
    """The pair of bytes from each place of a text on, which is padded with zeros to one window at least."""
    c = data.astype(np.uint16)
    if len(c) < WINDOW:
        c = np.concatenate([c, np.zeros(WINDOW - len(c), np.uint16)])
    return (c[:-1] << 8) | c[1:]


def windows(slots: np.ndarray) -> np.ndarray:
    """Slots of the pairs in each window, as a view: (windows, WINDOW / 2)."""
    return np.lib.stride_tricks.sliding_window_view(slots, WINDOW - 1)[:, ::2]


def chunk_cuts(n: int) -> np.ndarray:
    """First window of each chunk."""
    return np.arange(0, n, STEP)


@dataclass
class Network:
    slot: np.ndarray  # byte pair to its slot; 0 if no learning text holds it
    table: np.ndarray  # (places, slots, filters)
    bias: np.ndarray
    out: np.ndarray  # weights of maxima and means, then the constant
    constant: float | None = None

    def answers(self, w: np.ndarray) -> np.ndarray:
        z = np.broadcast_to(self.bias, (len(w), len(self.bias))).copy()
        for k in range(w.shape[1]):
            z += self.table[k][w[:, k]]
        return np.maximum(z, 0, out=z)

    def pooled(self, data: np.ndarray) -> np.ndarray:
        """Maxima of all chunks of one text: (chunks, filters)."""
        w = windows(self.slot[byte_pairs(data)])
        parts = (w[lo : lo + AT_ONCE] for lo in range(0, len(w), AT_ONCE))
        return np.concatenate([np.maximum.reduceat(self.answers(part), chunk_cuts(len(part)), axis=0) for part in parts])

    def probability(self, pooled: np.ndarray) -> float:
        if self.constant is not None:
            return self.constant
        z = np.concatenate([pooled.max(axis=0), pooled.mean(axis=0), [1.0]]) @ self.out
        return float(1 / (1 + np.exp(-np.clip(z, -30, 30))))


def fresh(rng: np.random.Generator, pairs: list[np.ndarray]) -> Network:
    """Random entries for the pairs that occur; slot 0, of all others, stays zero."""
    slot = np.zeros(PAIRS, np.uint16)
    for each in pairs:
        slot[each] = 1
    found = np.flatnonzero(slot)[: PAIRS - 1]  # byte 255 is in no text, so all pairs that occur have a slot
    slot[found] = np.arange(1, len(found) + 1)
    table = rng.normal(0, 0.1, (WINDOW // 2, len(found) + 1, FILTERS)).astype(np.float32)
    table[:, 0] = 0
    return Network(slot, table, np.full(FILTERS, 0.1, np.float32), rng.normal(0, 0.3, 2 * FILTERS + 1))


def fit(texts: list[str], labels: list[int], seed: int = 3) -> Network:
    """Stochastic gradient steps (adaptive rates) on the logistic loss; a last pass refits the constant."""
    rng = np.random.default_rng(seed)
    y = np.array(labels, float)
    if len(y) < 40 or y.min() == y.max():
        net = fresh(rng, [])
        net.constant = float(y.mean()) if len(y) else 1.0
        return net
    pairs = [byte_pairs(np.frombuffer(t.encode(), np.uint8)) for t in texts]
    net = fresh(rng, pairs)
    seen = [windows(net.slot[each]) for each in pairs]
    weight = np.where(y == 1, 0.5 / max(y.mean(), 1e-3), 0.5 / max(1 - y.mean(), 1e-3))  # both kinds weigh the same while filters form
    first = np.arange(WINDOW // 2) * net.table.shape[1]  # of each place, in the flat table
    square = [np.full(net.table.size, 1e-6, np.float32), np.full_like(net.bias, 1e-6), np.full_like(net.out, 1e-6)]
    for epoch in range(EPOCHS):
        rate = 0.05 * 0.6**epoch
        order = rng.permutation(len(y))
        for lo in range(0, len(order), BATCH):
            g_bias, g_out = np.zeros_like(net.bias), np.zeros_like(net.out)
            hits: list[np.ndarray] = []  # entries of the table that answered, with their gradients
            pulls: list[np.ndarray] = []
            for i in order[lo : lo + BATCH]:
                w = seen[i]
                cuts = chunk_cuts(len(w))
                if len(cuts) > TRAIN_CHUNKS:
                    cuts = np.sort(rng.choice(cuts, TRAIN_CHUNKS, replace=False))
                parts = [w[a : a + STEP] for a in cuts]
                z = [net.answers(p) for p in parts]
                top = np.stack([a.max(axis=0) for a in z])
                where = [a.argmax(axis=0) for a in z]
                x = np.concatenate([top.max(axis=0), top.mean(axis=0), [1.0]])
                p = 1 / (1 + np.exp(-np.clip(x @ net.out, -30, 30)))
                d = (p - y[i]) * weight[i] / BATCH
                g_out += d * x
                back = np.tile(d * net.out[FILTERS : 2 * FILTERS] / len(parts), (len(parts), 1))
                back[top.argmax(axis=0), np.arange(FILTERS)] += d * net.out[:FILTERS]
                back *= top > 0
                for part, at, b in zip(parts, where, back, strict=True):
                    g_bias += b
                    hits.append(((first + part[at]) * FILTERS + np.arange(FILTERS)[:, None]).ravel())
                    pulls.append(np.repeat(b, len(first)))
            entry, inverse = np.unique(np.concatenate(hits), return_inverse=True)
            g_table = np.bincount(inverse, np.concatenate(pulls)).astype(np.float32)
            square[0][entry] += g_table**2
            net.table.reshape(-1)[entry] -= rate * g_table / np.sqrt(square[0][entry])
            for value, grad, sq in zip((net.bias, net.out), (g_bias, g_out), square[1:], strict=True):
                sq += grad**2
                value -= rate * grad / np.sqrt(sq)
    pooled = [net.pooled(np.frombuffer(t.encode(), np.uint8)) for t in texts]
    x = np.array([np.concatenate([q.max(axis=0), q.mean(axis=0), [1.0]]) for q in pooled])
    net.out = logistic(x, y, net.out)
    return net


def logistic(x: np.ndarray, y: np.ndarray, start: np.ndarray, ridge: float = 1e-2) -> np.ndarray:
    """Newton steps of the ridge logistic fit: the last layer over whole texts, with the true shares of labels."""
    w = np.zeros_like(start)
    for _ in range(25):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        h = (x * (p * (1 - p))[:, None]).T @ x + ridge * len(y) / 100 * np.eye(x.shape[1])
        step = np.linalg.solve(h, x.T @ (p - y) + ridge * len(y) / 100 * w)
        w -= step
        if np.abs(step).max() < 1e-6:
            break
    return w


def scores(net: Network):
    """Kernel: texts to scores; a batch's windows are met in slices of bounded size."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[float] = []
            for lo, hi, data, offsets in text_slices(b["text"]):
                for k in range(hi - lo):
                    out.append(net.probability(net.pooled(data[offsets[k] : offsets[k + 1]])) if net.constant is None else net.constant)
            yield pa.RecordBatch.from_arrays([b["doc_id"], pa.array(out, pa.float64())], names=["doc_id", "score"])

    return run


def kept(docs: DataFrame, net: Network, least: float) -> DataFrame:
    """The rows of docs whose score is ``least`` or more, with all their columns, in the same pass."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            score = np.concatenate([s["score"].to_numpy(zero_copy_only=False) for s in scores(net)(iter([b.select(["doc_id", "text"])]))])
            yield b.filter(pa.array(score >= least))

    small_batches(docs.sparkSession)
    return docs.mapInArrow(trimmed(run), docs.schema)


def scored(docs: DataFrame, net: Network) -> DataFrame:
    """One row per document: doc_id, score."""
    return docs.select("doc_id", "text").mapInArrow(trimmed(scores(net)), SCORED)
