"""Toxicity by gradient-boosted trees over dense features, with isotonic calibration.

Features of a whole text: densities and counts of lexicon words (a short list of known insults,
and words and word stems whose share among toxic training texts is far above that among others),
their proximity to second-person words, capitals, punctuation and obfuscation (letters split by
signs, digits inside words, stretched letters). Trees are fitted to the logistic loss on binned
features; the calibration pools adjacent violators on rows that the trees have not seen.

Defined cases: null texts are empty; empty texts get the score of their features like others;
learning leaves out rows without doc_id or label; repeated rows and texts of any length are scored
whole; an empty table gives an empty result; without labels of both kinds the score is the share
of toxic labels (0 if there are none).
"""

from __future__ import annotations

import re
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import trimmed

#: Bound of the learning sample (labelled documents, smallest hash of doc_id first).
SAMPLE_DOCS = 6_000
TREES, DEPTH, RATE, BINS, LEAST_LEAF = 80, 3, 0.15, 32, 8
#: Common insults, and second-person words of four languages.
INSULTS = frozenset("idiot idiots moron morons stupid dumb loser losers trash scum clown pathetic worthless disgusting ugly fool jerk hate kill shut".split())
SECOND_PERSON = frozenset("you your yours yourself u ur du dich dir dein deine ihr euch tu te toi ton ta tes vous votre tú ti tu tus usted ustedes vosotros".split())
NEAR = 3
STEM = 6
SCORED = "doc_id long, score double"
WORD = re.compile(r"[^\W\d_]+")
FEATURES = (
    "insults", "insult density", "learned words", "learned density", "learned stems", "stem density", "second person density", "lexicon near second person",
    "capital share", "capital words", "exclamations", "punctuation share", "split letters", "digits in words", "stretched letters", "log length",
)


def lexicon(texts: list[str], labels: list[int], most: int = 400) -> tuple[frozenset[str], frozenset[str]]:
    """Words and stems of toxic texts: documents of both kinds that hold them are compared."""
    count: tuple[Counter, Counter] = (Counter(), Counter())
    total = [0, 0]
    for text, label in zip(texts, labels, strict=True):
        words = set(WORD.findall(text.lower()))
        count[label].update({("word", w) for w in words} | {("stem", w[:STEM]) for w in words if len(w) > STEM})
        total[label] += 1
    chosen: dict[str, list] = {"word": [], "stem": []}
    for (kind, w), k in count[1].items():
        other = count[0][kind, w]
        odds = ((k + 0.5) / (total[1] + 1)) / ((other + 0.5) / (total[0] + 1))
        if k >= max(3, 0.01 * total[1]) and odds >= 8:
            chosen[kind].append((-odds * k, w))
    return tuple(frozenset(w for _, w in sorted(chosen[kind])[:most]) for kind in ("word", "stem"))


def features(text: str, words_known: frozenset[str], stems: frozenset[str]) -> list[float]:
    low = text.lower()
    words = WORD.findall(low)
    n = len(words) or 1
    hit = [w in words_known or w in INSULTS or w[:STEM] in stems for w in words] if words else []
    insults = learned = stemmed = 0
    for w, h in zip(words, hit, strict=True):
        if h:
            insults += w in INSULTS
            learned += w in words_known
            stemmed += w[:STEM] in stems
    persons = [i for i, w in enumerate(words) if w in SECOND_PERSON]
    at = [i for i, h in enumerate(hit) if h]
    near = sum(1 for i in at if (k := bisect_left(persons, i - NEAR)) < len(persons) and persons[k] <= i + NEAR)
    size = len(text) or 1
    raw = text.encode()
    capitals = len(raw) - len(raw.translate(None, CAPITALS))
    marks = len(raw) - len(raw.translate(None, MARKS))
    return [
        insults, insults / n, learned, learned / n, stemmed, stemmed / n, len(persons) / n, near,
        capitals / size, len(SHOUT.findall(text)) / n, text.count("!"), marks / size,
        len(SPLIT.findall(text)) / n, len(DIGIT.findall(text)) / n, len(STRETCHED.findall(text)) / n, float(np.log1p(size)),
    ]


CAPITALS, MARKS = bytes(range(65, 91)), b"!?*#$%&@.,;:"
SHOUT, SPLIT = re.compile(r"\b[A-Z]{4,}\b"), re.compile(r"\b[A-Za-z](?:[.*\-_][A-Za-z]){2,}\b")
DIGIT, STRETCHED = re.compile(r"[A-Za-z][013457@$][A-Za-z]"), re.compile(r"([A-Za-z])\1{3,}")


@dataclass
class Model:
    words: frozenset[str] = frozenset()
    stems: frozenset[str] = frozenset()
    base: float = 0.0
    edges: list[np.ndarray] = field(default_factory=list)
    trees: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = field(default_factory=list)
    steps: tuple[np.ndarray, np.ndarray] | None = None
    constant: float | None = None

    def raw(self, x: np.ndarray) -> np.ndarray:
        binned = np.stack([np.searchsorted(e, x[:, j], "left") for j, e in enumerate(self.edges)], axis=1)
        return self.base + sum(walk(t, binned) for t in self.trees)

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(x), self.constant)
        return np.interp(self.raw(x), *self.steps)


def walk(tree: tuple, binned: np.ndarray) -> np.ndarray:
    """Leaf values; a tree is complete: feature and cut of each inner node, value of each leaf."""
    feature, cut, value = tree
    node = np.zeros(len(binned), np.int64)
    rows = np.arange(len(binned))
    for _ in range(DEPTH):
        node = 2 * node + 1 + (binned[rows, feature[node]] > cut[node])
    return value[node - len(feature)]


def grow(binned: np.ndarray, grad: np.ndarray, hess: np.ndarray) -> tuple:
    """One tree by histogram splits of the second-order gain."""
    inner = 2**DEPTH - 1
    feature, cut, value = np.zeros(inner, np.int64), np.full(inner, BINS), np.zeros(inner + 1)
    node = np.zeros(len(binned), np.int64)
    for k in range(inner):
        at = np.flatnonzero(node == k)
        best = (1e-6, 0, BINS)
        if len(at) >= 2 * LEAST_LEAF:
            g, h = grad[at], hess[at]
            whole = g.sum() ** 2 / (h.sum() + 1)
            for j in range(binned.shape[1]):
                bins = binned[at, j]
                gs, hs, ns = (np.cumsum(np.bincount(bins, w, BINS + 1)) for w in (g, h, None))
                fine = (ns >= LEAST_LEAF) & (len(at) - ns >= LEAST_LEAF)
                gain = np.where(fine, gs**2 / (hs + 1) + (g.sum() - gs) ** 2 / (h.sum() - hs + 1) - whole, 0)
                c = int(np.argmax(gain))
                best = max(best, (float(gain[c]), -j, c), key=lambda b: b[0])
        feature[k], cut[k] = -best[1], best[2]
        node[at] = 2 * k + 1 + (binned[at, feature[k]] > cut[k])
    for leaf in range(inner + 1):
        at = node == inner + leaf
        value[leaf] = -RATE * grad[at].sum() / (hess[at].sum() + 1)
    return feature, cut, value


def isotonic(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Monotone steps of y over x, adjacent violators pooled; smoothed to lie strictly inside 0 and 1."""
    order = np.argsort(x, kind="stable")
    pools: list[list[float]] = []  # sum, weight, first x, last x
    for v, label in zip(x[order].tolist(), y[order].tolist(), strict=True):
        pools.append([label, 1.0, v, v])
        while len(pools) > 1 and (pools[-2][0] * pools[-1][1] >= pools[-1][0] * pools[-2][1] or pools[-2][3] == pools[-1][2]):
            s, w, _, last = pools.pop()
            pools[-1][0] += s
            pools[-1][1] += w
            pools[-1][3] = last
    xs, ys = [], []
    for s, w, a, b in pools:
        p = (s + 0.02) / (w + 0.04)
        xs += [a, b]
        ys += [p, p]
    return np.array(xs), np.maximum.accumulate(np.array(ys))


FOLDS = 5


def fit(texts: list[str], labels: list[int]) -> Model:
    """Cross-fitted: each row's features use the lexicon of the other folds, and the calibration scores of trees of the others."""
    y = np.array(labels, float)
    if len(y) < 40 or y.min() == y.max():
        return Model(constant=float(y.mean()) if len(y) else 0.0)
    fold = np.arange(len(y)) % FOLDS
    x = np.zeros((len(y), len(FEATURES)))
    for f in range(FOLDS):
        known = lexicon([t for t, k in zip(texts, fold, strict=True) if k != f], [v for v, k in zip(labels, fold, strict=True) if k != f])
        for i in np.flatnonzero(fold == f).tolist():
            x[i] = features(texts[i], *known)
    unseen = np.zeros(len(y))
    for f in range(FOLDS):
        unseen[fold == f] = boosted(x[fold != f], y[fold != f]).raw(x[fold == f])
    model = boosted(x, y)
    model.words, model.stems = lexicon(texts, labels)
    model.steps = isotonic(unseen, y)
    return model


def boosted(x: np.ndarray, y: np.ndarray) -> Model:
    """Trees on the logistic loss; edges are quantiles, and those of the positive part where 0 is common."""
    model = Model()
    for j in range(x.shape[1]):
        some = x[x[:, j] > 0, j]
        edges = [np.quantile(x[:, j], np.linspace(0, 1, BINS // 2)[1:-1]), [0.0] if len(some) < len(x) else [], np.quantile(some, np.linspace(0, 1, BINS // 4)[1:-1]) if len(some) else []]
        model.edges.append(np.unique(np.concatenate(edges)))
    p = y.mean()
    model.base = float(np.log((p + 1e-3) / (1 - p + 1e-3)))
    binned = np.stack([np.searchsorted(e, x[:, j], "left") for j, e in enumerate(model.edges)], axis=1)
    f = np.full(len(y), model.base)
    for _ in range(TREES):
        q = 1 / (1 + np.exp(-f))
        tree = grow(binned, q - y, q * (1 - q))
        model.trees.append(tree)
        f += walk(tree, binned)
    return model


def sample(docs: DataFrame, labels: DataFrame, label: str, training: Column, most: int) -> tuple[list[str], list[int]]:
    """Texts and labels of at most ``most`` labelled documents, by the smallest hash of doc_id."""
    chosen = labels.where(training & F.col(label).isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max(label).alias("label"))
    chosen = chosen.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
    rows = docs.where(F.col("doc_id").isNotNull()).select("doc_id", "text").join(F.broadcast(chosen), "doc_id").collect()  # bounded by ``most``
    rows.sort(key=lambda r: (r["doc_id"], r["text"] or ""))
    return [r["text"] or "" for r in rows], [int(r["label"]) for r in rows]


def scores(model: Model):
    """Kernel: texts to scores."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, len(b), 512):
                part = b.slice(lo, 512)
                x = np.array([features(t or "", model.words, model.stems) for t in part["text"].to_pylist()], float)
                yield pa.RecordBatch.from_arrays([part["doc_id"], pa.array(model.score(x), pa.float64())], names=["doc_id", "score"])

    return run


def scored(docs: DataFrame, model: Model) -> DataFrame:
    """One row per document: doc_id, score."""
    return docs.select("doc_id", "text").mapInArrow(trimmed(scores(model)), SCORED)
