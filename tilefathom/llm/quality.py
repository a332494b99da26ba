"""Quality by naive Bayes support vectors.

Features are indicators of n-grams in a text, hashed to `features` slots: runs of `gram_bytes` bytes, words, and word bigrams and trigrams. Each indicator is scaled by the log
ratio of its smoothed shares in the two classes of the training texts; on the scaled indicators a linear model with hinge loss is fit by dual coordinate descent (one dual variable at a time, in
random order, within [0, C]), and mixed with its mean size, which is naive Bayes. The margin becomes a probability by a logistic curve,
fit on margins of texts that the model for the curve hasn't seen (two folds), the classes weighted as all usable labels have them.

Training takes at most `texts_a_class` texts of each label (a documented bound). Scoring reads whole texts. Null and empty texts have no feature: their score is that of the
bias alone. Without texts of both labels, all score 0.5. An empty table gives no rows; rows with a null id are scored and never learned from; rows that repeat an id are scored each by its own text.
Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textkernel as K
from .frames import map_arrow
from .samples import labelled_texts, platt

FEATURES = 1 << 16


def feature_rows(words: K.Words, features: int, gram_bytes: int) -> tuple[np.ndarray, np.ndarray]:
    """(text, feature) pairs of a slice, distinct and sorted by text: byte n-grams in the first half of the slots, words in the third quarter, word bigrams and trigrams in the last."""
    half, quarter, n = np.uint64(features // 2), np.uint64(features // 4), len(words.first) - 1
    code = words.data.astype(np.uint64)
    m = len(code) - gram_bytes + 1
    keys = [np.zeros(0, np.int64)]
    sizes = np.diff(words.offsets)
    if m > 0:
        gram = code[:m].copy()
        for j in range(1, gram_bytes):
            gram = (gram << np.uint64(8)) | code[j : j + m]
        owner = np.repeat(np.arange(n), sizes)
        inside = owner[:m] == owner[gram_bytes - 1 :]
        keys.append(owner[:m][inside] * features + (K.mix(gram[inside]) % half).astype(np.int64))
    word, owner = words.hashes(lower=True), words.owner
    keys.append(owner * features + (word % quarter + half).astype(np.int64))
    for k in (2, 3):
        if len(word) >= k:
            last = len(word) - k + 1
            inside = owner[:last] == owner[k - 1 :]
            keys.append(owner[:last][inside] * features + (K.gram_hashes(word, k)[inside] % quarter + half + quarter).astype(np.int64))
    seen = np.zeros(n * features, bool)
    for x in keys:
        seen[x] = True
    both = np.flatnonzero(seen)
    return both // features, both % features


class SupportVectors:
    def __init__(self, features: int = FEATURES, gram_bytes: int = 3):
        self.features, self.gram_bytes = features, gram_bytes
        self.weights, self.bias, self.curve = np.zeros(features), 0.0, (1.0, 0.0)
        self.dual, self.cost = np.zeros(0), 0.0  # a variable for each training text, in [0, cost]

    def fit(self, rows: list[np.ndarray], y: np.ndarray, cost: float = 1.0, epochs: int = 12, mix: float = 0.75, seed: int = 2) -> None:
        """rows: feature numbers of each text; y: labels 0 and 1."""
        sign = np.where(y == 1, 1.0, -1.0)
        counts = np.ones((2, self.features))
        for r, label in zip(rows, y.tolist(), strict=True):
            counts[label, r] += 1
        shares = counts / (np.bincount(y, minlength=2)[:, None] + 2)
        ratio = np.log(shares[1] / shares[0])
        w, b, alpha = np.zeros(self.features), 0.0, np.zeros(len(rows))
        squares = np.array([(ratio[r] ** 2).sum() + 1 for r in rows])  # the bias is a feature that is always 1
        cost = cost / max(1.0, float(np.median(squares))) * 10
        rng = np.random.default_rng(seed)
        for _ in range(epochs):
            change = 0.0
            for i in rng.permutation(len(rows)).tolist():
                r = rows[i]
                slope = sign[i] * (w[r] @ ratio[r] + b) - 1
                new = min(cost, max(0.0, alpha[i] - slope / squares[i]))
                if step := new - alpha[i]:
                    w[r] += step * sign[i] * ratio[r]
                    b += step * sign[i]
                    alpha[i] = new
                    change = max(change, abs(step))
            if change < 1e-6 * cost:
                break
        self.dual, self.cost = alpha, cost
        w = (1 - mix) * np.abs(w).mean() + mix * w  # between naive Bayes, where all weights are alike, and the support vectors
        self.weights, self.bias = w * ratio, b

    def margins(self, text: np.ndarray, feature: np.ndarray, n: int) -> np.ndarray:
        return np.bincount(text, weights=self.weights[feature], minlength=n) + self.bias

    def probability(self, margin: np.ndarray) -> np.ndarray:
        a, b = self.curve
        return 1 / (1 + np.exp(-np.clip(a * margin + b, -30, 30)))


def train(docs: DataFrame, labels: DataFrame, usable: Column, label_col: str = "quality", texts_a_class: int = 2500) -> SupportVectors | None:
    """A model fit to a bounded sample of the usable labels(doc_id, quality), or None if a class has no text."""
    rows = labelled_texts(docs, labels, label_col, usable, texts_a_class)
    y = np.array([r["y"] for r in rows], int)
    if len(set(y.tolist())) < 2:
        return None
    model = SupportVectors()
    found: list[np.ndarray] = []
    for i, j, words in K.word_slices(pa.array([r["text"] for r in rows], pa.large_string())):
        text, feature = feature_rows(words, model.features, model.gram_bytes)
        found += np.split(feature, np.searchsorted(text, np.arange(1, j - i)))
    fold, margin = np.arange(len(y)) % 2, np.zeros(len(y))
    for f in (0, 1):
        own, other = np.flatnonzero(fold != f), np.flatnonzero(fold == f)
        half = SupportVectors(model.features, model.gram_bytes)
        half.fit([found[i] for i in own], y[own])
        margin[other] = [half.weights[found[i]].sum() + half.bias for i in other]
    share = labels.filter(usable & F.col(label_col).isin(0, 1)).agg(F.avg(label_col)).first()[0]
    model.curve = platt(margin, y, np.where(y == 1, share / (y == 1).mean(), (1 - share) / (y == 0).mean()))
    model.fit(found, y)
    return model


def score(docs: DataFrame, model: SupportVectors | None) -> DataFrame:
    """(doc_id, score, margin) of each row of docs(doc_id, text)."""
    kind = dict(docs.dtypes)["doc_id"]
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def batch(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        model = shared.value
        margin = np.zeros(part.num_rows)
        if model:
            for i, j, words in K.word_slices(part.column(1)):
                for a in range(i, j, 256):  # a table of texts by features holds 256 texts at most
                    b = min(j, a + 256)
                    margin[a:b] = model.margins(*feature_rows(_some(words, a - i, b - i), model.features, model.gram_bytes), b - a)
        chance = model.probability(margin) if model else np.full(part.num_rows, 0.5)
        yield pa.RecordBatch.from_arrays([part.column(0), pa.array(chance), pa.array(margin)], ["doc_id", "score", "margin"])

    return map_arrow(docs.select("doc_id", "text"), batch, f"doc_id {kind}, score double, margin double")


def _some(words: K.Words, a: int, b: int) -> K.Words:
    """The texts a to b of a slice."""
    if a == 0 and b == len(words.first) - 1:
        return words
    low, high = words.offsets[a], words.offsets[b]
    x, y = words.first[a], words.first[b]
    return K.Words(words.data[low:high], words.offsets[a : b + 1] - low, words.start[x:y] - low, words.end[x:y] - low, words.first[a : b + 1] - x)
