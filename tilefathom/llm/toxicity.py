"""Toxicity by a bidirectional gated recurrent network with attention pooling over character and word inputs.

Words are runs of letters, digits and non-ASCII characters, A-Z lower-cased (a longer one is cut every MOST_BYTES bytes; nothing is dropped). A
word's input is the two end states of a bidirectional layer over its bytes, and learned vectors of the word and of its first bytes (KINDS), where
at least `least_texts` training texts hold it (else a common one). They start from the log ratio of its shares in the two classes. A window is `size` words; windows overlap by half, and all windows of a text are scored: a bidirectional layer over the words, attention over its states, a logit.
A text's margin is its largest window logit, turned to a probability by a logistic curve; it is fit on all texts, each fifth
with a network that hasn't seen it, the classes weighted as all usable labels have them, and the network is then trained on all.

Training (numpy, backpropagation through time) takes at most `texts_a_class` texts of each label. The first pass takes the windows of each toxic text with the largest
starting ratios, later ones those that score highest, against the highest and as many other windows of the clean texts. Different words are run once and kept in a bounded memo.

Null, empty or wordless texts score 0. Without texts of both labels, all score 0. Repeated rows and extra columns change nothing.
"""

from __future__ import annotations

import pickle
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textkernel as K
from .frames import map_arrow
from .gru import Adam, Params, byte_matrix, gru_backward, gru_forward, init_gru, memo_for, sigmoid, sums_at
from .language_id import MOST_BYTES, units
from .samples import labelled_texts, platt

SIZE, STRIDE = 32, 16
#: what has a learned vector: the whole word, and its first so many bytes
KINDS = {"word": MOST_BYTES, "stem4": 4, "stem7": 7}
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


class Items:
    """Words of a slice as items: lower-cased byte ranges, their hashes, and the windows of each text."""

    def __init__(self, words: K.Words, size: int = SIZE, stride: int = STRIDE):
        self.data = _LOWER[words.data]
        self.start, self.length, self.first = units(words)
        self.keys = {kind: K.span_hashes(self.data, self.start, self.start + np.minimum(self.length, n)) for kind, n in KINDS.items()}
        self.hashes = self.keys["word"]
        n = np.diff(self.first)
        self.n_windows = np.where(n > 0, 1 + np.maximum(0, -(-(n - size) // stride)), 0)
        self.owner = np.repeat(np.arange(len(n)), self.n_windows)
        self.window = self.first[self.owner] + stride * K.ragged(np.zeros(len(n), np.int64), self.n_windows)
        self.stop = np.minimum(self.window + size, self.first[self.owner + 1])


class ToxicityNetwork:
    def __init__(self, chars: int = 8, hidden: int = 8, width: int = 4, attention: int = 8, seed: int = 5):
        rng = np.random.default_rng(seed)
        self.c, self.h, self.width = chars, hidden, width
        self.curve = (1.0, 0.0)
        p: Params = {}
        for side in ("f", "b"):
            p |= init_gru(rng, f"c{side}", chars) | init_gru(rng, f"w{side}", hidden)
            p[f"c{side}.E"] = (0.3 * rng.normal(size=(256, 3 * chars))).astype(np.float32)
            p[f"w{side}.X"] = (rng.normal(size=(2 * chars + len(KINDS) * width, 3 * hidden)) / (2 * chars + len(KINDS) * width) ** 0.5).astype(np.float32)
        p["A"] = (rng.normal(size=(2 * hidden, attention)) / (2 * hidden) ** 0.5).astype(np.float32)
        p["a"], p["v"] = np.zeros(attention, np.float32), (rng.normal(size=attention) / attention**0.5).astype(np.float32)
        p["o"], p["o0"] = (rng.normal(size=2 * hidden) / (2 * hidden) ** 0.5).astype(np.float32), np.zeros(1, np.float32)
        self.p, self.fresh = p, {k: v.copy() for k, v in p.items()}
        for kind in KINDS:
            self.set_table(kind, np.zeros(0, np.uint64), np.zeros(0))

    def set_table(self, kind: str, known: np.ndarray, ratio: np.ndarray) -> None:
        """The hashes that have a vector of their own, sorted, and the start of its first component; row 0 is for all others."""
        rng = np.random.default_rng(len(known))
        setattr(self, kind, known)
        self.p[kind] = (0.02 * rng.normal(size=(len(known) + 1, self.width))).astype(np.float32)
        self.p[kind][1:, 0] = ratio

    def slots(self, kind: str, hashes: np.ndarray) -> np.ndarray:
        known = getattr(self, kind)
        if not len(known):
            return np.zeros(len(hashes), np.int64)
        at = np.minimum(np.searchsorted(known, hashes), len(known) - 1)
        return np.where(known[at] == hashes, at + 1, 0)

    # -- forward

    def word_vectors(self, data: np.ndarray, mask: np.ndarray, slots: dict[str, np.ndarray], keep: bool = False):
        """(words, 2 * chars + len(KINDS) * width): end states over the bytes, and the vectors by slots."""
        both = {s: gru_forward(self.p, f"c{s}", self.p[f"c{s}.E"][data], mask, s == "b", keep) for s in ("f", "b")}
        f, b = (both[s][0] if keep else both[s] for s in ("f", "b"))
        out = np.concatenate([f[-1], b[0], *(self.p[kind][own] for kind, own in slots.items())], axis=1)
        return (out, both) if keep else out

    def word_gates(self, items: Items, which: np.ndarray, rows: int = 2048) -> np.ndarray:
        """Input gates of both word directions for some items."""
        start, length = items.start[which], items.length[which]
        slots = {kind: self.slots(kind, keys[which]) for kind, keys in items.keys.items()}
        out = np.empty((len(start), 6 * self.h), np.float32)
        both = np.concatenate([self.p["wf.X"], self.p["wb.X"]], axis=1)
        order = np.argsort(-length, kind="stable")
        for i in range(0, len(order), rows):
            g = order[i : i + rows]
            at, mask = byte_matrix(items.data, start[g], length[g])
            out[g] = self.word_vectors(at, mask, {kind: own[g] for kind, own in slots.items()}) @ both
        return out

    def _pool(self, states: np.ndarray, mask: np.ndarray):
        u = np.tanh(states @ self.p["A"] + self.p["a"])
        s = np.where(mask, u @ self.p["v"], -1e9)
        e = np.exp(s - s.max(axis=0))
        alpha = e / e.sum(axis=0)
        pooled = np.einsum("tr,trh->rh", alpha, states)
        return u, alpha, pooled

    def window_logits(self, gates: np.ndarray, places: np.ndarray, start: np.ndarray, stop: np.ndarray, rows: int = 2048) -> np.ndarray:
        """Logit of each window of items; places: each item's row in gates."""
        out = np.empty(len(start))
        length = stop - start
        order = np.argsort(length, kind="stable")
        for i in range(0, len(order), rows):
            g = order[i : i + rows]
            t = np.arange(int(length[g].max()))[:, None]
            mask = t < length[g]
            x = gates[places[np.minimum(start[g] + t, len(places) - 1)]]
            f = gru_forward(self.p, "wf", x[..., : 3 * self.h], mask, False)
            b = gru_forward(self.p, "wb", x[..., 3 * self.h :], mask, True)
            pooled = self._pool(np.concatenate([f, b], axis=2), mask)[2]
            out[g] = pooled @ self.p["o"] + self.p["o0"]
        return out

    # -- training

    def train_batch(self, items: Items, start: np.ndarray, stop: np.ndarray, y: np.ndarray, adam: Adam, weight: np.ndarray | None = None) -> float:
        p, h = self.p, self.h
        t = np.arange(int((stop - start).max()))[:, None]
        mask = t < stop - start
        at = np.minimum(start + t, len(items.start) - 1)
        unique, where, back = np.unique(items.hashes[at.ravel()], return_index=True, return_inverse=True)
        word = at.ravel()[where]
        order = np.argsort(-items.length[word], kind="stable")  # long words first, as the layer over bytes drops the others on its way
        word, place = word[order], np.empty(len(order), np.int64)
        place[order] = np.arange(len(order))
        back = place[back.reshape(at.shape)]
        data, bytes_there = byte_matrix(items.data, items.start[word], items.length[word])
        slots = {kind: self.slots(kind, keys[word]) for kind, keys in items.keys.items()}
        vectors, chars = self.word_vectors(data, bytes_there, slots, keep=True)
        x = vectors[back]
        runs = {s: gru_forward(p, f"w{s}", x @ p[f"w{s}.X"], mask, s == "b", keep=True) for s in ("f", "b")}
        states = np.concatenate([runs["f"][0], runs["b"][0]], axis=2)
        u, alpha, pooled = self._pool(states, mask)
        prob = sigmoid(pooled @ p["o"] + p["o0"])
        loss = -float(np.mean(np.where(y == 1, np.log(prob + 1e-9), np.log(1 - prob + 1e-9))))
        d = ((prob - y) / len(y) * (1 if weight is None else weight)).astype(np.float32)
        grads: Params = {"o": pooled.T @ d, "o0": d.sum(keepdims=True)}
        d_pooled = d[:, None] * p["o"]
        d_states = alpha[..., None] * d_pooled
        d_alpha = np.einsum("trh,rh->tr", states, d_pooled)
        d_s = alpha * (d_alpha - (alpha * d_alpha).sum(axis=0))
        grads["v"] = np.einsum("tr,tra->a", d_s, u)
        d_u = d_s[..., None] * p["v"] * (1 - u * u)
        grads["A"], grads["a"] = np.einsum("trh,tra->ha", states, d_u, optimize=True), d_u.sum(axis=(0, 1))
        d_states = (d_states + d_u @ p["A"].T).astype(np.float32)
        d_x = np.zeros_like(x)
        for i, s in enumerate(("f", "b")):
            d_gates = gru_backward(p, f"w{s}", runs[s][1], mask, np.ascontiguousarray(d_states[..., i * h : (i + 1) * h]), grads)
            grads[f"w{s}.X"] = np.tensordot(x, d_gates, axes=((0, 1), (0, 1)))
            d_x += d_gates @ p[f"w{s}.X"].T
        d_vectors = sums_at(np.zeros_like(vectors), back[mask], d_x[mask])
        for i, (kind, own) in enumerate(slots.items()):
            grads[kind] = sums_at(np.zeros_like(p[kind]), own, d_vectors[:, 2 * self.c + i * self.width : 2 * self.c + (i + 1) * self.width])
        for i, s in enumerate(("f", "b")):
            d_end = np.zeros((*data.shape, self.c), np.float32)
            d_end[-1 if s == "f" else 0] = d_vectors[:, i * self.c : (i + 1) * self.c]
            d_gates = gru_backward(p, f"c{s}", chars[s][1], bytes_there, d_end, grads)
            grads[f"c{s}.E"] = sums_at(np.zeros_like(p[f"c{s}.E"]), data[bytes_there], d_gates[bytes_there])
        adam.update(p, grads)
        return loss

    def item_logits(self, items: Items) -> np.ndarray:
        unique, where, back = np.unique(items.hashes, return_index=True, return_inverse=True)
        gates = self.word_gates(items, where)
        return self.window_logits(gates, back, items.window, items.stop)

    def fit(self, texts: list[bytes], y: np.ndarray, share: float | None = None, each: Callable = map, passes: int = 4, least_texts: int = 3, highest: int = 3, batch: int = 128, rate: float = 0.01, seed: int = 11) -> list[float]:
        """share: that of toxic texts among all, for the curve. each: a map over the networks to learn, the last of which learns from all texts."""
        place = np.zeros(len(y), int)
        for c in (0, 1):
            place[y == c] = np.arange((y == c).sum())
        folds = 5 if min(np.bincount(y, minlength=2)) >= 5 else 1
        own = (texts, y, passes, least_texts, highest, batch, rate, seed)

        def learn(fold: int) -> tuple[np.ndarray, dict, list[float]]:
            losses = self._learn(np.flatnonzero(place % folds != fold) if fold < folds and folds > 1 else np.arange(len(y)), *own)
            if fold < folds:
                return self.text_margins([texts[i] for i in np.flatnonzero(place % folds == fold)]), {}, losses
            return np.zeros(0), {"p": self.p} | {kind: getattr(self, kind) for kind in KINDS}, losses

        # each fifth in turn stays unseen for the curve
        *parts, (_, state, losses) = each(learn, range(folds + 1))
        vars(self).update(state)
        margin = np.zeros(len(y))
        for fold, (found, _, _) in enumerate(parts):
            margin[place % folds == fold] = found
        counts, share = np.bincount(y, minlength=2), y.mean() if share is None else share
        self.curve = platt(margin, y, np.where(y == 1, share / counts[1], (1 - share) / counts[0]) * len(y))
        return losses

    def text_margins(self, texts: list[bytes]) -> np.ndarray:
        """Largest window logit of each text, -20 without words."""
        items = _items(texts)
        margin = np.full(len(texts), -20.0)
        np.maximum.at(margin, items.owner, self.item_logits(items) if len(items.start) else np.zeros(0))
        return margin

    def _learn(self, which: np.ndarray, texts: list[bytes], y: np.ndarray, passes: int, least_texts: int, highest: int, batch: int, rate: float, seed: int) -> list[float]:
        texts, y = [texts[i] for i in which], y[which]
        self.p = {k: v.copy() for k, v in self.fresh.items()}
        items = _items(texts)
        label = y[items.owner].astype(np.float32)
        start = np.zeros(len(items.start))
        for kind, hashes in items.keys.items():
            known, ratio = _ratios(hashes, np.repeat(np.arange(len(texts)), np.diff(items.first)), y, least_texts)
            self.set_table(kind, known, ratio)
            start += self.p[kind][self.slots(kind, hashes), 0]
        rng, adam, losses = np.random.default_rng(seed), Adam(self.p, rate), []
        sums = np.concatenate([[0], np.cumsum(np.maximum(start, 0))])
        logits = sums[items.stop] - sums[items.window]
        clean = np.flatnonzero(label == 0)
        for turn in range(passes):
            order = np.lexsort((-logits, items.owner))
            place = np.arange(len(order)) - np.searchsorted(items.owner[order], items.owner[order])
            best = order[place < highest]
            chosen = np.concatenate([best, rng.choice(clean, min(len(clean), len(best)), replace=False)])
            # small samples go round more often
            for _ in range(max(1, min(3, 4000 // max(1, len(chosen))))):
                chosen = rng.permutation(chosen)
                weight = np.where(label[chosen] == 1, 0.5 / max(1, (label[chosen] == 1).sum()), 0.5 / max(1, (label[chosen] == 0).sum())) * len(chosen)
                losses.append(float(np.mean([self.train_batch(items, items.window[g], items.stop[g], label[g], adam, w) for g, w in ((chosen[i : i + batch], weight[i : i + batch]) for i in range(0, len(chosen), batch))])))
            adam.rate = rate / (1 + turn)
            if turn + 1 < passes:
                logits = self.item_logits(items)
        return losses


def _items(texts: list[bytes]) -> Items:
    data = np.frombuffer(b"".join(texts), np.uint8)
    return Items(K.words_of(data, np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64), K.ALPHANUMERIC))


def _ratios(hashes: np.ndarray, owner: np.ndarray, y: np.ndarray, least_texts: int) -> tuple[np.ndarray, np.ndarray]:
    """(hashes held by enough texts, log ratio of their smoothed shares of toxic and clean texts)."""
    known, back = np.unique(hashes, return_inverse=True)
    pairs = np.unique(back * len(y) + owner)
    counts = [np.bincount(pairs[y[pairs % len(y)] == c] // len(y), minlength=len(known)) for c in (0, 1)]
    enough = counts[0] + counts[1] >= least_texts
    n = np.bincount(y, minlength=2)
    ratio = np.log((counts[1] + 0.5) / (n[1] + 1)) - np.log((counts[0] + 0.5) / (n[0] + 1))
    return known[enough], np.clip(ratio[enough] / 2, -1.5, 1.5)


def train(docs: DataFrame, labels: DataFrame, usable: Column, label_col: str = "toxic", texts_a_class: int = 1200, **options) -> ToxicityNetwork | None:
    """A network fit to a bounded sample of the usable labels(doc_id, toxic), or None if a class has no text."""
    rows = labelled_texts(docs, labels, label_col, usable, texts_a_class)
    y = np.array([r["y"] for r in rows], int)
    if len(set(y.tolist())) < 2:
        return None
    share = labels.filter(usable & F.col(label_col).isin(0, 1)).agg(F.avg(label_col)).first()[0]
    network = ToxicityNetwork()

    def each(learn: Callable, folds: range) -> list:
        """A task for each network, in workers that have let go of what other operators keep there."""

        def one(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array([pickle.dumps(learn(f)) for f in part.column(0).to_pylist()], pa.binary())], ["fold", "found"])

        numbers = docs.sparkSession.range(0, len(folds), 1, len(folds))
        return [pickle.loads(r["found"]) for r in sorted(map_arrow(numbers, one, "fold long, found binary").collect())]

    network.fit([r["text"].encode() for r in rows], y, share, each, **options)
    return network


def text_scores(network: ToxicityNetwork | None, key: str, most_memo: int, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(score, windows) of each text of a column; key names the worker's memo."""
    scores, counts = np.zeros(len(column)), np.zeros(len(column), np.int64)
    if network is None:
        return scores, counts
    memo = memo_for(key, most_memo)
    for i, j, words in K.word_slices(column, K.ALPHANUMERIC):
        items = Items(words)
        if not len(items.start):
            continue
        unique, where, back = np.unique(items.hashes, return_index=True, return_inverse=True)
        at = memo.places(unique, lambda new, own=items, x=where: network.word_gates(own, x[new]))[back]
        logits = network.window_logits(memo.rows, at, items.window, items.stop)
        counts[i:j] = items.n_windows
        filled = np.flatnonzero(items.n_windows)
        margin = np.maximum.reduceat(logits, np.cumsum(items.n_windows)[filled] - items.n_windows[filled])
        a, b = network.curve
        scores[i + filled] = 1 / (1 + np.exp(-np.clip(a * margin + b, -30, 30)))
    return scores, counts


def score(docs: DataFrame, network: ToxicityNetwork | None, most_memo: int = 250_000) -> DataFrame:
    """(doc_id, score, n_windows) of each row of docs(doc_id, text)."""
    kind = dict(docs.dtypes)["doc_id"]
    shared, key = docs.sparkSession.sparkContext.broadcast(network), uuid.uuid4().hex

    def batch(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        yield pa.RecordBatch.from_arrays([part.column(0), *map(pa.array, text_scores(shared.value, key, most_memo, part.column(1)))], ["doc_id", "score", "n_windows"])

    return map_arrow(docs.select("doc_id", "text"), batch, f"doc_id {kind}, score double, n_windows long", "network")


def without_toxic(docs: DataFrame, network: ToxicityNetwork | None, threshold: float = 0.7, most_memo: int = 250_000) -> DataFrame:
    """The rows of docs that score below the threshold, with all their columns."""
    shared, key, at = docs.sparkSession.sparkContext.broadcast(network), uuid.uuid4().hex, docs.columns.index("text")

    def batch(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        scores, _ = text_scores(shared.value, key, most_memo, part.column(at))
        clean = scores < threshold
        for i in range(0, part.num_rows, 1024):  # small pieces on the way back
            yield part.slice(i, 1024).filter(pa.array(clean[i : i + 1024]))

    return map_arrow(docs, batch, docs.schema, "network")
